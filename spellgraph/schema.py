"""Declared schemas of graphs, reads and results."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

NODES = "node_id long, label string"
EDGES = "src long, dst long"
READS = "read_id long, seq string"
SCORES = "read_id long, node_id long, score int"
BEST = "read_id long, score int, node_id long"
ALIGNED = "read_id long, score int, node_id long, path array<long>, spelled string, ops string, n_match int, n_mismatch int, n_ins int, n_del int"
COUNTERS = "read_id long, pops long, edge_steps long, merges long, words long, cells long, most_pops long"


def conform(df: DataFrame, schema: str) -> DataFrame:
    """df cast to the columns of a schema, others dropped; rows with a null there are rejected by dropping them."""
    wanted = [c.strip().split(" ", 1) for c in schema.split(",")]
    return df.select(*(F.col(name).cast(kind).alias(name) for name, kind in wanted)).dropna()


@dataclass(frozen=True)
class SequenceGraph:
    """nodes (node_id, label: one character) and edges (src, dst), a set; cycles and loops are allowed."""

    nodes: DataFrame
    edges: DataFrame

    def conformed(self) -> SequenceGraph:
        return SequenceGraph(conform(self.nodes, NODES), conform(self.edges, EDGES).distinct())
