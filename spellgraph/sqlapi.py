"""Functions for SQL over a graph in memory."""

from __future__ import annotations

import pickle

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from spellgraph.kernels import solve
from spellgraph.operators.topology import to_csr
from spellgraph.schema import SequenceGraph


def register(spark: SparkSession, g: SequenceGraph, name: str) -> None:
    """Registers for SQL: <name>_distance(seq), the least edit distance of a string to a path of the graph; <name>_contains(seq),
    whether a path spells it; and the table function <name>_path(seq) -> (step, op, node_id, row) of an optimal alignment.

    Null strings give null (no rows); an empty one has distance 0 and is contained where the graph has nodes.
    """
    csr = to_csr(g)
    shared = spark.sparkContext.broadcast(pickle.dumps(csr, 5))
    held: list = []

    def graph():
        if not held:
            held.append(pickle.loads(shared.value))
        return held[0]

    def distances(seq: pd.Series) -> pd.Series:
        out = pd.Series([None] * len(seq), dtype="Int32")
        known = [k for k, s in enumerate(seq) if s is not None]
        if known and len(graph()):
            out.iloc[known] = solve.last_rows(graph(), [seq.iloc[k] for k in known]).min(0)
        return out

    def contains(seq: pd.Series) -> pd.Series:
        def one(s):
            if s is None or not s:
                return None if s is None else bool(len(graph()))
            return any(x >> (len(s) - 1) & 1 for x in solve.exact_states(graph(), s))

        return pd.Series([one(s) for s in seq], dtype="boolean")

    class Path:
        def eval(self, seq: str):
            if seq and len(graph()):
                for k, (op, v, r) in enumerate(solve.align(graph(), seq)[2]):
                    yield k, op, int(graph().ids[v]), r

    spark.udf.register(f"{name}_distance", F.pandas_udf(distances, "int"))
    spark.udf.register(f"{name}_contains", F.pandas_udf(contains, "boolean"))
    spark.udtf.register(f"{name}_path", F.udtf(Path, returnType="step: int, op: string, node_id: bigint, row: int"))
