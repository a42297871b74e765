"""Choice of the physical form: graph in memory, halo tiles, or relational supersteps."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spellgraph.kernels import solve
from spellgraph.kernels.csr import Csr
from spellgraph.operators import alignment, topology
from spellgraph.plans import relational
from spellgraph.schema import SequenceGraph

#: Nodes and edges up to which the graph is broadcast; read length up to which tiles with halos pay.
IN_MEMORY, HALO_READ = 20_000_000, 400
#: Characters of the reads that meet a tile at once.
BLOCK_BYTES = 1 << 20


@dataclass(frozen=True)
class Plan:
    form: str
    radius: int | None
    why: str


def choose(g: SequenceGraph, reads: DataFrame, max_distance: int | None = None, in_memory: int = IN_MEMORY) -> Plan:
    """A few counts decide: a graph that fits is broadcast; else short reads (or capped distances) go to tiles, long ones to supersteps."""
    n, e = topology.size(g)
    if n + e <= in_memory:
        return Plan("broadcast", None, f"{n} nodes and {e} edges fit in memory")
    m = reads.agg(F.max(F.length("seq"))).first()[0] or 0
    radius = (m + min(max_distance, m) if max_distance is not None else 2 * m) - 1
    if m <= HALO_READ:
        return Plan("halo", radius, f"reads of at most {m} characters need ancestors within {radius} edges")
    return Plan("relational", None, f"reads of up to {m} characters against {n} nodes")


def align_best(g: SequenceGraph, reads: DataFrame, max_distance: int | None = None, plan: Plan | None = None, tile_nodes: int = 100_000, **options) -> DataFrame:
    """Best score and end of every read in the chosen form; ties by the smallest node. Beyond max_distance both are null."""
    p = plan or choose(g, reads, max_distance)
    if p.form == "broadcast":
        return alignment.align_best(g, reads, max_distance=max_distance, **options)
    scores = halo_scores(g, reads, p.radius, tile_nodes, **options) if p.form == "halo" else relational.align_scores(g, reads, max_distance)
    b = alignment.best(scores)
    if max_distance is not None:
        over = F.col("score") > max_distance
        b = b.select("read_id", F.when(~over, F.col("score")).alias("score"), F.when(~over, F.col("node_id")).alias("node_id"))
    return b


def halo_scores(g: SequenceGraph, reads: DataFrame, radius: int, tile_nodes: int = 100_000, seeds: DataFrame | None = None, **options) -> DataFrame:
    """(read_id, node_id, score) from tiles of neighbouring ids with their ancestors. Each tile meets every read, or those that seeds
    (read_id, tile) name; only owned nodes report. One tile's graph is in memory at a time."""
    tile = F.expr(f"node_id div {tile_nodes}")
    nodes, edges = topology.halo(g, tile, max(radius, 0))
    packed = nodes.groupBy("tile").agg(F.collect_list(F.struct("node_id", "label", "owned")).alias("nodes"))
    links = edges.groupBy("tile").agg(F.collect_list(F.struct("src", "dst")).alias("edges"))
    tiles = packed.join(links, "tile", "left")
    r = reads.select(F.col("read_id").cast("long").alias("read_id"), "seq").where("seq IS NOT NULL")
    held = r.agg(F.sum(F.length("seq") + 16)).first()[0] or 0
    block = F.pmod(F.xxhash64("read_id"), F.lit(held // BLOCK_BYTES + 1)).alias("block")
    blocks = r.groupBy(block).agg(F.collect_list(F.struct("read_id", "seq")).alias("reads"))
    pairs = tiles.crossJoin(blocks) if seeds is None else tiles.join(r.join(seeds, "read_id").groupBy("tile").agg(F.collect_list(F.struct("read_id", "seq")).alias("reads")), "tile")

    def run(stream):
        for batch in stream:
            for k in range(len(batch)):
                ns, es, rs = (batch.column(c)[k].as_py() or [] for c in ("nodes", "edges", "reads"))
                csr = Csr.build([x["node_id"] for x in ns], [x["label"] for x in ns], [x["src"] for x in es], [x["dst"] for x in es])
                owned = {x["node_id"] for x in ns if x["owned"]}
                own = np.array([int(i) in owned for i in csr.ids], bool)
                for lo in range(0, len(rs), 512):
                    part = rs[lo : lo + 512]
                    out = solve.last_rows(csr, [x["seq"] for x in part], **options)[own]
                    yield pa.RecordBatch.from_arrays([pa.array(np.repeat([x["read_id"] for x in part], own.sum())), pa.array(np.tile(csr.ids[own], len(part))), pa.array(out.T.ravel().astype(np.int32))], ["read_id", "node_id", "score"])

    return pairs.select("nodes", "edges", "reads").mapInArrow(run, "read_id long, node_id long, score int")
