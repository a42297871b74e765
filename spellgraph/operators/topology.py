"""Degrees, components, levels and halo tiles of graphs, and their arrays for kernels."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spellgraph.kernels.csr import Csr
from spellgraph.operators.components import components as _components
from spellgraph.schema import SequenceGraph
from spellgraph.session import materialize

#: Nodes plus edges up to which a graph is taken to one place and broadcast.
MOST_IN_MEMORY = 30_000_000


def degrees(g: SequenceGraph) -> DataFrame:
    """(node_id, n_in, n_out) of every node; sources have n_in 0, tips n_out 0."""
    ends = g.edges.select(F.col("dst").alias("node_id"), F.lit(1).alias("i"), F.lit(0).alias("o")).union(g.edges.select("src", F.lit(0), F.lit(1)))
    ends = ends.union(g.nodes.select("node_id", F.lit(0), F.lit(0)))
    return ends.groupBy("node_id").agg(F.sum("i").cast("long").alias("n_in"), F.sum("o").cast("long").alias("n_out"))


def size(g: SequenceGraph) -> tuple[int, int]:
    return g.nodes.count(), g.edges.count()


def to_csr(g: SequenceGraph, most: int = MOST_IN_MEMORY) -> Csr:
    """The graph in memory. ValueError beyond `most` nodes and edges: use tiles or the relational form."""
    n, e = size(g)
    if n + e > most:
        raise ValueError(f"{n} nodes and {e} edges exceed {most}")
    nodes, edges = g.nodes.select("node_id", "label").toArrow(), g.edges.select("src", "dst").toArrow()
    return Csr.build(nodes.column("node_id").to_numpy(), nodes.column("label").to_pylist(), edges.column("src").to_numpy(), edges.column("dst").to_numpy())


def components(g: SequenceGraph) -> DataFrame:
    """(node_id, component): weakly connected, named by the smallest node; isolated nodes by themselves."""
    found = _components(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))).withColumnRenamed("node", "node_id")
    return g.nodes.select("node_id").join(found, "node_id", "left").select("node_id", F.coalesce("component", "node_id").alias("component"))


def levels(g: SequenceGraph) -> DataFrame:
    """(node_id, level, region, cyclic) from the kernel, for graphs that fit in memory."""
    csr = to_csr(g)
    spark = g.nodes.sparkSession
    region = {}
    for k, r in enumerate(csr.regions):
        cyclic = len(r) > 1 or r[0] in csr.heads[r[0]]
        for v in r:
            region[v] = (k, cyclic)
    rows = [(int(csr.ids[v]), int(csr.levels[v]), region[v][0], region[v][1]) for v in range(len(csr))]
    return spark.createDataFrame(rows, "node_id long, level long, region int, cyclic boolean")


def peeled_levels(g: SequenceGraph, most: int = 64) -> DataFrame:
    """(node_id, level) by removing sources round by round on DataFrames; for shallow acyclic graphs. Nodes on or behind cycles, and
    those deeper than `most`, are absent."""
    edges = g.edges
    left = g.nodes.select("node_id")
    out = None
    for k in range(most):
        sources = left.join(edges.select(F.col("dst").alias("node_id")).distinct(), "node_id", "left_anti").withColumn("level", F.lit(k).cast("long"))
        sources = materialize(sources, "sources")
        if not sources.limit(1).count():
            break
        out = sources if out is None else out.union(sources)
        left = materialize(left.join(sources, "node_id", "left_anti"), "left")
        edges = materialize(edges.join(sources.select(F.col("node_id").alias("src")), "src", "left_anti"), "edges-left")
    return out if out is not None else left.withColumn("level", F.lit(0).cast("long")).limit(0)


def halo(g: SequenceGraph, tile: Column, radius: int) -> tuple[DataFrame, DataFrame]:
    """Tiles with all ancestors within radius edges: nodes (tile, node_id, label, owned) and edges (tile, src, dst) inside each tile.

    A path of an optimum has at most 2 m nodes, m + k - 1 under a cap k on its cost; with that radius an owned node's score is exact.
    """
    reach = materialize(g.nodes.select(tile.alias("tile"), "node_id"), "halo")
    owned = reach.withColumn("owned", F.lit(True))
    frontier = reach
    for _ in range(radius):
        new = frontier.join(g.edges, frontier.node_id == g.edges.dst).select("tile", F.col("src").alias("node_id")).distinct()
        frontier = materialize(new.join(reach, ["tile", "node_id"], "left_anti"), "halo")
        if not frontier.limit(1).count():
            break
        reach = reach.union(frontier)
    nodes = reach.join(owned, ["tile", "node_id"], "left").join(g.nodes, "node_id").select("tile", "node_id", "label", F.coalesce("owned", F.lit(False)).alias("owned"))
    t = reach.select("tile", F.col("node_id").alias("src"))
    edges = t.join(g.edges, "src").join(reach.select("tile", F.col("node_id").alias("dst")), ["tile", "dst"]).select("tile", "src", "dst")
    return nodes, edges
