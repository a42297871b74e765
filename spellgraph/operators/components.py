"""Connected components by alternating star contractions, on DataFrames only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spellgraph.session import delete, materialize


def _state(edges: DataFrame):
    return edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node in edges (a, b), component being the smallest node reachable.

    Each round joins nodes with the smallest neighbour, from the larger neighbours' side and then from the smaller ones'; rounds
    grow with the logarithm of the size. Rows are counted before they are shuffled, nothing is collected, each round is written
    to the shared folder. Null ends and loops are ignored; no edges give no rows.
    """
    spark = edges.sparkSession
    e = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    e = materialize(e, "edges")
    before = _state(e)
    while before[0]:
        both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).union(e.select("b", "a"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        roots = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(roots, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
        new = materialize(small.union(roots.select("a", "m")).distinct(), "edges")
        after = _state(new)
        delete(spark, e)
        e, before, done = new, after, after == before
        if done:
            break
    return e.select(F.col("a").alias("node"), F.col("b").alias("component")).union(e.select("b", "b").distinct())
