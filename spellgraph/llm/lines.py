"""Removal of repeated passages of lines: windows of three consecutive lines, compared over all documents.

DataFrame functions only. A window is known by a 128-bit hash. Its first occurrence, by document id and position, stays; the
lines that later occurrences cover are removed.
"""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spellgraph.session import materialize

LINES = 3
#: A window with a larger share of all occurrences than one in so many is looked up by broadcast: there can't be more such.
HOT_SHARE = 2000


def windows(docs: DataFrame, id_col: str = "doc_id", text: str = "text", n: int = LINES) -> DataFrame:
    """(doc_id, pos, h1, h2) of each run of n lines that isn't blank throughout; pos counts lines from 0."""
    lines = F.split(F.col(text), "\n")
    d = docs.where(F.col(text).isNotNull()).select(F.col(id_col).alias("doc_id"), lines.alias("lines"))
    d = d.where(F.size("lines") >= n)
    hashed = d.select("doc_id", F.transform("lines", lambda x: F.struct(F.xxhash64(x).alias("a"), F.xxhash64(F.lit("second"), x).alias("b"), (F.trim(x) == "").alias("blank"))).alias("l"))
    runs = F.transform(
        F.sequence(F.lit(1), F.size("l") - n + 1),
        lambda i: F.struct(
            (i - 1).alias("pos"),
            F.xxhash64(*(F.get("l", i + (k - 1))["a"] for k in range(n))).alias("h1"),
            F.xxhash64(*(F.get("l", i + (k - 1))["b"] for k in range(n))).alias("h2"),
            reduce(and_, (F.get("l", i + (k - 1))["blank"] for k in range(n))).alias("blank"),
        ),
    )
    return hashed.select("doc_id", F.explode(runs).alias("w")).where("NOT w.blank").select("doc_id", "w.pos", "w.h1", "w.h2")


def repeated(found: DataFrame) -> DataFrame:
    """Of each window that occurs more than once: its hash, its first occurrence, and how often it occurs."""
    return found.groupBy("h1", "h2").agg(F.min(F.struct("doc_id", "pos")).alias("first"), F.count("*").alias("n")).where("n > 1")


def later_lines(found: DataFrame, n: int = LINES) -> DataFrame:
    """(doc_id, drop): sorted positions of the lines that later occurrences cover.

    Very frequent windows are few by their share and are joined by broadcast, so no task gets all of their occurrences; the
    others meet in a shuffle.
    """
    again = materialize(repeated(found), "lines-again")
    total = again.agg(F.sum("n")).first()[0] or 0
    limit = max(1000, total // HOT_SHARE)
    hot, cold = F.broadcast(again.where(F.col("n") > limit)), again.where(F.col("n") <= limit)
    is_later = ~(F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("pos") == F.col("first.pos")))
    marked = found.join(hot.select("h1", "h2", F.col("first").alias("hot_first")), ["h1", "h2"], "left")
    by_hot = marked.where("hot_first IS NOT NULL").withColumnRenamed("hot_first", "first").select("doc_id", "pos", "first")
    by_cold = marked.where("hot_first IS NULL").join(cold, ["h1", "h2"]).select("doc_id", "pos", "first")
    covered = by_hot.unionByName(by_cold).where(is_later).select("doc_id", "pos")
    drop = covered.groupBy("doc_id").agg(F.sort_array(F.collect_set("pos")).alias("starts"))
    every = F.flatten(F.transform("starts", lambda s: F.sequence(s, s + n - 1)))
    return drop.select("doc_id", F.array_distinct(every).alias("drop"))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text: str = "text", n: int = LINES) -> DataFrame:
    """docs with their remaining text, n_lines and n_removed.

    Null texts stay null with 0 lines; empty texts have one blank line; texts of fewer than n lines and windows of blank lines
    are left alone. Rows with equal ids count as one document in the removal: what later occurrences cover in one goes in all.
    A null id is the first of all. Other columns pass; columns with the new names are replaced.
    """
    docs = docs.drop("n_lines", "n_removed")
    drop = later_lines(windows(docs, id_col, text, n), n)
    out = docs.join(drop.withColumnRenamed("doc_id", "_id"), F.col(id_col).eqNullSafe(F.col("_id")), "left").drop("_id")
    out = out.withColumn("_lines", F.split(F.col(text), "\n"))
    out = out.withColumn("n_lines", F.when(F.col(text).isNull(), 0).otherwise(F.size("_lines")).cast("long"))
    stay = F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), "drop")
    kept = F.array_join(F.transform(stay, lambda i: F.get("_lines", i)), "\n")
    n_removed = F.when(F.col("drop").isNull() | F.col(text).isNull(), 0).otherwise(F.size("_lines") - F.size(stay)).cast("long")
    rest = F.when(F.col("drop").isNull(), F.col(text)).otherwise(kept)
    return out.withColumns({"n_removed": n_removed, text: rest}).drop("drop", "_lines")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op7: all documents with the text that stays."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return dedup_lines(docs).select("doc_id", "n_lines", "n_removed", "text")


SQL = r"""
WITH l AS (
  SELECT doc_id, text, string_split(text, chr(10)) AS x FROM documents
), w AS (
  SELECT doc_id, unnest(range(1, len(x) - 1)) AS i, unnest(list_transform(range(1, len(x) - 1), lambda i: array_to_string(x[i:i + 2], chr(10)))) AS g
  FROM l WHERE len(x) >= 3
), r AS (
  SELECT doc_id, i, row_number() OVER (PARTITION BY g ORDER BY doc_id NULLS FIRST, i) AS k FROM w WHERE trim(replace(g, chr(10), ' ')) <> ''
), c AS (
  SELECT doc_id, list(DISTINCT j) AS js FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS j FROM r WHERE k > 1) GROUP BY doc_id
)
SELECT l.doc_id, coalesce(len(x), 0)::BIGINT AS n_lines, coalesce(len(js), 0)::BIGINT AS n_removed,
       CASE WHEN js IS NULL THEN text ELSE array_to_string(list_filter(x, lambda v, i: NOT list_contains(js, i)), chr(10)) END AS text
FROM l LEFT JOIN c ON l.doc_id = c.doc_id
"""
