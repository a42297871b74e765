"""Mixing sources to target weights along a curriculum whose weights change with time.

Targets share the corpus' size by weight and stop at a multiple of their source's size. Each source's documents stand in
a fixed pseudo-random order; its cumulative size is cut at the target, so a document is taken as often as its interval is
covered. The schedule's cumulative demand is inverted to give every taken document a training position, by which they sort.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spellgraph.session import materialize

#: Times that a source may be repeated.
MOST = 3
#: Relative intensity of a source over equal parts of training, by the remainder of its rank: constant, falling, rising.
SCHEDULES = ((1.0, 1.0, 1.0, 1.0), (4.0, 3.0, 2.0, 1.0), (1.0, 2.0, 3.0, 4.0))
#: Hex digits of the order key that name the bucket inside which sizes are summed; 16**BUCKET_DIGITS buckets a source.
BUCKET_DIGITS = 3
#: Rows of plans up to which they are broadcast to the documents.
MOST_BROADCAST = 500_000


def size_of(text: str = "text") -> Column:
    """Number of runs of characters other than ASCII white space; null counts 0."""
    return F.coalesce(F.size(F.filter(F.split(F.col(text), "[ \t-\r]+"), lambda w: w != "")), F.lit(0)).cast("long")


def targets(sizes: DataFrame) -> DataFrame:
    """(source, source_size) -> with rank, weight and target. One row a source, so one small task may hold them.

    Sources rank by code point, null last, and weigh 1, 2, 3, repeating. Filling in order of the largest weight for its
    cap, a source is capped while its fair share of what is left reaches its cap; the others share the rest.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    s = sizes.withColumn("rank", F.row_number().over(by_name) - 1).withColumn("weight", F.col("rank") % 3 + 1)
    cap = F.col("source_size") * MOST
    order = Window.orderBy((cap / F.col("weight")).asc(), F.col("rank"))
    upto, everyone = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    s = (
        s.withColumn("_total", F.sum("source_size").over(everyone))
        .withColumn("_left", F.col("_total") - F.coalesce(F.sum(cap).over(upto), F.lit(0)))
        .withColumn("_weights", F.sum("weight").over(everyone) - F.coalesce(F.sum("weight").over(upto), F.lit(0)))
        .withColumn("_capped", cap * F.col("_weights") <= F.col("_left") * F.col("weight"))
        .withColumn("_rest", F.col("_total") - F.coalesce(F.sum(F.when(F.col("_capped"), cap)).over(everyone), F.lit(0)))
        .withColumn("_share", F.sum(F.when(~F.col("_capped"), F.col("weight"))).over(everyone))
    )
    share = F.col("_rest").cast("double") / F.col("_share") * F.col("weight")
    target = F.when(F.col("_capped"), cap.cast("double")).otherwise(share)
    return s.select("source", "source_size", "rank", "weight", target.alias("target"))


def mix(docs: DataFrame, id_col: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """Per row of docs: its id, source, key (order in its source), size, source_size, target, taken (words), copies, position.

    taken counts whole copies: the number of times that the target's line lies beyond the middle of the document's interval,
    over the repeats of its source. position in [0, 1) is the time of the first copy, null if none is taken.
    Null text and empty text have size 0 and are not taken; null source is a source of its own; equal ids keep all their rows;
    an empty table gives no rows. Other columns of docs are not read.
    """
    d = docs.select(F.col(id_col).alias("doc_id"), F.col(source).alias("source"), size_of(text).alias("size"))
    d = d.withColumn("key", F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")))
    d = d.withColumn("bucket", F.substring("key", 1, BUCKET_DIGITS))
    sums = d.groupBy("source", "bucket").agg(F.sum("size").alias("in_bucket"))
    goal = targets(sums.groupBy("source").agg(F.sum("in_bucket").alias("source_size")))
    before = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("below", F.coalesce(F.sum("in_bucket").over(before), F.lit(0))).drop("in_bucket")
    plan = sums.withColumnRenamed("source", "_s").withColumnRenamed("bucket", "_b")
    plan = plan.join(goal.withColumnRenamed("source", "_s2"), F.col("_s").eqNullSafe(F.col("_s2"))).drop("_s2")
    inside = Window.partitionBy("source", "bucket").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    d = d.withColumn("in_bucket_before", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    d = d.join(plan, F.col("source").eqNullSafe(F.col("_s")) & (F.col("bucket") == F.col("_b")))
    at = F.col("below") + F.col("in_bucket_before")
    # copy c is taken where c * source_size + at + size / 2 <= target
    copies = F.when(F.col("size") > 0, F.greatest(F.lit(0), F.least(F.lit(MOST), F.floor((F.col("target") - at - F.col("size") / 2) / F.col("source_size")) + 1))).otherwise(0)
    d = d.withColumn("at", at).withColumn("copies", copies.cast("int")).withColumn("taken", (F.col("copies") * F.col("size")).cast("long"))
    return d.select("doc_id", "source", "key", "size", "source_size", "rank", "target", "taken", "copies", "at", F.when(F.col("copies") > 0, position(F.col("at"), F.col("target"), F.col("rank"))).alias("position"))


def position(offset: Column, target: Column, rank: Column) -> Column:
    """The time at which a source's cumulative demand reaches the offset, for its schedule scaled to its target."""

    def invert(levels: tuple[float, ...]) -> Column:
        part, total = 1.0 / len(levels), sum(levels)
        share = offset / target
        done, out = 0.0, F.lit(1.0)
        steps = []
        for k, level in enumerate(levels):
            steps.append((done, k, level / total))
            done += level / total
        for low, k, mass in reversed(steps):
            inside = F.lit(k * part) + (share - F.lit(low)) / F.lit(mass) * F.lit(part)
            out = inside if k == len(levels) - 1 else F.when(share < F.lit(low + mass), inside).otherwise(out)
        return F.least(out, F.lit(1.0))

    chosen = invert(SCHEDULES[-1])
    for k in range(len(SCHEDULES) - 2, -1, -1):
        chosen = F.when(rank % len(SCHEDULES) == k, invert(SCHEDULES[k])).otherwise(chosen)
    return chosen


def planned(docs: DataFrame, id_col: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """mix() with turn, which numbers the rows of one id, source and size by their place; written to the shared folder."""
    same = Window.partitionBy("doc_id", "source", "size").orderBy("at")
    return materialize(mix(docs, id_col, text, source).withColumn("turn", F.row_number().over(same)), "mix-plan")


def stream(docs: DataFrame, every: DataFrame, id_col: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """The copies that planned() takes of docs, range-sorted by training position: all columns, and _turn, _copy and _position.

    A row meets its plan by id, source and size; rows that share all three take the plans in turn, in order of their text. Plans are
    broadcast up to MOST_BROADCAST rows and shuffled beyond.
    """
    plan = every.where("copies > 0").select(F.col("doc_id").alias("_i"), F.col("source").alias("_s"), F.col("size").alias("_z"), "copies", "at", "source_size", "target", "rank", F.col("turn").alias("_turn"))
    small = plan.count() <= MOST_BROADCAST
    keys = docs.select(F.col(id_col).alias("_i"), F.col(source).alias("_s"), size_of(text).alias("_z")).groupBy("_i", "_s", "_z").agg(F.count("*").alias("k")).where("k > 1")
    keys = materialize(keys, "mix-twins")
    rows = docs.withColumns({"_n": size_of(text)})
    meets = lambda right: F.col(id_col).eqNullSafe(right["_i"]) & F.col(source).eqNullSafe(right["_s"]) & (F.col("_n") == right["_z"])
    twins = F.broadcast(keys) if keys.count() <= MOST_BROADCAST else keys
    turn = F.row_number().over(Window.partitionBy(id_col, source, "_n").orderBy(text))
    single = rows.join(twins, meets(twins), "left_anti").withColumn("_my_turn", F.lit(1))
    several = rows.join(twins, meets(twins), "left_semi").withColumn("_my_turn", turn)
    chosen = F.broadcast(plan) if small else plan
    out = single.unionByName(several).join(chosen, meets(chosen) & (F.col("_my_turn") == F.col("_turn")))
    out = out.withColumn("_copy", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)))
    out = out.withColumn("_position", position(F.col("at") + F.col("_copy") * F.col("source_size"), F.col("target"), F.col("rank")))
    return out.orderBy("_position", id_col, "_copy").select(*(docs[c] for c in docs.columns), "_turn", "_copy", "_position")


def repeated(docs: DataFrame, id_col: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """The rows of docs as often as mix() takes them, range-sorted by training position, all columns kept."""
    return stream(docs, planned(docs, id_col, text, source), id_col, text, source).select(*docs.columns)


def taken_from(mixed: DataFrame, every: DataFrame) -> DataFrame:
    """Rows of planned() with taken and position as the written stream has them: the words of its texts, the time of its first copy."""
    n = mixed.select(F.col("doc_id").alias("_i"), F.col("source").alias("_s"), size_of("text").alias("_z"), F.col("_turn").alias("_t"), "_position")
    n = n.groupBy("_i", "_s", "_z", "_t").agg(F.sum("_z").alias("taken"), F.min("_position").alias("position"))
    same = F.col("doc_id").eqNullSafe(F.col("_i")) & F.col("source").eqNullSafe(F.col("_s")) & (F.col("size") == F.col("_z")) & (F.col("turn") == F.col("_t"))
    out = every.drop("taken", "position").join(n, same, "left")
    return out.select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), F.round("position", 9).alias("position"))


def query(spark, sf_dir: str) -> DataFrame:
    """op5: all documents with their targets and the words that the mix, written in training order and read back, has of them."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    every = planned(docs)
    return taken_from(materialize(stream(docs, every), "mixed"), every)


SQL = r"""
WITH d AS (
  SELECT doc_id, source, md5(coalesce(doc_id::VARCHAR, '')) AS key,
         coalesce(len(list_filter(string_split_regex(text, '[\x20\x09-\x0D]+'), lambda w: w <> '')), 0)::BIGINT AS size
  FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source
), r AS (
  SELECT *, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS rank FROM s
), w AS (
  SELECT *, rank % 3 + 1 AS weight, 3 * source_size AS cap FROM r
), f AS (
  SELECT *, (SELECT sum(source_size) FROM w) AS total,
         (SELECT sum(source_size) FROM w) - coalesce(sum(cap) OVER o, 0) AS remaining,
         (SELECT sum(weight) FROM w) - coalesce(sum(weight) OVER o, 0) AS weights
  FROM w WINDOW o AS (ORDER BY cap::DOUBLE / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), c AS (
  SELECT *, cap * weights <= remaining * weight AS capped FROM f
), t AS (
  SELECT source, source_size, rank,
         CASE WHEN capped THEN cap::DOUBLE ELSE
           (total - coalesce((SELECT sum(cap) FROM c WHERE capped), 0))::DOUBLE / (SELECT sum(weight) FROM c WHERE NOT capped) * weight END AS target
  FROM c
), p AS (
  SELECT d.*, t.source_size, t.target, t.rank,
         coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS place
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), n AS (
  SELECT *, CASE WHEN size > 0 THEN greatest(0, least(3, floor((target - place - size / 2.0::DOUBLE) / source_size) + 1)) ELSE 0 END::BIGINT AS copies, place / target AS x
  FROM p
)
SELECT doc_id, size, source_size, target, (copies * size)::BIGINT AS taken,
       CASE WHEN copies > 0 THEN round(least(1.0, CASE rank % 3
         WHEN 0 THEN x
         WHEN 1 THEN CASE WHEN x < 0.4 THEN x / 0.4 * 0.25 WHEN x < 0.7 THEN 0.25 + (x - 0.4) / 0.3 * 0.25
                          WHEN x < 0.9 THEN 0.5 + (x - 0.7) / 0.2 * 0.25 ELSE 0.75 + (x - 0.9) / 0.1 * 0.25 END
         ELSE CASE WHEN x < 0.1 THEN x / 0.1 * 0.25 WHEN x < 0.3 THEN 0.25 + (x - 0.1) / 0.2 * 0.25
                   WHEN x < 0.6 THEN 0.5 + (x - 0.3) / 0.3 * 0.25 ELSE 0.75 + (x - 0.6) / 0.4 * 0.25 END END), 9) END AS position
FROM n
"""
