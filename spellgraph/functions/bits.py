"""Bit masks as column expressions: pattern masks, the column codec, and the word-parallel step on BIGINT.

Expressions take at most 62 rows a word, so that no addition overflows under ANSI rules.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WIDTH = 32


def pattern_masks(reads: DataFrame, w: int = WIDTH) -> DataFrame:
    """(read_id, slice, ch, mask): for each slice of w positions, the positions that hold the character."""
    at = reads.where(F.length("seq") > 0).select("read_id", F.posexplode(F.split("seq", "")).alias("pos", "ch")).where("ch <> ''")
    return at.groupBy("read_id", F.expr(f"pos div {w}").cast("int").alias("slice"), "ch").agg(F.bit_or(_one(F.col("pos") % w)).alias("mask"))


def _one(k: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), k.cast("int"))


def pack(steps: DataFrame, keys: list[str], w: int = WIDTH) -> DataFrame:
    """(keys, slice, vp, vn, before, end) of columns given as (keys, row from 1, step in -1, 0, 1)."""
    k = (F.col("row") - 1) % w
    parts = steps.groupBy(*keys, F.expr(f"(row - 1) div {w}").cast("int").alias("slice")).agg(
        F.bit_or(F.when(F.col("step") == 1, _one(k)).otherwise(F.lit(0).cast("long"))).alias("vp"),
        F.bit_or(F.when(F.col("step") == -1, _one(k)).otherwise(F.lit(0).cast("long"))).alias("vn"),
        F.max("row").alias("last"),
    )
    from pyspark.sql import Window

    gain = F.bit_count("vp") - F.bit_count("vn")
    end = F.sum(gain).over(Window.partitionBy(*keys).orderBy("slice"))
    return parts.withColumn("end", end.cast("int")).withColumn("before", (F.col("end") - gain).cast("int"))


def score_at(before: Column, vp: Column, vn: Column, row: Column) -> Column:
    """The value at a row (0 for the one above) by counting bits up to it."""
    below = _one(row) - 1
    return before + F.bit_count(vp.bitwiseAND(below)) - F.bit_count(vn.bitwiseAND(below))


def unpack(columns: DataFrame, keys: list[str], w: int = WIDTH) -> DataFrame:
    """(keys, row, score) of packed columns."""
    rows = columns.withColumn("_r", F.explode(F.sequence(F.lit(1), F.least(F.lit(w), F.col("last") - F.col("slice") * w))))
    return rows.select(*keys, (F.col("slice") * w + F.col("_r")).cast("int").alias("row"), score_at(F.col("before"), F.col("vp"), F.col("vn"), F.col("_r")).cast("int").alias("score"))


def word_step(vp: Column, vn: Column, eq: Column, hin: Column, w: int = WIDTH) -> tuple[Column, Column, Column]:
    """(vp, vn, bottom difference) of the column right of (vp, vn); see kernels.word.step."""
    mask = F.lit((1 << w) - 1).cast("long")
    down, up = F.when(hin < 0, F.lit(1).cast("long")).otherwise(F.lit(0).cast("long")), F.when(hin > 0, F.lit(1).cast("long")).otherwise(F.lit(0).cast("long"))
    xv = eq.bitwiseOR(vn)
    e = eq.bitwiseOR(down)
    xh = (e.bitwiseAND(vp) + vp).bitwiseXOR(vp).bitwiseOR(e).bitwiseAND(mask)
    ph = vn.bitwiseOR(F.bitwise_not(xh.bitwiseOR(vp))).bitwiseAND(mask)
    mh = vp.bitwiseAND(xh)
    top = lambda x: F.shiftright(x, w - 1).bitwiseAND(F.lit(1).cast("long")).cast("int")
    out = top(ph) - top(mh)
    ph2, mh2 = F.shiftleft(ph, 1).bitwiseOR(up), F.shiftleft(mh, 1).bitwiseOR(down)
    return mh2.bitwiseOR(F.bitwise_not(xv.bitwiseOR(ph2))).bitwiseAND(mask), ph2.bitwiseAND(xv).bitwiseAND(mask), out
