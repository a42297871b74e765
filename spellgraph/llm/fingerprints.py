"""Document fingerprints by winnowing, in DataFrame functions only.

Hashes of all runs of GRAM words; in each window of WINDOW hashes the least is chosen, the rightmost of equals. Two texts that
share GRAM + WINDOW - 1 consecutive words share a chosen hash. Positions (in words) are kept with the hashes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Words of a gram (five for near duplicates), and hashes of a window.
GRAM, WINDOW = 5, 8
#: Low bits of a key that hold the position; the rest is the hash. Positions are exact below 2**22 words; beyond, a tie across
#: a multiple of that may fall to the left.
POSITION_BITS = 22
#: Documents of one range of ids in which neighbours meet, and the most such ranges.
RANGE_ROWS, MOST_RANGES = 2000, 65_536


def grams(text: Column, n: int = GRAM) -> Column:
    """Keys of all n-word runs: hash in the high bits, reversed position in the low ones. Fewer words make one run; none, nothing."""
    words = F.filter(F.split(text, r"\s+"), lambda w: w != "")
    hashed = F.transform(words, lambda w: F.xxhash64(w))
    mask = (1 << POSITION_BITS) - 1

    def keys(h: Column) -> Column:
        size = F.size(h)

        def key(i: Column) -> Column:
            run = F.xxhash64(*(F.get(h, i + k) for k in range(n)))
            return F.shiftleft(F.shiftright(run, POSITION_BITS), POSITION_BITS).bitwiseOR(F.lit(mask) - F.pmod(i, F.lit(mask + 1)))

        return F.when(size > 0, F.transform(F.sequence(F.lit(0), F.greatest(size - n, F.lit(0))), key)).otherwise(F.array().cast("array<bigint>"))

    return _let(hashed, keys)


def _let(value: Column, body) -> Column:
    """body(value) with the value computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def chosen(keys: Column, window: int = WINDOW) -> Column:
    """The keys that some window chooses, in order of position; a text of fewer hashes is one window."""

    def pick(k: Column) -> Column:
        size = F.size(k)
        least = F.transform(F.sequence(F.lit(1), F.greatest(size - window + 1, F.lit(1))), lambda i: F.array_min(F.slice(k, i, window)))
        return F.when(size > 0, F.array_distinct(least)).otherwise(F.array().cast("array<bigint>"))

    return _let(keys, pick)


def winnow(text: Column, n: int = GRAM, window: int = WINDOW) -> Column:
    """Chosen keys of the text (null as empty): array<bigint>."""
    return chosen(grams(F.coalesce(text, F.lit("")), n), window)


def hashes(keys: Column) -> Column:
    return F.array_distinct(F.transform(keys, lambda k: F.shiftright(k, POSITION_BITS)))


def positions(keys: Column) -> Column:
    """Word positions of the chosen grams."""
    mask = (1 << POSITION_BITS) - 1
    return F.transform(keys, lambda k: F.lit(mask) - k.bitwiseAND(F.lit(mask)))


def as_string(keys: Column) -> Column:
    """The chosen keys in hexadecimal, each the hash and the reversed position, by position."""
    return F.array_join(F.transform(keys, lambda k: F.hex(k)), " ")


def likeness(a: Column, b: Column) -> Column:
    """Shared hashes over all hashes of two key arrays, 1 for two empty ones."""
    both = F.size(F.array_intersect(a, b))
    every = F.size(a) + F.size(b) - both
    return F.when(every == 0, 1.0).otherwise(both.cast("double") / every)


def boundaries(ids: DataFrame) -> list[int]:
    """Largest id of each of the ranges that hold about RANGE_ROWS rows: numbers bounded by MOST_RANGES, found from ids alone."""
    stats = ids.agg(F.count("doc_id").alias("n"), F.max("doc_id").alias("top")).first()
    if not stats.n:
        return []
    parts = min(MOST_RANGES, max(1, stats.n // RANGE_ROWS))
    if parts == 1:
        return [stats.top]
    inner = ids.agg(F.percentile_approx("doc_id", [k / parts for k in range(1, parts)], 20 * parts).alias("q")).first().q
    return sorted({*inner, stats.top})


def with_next(docs: DataFrame, columns: list[str]) -> DataFrame:
    """docs (doc_id, ...) with next_<column>: that of the next row by descending doc_id, nulls last, of the first after the last.

    One shuffle by range of ids. The largest id of a range also goes to the range above it, as its end, so neighbours meet
    without a global order in one task. Rows of equal ids are ordered by a hash of their columns.
    """
    tops = boundaries(docs.select("doc_id"))
    n = max(len(tops), 1)
    powers = [1 << k for k in range(max(n.bit_length(), 1) - 1, -1, -1)]
    bounds = F.array(*(F.lit(t).cast("long") for t in tops)) if tops else F.array().cast("array<bigint>")
    # binary search for the number of bounds below the id; null ids follow the smallest
    found = F.aggregate(F.array(*map(F.lit, powers)), F.lit(0), lambda at, p: F.when((at + p <= len(tops)) & (F.get(bounds, at + p - 1) < F.col("doc_id")), at + p).otherwise(at))
    place = F.when(F.col("doc_id").isNull(), 0).otherwise(found) if tops else F.lit(0)
    d = docs.withColumn("_range", place.cast("int"))
    is_top = F.get(bounds, F.col("_range")) == F.col("doc_id") if tops else F.lit(True)
    spots = F.when(is_top, F.array(F.struct(F.col("_range").alias("r"), F.lit(False).alias("ghost")), F.struct(((F.col("_range") + 1) % n).alias("r"), F.lit(True).alias("ghost"))))
    spots = spots.otherwise(F.array(F.struct(F.col("_range").alias("r"), F.lit(False).alias("ghost"))))
    d = d.withColumn("_spot", F.explode(spots)).select(*docs.columns, F.col("_spot.r").alias("_range"), F.col("_spot.ghost").alias("_ghost"))
    return d


def _order():
    return Window.partitionBy("_range").orderBy("_ghost", F.col("doc_id").desc_nulls_last(), "_tie")


def fingerprint_neighbours(docs: DataFrame) -> DataFrame:
    """Per row of docs (doc_id, text): n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next.

    The edited text has its last half of code points replaced by as many from the start of the next document's text. Null texts
    are empty; an empty text's fingerprint is empty and is like another empty one (1) and nothing else (0); a single row is its
    own next; an empty table gives no rows.
    """
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    d = with_next(d, ["text"]).withColumn("_tie", F.xxhash64("text"))
    d = d.withColumn("next_text", F.lead("text").over(_order()))
    d = d.withColumn("keys", winnow(F.col("text")))
    d = d.withColumn("next_keys", F.lead("keys").over(_order())).where("NOT _ghost")
    d = d.withColumn("n_chars", F.char_length("text").cast("long"))
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), (F.col("n_chars") - half).cast("int")), F.substring("next_text", F.lit(1), half))
    d = d.withColumn("edited", edited)
    d = d.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "keys", winnow(F.col("edited")).alias("edited_keys"), "next_keys")
    d = d.select("*", hashes(F.col("keys")).alias("a"), hashes(F.col("edited_keys")).alias("b"), hashes(F.col("next_keys")).alias("c"))
    return d.select(
        "doc_id", "n_chars", "edited_sha256", as_string(F.col("keys")).alias("fingerprint"), as_string(F.col("edited_keys")).alias("edited_fingerprint"),
        likeness(F.col("a"), F.col("b")).alias("near_edited"), likeness(F.col("a"), F.col("c")).alias("near_next"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op8: all documents against their edited texts and their neighbours."""
    return fingerprint_neighbours(spark.read.parquet(f"{sf_dir}/documents.parquet"))
