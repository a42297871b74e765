"""Benchmark decontamination by multi-pattern search with block shifts.

Patterns are windows of words, texts are streams of word hashes. For patterns of one length m, a table gives for the hash of
each two-word block inside them how far the block is from the pattern's end; a block in no pattern lets the search jump
m - 1 words. Where the shift is 0 the block's hash picks a bucket of patterns, and the words themselves are compared. All
texts of a piece advance together, one cursor for each stretch of words.
"""

from __future__ import annotations

import hashlib
import pickle
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spellgraph.llm import batches as B

#: Words of a window.
WINDOW = 10
#: Items that one broadcast holds at most; a larger benchmark is searched in blocks of so many.
ITEMS_A_BLOCK = 20_000
#: Words of one cursor's stretch.
STRETCH = 256
SEP = b" "


@dataclass
class Patterns:
    """Search tables of the windows of one length."""

    length: int
    shift_keys: np.ndarray  # sorted hashes of all blocks inside patterns
    shifts: np.ndarray
    buckets: dict[int, list[tuple[tuple[bytes, ...], tuple[int, ...]]]]  # hash of the last block -> patterns and their items
    last: int = field(default=2)


def item_words(texts: list) -> list[list[bytes]]:
    joined, starts, ends, owner = B.words(texts, B.alphanumeric(), SEP)
    out: list[list[bytes]] = [[] for _ in texts]
    for s, e, o in zip(starts.tolist(), ends.tolist(), owner.tolist()):
        out[o].append(joined[s:e])
    return out


def _hash(word: bytes) -> int:
    joined = word + SEP
    return int(B.word_hashes(joined, np.array([0]), np.array([len(word)]))[0])


def _blocks(hashes: np.ndarray, size: int) -> np.ndarray:
    return B.gram_hashes(hashes, size)


def compile_patterns(items: list[tuple[int, str | None]], window: int = WINDOW) -> list[Patterns]:
    """Tables for each length of window in the items: an item of fewer words is one window, an item without words none."""
    by_length: dict[int, dict[tuple[bytes, ...], set[int]]] = {}
    for index, words in enumerate(item_words([t for _, t in items])):
        for k in range(max(len(words) - window + 1, 1) if words else 0):
            w = tuple(words[k : k + window])
            by_length.setdefault(len(w), {}).setdefault(w, set()).add(index)
    out = []
    known: dict[bytes, int] = {}
    for length, patterns in sorted(by_length.items()):
        size = min(2, length)
        least: dict[int, int] = {}
        buckets: dict[int, list] = {}
        for words, owners in patterns.items():
            for w in words:
                if w not in known:
                    known[w] = _hash(w)
            blocks = _blocks(np.array([known[w] for w in words], np.uint64), size).tolist()
            for k, b in enumerate(blocks):
                least[b] = min(least.get(b, length), len(blocks) - 1 - k)
            buckets.setdefault(blocks[-1], []).append((words, tuple(sorted(owners))))
        keys = np.array(sorted(least), np.uint64)
        out.append(Patterns(length, keys, np.array([least[k] for k in keys.tolist()], np.int64), buckets, size))
    return out


def search(p: Patterns, joined: bytes, starts: np.ndarray, ends: np.ndarray, owner: np.ndarray, hashes: np.ndarray):
    """Confirmed occurrences (first word, items) of the patterns, inside one text each."""
    n = len(hashes)
    if n < p.length or not len(p.shift_keys):
        return
    blocks = _blocks(hashes, p.last)
    gap = p.length - p.last  # words of a pattern before its last block
    far = gap + 1  # jump over a block that no pattern has
    at = np.arange(0, n - p.length + 1, STRETCH)
    stop = np.minimum(at + STRETCH, n - p.length + 1)
    while len(at):
        b = blocks[at + gap]
        k = np.searchsorted(p.shift_keys, b)
        k[k == len(p.shift_keys)] = 0
        jump = np.where(p.shift_keys[k] == b, p.shifts[k], far)
        for i in np.flatnonzero(jump == 0).tolist():
            first = int(at[i])
            if owner[first] == owner[first + p.length - 1]:
                found = tuple(joined[s:e] for s, e in zip(starts[first : first + p.length].tolist(), ends[first : first + p.length].tolist()))
                for words, items in p.buckets[int(b[i])]:
                    if words == found:
                        yield first, items
        at = at + np.maximum(jump, 1)
        on = at < stop
        at, stop = at[on], stop[on]


def _blocks_of_items(benchmark: DataFrame, size: int):
    """The benchmark's items in order, so many at a time; the driver holds one block."""
    held = []
    for row in benchmark.select(F.col("item_id").cast("string").alias("i"), F.col("text")).distinct().toLocalIterator():
        held.append((row.i, row.text))
        if len(held) == size:
            yield held
            held = []
    if held:
        yield held


FIELDS = [("n_words", pa.int64(), "long"), ("n_hit", pa.int64(), "long"), ("n_items", pa.int64(), "long"), ("items_sha256", pa.string(), "string"), ("contaminated", pa.bool_(), "boolean")]


def decontaminate(docs: DataFrame, benchmark: DataFrame, text: str = "text", window: int = WINDOW) -> DataFrame:
    """docs with n_words, n_hit (words inside an occurrence of a window), n_items, items_sha256 and contaminated.

    Null or wordless texts have no words and are clean; wordless or null items match nothing; repeated items count once by id;
    an empty benchmark leaves all clean; columns of docs with the new names are replaced. Documents aren't shuffled; tables of
    ITEMS_A_BLOCK items at most are broadcast, each loaded only while it is searched.
    """
    spark = docs.sparkSession
    docs = docs.drop(*(f for f, _, _ in FIELDS))
    tables = []
    for held in _blocks_of_items(benchmark, ITEMS_A_BLOCK):
        ids = [i for i, _ in held]
        tables.append(spark.sparkContext.broadcast(pickle.dumps((ids, compile_patterns(held, window)), 5)))

    def run(stream):
        loaded = [pickle.loads(tables[0].value)] if len(tables) == 1 else None
        for batch in stream:
            for part, texts in B.pieces(batch, text):
                joined, starts, ends, owner = B.words(texts, B.alphanumeric(), SEP)
                hashes = B.word_hashes(joined, starts, ends)
                cover = np.zeros(len(hashes) + 1, np.int32)
                found: dict[int, set[str]] = {}
                for ids, patterns in loaded or (pickle.loads(t.value) for t in tables):
                    for p in patterns:
                        for first, items in search(p, joined, starts, ends, owner, hashes):
                            cover[first] += 1
                            cover[first + p.length] -= 1
                            found.setdefault(int(owner[first]), set()).update(ids[i] for i in items)
                hit = np.cumsum(cover[:-1]) > 0
                n_words = np.bincount(owner, minlength=len(texts))
                n_hit = np.bincount(owner[hit], minlength=len(texts))
                names = [",".join(sorted(x for x in found.get(k, ()) if x is not None)) for k in range(len(texts))]
                columns = [n_words, n_hit, [len(found.get(k, ())) for k in range(len(texts))], [hashlib.sha256(x.encode()).hexdigest() for x in names], n_hit > 0]
                yield pa.RecordBatch.from_arrays([*part.columns, *(pa.array(c, t) for c, (_, t, _) in zip(columns, FIELDS))], [*part.schema.names, *(f for f, _, _ in FIELDS)])

    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields), *(f"{n} {s}" for n, _, s in FIELDS)])
    return docs.mapInArrow(B.resting(run), schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op6: every document searched for every benchmark window."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).drop("text")


SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM documents
), b AS (
  SELECT item_id::VARCHAR AS item_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM benchmark
), p AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS n, unnest(list_transform(range(1, greatest(len(w) - 9, 1) + 1), lambda i: array_to_string(w[i:i + least(10, len(w)) - 1], ' '))) AS g
  FROM b WHERE len(w) > 0
), lengths AS (
  SELECT DISTINCT n FROM p
), g AS (
  SELECT r, lengths.n, unnest(range(1, len(w) - lengths.n + 2)) AS i, unnest(list_transform(range(1, len(w) - lengths.n + 2), lambda i: array_to_string(w[i:i + lengths.n - 1], ' '))) AS g
  FROM d, lengths WHERE len(w) >= lengths.n
), h AS (
  SELECT g.r, g.i, g.n, p.item_id FROM g JOIN p ON p.g = g.g AND p.n = g.n
), hits AS (
  SELECT r, count(DISTINCT k) AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS k FROM (SELECT DISTINCT r, i, n FROM h)) GROUP BY r
), items AS (
  SELECT r, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT r, item_id FROM h) GROUP BY r
)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hits USING (r) LEFT JOIN items USING (r)
"""
