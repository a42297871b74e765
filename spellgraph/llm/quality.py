"""A quality classifier: an interpolated modified Kneser-Ney trigram model of trusted text, thresholded by quantiles per language.

Documents labelled good (and not toxic) train the model, a bounded number of each language chosen by a hash of their id (half of them at most, so that the others can set thresholds). Counts of
trigrams give all lower orders by the number of their different continuations; discounts come from the counts of counts. Joins on
hashed contexts turn the counts into a table of log probabilities, cut into shards by the hash of the last two words. Every document
is scored against each shard; what a shard adds is independent of the others, so shards need no text to be shuffled.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spellgraph.llm import batches as B
from spellgraph.session import materialize

#: Training documents of a language, about; words of the vocabulary; rows of one shard of the model.
TRAIN_DOCUMENTS, VOCABULARY, SHARD_ROWS = 1500, 20_000, 4_000_000
#: Quantile of the trusted documents' adjusted perplexity above which a document is rejected, for each language.
QUANTILE = 0.995
#: Words' worth of the language's mean that is mixed into a document's, so that short ones don't stray.
STEADY = 20
#: Cells of log-perplexity a nat in which documents are counted.
CELLS = 256
#: Labelled ids up to which their table is broadcast.
MOST_BROADCAST = 2_000_000

BITS = 20
BEGIN, END, AGAIN, RUN, FIRST_SHAPE = 0, 1, 2, 3, 4
SHAPES = 6 * 2 * 5
FIRST_WORD = FIRST_SHAPE + SHAPES


def shape(word: str) -> int:
    """Id of an unknown word's shape: kind of characters, closing mark, length."""
    core = word.rstrip(".,;:")
    if core.isalpha():
        kind = 0 if core.islower() else 1 if core[:1].isupper() and core[1:].islower() else 2 if core.isupper() else 3
    else:
        kind = 4 if core.isalnum() else 5
    return FIRST_SHAPE + (kind * 2 + (len(core) < len(word))) * 5 + min(len(core) // 4, 4)


def numbered(text: str | None, vocabulary: dict[str, int]) -> list[int]:
    """Ids of the text's words, an end last. A repetition of the word before is AGAIN, a further one RUN, which is never learnt; an
    unknown word is its shape."""
    words = (text or "").split()
    get = vocabulary.get
    out = [get(w) or shape(w) for w in words]
    for k in [k for k, (a, b) in enumerate(zip(words, words[1:]), 1) if a == b]:
        out[k] = RUN if out[k - 1] in (AGAIN, RUN) else AGAIN
    out.append(END)
    return out


def trigrams(texts: list, vocabulary: dict[str, int]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Ids u, v, w of all trigrams, two begins before each text, and the text of each."""
    docs = [numbered(t, vocabulary) for t in texts]
    n = np.array([len(d) for d in docs], np.int64)
    flat = np.fromiter((x for d in docs for x in (BEGIN, BEGIN, *d)), np.int64, int(n.sum()) + 2 * len(docs))
    owner = np.repeat(np.arange(len(docs)), n)
    at = np.arange(n.sum()) + 2 * (owner + 1)
    return flat[at - 2], flat[at - 1], flat[at], owner


def vocabulary_of(docs: DataFrame) -> dict[str, int]:
    """The most frequent words of the texts that occur twice at least, by id."""

    def count(stream):
        from collections import Counter

        for batch in stream:
            seen: Counter = Counter()
            for t in batch.column("text"):
                seen.update((t.as_py() or "").split())
            yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], ["word", "n"])

    counts = docs.select("text").mapInArrow(B.resting(count), "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).where("n > 1")
    return {r.word: FIRST_WORD + k for k, r in enumerate(counts.orderBy(F.desc("n"), "word").limit(VOCABULARY).toLocalIterator())}


def trigram_counts(docs: DataFrame, vocabulary: dict[str, int]) -> DataFrame:
    """(u, v, w, c) over the texts."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def count(stream):
        for batch in stream:
            for _, texts in B.pieces(batch):
                u, v, w, _ = trigrams(texts, shared.value)
                u, v, w = (x[w != RUN] for x in (u, v, w))
                keys, n = np.unique((u << (2 * BITS)) | (v << BITS) | w, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(n)], ["k", "c"])

    mask = (1 << BITS) - 1
    sums = docs.select("text").mapInArrow(B.resting(count), "k long, c long").groupBy("k").agg(F.sum("c").alias("c"))
    return sums.select(F.shiftright("k", 2 * BITS).alias("u"), F.shiftright("k", BITS).bitwiseAND(F.lit(mask)).alias("v"), F.col("k").bitwiseAND(F.lit(mask)).alias("w"), "c")


def discounts(counts: DataFrame) -> tuple[float, float, float]:
    """Modified discounts for counts of 1, 2, and 3 or more; 0.5, 1, 1.5 where counts of counts are missing."""
    n = counts.agg(*(F.sum((F.col("c") == k).cast("long")).alias(f"n{k}") for k in (1, 2, 3, 4))).first()
    n1, n2, n3, n4 = (x or 0 for x in n)
    if not (n1 and n2 and n3 and n4):
        return 0.5, 1.0, 1.5
    y = n1 / (n1 + 2 * n2)
    return tuple(min(max(k - (k + 1) * y * b / a, 0.0), float(k)) for k, a, b in ((1, n1, n2), (2, n2, n3), (3, n3, n4)))


def _order(counts: DataFrame, context: list[str], lower: DataFrame | None, on: list[str], floor: float) -> tuple[DataFrame, DataFrame]:
    """Interpolated probabilities p of one order, and the share g that each context leaves to the lower order (column p there)."""
    d1, d2, d3 = discounts(counts)
    discount = F.when(F.col("c") == 1, d1).when(F.col("c") == 2, d2).otherwise(d3)
    kinds = F.sum(discount)
    contexts = counts.groupBy(*context).agg(F.sum("c").alias("total"), kinds.alias("left")) if context else counts.agg(F.sum("c").alias("total"), kinds.alias("left"))
    contexts = contexts.withColumn("g", F.col("left") / F.col("total"))
    joined = counts.join(contexts, context) if context else counts.crossJoin(F.broadcast(contexts))  # one row
    below = F.lit(floor)
    if lower is not None:
        joined, below = joined.join(lower.select(*on, F.col("p").alias("below")), on), F.col("below")
    p = (F.col("c") - discount) / F.col("total") + F.col("g") * below
    return joined.select(*counts.columns[:-1], p.alias("p")), contexts


class Model:
    """Log probabilities as sorted keys with values: one unigram array, and shards that each hold additive parts of trigrams."""

    def __init__(self, vocabulary: dict[str, int], unigram: np.ndarray, shards: int):
        self.vocabulary, self.unigram, self.shards = vocabulary, unigram, shards


def _table(df: DataFrame, key, value: str) -> tuple[np.ndarray, np.ndarray]:
    t = df.select(key.alias("k"), F.col(value).cast("double").alias("x")).toArrow()
    k, x = t.column("k").to_numpy(), np.log(t.column("x").to_numpy()).astype(np.float32)
    del t
    order = np.argsort(k)
    k, x = k[order], x[order]
    del order
    B.give_back()  # the driver holds the tables of one shard, not what they were made from
    return k, x


def fit(docs: DataFrame):
    """(model, broadcasts of its shards) from the texts of docs, whose number the caller bounds."""
    spark = docs.sparkSession
    vocabulary = vocabulary_of(docs)
    size = FIRST_WORD + len(vocabulary)
    three = materialize(trigram_counts(docs, vocabulary), "trigrams")
    two = materialize(three.groupBy("v", "w").agg(F.count("*").alias("c")), "bigrams")
    one = two.groupBy("w").agg(F.count("*").alias("c"))
    p1, c1 = _order(one, [], None, [], 1.0 / size)
    p2, c2 = _order(two, ["v"], p1, ["w"], 0.0)
    p3, c3 = _order(three, ["u", "v"], p2, ["v", "w"], 0.0)
    g1 = c1.first().g
    unigram = np.full(size, np.log((1.0 if g1 is None else g1) / size), np.float32)
    k, x = _table(p1, F.col("w"), "p")
    unigram[k] = x
    pair = lambda a, b: F.shiftleft(F.col(a), BITS).bitwiseOR(F.col(b))
    triple = F.shiftleft(F.col("u"), 2 * BITS).bitwiseOR(pair("v", "w"))
    n = max(1, -(-three.count() // SHARD_ROWS))
    held = []
    for s in range(n):
        mine = (F.col("v") * 31 + F.col("w")) % n == s
        shard = {"p3": _table(p3.where(mine), triple, "p"), "p2": _table(p2.where(mine), pair("v", "w"), "p"), "g3": _table(c3, pair("u", "v"), "g"), "g2": _table(c2, F.col("v"), "g")}
        held.append(spark.sparkContext.broadcast(pickle.dumps(shard, 5)))
        del shard
        B.give_back()
    return Model(vocabulary, unigram, n), held


def _find(table: tuple[np.ndarray, np.ndarray], keys: np.ndarray, missing: float) -> tuple[np.ndarray, np.ndarray]:
    k, x = table
    if not len(k):
        return np.zeros(len(keys), bool), np.full(len(keys), missing, np.float32)
    at = np.minimum(np.searchsorted(k, keys), len(k) - 1)
    found = k[at] == keys
    return found, np.where(found, x[at], np.float32(missing))


def log_probabilities(shard: dict, unigram: np.ndarray, u: np.ndarray, v: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Natural logarithms of p(w | u, v)."""
    out = np.zeros(len(w), np.float64)
    found, p = _find(shard["p3"], (u << (2 * BITS)) | (v << BITS) | w, 0.0)
    out[found] = p[found]
    rest = np.flatnonzero(~found)
    u, v, w = u[rest], v[rest], w[rest]
    out[rest] += _find(shard["g3"], (u << BITS) | v, 0.0)[1]
    found, p = _find(shard["p2"], (v << BITS) | w, 0.0)
    out[rest[found]] += p[found]
    rest, v, w = rest[~found], v[~found], w[~found]
    out[rest] += _find(shard["g2"], v, 0.0)[1] + unigram[w]
    return out


def score(docs: DataFrame, model: Model, held: list, keep: list[str]) -> DataFrame:
    """The columns keep of docs with n_tokens and log_prob (natural); docs needs text. Nothing is shuffled."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(pickle.dumps(model, 5))
    out = docs.withColumns({"n_tokens": F.lit(0).cast("long"), "log_prob": F.lit(0.0)})
    for s, table in enumerate(held):

        def run(stream, s=s, table=table):
            m, shard = pickle.loads(shared.value), pickle.loads(table.value)
            for batch in stream:
                for part, texts in B.pieces(batch):
                    u, v, w, owner = trigrams(texts, m.vocabulary)
                    n = np.bincount(owner, minlength=len(texts))
                    if m.shards > 1:
                        mine = (v * 31 + w) % m.shards == s
                        u, v, w, owner = u[mine], v[mine], w[mine], owner[mine]
                    lp = np.bincount(owner, log_probabilities(shard, m.unigram, u, v, w), len(texts)) + part.column("log_prob").to_numpy()
                    names = [c for c in part.schema.names if c not in ("n_tokens", "log_prob") and (s < len(held) - 1 or c in keep)]
                    yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(n), pa.array(lp)], [*names, "n_tokens", "log_prob"])

        fields = [f for f in out.schema.fields if f.name not in ("n_tokens", "log_prob") and (s < len(held) - 1 or f.name in keep)]
        out = out.mapInArrow(B.resting(run), ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in fields), "n_tokens long", "log_prob double"]))
    return out


def trusted_ids(labels: DataFrame) -> DataFrame:
    """(doc_id) labelled good by any row, and toxic by none."""
    toxic = F.coalesce(F.col("toxic"), F.lit(0)) if "toxic" in labels.columns else F.lit(0)
    return labels.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.max("quality").alias("q"), F.max(toxic).alias("t")).where("q = 1 AND t = 0").select("doc_id")


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs with n_tokens, log_prob, perplexity, threshold (adjusted, of its language) and keep.

    A document is kept while the mix of its own log-perplexity and its language's mean, as STEADY words, stays below the trusted
    documents' quantile. Languages without trusted documents, null among them, take the threshold of all. Null and empty texts are
    an end alone. Without any trusted document everything is kept (null threshold). Columns with the new names are replaced.
    """
    spark = docs.sparkSession
    new = ["n_tokens", "log_prob", "perplexity", "threshold", "keep"]
    docs = docs.drop(*new)
    ids = materialize(trusted_ids(labels), "trusted")
    wanted = F.broadcast(ids) if ids.count() <= MOST_BROADCAST else ids
    trusted = docs.select("doc_id", "lang", "text").join(wanted, "doc_id", "left_semi")
    sizes = trusted.groupBy("lang").agg(F.count("*").alias("n")).withColumnRenamed("lang", "_l")
    draw = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) / float(1 << 30)
    sample = trusted.join(F.broadcast(sizes), F.col("lang").eqNullSafe(F.col("_l"))).where((draw * F.col("n") < TRAIN_DOCUMENTS) & (draw < 0.5)).select("doc_id", "text")
    sample = materialize(sample, "training")
    model, held = fit(sample)
    seen = sample.select("doc_id").withColumn("in_training", F.lit(True)).distinct()
    known = materialize(score(trusted, model, held, ["doc_id", "lang"]), "trusted-scores")
    known = known.join(F.broadcast(seen), "doc_id", "left")
    rows = known.withColumn("fresh", F.col("in_training").isNull())
    sums = rows.groupBy("lang", "fresh").agg(F.sum("n_tokens").alias("n"), F.sum("log_prob").alias("lp"), F.count("*").alias("docs"))
    sums = materialize(sums, "language-sums")
    limits = _limits(rows, sums)
    scored = score(docs, model, held, docs.columns)
    out = scored.join(F.broadcast(limits.where("NOT pooled").select(F.col("lang").alias("_l"), F.col("mean").alias("_m"), F.col("limit").alias("_t"))), F.col("lang").eqNullSafe(F.col("_l")), "left")
    out = out.crossJoin(F.broadcast(limits.where("pooled").select(F.col("mean").alias("_pm"), F.col("limit").alias("_pt"))))  # one row
    mean, limit = F.coalesce("_m", "_pm"), F.coalesce("_t", "_pt")
    adjusted = (-F.col("log_prob") + STEADY * mean) / (F.col("n_tokens") + STEADY)
    out = out.withColumns({"perplexity": F.exp(-F.col("log_prob") / F.col("n_tokens")), "threshold": F.exp(limit), "keep": F.coalesce(adjusted < limit, F.lit(True))})
    return out.select(*docs.columns, *new)


def _limits(rows: DataFrame, sums: DataFrame) -> DataFrame:
    """(lang, pooled, mean, limit): of each language and, pooled, of all. Counts in cells of log-perplexity give the quantiles, of
    the trusted documents outside the training sample; of those inside where a language has no others."""
    n_fresh = F.sum(F.when(F.col("fresh"), F.col("docs")).otherwise(0))
    by = sums.groupBy("lang").agg(n_fresh.alias("n_fresh")).select(F.col("lang").alias("_l"), (F.col("n_fresh") > 0).alias("use_fresh"))
    used = sums.join(F.broadcast(by), F.col("lang").eqNullSafe(F.col("_l"))).where(F.col("fresh") | ~F.col("use_fresh"))
    means = used.groupBy(F.col("lang").alias("_l"), F.col("fresh").alias("_f")).agg((-F.sum("lp") / F.sum("n")).alias("mean"))
    pooled = used.agg((-F.sum("lp") / F.sum("n")).alias("pooled_mean"))
    d = rows.join(F.broadcast(means), F.col("lang").eqNullSafe(F.col("_l")) & (F.col("fresh") == F.col("_f"))).crossJoin(F.broadcast(pooled))

    def quantile(frame: DataFrame, mean: str, group: list[str]) -> DataFrame:
        cell = F.floor((-F.col("log_prob") + STEADY * F.col(mean)) / (F.col("n_tokens") + STEADY) * CELLS)
        cells = frame.groupBy(*group, cell.alias("cell")).agg(F.count("*").alias("n"))
        whole = Window.partitionBy(*group)
        cells = cells.withColumn("upto", F.sum("n").over(whole.orderBy("cell"))).withColumn("all", F.sum("n").over(whole))
        cells = cells.where(F.col("upto") >= QUANTILE * F.col("all"))
        limit = ((F.min("cell") + 1) / CELLS).alias("limit")
        return cells.groupBy(*group).agg(limit) if group else cells.agg(limit)

    own = quantile(d, "mean", ["lang"]).join(means, F.col("lang").eqNullSafe(F.col("_l"))).select("lang", F.lit(False).alias("pooled"), "mean", "limit")
    every = quantile(d, "pooled_mean", []).crossJoin(F.broadcast(pooled)).select(F.lit(None).cast("string").alias("lang"), F.lit(True).alias("pooled"), F.col("pooled_mean").alias("mean"), "limit")
    return materialize(own.union(every), "limits")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op1: all documents, classified."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang", "text")
    return classify(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")).drop("text")
