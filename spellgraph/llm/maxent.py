"""A hashed maximum-entropy language model with a class-factored softmax.

Words are leaves of a tree of nested classes: sorted by their spelling from the end, so that like endings share classes, and cut at
every node into BRANCH parts of about equal counts. The probability of a token is the product of a softmax at each node on its way
from the root; scores add up a node's bias and weights of hashed features: the last token, the last two, and the one before the last
(skip), each together with the node. Words beyond the tree fall into classes by their ending, inside which they have smoothed relative
frequencies, so over the whole vocabulary probabilities sum to 1.

Weights are trained by distributed gradient steps that together pass once over all training documents: tasks sum gradients in numpy,
chunks of the sums meet in a shuffle, the driver applies them. Leaves and hashed rows grow with the training words up to bounds that
keep the model small enough to broadcast.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spellgraph.llm import batches as B
from spellgraph.session import materialize

#: Children of a node, classes by ending that hold the words beyond the tree, and kinds of features.
BRANCH, ENDINGS, KINDS = 4, 48, 3
#: Hashed rows of each kind: a power of two near the training words over WORDS_A_ROW, between these bounds (of their logarithms).
WORDS_A_ROW, LEAST_ROWS, MOST_ROWS = 8, 10, 18
#: Gradient steps (each on its share of the training documents), most tasks of one, rows of a gradient chunk.
STEPS, MOST_TASKS, CHUNK = 4, 2048, 4096
#: Rate, prior count and largest change of a weight in a step. A node's children are about as frequent, so the curvature of a row is
#: near its count times CURVE.
RATE, PRIOR, MOST_STEP, CURVE = 0.2, 2.0, 2.0, (BRANCH - 1) / BRANCH**2
#: Words whose counts are broadcast, the most frequent ones; counts of all others are joined by a shuffle. Those that occur at least
#: LEAST_COUNT times are leaves of the tree.
BROADCAST_WORDS, LEAST_COUNT = 200_000, 2
#: Bytes of text that are cut into tokens at once.
PIECE = 1 << 18
#: Tokens that one numpy step holds, and a quarter of the choices whose gradient is summed in single precision on its own (below 2^24,
#: so that counts are exact).
SLICE, SUMMED = 1 << 13, 1 << 18
#: Score of a child that a node doesn't have.
ABSENT = np.float32(-1e4)

NOT_SPACE = B.not_space()


def held_out(id_col: str):
    """Whether the checksum of the id holds a row out of training."""
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")), F.lit(5)) == 1


def word_counts(docs: DataFrame) -> DataFrame:
    """(word, c) over the texts of docs (column text), words lower-cased in A-Z."""

    def run(stream):
        from collections import Counter

        for batch in stream:
            seen: Counter = Counter()
            for text in batch.column("text"):
                seen.update((text.as_py() or "").encode().lower().split())
            yield pa.RecordBatch.from_arrays([pa.array(list(seen.keys()), pa.binary()), pa.array(list(seen.values()), pa.int64())], ["word", "c"])

    return docs.select("text").mapInArrow(run, "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


def _ending(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Class among ENDINGS of words by their last byte a and the byte before, b (0 if none)."""
    return (B.mix(a.astype(np.uint64) * np.uint64(257) + b) % np.uint64(ENDINGS)).astype(np.int64)


class Tree:
    """Leaves 0 to n - 1, each with its choices from the root: nodes and children node[first : first + length]."""

    def __init__(self, mass: np.ndarray):
        n, cum = len(mass), np.concatenate(([0.0], np.cumsum(mass)))
        nodes, children, bias = [], [], []
        due = [(0, n)] if n > 1 else []
        while due:
            at, to, below = np.full(n, -1, np.int32), np.zeros(n, np.int8), []
            for lo, hi in due:
                k = min(BRANCH, hi - lo)
                even = cum[lo] + (cum[hi] - cum[lo]) * np.arange(1, k) / k
                cuts = np.searchsorted(cum, even) - np.arange(k - 1)
                cuts = np.clip(np.maximum.accumulate(cuts), lo + 1, hi - k + 1) + np.arange(k - 1)  # no part is empty
                edge = np.concatenate(([lo], cuts, [hi]))
                at[lo:hi] = len(bias)
                to[lo:hi] = np.repeat(np.arange(k, dtype=np.int8), np.diff(edge))
                row = np.full(BRANCH, ABSENT, np.float32)
                row[:k] = np.log(np.diff(cum[edge]) / (cum[hi] - cum[lo]))
                bias.append(row)
                below += [(x, y) for x, y in zip(edge[:-1].tolist(), edge[1:].tolist()) if y - x > 1]
            nodes.append(at)
            children.append(to)
            due = below
        node, child = (np.array(x).reshape(len(nodes), n).T for x in (nodes, children))
        on = node >= 0
        self.length = on.sum(1)
        self.first = np.cumsum(self.length) - self.length
        self.node, self.child = node[on], child[on]
        self.bias = np.array(bias, np.float32).reshape(-1, BRANCH)


class Model:
    """Tables of bounded size that scoring and training need; passed around as one broadcast."""

    def __init__(self, words: list[tuple[bytes, int]], total: int, distinct: int, documents: int, endings: np.ndarray):
        """words: the most frequent ones with their counts; endings: per class by ending the count and number of all words."""
        joined = b" ".join(w for w, _ in words) + b" "
        ends = np.cumsum([len(w) + 1 for w, _ in words]) - 1 if words else np.zeros(0, np.int64)
        starts = np.array([e - len(w) for e, (w, _) in zip(ends.tolist(), words)], np.int64)
        hashes = B.word_hashes(joined, starts, ends) if words else np.zeros(0, np.uint64)
        counts = np.array([c for _, c in words], np.int64)
        self.total, self.distinct, self.documents = total, distinct, documents
        self.base = total + 0.5 * (distinct + 1)
        own = sorted((k for k, (_, c) in enumerate(words) if c >= LEAST_COUNT), key=lambda k: words[k][0][::-1])
        rest = endings.copy()
        if own:
            a, b = (np.array([w[-k] if len(w) >= k else 0 for w in (words[x][0] for x in own)], np.uint8) for k in (1, 2))
            kind = _ending(a, b)
            rest[:, 0] -= np.bincount(kind, counts[own], ENDINGS).astype(np.int64)
            rest[:, 1] -= np.bincount(kind, minlength=ENDINGS)
        self.class_size = rest[:, 0] + 0.5 * (rest[:, 1] + 1)
        # leaves: words of the tree, classes of other words, the end
        self.rest, self.end = len(own), len(own) + ENDINGS
        self.tree = Tree(np.concatenate((counts[own] + 0.5, self.class_size, [documents + 0.5])))
        leaf = np.full(len(words), -1, np.int64)
        leaf[own] = np.arange(len(own))
        order = np.argsort(hashes)
        self.hashes, self.counts, self.leaf = hashes[order], counts[order], leaf[order]
        # words by the lowest bits of their hashes, those of equal bits chained
        self.mask = np.uint64((1 << max(int(2 * len(words)).bit_length(), 4)) - 1)
        self.slot, self.after = np.full(int(self.mask) + 1, -1, np.int32), np.full(len(words), -1, np.int32)
        cell = (self.hashes & self.mask).astype(np.int64)
        by = np.argsort(cell, kind="stable")
        same = np.flatnonzero(cell[by][1:] == cell[by][:-1]) if len(by) else by
        self.after[by[same + 1]] = by[same]
        self.slot[cell[by]] = by
        self.bits = min(max(int(np.log2(max(total / WORDS_A_ROW, 1))), LEAST_ROWS), MOST_ROWS)
        self.weights = np.zeros((KINDS, 1 << self.bits, BRANCH), np.float32)

    def find(self, h: np.ndarray) -> np.ndarray:
        """The place of each hash among the words, -1 for others."""
        k = self.slot[(h & self.mask).astype(np.int64)]
        at = np.flatnonzero(k >= 0)
        while len(at):
            at = at[self.hashes[k[at]] != h[at]]
            k[at] = self.after[k[at]]
            at = at[k[at] >= 0]
        return k


class Tokens:
    """Tokens of some texts, an end after each: leaf, known count (or -1), word (or -1) and contexts."""

    def __init__(self, texts: list, m: Model):
        self.joined, self.starts, self.ends, owner = B.words(texts, NOT_SPACE, b"\n")
        h = B.word_hashes(self.joined, self.starts, self.ends)
        raw = np.frombuffer(self.joined, np.uint8)
        k = m.find(h)
        leaf, count = np.append(m.leaf, -1)[k], np.append(m.counts, -1)[k]
        out = np.flatnonzero(leaf < 0)
        before = np.where(self.ends[out] - self.starts[out] > 1, raw[self.ends[out] - 2], 0)
        leaf[out] = m.rest + _ending(raw[self.ends[out] - 1], before)
        # an end after the words of each text
        n = np.bincount(owner, minlength=len(texts))
        at = np.arange(len(h)) + owner
        size = len(h) + len(texts)
        self.owner = np.repeat(np.arange(len(texts)), n + 1)
        spread = lambda values, fill, kind: self._spread(values, at, size, fill, kind)
        self.word = spread(np.arange(len(h)), -1, np.int64)
        self.leaf, self.count = spread(leaf, m.end, np.int64), spread(count, m.documents, np.int64)
        # the tokens before, numbers below 16 where the text has none
        full = spread(h, 1, np.uint64)
        first = np.concatenate(([0], np.cumsum(n + 1)[:-1])) if len(texts) else np.zeros(0, np.int64)
        place = np.arange(size) - np.repeat(first, n + 1)
        one, two = (np.where(place >= d, np.concatenate((np.zeros(min(d, size), np.uint64), full[: max(size - d, 0)])), np.uint64(1 + d)) for d in (1, 2))
        self.contexts = [B.mix(one + np.uint64(11)), B.mix(one * np.uint64(31) + two + np.uint64(13)), B.mix(two + np.uint64(17))]

    @staticmethod
    def _spread(values, at, size, fill, kind):
        out = np.full(size, fill, kind)
        out[at] = values
        return out


def _folded(p: np.ndarray, join) -> np.ndarray:
    """join over the children of every row, one after the other, as a column."""
    out = join(p[:, 0], p[:, 1])
    for k in range(2, BRANCH):
        join(out, p[:, k], out=out)
    return out[:, None]


def forward(t: Tokens, m: Model):
    """Slices of the tokens' choices: (token, child, rows of each kind of feature, probabilities of all children)."""
    shift = np.uint64(64 - m.bits)
    for lo in range(0, len(t.leaf), SLICE):
        leaf = t.leaf[lo : lo + SLICE]
        n = m.tree.length[leaf]
        token = np.repeat(np.arange(lo, lo + len(leaf)), n)
        at = np.arange(len(token)) + np.repeat(m.tree.first[leaf] - (np.cumsum(n) - n), n)
        node, child = m.tree.node[at], m.tree.child[at].astype(np.int64)
        salt = (node.astype(np.uint64) + np.uint64(1)) * B.ODD
        rows = [(((c[token] ^ salt) * B.ODD) >> shift).astype(np.int64) for c in t.contexts]
        p = np.take(m.tree.bias, node, axis=0)
        for weights, r in zip(m.weights, rows):
            p += np.take(weights, r, axis=0)
        # children are folded column by column: a reduction over so short an axis costs several times as much
        p -= _folded(p, np.maximum)
        np.exp(p, out=p)
        p /= _folded(p, np.add)
        yield token, child, rows, p


def _short(x: np.ndarray) -> np.ndarray:
    """float32 numbers as their upper 16 bits, rounded."""
    return ((x.astype("<f4").view("<u4") + np.uint32(0x8000)) >> np.uint32(16)).astype("<u2")


def _long(data: np.ndarray) -> np.ndarray:
    return (data.astype("<u4") << np.uint32(16)).view("<f4")


class Sums:
    """Sums of gradients and counts by row: the first BRANCH columns of table, and the last."""

    def __init__(self, m: Model):
        rows = 1 << m.bits
        self.table = np.zeros((KINDS, rows, BRANCH + 1), np.float32)
        # sums since the last flush; two children are a complex number, so that a row is looked up half as often
        self.pairs, self.counts = np.zeros((KINDS, rows, BRANCH // 2), np.complex64), np.zeros((KINDS, rows), np.float32)
        self.size = 0

    def add(self, child: np.ndarray, rows: list[np.ndarray], p: np.ndarray) -> None:
        np.negative(p, out=p)
        p[np.arange(len(p)), child] += 1
        both, one = p.view(np.complex64), np.ones(len(p), np.float32)
        for pairs, counts, r in zip(self.pairs, self.counts, rows):
            for j in range(BRANCH // 2):
                np.add.at(pairs[:, j], r, both[:, j])
            np.add.at(counts, r, one)
        self.size += len(p)
        if self.size >= SUMMED * 4:
            self.flush()

    def flush(self) -> None:
        for j in range(BRANCH // 2):
            self.table[..., 2 * j] += self.pairs[..., j].real
            self.table[..., 2 * j + 1] += self.pairs[..., j].imag
        self.table[..., BRANCH] += self.counts
        self.pairs[:], self.counts[:] = 0, 0
        self.size = 0


def gradient(docs: DataFrame, m: Model) -> np.ndarray:
    """Sums over docs: (kind, row, gradient of each child and count)."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(pickle.dumps(m, 5))

    def run(stream):
        model = pickle.loads(shared.value)
        sums = Sums(model)
        for batch in stream:
            for _, texts in B.pieces(batch, step=PIECE):
                for _, child, rows, p in forward(Tokens(texts, model), model):
                    sums.add(child, rows, p)
        sums.flush()
        flat = sums.table.reshape(-1, BRANCH + 1)
        for k in range(0, len(flat), CHUNK):
            part = flat[k : k + CHUNK]
            seen = np.flatnonzero(part[:, BRANCH])
            if len(seen):
                yield pa.RecordBatch.from_arrays([pa.array([k // CHUNK], pa.int32()), pa.array([seen.astype("<u2").tobytes()], pa.binary()), pa.array([_short(part[seen]).tobytes()], pa.binary())], ["chunk", "rows", "sums"])

    def add(stream):
        sums: dict[int, np.ndarray] = {}
        for batch in stream:
            for k, seen, data in zip(batch.column("chunk").to_pylist(), batch.column("rows"), batch.column("sums")):
                into = sums.setdefault(k, np.zeros((CHUNK, BRANCH + 1)))
                into[np.frombuffer(seen.as_buffer(), "<u2")] += _long(np.frombuffer(data.as_buffer(), "<u2")).reshape(-1, BRANCH + 1)
        for k, x in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([x.astype("<f4").tobytes()], pa.binary())], ["chunk", "sums"])

    # a step has one in STEPS documents of every partition: as many partitions make a task, so that fewer partial sums travel
    texts = docs.select("text")
    tasks = max(1, min(MOST_TASKS, -(-texts.rdd.getNumPartitions() // STEPS)))
    parts = texts.coalesce(tasks).mapInArrow(run, "chunk int, rows binary, sums binary")
    total = np.zeros((KINDS << m.bits, BRANCH + 1), np.float32)
    for row in parts.repartition("chunk").mapInArrow(add, "chunk int, sums binary").toLocalIterator():
        into = total[row.chunk * CHUNK : (row.chunk + 1) * CHUNK]
        into[:] = np.frombuffer(row.sums, "<f4").reshape(-1, BRANCH + 1)[: len(into)]
    shared.destroy()
    return total.reshape(KINDS, -1, BRANCH + 1)


def step(m: Model, sums: np.ndarray) -> None:
    g, n = sums[..., :BRANCH], sums[..., BRANCH:]
    m.weights += np.clip(RATE * g / (n * CURVE + PRIOR), -MOST_STEP, MOST_STEP)


def frequent(counts: DataFrame) -> list[tuple[bytes, int]]:
    """The words of the highest classes of counts (eighths of a power of two), as many whole classes as hold at most BROADCAST_WORDS."""
    level = F.floor(F.log2("c") * 8).cast("int")
    sizes = counts.groupBy(level.alias("level")).count().orderBy(F.desc("level")).collect()
    held, least = 0, None
    for r in sizes:
        held += r["count"]
        if held > BROADCAST_WORDS:
            break
        least = r.level
    if least is None:
        return []
    found = counts.where(level >= least).toArrow()
    return sorted(zip(found.column("word").to_pylist(), found.column("c").to_pylist()), key=lambda x: (-x[1], x[0]))


def fit(training: DataFrame, counts: DataFrame) -> Model:
    """The model of the training documents (column text) with their word counts (word, c)."""
    documents = training.count()
    sums = counts.agg(F.sum("c"), F.count("*")).first()
    words = frequent(counts)

    def classes(stream):
        for batch in stream:
            found = batch.column("word").to_pylist()
            a = np.array([w[-1] for w in found], np.uint8)
            b = np.array([w[-2] if len(w) > 1 else 0 for w in found], np.uint8)
            k = _ending(a, b)
            n = np.bincount(k, batch.column("c").to_numpy(), ENDINGS).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(ENDINGS)), pa.array(n), pa.array(np.bincount(k, minlength=ENDINGS))], ["k", "n", "v"])

    endings = np.zeros((ENDINGS, 2), np.int64)
    for r in counts.mapInArrow(classes, "k long, n long, v long").groupBy("k").agg(F.sum("n").alias("n"), F.sum("v").alias("v")).collect():
        endings[r.k] = r.n, r.v
    # the end is a token of its own
    m = Model(words, (sums[0] or 0) + documents, sums[1] + (documents > 0), documents, endings)
    if not documents:
        return m
    for k in range(STEPS):
        step(m, gradient(training.where(F.pmod(F.xxhash64("text", "doc_id"), F.lit(STEPS)) == k), m))
    return m


SCORED = "doc_id long, held_out boolean, uid long, n_tokens long, n_known long, base_score double, score double, rest array<struct<word: binary, n: long>>"


def score(docs: DataFrame, m: Model) -> DataFrame:
    """Per row of docs (doc_id, text, held_out): sums over the end and the broadcast words, and the other words with their numbers."""
    shared = docs.sparkSession.sparkContext.broadcast(pickle.dumps(m, 5))
    rest_type = pa.list_(pa.struct([("word", pa.binary()), ("n", pa.int64())]))

    def run(stream):
        from collections import Counter

        from pyspark import TaskContext

        model, uid = pickle.loads(shared.value), TaskContext.get().partitionId() << 33
        for batch in stream:
            for part, texts in B.pieces(batch, step=PIECE):
                t = Tokens(texts, model)
                lp = np.zeros(len(t.leaf))
                for token, child, _, p in forward(t, model):
                    lp += np.bincount(token, np.log10(np.maximum(p[np.arange(len(p)), child], 1e-30, dtype=np.float64)), len(lp))
                tail = (t.leaf >= model.rest) & (t.leaf < model.end)
                lp[tail] -= np.log10(model.class_size[t.leaf[tail] - model.rest])
                known = t.count >= 0
                base = np.where(known, np.log10(np.maximum(t.count, 0) + 0.5), 0.0) - np.log10(model.base)
                lp[tail & known] += np.log10(t.count[tail & known] + 0.5)
                sums = lambda v, owner=t.owner, k=len(texts): np.bincount(owner, v, k)
                others: list[Counter] = [Counter() for _ in texts]
                for k, w in zip(t.owner[~known].tolist(), t.word[~known].tolist()):
                    others[k][t.joined[t.starts[w] : t.ends[w]]] += 1
                rest = [[{"word": w, "n": n} for w, n in o.items()] for o in others]
                n_known = sums(known & (t.count > 0))
                columns = [pa.array(np.arange(uid, uid + len(texts))), pa.array(np.bincount(t.owner, minlength=len(texts))), pa.array(n_known.astype(np.int64)), pa.array(sums(base)), pa.array(sums(lp)), pa.array(rest, rest_type)]
                uid += len(texts)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held_out"), *columns], ["doc_id", "held_out", "uid", "n_tokens", "n_known", "base_score", "score", "rest"])

    return docs.select("doc_id", "held_out", "text").mapInArrow(run, SCORED)


def score_all(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row of docs: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score (log10).

    Trains on the rows whose id's checksum doesn't hold them out. Null and empty texts are an end alone; rows without an id are
    trained on; repeated rows count each time; without training rows every token is unknown and the weights are 0.
    """
    spark = docs.sparkSession
    d = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text")).withColumn("held_out", held_out("doc_id"))
    training = d.where("NOT held_out")
    counts = materialize(word_counts(training), "word-counts")
    m = fit(training, counts)
    scored = materialize(score(d, m), "lm-scores")
    words = scored.select("uid", F.explode("rest").alias("r")).select("uid", "r.word", "r.n")
    c = F.coalesce(F.col("c"), F.lit(0))
    found = words.join(counts, "word", "left").groupBy("uid").agg(F.sum(F.col("n") * F.log10(c + 0.5)).alias("more"), F.sum(F.when(c > 0, F.col("n")).otherwise(0)).alias("more_known"))
    out = scored.drop("rest").join(found, "uid", "left")
    more = F.coalesce("more", F.lit(0.0))
    return out.select(
        "doc_id", "held_out", "n_tokens", (F.col("n_known") + F.coalesce("more_known", F.lit(0))).alias("n_known"), F.lit(m.total).cast("long").alias("train_tokens"),
        (F.col("base_score") + more).alias("base_score"), (F.col("score") + more).alias("score"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op4: all documents."""
    return score_all(spark.read.parquet(f"{sf_dir}/documents.parquet"))
