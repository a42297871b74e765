"""Exact Jaccard join of word-shingle sets and its components, using relations between sets to skip work.

Equal sets become one class. Sets are indexed under the first shingles of a fixed global order (frequent ones last), few enough
that similar sets must meet there. Two skips follow. Answers: sets that share a smallest shingle are verified first, against one
set of their list; whatever is linked there has its component from the similar set's answers, so pairs inside a component are
never formed. Index: a list is read in blocks of equal size and position, and a block whose bound can't reach the required
overlap is passed over whole. What remains passes parity sketches, which only drop pairs that can't be similar, and is verified on
whole sets.

Components need only some links. The join itself (near_links) then compares all classes of a component: they are dealt to blocks,
and each pair of blocks counts the shared elements of all its sets at once, so a set travels once a block instead of once a pair.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spellgraph.llm import batches as B
from spellgraph.operators.components import components
from spellgraph.session import delete, materialize

#: One in so many documents (more of a corpus of fewer than SMALL times that) has its shingles counted to find frequent ones, so that
#: lists of the others stay as short however large the corpus; this steers the order only, never what is found.
ORDER_STEP, SMALL, FREQUENT_IN_SAMPLE, MOST_FREQUENT = 10, 5000, 3, 1_000_000
#: Smallest shingles by which sets are first brought together.
KEYS = 4
#: Edges of one set that are verified together.
GROUP = 500
#: Classes of one block of a component, and columns of the matrices that count what two blocks share.
BLOCK, COLUMNS = 256, 4096
#: Bytes of a parity sketch.
SKETCH = 256
#: Ids up to which a filter on them is broadcast.
MOST_BROADCAST = 1_000_000
#: Rows of a list from which it is compared by its minority instead of by rows.
LONG_LIST = 48

ALNUM, NOT_SPACE = B.alphanumeric(), B.not_space()


def shingle_sets(texts: list, n: int) -> list[np.ndarray]:
    """The sorted distinct n-word shingle hashes of each text; the whole sequence where it has fewer words."""
    joined, starts, ends, owner = B.words(texts, NOT_SPACE, b"\n")
    h = B.word_hashes(joined, starts, ends)
    grams = B.gram_hashes(h, n)
    bounds = np.searchsorted(owner, np.arange(len(texts) + 1))
    out = []
    for lo, hi in zip(bounds[:-1].tolist(), bounds[1:].tolist()):
        if hi - lo >= n:
            out.append(np.unique(grams[lo : hi - n + 1]))
        else:
            out.append(B.gram_hashes(h[lo:hi], hi - lo) if hi > lo else np.zeros(0, np.uint64))
    return out


def _map_sets(docs: DataFrame, n: int, row, schema: str, fields: list[tuple[str, pa.DataType]]) -> DataFrame:
    """mapInArrow over (doc_id, text): row(doc_id, set) gives a tuple or None."""

    def run(stream):
        for batch in stream:
            for part, texts in B.pieces(batch):
                rows = [r for d, s in zip(part.column("doc_id").to_pylist(), shingle_sets(texts, n)) if (r := row(d, s)) is not None]
                columns = list(zip(*rows)) if rows else [[] for _ in fields]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(columns, fields)], [f for f, _ in fields])

    return docs.mapInArrow(B.resting(run), schema)


def frequent(docs: DataFrame, n: int) -> np.ndarray:
    """Sorted shingle hashes that are frequent in a sample of the documents; at most MOST_FREQUENT."""
    step = max(1, min(ORDER_STEP, docs.count() // SMALL))
    some = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(step)) == 0)
    tokens = _map_sets(some, n, lambda d, s: (s.view(np.int64),), "s array<long>", [("s", pa.list_(pa.int64()))])
    counts = tokens.select(F.explode("s").alias("t")).groupBy("t").count().where(F.col("count") >= FREQUENT_IN_SAMPLE)
    rows = counts.orderBy(F.desc("count"), "t").limit(MOST_FREQUENT).select("t").toArrow().column("t")
    return np.sort(rows.to_numpy().view(np.uint64))


def records(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """Per row: doc_id, n, digest of its set, first tokens in the global order (8 bytes each), and its smallest hashes."""
    common = docs.sparkSession.sparkContext.broadcast(frequent(docs, n))

    def row(doc_id, s):
        if not len(s):
            return doc_id, 0, None, None, None, None
        hot = common.value
        k = np.searchsorted(hot, s)
        is_hot = hot[np.minimum(k, len(hot) - 1)] == s if len(hot) else np.zeros(len(s), bool)
        size = len(s)
        prefix = size - -(-percent * size // 100) + 1
        first = np.concatenate((s[~is_hot][:prefix], s[is_hot]))[:prefix]
        odd = np.bincount((s >> np.uint64(7)) % np.uint64(8 * SKETCH), minlength=8 * SKETCH) & 1
        return doc_id, size, hashlib.blake2b(s.tobytes(), digest_size=16).digest(), first.tobytes(), s[:KEYS].view(np.int64), np.packbits(odd.astype(bool)).tobytes()

    schema = "doc_id long, n int, digest binary, first binary, keys array<long>, sketch binary"
    fields = [("doc_id", pa.int64()), ("n", pa.int32()), ("digest", pa.binary()), ("first", pa.binary()), ("keys", pa.list_(pa.int64())), ("sketch", pa.binary())]
    return _map_sets(docs, n, row, schema, fields)


def near_enough(pairs: DataFrame, found: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that their sets' parity sketches allow. Each element that only one set has turns one bit, so sketches that
    differ in more bits than similar sets differ in elements rule a pair out for certain."""
    sketches = found.where("n > 0 AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.collect_set(F.struct("n", "sketch")).alias("k"))
    both = pairs.join(sketches.select(F.col("doc_id").alias("a"), F.col("k").alias("x")), "a").join(sketches.select(F.col("doc_id").alias("b"), F.col("k").alias("y")), "b")

    def run(stream):
        for batch in stream:
            keep = []
            for x, y in zip(batch.column("x").to_pylist(), batch.column("y").to_pylist()):
                ok = False
                for p in x:
                    for q in y:
                        differ = (int.from_bytes(p["sketch"]) ^ int.from_bytes(q["sketch"])).bit_count()
                        # |x - y| both ways is at most (100 - percent) / (100 + percent) of |x| + |y|
                        ok |= differ * (100 + percent) <= (100 - percent) * (p["n"] + q["n"])
                keep.append(ok)
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.select("a", "b", "x", "y").mapInArrow(B.resting(run), "a long, b long")


def verified(edges: DataFrame, docs: DataFrame, n: int, percent: int) -> DataFrame:
    """Those of the edges (a, b) whose documents' sets reach the similarity.

    Sets of the b side go once to their a, whose set goes to each of its groups of at most GROUP edges; no set is in memory beside
    the one that it is compared with.
    """
    edges = materialize(edges, "pairs")
    groups = edges.groupBy("a").agg(F.ceil(F.count("*") / GROUP).cast("int").alias("k"))
    role = lambda a, salt, head: F.struct(F.col("a").alias("a"), salt.cast("int").alias("salt"), F.lit(head).alias("head"))
    from_b = edges.join(groups, "a").select(F.col("b").alias("doc_id"), role("a", F.pmod(F.xxhash64("b"), F.col("k")), False).alias("r"))
    from_a = groups.select(F.col("a").alias("doc_id"), "a", F.explode(F.sequence(F.lit(0), F.col("k") - 1)).alias("salt")).select("doc_id", role("a", F.col("salt"), True).alias("r"))
    roles = materialize(from_b.union(from_a).groupBy("doc_id").agg(F.collect_list("r").alias("roles")), "roles")
    wanted = F.broadcast(roles) if edges.count() <= MOST_BROADCAST else roles

    def sets(stream):
        for batch in stream:
            for part, texts in B.pieces(batch):
                rows = [(r["a"], r["salt"], not r["head"], d, s.tobytes()) for d, roles, s in zip(part.column("doc_id").to_pylist(), part.column("roles").to_pylist(), shingle_sets(texts, n)) for r in roles]
                columns = list(zip(*rows)) if rows else [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.bool_(), pa.int64(), pa.binary()))], ["a", "salt", "other", "b", "s"])

    def compare(stream):
        key, heads = None, []
        for batch in stream:
            out = []
            for a, salt, other, b, s in _rows(batch):
                y = np.frombuffer(s.as_buffer(), np.uint64)
                if (a, salt) != key:
                    key, heads = (a, salt), []
                if not other:
                    heads.append(y.copy())
                    continue
                for x in heads:
                    same = len(np.intersect1d(x, y, assume_unique=True))
                    if 100 * same >= percent * (len(x) + len(y) - same):
                        out.append((a, b))
                        break
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], ["a", "b"])

    rows = docs.join(wanted, "doc_id").mapInArrow(B.resting(sets), "a long, salt int, other boolean, b long, s binary")
    links = rows.repartition("a", "salt").sortWithinPartitions("a", "salt", "other").mapInArrow(B.resting(compare), "a long, b long")
    found = materialize(links.distinct(), "links")
    delete(docs.sparkSession, edges)
    delete(docs.sparkSession, roles)
    return found


def _rows(batch: pa.RecordBatch):
    return zip(*(batch.column(c).to_pylist() for c in ("a", "salt", "other", "b")), batch.column("s"))


def list_pairs(token: np.ndarray, size: np.ndarray, pos: np.ndarray, comp: np.ndarray, ids: np.ndarray, percent: int) -> np.ndarray:
    """Candidate pairs (a, b) from index lists: rows of one token whose sizes and positions allow the similarity and whose
    components differ."""
    order = np.lexsort((pos, size, token))
    token, size, pos, comp, ids = token[order], size[order], pos[order], comp[order], ids[order]
    left = size - pos  # elements from this position on
    starts = np.flatnonzero(np.concatenate(([True], token[1:] != token[:-1]))) if len(token) else np.zeros(0, np.int64)
    lengths = np.diff(np.append(starts, len(token)))
    mixed = np.minimum.reduceat(comp, starts) != np.maximum.reduceat(comp, starts) if len(starts) else np.zeros(0, bool)
    short, long = mixed & (lengths <= LONG_LIST), mixed & (lengths > LONG_LIST)
    out = []

    def keep(i, j):
        required = -(-percent * (size[i] + size[j]) // (100 + percent))
        ok = (np.minimum(left[i], left[j]) >= required) & (comp[i] != comp[j])
        if ok.any():
            a, b = ids[i[ok]], ids[j[ok]]
            out.append(np.unique(np.stack((np.minimum(a, b), np.maximum(a, b)), 1), axis=0))

    i = np.flatnonzero(np.repeat(short, lengths))
    ends = np.repeat(starts + lengths, lengths)
    d = 1
    while len(i):
        i = i[i + d < ends[i]]
        i = i[100 * size[i] >= percent * size[i + d]]  # sizes ascend, so larger distances fail too
        keep(i, i + d)
        d += 1
    for g in np.flatnonzero(long).tolist():
        lo, hi = int(starts[g]), int(starts[g] + lengths[g])
        own = comp[lo:hi]
        names, counts = np.unique(own, return_counts=True)
        minor = np.flatnonzero(own != names[counts.argmax()])
        # blocks of equal size and position
        edge = np.concatenate(([0], np.flatnonzero((size[lo + 1 : hi] != size[lo : hi - 1]) | (pos[lo + 1 : hi] != pos[lo : hi - 1])) + 1, [hi - lo]))
        b_size, b_left = size[lo + edge[:-1]], left[lo + edge[:-1]]
        widths = np.diff(edge)
        for m in minor.tolist():
            s, rest = size[lo + m], left[lo + m]
            required = -(-percent * (b_size + s) // (100 + percent))
            fits = (np.minimum(b_left, rest) >= required) & (100 * np.minimum(b_size, s) >= percent * np.maximum(b_size, s))
            others = lo + np.flatnonzero(np.repeat(fits, widths))
            keep(np.full(len(others), lo + m), others)
    return np.unique(np.concatenate(out), axis=0) if out else np.zeros((0, 2), np.int64)


def candidates(found: DataFrame, known: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of class representatives of different components that meet in an index list and may reach the similarity."""
    classes = found.where("n > 0 AND doc_id IS NOT NULL").groupBy("digest").agg(F.min(F.struct("doc_id", "n", "first")).alias("r")).select("r.*")
    classes = classes.join(known.select(F.col("node").alias("doc_id"), "component"), "doc_id", "left")
    classes = classes.select("doc_id", "n", "first", F.coalesce("component", "doc_id").alias("component"))

    def spread(stream):
        for batch in stream:
            for lo in range(0, len(batch), 1000):
                part = batch.slice(lo, 1000)
                tokens = [np.frombuffer(x, np.int64) for x in part.column("first").to_pylist()]
                k = np.array([len(t) for t in tokens])
                each = lambda c, k=k, part=part: np.repeat(part.column(c).to_numpy(), k)
                at = np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(tokens)), pa.array(each("doc_id")), pa.array(each("component")), pa.array(each("n")), pa.array(at.astype(np.int32))], ["token", "doc_id", "component", "n", "pos"])

    entries = classes.mapInArrow(B.resting(spread), "token long, doc_id long, component long, n int, pos int")

    def meet(stream):
        names, held = ["token", "n", "pos", "component", "doc_id"], None
        for batch in stream:
            rows = [batch.column(c).to_numpy().astype(np.int64) for c in names]
            if held is not None:
                rows = [np.concatenate(x) for x in zip(held, rows)]
            full = int(np.searchsorted(rows[0], rows[0][-1])) if len(rows[0]) else 0  # the last token may go on
            held = [x[full:] for x in rows]
            pairs = list_pairs(*(x[:full] for x in rows), percent)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["a", "b"])
        if held is not None:
            pairs = list_pairs(*held, percent)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["a", "b"])

    return entries.repartition("token").sortWithinPartitions("token").mapInArrow(B.resting(meet), "a long, b long").distinct()


def near_components(docs: DataFrame, n: int = 5, percent: int = 80, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row of docs: doc_id, n_shingles, component_id (smallest id reachable by links, its own included).

    Texts without words (null and empty ones also) have empty sets and no links. Rows with equal ids are one document, linked
    where any of its rows is. Rows without an id keep a null component and link with nothing. Other columns aren't read.
    """
    found, ends = _linked(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text")), n, percent)
    named = found.select("doc_id", F.col("n").cast("long").alias("n_shingles")).join(ends.withColumnRenamed("node", "doc_id"), "doc_id", "left")
    return named.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"))


def _linked(d: DataFrame, n: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """The records of d (doc_id, text), and the component of each document that isn't its smallest id."""
    spark = d.sparkSession
    found = materialize(records(d, n, percent), "sets")
    digests = found.where("n > 0 AND doc_id IS NOT NULL")
    heads = digests.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.min("keys").alias("keys"))
    keyed = heads.select("rep", F.explode("keys").alias("key"))
    stars = keyed.groupBy("key").agg(F.min("rep").alias("head"), F.count("*").alias("k")).where("k > 1").select("key", "head")
    first = keyed.join(stars, "key").where("rep <> head").select(F.col("head").alias("a"), F.col("rep").alias("b")).distinct()
    first = verified(near_enough(first, found, percent), d, n, percent)
    known = materialize(components(first), "known")
    rest = verified(near_enough(candidates(found, known, percent), found, percent), d, n, percent)
    same = digests.join(heads.select("digest", "rep"), "digest").where("doc_id <> rep").select(F.col("rep").alias("a"), F.col("doc_id").alias("b"))
    ends = components(known.where("node <> component").select(F.col("component").alias("a"), F.col("node").alias("b")).union(rest).union(same))
    ends = materialize(ends.where("node <> component"), "components")
    return found, ends


def shared_counts(x: list[np.ndarray], y: list[np.ndarray]) -> np.ndarray:
    """How many elements each set of x shares with each set of y."""
    both = [*x, *y]
    lengths = [len(s) for s in both]
    names, column = np.unique(np.concatenate(both), return_inverse=True)
    row, left = np.repeat(np.arange(len(both)), lengths), sum(lengths[: len(x)])
    met = np.bincount(column[:left], minlength=len(names)).astype(bool) & np.bincount(column[left:], minlength=len(names)).astype(bool)
    column = np.where(met, np.cumsum(met) - 1, -1)[column]
    order = np.argsort(column, kind="stable")
    column, row = column[order], row[order]
    out = np.zeros((len(x), len(y)), np.int64)
    for lo in range(0, int(met.sum()), COLUMNS):
        part = slice(*np.searchsorted(column, (lo, lo + COLUMNS)))
        m = np.zeros((len(both), COLUMNS), np.float32)
        m[row[part], column[part] - lo] = 1
        out += (m[: len(x)] @ m[len(x) :].T).astype(np.int64)  # at most COLUMNS, exact
    return out


def near_links(docs: DataFrame, n: int = 5, percent: int = 80, id_col: str = "doc_id", text: str = "text") -> tuple[DataFrame, DataFrame]:
    """The whole join as (members, pairs), no link left out.

    members, per row of docs: doc_id, n_shingles, set_id (hex digest of the row's set), same_as (smallest id with an equal set) and
    n_links (other documents linked, those with equal sets included). pairs, once for each two different sets that reach the
    similarity: set_a < set_b, the same_as of both as a and b, and n_shared elements.

    Empty sets have a null set_id, same_as of their own and no links. Rows with equal ids are one document, linked where any of
    its rows is, and counted once. Rows without an id have a null same_as and no links.
    """
    d = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text"))
    found, ends = _linked(d, n, percent)
    members = found.where("n > 0 AND doc_id IS NOT NULL").select("doc_id", "digest").distinct()
    heads = materialize(members.groupBy("digest").agg(F.min("doc_id").alias("rep")), "classes")
    placed = heads.join(ends.select(F.col("node").alias("rep"), "component"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    blocks = placed.groupBy("component").agg(F.count("*").alias("m")).where("m > 1").select("component", F.ceil(F.col("m") / BLOCK).cast("int").alias("k"))
    role = F.struct("digest", "component", "k", F.pmod(F.xxhash64("digest"), F.col("k")).cast("int").alias("block"))
    roles = placed.join(blocks, "component").groupBy(F.col("rep").alias("doc_id")).agg(F.collect_list(role).alias("roles"))
    roles = materialize(roles, "roles")
    wanted = F.broadcast(roles) if roles.count() <= MOST_BROADCAST else roles
    names = ["component", "low", "high", "block", "digest", "s"]
    types = [pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary()]

    def sets(stream):
        for batch in stream:
            for part, texts in B.pieces(batch):
                rows, held = [], 0
                for roles, s in zip(part.column("roles").to_pylist(), shingle_sets(texts, n)):
                    data = s.tobytes()
                    digest = hashlib.blake2b(data, digest_size=16).digest()
                    for r in roles:
                        for other in range(r["k"]) if r["digest"] == digest else ():  # an id can have several rows
                            rows.append((r["component"], min(r["block"], other), max(r["block"], other), r["block"], digest, data))
                            held += len(data)
                            if held > 1 << 24:
                                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names)
                                rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names)

    def pairs_of(cell, low, high):
        x = [(d, s) for d, (b, s) in cell.items() if b == low]
        y = x if low == high else [(d, s) for d, (b, s) in cell.items() if b == high]
        if not x or not y:
            return []
        size_x, size_y = (np.array([len(s) for _, s in z]) for z in (x, y))
        same = shared_counts([s for _, s in x], [s for _, s in y])
        ok = 100 * same >= percent * (size_x[:, None] + size_y[None, :] - same)
        if low == high:
            ok = np.triu(ok, 1)
        return [(*sorted((x[i][0], y[j][0])), int(same[i, j])) for i, j in zip(*(z.tolist() for z in np.nonzero(ok)))]

    def compare(stream):
        def batch_of(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * 3, (pa.binary(), pa.binary(), pa.int64()))], ["x", "y", "n_shared"])

        key, cell = None, {}
        for batch in stream:
            out = []
            for c, low, high, block, digest, s in zip(*(batch.column(c).to_pylist() for c in names[:5]), batch.column("s")):
                if (c, low, high) != key:
                    out += pairs_of(cell, *key[1:]) if key else []
                    key, cell = (c, low, high), {}
                cell[digest] = block, np.frombuffer(s.as_py(), np.uint64)
            yield batch_of(out)
        yield batch_of(pairs_of(cell, *key[1:]) if key else [])

    cells = d.join(wanted, "doc_id").select("text", "roles").mapInArrow(B.resting(sets), "component long, low int, high int, block int, digest binary, s binary")
    cells = cells.repartition("component", "low", "high").sortWithinPartitions("component", "low", "high")
    pairs = materialize(cells.mapInArrow(B.resting(compare), "x binary, y binary, n_shared long"), "linked-sets")

    several = members.groupBy("doc_id").agg(F.count("*").alias("k")).where("k > 1").select("doc_id")
    several = materialize(several, "several-sets")
    many = members.join(several, "doc_id", "left_semi")
    sizes = members.join(several, "doc_id", "left_anti").groupBy(F.col("digest").alias("other")).agg(F.count("*").alias("size"))
    around = pairs.select(F.col("x").alias("digest"), F.col("y").alias("other")).union(pairs.select("y", "x")).union(heads.select("digest", "digest"))

    def reach(near: DataFrame, key: str) -> DataFrame:
        """Documents in the sets near to a key, without the one that asks; those with several sets count once."""
        once = near.join(sizes, "other").groupBy(key).agg(F.sum("size").alias("once"))
        again = near.join(many.select(F.col("digest").alias("other"), F.col("doc_id").alias("who")), "other").select(key, "who").distinct().groupBy(key).agg(F.count("*").alias("again"))
        total = F.coalesce("once", F.lit(0)) + F.coalesce("again", F.lit(0)) - 1
        return once.join(again, key, "full").select(key, total.alias(f"by_{key}"))

    of_set = reach(around, "digest")
    of_document = reach(many.join(around, "digest").select("doc_id", "other").distinct(), "doc_id")
    rows = found.select("doc_id", F.col("n").cast("long").alias("n_shingles"), "digest")
    rows = rows.join(heads.join(of_set, "digest"), "digest", "left").join(of_document, "doc_id", "left")
    has = F.col("doc_id").isNotNull()
    n_links = F.when(has, F.coalesce("by_doc_id", "by_digest", F.lit(0))).otherwise(0).cast("long")
    rows = rows.select("doc_id", "n_shingles", F.lower(F.hex("digest")).alias("set_id"), F.when(has, F.coalesce("rep", "doc_id")).alias("same_as"), n_links.alias("n_links"))
    end = lambda c, name: heads.select(F.col("digest").alias(c), F.col("rep").alias(name))
    named = pairs.join(end("x", "a"), "x").join(end("y", "b"), "y")
    return rows, named.select(F.lower(F.hex("x")).alias("set_a"), F.lower(F.hex("y")).alias("set_b"), "a", "b", "n_shared")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op9: components of all documents at 4-word shingles and 85 %."""
    return near_components(spark.read.parquet(f"{sf_dir}/documents.parquet"), 4, 85)


def links_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op9: every document's representative and number of links, at 4-word shingles and 85 %."""
    return near_links(spark.read.parquet(f"{sf_dir}/documents.parquet"), 4, 85)[0].select("doc_id", "n_shingles", "same_as", "n_links")


def pairs_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op9: all linked pairs of different sets, each by its smallest document, at 4-word shingles and 85 %."""
    pairs = near_links(spark.read.parquet(f"{sf_dir}/documents.parquet"), 4, 85)[1]
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "n_shared")


SQL = r"""
WITH RECURSIVE w AS MATERIALIZED (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w
  FROM documents
), s AS MATERIALIZED (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' '))) END AS s
  FROM w
), g AS MATERIALIZED (
  SELECT doc_id, len(s) AS n, unnest(s) AS g FROM s
), o AS (
  SELECT a.doc_id AS a, b.doc_id AS b, any_value(a.n) AS n, any_value(b.n) AS m, count(*) AS k
  FROM g a JOIN g b ON a.g = b.g AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n) GROUP BY 1, 2
), l AS MATERIALIZED (
  SELECT a, b FROM o WHERE 100 * k >= 85 * (n + m - k) UNION ALL SELECT b, a FROM o WHERE 100 * k >= 85 * (n + m - k)
), r(a, b) AS (
  SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a
)
SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, least(s.doc_id, coalesce((SELECT min(b) FROM r WHERE r.a = s.doc_id), s.doc_id)) AS component_id
FROM s
"""

#: The join's sets and links (both ways, with the elements shared), without the closure.
_LINKS = SQL[: SQL.index("), l AS MATERIALIZED")].replace("WITH RECURSIVE", "WITH") + """), l AS MATERIALIZED (
  SELECT a, b, k FROM o WHERE 100 * k >= 85 * (n + m - k) UNION ALL SELECT b, a, k FROM o WHERE 100 * k >= 85 * (n + m - k)
), e AS MATERIALIZED (
  SELECT doc_id, CASE WHEN len(s) = 0 THEN doc_id ELSE min(doc_id) OVER (PARTITION BY list_sort(s)) END AS same_as FROM s
)
"""
LINKS_SQL = f"""{_LINKS}SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, same_as, (SELECT count(*) FROM l WHERE l.a = s.doc_id) AS n_links FROM s JOIN e USING (doc_id)"""
PAIRS_SQL = f"""{_LINKS}SELECT a, b, k AS n_shared FROM l JOIN e x ON x.doc_id = a AND x.same_as = a JOIN e y ON y.doc_id = b AND y.same_as = b WHERE a < b"""
