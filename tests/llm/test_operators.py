"""The operators against brute force, on small fixtures with nulls, empty and long texts, ties, repeated rows and empty tables."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash

from spellgraph.llm import batches as B
from spellgraph.llm import decontaminate, fingerprints, lines, maxent, mixing, near, quality, secrets, tokens, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long, n_tokens long, keep string"


def make(spark, texts, **more):
    rows = [(k, t, more.get("lang", ["en"])[k % len(more.get("lang", ["en"]))], more.get("source", ["a"])[k % len(more.get("source", ["a"]))], None if t is None else len(t), 7, "x") for k, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


def words(rng, n, vocabulary=60):
    return " ".join(f"w{rng.randint(0, vocabulary)}" for _ in range(n))


@pytest.fixture(scope="module")
def odd():
    rng = random.Random(4)
    base = words(rng, 60, 500)
    near_copy = " ".join(w if k != 30 else "changed" for k, w in enumerate(base.split()))
    return [None, "", " \n\t", "one", "One TWO three", base, base, near_copy, base.upper(), words(rng, 5000, 300), "é ü 東京 é  x", "a" * 5000, words(rng, 40), words(rng, 41)]


def test_quality(spark):
    rng = random.Random(1)
    good = [" ".join(rng.choice(["the", "of", "cat", "dog", "sat", "on", "mat"]) for _ in range(rng.randint(5, 60))) for _ in range(200)]
    bad = ["@@@ ### $$$ %%% " * 10, "ZZZZ!! QQQQ!! " * 10]
    docs = make(spark, [*good, *bad, None, "", "the " * 3000], lang=["en", "fr", None])
    labels = spark.createDataFrame([(k, 1, 0) for k in range(200)] + [(200, 0, 0), (None, 1, 0)], "doc_id long, quality int, toxic int")
    rows = {r.doc_id: r for r in quality.classify(docs, labels).collect()}
    assert len(rows) == 205 and set(docs.columns) <= set(next(iter(rows.values())).asDict())
    assert sum(rows[k].keep for k in range(200)) >= 195 and not rows[200].keep and not rows[201].keep
    assert not rows[204].keep  # an endless repetition
    assert quality.classify(docs.limit(0), labels).count() == 0
    assert all(r.keep for r in quality.classify(docs, labels.limit(0)).collect())
    # probabilities from definitions
    sample = docs.where("doc_id < 60").select("text")
    model, held = quality.fit(sample)
    import pickle

    shard = pickle.loads(held[0].value)
    texts = [r.text for r in sample.collect()]
    u, v, w, _ = quality.trigrams(texts, model.vocabulary)
    c3 = Counter((a, b, c) for a, b, c in zip(u.tolist(), v.tolist(), w.tolist()) if c != quality.RUN)
    c2 = Counter((b, c) for _, b, c in c3)
    c1 = Counter(c for _, c in c2)

    def order(counts, lower):
        n = [sum(x == k for x in counts.values()) for k in range(5)]
        y = n[1] / (n[1] + 2 * n[2]) if n[1] and n[2] and n[3] and n[4] else None
        d = [0] + ([min(max(k - (k + 1) * y * n[k + 1] / n[k], 0), k) for k in (1, 2, 3)] if y is not None else [0.5, 1.0, 1.5])
        total, left = Counter(), Counter()
        for g, x in counts.items():
            total[g[:-1]] += x
            left[g[:-1]] += d[min(x, 3)]

        def p(g):
            x, t = counts.get(g, 0), total.get(g[:-1], 0)
            return (max(x - d[min(x, 3)], 0) + left[g[:-1]] * lower(g[1:])) / t if t else lower(g[1:])

        return p

    size = quality.FIRST_WORD + len(model.vocabulary)
    p = order(c3, order(c2, order({(c,): x for c, x in c1.items()}, lambda g: 1 / size)))
    ours = np.exp(quality.log_probabilities(shard, model.unigram, u, v, w))
    assert np.allclose(ours, [p((a, b, c)) for a, b, c in zip(u.tolist(), v.tolist(), w.tolist())], rtol=1e-4)
    seen = quality.log_probabilities(shard, model.unigram, np.full(size, 0), np.full(size, 0), np.arange(size))
    assert abs(np.exp(seen).sum() - 1) < 1e-3


def test_quality_shards_add_up(spark, monkeypatch):
    rng = random.Random(2)
    docs = make(spark, [words(rng, 40, 30) for _ in range(30)])
    one, held = quality.fit(docs.select("text"))
    whole = {r.doc_id: r.log_prob for r in quality.score(docs.select("doc_id", "text"), one, held, ["doc_id"]).collect()}
    monkeypatch.setattr(quality, "SHARD_ROWS", 100)
    many, parts = quality.fit(docs.select("text"))
    assert many.shards > 1
    for r in quality.score(docs.select("doc_id", "text"), many, parts, ["doc_id"]).collect():
        assert math.isclose(r.log_prob, whole[r.doc_id], rel_tol=1e-5)


def test_secrets(spark, odd):
    rng = random.Random(3)
    keys = ["".join(rng.choice("0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz") for _ in range(40)) for _ in range(80)]
    written = ["aaaaaaaaaaaaaaaaaaaaaa1111111111", "the1the1the1the1the1the1the1the1the1"] * 10
    texts = [*odd, "PassWord = 'abcdef' token:12345 AKIA" + "Z9" * 8 + " " + "0a" * 12, *(f"see {k} here" for k in keys), *(f"see {k} here" for k in written)]
    rows = {r.doc_id: r for r in secrets.find_secrets(make(spark, texts)).collect()}
    assert len(rows) == len(texts)
    for k, t in enumerate(texts):
        spans = []
        for kind, pattern, keep in (("assign", r"(?ai)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", lambda m: len(m[2]) >= 6), ("access", r"AKIA[A-Z0-9]+", lambda m: len(m[0]) >= 20), ("hex", r"[0-9a-f]+", lambda m: len(m[0]) >= 24)):
            spans += [(m.start(), ("assign", "access", "hex").index(kind), m.end(), kind) for m in re.finditer(pattern, t or "") if keep(m)]
        joined = ",".join(f"{kind}:{s}:{e}" for s, _, e, kind in sorted(spans))
        r = rows[k]
        assert r.base_sha256 == hashlib.sha256(joined.encode()).hexdigest() == secrets.base_digest(t)
        assert set(joined.split(",") if joined else []) <= set(r.spans.split(","))
    first = len(odd) + 1
    assert sum(rows[k].n_random for k in range(first, first + 80)) >= 70
    assert sum(rows[k].n_random for k in range(first + 80, len(texts))) == 0
    assert secrets.find_secrets(make(spark, texts).limit(0)).count() == 0


def test_tokens_round_trip(spark, odd):
    from tokenizers import Tokenizer

    rng = random.Random(5)
    fuzz = ["".join(rng.choice(["a", "é", " ", " ", "\n", "1", ".", "'s", "　", "ab", "!", "́"]) for _ in range(rng.randint(0, 12))) for _ in range(300)]
    texts = [*odd, *fuzz, "<|endoftext|> x", "a  b ", " lead"]
    t = Tokenizer.from_file(tokens.vocabulary())
    t.encode_special_tokens = True
    at = 0
    rows = {r.doc_id: r for r in tokens.round_trip(make(spark, texts)).collect()}
    for k, text in enumerate(texts):
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 0]
        assert (rows[k].start, rows[k].n_tokens, rows[k].ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    twice = make(spark, ["x"]).union(make(spark, ["x"])).union(make(spark, [None]))
    assert sorted(r.n_tokens for r in tokens.round_trip(twice).collect()) == [1, 2, 2]
    assert tokens.round_trip(make(spark, ["x"]).limit(0)).count() == 0


def test_token_blocks():
    rng = np.random.default_rng(0)
    for n in (0, 1, 5, 4095, 4096, 4097, 9000):
        for high in (1, 2, 50_257, 2**32 - 1):
            ids = rng.integers(0, high, n, dtype=np.uint64).astype(np.uint32)
            data = tokens.encode_segment(ids)
            assert (tokens.decode_segment(data) == ids).all()
            if n > tokens.BLOCK:
                assert (tokens.block_of(data, 1) == ids[tokens.BLOCK : 2 * tokens.BLOCK]).all()
    skewed = np.where(np.arange(4096) % 50, 3, 50_000).astype(np.uint32)
    assert len(tokens.encode_block(skewed)) < 4096 * 4 // 8


def test_language_model(spark, odd, monkeypatch):
    rng = random.Random(6)
    texts = [*odd, *(" ".join(rng.choice(["a b c d", "e f g h", "i j k l"]) for _ in range(30)) for _ in range(60))]
    monkeypatch.setattr(maxent, "BROADCAST_WORDS", 50)
    rows = {r.doc_id: r for r in maxent.score_all(make(spark, texts)).collect()}
    toks = {k: (t or "").encode().lower().split() + [None] for k, t in enumerate(texts)}
    held = {k: zlib.crc32(str(k).encode()) % 5 == 1 for k in toks}
    c = Counter(w for k, ws in toks.items() if not held[k] for w in ws)
    total = sum(c.values())
    for k, ws in toks.items():
        r = rows[k]
        base = sum(math.log10((c[w] + 0.5) / (total + 0.5 * (len(c) + 1))) for w in ws)
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[k], len(ws), sum(c[w] > 0 for w in ws), total)
        assert math.isclose(r.base_score, base, rel_tol=1e-9)
    out = [k for k in rows if held[k] and k >= len(odd)]
    assert sum(rows[k].score for k in out) > sum(rows[k].base_score for k in out)
    assert maxent.score_all(make(spark, texts).limit(0)).count() == 0


def plain_probability(m, counts, before, word):
    """P(word | the words before it, latest first) of a model, one softmax after the other; word None is the end."""
    full = (1 << 64) - 1

    def mix(x):
        return int(B.mix(np.array([x & full], np.uint64))[0])

    def hashed(w):
        return int(B.word_hashes(w + b" ", np.array([0]), np.array([len(w)]))[0])

    one, two = (hashed(before[d]) if d < len(before) else 2 + d for d in range(2))
    contexts = [mix(one + 11), mix(one * 31 + two + 13), mix(two + 17)]
    out, leaf = 1.0, m.end
    if word is not None:
        k = int(np.flatnonzero(m.hashes == hashed(word))[0]) if hashed(word) in m.hashes else None
        leaf = int(m.leaf[k]) if k is not None else -1
        if leaf < 0:
            kind = int(maxent._ending(np.array([word[-1]], np.uint8), np.array([word[-2] if len(word) > 1 else 0], np.uint8))[0])
            leaf, out = m.rest + kind, (counts[word] + 0.5) / m.class_size[kind]
    for at in range(int(m.tree.first[leaf]), int(m.tree.first[leaf] + m.tree.length[leaf])):
        node, child = int(m.tree.node[at]), int(m.tree.child[at])
        rows = [(((c ^ ((node + 1) * int(B.ODD) & full)) * int(B.ODD)) & full) >> (64 - m.bits) for c in contexts]
        s = [float(m.tree.bias[node, k]) + sum(float(w[r, k]) for w, r in zip(m.weights, rows)) for k in range(maxent.BRANCH)]
        e = [math.exp(x - max(s)) for x in s]
        out *= e[child] / sum(e)
    return out


def test_language_model_softmax(spark, odd, monkeypatch):
    rng = random.Random(9)
    texts = [*odd, *(" ".join(rng.choice(["a b c d", "e f g h", "i j k l"]) for _ in range(30)) for _ in range(60))]
    monkeypatch.setattr(maxent, "BROADCAST_WORDS", 50)
    docs = make(spark, texts).withColumn("held_out", maxent.held_out("doc_id"))
    training = docs.where("NOT held_out")
    counts = maxent.word_counts(training)
    m = maxent.fit(training, counts)
    assert np.abs(m.weights).max() > 0.1
    known = Counter({bytes(r.word): r.c for r in counts.collect()})
    assert 0 < m.rest <= 50
    # every word of the vocabulary, the end, and each class's share for unknown words: probabilities sum to 1
    for before in ([], [b"a"], [b"b", b"a"], [b"never", b"x"]):
        sums = sum(plain_probability(m, known, before, w) for w in known) + plain_probability(m, known, before, None)
        spare = 0.0
        for kind in range(maxent.ENDINGS):
            leaf = m.rest + kind
            a = next((x, y) for x in range(256) for y in range(256) if int(maxent._ending(np.array([x], np.uint8), np.array([y], np.uint8))[0]) == kind)
            word = next(w for w in (b"\x01%d" % k + bytes([a[1], a[0]]) for k in range(9)) if w not in known)
            assert m.tree.length[leaf]
            spare += plain_probability(m, known, before, word)
        assert math.isclose(sums + spare, 1, rel_tol=1e-4)
    rows = {r.doc_id: r.score for r in maxent.score_all(make(spark, texts)).collect()}
    for k in [*range(8), 10, 13, 20, 21]:
        ws, want = (texts[k] or "").encode().lower().split() + [None], 0.0
        for j, w in enumerate(ws):
            want += math.log10(plain_probability(m, known, ws[:j][::-1], w))
        assert math.isclose(rows[k], want, rel_tol=1e-3), k


def test_mixing(spark):
    rng = random.Random(7)
    docs = make(spark, [None, "", *(words(rng, rng.randint(1, 200)) for _ in range(300))], source=["b", "a", None, "c"])
    docs = docs.union(docs.where("doc_id = 5"))
    rows = mixing.mix(docs).collect()
    sizes = Counter()
    for r in rows:
        assert r.size == len((docs.where(f"doc_id = {r.doc_id}").first().text or "").split()) if r.doc_id < 5 else True
        assert r.taken <= 3 * r.size and (r.taken == 0) == (r.position is None)
        sizes[r.source] += r.taken
    targets = {r.source: (r.target, r.source_size) for r in rows}
    assert all(abs(sizes[s] - t) <= 200 and t <= 3 * n for s, (t, n) in targets.items())
    assert math.isclose(sum(t for t, _ in targets.values()), sum(r.size for r in rows))
    repeated = mixing.repeated(docs)
    assert repeated.columns == docs.columns
    counts = Counter(r.doc_id for r in repeated.collect())
    taken = Counter()
    for r in rows:
        taken[r.doc_id] += r.copies
    assert counts == +taken
    assert mixing.mix(docs.limit(0)).count() == 0 and mixing.repeated(docs.limit(0)).count() == 0


def test_decontamination(spark, odd):
    rng = random.Random(8)
    item = words(rng, 25, 900)
    bench = spark.createDataFrame([(1, item), (2, "short item here"), (3, None), (4, "..."), (5, item), (2, "short item here")], "item_id long, text string")
    texts = [*odd, "x y " + item.upper().replace(" ", ", ") + " z", " ".join(item.split()[3:13]), " ".join(item.split()[3:12]), "a SHORT-item;here b short item"]
    rows = {r.doc_id: r for r in decontaminate.decontaminate(make(spark, texts), bench).collect()}
    find = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    patterns = {(i, tuple(w[k : k + 10])) for i, t in ((1, item), (2, "short item here"), (5, item)) for w in [find(t)] for k in range(max(len(w) - 9, 1))}
    for k, t in enumerate(texts):
        w, hit, items = find(t), set(), set()
        for i, p in patterns:
            for s in range(len(w) - len(p) + 1):
                if tuple(w[s : s + len(p)]) == p:
                    hit |= set(range(s, s + len(p)))
                    items.add(str(i))
        r = rows[k]
        assert (r.n_words, r.n_hit, r.n_items, r.contaminated) == (len(w), len(hit), len(items), bool(hit))
        assert r.items_sha256 == hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
    assert not any(r.contaminated for r in decontaminate.decontaminate(make(spark, texts), bench.limit(0)).collect())
    assert decontaminate.decontaminate(make(spark, texts).limit(0), bench).count() == 0


def test_lines(spark):
    shared = "first\nsecond\nthird"
    texts = [None, "", "\n\n\n\n", f"a\n{shared}\nb", f"{shared}\nc\n{shared}", "x\nfirst\nsecond", "first\nsecond\nthird\nfourth", "p\nq\nr\np\nq\nr\np"]
    rows = {r.doc_id: r for r in lines.dedup_lines(make(spark, texts)).collect()}
    seen, drop = set(), {k: set() for k in range(len(texts))}
    for k, t in enumerate(texts):
        x = (t or "").split("\n")
        for i in range(len(x) - 2):
            w = tuple(x[i : i + 3])
            if any(y.strip(" ") for y in w):
                if w in seen:
                    drop[k] |= {i, i + 1, i + 2}
                seen.add(w)
    for k, t in enumerate(texts):
        want = None if t is None else "\n".join(y for i, y in enumerate(t.split("\n")) if i not in drop[k])
        assert rows[k].text == want and rows[k].n_removed == len(drop[k])
    assert lines.dedup_lines(make(spark, texts).limit(0)).count() == 0


def test_winnowing(spark, odd, monkeypatch):
    monkeypatch.setattr(fingerprints, "RANGE_ROWS", 3)
    docs = make(spark, odd)
    rows = {r.doc_id: r for r in fingerprints.fingerprint_neighbours(docs).collect()}
    signed = lambda x: x - (1 << 64) if x >> 63 else x

    def spark_hash(*values):
        h = 42
        for v in values:
            h = xxhash.xxh64_intdigest(v if isinstance(v, bytes) else v.to_bytes(8, "little", signed=True), h)
        return signed(h)

    def chosen(t):
        h = [spark_hash(w.encode()) for w in re.split(r"[ \t\n\x0b\f\r]+", t) if w]
        if not h:
            return []
        grams = [spark_hash(*h[i : i + 5]) for i in range(max(len(h) - 4, 1))]
        high = [g >> fingerprints.POSITION_BITS for g in grams]
        keep = set()
        for i in range(max(len(high) - 7, 1)):
            w = high[i : i + 8]
            keep.add(i + max(k for k, x in enumerate(w) if x == min(w)))
        return [(p, high[p]) for p in sorted(keep)]

    ids = sorted(rows, reverse=True)
    mask = (1 << fingerprints.POSITION_BITS) - 1
    for k, i in enumerate(ids):
        t, n = odd[i] or "", odd[ids[(k + 1) % len(ids)]] or ""
        half = len(t) // 2
        edited = t[: len(t) - half] + n[:half]
        assert rows[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest() and rows[i].n_chars == len(t)
        keys = [signed(int(x, 16)) for x in rows[i].fingerprint.split()]
        assert sorted((mask - (x & mask), x >> fingerprints.POSITION_BITS) for x in keys) == chosen(t)
        a, b, c = ({h for _, h in chosen(x)} for x in (t, edited, n))
        assert math.isclose(rows[i].near_edited, len(a & b) / len(a | b) if a | b else 1.0)
        assert math.isclose(rows[i].near_next, len(a & c) / len(a | c) if a | c else 1.0)
    assert fingerprints.fingerprint_neighbours(docs.limit(0)).count() == 0
    one = fingerprints.fingerprint_neighbours(docs.where("doc_id = 9")).first()
    assert one.near_next == 1.0


def brute_components(texts, n, percent):
    sets = []
    for t in texts:
        w = re.sub("[A-Z]", lambda m: m[0].lower(), t or "").encode().split()
        sets.append({tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set())
    parent = list(range(len(texts)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(sets)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]):
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    return [len(s) for s in sets], [root(k) for k in range(len(sets))]


def test_near_components(spark, odd, monkeypatch):
    monkeypatch.setattr(near, "LONG_LIST", 6)
    monkeypatch.setattr(near, "GROUP", 3)
    rng = random.Random(9)
    base = words(rng, 120, 3000).split()
    family = []
    for _ in range(25):
        w = list(base)
        for _ in range(rng.randint(0, 6)):
            w[rng.randrange(len(w))] = f"n{rng.random()}"
        family.append(" ".join(w))
    chain = [" ".join(base[k : k + 100]) for k in range(0, 20, 3)]
    texts = [*odd, *family, *chain, *(words(rng, 30, 8) for _ in range(20))]
    for n, percent in ((4, 85), (5, 80)):
        sizes, comps = brute_components(texts, n, percent)
        rows = {r.doc_id: r for r in near.near_components(make(spark, texts), n, percent).collect()}
        assert [rows[k].n_shingles for k in range(len(texts))] == sizes
        assert [rows[k].component_id for k in range(len(texts))] == comps
    assert near.near_components(make(spark, texts).limit(0), 4, 85).count() == 0
    extra = make(spark, ["a b c d e"]).union(make(spark, ["a b c d e"])).selectExpr("cast(null as long) as doc_id", "text").union(make(spark, ["a b c d e"]).selectExpr("doc_id", "text"))
    assert sorted((r.doc_id is None, r.component_id is None) for r in near.near_components(extra).collect()) == [(False, False), (True, True), (True, True)]


def test_warc(spark, monkeypatch):
    big = "é漢" * 60_000 + "WARC/1.1\r\n\r\n0\r\n\r\n"
    rows = [(1, "http://a/ b", "x" * 1000), (2, None, "x" * 1000), (3, "u", "x" * 999), (4, "u", "x" * 999), (5, "u", None), (6, "u", ""), (7, "u", big), (9, "u", big), (8, "u", "y" * 200_000), (10, "u", "z" * 2000), (10, "u", "z" * 2000)]
    pages = spark.createDataFrame([(*r, "clash") for r in rows], "page_id long, url string, html string, digest string")
    from spellgraph.session import fresh_path

    path = fresh_path(spark, "warc-test")
    warc.write(pages, path)
    back = warc.read(spark, path).collect()
    assert len(back) == len(rows) and all(r.complete for r in back)
    by = {int(r.id.strip("<>").rsplit(":", 1)[1]): r for r in back}
    for i, _, html in rows:
        payload = (html or "").encode()
        r = by[i]
        assert (r.payload_bytes, r.payload_digest) == (len(payload), hashlib.sha1(payload).hexdigest())
        assert r.record_type == ("revisit" if i in (1, 7) else "response")
        assert bytes(r.payload) == payload if r.record_type == "response" else r.refers_to == f"<urn:page:{ {1: 2, 7: 9}[i]}>"
    found = warc.segments(spark, path)
    assert found.where("type = 'continuation'").count() > 2
    broken = warc.reassembled(found.where("NOT (type = 'continuation' AND number = 2)")).where("NOT complete")
    assert {r.id for r in broken.collect()} == {"<urn:page:8>", "<urn:page:9>"}
    assert warc.dechunked(b"3;x=1\r\nabc\r\n2\r\nde\r\n0\r\nTrailer: 1\r\n\r\n") == b"abcde"
    for bad in (b"", b"5\r\nabc", b"3\r\nabcX"):
        with pytest.raises(ValueError):
            warc.dechunked(bad)


def test_warc_repeated_and_null_ids_over_segments(spark, tmp_path):
    one, two, three = ("".join(chr(97 + (k * m) % 26) for k in range(150_000)) for m in (3, 5, 7))
    rows = [(1, one), (1, one), (1, two), (None, two), (None, two), (None, three), (4, one), (4, two), (4, two), (5, three), (5, "short"), (None, None), (0, one), (-3, two), (2, one)]
    spark.createDataFrame([(i, "u", t) for i, t in rows], "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    found = [tuple(r) for r in warc.query(spark, str(tmp_path)).collect()]
    heads = {t: max((i for i, u in rows if u == t and i is not None), default=None) for _, t in rows}
    want = []
    for i, t in rows:
        data = (t or "").encode()
        refers = heads[t] if len(data) >= 1000 and i != heads[t] else None
        want.append((i, len(data), hashlib.sha1(data).hexdigest(), "response" if refers is None else "revisit", refers))
    order = lambda x: sorted(x, key=repr)
    assert order(found) == order(want)
    path = f"{tmp_path}/archive"
    warc.write(spark.read.parquet(f"{tmp_path}/pages.parquet"), path)
    back = warc.read(spark, path).collect()
    by = {r.id: r for r in back}
    assert len(by) == len(rows) and all(r.complete for r in back)
    assert all(by[r.refers_to].record_type == "response" and by[r.refers_to].payload_digest == r.payload_digest for r in back if r.refers_to)


@pytest.mark.parametrize("block", [4, 256])
def test_near_links(spark, odd, monkeypatch, block):
    monkeypatch.setattr(near, "BLOCK", block)
    monkeypatch.setattr(near, "COLUMNS", 64)
    rng = random.Random(10)
    base = words(rng, 120, 3000).split()
    family = [" ".join(f"n{rng.random()}" if rng.random() < 0.008 else w for w in base) for _ in range(25)]
    texts = [*odd, *family, *(" ".join(base[k : k + 100]) for k in range(0, 20, 3)), *family[:3]]
    rows = [(k, t) for k, t in enumerate(texts)] + [(20, texts[40]), (21, texts[5]), (21, texts[5]), (22, "no other text has these words"), (None, texts[5]), (None, None)]
    sets = []
    for _, t in rows:
        w = re.sub("[A-Z]", lambda m: m[0].lower(), t or "").encode().split()
        sets.append(frozenset({tuple(w[i : i + 4]) for i in range(len(w) - 3)} if len(w) >= 4 else {tuple(w)} if w else ()))
    alike = lambda x, y: x and y and 100 * len(x & y) >= 85 * len(x | y)
    linked = {i: {j for (j, _), y in zip(rows, sets) if j not in (None, i) and any(alike(x, y) for (k, _), x in zip(rows, sets) if k == i)} for i, _ in rows if i is not None}
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    members, pairs = (x.collect() for x in near.near_links(docs, 4, 85))
    same = {x: min(i for (i, _), y in zip(rows, sets) if x == y and i is not None) for (i, _), x in zip(rows, sets) if i is not None}
    want = [(i, len(x), None if i is None else same[x] if x else i, len(linked.get(i, ()))) for (i, _), x in zip(rows, sets)]
    order = lambda x: sorted(x, key=repr)
    assert order((r.doc_id, r.n_shingles, r.same_as, r.n_links) for r in members) == order(want)
    own = [x for x in same if x]
    expected = [(*sorted((same[x], same[y])), len(x & y)) for k, x in enumerate(own) for y in own[:k] if alike(x, y)]
    assert order((*sorted((r.a, r.b)), r.n_shared) for r in pairs) == order(expected) and len(expected) > 40
    assert all(x.count() == 0 for x in near.near_links(docs.limit(0), 4, 85))


def test_secrets_inside_paths_short_and_sparse(spark):
    rng = random.Random(30)
    key = lambda n: "".join(rng.choice("0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz") for _ in range(n))

    def caught(cases):
        rows = {r.doc_id: r for r in secrets.find_secrets(make(spark, [f"see {a}{k} here" for a, k in cases])).collect()}
        spans = {i: [tuple(map(int, x.split(":")[1:])) for x in r.spans.split(",") if x.startswith("random:")] for i, r in rows.items()}
        return [any(lo <= 4 + len(a) and 4 + len(a) + len(k) <= hi for lo, hi in spans[i]) for i, (a, k) in enumerate(cases)], rows

    found, rows = caught([("https://h/v1/my-app/", key(40)) for _ in range(80)])
    assert sum(found) >= 70 and all(r.n_random <= 1 for r in rows.values())
    assert sum(caught([("", key(16)) for _ in range(80)])[0]) >= 65  # a few of 16 have no digit
    sparse = [("", key(n)) for n in (20, 28, 36, 50, 90, 140) for _ in range(12)]
    written = [("", "the1" * n) for n in (5, 7, 9, 12, 22)]
    found = caught(sparse + written)[0]
    assert sum(found[: len(sparse)]) >= 65 and not any(found[len(sparse) :])
    one_each = [(x, k) for x, k in zip([""] * 6, map(key, (20, 28, 36, 50, 90, 140)))]
    assert len(secrets.thresholds(secrets.scan(make(spark, [k for _, k in one_each]))).select("least").distinct().collect()) == 1
