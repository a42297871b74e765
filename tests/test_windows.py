"""Bucketed counts of substrings, against a counter."""

import random
from collections import Counter

import pytest

from spellgraph.kernels import windows
from spellgraph.operators import graphs, reads


def _texts(alphabet: str, k: int) -> list[str]:
    rng = random.Random(k)
    t = ["".join(rng.choice(alphabet) for _ in range(rng.choice([0, 1, k - 1, k, k + 1, 200]))) for _ in range(40)]
    return t + t[:15] + ["ACGTTGCA" * 9] * 4


@pytest.mark.parametrize("alphabet", ["ACGT", "a", "ab\n\xff😀", "abcdefghijklmnopqrstuvwxyz "])
@pytest.mark.parametrize("k", [1, 3, 5, 31, 40])
@pytest.mark.parametrize("block, chunk", [(1 << 21, 1 << 20), (97, 50)])
def test_counts_by_bucket_equal_a_counter(monkeypatch, alphabet, k, block, chunk):
    monkeypatch.setattr(windows, "BLOCK", block)
    monkeypatch.setattr(windows, "CHUNK", chunk)
    texts, tables = _texts(alphabet, k), {}
    for codes in windows.blocks(texts, k):
        for b, x in windows.pieces(codes, k):
            tables.setdefault(b, windows.Counts(k)).add(x)
    found = [(s, n) for c in tables.values() for names, ns in c.found(2) for s, n in zip(names, ns.tolist())]
    wanted = Counter(t[i : i + k] for t in texts for i in range(len(t) - k + 1))
    assert len(found) == len(dict(found))  # one bucket a window
    assert dict(found) == {s: n for s, n in wanted.items() if n >= 2}


def test_kmers_travel_as_pieces(spark):
    rng = random.Random(7)
    texts = ["".join(rng.choices("ACGT", k=3000)) for _ in range(20)]
    out = graphs.kmers(spark.createDataFrame([(t,) for t in texts + texts[:5] + [None]], "seq string"), 31, 2)
    wanted = {t[i : i + 31]: 2 for t in texts[:5] for i in range(len(t) - 30)}
    assert {r.kmer: r.n for r in out.collect()} == wanted
    shuffled = sum(x.nbytes for codes in windows.blocks(texts, 31) for _, x in windows.pieces(codes, 31))
    assert shuffled < 5 * sum(map(len, texts))  # not 31 characters a window


@pytest.mark.parametrize("most", [500_000, 3])
def test_seed_filter_by_broadcast_and_shuffle(spark, monkeypatch, most):
    monkeypatch.setattr(reads, "MOST_SEEDS", most)
    rng = random.Random(3)
    text = lambda n: "".join(rng.choices("abé", k=n))
    r = [(i, text(rng.choice([3, 5, 40]))) for i in range(8)] + [(8, None)]
    t = [(i % 9, text(rng.choice([0, 4, 30, 1200]))) for i in range(12)] + [(20, None)]  # two rows of one id are one target
    cut = lambda s: {s[i : i + 5] for i in range(len(s or "") - 4)}
    targets = {i: set().union(*(cut(s) for j, s in t if j == i)) for i, _ in t}
    wanted = {(i, j, len(cut(s) & x)) for i, s in r for j, x in targets.items() if len(cut(s) & x) >= 2}
    seen = spark.createDataFrame(r, "read_id long, seq string"), spark.createDataFrame(t, "target_id int, seq string")
    out = reads.seed_filter(*seen, 5, 2)
    assert {tuple(x) for x in out.collect()} == wanted
    if most > 3:
        assert "MapInArrow" in out._jdf.queryExecution().toString()  # only shared k-mers leave the targets
