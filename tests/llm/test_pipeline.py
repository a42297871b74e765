"""The pipeline's stages on a small corpus against brute force, each on its own input."""

import random
import re
import zlib
from collections import Counter

import pyarrow.parquet as pq
import pytest

import corpus_pipeline
from spellgraph.llm import tokens


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("sf"))
    rng = random.Random(1)
    vocabulary = [f"{a}{b}" for a in ("the", "of", "and", "to", "in", "ka", "lo", "mi") for b in ("", "n", "r", "st", "ing")]
    text = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    rows = [(k, text(rng.randint(30, 80)), "en", f"s{k % 3}", 0) for k in range(120)]
    item = text(14)
    rows += [(200 + k, rows[k][1], "en", "s0", 0) for k in range(5)]
    rows += [(300, rows[7][1] + " extra", "en", "s1", 0), (301, text(20) + " " + item + " " + text(20), "en", "s2", 0), (302, "%%%% #### " * 30, "en", "s0", 0), (303, None, None, None, None), (304, "", "fr", "s1", 0)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(k, 1, 0) for k in range(0, 120, 2)] + [(302, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    return d


def test_stages(spark, folder, tmp_path):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    seen = {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = docs
        stage(spark, docs, folder).write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        seen[name] = before, docs
        if k < 4:
            assert docs.columns == before.columns
    ids = lambda df: Counter(r.doc_id for r in df.collect())
    before, after = seen["quality classifier"]
    gone = set(ids(before)) - set(ids(after))
    assert 302 in gone and len(gone) <= 4
    before, after = seen["near copies"]
    assert set(ids(before)) - set(ids(after)) == ({200, 201, 202, 203, 204, 300} & set(ids(before)))
    before, after = seen["benchmark decontamination"]
    assert set(ids(before)) - set(ids(after)) == {301}
    before, after = seen["source mix"]
    size = {r.doc_id: len(re.findall(r"\S+", r.text or "")) for r in before.collect()}
    assert sum(size[i] * n for i, n in ids(after).items()) == pytest.approx(sum(size.values()), rel=0.1) and max(ids(after).values()) <= 3
    before, after = seen["token ids"]
    enc = tokens.encoder(tokens.vocabulary())
    at = 0
    rows = sorted(after.collect(), key=lambda r: r.start)
    # the files of the stage before hold the documents in training order
    parts = sorted((tmp_path / "3").glob("part-*.parquet"))
    placed = [(r["doc_id"], r["text"]) for p in parts for r in pq.read_table(p).to_pylist()]
    assert len(rows) == len(placed) and [i for i, _ in placed] != sorted(i for i, _ in placed)
    for r, (i, t) in zip(rows, placed):
        ids, n = enc.encode([t], 0)
        data = ids.astype("<u4").tobytes()
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (i, at, n[0], zlib.crc32(data))
        at += int(n[0])


def test_stages_of_an_empty_table(spark, folder, tmp_path):
    docs = spark.read.parquet(f"{folder}/documents.parquet").limit(0)
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, folder).write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        assert docs.count() == 0
    assert corpus_pipeline.token_ids(spark, spark.createDataFrame([(2, "b"), (1, "a")], "doc_id long, text string"), folder).orderBy("start").first().doc_id == 1


def test_run_is_the_stages_in_order(spark, folder):
    rows = corpus_pipeline.run(spark, folder).collect()
    assert rows and {"doc_id", "start", "n_tokens", "ids_crc32"} == set(rows[0].asDict())
