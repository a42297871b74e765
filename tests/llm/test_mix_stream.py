"""op5 from the written mix."""

import pytest
from pyspark.sql import functions as F

from spellgraph.llm import mixing

ROWS = [(1, "a", "w w w"), (1, "a", "x y z"), (1, "a", "x y z"), (2, None, "a b"), (None, "a", "u v"), (None, "b", "u v"), (3, "b", None), (4, "b", ""), (5, "b", "k"), (6, "c", "m " * 40)]


def test_query_counts_the_words_of_the_written_mix(spark, tmp_path, monkeypatch):
    spark.createDataFrame(ROWS, "doc_id long, source string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    written = []
    keep = mixing.materialize
    monkeypatch.setattr(mixing, "materialize", lambda df, name: written.append((name, keep(df, name))) or written[-1][1])
    out = mixing.query(spark, str(tmp_path))
    mixed = dict(written)["mixed"]  # the operator's real output, in training order
    order = [r._position for r in mixed.orderBy(F.col("_metadata.file_name"), F.col("_metadata.row_index")).collect()]
    assert order == sorted(order) and all(0 <= x <= 1 for x in order)
    assert out.count() == len(ROWS)
    assert out.agg(F.sum("taken")).first()[0] == mixed.agg(F.sum(mixing.size_of("text"))).first()[0] > 0
    plain = mixing.mix(spark.read.parquet(f"{tmp_path}/documents.parquet")).select("doc_id", "size", "source_size", "target", "taken", F.round("position", 9).alias("position"))
    assert sorted(map(repr, out.collect())) == sorted(map(repr, plain.collect()))


@pytest.mark.parametrize("most", [0, 500_000])
def test_stream_keeps_every_copy(spark, monkeypatch, most):
    monkeypatch.setattr(mixing, "MOST_BROADCAST", most)
    docs = spark.createDataFrame(ROWS, "doc_id long, source string, text string")
    every = mixing.planned(docs)
    assert mixing.stream(docs, every).count() == every.agg(F.sum("copies")).first()[0]
