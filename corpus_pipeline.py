"""A corpus pipeline: documents in, token ids out, each stage written as Parquet and read again by the next."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spellgraph.llm import decontaminate, mixing, near, quality, tokens
from spellgraph.session import fresh_path, materialize, ready

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier keeps.

    Null and empty texts are kept or not by the threshold of their language like others; every row is judged on its own, repeated
    rows and rows without an id too; without trusted documents all stay; an empty table stays empty.
    """
    ready(spark)
    return quality.classify(docs.select(*COLUMNS), spark.read.parquet(f"{sf_dir}/labels.parquet")).where("keep").select(*COLUMNS)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (five-word shingles, similarity 0.8 or more, linked by chains) the smallest doc_id.

    Rows without an id all stay. Rows of one id are one document to the join (linked where any of them is), so one of them stays, the
    first by text and the other columns, though their texts may differ. Null, empty and wordless texts link with nothing and stay; an
    empty table stays empty.
    """
    ready(spark)
    docs = docs.select(*COLUMNS)
    groups = near.near_components(docs, 5, 80)
    dropped = materialize(groups.where("doc_id <> component_id").select("doc_id").distinct(), "dropped")
    wanted = F.broadcast(dropped) if dropped.count() <= near.MOST_BROADCAST else dropped
    stay = docs.join(wanted, "doc_id", "left_anti")
    twice = materialize(groups.where("doc_id IS NOT NULL").groupBy("doc_id").count().where("count > 1").select("doc_id"), "repeated-ids")
    again = F.broadcast(twice) if twice.count() <= near.MOST_BROADCAST else twice
    single = stay.join(again, "doc_id", "left_anti")
    rows = stay.join(again, "doc_id", "left_semi").groupBy("doc_id").agg(F.min(F.struct("text", "lang", "source", "n_chars")).alias("r"))
    return single.select(*COLUMNS).unionByName(rows.select("doc_id", "r.*"))


def not_in_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any benchmark window.

    Null and wordless texts have no words and stay; repeated rows and rows without an id are judged one by one; an empty benchmark
    or an empty table changes nothing.
    """
    ready(spark)
    found = decontaminate.decontaminate(docs.select(*COLUMNS), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.where("NOT contaminated").select(*COLUMNS)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them, sorted by training position.

    Documents without words (null and empty texts) are never taken; a null source is a source of its own; repeated rows are taken
    like any others; ties in position go by id and copy; an empty table stays empty.
    """
    ready(spark)
    docs = docs.select(*COLUMNS)
    return mixing.repeated(docs).select(*COLUMNS)


def file_order(docs: DataFrame) -> list[Column] | None:
    """Columns that order rows as the files of docs hold them; None where docs isn't read from files."""
    name = F.col("_metadata.file_name")
    order = [F.length(name), name, F.col("_metadata.row_index")]  # part numbers may outgrow their digits
    try:
        docs.select(*order)
    except AnalysisException:
        return None
    return order


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The token files' documents in training order, as the files of docs have them: doc_id, start, n_tokens, ids_crc32.

    A document that the mix takes several times has as many rows. Null and empty texts are an end id alone; docs that don't come from
    files go in order of id, null ids first; an empty table gives no rows.
    """
    ready(spark)
    return tokens.round_trip(docs, order=file_order(docs))


STAGES = [("quality classifier", good_quality), ("near copies", one_of_each), ("benchmark decontamination", not_in_benchmark), ("source mix", mixed), ("token ids", token_ids)]

#: The classifier and the tokenizer can't be expressed in SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of sf_dir, each written to the shared folder before the next reads it."""
    ready(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = fresh_path(spark, f"stage-{name.replace(' ', '-')}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
