"""Sequence files as tables: FASTA, FASTQ and graph text (GFA), read and written with Spark's text source, so any store will do."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spellgraph.operators import graphs
from spellgraph.schema import SequenceGraph


def read_fasta(spark: SparkSession, path: str) -> DataFrame:
    """(name, description, seq) of the records of FASTA files: lines joined, upper and lower case kept.

    A record begins with a '>' at the start of a line, and so does a file. Records without a sequence have an empty one. A single
    record is in memory at once.
    """
    raw = spark.read.option("lineSep", "\n>").text(path)
    whole = F.regexp_replace("value", r"^>", "")
    t = raw.select(whole.alias("r")).where("trim(r) <> ''")
    head = F.regexp_extract("r", r"^([^\r\n]*)", 1)
    body = F.regexp_replace(F.regexp_replace("r", r"^[^\r\n]*", ""), r"\s+", "")
    return t.select(F.regexp_extract(head, r"^(\S*)", 1).alias("name"), F.trim(F.regexp_extract(head, r"^\S*(.*)$", 1)).alias("description"), body.alias("seq"))


def write_fasta(reads: DataFrame, path: str, width: int = 80) -> None:
    """(name, seq) as FASTA files, lines of so many characters. Null sequences are left out."""
    pieces = F.when(F.length("seq") > 0, F.transform(F.sequence(F.lit(0), F.length("seq") - 1, F.lit(width)), lambda p: F.substring("seq", p + 1, F.lit(width)))).otherwise(F.array().cast("array<string>"))
    reads.where("seq IS NOT NULL").select(F.concat(F.lit(">"), F.col("name").cast("string"), F.when(F.length("seq") > 0, F.concat(F.lit("\n"), F.array_join(pieces, "\n"))).otherwise("")).alias("value")).write.text(path)


def read_fastq(spark: SparkSession, path: str) -> DataFrame:
    """(name, seq, quality) of FASTQ files of four lines a record. ValueError (on reading) where a file breaks that form."""
    import pyarrow as pa

    def run(stream):
        for batch in stream:
            for content in batch.column("content"):
                lines = content.as_py().decode().splitlines()
                if len(lines) % 4 or any(not x.startswith("@") for x in lines[::4]) or any(not x.startswith("+") for x in lines[2::4]) or any(len(a) != len(b) for a, b in zip(lines[1::4], lines[3::4])):
                    raise ValueError("not four lines a record")
                yield pa.RecordBatch.from_arrays([pa.array([x[1:] for x in lines[::4]], pa.string()), pa.array(lines[1::4], pa.string()), pa.array(lines[3::4], pa.string())], ["name", "seq", "quality"])

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, "name string, seq string, quality string")


def read_gfa(spark: SparkSession, path: str) -> SequenceGraph:
    """A graph of one character a node from the segments (S) and forward links (L) of graph text; names are whole numbers below 2**31.

    Links between reversed segments are rejected; overlaps must be 0M or *.
    """
    lines = spark.read.text(path).select(F.split("value", "\t").alias("f"))
    number = lambda c: F.element_at("f", c).cast("long")
    labels = lines.where("f[0] = 'S'").select(number(2).alias("id"), F.element_at("f", 3).alias("label"))
    links = lines.where("f[0] = 'L'")
    plain = F.expr("f[2] = '+' AND f[4] = '+' AND f[5] IN ('0M', '*')")
    src = F.when(plain, number(2)).otherwise(F.raise_error(F.lit("only forward links without overlap")).cast("long"))
    return graphs.explode_nodes(labels, links.select(src.alias("src"), number(4).alias("dst")))


def write_gfa(g: SequenceGraph, path: str) -> None:
    """The graph as graph text, a segment a node."""
    s = g.nodes.select(F.concat_ws("\t", F.lit("S"), F.col("node_id").cast("string"), "label").alias("value"))
    e = g.edges.select(F.concat_ws("\t", F.lit("L"), F.col("src").cast("string"), F.lit("+"), F.col("dst").cast("string"), F.lit("+"), F.lit("0M")).alias("value"))
    s.union(e).write.text(path)
