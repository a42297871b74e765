"""Builders of character-labelled graphs from text, k-mers, alignments and ordered rows."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spellgraph.functions.alphabet import LETTERS, PAIRED
from spellgraph.kernels import windows
from spellgraph.schema import SequenceGraph

#: Ids of chains: text id times 2**32, position; alternatives add ALT.
SPAN, ALT = 1 << 32, 1 << 31
#: Characters of the pieces that long texts are cut into before they are exploded.
PIECE = 512


def chars(texts: DataFrame, id_col: str = "id", text: str = "text") -> DataFrame:
    """(id, pos from 0, ch, n) of every character; null texts have none."""
    t = texts.where(F.length(text) > 0).select(F.col(id_col).alias("id"), F.col(text).alias("t"), F.length(text).alias("n"))
    t = t.select("id", "n", F.explode(F.transform(F.sequence(F.lit(0), (F.col("n") - 1) - F.pmod(F.col("n") - 1, F.lit(PIECE)), F.lit(PIECE)), lambda p: F.struct(p.alias("at"), F.substring("t", p + 1, F.lit(PIECE)).alias("s")))).alias("p"))
    t = t.select("id", "n", "p.at", F.posexplode(F.split("p.s", "")).alias("k", "ch")).where("ch <> ''")
    return t.select("id", (F.col("at") + F.col("k")).cast("long").alias("pos"), "ch", F.col("n").cast("long").alias("n"))


def _node(pos: Column) -> Column:
    """The node's id; text ids must fit 31 bits and positions ALT, else ids would meet."""
    fits = (F.abs(F.col("id")) < ALT) & (pos < ALT)
    return F.when(fits, F.col("id") * SPAN + pos).otherwise(F.raise_error(F.lit("a text's id or length is beyond 31 bits")).cast("long"))


def linear(texts: DataFrame, id_col: str = "id", text: str = "text") -> SequenceGraph:
    """A chain for each text."""
    c = chars(texts, id_col, text)
    return SequenceGraph(c.select(_node(F.col("pos")).alias("node_id"), F.col("ch").alias("label")), c.where("pos > 0").select(_node(F.col("pos") - 1).alias("src"), _node(F.col("pos")).alias("dst")))


def drawn(pos: Column, every: int, seed: int = 7) -> Column:
    """Whether a fixed pseudo-random rule chooses the position of text id; about one in every."""
    return F.pmod(F.pmod(F.col("id"), F.lit(1 << 20)) * 7919 + pos * 104729 + seed * 31, F.lit(1000003)) % every == 0


def other_label(label: Column, alphabet: str = LETTERS) -> Column:
    """Another letter of the alphabet, in turn; letters outside stay."""
    return F.translate(label, alphabet, alphabet[1:] + alphabet[:1])


def snp(texts: DataFrame, every: int = 10, seed: int = 7, id_col: str = "id", text: str = "text", alphabet: str = LETTERS) -> SequenceGraph:
    """Chains with a second node beside about one in every inner positions."""
    base, c = linear(texts, id_col, text), chars(texts, id_col, text)
    alt = c.where((F.col("pos") > 0) & (F.col("pos") < F.col("n") - 1) & drawn(F.col("pos"), every, seed))
    nodes = alt.select((_node(F.col("pos")) + ALT).alias("node_id"), other_label(F.col("ch"), alphabet).alias("label"))
    into = alt.select(_node(F.col("pos") - 1).alias("src"), (_node(F.col("pos")) + ALT).alias("dst"))
    out = alt.select((_node(F.col("pos")) + ALT).alias("src"), _node(F.col("pos") + 1).alias("dst"))
    return SequenceGraph(base.nodes.union(nodes), base.edges.union(into).union(out))


def twopath(texts: DataFrame, id_col: str = "id", text: str = "text", alphabet: str = LETTERS) -> SequenceGraph:
    """Two nodes at each position, all four edges between neighbouring positions."""
    c = chars(texts, id_col, text)
    both = F.array(F.lit(0).cast("long"), F.lit(ALT).cast("long"))
    nodes = c.select((_node(F.col("pos"))).alias("node_id"), F.col("ch").alias("label")).union(c.select(_node(F.col("pos")) + ALT, other_label(F.col("ch"), alphabet)))
    edges = c.where("pos > 0").select("id", "pos", F.explode(both).alias("a")).select("id", "pos", "a", F.explode(both).alias("b"))
    return SequenceGraph(nodes, edges.select((_node(F.col("pos") - 1) + F.col("a")).alias("src"), (_node(F.col("pos")) + F.col("b")).alias("dst")))


def both_strands(g: SequenceGraph, pairs: tuple[str, str] = (LETTERS, PAIRED)) -> SequenceGraph:
    """The graph and its reverse complement, whose ids are -1 - id."""
    nodes = g.nodes.select((-F.col("node_id") - 1).alias("node_id"), F.translate("label", *pairs).alias("label"))
    return SequenceGraph(g.nodes.union(nodes), g.edges.union(g.edges.select((-F.col("dst") - 1).alias("src"), (-F.col("src") - 1).alias("dst"))))


def kmers(texts: DataFrame, k: int, min_count: int = 1, text: str = "seq") -> DataFrame:
    """(kmer, n) of all substrings of k characters that occur min_count times. Neighbouring ones travel as one piece of text to the
    bucket that they share, where they are counted exactly; null and shorter texts have none."""

    def cut(stream):
        for batch in stream:
            for codes in windows.blocks((t.as_py() for t in batch.column("t")), k):
                rows = [(b, x.dtype.itemsize > 1, x.nbytes, pa.compress(x.tobytes(), "zstd", asbytes=True)) for b, x in windows.pieces(codes, k)]
                for lo in range(0, len(rows), 1024):
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[lo : lo + 1024]), (pa.int32(), pa.bool_(), pa.int32(), pa.binary()))], ["bucket", "wide", "size", "data"])

    def count(stream):
        at, counts = None, None

        def found():
            for names, n in counts.found(min_count):
                yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(n, pa.int64())], ["kmer", "n"])

        for batch in stream:
            for b, wide, size, data in zip(*(batch.column(c) for c in ("bucket", "wide", "size", "data"))):
                if b.as_py() != at:
                    at = b.as_py()
                    # small buckets are counted together
                    if counts is None or counts.held_windows() >= windows.CHUNK:
                        if counts:
                            yield from found()
                        counts = windows.Counts(k)
                counts.add(np.frombuffer(pa.decompress(data.as_buffer(), size.as_py(), "zstd"), "<u4" if wide.as_py() else np.uint8))
        if counts:
            yield from found()

    t = texts.where(F.length(text) >= k).select(F.col(text).alias("t"))
    t = t.mapInArrow(cut, "bucket int, wide boolean, size int, data binary")
    return t.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(count, "kmer string, n long")


def debruijn(found: DataFrame) -> DataFrame:
    """(a, b) of k-mers where all but the first character of a are all but the last of b."""
    a = found.select(F.col("kmer").alias("a"), F.expr("substring(kmer, 2)").alias("_o"))
    b = found.select(F.col("kmer").alias("b"), F.expr("left(kmer, length(kmer) - 1)").alias("_o"))
    return a.join(b, "_o").select("a", "b")


def kmer_code(kmer: Column, k: int, alphabet: str) -> Column:
    """The k-mer as a number in the base of the alphabet's size."""
    out = F.lit(0).cast("long")
    for i in range(1, k + 1):
        out = out * len(alphabet) + (F.call_function("locate", F.substring(kmer, i, 1), F.lit(alphabet)) - 1)
    return out


def tangle(texts: DataFrame, k: int, min_count: int = 1, alphabet: str = "ACGT", text: str = "seq", keep: bool = False) -> SequenceGraph:
    """The graph of solid k-mers with one character a node and overlaps removed, built directly: a node for each k-mer labelled with
    its first character, k-mer edges, and behind each k-mer without out-edge a chain of its other characters. Its paths spell what
    the compacted and trimmed graph spells. Ids: code times k plus place in the chain; codes are numbers in the alphabet's base
    where they fit 63 bits, hashes otherwise. keep writes the solid k-mers to the shared folder, so that they are counted once."""
    found = kmers(texts, k, min_count, text)
    if keep:
        from spellgraph.session import materialize

        found = materialize(found, "solid-kmers")
    numbers = len(alphabet) ** k * k < 1 << 63
    code = (lambda c, j: kmer_code(c, k, alphabet) * k + j) if numbers else (lambda c, j: F.xxhash64(c, j))
    links = debruijn(found)
    zero = F.lit(0).cast("long")
    tips = found.join(links.select(F.col("a").alias("kmer")).distinct(), "kmer", "left_anti")
    chain = tips.select("kmer", F.posexplode(F.split(F.expr("substring(kmer, 2)"), "")).alias("j", "ch")).where("ch <> ''")
    chain = chain.withColumn("j", (F.col("j") + 1).cast("long"))
    nodes = found.select(code(F.col("kmer"), zero).alias("node_id"), F.substring("kmer", 1, 1).alias("label"))
    nodes = nodes.union(chain.select(code(F.col("kmer"), F.col("j")), "ch"))
    edges = links.select(code(F.col("a"), zero).alias("src"), code(F.col("b"), zero).alias("dst"))
    return SequenceGraph(nodes, edges.union(chain.select(code(F.col("kmer"), F.col("j") - 1), code(F.col("kmer"), F.col("j")))))


def unitigs(found: DataFrame) -> DataFrame:
    """(unitig, label) of maximal runs of k-mers without branches, by pointer jumping; rounds grow with the log of the longest run.

    A run is named by its first k-mer; an isolated cycle by its smallest.
    """
    from spellgraph.session import delete, materialize

    links = debruijn(found)
    single_out = links.groupBy("a").agg(F.count("*").alias("o"), F.min("b").alias("b")).where("o = 1")
    single_in = links.groupBy("b").agg(F.count("*").alias("i")).where("i = 1").select("b")
    back = materialize(single_out.join(single_in, "b").where("a <> b").select(F.col("b").alias("kmer"), F.col("a").alias("up")), "back")
    state = materialize(found.select("kmer").join(back, "kmer", "left").select("kmer", F.coalesce("up", "kmer").alias("up"), F.when(F.col("up").isNull(), 0).otherwise(1).cast("long").alias("d"), F.least("kmer", F.coalesce("up", "kmer")).alias("low")), "unitigs")
    total, span = state.count(), 1
    while span < 2 * total:
        up = state.select(F.col("kmer").alias("up"), F.col("up").alias("up2"), F.col("d").alias("d2"), F.col("low").alias("low2"))
        last, state = state, materialize(state.join(up, "up").select("kmer", F.col("up2").alias("up"), (F.col("d") + F.col("d2")).alias("d"), F.least("low", "low2").alias("low")), "unitigs")
        delete(state.sparkSession, last)
        span *= 2
        if state.join(back.select(F.col("kmer").alias("up")), "up", "left_semi").limit(1).count() == 0:
            break
    on_ring = state.join(back.select(F.col("kmer").alias("up")), "up", "left_semi")
    rings = materialize(on_ring.select("kmer", F.col("low").alias("start")), "rings")
    straight = state.join(back.select(F.col("kmer").alias("up")), "up", "left_anti").select("kmer", F.col("up").alias("unitig"), "d")
    if rings.limit(1).count():
        # what never reaches a start runs in a circle: it is cut before its smallest k-mer, and jumps again lead there
        ring = rings.join(back, "kmer").select("kmer", F.when(F.col("kmer") == F.col("start"), F.col("kmer")).otherwise(F.col("up")).alias("up"), F.when(F.col("kmer") == F.col("start"), 0).otherwise(1).cast("long").alias("d"))
        ring, longest, span = materialize(ring, "ring"), rings.groupBy("start").count().agg(F.max("count")).first()[0], 1
        while span < longest:
            up = ring.select(F.col("kmer").alias("up"), F.col("up").alias("up2"), F.col("d").alias("d2"))
            last, ring = ring, materialize(ring.join(up, "up").select("kmer", F.col("up2").alias("up"), (F.col("d") + F.col("d2")).alias("d")), "ring")
            delete(ring.sparkSession, last)
            span *= 2
        straight = straight.union(ring.select("kmer", F.col("up").alias("unitig"), "d"))
    parts = straight.groupBy("unitig").agg(F.array_sort(F.collect_list(F.struct("d", "kmer"))).alias("p"))
    label = F.concat(F.element_at("p", 1)["kmer"], F.array_join(F.transform(F.expr("slice(p, 2, greatest(size(p) - 1, 0))"), lambda x: F.substring(x["kmer"], F.length(x["kmer"]), F.lit(1))), ""))
    return parts.select("unitig", label.alias("label"), F.element_at("p", -1)["kmer"].alias("last"))


def trim_overlaps(runs: DataFrame, found: DataFrame, k: int) -> DataFrame:
    """(unitig, last, label) with the last k - 1 characters dropped where the run has a successor."""
    heads = debruijn(found).select(F.col("a").alias("last")).distinct().withColumn("goes_on", F.lit(True))
    r = runs.join(heads, "last", "left")
    return r.select("unitig", "last", F.when(F.col("goes_on"), F.expr(f"left(label, length(label) - {k - 1})")).otherwise(F.col("label")).alias("label"))


def explode_nodes(labels: DataFrame, links: DataFrame) -> SequenceGraph:
    """One node for each character of long labels (id, label) linked by (src, dst) of their ids."""
    base = linear(labels, "id", "label")
    ends = labels.select("id", F.length("label").alias("n"))
    e = links.join(ends.withColumnRenamed("id", "src"), "src").select((F.col("src") * SPAN + F.col("n") - 1).alias("src"), (F.col("dst") * SPAN).alias("dst"))
    return SequenceGraph(base.nodes, base.edges.union(e))


def chunk_labels(labels: DataFrame, most: int = 32) -> DataFrame:
    """(id, part, label) of labels cut to at most so many characters."""
    cut = F.transform(F.sequence(F.lit(0), F.length("label") - 1, F.lit(most)), lambda p: F.substring("label", p + 1, F.lit(most)))
    return labels.where("length(label) > 0").select("id", F.posexplode(cut).alias("part", "label"))


def succession(rows: DataFrame, group: str, order: list[str], node: str, label: Column) -> SequenceGraph:
    """Nodes are values, labelled by label; edges join values of rows that follow each other in a group."""
    w = Window.partitionBy(group).orderBy(*order)
    e = rows.select(F.col(node).cast("long").alias("src"), F.lead(F.col(node).cast("long")).over(w).alias("dst")).where("dst IS NOT NULL").distinct()
    return SequenceGraph(rows.select(F.col(node).cast("long").alias("node_id"), label.alias("label")).distinct(), e)


def from_edge_labels(edges: DataFrame) -> SequenceGraph:
    """A graph whose edges (edge_id, src, dst, label) carry the characters: each edge becomes a node, joined to the edges that go on."""
    a = edges.select(F.col("edge_id").alias("a"), F.col("dst").alias("m"))
    b = edges.select(F.col("edge_id").alias("b"), F.col("src").alias("m"))
    return SequenceGraph(edges.select(F.col("edge_id").alias("node_id"), "label"), a.join(b, "m").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct())


def from_msa(rows: DataFrame, alphabet: str, gap: str = "-") -> SequenceGraph:
    """A node for each column and character of an alignment (seq_id, col, ch), edges between neighbouring characters of a row."""
    n = len(alphabet)
    m = rows.where(F.col("ch") != gap).withColumn("node", (F.col("col") * n + F.call_function("locate", F.col("ch"), F.lit(alphabet)) - 1).cast("long"))
    e = m.select(F.col("node").alias("src"), F.lead("node").over(Window.partitionBy("seq_id").orderBy("col")).alias("dst")).where("dst IS NOT NULL").distinct()
    return SequenceGraph(m.select(F.col("node").alias("node_id"), F.col("ch").alias("label")).distinct(), e)


def star_msa(family: DataFrame) -> DataFrame:
    """(family, seq_id, col, ch): members (family, seq_id, seq) aligned to their first one, insertions kept in columns of their own.

    Column numbers leave room behind each centre position for the longest insertion there, so every character has a column.
    """

    def one(key, t):
        import pandas as pd

        from spellgraph.kernels.cell import path_of

        t = t.sort_values("seq_id")
        centre = t.seq.iloc[0]
        out, longest = [], [0] * (len(centre) + 1)
        for seq_id, seq in zip(t.seq_id, t.seq):
            pos, place = 0, 0
            for op, ch in path_of(centre, seq):
                pos, place = (pos, place + 1) if op == "I" else (pos + 1, 0)
                longest[pos] = max(longest[pos], place)
                out.append((key[0], seq_id, pos, place, ch))
        first = [0]
        for room in longest:
            first.append(first[-1] + 1 + room)
        rows = [(family, seq_id, first[pos] + place, ch) for family, seq_id, pos, place, ch in out]
        return pd.DataFrame(rows, columns=["family", "seq_id", "col", "ch"])

    return family.groupBy("family").applyInPandas(one, "family long, seq_id long, col long, ch string")


def merge_isolated(g: SequenceGraph) -> tuple[SequenceGraph, DataFrame]:
    """The graph with unconnected nodes of equal label merged into the smallest, and the map (node_id, kept_id)."""
    linked = g.edges.select(F.col("src").alias("node_id")).union(g.edges.select("dst")).distinct()
    alone = g.nodes.join(linked, "node_id", "left_anti")
    kept = alone.groupBy("label").agg(F.min("node_id").alias("kept_id"))
    stay = g.nodes.join(linked, "node_id", "left_semi")
    mapped = stay.select("node_id", F.col("node_id").alias("kept_id")).union(alone.join(kept, "label").select("node_id", "kept_id"))
    return SequenceGraph(stay.union(kept.select(F.col("kept_id").alias("node_id"), "label")), g.edges), mapped
