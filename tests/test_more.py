"""Patterns, grown graphs, workloads, sources, SQL functions, streams and the session, on small inputs."""

import datetime as dt
import random
import re
import subprocess
import sys

import numpy as np
import pytest
from pyspark.sql import functions as F

from spellgraph import session, sqlapi, workloads
from spellgraph.kernels import cell, solve
from spellgraph.kernels.csr import Csr
from spellgraph.operators import alignment, compiled, graphs, linear, reads, topology
from spellgraph.plans import planner, relational
from spellgraph.schema import SequenceGraph
from spellgraph.sources import sequences
from spellgraph.streaming import streams

SF = "/root/testdata/sf0.001"


def test_regex_graph_spells_matches(spark):
    rng = random.Random(1)
    for pattern in ("ab", "a|b", "(ab)*c", "a+b?c*", "[ab]c|(d(ab|c)+)?", "a\\+b"):
        first, last = compiled.regex_ends(pattern)
        p = compiled._Pattern(pattern)
        g = Csr.build(range(len(p.labels)), p.labels, [a for a, _ in p.edges], [b for _, b in p.edges])
        for _ in range(60):
            s = "".join(rng.choice("abcd+") for _ in range(rng.randint(1, 6)))
            ends = [v for v in range(len(g)) if g.labels[v] == s[0] and v in first]
            for ch in s[1:]:
                ends = sorted({h for v in ends for h in g.heads[v] if g.labels[h] == ch})
            assert bool(set(ends) & last) == bool(re.fullmatch(pattern, s)), (pattern, s)
        assert p.empty == bool(re.fullmatch(pattern, ""))
    for bad in ("(a", "a)", "*a", "[]", "a\\"):
        with pytest.raises(ValueError):
            compiled._Pattern(bad)
    assert compiled.from_regex(spark, "ab*").edges.count() == 2


def test_partial_order_spells_its_members(spark):
    rng = random.Random(2)
    for _ in range(20):
        base = "".join(rng.choice("abc") for _ in range(12))
        members = [base] + ["".join(rng.choice([ch, ch, ch, "", rng.choice("abc")]) for ch in base) for _ in range(4)]
        labels, edges, paths = compiled.grown(members)
        g = Csr.build(range(len(labels)), labels, [a for a, _ in edges], [b for _, b in edges])
        assert g.acyclic and ["".join(labels[v] for v in p) for p in paths] == members
        assert len(labels) < sum(map(len, members))
    rows = spark.createDataFrame([(1, 1, "abc"), (1, 2, "abd"), (1, 3, None), (2, 1, ""), (2, 2, "xyz")], "family long, seq_id long, seq string")
    g = compiled.partial_order(rows)
    found = alignment.align_best(g, spark.createDataFrame([(1, "abd"), (2, "xyz"), (3, "xbd")], "read_id long, seq string")).collect()
    assert {r.read_id: r.score for r in found} == {1: 0, 2: 0, 3: 1}


def test_forms_agree_on_odd_reads(spark):
    """Empty, null, one-character and long reads in memory, in tiles and relationally."""
    texts = spark.createDataFrame([(0, "abcab")], "id long, text string")
    g = graphs.snp(texts, 2)
    g = SequenceGraph(session.materialize(g.nodes, "n"), session.materialize(g.edges, "e"))
    r = spark.createDataFrame([(1, ""), (2, None), (3, "b"), (4, "cabcabcab")], "read_id long, seq string")
    rows = lambda df: {(x.read_id, x.node_id): x.score for x in df.collect()}
    memory = rows(alignment.align_scores(g, r))
    assert {k for k, _ in memory} == {1, 3, 4} and all(v == 0 for (k, _), v in memory.items() if k == 1)
    assert rows(relational.align_scores(g, r, w=4)) == memory == rows(planner.halo_scores(g, r, 20, 2))
    best = {x.read_id: (x.score, x.node_id) for x in alignment.align_best(g, r).collect()}
    assert {x.read_id: (x.score, x.node_id) for x in alignment.best_ends(g, r, 1).collect()} == best
    assert len(alignment.best_ends(g, r, 3).collect()) == 9


def test_workloads(spark):
    """Every method agrees on the experiments' graphs and reads, and the k-mer graph has a cycle."""
    rows = workloads.topology_table(spark, SF, 300).collect()
    assert len(rows) == 8 and all(r.n_agree == r.n_reads > 0 for r in rows)
    sizes = {r.graph: (r.nodes, r.edges) for r in rows}
    assert sizes["linear"] == (600, 598) and sizes["twopath"] == (1200, 2392)
    assert all(r.best_sum == 0 for r in rows if r.reads == "short") and any(r.best_sum > 0 for r in rows if r.reads == "long")
    again = {(r.reads, r.graph): r.columns_a_node for r in workloads.recalculation(spark, SF, 300).collect()}
    assert all(v == 1 for (_, g), v in again.items() if g != "tangle") and again["short", "tangle"] > 1
    ways = workloads.order_ablation(spark, SF, 300, 2)
    assert len({w["best_sum"] for w in ways}) == 1
    assert set(workloads.slicing_overhead(spark, SF, 2000, 500)) == {"whole", "sliced", "word_linear"}


def test_family_and_assembly(spark):
    genes = spark.createDataFrame([(1, "the cat sat on the mat and the dog " * 4), (2, "some other text that is long enough " * 5)], "id long, text string")
    family = session.materialize(workloads.alleles(genes), "alleles")
    assert family.count() == 8 and family.select("seq").distinct().count() == 8
    g, sets = workloads.family_graph(family), workloads.family_reads(family)
    assert workloads.matched(g, sets["short"], "f", "short", "dijkstra").first().asDict()["best_sum"] == 0  # a member is a path
    long = workloads.matched(g, sets["long"], "f", "long").first()
    assert long.n_agree == long.n_reads == 8 and long.best_sum > 0
    tangle = workloads.assembly_graph(spark, SF, 31, 2)
    r = workloads.assembly_reads(spark, SF, topology.size(tangle)[0])
    assert r.count() and all(len(x.seq) > 1000 for x in r.collect())


def test_containment_is_exact(spark):
    rng = random.Random(3)
    items = [(k, "".join(rng.choice("abcd") for _ in range(n))) for k, n in enumerate((9, 30, 100, 10, 25))]
    texts = []
    for k in range(60):
        item = rng.choice(items)[1]
        edited = "".join(ch if rng.random() > 0.08 else rng.choice(["", "x", ch + ch]) for ch in item)
        texts.append((k, "".join(rng.choice("abcdé") for _ in range(rng.randint(0, 60))) + edited + "d" * (k % 3)))
    texts += [(100, None), (101, "")]
    d = spark.createDataFrame(texts, "doc_id long, text string")
    got = {(r.item_id, r.doc_id): r.distance for r in linear.contained(spark.createDataFrame([*items, (9, ""), (10, None)], "item_id long, text string"), d, 0.1).collect()}
    want = {}
    for i, t in items:
        for k, text in texts:
            if text:
                score = int(cell.semi_global_linear(text, t).min(initial=len(t)))
                if score <= int(0.1 * len(t)):
                    want[i, k] = score
    assert got == want and got


def test_shift_and_counts_every_occurrence(spark):
    rng = random.Random(4)
    texts = [(k, "".join(rng.choice("abé ") for _ in range(rng.randint(0, 300)))) for k in range(40)] + [(90, None), (91, "")]
    patterns = [(k, texts[k][1][5 : 5 + n]) for k, n in enumerate((1, 3, 7, 8, 9, 20, 40, 8, 12))] + [(50, "abababab"), (51, "")]
    d = spark.createDataFrame(texts + [(95, "ab" * 30)], "doc_id long, text string")
    got = {(r.item_id, r.doc_id): (r.n, r.first_end) for r in linear.shift_and(d, patterns).collect()}
    want = {}
    for i, p in patterns:
        for k, text in [*texts, (95, "ab" * 30)]:
            at = [x for x in range(len(text or "")) if p and text.startswith(p, x)]
            if at:
                want[i, k] = (len(at), at[0] + len(p))
    assert got == want


def test_ids_beyond_their_room_raise(spark):
    with pytest.raises(Exception, match="31 bits"):
        graphs.linear(spark.createDataFrame([(1 << 31, "ab")], "id long, text string")).nodes.collect()
    with pytest.raises(Exception, match="reads of one text"):
        reads.short(spark.createDataFrame([(1, "ab" * 60)], "id long, text string"), 100, 1e9).collect()


def test_long_strings_have_ids(spark):
    from spellgraph import queries

    rows = queries.numbered(spark.createDataFrame([("cepsv" * 20,), ("",), ("c",)], "seq string")).collect()
    assert len({r.read_id for r in rows}) == 3 and all(0 <= r.read_id < 1 << 60 for r in rows)


def test_rings_become_unitigs(spark):
    found = graphs.kmers(spark.createDataFrame([("abcdefghij" * 3,), ("xyzw",)], "seq string"), 4)
    got = {r.label for r in graphs.unitigs(session.materialize(found, "k")).collect()}
    assert got == {"abcdefghijabc", "xyzw"}


def test_sources(spark, tmp_path):
    (tmp_path / "a.fa").write_text(">one first record\nACGT\nAC\n>two\n>three x\nG\n")
    rows = {r.name: (r.description, r.seq) for r in sequences.read_fasta(spark, str(tmp_path / "a.fa")).collect()}
    assert rows == {"one": ("first record", "ACGTAC"), "two": ("", ""), "three": ("x", "G")}
    sequences.write_fasta(spark.createDataFrame([("n1", "ACGTA"), ("n2", ""), ("n3", None)], "name string, seq string").coalesce(1), str(tmp_path / "out"), 2)
    assert {r.name: r.seq for r in sequences.read_fasta(spark, str(tmp_path / "out")).collect()} == {"n1": "ACGTA", "n2": ""}
    (tmp_path / "b.fq").write_text("@r1\nACG\n+\n!!!\n@r2\nT\n+r2\n#\n")
    assert [(r.name, r.seq, r.quality) for r in sequences.read_fastq(spark, str(tmp_path / "b.fq")).collect()] == [("r1", "ACG", "!!!"), ("r2", "T", "#")]
    g = graphs.snp(spark.createDataFrame([(0, "abcde")], "id long, text string"), 2)
    small = SequenceGraph(g.nodes.where("node_id < 1000"), g.edges.where("src < 1000 AND dst < 1000"))
    sequences.write_gfa(small, str(tmp_path / "g"))
    back = sequences.read_gfa(spark, str(tmp_path / "g"))
    r = spark.createDataFrame([(1, "bcd"), (2, "bxd")], "read_id long, seq string")
    assert {x.read_id: x.score for x in alignment.align_best(back, r).collect()} == {1: 0, 2: 1}


def test_sql_functions(spark):
    sqlapi.register(spark, graphs.linear(spark.createDataFrame([(0, "abcde")], "id long, text string")), "toy")
    rows = spark.sql("SELECT s, toy_distance(s) AS d, toy_contains(s) AS c FROM VALUES ('bcd'), ('bxd'), (''), (NULL) AS t(s)").collect()
    assert {r.s: (r.d, r.c) for r in rows} == {"bcd": (0, True), "bxd": (1, False), "": (0, True), None: (None, None)}
    path = spark.sql("SELECT * FROM toy_path('bxd') ORDER BY step").collect()
    assert [(r.op, r.node_id, r.row) for r in path] == [("=", 1, 1), ("X", 2, 2), ("=", 3, 3)]


def test_streams(spark, tmp_path):
    start = dt.datetime(2024, 1, 1, tzinfo=dt.timezone.utc)
    codes = {"c": "click", "e": "error", "p": "purchase", "s": "signup", "v": "view"}
    from spellgraph.functions.alphabet import EVENT_CODES

    named = {code: event for event, code in EVENT_CODES.items()}
    assert set(named) == set(codes)
    text = "cpecpecpe"
    rows = [(k, start + dt.timedelta(minutes=k), 7, named[ch]) for k, ch in enumerate(text)]
    late = [rows[0], rows[2], rows[1], rows[4], rows[3], *rows[5:], (99, start + dt.timedelta(hours=3), 8, named["v"])]
    schema = "event_id long, ts timestamp, user_id long, event_type string"
    for k in range(0, len(late), 2):  # a file a batch
        spark.createDataFrame(late[k : k + 2], schema).coalesce(1).write.parquet(str(tmp_path / "in" / f"{k:02d}"))
    e = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    out = streams.run_all(streams.ordered_matches(e, "cpe", "30 minutes"), "ordered_toy", "update", str(tmp_path / "c1"))
    assert out.groupBy("user_id").agg(F.max("n").alias("n")).collect()[0].n == 3

    spark.createDataFrame([(1, "bcd", start), (1, "bcd", start), (2, "bxd", start)], "read_id long, seq string, ts timestamp").write.parquet(str(tmp_path / "reads"))
    r = spark.readStream.schema("read_id long, seq string, ts timestamp").parquet(str(tmp_path / "reads"))
    g = graphs.linear(spark.createDataFrame([(0, "abcde")], "id long, text string"))
    found = streams.run_all(streams.align_stream(g, streams.once(r)), "aligned_toy", "append", str(tmp_path / "c2")).collect()
    assert sorted((x.read_id, x.score) for x in found) == [(1, 0), (2, 1)]


def test_session(spark, tmp_path):
    path = session.archive(str(tmp_path))
    code = "import spellgraph.kernels.solve, spellgraph; assert '.zip' in spellgraph.__file__"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=str(tmp_path), env={"PYTHONPATH": path})
    held = session.materialize(spark.range(3), "gone")
    assert held.count() == 3 and session.cleanup(spark) >= 1

    class Elsewhere:
        master = "spark://host:7077"

        def getConf(self):
            return {}

        def getCheckpointDir(self):
            return None

    class Far:
        sparkContext = Elsewhere()

    with pytest.raises(RuntimeError, match="checkpoint"):
        session.shared_dir(Far())


def test_counters_tell_the_frontier(spark):
    n = 200
    chain = Csr.build(range(n), list("ab" * 100), range(n - 1), range(1, n))
    for form in ("lanes", "whole"):
        c = solve.Counters()
        solve.last_rows(chain, ["abab"], form=form, counters=c)
        assert c.live <= 2 and c.pops == n
    assert np.array_equal(solve.last_rows(chain, ["abab"]), solve.last_rows(chain, ["abab"], form="slices"))
