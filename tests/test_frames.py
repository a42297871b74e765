"""DataFrame forms against each other and against SQL at the smallest scale."""

import random

import duckdb
import pytest

import __spark_entry__ as entry
from spellgraph import queries
from spellgraph.operators import alignment, graphs, reads, topology
from spellgraph.operators.components import components
from spellgraph.plans import planner, relational
from spellgraph.schema import EDGES, NODES, READS, SequenceGraph
from spellgraph.session import fresh_path

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUICK = [q for q in queries.ORACLES if q not in ("align_relational", "exact_ends_relational", "align_halo", "stream_user_match", "stream_window_scores")]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def same(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    sql = duck.sql(entry.oracle_sql()[name])
    columns = sorted(df.columns)
    assert columns == sorted(sql.columns)
    key = lambda row: tuple((x is not None, str(x)) for x in row)
    ours = sorted([tuple(r[c] for c in columns) for r in df.collect()], key=key)
    at = [sql.columns.index(c) for c in columns]
    assert ours == sorted([tuple(r[i] for i in at) for r in sql.fetchall()], key=key)


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, duck, name):
    same(spark, duck, name)


@pytest.mark.parametrize("name", ["stream_user_match", "stream_window_scores"])
def test_stream_equals_sql(spark, duck, name):
    same(spark, duck, name)


def random_graph(spark, seed, n=8):
    rng = random.Random(seed)
    nodes = spark.createDataFrame([(i, rng.choice("abc")) for i in range(n)], NODES)
    edges = spark.createDataFrame([(i, j) for i in range(n) for j in range(n) if rng.random() < 0.2], EDGES)
    return SequenceGraph(nodes, edges), rng


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


def test_forms_agree(spark):
    g, rng = random_graph(spark, 5)
    r = spark.createDataFrame([(k, "".join(rng.choice("abc") for _ in range(n))) for k, n in enumerate((1, 4, 5, 9))], READS)
    memory = rows(alignment.align_scores(g, r), "read_id", "node_id", "score")
    assert rows(relational.align_scores(g, r, w=4), "read_id", "node_id", "score") == memory
    assert rows(planner.halo_scores(g, r, 17, 3), "read_id", "node_id", "score") == memory
    ends = rows(alignment.exact_ends(g, r), "read_id", "node_id")
    assert rows(relational.exact_ends(g, r, 4), "read_id", "node_id") == ends
    listed = alignment.exact_paths(g, r, 1000).groupBy("read_id").count().withColumnRenamed("count", "n")
    counts = alignment.exact_path_count(g, r).where("n_paths > 0")
    assert rows(listed, "read_id", "n") == rows(counts, "read_id", "n_paths")


def test_unitigs_and_direct_tangle_spell_alike(spark):
    t = spark.createDataFrame([(1, "ACGTACGTTTGACCA"), (2, "GGACGTACCTTGA"), (3, "CACACACAC")], "id long, seq string")
    k = 4
    found = graphs.kmers(t, k).cache()
    runs = graphs.trim_overlaps(graphs.unitigs(found), found, k).cache()
    g = graphs.tangle(t, k)
    assert runs.selectExpr("sum(length(label))").first()[0] == g.nodes.count()
    reads_ = spark.createDataFrame([(i, s) for i, s in enumerate(["ACGTACC", "TTGACCA", "CACAC", "GGGG"])], READS)
    numbered = runs.selectExpr("unitig", "last", "label", "xxhash64(unitig) % 100000 as id")
    links = graphs.debruijn(found).join(numbered.selectExpr("last as a", "id as src"), "a").join(numbered.selectExpr("unitig as b", "id as dst"), "b").select("src", "dst")
    h = graphs.explode_nodes(numbered.select("id", "label"), links)
    assert rows(alignment.align_best(g, reads_), "read_id", "score") == rows(alignment.align_best(h, reads_), "read_id", "score")
    assert [s for _, s in rows(alignment.align_best(g, reads_), "read_id", "score")][:3] == [0, 0, 0]


def test_topology(spark):
    g, _ = random_graph(spark, 9)
    csr = topology.to_csr(g)
    level = {r.node_id: r for r in topology.levels(g).collect()}
    assert len(level) == 8 and all(level[int(csr.ids[a])].level <= level[int(csr.ids[b])].level for a in range(8) for b in csr.heads[a])
    chain = SequenceGraph(spark.createDataFrame([(i, "a") for i in range(5)], NODES), spark.createDataFrame([(0, 1), (1, 2), (3, 4)], EDGES))
    assert rows(topology.components(chain), "node_id", "component") == [(0, 0), (1, 0), (2, 0), (3, 3), (4, 3)]
    assert rows(topology.peeled_levels(chain), "node_id", "level") == [(0, 0), (1, 1), (2, 2), (3, 0), (4, 1)]
    long = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(500, 501), (501, 500)], "a long, b long")
    assert {r.component for r in components(long).collect()} == {0, 500}


def test_msa_and_reads(spark):
    family = spark.createDataFrame([(1, 1, "abcde"), (1, 2, "abxde"), (1, 3, "abcyde")], "family long, seq_id long, seq string")
    m = graphs.star_msa(family)
    g = graphs.from_msa(m.selectExpr("seq_id", "col", "ch"), "abcdexy")
    r = spark.createDataFrame([(1, "abxde"), (2, "abcyde"), (3, "abde")], READS)
    assert rows(alignment.align_best(g, r), "read_id", "score") == [(1, 0), (2, 0), (3, 1)]
    refs = spark.createDataFrame([(1, "ACGT" * 100)], "id long, text string")
    s = reads.simulate(refs, 5, 100).collect()
    assert s == reads.simulate(refs, 5, 100).collect() and len(s) == 20
    exact = reads.simulate(refs, 2, 100, 0, 0, 0).collect()
    assert all(x.seq in "ACGT" * 100 and not x.errors for x in exact)
    e = graphs.from_edge_labels(spark.createDataFrame([(1, 0, 1, "a"), (2, 1, 0, "b")], "edge_id long, src long, dst long, label string"))
    assert rows(e.edges, "src", "dst") == [(1, 2), (2, 1)]


def test_msa_keeps_long_insertions(spark):
    inserted = "".join("abcde"[(k * k + k // 7) % 5] for k in range(150))
    texts = ["abcdeabcde", "abcde" + inserted + "abcde", inserted[:70] + "abcdeabcde", "abcdeabcde" + inserted[:90], "abde" + inserted[20:] + "bcde"]
    m = graphs.star_msa(spark.createDataFrame([(1, k, t) for k, t in enumerate(texts)], "family long, seq_id long, seq string"))
    spelled = {}
    for r in sorted(m.where("ch <> '-'").collect(), key=lambda r: (r.seq_id, r.col)):
        spelled[r.seq_id] = spelled.get(r.seq_id, "") + r.ch
    assert spelled == dict(enumerate(texts))
    g = graphs.from_msa(m.selectExpr("seq_id", "col", "ch"), "abcde")
    assert rows(alignment.align_best(g, spark.createDataFrame(list(enumerate(texts)), READS)), "read_id", "score") == [(k, 0) for k in range(len(texts))]


def test_all_slices_of_all_items(spark, duck):
    assert entry.queries()["merge_columns"](spark, SF).where("slice > 1").count() > 0
    item = "'" + "ab cde fgh iou " * 3 + "'"  # 45 characters: the second slice is half a slice
    spark.sql(f"SELECT 1L AS item_id, {item} AS text").write.mode("overwrite").parquet(path := f"{fresh_path(spark, 'short')}/benchmark.parquet")
    short = entry.queries()["merge_columns"](spark, path.rsplit("/", 1)[0]).collect()
    assert sorted(r.row for r in short) == list(range(16))


def test_all_scores_of_cyclic_graphs(spark, monkeypatch):
    """Every read at every node, against rows of the recurrence relaxed until nothing changes."""
    seqs = ["cepsv" * 4, "ccccccccvvvv", "vspec", "p"]
    monkeypatch.setattr(queries, "day_strings", lambda *_: spark.createDataFrame([(t,) for t in seqs], "seq string"))
    g = queries.event_graph(spark, SF, 4, 3)
    monkeypatch.setattr(queries, "event_graph", lambda *_: g)
    label = {r.node_id: r.label for r in g.nodes.collect()}
    edges = [(r.src, r.dst) for r in g.edges.collect()]
    number = {r.seq: r.read_id for r in queries.numbered(queries.day_strings()).collect()}
    want = []
    for t in seqs:
        above = dict.fromkeys(label, 0)
        for r, ch in enumerate(t):
            now = {v: min(above[v] + 1, r + (label[v] != ch)) for v in label}
            for a, b in edges:
                now[b] = min(now[b], above[a] + (label[b] != ch))
            changed = True
            while changed:
                changed = False
                for a, b in edges:
                    if now[a] + 1 < now[b]:
                        now[b], changed = now[a] + 1, True
            above = now
        want += [(number[t], v, c) for v, c in above.items()]
    assert max(c for _, _, c in want) > 2
    for name in ("align_scores_cyclic", "align_scores_condensed", "align_scores_cyclic_lanes", "align_scores_cyclic_whole", "cellwise_scores", "cell_lanes_scores", "dijkstra_scores", "unrolled_scores"):
        assert rows(entry.queries()[name](spark, SF), "read_id", "node_id", "score") == sorted(want), name


def test_halo_query_takes_long_reads(spark, monkeypatch):
    text = "".join(r.r_name for r in spark.read.parquet(f"{SF}/region.parquet").orderBy("r_regionkey").collect())
    g = queries._kept(graphs.linear(spark.createDataFrame([(0, text.lower())], "id long, text string")))
    reads_ = spark.createDataFrame([(1, text.lower()[2:34]), (2, "asia")], READS)
    monkeypatch.setattr(queries, "_place_graph", lambda *_: g)
    monkeypatch.setattr(queries, "_item_reads", lambda *_: reads_)
    assert rows(entry.queries()["align_halo"](spark, SF), "read_id", "score") == rows(alignment.align_best(g, reads_), "read_id", "score")


def test_planner_chooses_by_size(spark):
    g, _ = random_graph(spark, 2)
    r = spark.createDataFrame([(1, "abc")], READS)
    assert planner.choose(g, r).form == "broadcast" and planner.choose(g, r, in_memory=1).form == "halo"
    long = spark.createDataFrame([(1, "a" * 1000)], READS)
    assert planner.choose(g, long, in_memory=1).form == "relational"


def test_entry(spark):
    assert entry.entry(spark).count() > 0
