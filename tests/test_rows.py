"""Rows of cells of many reads, against one read at a time."""

import random

import numpy as np
import pytest

from spellgraph.kernels import cell, rows, solve
from spellgraph.kernels.csr import Csr


def _graph(rng: random.Random, n: int, e: int) -> Csr:
    pairs = [(rng.randrange(n), rng.randrange(n)) for _ in range(e)]
    return Csr.build(range(n), [rng.choice("abc") for _ in range(n)], [a for a, _ in pairs], [b for _, b in pairs])


def _chain(n: int) -> Csr:
    return Csr.build(range(n), list("abc" * n)[:n], range(n - 1), range(1, n))


@pytest.mark.parametrize("width", [1 << 20, 30])
def test_rows_of_reads_equal_single_ones(monkeypatch, width):
    monkeypatch.setattr(rows, "LANE_CELLS", width)
    rng = random.Random(5)
    for g in [_graph(rng, n, e) for n, e in ((1, 0), (1, 1), (4, 0), (7, 9), (12, 60), (9, 20))] + [_chain(9)]:
        reads = ["".join(rng.choices("abcd", k=rng.randrange(9))) for _ in range(9)] + [""]
        each = lambda f, *c: np.stack([f(g, r, *c) if r else np.zeros(len(g), np.int32) for r in reads], 1)  # noqa: B023, E731
        for costs in ((1, 1), (3, 2), (1, 4)):
            assert (rows.last_rows(g, reads, *costs) == each(cell.two_sweep, *costs)).all()
            assert (rows.dijkstra_rows(g, reads, *costs) == each(cell.dijkstra, *costs)).all()
        for costs in ((1, 0, 2), (2, 3, 1), (1, 1, 1)):
            assert (rows.affine_rows(g, reads, *costs) == each(cell.two_sweep_affine, *costs)).all()


def test_dense_cyclic_graphs_take_rows(monkeypatch):
    rng = random.Random(6)
    g = _graph(rng, 40, 300)
    assert solve.dense(g) and not solve.dense(_chain(30))
    reads = ["".join(rng.choices("abc", k=70)) for _ in range(3)]
    wanted = solve.last_rows(g, reads, form="lanes")
    walked = [solve.align(g, r, keep="rows") for r in reads]
    monkeypatch.setattr(solve.walk, "Lanes", None)  # neither may walk columns, which are computed many times over here
    monkeypatch.setattr(solve.walk, "Whole", None)
    assert (solve.last_rows(g, reads) == wanted).all()
    assert [solve.align(g, r) for r in reads] == walked
    low = int(wanted.min())
    assert (solve.last_rows(g, reads, max_distance=low)[:, wanted.min(0) > low] == low + 1).all()


def test_equal_reads_are_solved_once(spark, monkeypatch):
    from spellgraph.operators import alignment
    from spellgraph.schema import SequenceGraph

    monkeypatch.setattr(alignment, "MOST_ROWS", 7)
    rng = random.Random(8)
    c = _graph(rng, 9, 30)
    edges = [(v, h) for v, heads in enumerate(c.heads) for h in heads]
    g = SequenceGraph(spark.createDataFrame(list(enumerate(c.labels)), "node_id long, label string"), spark.createDataFrame(edges, "src long, dst long"))
    texts = ["".join(rng.choices("abc", k=k)) for k in (0, 2, 3, 3, 5, 8)]
    reads = [(i, texts[i % 6]) for i in range(60)] + [(5, texts[0]), (99, None)]
    frame = spark.createDataFrame(reads, "read_id long, seq string").coalesce(1)
    wanted = sorted((i, v, int(x)) for i, s in reads if s is not None for v, x in enumerate(cell.two_sweep(c, s)))
    assert sorted(map(tuple, alignment.align_scores(g, frame).collect())) == wanted
    seen = spark.sparkContext.accumulator(0)

    def kernel(graph, ids, seqs):
        seen.add(len(seqs))
        return [ids, [len(s) for s in seqs]]

    import pyarrow as pa

    out = alignment.on_reads(g, frame, kernel, "read_id long, n int", ["read_id", "n"], [pa.int64(), pa.int32()])
    assert sorted(map(tuple, out.collect())) == sorted((i, len(s)) for i, s in reads if s is not None)
    assert seen.value == len(set(texts))
    assert out.rdd.getNumPartitions() == spark.sparkContext.defaultParallelism  # not one task for a small table


def test_rounds_merge_before_they_step():
    rng = random.Random(11)
    for n, e in ((60, 400), (70, 90), (80, 240)):
        g = _graph(rng, n, e)
        reads = ["".join(rng.choices("abcd", k=k)) for k in (1, 5, 64, 70, 130)]
        wanted = np.stack([cell.two_sweep(g, r) for r in reads], 1)
        for mode in ("cyclic", "condensed"):
            for w in (64, 7):
                k = solve.Counters()
                assert (solve.last_rows(g, reads, w, mode=mode, order="rounds", counters=k) == wanted).all()
                assert k.merges < k.edge_steps * max(map(len, g.tails))
        assert (solve.last_rows(g, reads, form="whole") == wanted).all()
    joints = rows.Joints.of_graph(g)
    assert joints.size < len(g)


def test_dense_graphs_take_rounds_for_many_reads_and_words_for_whole_columns(monkeypatch):
    rng = random.Random(12)
    g = _graph(rng, 60, 400)
    reads = ["".join(rng.choices("abc", k=1 + k % 9)) for k in range(300)]
    wanted = np.stack([cell.two_sweep(g, r) for r in reads], 1)
    monkeypatch.setattr(solve, "_sweeps", None)  # a node and a tail at a time
    monkeypatch.setattr(solve.walk, "Whole", None)  # a read at a time
    assert (solve.last_rows(g, reads, mode="cyclic") == wanted).all()
    assert (solve.last_rows(g, reads, form="whole") == wanted).all()


@pytest.mark.parametrize("width", [1 << 20, 40])
def test_cells_of_long_chains_and_common_beginnings(monkeypatch, width):
    monkeypatch.setattr(rows, "LANE_CELLS", width)
    monkeypatch.setattr(rows, "COLUMN_CELLS", width)
    monkeypatch.setattr(rows, "ROW_CALLS", 1 if width > 40 else 512)
    rng = random.Random(13)
    chain = lambda n, *more: Csr.build(range(n), rng.choices("abc", k=n), [*range(n - 1), *(a for a, _ in more)], [*range(1, n), *(b for _, b in more)])
    for g in (chain(150), chain(150, (149, 0)), chain(120, (70, 20), (30, 90), (119, 5)), chain(120, (10, 50), (20, 50), (60, 100)), _graph(rng, 40, 45)):
        text = "".join(g.labels)
        reads = [text[3:60], text[3:60] + "ca", text[3:30], text[3:4], "", text[10:20] + text[40:70], "abcabc", "abcabd", *("".join(rng.choices("abc", k=70)) for _ in range(70))]
        for costs in ((1, 1), (3, 2)):
            wanted = np.stack([cell.two_sweep(g, r, *costs) if r else np.zeros(len(g), np.int32) for r in reads], 1)
            assert (rows.last_rows(g, reads, *costs) == wanted).all()
    assert rows.Chains.of_graph(chain(50, (49, 0))) is not None and rows.Chains.of_graph(_graph(rng, 20, 300)) is None


def test_reads_that_lie_by_their_string_are_dealt_to_all_cores(spark):
    from spellgraph.operators import alignment
    from spellgraph.schema import SequenceGraph

    g = SequenceGraph(spark.createDataFrame([(0, "a"), (1, "b")], "node_id long, label string"), spark.createDataFrame([(0, 1)], "src long, dst long"))
    distinct = spark.range(400).selectExpr("cast(id % 200 as string) AS seq").distinct().selectExpr("cast(seq as long) AS read_id", "seq")
    import pyarrow as pa

    kernel = lambda graph, ids, seqs: [ids, [len(seqs)] * len(seqs)]
    out = alignment.on_reads(g, distinct, kernel, "read_id long, n int", ["read_id", "n"], [pa.int64(), pa.int32()]).collect()
    assert len(out) == 200 and max(r.n for r in out) < 200  # a batch has a task's reads


def test_families_are_dealt_to_several_tasks(spark):
    from spellgraph.operators import compiled

    rows = [(f, 10 * f + k, s) for f in range(8) for k, s in enumerate(("abca", "abba", None, "ba"))]
    g = compiled.partial_order(spark.createDataFrame(rows, "family long, seq_id long, seq string"))
    assert len(g.nodes.inputFiles()) > 1  # a file a task
    one = compiled.grown(["abca", "abba", "ba"])
    assert g.nodes.count() == 8 * len(one[0]) and g.edges.count() == 8 * len(one[1])
