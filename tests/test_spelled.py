"""Reads that paths spell, looked up by rows of bits, against exact states and against alignment."""

import random

import numpy as np

from spellgraph.kernels import solve, spelled
from spellgraph.kernels.csr import Csr
from spellgraph.operators import alignment
from spellgraph.schema import SequenceGraph


def test_smallest_ends(monkeypatch):
    rng = random.Random(1)
    for k in range(150):
        monkeypatch.setattr(spelled, "EDGE_WORDS", rng.choice([1, 7, 1 << 18]))
        monkeypatch.setattr(spelled, "STATE_WORDS", rng.choice([1, 1 << 22]))
        n = rng.randint(1, 9)
        p = rng.choice([0.1, 0.3])
        e = [(a, b) for a in range(n) for b in range(n) if rng.random() < p]
        g = Csr.build(range(n), [rng.choice("abc") for _ in range(n)], [a for a, _ in e], [b for _, b in e])
        reads = ["".join(rng.choice("abcd"[: rng.randint(1, 4)]) for _ in range(rng.randint(0, 5))) for _ in range(rng.choice([3, 200]))]
        for s, end in zip(reads, spelled.smallest_ends(g, reads).tolist()):
            there = [v for v, x in enumerate(solve.exact_states(g, s)) if s and x >> (len(s) - 1) & 1]
            assert end == (there[0] if there else 0 if not s else -1)
    assert spelled.smallest_ends(Csr.build([], [], [], []), ["a", ""]).tolist() == [-1, -1]


def test_reads_that_are_spelled_are_not_aligned(spark, monkeypatch):
    """The same best scores and nodes; the method gets only the other reads."""
    rng = random.Random(3)
    n = 30
    nodes = spark.createDataFrame([(10 * v - 50, rng.choice("abc")) for v in range(n)], "node_id long, label string")
    edges = spark.createDataFrame(sorted({(10 * rng.randrange(n) - 50, 10 * rng.randrange(n) - 50) for _ in range(70)}), "src long, dst long")
    rows = [(k, "".join(rng.choice("abcd" if k % 3 else "ab") for _ in range(k % 9))) for k in range(120)] + [(200, None), (201, "ab"), (202, "ab")]
    g, reads = SequenceGraph(nodes, edges), spark.createDataFrame(rows, "read_id long, seq string")
    for method, options in (("word", {}), ("cell_lanes", {}), ("cell_lanes", {"mismatch": 3, "gap": 2}), ("word", {"max_distance": 1})):
        wanted = sorted(map(tuple, alignment.align_best(g, reads, method, **options).collect()))
        assert len(wanted) == 122 and 0 < sum(r[1] == 0 for r in wanted) < 122
        assert sorted(map(tuple, alignment.align_best(g, reads, method, spelled_first=True, **options).collect())) == wanted


def test_item_orders_leaves_nothing_to_align(spark, tmp_path, monkeypatch):
    """Orders' strings are paths; rows of cells over the dense graph are not made for them."""
    from spellgraph import queries

    made = []
    monkeypatch.setattr(queries.alignment, "on_reads", lambda g, r, kernel, *a, **b: made.append(kernel) or r.selectExpr("read_id", "0 AS score", "read_id AS node_id"))
    queries.QUERIES["item_orders"](spark, "/root/testdata/sf0.001").collect()
    monkeypatch.undo()
    monkeypatch.setitem(alignment.ALL_READS, "cell_lanes", None)
    g = Csr.build(range(3), list("tep"), [0, 1, 2], [1, 2, 0])
    ids, score, node = made[0](g, [5, 6], ["tepte", "p"])
    assert (ids, list(score), np.array(node).tolist()) == ([5, 6], [0, 0], [1, 2])
