"""Rows of bits along unbranched runs: against brute force, and chosen where columns are computed many times over."""

import random

import numpy as np
import pytest

from spellgraph.kernels import cell, rows, runs, solve
from spellgraph.kernels.csr import Csr


def drawn(rnd: random.Random, n: int, kind: int) -> Csr:
    if kind:
        edges = {(k, k + 1) for k in range(n - 1) if rnd.random() < 0.8} | {(rnd.randrange(n), rnd.randrange(n)) for _ in range(rnd.randint(0, 3))}
    else:
        edges = {(rnd.randrange(n), rnd.randrange(n)) for _ in range(rnd.randint(0, 2 * n))}
    return Csr.build(range(n), [rnd.choice("abc") for _ in range(n)], [a for a, _ in edges], [b for _, b in edges])


@pytest.mark.parametrize("kind", [0, 1])
def test_runs_are_right_on_any_graph(kind):
    rnd = random.Random(kind)
    for _ in range(60):
        g = drawn(rnd, rnd.randint(1, 12), kind)
        reads = ["".join(rnd.choice("abx") for _ in range(rnd.randint(0, 9))) for _ in range(rnd.randint(0, 5))]
        got = runs.last_rows(g, reads)
        assert got.shape == (len(g), len(reads))
        for k, r in enumerate(reads):
            assert (got[:, k] == (cell.fixpoint(g, r) if r else np.zeros(len(g)))).all()


def looped(n: int) -> Csr:
    """A cycle of n nodes with a branch that leaves it and comes back."""
    rnd = random.Random(n)
    src, dst = [*range(n), 5, n, n + 1], [*range(1, n), 0, n, n + 1, 40]
    return Csr.build(range(n + 2), [rnd.choice("acgt") for _ in range(n + 2)], src, dst)


def test_cyclic_graphs_of_long_runs_take_no_columns(monkeypatch):
    g, rnd = looped(90), random.Random(2)
    reads = ["".join(rnd.choice("acgt") for _ in range(n)) for n in (130, 7, 64, 0, 200)]
    want = solve.last_rows(g, reads, form="lanes")

    def no(*a, **b):
        raise AssertionError("a column was computed")

    monkeypatch.setattr(solve.walk.Lanes, "run", no)
    monkeypatch.setattr(solve.walk.Whole, "run", no)
    assert (solve.last_rows(g, reads) == want).all()
    capped = solve.last_rows(g, reads, max_distance=60)
    assert (capped == np.where(want.min(0) > 60, 61, want)).all()


def test_batches_of_bits_split_the_reads(monkeypatch):
    g, rnd = looped(50), random.Random(3)
    reads = ["".join(rnd.choice("acgt") for _ in range(rnd.randint(1, 90))) for _ in range(9)]
    want = runs.last_rows(g, reads)
    monkeypatch.setattr(runs, "ROW_BITS", 130)
    assert (runs.last_rows(g, reads) == want).all()
    assert (want == solve.last_rows(g, reads, form="whole")).all()


@pytest.mark.parametrize("mismatch, gap", [(1, 1), (3, 2), (1, 4)])
def test_cells_along_runs_are_right_on_any_graph(mismatch, gap):
    rnd = random.Random(mismatch)
    for k in range(60):
        g = drawn(rnd, rnd.randint(1, 12), k % 2)
        reads = ["".join(rnd.choice("abx") for _ in range(rnd.randint(0, 40 if k % 6 == 0 else 9))) for _ in range(rnd.randint(0, 5))]
        got = rows._along_runs(g, reads, mismatch, gap)
        for j, r in enumerate(reads):
            assert (got[:, j] == (cell.two_sweep(g, r, mismatch, gap) if r else np.zeros(len(g)))).all()


def test_the_cell_baseline_goes_along_long_runs(monkeypatch):
    g, rnd = looped(90), random.Random(6)
    reads = ["".join(rnd.choice("acgt") for _ in range(n)) for n in (130, 7, 64, 0, 200)]

    def no(*a, **b):
        raise AssertionError("horizontal terms of all cells")

    monkeypatch.setattr(rows.Chains, "spread", no)
    monkeypatch.setattr(rows.Joints, "spread", no)
    monkeypatch.setattr(rows, "RUN_CELLS", 300)
    assert (cell.two_sweep_lanes(g, reads) == solve.last_rows(g, reads, form="lanes")).all()
