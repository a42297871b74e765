"""Sums of gradients by row, against one choice at a time."""

import numpy as np

from spellgraph.llm import maxent as M


def test_gradients_are_summed_by_row_without_an_index_of_every_child(monkeypatch):
    words = [(f"w{k}".encode(), 60 - k) for k in range(50)]
    m = M.Model(words, 4000, 51, 3, np.full((M.ENDINGS, 2), 5000))
    monkeypatch.setattr(M, "SUMMED", 70)  # several flushes
    monkeypatch.setattr(M, "SLICE", 64)
    monkeypatch.setattr(M.np, "bincount", lambda *_: 1 / 0)  # its index of all children took most of a step
    rng = np.random.default_rng(4)
    n, rows = 1 << m.bits, None
    sums, wanted = M.Sums(m), np.zeros((M.KINDS, n, M.BRANCH + 1))
    for size in (1, 300, 64, 0, 7):
        p = rng.random((size, M.BRANCH)).astype(np.float32)
        child = rng.integers(0, M.BRANCH, size)
        rows = [rng.integers(0, 9, size) for _ in range(M.KINDS)]
        for k in range(M.KINDS):
            for j in range(size):
                wanted[k, rows[k][j]] += [*((np.arange(M.BRANCH) == child[j]) - p[j].astype(float)), 1]
        sums.add(child, rows, p)
    sums.flush()
    sums.flush()
    assert np.allclose(sums.table, wanted, atol=1e-4) and (sums.table[..., M.BRANCH] == wanted[..., M.BRANCH]).all()
