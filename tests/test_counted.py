"""Columns counted side by side are those that the walks compute read by read."""

import random

import pytest

from spellgraph.kernels import solve, walk
from spellgraph.kernels.csr import Csr


@pytest.mark.parametrize("seed", range(40))
def test_counts_of_the_walks(seed, monkeypatch):
    rng = random.Random(seed)
    n = rng.randint(1, 14)
    edges = sorted({(rng.randrange(n), rng.randrange(n)) for _ in range(rng.randint(0, 24))})
    if seed % 4 == 0:
        edges = [(a, b) for a, b in edges if a < b]
    g = Csr.build(range(n), [rng.choice("abc") for _ in range(n)], [a for a, _ in edges], [b for _, b in edges])
    reads = ["".join(rng.choice("abcd") for _ in range(rng.choice((0, 1, 5, 63, 64, 65, 100, 130, 200)))) for _ in range(rng.randint(1, 6))]
    monkeypatch.setattr(solve, "CYCLE_ROWS", rng.choice((2048, 70, 64, 50)))
    for form in ("lanes", "whole"):
        c = solve.Counters()
        solve.last_rows(g, reads, counters=c, form=form)
        assert solve.columns_computed(g, reads, form) == (c.pops, c.words)


def test_makes_no_columns_behind_cycles(monkeypatch):
    """A loop at node 1 of a path of four: 2 and 3 are counted, but not made."""
    g = Csr.build(range(4), list("abca"), [0, 1, 1, 2], [1, 1, 2, 3])
    made, own = set(), walk.Counted.computed
    monkeypatch.setattr(walk.Counted, "computed", lambda self, v, s: made.add(v) or own(self, v, s))
    counted = solve.columns_computed(g, ["abba", "cc"], "whole")
    c = solve.Counters()
    solve.last_rows(g, ["abba", "cc"], counters=c, form="whole")
    assert counted == (c.pops, c.words) and made == {0, 1}
