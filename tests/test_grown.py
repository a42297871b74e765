"""Grown graphs against alignment to the graph made anew for each member, without aligning what is spelled already."""

import random

from spellgraph.kernels import cell
from spellgraph.kernels.csr import Csr
from spellgraph.operators import compiled


def by_definition(seqs):
    labels, edges, paths = [], set(), []
    for seq in seqs:
        path = []
        if not labels:
            labels += seq
            path = list(range(len(seq)))
        elif seq:
            g = Csr.build(range(len(labels)), labels, [a for a, _ in edges], [b for _, b in edges])
            for ch, node in cell.threaded(g, seq):
                if node is None or labels[node] != ch:
                    labels.append(ch)
                    node = len(labels) - 1
                path.append(node)
        edges |= set(zip(path, path[1:]))
        paths.append(path)
    return labels, sorted(edges), paths


def members(rng, most):
    return ["".join(rng.choice("abc"[: rng.randint(1, 3)]) for _ in range(rng.randint(0, 14))) for _ in range(rng.randint(1, most))]


def test_grown_is_by_definition():
    rng = random.Random(5)
    for _ in range(80):
        seqs = members(rng, 7)
        assert compiled.grown(seqs) == by_definition(seqs)
    long = ["".join(rng.choice("ab") for _ in range(n)) for n in (130, 140, 9)]  # beyond bytes
    assert compiled.grown(long) == by_definition(long)


def test_spelled_members_are_not_aligned(monkeypatch):
    rng = random.Random(6)
    monkeypatch.setattr(compiled, "LOOKED_UP", 20)
    monkeypatch.setattr(compiled, "THREADED", 2)
    aligned, own = [], compiled.Growing._threaded
    for _ in range(40):
        seqs = members(rng, 60)
        wanted = compiled.grown(seqs)[:2]
        with monkeypatch.context() as m:
            m.setattr(compiled.Growing, "_threaded", lambda g, s: aligned.append(s) or own(g, s))
            g = compiled.Growing()
            g.thread_all(seqs)
        assert (g.labels, sorted(g.edges)) == wanted
    base = "abcabcabca"
    parts = sorted({base[a:b] for a in range(10) for b in range(a + 1, 11)})
    aligned.clear()
    with monkeypatch.context() as m:
        m.setattr(compiled.Growing, "_threaded", lambda g, s: aligned.append(s) or own(g, s))
        compiled.Growing().thread_all([base, "b", *parts, "abba", *parts])
    assert len(aligned) <= 3  # of what lay in the first turn, and abba
