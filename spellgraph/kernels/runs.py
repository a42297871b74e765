"""Rows of all nodes as bits: unbranched runs of nodes are the word, and characters of the read step it.

Neighbours of a run differ by at most one, so a row is two bits a node, and all runs of the graph and many reads are one long number
in 64-bit words, with an unused bit before each run, which stops carries. Before a run stands the minimum of its head's tails; a row of that minimum
also moves by at most one. The row is taken twice: with minima that rise by one, an upper bound, and with the right ones. Between,
minima go round from run to run as plain numbers, as a lower one reaches a run's nodes only along its edges, at one a step; so cycles
end too.
"""

from __future__ import annotations

import numpy as np

from spellgraph.kernels.csr import Csr

#: Bits of one number: nodes and unused bits of a graph, times reads.
ROW_BITS = 1 << 18
#: Nodes a run, on average, from which rows of bits take less than columns do.
RUN_NODES = 8


class Runs:
    """at: per node its bit; first: the first bit of each run, runs with most tails first; outs: nodes that are tails of a run's head,
    with their bit, run and distance from what stands before it, those of runs without tails last; tails[j]: the places in outs of the
    j-th tails of the first runs; starts: first bits of runs without tails."""

    def __init__(self, g: Csr):
        n = len(g)
        after: list[int | None] = [None] * n
        head = [True] * n
        for v, t in enumerate(g.tails):
            if len(t) == 1 and t[0] != v and after[t[0]] is None:
                after[t[0]], head[v] = v, False
        runs, seen = [], [False] * n
        for start in [v for v in range(n) if head[v]] + list(range(n)):  # the latter: runs that are cycles
            v, run = start, []
            while v is not None and not seen[v]:
                seen[v] = True
                run.append(v)
                v = after[v]
            if run:
                runs.append(run)
        runs.sort(key=lambda r: -len(g.tails[r[0]]))
        self.size = len(runs)
        length = np.array([len(r) for r in runs], np.int64)
        begin = np.cumsum(length + 1) - length
        self.order = np.array([v for r in runs for v in r], np.int64)
        self.run = np.repeat(np.arange(self.size), length)
        self.at = np.empty(n, np.int64)
        self.at[self.order] = np.arange(n) + self.run + 1
        self.words = -(-(n + self.size) // 64)
        tailed = sum(bool(g.tails[r[0]]) for r in runs)
        self.first, self.starts = begin[:tailed], begin[tailed:]
        sets = [g.tails[r[0]] for r in runs[:tailed]]
        named = np.array([t for s in sets for t in s], np.int64)
        found = np.unique(self.at[named])  # by bit, so by run
        self.outs, flat, ends = len(found), np.searchsorted(found, self.at[named]), np.cumsum([len(s) for s in sets])
        self.tails = [flat[[e - len(s) + j for s, e in zip(sets, ends.tolist()) if len(s) > j]] for j in range(len(sets[0]) if sets else 0)]
        self.out_byte, self.out_bit = found >> 3, (found & 7).astype(np.uint8)
        self.out_run = np.searchsorted(begin, found, side="right") - 1
        self.out_run = self.out_run[self.out_run < tailed]
        self.out_far = (found[: len(self.out_run)] - begin[self.out_run] + 1).astype(np.int32)

    @classmethod
    def of_graph(cls, g: Csr) -> Runs:
        if "_runs" not in g.__dict__:
            g.__dict__["_runs"] = cls(g)
        return g.__dict__["_runs"]

    def bits(self, at: np.ndarray) -> np.ndarray:
        x = np.zeros(self.words * 64, np.uint8)
        x[at] = 1
        return np.packbits(x, bitorder="little").view(np.uint64)


def long_runs(g: Csr) -> bool:
    """Whether the graph's runs are long enough for rows of bits."""
    return len(g) >= RUN_NODES * max(Runs.of_graph(g).size, 1)


def last_rows(g: Csr, reads: list[str]) -> np.ndarray:
    """Per node and read the least edit distance between the whole read and a path ending there: (nodes, reads)."""
    out = np.zeros((len(g), len(reads)), np.int32)
    order = sorted((k for k, r in enumerate(reads) if r), key=lambda k: -len(reads[k]))
    if not len(g) or not order:
        return out
    runs = Runs.of_graph(g)
    labels = np.array(g.labels)
    chars = {ch: k for k, ch in enumerate(sorted(set("".join(reads))))}
    match = np.stack([runs.bits(runs.at[labels == ch]) for ch in chars])
    width = max(1, ROW_BITS // (runs.words * 64))
    for lo in range(0, len(order), width):
        part = order[lo : lo + width]
        table = np.zeros((len(part), len(reads[part[0]])), np.int64)
        for lane, k in enumerate(part):
            table[lane, : len(reads[k])] = [chars[ch] for ch in reads[k]]
        _batch(runs, match, table, [len(reads[k]) for k in part], part, out)
    return out


def _batch(runs: Runs, match: np.ndarray, table: np.ndarray, lengths: list[int], reads: list[int], out: np.ndarray) -> None:
    """last_rows of some reads, longest first, by the number of their characters in match."""
    count, inner = len(lengths), len(runs.out_run)
    every = lambda at: np.tile(runs.bits(at), count)
    nodes, starts = every(runs.at), every(runs.starts)
    follow = nodes & ~every(runs.first) & ~starts
    vp, vn = np.zeros_like(nodes), np.zeros_like(nodes)
    tails, low = np.zeros((count, runs.outs), np.int32), np.zeros((count, len(runs.first)), np.int32)
    spare = np.zeros((2, count, runs.words * 64), np.uint8)
    for r in range(lengths[0]):
        eq = match.take(table[:count, r], axis=0).ravel()
        ph, mh = _moved(eq, vp, vn, nodes)
        fall = None
        if len(runs.first):
            tails += _picked(runs, ph, count)
            tails -= _picked(runs, mh, count)
            while True:
                least = tails.take(runs.tails[0], axis=1)
                for t in runs.tails[1:]:
                    np.minimum(least[:, : len(t)], tails.take(t, axis=1), out=least[:, : len(t)])
                along = least.take(runs.out_run, axis=1)
                along += runs.out_far
                if not (along < tails[:, :inner]).any():
                    break
                np.minimum(tails[:, :inner], along, out=tails[:, :inner])
            spare[0][:, runs.first], spare[1][:, runs.first] = least > low, least < low
            low = least
            rise, fall = np.packbits(spare, axis=None, bitorder="little").view(np.uint64).reshape(2, -1)
            rise = rise | starts
            ph, mh = _moved(eq | fall, vp, vn, nodes)
        ph, mh = _up(ph, follow), _up(mh, follow)
        ph |= starts if fall is None else rise
        if fall is not None:
            mh |= fall
        eq |= vn
        np.bitwise_and(ph, eq, out=vn)
        np.bitwise_or(eq, ph, out=eq)
        np.invert(eq, out=eq)
        np.bitwise_and(eq, nodes, out=eq)
        np.bitwise_or(mh, eq, out=vp)
        vn &= nodes
        keep = count
        while keep and lengths[keep - 1] == r + 1:
            keep -= 1
        if keep == count:
            continue
        for k in range(keep, count):
            p, q = (np.unpackbits(x.reshape(count, -1)[k].view(np.uint8), bitorder="little").view(np.int8) for x in (vp, vn))
            # one running sum over all runs, less what it is before each of them
            d = np.cumsum(p - q, dtype=np.int32)
            above = np.concatenate((low[k], np.full(runs.size - low.shape[1], r + 1, np.int32)))
            before = np.concatenate((runs.first, runs.starts)) - 1
            out[runs.order, reads[k]] = d[runs.at[runs.order]] + (above - d[before])[runs.run]
        count = keep
        nodes, starts, follow, vp, vn = (x[: keep * runs.words] for x in (nodes, starts, follow, vp, vn))
        tails, low, spare = tails[:keep], low[:keep], np.ascontiguousarray(spare[:, :keep])


def _picked(runs: Runs, x: np.ndarray, count: int) -> np.ndarray:
    """The bits of the runs' outs: (reads, outs)."""
    return x.view(np.uint8).reshape(count, -1).take(runs.out_byte, axis=1) >> runs.out_bit & np.uint8(1)


def _up(x: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """x moved by one bit to the next nodes, under a mask."""
    out = x << np.uint64(1)
    out[1:] |= x[:-1] >> np.uint64(63)
    out &= mask
    return out


def _moved(eq: np.ndarray, vp: np.ndarray, vn: np.ndarray, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes that are higher, and lower, than in the row before."""
    x = eq & vp
    x += vp
    due = np.flatnonzero((x < vp)[:-1]) + 1  # words that get a carry
    while len(due):
        new = x[due] + np.uint64(1)
        x[due] = new
        due = due[new == 0] + 1
        due = due[due < len(x)]
    x ^= vp
    x |= eq
    mh = vp & x
    x |= vp
    np.invert(x, out=x)
    x &= nodes
    x |= vn
    return x, mh
