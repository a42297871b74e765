"""Cells of many reads at once: on graphs with cycles a row of all nodes and reads is one array, on others a node's column is.

Nodes with the same tails share the minimum over them, so a row takes as many minima as there are distinct sets of tails. Horizontal
terms are repeated from nodes that have improved until none does; where most nodes have one tail they run down whole chains at once.
Reads that begin alike share their first rows.
"""

from __future__ import annotations

import numpy as np

from spellgraph.kernels.csr import Csr
from spellgraph.kernels.runs import Runs, long_runs

#: Nodes times reads of one array, four times as many where cells are bytes.
LANE_CELLS = 1 << 20


class Joints:
    """Distinct sets of tails, largest first: tails[j][:k] are the j-th tails of the first k sets; of: per node its set, -1 without
    tails."""

    def __init__(self, g: Csr):
        number: dict[tuple[int, ...], int] = {}
        own = [number.setdefault(tuple(t), len(number)) if t else -1 for t in g.tails]
        sets = list(number)
        order = sorted(range(len(sets)), key=lambda k: -len(sets[k]))
        place = np.empty(len(sets) + 1, np.int64)
        place[order], place[-1] = np.arange(len(sets)), -1
        self.of = place[np.array(own, np.int64)] if own else np.zeros(0, np.int64)
        self.size = len(sets)
        sets = [sets[k] for k in order]
        self.tails = [np.array([s[j] for s in sets if len(s) > j], np.int64) for j in range(len(sets[0]) if sets else 0)]
        self.heads = np.flatnonzero(self.of >= 0)

    @classmethod
    def of_graph(cls, g: Csr) -> Joints:
        if "_joints" not in g.__dict__:
            g.__dict__["_joints"] = cls(g)
        return g.__dict__["_joints"]

    def fold(self, values: np.ndarray, join, sets: np.ndarray | None = None) -> np.ndarray:
        """join over the tails' values of every set, or of the given ones (ascending)."""
        if sets is None:
            out = values[self.tails[0]]
            for t in self.tails[1:]:
                join(out[: len(t)], values[t], out=out[: len(t)])
            return out
        out = values[self.tails[0][sets]]
        for t in self.tails[1:]:
            k = int(np.searchsorted(sets, len(t)))
            join(out[:k], values[t[sets[:k]]], out=out[:k])
        return out

    def touched(self, moved: np.ndarray) -> np.ndarray:
        """Sets with a moved node (boolean)."""
        return np.flatnonzero(self.fold(moved, np.logical_or))

    def spread(self, cur: np.ndarray, gap: int, source: np.ndarray | None = None) -> None:
        """Lowers cur along the edges at gap a step until nothing changes; source: further values to start from."""
        if not self.size:
            return
        sets, values = None, cur if source is None else source
        if source is None:  # a tail lowers a head only if it is lower than the highest one by more than a gap
            low = (cur < cur.max(axis=0) - cur.dtype.type(gap)).any(axis=1)
            if not low.any():
                return
            if not low.all():
                sets = self.touched(low)
                if not len(sets):
                    return
        while True:
            low = self.fold(values, np.minimum, sets) + cur.dtype.type(gap)
            values = cur
            if sets is None:
                heads, at = self.heads, self.of[self.heads]
            else:
                where = np.full(self.size, -1)
                where[sets] = np.arange(len(sets))
                at = where[self.of[self.heads]]
                heads, at = self.heads[at >= 0], at[at >= 0]
            new = low[at]
            better = (new < cur[heads]).any(axis=1)
            if not better.any():
                return
            heads = heads[better]
            cur[heads] = np.minimum(cur[heads], new[better])
            moved = np.zeros(len(cur), bool)
            moved[heads] = True
            sets = self.touched(moved)
            if not len(sets):
                return
            if len(sets) * 2 > self.size:
                sets = None


class Chains:
    """The nodes as chains along edges, one chain after the other (order, number and place in the chain), and all other edges: cross[j]
    has the j-th of every head."""

    def __init__(self, g: Csr):
        seen, chains = [False] * len(g), []
        for start in sorted(range(len(g)), key=lambda v: len(g.tails[v]) == 1):
            v = None if seen[start] else start
            if v is None:
                continue
            chain = []
            while v is not None:
                seen[v] = True
                chain.append(v)
                v = min((h for h in g.heads[v] if not seen[h]), key=lambda h: len(g.tails[h]), default=None)
            chains.append(chain)
        size = np.array([len(c) for c in chains], np.int64)
        self.order = np.array([v for c in chains for v in c], np.int64)
        self.number = np.repeat(np.arange(len(chains)), size)
        self.place = np.arange(len(g)) - np.repeat(np.cumsum(size) - size, size)
        inside = {(a, b) for c in chains for a, b in zip(c, c[1:])}
        rest = [[t for t in g.tails[v] if (t, v) not in inside] for v in range(len(g))]
        self.cross = []
        for j in range(max(map(len, rest), default=0)):
            heads = [v for v in range(len(g)) if len(rest[v]) > j]
            self.cross.append((np.array([rest[v][j] for v in heads], np.int64), np.array(heads, np.int64)))

    @classmethod
    def of_graph(cls, g: Csr) -> Chains | None:
        """None for graphs on which chains would be short."""
        if "_chains" not in g.__dict__:
            g.__dict__["_chains"] = cls(g) if len(g.out_to) < 2 * len(g) else None
        return g.__dict__["_chains"]

    def spread(self, cur: np.ndarray, gap: int) -> None:
        """As Joints.spread."""
        # later chains lie so much lower that a running minimum never reaches over from one to the next
        fall = int(cur.max(initial=0)) + gap * (int(self.place.max()) + 1) + 1
        slope = self.place * gap + self.number * fall
        slope = slope.astype(np.int32 if int(slope.max()) + fall < 1 << 31 else np.int64)[:, None]
        go = None
        while True:
            these, rise = (self.order, slope) if go is None else (self.order[go], slope[go])
            x = np.take(cur, these, axis=0) - rise
            np.minimum.accumulate(x, axis=0, out=x)
            x += rise
            cur[these] = x
            moved = np.zeros(len(cur), bool)
            for t, h in self.cross:
                low = cur[t] + cur.dtype.type(gap)
                better = (low < cur[h]).any(axis=1)
                if better.any():
                    h, low = h[better], low[better]
                    cur[h] = np.minimum(cur[h], low)
                    moved[h] = True
            if not moved.any():
                return
            due = np.zeros(int(self.number[-1]) + 1, bool)
            due[self.number[moved[self.order]]] = True
            go = np.flatnonzero(due[self.number])


def _shared(g: Csr, reads: list[str], dearest: int):
    """(columns of reads, steps, labels) of parts of the reads: a step has, per prefix of that length, the prefix it continues and its
    character, and which reads end with which of them."""
    order = sorted((k for k, r in enumerate(reads) if r), key=lambda k: reads[k])
    chars = {ch: k for k, ch in enumerate(dict.fromkeys("".join(g.labels) + "".join(reads)))}
    label = np.array([chars[ch] for ch in g.labels], np.int32)[:, None]
    few = _kind(max(map(len, reads), default=0), dearest) is np.int8
    width = max(1, LANE_CELLS * (4 if few else 1) // max(len(g), 1))
    for lo in range(0, len(order) if len(g) else 0, width):
        part = np.array(order[lo : lo + width])
        lengths = np.array([len(reads[k]) for k in part])
        table = np.full((len(part), lengths.max()), -1, np.int32)
        for row, k in enumerate(part.tolist()):
            table[row, : lengths[row]] = [chars[ch] for ch in reads[k]]

        def steps(part=part, lengths=lengths, table=table):
            of, at = np.zeros(len(part), np.int64), np.arange(len(part))
            for r in range(table.shape[1]):
                at = at[lengths[at] > r]
                ch, before = table[at, r], of[at]
                first = np.flatnonzero(np.concatenate(([True], (ch[1:] != ch[:-1]) | (before[1:] != before[:-1]))))
                of[at] = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(at))))
                done = at[lengths[at] == r + 1]
                yield before[first], ch[first], part[done], of[done]

        yield lengths, steps(), label


def _batches(g: Csr, reads: list[str]):
    """(columns of reads, their lengths, characters (-1 behind the end), labels) of parts of the reads, longest first."""
    order = sorted((k for k, r in enumerate(reads) if r), key=lambda k: -len(reads[k]))
    width = max(1, LANE_CELLS // max(len(g), 1))
    chars = {ch: k for k, ch in enumerate(dict.fromkeys("".join(g.labels) + "".join(reads)))}
    label = np.array([chars[ch] for ch in g.labels], np.int32)[:, None]
    for lo in range(0, len(order) if len(g) else 0, width):
        part = order[lo : lo + width]
        lengths = np.array([len(reads[k]) for k in part])
        table = np.full((len(part), lengths.max()), -1, np.int32)
        for row, k in enumerate(part):
            table[row, : lengths[row]] = [chars[ch] for ch in reads[k]]
        yield np.array(part), lengths, table, label


def _kind(longest: int, dearest: int):
    most = (longest + 2) * max(dearest, 1)
    return np.int8 if most < 1 << 6 else np.int16 if most < 1 << 13 else np.int32


def last_rows(g: Csr, reads: list[str], mismatch: int = 1, gap: int = 1, keep: list | None = None) -> np.ndarray:
    """Last row of every read: (nodes, reads). keep collects all rows, for reads of one length."""
    if keep is None and g.acyclic:
        return _columns(g, reads, mismatch, gap)
    if keep is None and long_runs(g):
        return _along_runs(g, reads, mismatch, gap)
    out = np.zeros((len(g), len(reads)), np.int32)
    joints, chains = Joints.of_graph(g), Chains.of_graph(g)
    for lengths, steps, label in _shared(g, reads, mismatch + gap):
        kind = _kind(int(lengths.max()), mismatch + gap)
        prev = np.zeros((len(g), 1), kind)
        for r, (parent, ch, ended, of) in enumerate(steps):
            if len(parent) != prev.shape[1] or (parent != np.arange(len(parent))).any():
                prev = np.take(prev, parent, axis=1)
            cost = (label != ch[None, :]).astype(kind) * kind(mismatch)
            cur = np.minimum(prev + kind(gap), cost + kind(r * gap))
            if joints.size:
                h = joints.heads
                low = joints.fold(prev, np.minimum)[joints.of[h]]
                cur[h] = np.minimum(cur[h], low + cost[h])
                (chains or joints).spread(cur, gap)
            if keep is not None:
                keep.append(cur)
            out[:, ended] = cur[:, of]
            prev = cur
    return out


#: Nodes times reads of a row along runs.
RUN_CELLS = 1 << 18


def _along_runs(g: Csr, reads: list[str], mismatch: int, gap: int) -> np.ndarray:
    """last_rows with the nodes of a run side by side and the minimum of its head's tails before them. Horizontal terms go on from the
    cells that one has lowered, one by one."""
    out = np.zeros((len(g), len(reads)), np.int32)
    runs, size = Runs.of_graph(g), len(g) + Runs.of_graph(g).size
    order = sorted((k for k, r in enumerate(reads) if r), key=lambda k: -len(reads[k]))
    chars = {ch: k for k, ch in enumerate(dict.fromkeys("".join(reads)))}
    label = np.full(size, -1, np.int64)
    label[runs.at] = [chars.get(ch, -1) for ch in g.labels]
    outs = runs.out_byte * 8 + runs.out_bit
    joints = [outs[t] for t in runs.tails]
    before, starts = runs.first - 1, runs.starts - 1
    width = max(1, RUN_CELLS // size)
    for lo in range(0, len(order), width):
        part = order[lo : lo + width]
        lengths = [len(reads[k]) for k in part]
        kind = _kind(lengths[0], mismatch + gap)
        costs = np.stack([label != k for k in range(len(chars))]).astype(kind) * kind(mismatch)
        along = np.full(size, gap, kind)
        along[before] = along[starts] = (np.iinfo(kind).max >> 1) - gap  # nothing goes on from one run to the next
        table = np.zeros((len(part), lengths[0]), np.int64)
        for lane, k in enumerate(part):
            table[lane, : lengths[lane]] = [chars[ch] for ch in reads[k]]
        prev, live = np.zeros((len(part), size), kind), len(part)
        for r in range(lengths[0]):
            cur = costs.take(table[:live, r], axis=0)
            cur[:, 1:] += prev[:, :-1]
            prev += kind(gap)
            np.minimum(cur[:, 1:], prev[:, 1:], out=cur[:, 1:])
            cur[:, starts] = (r + 1) * gap
            cur[:, before] = prev[:, before]  # an upper bound
            low = cur[:, :-1] + along[1:]
            flat, due = cur.reshape(-1), np.flatnonzero(low < cur[:, 1:])
            lanes, at = due // (size - 1), due % (size - 1) + 1
            due = lanes * size + at
            flat[due] = low[lanes, at - 1]
            while True:
                while len(due):
                    due = due[due + 1 < len(flat)] + 1
                    low = flat[due - 1] + along[due % size]
                    better = low < flat[due]
                    due = due[better]
                    flat[due] = low[better]
                if not joints:
                    break
                least = cur.take(joints[0], axis=1)
                for t in joints[1:]:
                    np.minimum(least[:, : len(t)], cur.take(t, axis=1), out=least[:, : len(t)])
                lanes, which = np.nonzero(least < cur.take(before, axis=1))
                if not len(lanes):
                    break
                due = lanes * size + before[which]
                flat[due] = least[lanes, which]
            prev = cur
            while live and lengths[live - 1] == r + 1:
                live -= 1
                out[:, part[live]] = cur[live, runs.at]
            prev = prev[:live]
    return out


#: Rows times reads of a node's column, and reads from which a call a row costs less than one running minimum.
COLUMN_CELLS, ROW_CALLS = 1 << 17, 512


def _columns(g: Csr, reads: list[str], mismatch: int, gap: int) -> np.ndarray:
    """last_rows of an acyclic graph, a node at a time in topological order. Cells are held less their row times gap, so that vertical
    terms are a running minimum; a column is dropped after its last use."""
    out = np.zeros((len(g), len(reads)), np.int32)
    order = sorted((k for k, r in enumerate(reads) if r), key=lambda k: -len(reads[k]))
    while order:
        m = len(reads[order[0]])
        part, order = order[: max(1, COLUMN_CELLS // m)], order[max(1, COLUMN_CELLS // m) :]
        kind = _kind(m, mismatch + 2 * gap)
        lengths, lanes = np.array([len(reads[k]) for k in part]), np.arange(len(part))
        table = np.full((m, len(part)), -1, np.int32)
        for lane, k in enumerate(part):
            table[: lengths[lane], lane] = [ord(ch) for ch in reads[k]]
        cost = {ch: (table != ord(ch)).astype(kind) * kind(mismatch) - kind(gap) for ch in set(g.labels)}
        start, uses = np.zeros((m + 1, len(part)), kind), [len(h) for h in g.heads]
        held: dict[int, np.ndarray] = {}
        joined: dict[tuple[int, ...], list] = {}  # minimum over a set of tails, and how many heads still take it
        for t in g.tails:
            if len(t) > 1:
                joined.setdefault(tuple(t), [None, 0])[1] += 1
        for (v,) in g.regions:
            tails = g.tails[v]
            if len(tails) > 1:
                both = joined[tuple(tails)]
                if both[0] is None:
                    both[0] = np.minimum(held[tails[0]], held[tails[1]])
                    for t in tails[2:]:
                        np.minimum(both[0], held[t], out=both[0])
                low = both[0]
                both[1] -= 1
                if not both[1]:
                    both[0] = None
            else:
                low = held[tails[0]] if tails else start
            cur = np.empty_like(start)
            cur[0] = 0
            np.add(low[:-1], cost[g.labels[v]], out=cur[1:])
            if tails:
                np.minimum(cur[1:], low[1:] + kind(gap), out=cur[1:])
            if len(part) < ROW_CALLS:
                np.minimum.accumulate(cur, axis=0, out=cur)
            else:
                for r in range(1, m + 1):
                    np.minimum(cur[r], cur[r - 1], out=cur[r])
            out[v, part] = cur[lengths, lanes] + lengths * gap
            if uses[v]:
                held[v] = cur
            for t in tails:
                uses[t] -= 1
                if not uses[t]:
                    del held[t]
    return out


def affine_rows(g: Csr, reads: list[str], mismatch: int = 1, opening: int = 1, extending: int = 1) -> np.ndarray:
    """Last row of every read under affine gaps: two further copies of the graph hold open deletions and open insertions."""
    out = np.zeros((len(g), len(reads)), np.int32)
    joints = Joints.of_graph(g)
    for lanes, lengths, table, label in _batches(g, reads):
        far = np.int32(1 << 28)
        main = np.zeros((len(g), len(lanes)), np.int32)
        ins, start, start_ins = np.full_like(main, far), 0, int(far)
        for r in range(int(lengths[0])):
            live = int(np.searchsorted(-lengths, -r, side="left"))
            if live < main.shape[1]:
                main, ins = np.ascontiguousarray(main[:, :live]), np.ascontiguousarray(ins[:, :live])
            cost = (label != table[None, :live, r]).astype(np.int32) * np.int32(mismatch)
            start_ins = min(start + opening + extending, start_ins + extending)
            ins = np.minimum(main + np.int32(opening + extending), ins + np.int32(extending))
            cur = np.minimum(ins, cost + np.int32(start))
            dele = np.full_like(cur, far)
            if joints.size:
                h = joints.heads
                cur[h] = np.minimum(cur[h], joints.fold(main, np.minimum)[joints.of[h]] + cost[h])
                joints.spread(dele, extending, cur + np.int32(opening))
            main, start = np.minimum(cur, dele), start_ins
            done = lengths[:live] == r + 1
            out[:, lanes[:live][done]] = main[:, done]
    return out


def dijkstra_rows(g: Csr, reads: list[str], mismatch: int = 1, gap: int = 1) -> np.ndarray:
    """Last row as shortest paths in the product of graph and read, for all reads: cells are settled bucket by bucket of their distance,
    inside a bucket by rows, as free steps only go down. Costs are positive integers."""
    if min(mismatch, gap) < 1:
        raise ValueError("costs must be positive")
    out = np.zeros((len(g), len(reads)), np.int32)
    joints = Joints.of_graph(g)
    h = joints.heads
    for lanes, lengths, table, label in _batches(g, reads):
        m = int(lengths[0])
        kind = _kind(m, mismatch + gap)
        cost = lambda r: (label != table[None, :, r]).astype(kind) * kind(mismatch)  # noqa: B023, E731
        dist = [np.zeros((len(g), len(lanes)), kind)] + [cost(r) + kind(r * gap) for r in range(m)]
        top = m * gap
        for d in range(top + 1):
            for r in range(m + 1):
                due = dist[r] == d
                if not due.any():
                    continue
                if r < m:
                    np.minimum(dist[r + 1], kind(d + gap), out=dist[r + 1], where=due)
                if joints.size:
                    reach = np.zeros_like(due)
                    reach[h] = joints.fold(due, np.logical_or)[joints.of[h]]
                    np.minimum(dist[r], kind(d + gap), out=dist[r], where=reach)
                    if r < m:
                        np.minimum(dist[r + 1], cost(r) + kind(d), out=dist[r + 1], where=reach)
        for k, (lane, size) in enumerate(zip(lanes.tolist(), lengths.tolist())):
            out[:, lane] = dist[size][:, k]
    return out
