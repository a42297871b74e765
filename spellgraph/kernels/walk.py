"""Columns of all nodes by a walk that merges before it steps.

A step is linear over row-wise minima, so a node's column is one step from the minimum of its tails' columns. Nodes with the same
tails share that minimum (a junction), a node with one tail needs no merge, and the value above a slice never differs by more than
one between the two ends of a step. Sources step from the virtual start. Regions without cycles are passed once; inside a cyclic one
all columns start as ramps, upper bounds, and nodes are passed in depth-first order while a tail's column has changed.

Two forms of column: lanes (64 rows of many reads at once, slice by slice) and whole (all rows of one read as two integers). Counted
puts the columns of many reads side by side in two integers, to count how often columns are computed.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from spellgraph.kernels import word as W

START = -1
ONE = np.uint64(1)
#: The numbers of ones in a byte up to each of its bits, as eight bytes of a word.
_SUMS = np.cumsum(np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little"), axis=1, dtype=np.uint8).view(np.uint64).ravel()
#: Times a byte: the byte in each of a word's eight.
_BYTES = np.uint64(0x0101010101010101)


@dataclass
class Program:
    """source: per node the column it steps from, a node, a junction (n + its number) or START; members: the junctions' nodes;
    regions: (nodes in walking order, whether cyclic) in topological order; uses: per column how many others read it; readers: per
    node the junctions and nodes that read it."""

    source: list[int]
    members: list[tuple[int, ...]]
    regions: list[tuple[list[int], bool]]
    uses: list[int]
    readers: list[list[int]]
    heads_of: list[list[int]]


def depth_first(heads: list[list[int]], region: list[int]) -> list[int]:
    """The region's nodes in reverse postorder: most edges go forward."""
    inside, seen, post = set(region), set(), []
    for root in region:
        if root in seen:
            continue
        seen.add(root)
        work = [(root, iter(heads[root]))]
        while work:
            v, rest = work[-1]
            for h in rest:
                if h in inside and h not in seen:
                    seen.add(h)
                    work.append((h, iter(heads[h])))
                    break
            else:
                post.append(v)
                work.pop()
    return post[::-1]


def compiled(heads: list[list[int]], tails: list[list[int]], regions: list[list[int]]) -> Program:
    n = len(tails)
    source, members, number = [], [], {}
    for t in tails:
        if len(t) < 2:
            source.append(t[0] if t else START)
        else:
            key = tuple(t)
            if key not in number:
                number[key] = len(members)
                members.append(key)
            source.append(n + number[key])
    uses, readers, heads_of = [0] * (n + len(members)), [[] for _ in range(n)], [[] for _ in members]
    for v, s in enumerate(source):
        if s != START:
            uses[s] += 1
        if s >= n:
            heads_of[s - n].append(v)
        elif s != START:
            readers[s].append(v)
    for j, m in enumerate(members):
        for t in m:
            uses[t] += 1
            readers[t].append(n + j)
    walked = []
    for r in regions:
        cyclic = len(r) > 1 or r[0] in heads[r[0]]
        walked.append((depth_first(heads, r) if cyclic else r, cyclic))
    return Program(source, members, walked, uses, readers, heads_of)


class _Walk:
    """The order of work; columns, steps and merges are the subclass's. stay: columns are kept after their last use; most_live: the
    most nodes whose columns were held at once."""

    def __init__(self, p: Program, stay: bool = False):
        self.p, self.n, self.stay = p, len(p.source), stay
        self.col: list = [None] * (self.n + len(p.members))
        self.left = list(p.uses)
        self.steps = self.merges = self.sweeps = self.live = self.most_live = 0

    def run(self) -> None:
        p, n, col, left = self.p, self.n, self.col, self.left
        for region, cyclic in p.regions:
            if cyclic:
                self._cycle(region)
                continue
            (v,) = region
            s = p.source[v]
            if s >= n and col[s] is None:
                col[s] = self.joined(s - n)
                for t in p.members[s - n]:
                    self._used(t)
            col[v] = self.stepped(v, s, None)
            self.live += 1
            self.most_live = max(self.most_live, self.live)
            self.finished(v)
            if s != START:
                self._used(s)
            if not left[v] and not self.stay:
                self.live -= 1
                self.drop(v)

    def _used(self, c: int) -> None:
        self.left[c] -= 1
        if not self.left[c] and not (self.stay and c < self.n):
            self.live -= c < self.n
            self.drop(c)

    def _cycle(self, region: list[int]) -> None:
        p, n, col = self.p, self.n, self.col
        inside = set(region)
        for v in region:
            col[v] = self.ramp(v)
        self.live += len(region)
        self.most_live = max(self.most_live, self.live)
        joints = {p.source[v] for v in region if p.source[v] >= n}
        fresh = {s for s in joints if col[s] is not None}  # none of their tails is in the region
        met = joints - fresh
        due = dict.fromkeys(region, True)
        waiting = len(region)
        while waiting:
            self.sweeps += 1
            for v in region:
                if not due[v]:
                    continue
                due[v] = False
                waiting -= 1
                s = p.source[v]
                if s >= n and s not in fresh:
                    fresh.add(s)
                    old = col[s]
                    col[s] = self.joined(s - n)
                    if old is not None:
                        self.give_back(old)
                new = self.stepped(v, s, col[v])
                if new is None:
                    continue
                col[v] = new
                for c in p.readers[v]:
                    if c < n:
                        if c in inside and not due[c]:
                            due[c] = True
                            waiting += 1
                    elif c in met:
                        fresh.discard(c)
                        for h in p.heads_of[c - n]:
                            if h in inside and not due[h]:
                                due[h] = True
                                waiting += 1
        for v in region:
            self.finished(v)
        # a junction that also has heads behind the region keeps its column; it is up to date
        for s in met:
            for t in p.members[s - n]:
                self._used(t)
        for v in region:
            if p.source[v] != START:
                self._used(p.source[v])
        for v in region:
            if not self.left[v] and col[v] is not None and not self.stay:
                self.live -= 1
                self.drop(v)


class Lanes(_Walk):
    """One slice of 64 rows: eq gives match masks by label, before the scores above it (nodes, lanes), rows how many rows of the
    slice each lane has (None: all). After run(), end holds the scores at the slice's last row."""

    def __init__(self, p: Program, labels: list[str], eq: dict[str, np.ndarray], before: np.ndarray, first_row: int, rows: np.ndarray | None):
        super().__init__(p)
        self.labels, self.eq, self.before, self.first = labels, eq, before, first_row
        lanes = self.lanes = before.shape[1]
        self.end = np.empty_like(before)
        self.none = np.zeros(lanes, np.uint64)
        self.x, self.t, self.u, self.e = (np.empty(lanes, np.uint64) for _ in range(4))
        self.up, self.down = np.empty(lanes, bool), np.empty(lanes, bool)
        self.a, self.b = np.empty(lanes, np.uint8), np.empty(lanes, np.uint8)
        self.below = None if rows is None else np.where(rows >= 64, ~np.uint64(0), (ONE << (rows.astype(np.uint64) & np.uint64(63))) - ONE)
        self.free: list = []
        self.top: dict[int, np.ndarray] = {}
        self.level = np.full(lanes, first_row, before.dtype)
        self.begin = (np.full(lanes, ~np.uint64(0)), self.none)

    def _row(self):
        return self.free.pop() if self.free else (np.empty(self.lanes, np.uint64), np.empty(self.lanes, np.uint64))

    def give_back(self, column) -> None:
        self.free.append(column)

    def drop(self, c: int) -> None:
        self.free.append(self.col[c])
        self.col[c] = None

    def above(self, c: int) -> np.ndarray:
        return self.level if c == START else self.before[c] if c < self.n else self.top[c]

    def ramp(self, v: int):
        column = self._row()
        column[0].fill(~np.uint64(0))
        column[1].fill(0)
        return column

    def joined(self, j: int):
        m = self.p.members[j]
        vp, vn = self.col[m[0]]
        top = self.before[m[0]]
        for t in m[1:]:
            q = self.col[t]
            top, vp, vn = W.merge_chunked((top, vp, vn), (self.before[t], *q), 64)
            self.merges += self.lanes
        self.top[self.n + j] = top
        column = self._row()
        np.copyto(column[0], vp)
        np.copyto(column[1], vn)
        return column

    def stepped(self, v: int, s: int, old):
        """The column of v; with an old one None if it is the same."""
        vp, vn = self.begin if s == START else self.col[s]
        eq = self.eq.get(self.labels[v], self.none)
        out = self._row()
        op, on = out
        x, t, u = self.x, self.t, self.u
        np.bitwise_or(eq, vn, out=x)
        if self.first:
            top, here = self.above(s), self.before[v]
            down = np.less(here, top, out=self.down)
            eq = np.bitwise_or(eq, down, out=self.e)
        np.bitwise_and(eq, vp, out=t)
        np.add(t, vp, out=t)
        np.bitwise_xor(t, vp, out=t)
        np.bitwise_or(t, eq, out=t)
        np.bitwise_or(t, vp, out=u)
        np.invert(u, out=u)
        np.bitwise_or(u, vn, out=u)
        np.bitwise_and(vp, t, out=t)
        np.left_shift(u, ONE, out=u)
        np.left_shift(t, ONE, out=t)
        if self.first:
            np.bitwise_or(u, np.greater(here, top, out=self.up), out=u)
            np.bitwise_or(t, down, out=t)
        np.bitwise_or(x, u, out=op)
        np.invert(op, out=op)
        np.bitwise_or(op, t, out=op)
        np.bitwise_and(u, x, out=on)
        self.steps += self.lanes
        if old is not None:
            np.bitwise_xor(op, old[0], out=x)
            np.bitwise_xor(on, old[1], out=u)
            np.bitwise_or(x, u, out=x)
            if not x.any():
                self.free.append(out)
                return None
            self.free.append(old)
        return out

    def finished(self, v: int) -> None:
        vp, vn = self.col[v]
        if self.below is not None:
            vp, vn = np.bitwise_and(vp, self.below, out=self.x), np.bitwise_and(vn, self.below, out=self.u)
        end = self.end[v]
        np.add(self.before[v], np.bitwise_count(vp, out=self.a), out=end)
        np.subtract(end, np.bitwise_count(vn, out=self.b), out=end)


class Whole(_Walk):
    """All rows of one read, or the rows of a slice seq below the scores before (None: all 0). After run(), end holds the last row;
    with stay, col the columns (up, down) of all nodes."""

    def __init__(self, p: Program, labels: list[str], seq: str, stay: bool = False, before: list[int] | None = None, first_row: int = 0):
        super().__init__(p, stay)
        m = self.m = len(seq)
        self.mask, self.bytes = (1 << m) - 1, (m + 7) // 8
        self.labels, self.eq = labels, W.masks(seq, 0, m)
        self.kind = np.int16 if m < 1 << 13 else np.int32
        self.before, self.first, self.top = before, first_row, {}
        self.end = [0] * self.n

    def give_back(self, column) -> None:
        pass

    def drop(self, c: int) -> None:
        self.col[c] = None

    def ramp(self, v: int):
        return self.mask, 0

    def above(self, c: int) -> int:
        return self.first if c == START else self.before[c] if c < self.n else self.top[c]

    def joined(self, j: int):
        m = self.p.members[j]
        out, top = self.col[m[0]], self.before[m[0]] if self.before else 0
        for t in m[1:]:
            start = top - self.before[t] if self.before else 0
            if start or self.col[t] != out:
                out = self.merged(out, self.col[t], start)
                top -= max(start, 0)
                self.merges += 1
        self.top[self.n + j] = top
        return out

    def merged(self, a, b, start: int = 0):
        """Row-wise minimum of a, which begins higher than b by start: the sign of the difference in every row decides as in
        word.merge_chunked."""
        k, mask = self.bytes, self.mask
        bits = np.unpackbits(np.frombuffer(b"".join([x.to_bytes(k, "little") for x in (*a, *b)]), np.uint8), bitorder="little").view(np.int8).reshape(4, -1)
        d = np.cumsum(bits[0] - bits[1] - bits[2] + bits[3], dtype=self.kind)
        less = int.from_bytes(np.packbits(d > -start, bitorder="little").tobytes(), "little") & mask
        more = int.from_bytes(np.packbits(d < -start, bitorder="little").tobytes(), "little") & mask
        up_less, up_more = (less << 1) | (start > 0), (more << 1) | (start < 0)
        of_b = less | (~more & up_less)
        cross = (less & up_more) | (more & up_less)
        keep = ~cross & mask
        return ((a[0] & ~of_b) | (b[0] & of_b)) & keep, ((a[1] & ~of_b) | (b[1] & of_b)) & keep

    def stepped(self, v: int, s: int, old):
        mask = self.mask
        vp, vn = (mask, 0) if s == START else self.col[s]
        e = self.eq.get(self.labels[v], 0)
        xv = e | vn
        if self.before:
            hin = self.before[v] - self.above(s)
            if hin < 0:
                e |= 1
            xh = (((e & vp) + vp) ^ vp) | e
            ph, mh = (vn | ~(xh | vp)) << 1 | (hin > 0), (vp & xh) << 1 | (hin < 0)
        else:
            xh = (((e & vp) + vp) ^ vp) | e
            ph, mh = (vn | ~(xh | vp)) << 1, (vp & xh) << 1
        self.steps += 1
        out = (mh | ~(xv | ph)) & mask, ph & xv & mask
        return None if out == old else out

    def finished(self, v: int) -> None:
        vp, vn = self.col[v]
        self.end[v] = vp.bit_count() - vn.bit_count() + (self.before[v] if self.before else 0)

    def value(self, v: int, row: int) -> int:
        """Score of node v at a row, from kept columns of a whole read."""
        below = (1 << row) - 1
        vp, vn = self.col[v]
        return (vp & below).bit_count() - (vn & below).bit_count()


def before_cycles(p: Program) -> list[bool]:
    """Per node whether it lies on a cycle or a cycle is reachable from it."""
    n, found = len(p.source), [False] * len(p.source)
    work = [v for region, cyclic in p.regions if cyclic for v in region]
    for v in work:
        found[v] = True
    while work:
        s = p.source[work.pop()]
        for t in () if s == START else (s,) if s < n else p.members[s - n]:
            if not found[t]:
                found[t] = True
                work.append(t)
    return found


class Counted(_Walk):
    """Counts in steps the columns that Whole (each) or Lanes compute for the reads' slices seqs, in the same order of work.

    Columns of all slices stand side by side in two integers, each in a field of whole bytes with two unused bits at least on top,
    which stop carries. Where no cycle is reachable a column is computed once whatever its value is, so it is counted only. each: a
    read's column is counted where one of its own tails has changed; else where that of any read has, as lanes go together. rows: of
    the slices' columns; before: the scores above them (nodes, reads), None for none; last: scores below aren't wanted."""

    def __init__(self, p: Program, labels: list[str], seqs: list[str], rows: list[int], each: bool, before: np.ndarray | None = None, first_row: int = 0, last: bool = True):
        super().__init__(p)
        self.labels, self.each, self.before, self.first, self.last = labels, each, before, first_row, last
        self.needed = before_cycles(p)
        n, k = self.n, len(seqs)
        heads = [[v for v in h if self.needed[v]] for h in p.heads_of]
        self.left = [sum(bool(heads[c - n]) if c >= n else self.needed[c] for c in r) for r in p.readers] + [len(h) for h in heads]
        self.count, self.width = k, (max(rows) + 9) // 8
        self.mask = self.fields([(1 << m) - 1 for m in rows])
        self.top_bits = self.fields([1 << (8 * self.width - 1)] * k)
        self.fill = self.fields([(1 << (8 * self.width - 1)) - 1] * k)
        tables = [W.masks(s, 0, m) for s, m in zip(seqs, rows)]
        self.eq = {ch: self.fields([t.get(ch, 0) for t in tables]) for ch in set().union(*tables)}
        self.level = None if before is None else np.full(k, first_row, before.dtype)
        self.sides: dict[int, tuple[int, int]] = {}
        self.top: dict[int, np.ndarray] = {}
        self.end = None if last else np.zeros((n, k), np.int32)

    def fields(self, values: list[int]) -> int:
        return int.from_bytes(b"".join([x.to_bytes(self.width, "little") for x in values]), "little")

    def bits(self, x: int) -> np.ndarray:
        return np.frombuffer(x.to_bytes(self.count * self.width, "little"), np.uint8)

    def lowest(self, flags: np.ndarray) -> int:
        """A field's lowest bit for each read with the flag."""
        x = np.zeros((self.count, self.width), np.uint8)
        x[:, 0] = flags
        return int.from_bytes(x.tobytes(), "little")

    def run(self) -> None:
        for region, cyclic in self.p.regions:
            if not cyclic and not self.needed[region[0]]:
                self.steps += self.count
        self.p = Program(self.p.source, self.p.members, [r for r in self.p.regions if self.needed[r[0][0]]], self.p.uses, self.p.readers, self.p.heads_of)
        super().run()

    def give_back(self, column) -> None:
        pass

    def drop(self, c: int) -> None:
        self.col[c] = None

    def joined(self, j: int):
        m = self.p.members[j]
        out, top = self.col[m[0]], None if self.before is None else self.before[m[0]]
        for t in m[1:]:
            start = None if top is None else top - self.before[t]
            if (start is not None and start.any()) or self.col[t] != out:
                out = self.merged(out, self.col[t], start)
                top = None if top is None else np.minimum(top, self.before[t])
        if top is not None:
            self.top[self.n + j] = top
        return out

    def merged(self, a, b, start: np.ndarray | None):
        """As Whole.merged, field by field: differences run over bytes, and inside a byte come from a table."""
        mask, up_less, up_more = self.mask, 0, 0
        inner = _SUMS.take(self.bits(a[0]))
        inner += _SUMS.take(self.bits(b[1]))
        d = inner.view(np.int8)
        for x in (a[1], b[0]):
            d -= _SUMS.take(self.bits(x)).view(np.int8)
        d = d.reshape(-1, 8)
        moved = d[:, 7]
        far = np.cumsum(moved, dtype=np.int32)
        far -= moved
        far = far.reshape(self.count, -1)
        shift = far[:, 0].copy()
        if start is not None:
            shift -= start
            up_less, up_more = self.lowest(start > 0), self.lowest(start < 0)
        far -= shift[:, None]
        np.minimum(np.maximum(far, -100, out=far), 100, out=far)  # a byte moves it by 16 at most
        d = d.ravel()
        d += (far.astype(np.uint8).ravel() * _BYTES).view(np.int8)
        less = int.from_bytes(np.packbits(d > 0, bitorder="little").tobytes(), "little") & mask
        more = int.from_bytes(np.packbits(d < 0, bitorder="little").tobytes(), "little") & mask
        up_less |= less << 1
        up_more |= more << 1
        of_b = less | ((mask ^ more) & up_less)
        keep = mask ^ ((less & up_more) | (more & up_less))
        of_a = mask ^ of_b
        return ((a[0] & of_a) | (b[0] & of_b)) & keep, ((a[1] & of_a) | (b[1] & of_b)) & keep

    def side(self, v: int, s: int) -> tuple[int, int]:
        """Lowest bits of the reads whose score above the column falls, and rises, from what v steps from."""
        if v not in self.sides:
            here, there = self.before[v], self.level if s == START else self.before[s] if s < self.n else self.top[s]
            self.sides[v] = self.lowest(here < there), self.lowest(here > there)
        return self.sides[v]

    def computed(self, v: int, s: int):
        mask = self.mask
        vp, vn = (mask, 0) if s == START else self.col[s]
        e = self.eq.get(self.labels[v], 0)
        x = e | vn
        if self.before is None:
            t = (((e & vp) + vp) ^ vp) | e
            ph, mh = (vn | ((t | vp) ^ mask)) << 1, (vp & t) << 1
        else:
            falls, rises = self.side(v, s)
            e |= falls
            t = (((e & vp) + vp) ^ vp) | e
            ph, mh = (vn | ((t | vp) ^ mask)) << 1 | rises, (vp & t) << 1 | falls
        return (mh | ((x | ph) ^ mask)) & mask, ph & x

    def stepped(self, v: int, s: int, old):
        self.steps += self.count
        return self.computed(v, s)

    def _cycle(self, region: list[int]) -> None:
        p, n, col, each, every, fill = self.p, self.n, self.col, self.each, self.top_bits, self.fill
        inside = set(region)
        for v in region:
            col[v] = self.mask, 0
        met = {p.source[v] for v in region if p.source[v] >= n}
        fresh = {s for s in met if col[s] is not None}
        met -= fresh
        due, visits = dict.fromkeys(region, every), {}  # by the fields' top bits
        waiting = len(region)
        while waiting:
            for v in region:
                d = due[v]
                if not d:
                    continue
                due[v] = 0
                waiting -= 1
                visits[d] = visits.get(d, 0) + 1
                s = p.source[v]
                if s >= n and s not in fresh:
                    fresh.add(s)
                    col[s] = self.joined(s - n)
                old, new = col[v], self.computed(v, s)
                if new == old:
                    continue
                col[v] = new
                changed = (((old[0] ^ new[0]) | (old[1] ^ new[1])) + fill) & every if each else every
                for c in p.readers[v]:
                    if c < n:
                        heads = (c,)
                    elif c in met:
                        fresh.discard(c)
                        heads = p.heads_of[c - n]
                    else:
                        continue
                    for h in heads:
                        if h in inside:
                            if not due[h]:
                                waiting += 1
                                due[h] = changed
                            elif due[h] is not every:
                                due[h] |= changed
        self.steps += sum(k * d.bit_count() for d, k in visits.items())
        for v in region:
            self.finished(v)
        for s in met:
            for t in p.members[s - n]:
                self._used(t)
        for v in region:
            if p.source[v] != START:
                self._used(p.source[v])
        for v in region:
            if not self.left[v] and col[v] is not None:
                self.drop(v)

    def finished(self, v: int) -> None:
        if self.end is None:
            return
        up, down = (np.bitwise_count(self.bits(x)).reshape(self.count, -1).sum(1, dtype=np.int32) for x in self.col[v])
        self.end[v] = up - down if self.before is None else self.before[v] + up - down
