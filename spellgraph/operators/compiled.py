"""Graphs compiled on the driver from a pattern, and graphs grown sequence by sequence."""

from __future__ import annotations

from bisect import insort
from collections import deque
from itertools import chain

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from spellgraph.kernels import solve, spelled
from spellgraph.schema import SequenceGraph


class _Pattern:
    """Positions of a regular expression: each literal is a node, edges follow from what may stand next to each other.

    Known: literals, backslash before a special character, classes [abc] of single characters, groups, | * + and ?.
    """

    def __init__(self, pattern: str):
        self.text, self.at = pattern, 0
        self.labels: list[str] = []
        self.edges: set[tuple[int, int]] = set()
        self.empty, self.first, self.last = self._choice()
        if self.at < len(pattern):
            raise ValueError(f"unexpected {pattern[self.at]!r} at {self.at}")

    def _more(self, *stop: str) -> bool:
        return self.at < len(self.text) and self.text[self.at] not in stop

    def _choice(self):
        empty, first, last = self._sequence()
        while self.at < len(self.text) and self.text[self.at] == "|":
            self.at += 1
            e, f, b = self._sequence()
            empty, first, last = empty or e, first | f, last | b
        return empty, first, last

    def _sequence(self):
        empty, first, last = True, set(), set()
        while self._more("|", ")"):
            e, f, b = self._repeated()
            self.edges |= {(x, y) for x in last for y in f}
            first |= f if empty else set()
            last = b | (last if e else set())
            empty = empty and e
        return empty, first, last

    def _repeated(self):
        empty, first, last = self._atom()
        while self.at < len(self.text) and self.text[self.at] in "*+?":
            kind = self.text[self.at]
            self.at += 1
            if kind != "?":
                self.edges |= {(x, y) for x in last for y in first}
            empty = empty or kind != "+"
        return empty, first, last

    def _atom(self):
        ch = self.text[self.at]
        self.at += 1
        if ch == "(":
            found = self._choice()
            if not self._more() or self.text[self.at] != ")":
                raise ValueError("a group isn't closed")
            self.at += 1
            return found
        if ch in "*+?)":
            raise ValueError(f"unexpected {ch!r} at {self.at - 1}")
        chars = [ch]
        if ch == "[":
            end = self.text.find("]", self.at)
            if end <= self.at:
                raise ValueError("a class isn't closed, or empty")
            chars, self.at = sorted(set(self.text[self.at : end])), end + 1
        elif ch == "\\":
            if not self._more():
                raise ValueError("nothing behind the last backslash")
            chars = [self.text[self.at]]
            self.at += 1
        nodes = set(range(len(self.labels), len(self.labels) + len(chars)))
        self.labels += chars
        return False, nodes, nodes


def from_regex(spark: SparkSession, pattern: str) -> SequenceGraph:
    """The graph whose paths spell the substrings of what the pattern matches: approximate matching of a pattern is alignment to it.

    One node a character of the pattern; ValueError for what _Pattern doesn't know. The empty pattern gives an empty graph.
    """
    p = _Pattern(pattern)
    nodes = spark.createDataFrame(list(enumerate(p.labels)), "node_id long, label string")
    return SequenceGraph(nodes, spark.createDataFrame(sorted(p.edges), "src long, dst long"))


def regex_ends(pattern: str) -> tuple[set[int], set[int]]:
    """Node ids where a whole match may begin, and end."""
    p = _Pattern(pattern)
    return p.first, p.last


#: Sequences that are looked up at once in a growing graph, and threaded into it before the next ones are.
LOOKED_UP, THREADED = 1024, 64


class Growing:
    """An acyclic graph that sequences are threaded into. Cells are held less their row, as a row of an array for each node; nodes of equal
    level (their longest path from a source) are taken at once, and only what a sequence has added is made anew."""

    def __init__(self):
        self.labels: list[str] = []
        self.tails: list[list[int]] = []
        self.heads: list[list[int]] = []
        self.levels: list[int] = []
        self.edges: set[tuple[int, int]] = set()
        self._made = None

    def _node(self, label: str) -> int:
        self.labels.append(label)
        self.tails.append([])
        self.heads.append([])
        self.levels.append(0)
        return len(self.labels) - 1

    def _edge(self, a: int, b: int) -> None:
        if (a, b) in self.edges:
            return
        self.edges.add((a, b))
        insort(self.tails[b], a)
        self.heads[a].append(b)
        due = [(b, self.levels[a] + 1)]
        while due:
            v, level = due.pop()
            if level > self.levels[v]:
                self.levels[v] = level
                due += [(h, level + 1) for h in self.heads[v]]

    def _arrays(self):
        """(place of each node by level, ends of the levels, their tails' places, first tail and label of each place); the place behind
        all nodes is the virtual start, the tail of nodes without one."""
        if self._made is None or len(self._made[0]) != len(self.labels) or self._made[-1] != len(self.edges):
            n, level = len(self.labels), np.array(self.levels)
            order = np.argsort(level, kind="stable")
            place = np.empty(n + 1, np.int64)
            place[order], place[n] = np.arange(n), n
            sets = [self.tails[v] or [n] for v in order.tolist()]
            flat = place[np.fromiter(chain.from_iterable(sets), np.int64)]
            first = np.concatenate(([0], np.cumsum([len(x) for x in sets])))
            ends = np.searchsorted(level[order], np.arange(level.max() + 2))
            letters = {ch: k for k, ch in enumerate(dict.fromkeys(self.labels))}
            label = np.array([letters[ch] for ch in self.labels])[order]
            self._made = place[:n], ends.tolist(), flat, first, label, letters, len(self.edges)
        return self._made

    def _threaded(self, seq: str) -> list[tuple[str, int, int]]:
        """The operations of solve.align."""
        place, ends, flat, first, label, letters, _ = self._arrays()
        n, m = len(self.labels), len(seq)
        kind = np.int8 if m < 127 else np.int16 if m < 1 << 14 else np.int32
        cost = np.array([[ch != other for other in seq] for ch in letters], kind) - kind(1)
        held = np.zeros((n + 1, m + 1), kind)
        for lo, hi in zip(ends, ends[1:]):
            start = first[lo:hi]
            low = held.take(flat[start[0] : first[hi]], axis=0)
            if len(low) > hi - lo:
                low = np.minimum.reduceat(low, start - start[0], axis=0)
            cur = held[lo:hi]
            np.add(low[:, :-1], cost.take(label[lo:hi], axis=0), out=cur[:, 1:])
            low += kind(1)
            np.minimum(cur[:, 1:], low[:, 1:], out=cur[:, 1:])
            np.minimum.accumulate(cur, axis=1, out=cur)
        rows = place.tolist()
        return solve.backtrace(self, seq, lambda v, r: held.item(rows[v], r) + r, int(held[place, m].argmin()))

    def thread(self, seq: str) -> list[int]:
        """The path of the sequence, whose matching characters take the nodes they are aligned with; any other becomes a node of its own."""
        path = []
        if not self.labels:
            path = [self._node(ch) for ch in seq]
        elif seq:
            for op, v, r in self._threaded(seq):
                if op != "D":
                    path.append(v if op == "=" else self._node(seq[r - 1]))
        for a, b in zip(path, path[1:]):
            self._edge(a, b)
        return path

    def thread_all(self, seqs: list[str]) -> None:
        """thread() for each in turn, without the paths. What the graph spells adds nothing, now or later: LOOKED_UP sequences are looked
        up together before every THREADED that are threaded."""
        left = deque(dict.fromkeys(s for s in seqs if s))
        while left:
            some = [left.popleft() for _ in range(min(LOOKED_UP, len(left)))]
            if self.labels:
                _, _, tails, first, label, letters, _ = self._arrays()
                some = [s for s, end in zip(some, spelled.ends(tails, first, label, letters, some).tolist()) if end < 0]
            left.extendleft(reversed(some[THREADED:]))
            for seq in some[:THREADED]:
                self.thread(seq)


def grown(seqs: list[str]) -> tuple[list[str], list[tuple[int, int]], list[list[int]]]:
    """(labels, edges, path of each sequence) of an acyclic graph grown by aligning each sequence to what stands already (see Growing)."""
    g = Growing()
    paths = [g.thread(seq) for seq in seqs]
    return g.labels, sorted(g.edges), paths


def partial_order(family: DataFrame) -> SequenceGraph:
    """A part of the graph for each family (family, seq_id, seq), grown from its members in order of seq_id (see Growing); every member
    is spelled by a path. Families below 2**31, null and empty members add nothing. One task holds a family's graph."""
    import pandas as pd

    def one(key, t):
        g = Growing()
        g.thread_all(list(t[t.seq.notna()].sort_values("seq_id").seq))
        labels, edges = g.labels, sorted(g.edges)
        base = int(key[0]) << 32
        nodes = pd.DataFrame({"node_id": [base + k for k in range(len(labels))], "label": labels, "src": None, "dst": None})
        links = pd.DataFrame({"node_id": None, "label": None, "src": [base + a for a, _ in edges], "dst": [base + b for _, b in edges]})
        return pd.concat([nodes, links]).astype({"node_id": "Int64", "src": "Int64", "dst": "Int64"})

    from spellgraph.session import materialize

    # families are few and small but slow: dealt to several tasks a core, which Spark would otherwise make one of
    tasks = 4 * family.sparkSession.sparkContext.defaultParallelism
    rows = family.select("family", "seq_id", "seq").repartition(tasks, "family")
    both = materialize(rows.groupBy("family").applyInPandas(one, "node_id long, label string, src long, dst long"), "partial-order")
    return SequenceGraph(both.where("label IS NOT NULL").select("node_id", "label"), both.where("src IS NOT NULL").select("src", "dst"))
