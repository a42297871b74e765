"""A graph as arrays: labels, and the in- and out-neighbours of each node."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np

from spellgraph.kernels import walk


@dataclass
class Csr:
    ids: np.ndarray
    labels: list[str]
    out_at: np.ndarray
    out_to: np.ndarray

    @classmethod
    def build(cls, node_ids, labels, src, dst) -> Csr:
        """From nodes and edges by id (any order); edges are a set."""
        ids = np.asarray(node_ids, np.int64)
        order = np.argsort(ids, kind="stable")
        ids = ids[order]
        names = [labels[k] for k in order.tolist()]
        n = len(ids)
        s, d = np.searchsorted(ids, np.asarray(src, np.int64)), np.searchsorted(ids, np.asarray(dst, np.int64))
        keys = np.unique(s.astype(np.int64) * max(n, 1) + d)
        s, d = keys // max(n, 1), keys % max(n, 1)
        return cls(ids, names, np.searchsorted(s, np.arange(n + 1)), d)

    def __len__(self) -> int:
        return len(self.labels)

    @cached_property
    def heads(self) -> list[list[int]]:
        return [self.out_to[a:b].tolist() for a, b in zip(self.out_at[:-1].tolist(), self.out_at[1:].tolist())]

    @cached_property
    def tails(self) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in self.labels]
        for v, heads in enumerate(self.heads):
            for h in heads:
                out[h].append(v)
        return out

    @cached_property
    def regions(self) -> list[list[int]]:
        """Strongly connected components in topological order (iterative search with low links)."""
        n = len(self)
        index, low, on, stack, out, counter = [-1] * n, [0] * n, [False] * n, [], [], 0
        for root in range(n):
            if index[root] >= 0:
                continue
            work = [(root, 0)]
            while work:
                v, k = work.pop()
                if k == 0:
                    index[v] = low[v] = counter
                    counter += 1
                    stack.append(v)
                    on[v] = True
                down = False
                heads = self.heads[v]
                while k < len(heads):
                    h = heads[k]
                    k += 1
                    if index[h] < 0:
                        work += [(v, k), (h, 0)]
                        down = True
                        break
                    if on[h]:
                        low[v] = min(low[v], index[h])
                if down:
                    continue
                if low[v] == index[v]:
                    region = []
                    while True:
                        x = stack.pop()
                        on[x] = False
                        region.append(x)
                        if x == v:
                            break
                    out.append(sorted(region))
                if work:
                    parent = work[-1][0]
                    low[parent] = min(low[parent], low[v])
        return out[::-1]

    @cached_property
    def acyclic(self) -> bool:
        return all(len(r) == 1 and r[0] not in self.heads[r[0]] for r in self.regions)

    @cached_property
    def program(self) -> walk.Program:
        return walk.compiled(self.heads, self.tails, self.regions)

    @cached_property
    def levels(self) -> np.ndarray:
        """Longest path from a source, in edges between regions."""
        level = np.zeros(len(self), np.int64)
        for region in self.regions:
            inside = set(region)
            top = max((level[t] + 1 for v in region for t in self.tails[v] if t not in inside), default=0)
            level[region] = top
        return level
