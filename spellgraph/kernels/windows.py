"""Exact counts of all windows of k characters, by buckets that whole runs of windows share.

A window's bucket is a function of the least hash among its parts of about k / 3 characters. Windows that follow each other mostly have
the same least part, so they travel as one piece of text, not one by one. In its bucket a window is one or more integers of packed
character numbers; equal ones are counted by sorting.
"""

from __future__ import annotations

import numpy as np

U = np.uint64
#: Buckets of windows, and their logarithm.
BITS, BUCKETS = 12, 1 << 12
#: Characters of a block of text whose pieces travel together, of a part of it that is hashed at once, and windows counted at once.
BLOCK, PART, CHUNK = 1 << 21, 1 << 18, 1 << 20


def _joined(x: np.ndarray, size: int, join) -> np.ndarray:
    """Per start the fold of size neighbours; join(a, b, length of b) gives that of a followed by b."""
    out, length, power, reach = None, 0, x, 1
    while True:
        if size & 1:
            n = len(x) - length - reach + 1
            out = power if out is None else join(out[:n], power[length : length + n], reach)
            length += reach
        size >>= 1
        if not size:
            return out
        n = len(x) - 2 * reach + 1
        power = join(power[:n], power[reach : reach + n], reach)
        reach *= 2


def hashes(codes: np.ndarray, size: int) -> np.ndarray:
    """A hash of every window of size codes."""
    return _joined(codes.astype(U) + U(1), size, lambda a, b, n: a * U(pow(0x9E3779B97F4A7C15, n, 1 << 64)) + b)


def codes_of(text: str) -> np.ndarray:
    """A text's code points."""
    return np.frombuffer(text.encode("ascii"), np.uint8) if text.isascii() else np.frombuffer(text.encode("utf-32-le"), "<u4")


def buckets(codes: np.ndarray, k: int) -> np.ndarray:
    """The bucket of every window of k codes."""
    m = (k + 2) // 3
    h = hashes(codes, m)
    h = (h ^ (h >> U(33))) * U(0xC2B2AE3D27D4EB4F)
    h = (h >> U(32)).astype(np.uint32)
    low = _joined(h, k - m + 1, lambda a, b, n: np.minimum(a, b))
    return ((low * np.uint32(0x9E3779B1)) >> np.uint32(32 - BITS)).astype(np.int16)


def _whole(codes: np.ndarray, stops: np.ndarray, k: int) -> np.ndarray:
    """Starts whose window has no stop inside; the last code is a stop."""
    ok = np.ones(max(len(codes) - k + 1, 0), bool)
    cut = (stops[:, None] - np.arange(k)).ravel()
    ok[cut[(cut >= 0) & (cut < len(ok))]] = False
    return ok


def blocks(texts, k: int):
    """Arrays of codes with a stop (the type's largest number) behind each text; long texts in parts that overlap by k - 1."""
    held, size, wide = [], 0, False

    def block():
        kind = np.dtype("<u4") if wide else np.dtype(np.uint8)
        stop = np.array([np.iinfo(kind).max], kind)
        return np.concatenate([y.astype(kind, copy=False) for x in held for y in (x, stop)])

    for text in texts:
        raw = codes_of(text)
        for at in range(0, len(raw) - k + 1, BLOCK):
            part = raw[at : at + BLOCK + k - 1]
            held.append(part)
            size += len(part) + 1
            wide = wide or raw.dtype.itemsize > 1
            if size >= BLOCK:
                yield block()
                held, size, wide = [], 0, False
    if held:
        yield block()


def pieces(codes: np.ndarray, k: int):
    """(bucket, codes) of a block: the pieces of each bucket, a stop behind each."""
    n = len(codes) - k + 1
    b = np.empty(n, np.int16)
    for lo in range(0, n, PART):
        b[lo : lo + PART] = buckets(codes[lo : lo + PART + k - 1], k)
    b[~_whole(codes, np.flatnonzero(codes == np.iinfo(codes.dtype).max), k)] = -1
    starts = np.concatenate(([0], np.flatnonzero(b[1:] != b[:-1]) + 1))
    size = np.diff(np.append(starts, n)) + k  # with the stop
    keep = b[starts] >= 0
    starts, size = starts[keep], size[keep]
    own = b[starts]
    order = np.argsort(own, kind="stable")
    starts, size, own = starts[order], size[order], own[order]
    ends = np.cumsum(size)
    at = np.arange(ends[-1] if len(ends) else 0, dtype=np.int32) + np.repeat((starts - (ends - size)).astype(np.int32), size)
    at[ends - 1] = len(codes) - 1
    out = codes[at]
    first = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1]))) if len(own) else own
    edge = np.append((ends - size)[first], len(out)).tolist()
    for x, lo, hi in zip(own[first].tolist(), edge[:-1], edge[1:]):
        yield x, out[lo:hi]


class Seeds:
    """A set of strings of k characters: where texts have one."""

    def __init__(self, seeds: list[str], k: int):
        self.k, self.seeds = k, set(seeds)
        self.sorted = np.unique(np.concatenate([hashes(codes_of(s), k) for s in self.seeds])) if seeds else np.zeros(0, U)
        self.mask = U((1 << min(max((len(self.sorted) * 64).bit_length(), 10), 26)) - 1)
        self.maybe = np.zeros(int(self.mask) + 1, bool)
        self.maybe[self._low(self.sorted)] = True

    def _low(self, h: np.ndarray) -> np.ndarray:
        return ((h ^ (h >> U(32))) & self.mask).astype(np.int64)

    def inside(self, text: str) -> set[str]:
        """The distinct seeds in a text."""
        found: set[str] = set()
        if not len(self.sorted):
            return found
        for lo in range(0, len(text) - self.k + 1, PART):
            part = text[lo : lo + PART + self.k - 1]
            h = hashes(codes_of(part), self.k)
            at = np.flatnonzero(self.maybe[self._low(h)])
            near = np.minimum(np.searchsorted(self.sorted, h[at]), len(self.sorted) - 1)
            found.update(part[i : i + self.k] for i in at[self.sorted[near] == h[at]].tolist())
        return found & self.seeds


class Counts:
    """Windows of whole buckets with their numbers: words[j] holds the packed characters of place j of each window."""

    def __init__(self, k: int):
        self.k = k
        self.alphabet = np.zeros(0, np.int64)
        self.bits = 1
        self.words, self.n = [np.zeros(0, U) for _ in self._shape()], np.zeros(0, np.int64)
        self.fresh: list = []
        self.held: dict[int, list] = {}
        self.size = self.waiting = 0

    def _shape(self) -> list[tuple[int, int]]:
        """(first character, characters) of each word."""
        most = 63 // self.bits
        return [(a, min(most, self.k - a)) for a in range(0, self.k, most)]

    def add(self, codes: np.ndarray) -> None:
        """Counts the windows of pieces that have a stop behind each, many at once."""
        self.held.setdefault(codes.dtype.itemsize, []).append(codes)
        self.waiting += len(codes)
        if self.waiting >= CHUNK:
            self._flush()

    def held_windows(self) -> int:
        """At most so many distinct windows are held."""
        return self.waiting + self.size + len(self.n)

    def _flush(self) -> None:
        held, self.held, self.waiting = self.held, {}, 0
        for parts in held.values():
            codes = np.concatenate(parts)
            for lo in range(0, len(codes) - self.k + 1, CHUNK):
                self._add(codes[lo : lo + CHUNK + self.k - 1])

    def _add(self, codes: np.ndarray) -> None:
        stop = codes == np.iinfo(codes.dtype).max
        seen = np.unique(codes[~stop]).astype(np.int64)
        new = seen[~np.isin(seen, self.alphabet)]
        if len(new):
            self._grow(new)
        by = np.argsort(self.alphabet)
        rank = by[np.searchsorted(self.alphabet, codes.astype(np.int64), sorter=by) % len(by)].astype(U) if len(by) else np.zeros(len(codes), U)
        ok = _whole(codes, np.flatnonzero(stop), self.k)
        word = lambda a, size: _joined(rank, size, lambda x, y, n: (x << U(n * self.bits)) | y)[a : a + len(ok)][ok]
        words, n = self._sums([word(*x) for x in self._shape()], None)
        self.fresh.append((words, n))
        self.size += len(n)
        if self.size > max(CHUNK, len(self.n)):
            self.merge()

    def _sums(self, words: list[np.ndarray], n: np.ndarray | None):
        """Distinct windows, sorted, with the sums of n (None: ones)."""
        if not len(words[0]):
            return words, np.zeros(0, np.int64)
        if n is None and len(words) == 1:
            words = [np.sort(words[0])]
        else:
            order = np.argsort(words[0], kind="stable") if len(words) == 1 else np.lexsort(words[::-1])
            words, n = [w[order] for w in words], n if n is None else n[order]
        other = np.zeros(len(words[0]), bool)
        other[0] = True
        for w in words:
            other[1:] |= w[1:] != w[:-1]
        first = np.flatnonzero(other)
        return [w[first] for w in words], np.diff(np.append(first, len(other))) if n is None else np.add.reduceat(n, first)

    def merge(self) -> None:
        all_ = [(self.words, self.n), *self.fresh]
        self.words, self.n = self._sums([np.concatenate([w[j] for w, _ in all_]) for j in range(len(self.words))], np.concatenate([n for _, n in all_]))
        self.fresh, self.size = [], 0

    def _ranks(self, keep=slice(None)) -> np.ndarray:
        """(windows, k) of character numbers."""
        low = U((1 << self.bits) - 1)
        columns = [(w[keep] >> U(self.bits * (size - 1 - j))) & low for w, (_, size) in zip(self.words, self._shape()) for j in range(size)]
        return np.stack(columns, 1)

    def _grow(self, new: np.ndarray) -> None:
        """Takes characters in; where they need more bits, windows are packed anew."""
        self.merge()
        self.alphabet = np.concatenate((self.alphabet, new))
        bits = max(int(len(self.alphabet) - 1).bit_length(), 1)
        if bits == self.bits:
            return
        ranks = self._ranks()
        self.bits = bits
        self.words = []
        for a, size in self._shape():
            w = np.zeros(len(ranks), U)
            for j in range(a, a + size):
                w = (w << U(bits)) | ranks[:, j]
            self.words.append(w)
        self.words, self.n = self._sums(self.words, self.n)

    def found(self, least: int = 1):
        """Parts of (windows as strings, numbers) of those that occur at least so often."""
        self._flush()
        self.merge()
        at = np.flatnonzero(self.n >= least)
        for lo in range(0, len(at), 1 << 16):
            part = at[lo : lo + (1 << 16)]
            joined = self.alphabet[self._ranks(part).astype(np.int64)].astype("<u4").tobytes().decode("utf-32-le")
            yield [joined[j : j + self.k] for j in range(0, len(joined), self.k)], self.n[part]
