"""Arrow batches in and out of Python workers, in pieces of bounded bytes."""

from __future__ import annotations

import ctypes
import gc
import sys
import threading
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401

#: Bytes of text that one vectorised step takes at a time (a single longer text is a step of its own).
STEP_BYTES = 1 << 20

_ODD = 0x9E3779B97F4A7C15
ODD = np.uint64(_ODD)
_powers: dict[str, np.ndarray] = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}


#: Seconds without a task after which a Python worker gives back what it keeps between tasks.
IDLE_SECONDS = 2.0
_timer: threading.Timer | None = None


def give_back() -> None:
    """Returns freed memory of Arrow and of the allocator to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not this allocator
        pass


def _rest() -> None:
    _powers.update(up=np.ones(1, np.uint64), down=np.ones(1, np.uint64))
    tokens = sys.modules.get("spellgraph.llm.tokens")
    if tokens is not None:
        tokens._encoders.clear()
    give_back()


def _rested(run: Callable, stream: Iterator) -> Iterator:
    global _timer
    if _timer is not None:
        _timer.cancel()
    try:
        yield from run(stream)
    finally:
        _timer = threading.Timer(IDLE_SECONDS, _rest)
        _timer.daemon = True
        _timer.start()


def resting(run: Callable) -> Callable:
    """run over a stream of batches; once it has ended and no other has begun for IDLE_SECONDS, the worker drops its tables (the next
    task makes them again) and returns the memory."""

    def rests(stream):
        yield from _rested(run, stream)  # a function of this module, so that the worker's tasks share one timer

    return rests


def pieces(batch: pa.RecordBatch, text: str = "text", step: int = STEP_BYTES) -> Iterator[tuple[pa.RecordBatch, list]]:
    """Slices of the batch with their texts as Python strings (None stays None)."""
    column = batch.column(text)
    sizes = np.asarray(pa.compute.binary_length(column).fill_null(0), dtype=np.int64) if len(column) else np.zeros(0, np.int64)
    ends = np.cumsum(sizes)
    lo = 0
    while lo < len(column):
        before = ends[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(ends, before + step, side="right")))
        yield batch.slice(lo, hi - lo), column.slice(lo, hi - lo).to_pylist()
        lo = hi


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of a fixed odd number modulo 2**64, and of its inverse."""
    up, down = _powers["up"], _powers["down"]  # a resting worker may drop them at any time
    if min(len(up), len(down)) < n:
        size = max(n, STEP_BYTES * 2)
        for key, base in (("up", _ODD), ("down", pow(_ODD, -1, 1 << 64))):
            a = np.full(size, base, np.uint64)
            a[0] = 1
            a = _powers[key] = np.multiply.accumulate(a)
            up, down = (a, down) if key == "up" else (up, a)
    return up[:n], down[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit (public splitmix finaliser)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def words(texts: list, is_word: np.ndarray, sep: bytes) -> tuple[bytes, np.ndarray, np.ndarray, np.ndarray]:
    """Words of the texts after lower-casing A-Z: the joined bytes, word starts and ends in them, and the text of each word.

    is_word: by byte value, whether it belongs to words; sep must not.
    """
    encoded = [(t or "").encode("utf-8", "surrogatepass").lower() for t in texts]
    joined = sep.join(encoded) + sep
    inside = is_word[np.frombuffer(joined, np.uint8)]
    edges = np.flatnonzero(np.diff(np.concatenate(([False], inside, [False])).view(np.int8)))
    starts, ends = edges[0::2], edges[1::2]
    firsts = np.cumsum([0] + [len(e) + 1 for e in encoded[:-1]])
    owner = np.searchsorted(firsts, starts, side="right") - 1
    return joined, starts, ends, owner


def word_hashes(joined: bytes, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word, the same wherever the word stands."""
    up, down = powers(len(joined) + 1)
    sums = np.zeros(len(joined) + 1, np.uint64)
    np.cumsum((np.frombuffer(joined, np.uint8).astype(np.uint64) + np.uint64(1)) * up[:-1], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def gram_hashes(hashes: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all runs of n consecutive word hashes (across texts also; the caller drops those)."""
    if len(hashes) < n:
        return np.zeros(0, np.uint64)
    total = np.zeros(len(hashes) - n + 1, np.uint64)
    for k in range(n):
        total = mix(total + hashes[k : k + len(total)] + np.uint64(k + 1))
    return total


def not_space() -> np.ndarray:
    table = np.ones(256, bool)
    table[[0x20, *range(0x09, 0x0E)]] = False
    return table


def alphanumeric() -> np.ndarray:
    """Digits, lower-case letters and all bytes of characters beyond ASCII."""
    table = np.zeros(256, bool)
    table[0x30:0x3A] = table[0x61:0x7B] = table[0x80:] = True
    return table
