"""Linear baselines on pairs of strings, and Shift-And over texts."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spellgraph.kernels import cell

#: Bytes of patterns in one automaton.
AUTOMATON = 60_000

_PAIR = {
    "semi_global": lambda a, b: int(cell.semi_global_linear(a, b).min(initial=len(b))),
    "word_linear": lambda a, b: int(cell.word_linear(a, b).min(initial=len(b))),
    "global": cell.global_linear,
    "local": cell.local_linear,
}


def pair_scores(pairs: DataFrame, methods: list[str]) -> DataFrame:
    """pairs (pair_id, text, seq) -> pair_id and one score for each of semi_global, word_linear, global, local. Nulls are empty."""

    def run(stream):
        for batch in stream:
            t, s = ([x or "" for x in batch.column(c).to_pylist()] for c in ("text", "seq"))
            yield pa.RecordBatch.from_arrays([batch.column("pair_id"), *(pa.array([_PAIR[m](a, b) for a, b in zip(t, s)], pa.int32()) for m in methods)], ["pair_id", *methods])

    return pairs.select(F.col("pair_id").cast("long").alias("pair_id"), "text", "seq").mapInArrow(run, ", ".join(["pair_id long", *(f"`{m}` int" for m in methods)]))


def automaton(patterns: list[tuple[int, str]]) -> tuple[dict[str, int], int, int, dict[int, int]]:
    """(masks, first, last, ends): one word of as many bits as all patterns have characters; bit of each last character -> item."""
    masks: dict[str, int] = {}
    first, last, at, ends = 0, 0, 0, {}
    for item, p in patterns:
        first |= 1 << at
        for k, ch in enumerate(p):
            masks[ch] = masks.get(ch, 0) | 1 << (at + k)
        at += len(p)
        last |= 1 << (at - 1)
        ends[at - 1] = item
    return masks, first, last, ends


def occurrences(text: str, machine) -> dict[int, tuple[int, int]]:
    """Per item its number of occurrences in the text and where the first one ends (from 1): a shift and an AND a character."""
    masks, first, last, ends = machine
    state, hits, get = 0, {}, masks.get
    for pos, ch in enumerate(text, 1):
        state = ((state << 1) | first) & get(ch, 0)
        found = state & last
        while found:
            low = found & -found
            item = ends[low.bit_length() - 1]
            n, e = hits.get(item, (0, pos))
            hits[item] = (n + 1, e)
            found ^= low
    return hits


def _windows(data: bytes) -> np.ndarray:
    """The eight bytes from every place as a word (the last seven places are left out)."""
    out = np.empty(max(len(data) - 7, 0), np.uint64)
    for k in range(min(8, len(out))):
        size = (len(data) - k) // 8
        out[k::8] = np.frombuffer(data, "<u8", size, k)[: len(out[k::8])]
    return out


class Prefilter:
    """Which of many patterns may occur in which text: eight bytes of each pattern, those with most different ones, are looked up at
    every place of the texts, first in a bitmap of their hashes."""

    def __init__(self, patterns: list[tuple[int, str]]):
        self.owners: dict[int, list[int]] = {}
        self.at: list[int] = []
        for k, (_, p) in enumerate(patterns):
            data = p.encode("utf-8", "surrogatepass")
            at = max(range(len(data) - 7), key=lambda i: len(set(data[i : i + 8])))
            self.owners.setdefault(int.from_bytes(data[at : at + 8], "little"), []).append(k)
            self.at.append(at)
        self.seeds = np.array(sorted(self.owners), np.uint64)
        self.bitmap = np.zeros(1 << 20, bool)
        self.bitmap[self._slot(self.seeds)] = True

    @staticmethod
    def _slot(words: np.ndarray) -> np.ndarray:
        return ((words * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(44)).astype(np.int64)

    def places(self, texts: list[bytes]) -> list[tuple[int, int, int]]:
        """(text, byte, pattern) of the patterns' eight bytes in the texts; a window across two texts may add some."""
        starts = np.cumsum([0] + [len(c) for c in texts[:-1]])
        if not len(self.seeds):
            return []
        words = _windows(b"".join(texts))
        at = np.flatnonzero(self.bitmap[self._slot(words)])
        at = at[np.isin(words[at], self.seeds)]
        text = np.searchsorted(starts, at, side="right") - 1
        return [(t, a, k) for t, a, w in zip(text.tolist(), (at - starts[text]).tolist(), words[at].tolist()) for k in self.owners[w]]

    def candidates(self, texts: list[str]) -> dict[int, set[int]]:
        """Per text (by place) the patterns that it may hold."""
        out: dict[int, set[int]] = {}
        for text, _, k in self.places([t.encode("utf-8", "surrogatepass") for t in texts]):
            out.setdefault(text, set()).add(k)
        return out


def shift_and(texts: DataFrame, patterns: list[tuple[int, str]]) -> DataFrame:
    """texts (doc_id, text) -> (item_id, doc_id, n, first_end): occurrences of each pattern and where the first one ends (from 1).

    The patterns that a text may hold by its bytes run over it in one automaton; patterns of fewer than eight bytes run over every
    text, in automata of AUTOMATON characters. The caller bounds the patterns, which are broadcast. Empty patterns and null texts match
    nothing.
    """
    whole = [(item, p) for item, p in patterns if p]
    sure = [x for x in whole if len(x[1].encode("utf-8", "surrogatepass")) >= 8]
    groups: list[list[tuple[int, str]]] = []
    held = AUTOMATON
    for item, p in whole:
        if len(p.encode("utf-8", "surrogatepass")) < 8:
            if held + len(p) > AUTOMATON:
                groups.append([])
                held = 0
            groups[-1].append((item, p))
            held += len(p)
    shared = texts.sparkSession.sparkContext.broadcast((sure, groups))

    def run(stream):
        long, short = shared.value
        prefilter, machines = Prefilter(long), [automaton(g) for g in short]
        for batch in stream:
            ids, column = batch.column("doc_id").to_pylist(), batch.column("text")
            lo = 0
            while lo < len(batch):
                held, size = [], 0
                while lo + len(held) < len(batch) and size < 1 << 20:
                    held.append(column[lo + len(held)].as_py() or "")
                    size += len(held[-1])
                rows = [(item, ids[lo + k], n, e) for k, text in enumerate(held) for m in machines for item, (n, e) in occurrences(text, m).items()]
                for k, found in prefilter.candidates(held).items():
                    rows += [(item, ids[lo + k], n, e) for item, (n, e) in occurrences(held[k], automaton([long[p] for p in sorted(found)])).items()]
                lo += len(held)
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], ["item_id", "doc_id", "n", "first_end"])

    return texts.select("doc_id", "text").mapInArrow(run, "item_id long, doc_id long, n long, first_end long")


def shift_and_sql(texts: DataFrame, pattern: str) -> DataFrame:
    """(doc_id, n) for one pattern of at most 62 characters, as a fold over characters in the engine itself."""
    if not 0 < len(pattern) <= 62:
        raise ValueError("patterns of 1 to 62 characters")
    masks: dict[str, int] = {}
    for k, ch in enumerate(pattern):
        masks[ch] = masks.get(ch, 0) | 1 << k
    table = F.create_map(*(F.lit(x) if isinstance(x, str) else F.lit(x).cast("long") for kv in masks.items() for x in kv))
    zero = F.struct(F.lit(0).cast("long").alias("s"), F.lit(0).cast("long").alias("n"))

    def move(acc, ch):
        s = F.shiftleft(acc["s"], 1).bitwiseOR(F.lit(1).cast("long")).bitwiseAND(F.coalesce(F.element_at(table, ch), F.lit(0).cast("long")))
        return F.struct(s.alias("s"), (acc["n"] + F.shiftright(s, len(pattern) - 1).bitwiseAND(F.lit(1).cast("long"))).alias("n"))

    return texts.select("doc_id", F.aggregate(F.split(F.coalesce("text", F.lit("")), ""), zero, move)["n"].alias("n"))


def contained(items: DataFrame, texts: DataFrame, rate: float = 0.1) -> DataFrame:
    """(item_id, doc_id, distance) of items (item_id, text) within floor(rate * length) edits of a substring of a text (doc_id, text).

    Exact: an item cut into one more piece than edits has a piece that the substring holds unchanged, so the word-parallel column runs
    over the surroundings of such places only: found by the prefilter for pieces of eight bytes or more, by search for shorter ones.
    The caller bounds the items, which are broadcast. Empty items and null texts match nothing.
    """
    whole = [(r.item_id, r.text) for r in items.where("text IS NOT NULL AND text <> ''").select("item_id", "text").toLocalIterator()]
    shared = texts.sparkSession.sparkContext.broadcast(whole)

    def run(stream):
        known, long, short = shared.value, [], []
        for k, (_, text) in enumerate(known):
            n = int(rate * len(text)) + 1
            cut = [j * len(text) // n for j in range(n + 1)]
            for a, b in zip(cut, cut[1:]):
                data = text[a:b].encode("utf-8", "surrogatepass")
                (long if len(data) >= 8 else short).append((k, a, text[a:b], data))
        prefilter = Prefilter([(0, p) for _, _, p, _ in long])

        def places(text, data):
            """(item, where it would begin) of the pieces that the text holds."""
            plain = len(data) == len(text)
            for _, at, p in prefilter.places([data]):
                k, a, _, piece = long[p]
                at -= prefilter.at[p]
                if at >= 0 and data.startswith(piece, at):
                    yield k, (at if plain else len(data[:at].decode("utf-8", "surrogatepass"))) - a
            for k, a, piece, _ in short:
                at = text.find(piece)
                while at >= 0:
                    yield k, at - a
                    at = text.find(piece, at + 1)

        for batch in stream:
            rows = []
            for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()):
                spans: dict[int, list[list[int]]] = {}
                for k, at in sorted(places(text, text.encode("utf-8", "surrogatepass"))) if text else ():
                    size = len(known[k][1])
                    most = int(rate * size)
                    lo, hi, held = max(0, at - most), at + size + most, spans.setdefault(k, [])
                    if held and lo <= held[-1][1]:
                        held[-1][1] = max(held[-1][1], hi)
                    else:
                        held.append([lo, hi])
                for k, held in spans.items():
                    item, t = known[k]
                    d = min(best_in_text(text[lo:hi], t) for lo, hi in held)
                    if d <= int(rate * len(t)):
                        rows.append((item, doc, d))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, x) for c, x in zip(zip(*rows), (pa.int64(), pa.int64(), pa.int32()))], ["item_id", "doc_id", "distance"])

    return texts.select("doc_id", "text").mapInArrow(run, "item_id long, doc_id long, distance int")


def best_in_text(text: str, read: str) -> int:
    """Least distance of the read to a substring of the text."""
    return int(np.min(cell.word_linear(text, read), initial=len(read)))
