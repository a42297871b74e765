"""Token ids in a compact binary file format: patched frame-of-reference blocks.

A segment holds the ids of whole consecutive documents. Its ids are cut into blocks; a block stores its minimum, the
differences to it packed at a width that a percentile of them fits in, and the high bits of the rest in an exception list.
Block starts are indexed, so any block can be decoded alone. Segments are rows of Parquet files: Spark's writer puts them on
any file system.

    segment  magic "PFR1", n_ids u32, n_blocks u32, index of n_blocks + 1 byte offsets u32, blocks
    block    minimum u32, n_ids u16, width u8, high width u8, n_exceptions u16, packed low bits, exception positions u16,
             packed high bits (all little-endian)
"""

from __future__ import annotations

import os
import struct
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spellgraph.llm import batches as B
from spellgraph.session import fresh_path

BLOCK = 4096
PERCENTILE = 90
#: Ids after which a segment is closed (a longer document is a segment of its own).
SEGMENT_IDS = 1 << 18
#: Pieces in a worker's table of known ones, and their ids, beyond which it starts anew; pieces of LONG bytes or more aren't kept.
MOST_KNOWN, MOST_IDS, LONG = 500_000, 4_000_000, 64
#: Parts of pieces that it holds beside them before it starts anew.
MOST_OTHER = 50_000
#: Characters that never share a pre-token with a letter.
MARKS = ".,;:!?*%$&#|/()[]{}<>=+-_~^@\"\\"
END_ID = 0
_HEAD = struct.Struct("<IHBBH")


def _bits(values: np.ndarray, width: int) -> bytes:
    """Values packed at width bits each, lowest bit first."""
    if not width or not len(values):
        return b""
    raw = values.astype("<u4").view(np.uint8).reshape(len(values), 4)
    used = (width + 7) // 8
    return np.packbits(np.unpackbits(raw[:, :used], axis=1, bitorder="little")[:, :width], bitorder="little").tobytes()


def _unbits(data: bytes, n: int, width: int) -> np.ndarray:
    if not width or not n:
        return np.zeros(n, np.uint32)
    bits = np.unpackbits(np.frombuffer(data, np.uint8), bitorder="little")[: n * width].reshape(n, width)
    raw = np.zeros((n, 4), np.uint8)
    packed = np.packbits(bits, axis=1, bitorder="little")
    raw[:, : packed.shape[1]] = packed
    return raw.view("<u4").ravel()


def _packed_size(n: int, width: int) -> int:
    return (n * width + 7) // 8


def encode_block(ids: np.ndarray, percentile: int = PERCENTILE) -> bytes:
    """One block of at most 65,535 ids below 2**32."""
    low = int(ids.min())
    rest = (ids - np.uint32(low)).astype(np.uint32)
    fits = int(np.partition(rest, (k := min(len(rest) - 1, len(rest) * percentile // 100)))[k])
    width, high = fits.bit_length(), (int(rest.max()) >> fits.bit_length()).bit_length()
    out = np.flatnonzero(rest >> np.uint32(width)) if width < 32 else np.zeros(0, np.int64)
    mask = np.uint32((1 << width) - 1)
    return _HEAD.pack(low, len(ids), width, high, len(out)) + _bits(rest & mask, width) + out.astype("<u2").tobytes() + _bits(rest[out] >> np.uint32(min(width, 31)), high)


def decode_block(data: bytes) -> np.ndarray:
    low, n, width, high, n_out = _HEAD.unpack_from(data)
    at = _HEAD.size
    rest = _unbits(data[at : (at := at + _packed_size(n, width))], n, width).copy()
    out = np.frombuffer(data[at : (at := at + 2 * n_out)], "<u2")
    rest[out] |= _unbits(data[at : at + _packed_size(n_out, high)], n_out, high) << np.uint32(width if width < 32 else 0)
    return rest + np.uint32(low)


def encode_segment(ids: np.ndarray, block: int = BLOCK) -> bytes:
    blocks = [encode_block(ids[k : k + block]) for k in range(0, len(ids), block)]
    index = np.cumsum([0, *(len(b) for b in blocks)]).astype("<u4")
    return b"PFR1" + struct.pack("<II", len(ids), len(blocks)) + index.tobytes() + b"".join(blocks)


def block_of(data: bytes, k: int) -> np.ndarray:
    """The ids of block k alone, found by the index."""
    n_ids, n_blocks = struct.unpack_from("<II", data, 4)
    lo, hi = struct.unpack_from("<II", data, 12 + 4 * k)
    base = 12 + 4 * (n_blocks + 1)
    return decode_block(data[base + lo : base + hi])


def decode_segment(data: bytes) -> np.ndarray:
    if data[:4] != b"PFR1":
        raise ValueError("not a token segment")
    n_blocks = struct.unpack_from("<I", data, 8)[0]
    return np.concatenate([block_of(data, k) for k in range(n_blocks)]) if n_blocks else np.zeros(0, np.uint32)


def vocabulary(name: str = "byte_bpe_50k.json") -> str:
    from spellgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


_LETTER, _MARK = np.zeros(256, bool), np.zeros(256, bool)
_LETTER[0x41:0x5B] = _LETTER[0x61:0x7B] = True
_MARK[list(MARKS.encode())] = True


def _cuts(raw: np.ndarray) -> np.ndarray:
    """Which of some UTF-8 bytes (with three more behind) may begin a piece: spaces that a character other than white
    space follows, line feeds between such characters and what follows those, and between a letter and a mark."""
    at = np.flatnonzero((raw[:-3] == 0x20) | (raw[:-3] == 0x0A))
    a, b, c = raw[at + 1], raw[at + 2], raw[at + 3]
    blank = (a <= 0x20) | (a == 0x7F)
    blank |= (a == 0xC2) & ((b == 0x85) | (b == 0xA0)) | (a == 0xE1) & (b == 0x9A) & (c == 0x80) | (a == 0xE3) & (b == 0x80) & (c == 0x80)
    blank |= (a == 0xE2) & ((b == 0x80) & ((c <= 0x8A) | (c == 0xA8) | (c == 0xA9) | (c == 0xAF)) | (b == 0x81) & (c == 0x9F))
    at = at[~blank]
    feed = at[raw[at] == 0x0A]
    feed = feed[feed > 0]
    before = raw[feed - 1]
    feed = feed[(before > 0x20) & (before < 0x7F)]  # what else comes before may be white space: no cut
    letter, mark = _LETTER[raw], _MARK[raw]
    turn = np.flatnonzero(letter[:-4] & mark[1:-3] | mark[:-4] & letter[1:-3]) + 1
    cut = np.zeros(len(raw), bool)
    cut[at[raw[at] == 0x20]] = cut[feed] = cut[feed + 1] = cut[turn] = True
    return cut


class Known:
    """Id sequences by 64-bit keys other than 0: open addressing in arrays, bounded."""

    def __init__(self) -> None:
        self.mask = (1 << (2 * MOST_KNOWN).bit_length()) - 1
        self.clear()

    def clear(self) -> None:
        self.key = np.zeros(self.mask + 1, np.uint64)
        self.first, self.length = np.zeros(self.mask + 1, np.int32), np.zeros(self.mask + 1, np.int32)
        self.ids = np.zeros(1 << 16, np.uint32)
        self.n = self.used = 0

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The slot of each key, and whether it is there."""
        slot = (h & np.uint64(self.mask)).astype(np.int64)
        k = self.key[slot]
        todo = np.flatnonzero((k != h) & (k != 0))
        while len(todo):
            slot[todo] = (slot[todo] + 1) & self.mask
            k = self.key[slot[todo]]
            todo = todo[(k != h[todo]) & (k != 0)]
        return slot, self.key[slot] == h

    def add(self, h: np.ndarray, ids: list[bytes]) -> None:
        """Different keys that aren't there yet."""
        todo, slot = np.arange(len(h)), (h & np.uint64(self.mask)).astype(np.int64)
        while len(todo):
            free = todo[self.key[slot[todo]] == 0]
            self.key[slot[free]] = h[free]
            todo = todo[self.key[slot[todo]] != h[todo]]
            slot[todo] = (slot[todo] + 1) & self.mask
        flat, lengths = np.frombuffer(b"".join(ids), "<u4"), np.array([len(x) // 4 for x in ids], np.int32)
        while self.used + len(flat) > len(self.ids):
            self.ids = np.concatenate((self.ids, np.zeros_like(self.ids)))
        self.ids[self.used : self.used + len(flat)] = flat
        self.first[slot], self.length[slot] = self.used + np.cumsum(lengths) - lengths, lengths
        self.used += len(flat)
        self.n += len(h)


class PieceEncoder:
    """Encodes texts with a byte-level BPE tokenizer, each distinct piece once.

    Such tokenizers never merge across the point before a space that a non-space character follows, so the ids of a text are
    those of its pieces cut there; likewise around a line feed between other characters, and between letters and marks. Words of
    letters go to the model directly. Ids of short pieces are kept by 64-bit hashes of their bytes, in tables of bounded size.
    """

    def __init__(self, file: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(file)
        self.tokenizer.encode_special_tokens = True
        self.model = self.tokenizer.model
        self.table = Known()
        self.known: dict[str, bytes] = {}
        printable = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
        others = [b for b in range(256) if b not in printable]
        self.shown = {b: chr(b) for b in printable} | {b: chr(256 + k) for k, b in enumerate(others)}

    def _pre_token(self, pre_token: str) -> bytes:
        shown = pre_token.encode().decode("latin-1").translate(self.shown)
        return array("I", [t.id for t in self.model.tokenize(shown)]).tobytes()

    def _part(self, part: str) -> bytes:
        """Ids of a part of a piece, kept if it is short."""
        ids = self.known.get(part)
        if ids is None:
            ids = self.piece(part)
            if len(part) < LONG:
                if len(self.known) >= MOST_OTHER:
                    self.known.clear()
                self.known[part] = ids
        return ids

    def piece(self, piece: str) -> bytes:
        """Little-endian 32-bit ids of a piece."""
        word = piece[1:] if piece[:1] == " " else piece
        if word.isalpha() or piece == "\n":
            return self._pre_token(piece)
        if "\n" in word:
            lines = word.split("\n")
            if all(x and not x[0].isspace() and not x[-1].isspace() for x in lines):
                lines[0] = piece[: len(piece) - len(word)] + lines[0]
                return self._part("\n").join([self._part(x) for x in lines])
        core = piece.rstrip(MARKS)
        if len(core) < len(piece) and core[-1:].isalpha() and (core[1:] if core[:1] == " " else core).isalpha():
            return self._part(core) + self._marks(piece[len(core) :])
        return array("I", self.tokenizer.encode(piece, add_special_tokens=False).ids).tobytes()

    def _marks(self, marks: str) -> bytes:
        ids = self.known.get(marks)
        if ids is None:
            ids = self.known[marks] = self._pre_token(marks)
        return ids

    def encode(self, texts: list, end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """The ids of the texts (None is empty), each followed by the end id, and how many each has with it."""
        coded = [(t or "").encode() for t in texts]
        joined = b"\n".join(coded) + b"\n\n\n\n"
        raw = np.frombuffer(joined, np.uint8)
        sizes = np.array([len(x) for x in coded])
        starts = np.cumsum(sizes + 1) - sizes - 1
        cut = _cuts(raw)
        cut[starts[sizes > 0]] = True
        cut[(starts + sizes)[:-1]] = False
        cut[len(raw) - 4 :] = False
        begin = np.flatnonzero(cut)
        owner = np.searchsorted(starts, begin, side="right") - 1
        end = np.minimum(np.append(begin[1:], len(raw)), (starts + sizes)[owner])
        h = np.maximum(B.word_hashes(joined, begin, end), np.uint64(1))
        counts, groups = np.zeros(len(begin), np.int64), []
        long = np.flatnonzero(end - begin >= LONG)
        slot, there = self.table.find(h)
        there[long] = False
        fresh = np.flatnonzero(~there & (end - begin < LONG))
        if len(fresh):
            keys, at = np.unique(h[fresh], return_index=True)
            new = [self.piece(joined[begin[k] : end[k]].decode()) for k in fresh[at].tolist()]
            if self.table.n + len(new) > MOST_KNOWN or self.table.used > MOST_IDS:
                # known pieces of these texts stay
                old, place = np.unique(h[there], return_index=True)
                held = slot[there][place]
                kept = [self.table.ids[a : a + n].tobytes() for a, n in zip(self.table.first[held].tolist(), self.table.length[held].tolist())]
                self.table.clear()
                self.table.add(old, kept)
            self.table.add(keys, new)
            slot, _ = self.table.find(h)
        counts = self.table.length[slot].astype(np.int64)
        first = self.table.first[slot].astype(np.int64)
        ids = self.table.ids
        if len(long):
            groups = [np.frombuffer(self.piece(joined[begin[k] : end[k]].decode()), "<u4") for k in long.tolist()]
            counts[long] = n = np.array([len(x) for x in groups])
            first[long] = self.table.used + np.cumsum(n) - n
            ids = np.concatenate((ids[: self.table.used], *groups))
        total = int(counts.sum())
        of_text = np.bincount(owner, counts, len(texts)).astype(np.int64) + 1
        out = np.full(total + len(texts), end_id, np.uint32)
        shift = np.arange(total)
        out[shift + np.repeat(owner, counts)] = ids[shift + np.repeat(first - (np.cumsum(counts) - counts), counts)]
        return out, of_text


_encoders: dict[str, PieceEncoder] = {}


def encoder(file: str) -> PieceEncoder:
    """One encoder for each worker process and file."""
    found = _encoders.get(file)  # a resting worker may drop it at any time
    if found is None:
        found = _encoders[file] = PieceEncoder(file)
    return found


SEGMENT = "shard int, first_id long, doc_ids array<long>, lengths array<int>, payload binary"


def write(docs: DataFrame, path: str, tokenizer: str, id_col: str = "doc_id", text: str = "text", end_id: int = END_ID, order: list[Column] | None = None) -> None:
    """Tokenizes docs in ascending order of their id (null ids first; rows of one id by their texts), or of the columns in order,
    into segments below path.

    Null and empty texts have the end id alone; repeated ids keep every row; other columns aren't read. One shuffle, of the
    texts by range of the order; a task holds one segment at a time.
    """

    def run(stream):
        from pyspark import TaskContext

        shard, enc = TaskContext.get().partitionId(), encoder(tokenizer)
        ids: list = []
        lengths: list[int] = []
        held: list[np.ndarray] = []
        n = first = 0

        def closed():
            payload = encode_segment(np.concatenate(held))
            return pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([first], pa.int64()), pa.array([ids], pa.list_(pa.int64())), pa.array([lengths], pa.list_(pa.int32())), pa.array([payload], pa.binary())], ["shard", "first_id", "doc_ids", "lengths", "payload"])

        for batch in stream:
            for part, texts in B.pieces(batch):
                coded, sizes = enc.encode(texts, end_id)
                ids += part.column("doc_id").to_pylist()
                lengths += sizes.tolist()
                held.append(coded)
                n += len(coded)
                if n >= SEGMENT_IDS:
                    yield closed()
                    first, n = first + n, 0
                    ids, lengths, held = [], [], []
        if ids:
            yield closed()

    own = {f"_o{k}": c for k, c in enumerate(order or [F.col(id_col).cast("long")])}
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text"), *(c.alias(k) for k, c in own.items()))
    rows = rows.repartitionByRange(*own).sortWithinPartitions(*own, "text").select("doc_id", "text")
    rows.mapInArrow(B.resting(run), SEGMENT).write.option("compression", "none").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    """Per document of the files below path: doc_id, start, n_tokens and ids_crc32 of its ids.

    start counts the ids of all documents before it: those of its shard, and of the shards before (one number a shard).
    """
    files = spark.read.schema(SEGMENT).parquet(path)
    totals = files.select("shard", F.aggregate("lengths", F.lit(0).cast("long"), lambda a, x: a + x).alias("n")).groupBy("shard").agg(F.sum("n").alias("n"))
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("shard", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))

    def run(stream):
        for batch in stream:
            for shard, first, ids, lengths, payload in zip(*(batch.column(k) for k in ("shard", "first_id", "doc_ids", "lengths", "payload"))):
                raw = memoryview(decode_segment(payload.as_py()).astype("<u4").tobytes())
                n = np.array(lengths.as_py(), np.int64)
                starts = np.cumsum(n) - n
                crc = [zlib.crc32(raw[4 * s : 4 * (s + k)]) for s, k in zip(starts.tolist(), n.tolist())]
                yield pa.RecordBatch.from_arrays([ids.values, pa.array(np.full(len(n), shard.as_py(), np.int32)), pa.array(starts + first.as_py()), pa.array(n), pa.array(crc, pa.int64())], ["doc_id", "shard", "in_shard", "n_tokens", "ids_crc32"])

    found = files.mapInArrow(B.resting(run), "doc_id long, shard int, in_shard long, n_tokens long, ids_crc32 long")
    return found.join(F.broadcast(offsets), "shard").select("doc_id", (F.col("before") + F.col("in_shard")).alias("start"), "n_tokens", "ids_crc32")


def round_trip(docs: DataFrame, tokenizer: str | None = None, order: list[Column] | None = None) -> DataFrame:
    """Writes the token files of docs and reads them back, in order of id or of the columns in order."""
    spark = docs.sparkSession
    path = fresh_path(spark, "tokens")
    write(docs, path, tokenizer or vocabulary(), order=order)
    return read(spark, path)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op3: all documents tokenized, written, and read back."""
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"))
