"""Word-parallel columns: a column of scores is its value above the first row and two bit masks of the rows where it goes up or down.

All functions work on arrays of lanes (one column each) of up to 64 rows, row 1 in the lowest bit.
"""

from __future__ import annotations

import numpy as np

U = np.uint64
ONE = U(1)
#: No change, as a priority.
NEVER = np.iinfo(np.int32).max


def full(w: int) -> np.uint64:
    return U((1 << w) - 1)


def ramp(lanes: int, w: int) -> tuple[np.ndarray, np.ndarray]:
    """Masks of columns that rise by one in each row."""
    return np.full(lanes, full(w)), np.zeros(lanes, U)


def step(vp: np.ndarray, vn: np.ndarray, eq: np.ndarray, hin: np.ndarray, w: int = 64) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The column right of (vp, vn) for a character with match mask eq, whose top differs by hin (-1, 0, 1); and the bottom
    difference. This is the published linear step on machine words."""
    mask, top = full(w), U(w - 1)
    down, up = (hin < 0).astype(U), (hin > 0).astype(U)
    xv = eq | vn
    e = eq | down
    xh = ((((e & vp) + vp) ^ vp) | e) & mask
    ph = (vn | ~(xh | vp)) & mask
    mh = vp & xh
    out = ((ph >> top) & ONE).astype(np.int32) - ((mh >> top) & ONE).astype(np.int32)
    ph = (ph << ONE) | up
    mh = (mh << ONE) | down
    return (mh | ~(xv | ph)) & mask, ph & xv & mask, out


def scores(before: np.ndarray, vp: np.ndarray, vn: np.ndarray, w: int = 64) -> np.ndarray:
    """Values of rows 0 to w of each lane: (lanes, w + 1)."""
    bits = lambda x: np.unpackbits(np.ascontiguousarray(x).astype("<u8").view(np.uint8).reshape(len(x), 8), axis=1, bitorder="little", count=w)
    out = np.empty((len(vp), w + 1), np.int32)
    out[:, 0] = before
    np.cumsum(bits(vp).view(np.int8) - bits(vn).view(np.int8), axis=1, dtype=np.int32, out=out[:, 1:])
    out[:, 1:] += np.asarray(before, np.int32)[:, None]
    return out


def encode(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Masks of columns given as values of rows 0 to w."""
    d = np.diff(values, axis=1)

    def packed(b: np.ndarray) -> np.ndarray:
        out = np.zeros((len(b), 8), np.uint8)
        p = np.packbits(b, axis=1, bitorder="little")
        out[:, : p.shape[1]] = p
        return out.view("<u8").ravel().astype(U)

    return packed(d == 1), packed(d == -1)


def score_at(before, vp, vn, row):
    """Value at a row, by counting bits up to it."""
    row = np.asarray(row, U)
    below = np.where(row == 0, U(0), ~U(0) >> (U(64) - np.maximum(row, ONE)))
    return before + np.bitwise_count(vp & below).astype(np.int32) - np.bitwise_count(vn & below).astype(np.int32)


def merge_rows(a, b, w: int = 64):
    """Row-wise minimum of columns (before, vp, vn) by decoding them."""
    v = np.minimum(scores(*a, w), scores(*b, w))
    return (v[:, 0], *encode(v))


def _bytes(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).astype("<u8").view(np.uint8).reshape(len(x), 8)


#: The lowest and the highest bit of every byte, and numbers that bring a byte's sign around 64 to its highest bit.
_LOW, _HIGH, _UP, _TOP = (U(x * 0x0101010101010101) for x in (0x01, 0x80, 0x3F, 0xBF))
_EIGHTS = [U(k) for k in range(8)]
_scratch: dict[int, list[np.ndarray]] = {}


def _sides(a, b) -> tuple[np.ndarray, np.ndarray]:
    """Masks of the rows where column b is smaller than column a, and where a is smaller, found for a row of every eight-row chunk
    at a time: a word holds the differences of eight chunks as bytes around 64."""
    pa, na, pb, nb = a[1], a[2], b[1], b[2]
    lanes = len(pa)
    if lanes not in _scratch:
        _scratch.clear()
        _scratch[lanes] = [np.empty(lanes, U) for _ in range(6)]
    d, s, rise, fall, rise2, fall2 = _scratch[lanes]
    count = lambda x: np.bitwise_count(_bytes(x))
    gain = (count(pa) + count(nb)).view(np.int8) - (count(na) + count(pb)).view(np.int8)
    start = np.clip(np.asarray(a[0], np.int32) - np.asarray(b[0], np.int32), -1000, 1000).astype(np.int16)
    # above a chunk only the sign matters beyond what eight rows can change
    above = np.empty((lanes, 8), np.int16)
    above[:, 0] = start
    np.cumsum(gain[:, :7], axis=1, dtype=np.int16, out=above[:, 1:])
    above[:, 1:] += start[:, None]
    np.add(np.clip(above, -17, 17, out=above), 64, out=above)
    np.copyto(d, above.astype(np.uint8).view("<u8").ravel())
    # a row's difference goes up where a rises or b falls, by two where both; rises and falls exclude each other
    np.bitwise_and(pa, np.invert(pb, out=s), out=rise)
    np.bitwise_and(nb, np.invert(na, out=s), out=rise2)
    np.bitwise_and(pb, np.invert(pa, out=s), out=fall)
    np.bitwise_and(na, np.invert(nb, out=s), out=fall2)
    less, more = np.zeros(lanes, U), np.zeros(lanes, U)
    for t in range(8):
        for x in (rise, rise2):
            np.right_shift(x, _EIGHTS[t], out=s)
            np.bitwise_and(s, _LOW, out=s)
            np.add(d, s, out=d)
        for x in (fall, fall2):
            np.right_shift(x, _EIGHTS[t], out=s)
            np.bitwise_and(s, _LOW, out=s)
            np.subtract(d, s, out=d)
        back = _EIGHTS[7 - t]
        np.add(d, _UP, out=s)
        np.bitwise_and(s, _HIGH, out=s)
        np.right_shift(s, back, out=s)
        np.bitwise_or(less, s, out=less)
        np.subtract(_TOP, d, out=s)
        np.bitwise_and(s, _HIGH, out=s)
        np.right_shift(s, back, out=s)
        np.bitwise_or(more, s, out=more)
    return less, more


def merge_chunked(a, b, w: int = 64):
    """Row-wise minimum by difference masks: where b is smaller its rows are picked, elsewhere a's; where the smaller side changes,
    the masks follow from both sides' steps."""
    mask = full(w)
    gap = np.asarray(a[0], np.int32) - np.asarray(b[0], np.int32)
    if len(gap) and (gap.min() >= 2 * w or gap.max() <= -2 * w):  # a row changes the difference by two at most: one dominates
        return tuple(np.array(x) for x in (b if gap[0] > 0 else a))
    less, more = (x & mask for x in _sides(a, b))  # b below a, a below b
    first_less = (np.asarray(b[0]) < np.asarray(a[0])).astype(U)
    first_more = (np.asarray(a[0]) < np.asarray(b[0])).astype(U)
    up_less, up_more = ((less << ONE) | first_less) & mask, ((more << ONE) | first_more) & mask
    # a row belongs to b where b is smaller there, or ties and was smaller above
    of_b = less | (~more & up_less)
    vp = (a[1] & ~of_b) | (b[1] & of_b)
    vn = (a[2] & ~of_b) | (b[2] & of_b)
    # the smaller side changes strictly between rows: the columns cross, the minimum stays level
    cross = (less & up_more) | (more & up_less)
    return np.minimum(a[0], b[0]), vp & ~cross & mask, vn & ~cross & mask


def merge_min(a, b, w: int = 64, method: str = "rows"):
    """Row-wise minimum of two sets of columns (before, vp, vn): 'rows' decodes, 'chunked' compares masks, 'auto' chooses by lanes."""
    if method == "auto":
        method = "chunked" if len(a[1]) >= 128 else "rows"
    return merge_chunked(a, b, w) if method == "chunked" else merge_rows(a, b, w)


def changed_min(old, new, w: int = 64, method: str = "rows") -> np.ndarray:
    """Per lane the least new score at rows 1 to w where the new column is smaller, NEVER where none is.

    'rows' decodes; 'local_minima' looks only at the ends of falling or level stretches of changed rows; 'chunked' follows every
    eighth row in parallel.
    """
    if method == "rows":
        x, y = scores(*old, w)[:, 1:], scores(*new, w)[:, 1:]
        return np.where(y < x, y, NEVER).min(axis=1)
    changed = _sides(old, new)[0] & full(w)
    if method == "local_minima":
        # the next row is unchanged, absent, or goes up
        at = changed & (~(changed >> ONE) | (new[1] >> ONE))
        out = np.full(len(changed), NEVER, np.int32)
        while (live := np.flatnonzero(at)).size:
            low = at[live] & (~at[live] + ONE)
            row = np.bitwise_count(low - ONE).astype(np.int64) + 1
            out[live] = np.minimum(out[live], score_at(np.asarray(new[0])[live], new[1][live], new[2][live], row))
            at[live] ^= low
        return out
    pn, nn, ch = _bytes(new[1]), _bytes(new[2]), _bytes(changed)
    gain = np.bitwise_count(pn).astype(np.int32) - np.bitwise_count(nn).astype(np.int32)
    v = np.asarray(new[0], np.int32)[:, None] + np.cumsum(gain, axis=1) - gain
    out = np.full(v.shape, NEVER, np.int32)
    for t in range(8):
        v = v + ((pn >> t) & 1) - ((nn >> t) & 1).astype(np.int32)
        out = np.where((ch >> t) & 1, np.minimum(out, v), out)
    return out.min(axis=1)


def masks(seq: str, lo: int, w: int) -> dict[str, int]:
    """Per character the rows of the slice that starts at lo where the query has it."""
    out: dict[str, int] = {}
    for k, ch in enumerate(seq[lo : lo + w]):
        out[ch] = out.get(ch, 0) | 1 << k
    return out
