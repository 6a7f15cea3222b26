"""Vectorised word and gram hashing over Arrow string columns.

Texts are handled as one byte buffer with offsets, in slices of whole documents of about a megabyte, so that
temporary arrays stay small whatever the batch. Hashes are polynomials modulo 2**64, finished by a bit mixer;
they depend on content only, never on the place of a text in a batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
SLICE_BYTES = 1 << 20
BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}

WHITE = np.zeros(256, bool)
WHITE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64, at least n of each."""
    have = _POWERS.get(base)
    if have is None or len(have[0]) < n:
        size = max(n, SLICE_BYTES + 64)
        up, down = np.full(size, base, U64), np.full(size, pow(base, -1, 1 << 64), U64)
        up[0] = down[0] = 1
        have = _POWERS[base] = (np.cumprod(up, dtype=U64), np.cumprod(down, dtype=U64))
    return have


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser: every output bit depends on every input bit."""
    h = h ^ (h >> U64(33))
    h *= U64(0xFF51AFD7ED558CCD)
    h ^= h >> U64(33)
    h *= U64(0xC4CEB9FE1A85EC53)
    h ^= h >> U64(33)
    return h


def column_bytes(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the n+1 offsets of its rows; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    column = column.cast(pa.large_string()).fill_null("")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    buf = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)
    return buf, off - off[0]


def slices(off: np.ndarray, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most `limit` bytes each; a longer row stands alone."""
    i, n = 0, len(off) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + limit, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def prefix(values: np.ndarray, base: int) -> np.ndarray:
    """Prefix sums of values times powers of the base; values are shifted by one so that zeros count."""
    out = np.zeros(len(values) + 1, U64)
    np.cumsum((values.astype(U64) + U64(1)) * powers(base, len(values) + 1)[0][: len(values)], out=out[1:])
    return out


def spans(pre: np.ndarray, start: np.ndarray, end: np.ndarray, base: int) -> np.ndarray:
    """Raw hashes of [start, end) spans from prefix sums."""
    return (pre[end] - pre[start]) * powers(base, len(pre))[1][start]


def grams(pre: np.ndarray, k: int, base: int) -> np.ndarray:
    """Raw hashes of all spans of length k."""
    n = len(pre) - k
    return (pre[k:] - pre[:n]) * powers(base, len(pre))[1][:n] if n > 0 else np.zeros(0, U64)


def word_bounds(buf: np.ndarray, off: np.ndarray, white: np.ndarray = WHITE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end bytes of all words, and for each row the number of its first word (n+1 long)."""
    n = len(buf)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off), np.int64)
    solid = ~white[buf]
    first = np.zeros(n + 1, bool)
    first[off] = True
    start, end = solid.copy(), solid.copy()
    start[1:] &= ~solid[:-1] | first[1:-1]
    end[:-1] &= ~solid[1:] | first[1:-1]
    starts = np.flatnonzero(start)
    return starts, np.flatnonzero(end) + 1, np.searchsorted(starts, off)


def word_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, base: int = BASES[0]) -> np.ndarray:
    h = spans(prefix(buf, base), starts, ends, base)
    h ^= (ends - starts).astype(U64) * U64(0xA24BAED4963EE407)
    return mix(h)


def shingles(words: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all k-word shingles of each row, and the row of each. A row of fewer words has one: all its words."""
    rows = len(first) - 1
    count = np.diff(first)
    row = np.repeat(np.arange(rows), count)
    raw = mix(grams(prefix(words, BASES[1]), k, BASES[1]))
    at = np.arange(len(raw))
    keep = at + k <= first[1:][row[: len(raw)]] if len(raw) else np.zeros(0, bool)
    h, r = raw[keep], row[: len(raw)][keep]
    short = np.flatnonzero(count < k)
    if len(short):
        whole = mix(spans(prefix(words, BASES[1]), first[short], first[short + 1], BASES[1]) + count[short].astype(U64))
        h, r = np.concatenate([h, whole]), np.concatenate([r, short])
    return h, r


def minimizers(gram: np.ndarray, k: int, width: int, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Anchors of all windows of `width` items: the leftmost least gram of k items in each.

    gram: mixed hashes of all k-spans; off: item offsets of the rows. Returns, for each run of consecutive windows
    with one anchor, the anchor's place, and the first and last window start. Windows stay inside a row.
    """
    m, n = width - k + 1, int(off[-1])
    if n < width:
        return (np.zeros(0, np.int64),) * 3
    low = (gram & ~U64((1 << 31) - 1)) | np.arange(len(gram), dtype=U64)
    span = 1
    while span * 2 <= m:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    if span < m:
        low = np.minimum(low[: len(low) - (m - span)], low[m - span :])
    place = (low & U64((1 << 31) - 1)).astype(np.int64)
    good = np.ones(len(place), bool)
    for at in off[1:-1]:
        good[max(0, at - width + 1) : at] = False
    windows = np.flatnonzero(good)
    if not len(windows):
        return (np.zeros(0, np.int64),) * 3
    p = place[windows]
    cut = np.flatnonzero((p[1:] != p[:-1]) | (windows[1:] != windows[:-1] + 1)) + 1
    head = np.concatenate([[0], cut])
    tail = np.concatenate([cut, [len(p)]]) - 1
    return p[head], windows[head], windows[tail]
