"""Suffix-array deduplication by bucket-pointer refinement.

A byte goes if a string of `width` bytes that covers it also starts in a document with a smaller id; strings are judged
on the input, and never cross documents.

Every string of `width` bytes is put into the bucket of its least q-gram, so equal strings meet in one bucket whatever the
document, and a suffix array of the whole corpus is the buckets' arrays side by side. Whole stretches that equal an earlier
one are settled by hash first (see `repeats`); what is left, the ends of shared passages, goes to the bucket as bytes, and
there its suffixes are sorted:

1. Suffixes are put into buckets by their first HEAD bytes; a suffix's pointer is the place where its bucket begins.
2. Buckets of several suffixes are refined by sorting on the pointers of the suffixes `depth` bytes later. New pointers are
   written in place, so that the next pass sorts on what this one has refined, and each pass doubles the depth at least.
   Buckets of one suffix are left alone.
3. Once the depth reaches `width`, suffixes with equal first `width` bytes stand side by side; neighbours are compared byte
   by byte, and each group's earliest document keeps its string.

Cases: null and empty texts have no bytes and stay empty; a null id comes before all others; rows that share an id are one
document (none removes from another); texts shorter than `width` stay whole; repeated rows are treated alike; other columns
are carried only on request. Memory: a batch of texts, and a bucket's cells, compared a few megabytes at a time.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import buckets, order_key, pack, partitions, text_bytes
from .repeats import Repeats, Runs, covered, late_windows, stretches
from .textkernel import BASES, column_bytes, grams, minimizers, mix, prefix, slices, spans

WIDTH, Q, HEAD = 50, 24, 8


def _runs(width: int, q: int, id_col: str, text_col: str):
    def runs(table: pa.Table):
        buf, off = column_bytes(table.column(text_col))
        ids = order_key(table.column(id_col))
        out = [[] for _ in range(7)]
        for i, j in slices(off):
            part, o = buf[off[i] : off[j]], off[i : j + 1] - off[i]
            if len(part) < width:
                continue
            one, two = prefix(part, BASES[0]), prefix(part, BASES[1])
            gram = mix(grams(one, q, BASES[0]))
            at, first, last = minimizers(gram, q, width, o)
            row = np.searchsorted(o, at, "right") - 1
            segment = mix(spans(two, first, last + width, BASES[1]) + (last - first).astype(np.uint64)) >> np.uint64(16)
            base = int(off[i])
            for have, x in zip(out, (gram[at], segment, ids[i:j][row], np.zeros(len(at), np.uint64), at + base, first + base, last + base), strict=True):
                have.append(x)
        kinds = (np.uint64, np.uint64, np.uint64, np.uint64, np.int64, np.int64, np.int64)
        return buf, Runs(*(np.concatenate(x) if x else np.zeros(0, k) for x, k in zip(out, kinds, strict=True)))

    return runs


def _content(width: int):
    def content(buf: np.ndarray, r: Runs, which: np.ndarray) -> tuple[bytes, np.ndarray]:
        low, high = r.first[which], r.last[which] + width
        return b"".join([buf[i:j].tobytes() for i, j in zip(low.tolist(), high.tolist(), strict=True)]), high - low

    return content


def _hashes(width: int):
    def keys(buf: np.ndarray, window: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Two hashes of the strings that start at `window`, a stretch of the batch at a time."""
        out = np.zeros(len(window), np.uint64), np.zeros(len(window), np.uint64)
        step = 1 << 19
        for lo in range(0, len(buf), step):
            own = np.flatnonzero((window >= lo) & (window < lo + step))
            if len(own):
                part, w = buf[lo : lo + step + width], window[own] - lo
                for o, base in zip(out, BASES, strict=True):
                    o[own] = mix(spans(prefix(part, base), w, w + width, base))
        return out

    return keys


def refine(text: np.ndarray, left: np.ndarray, width: int) -> np.ndarray:
    """Pointers of all suffixes of concatenated strings: suffixes with equal first `width` bytes stand side by side in their order.

    left: bytes from each place to the end of its string; a suffix counts as followed by zeros without end.
    """
    n = len(text)
    place = np.arange(n)
    key = np.zeros(n, np.uint64)
    padded = np.append(text, np.zeros(HEAD, np.uint8))
    for k in range(HEAD):
        key = (key << np.uint64(8)) | np.where(left > k, padded[k : n + k], 0).astype(np.uint64)
    order = np.argsort(key, kind="stable")
    new = np.append([True], key[order][1:] != key[order][:-1])
    pointer = np.empty(n, np.int64)
    pointer[order] = np.flatnonzero(new)[np.cumsum(new) - 1]
    size = np.diff(np.append(np.flatnonzero(new), n))
    open_ = np.zeros(n, bool)
    open_[order] = np.repeat(size > 1, size)
    depth = HEAD
    while depth < width:
        own = place[open_]
        if not len(own):
            break
        # a suffix that has ended is all zeros from there on, and comes first
        later = np.where(left[own] > depth, pointer[np.minimum(own + depth, n - 1)] + 1, 0)
        order = np.lexsort((later, pointer[own]))
        own, later = own[order], later[order]
        old = pointer[own]
        bucket = np.append([True], old[1:] != old[:-1])
        new = bucket | np.append([True], later[1:] != later[:-1])
        head = np.flatnonzero(bucket)[np.cumsum(bucket) - 1]
        lead = np.flatnonzero(new)[np.cumsum(new) - 1]
        pointer[own] = old + (lead - head)
        size = np.diff(np.append(np.flatnonzero(new), len(own)))
        open_[own] = np.repeat(size > 1, size)
        depth *= 2
    return pointer


def _decide(width: int):
    def decide(text: np.ndarray, size: np.ndarray, windows: np.ndarray, at: np.ndarray, doc: np.ndarray, start: np.ndarray):
        off = np.append(0, np.cumsum(size))
        left = np.repeat(off[1:], size) - np.arange(len(text))
        pointer = refine(text, left, width)
        run = np.repeat(np.arange(len(windows)), windows)
        step = np.arange(len(run)) - np.repeat(np.cumsum(windows) - windows, windows)
        place = off[run] + step
        order = np.argsort(pointer[place], kind="stable")
        sorted_ = place[order]
        same = np.zeros(len(order), bool)
        # neighbours whose first HEAD bytes differ need no comparison; the others are compared byte by byte
        near = np.flatnonzero((text[sorted_[1:]] == text[sorted_[:-1]]) & (text[sorted_[1:] + HEAD] == text[sorted_[:-1] + HEAD])) + 1 if len(order) else order
        col = np.arange(width)
        for i in range(0, len(near), 1 << 15):
            x = near[i : i + (1 << 15)]
            same[x] = (text[sorted_[x][:, None] + col] == text[sorted_[x - 1][:, None] + col]).all(axis=1)
        group = np.empty(len(order), np.int64)
        group[order] = np.cumsum(~same) - 1
        return stretches(late_windows(group, doc[run], start[run]), run, step)

    return decide


def suffix_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, q: int = Q, carry: tuple[str, ...] = (), as_text: bool = False, batch_bytes: int = 4 << 20) -> DataFrame:
    """One row a document: id, carried columns, n_bytes, kept (the bytes that stay), removed (array of start, end byte spans).

    as_text: kept is a string, and a code point that has lost a byte goes whole.
    """
    if not 16 <= q <= width:
        raise ValueError("q lies between 16 and width")
    spark = docs.sparkSession
    kept_columns = [id_col, text_col, *carry]
    docs = docs.select(*kept_columns)
    total = text_bytes(docs, text_col)
    n = buckets(spark, total)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(id_col, *carry).schema)
    schema += ", n_bytes long, kept " + ("string" if as_text else "binary") + ", removed array<struct<start:long,end:long>>"

    def use(table: pa.Table, found: tuple[np.ndarray, np.ndarray]) -> pa.Table:
        buf, off = column_bytes(table.column(text_col))
        gone = covered(len(buf), *found, width)
        edge = np.diff(np.concatenate([[False], gone, [False]]).astype(np.int8))
        edge_at = np.zeros(len(buf) + 1, bool)
        edge_at[off] = True
        start = np.flatnonzero(gone & (np.append([1], edge[1:-1])[: len(gone)] > 0 if len(gone) else gone) | gone & edge_at[: len(gone)])
        kept, spans_ = [], []
        raw = buf.tobytes()
        first = np.searchsorted(start, off)
        ends = np.flatnonzero(gone & np.append(~gone[1:] | edge_at[1:-1], True)) + 1 if len(gone) else start
        for i in range(len(off) - 1):
            a, z = int(off[i]), int(off[i + 1])
            own = [(int(s) - a, int(e) - a) for s, e in zip(start[first[i] : first[i + 1]], ends[first[i] : first[i + 1]], strict=True)]
            piece, at = [], a
            for s, e in own:
                piece.append(raw[at : a + s])
                at = a + e
            piece.append(raw[at:z])
            kept.append(b"".join(piece).decode("utf-8", "ignore") if as_text else b"".join(piece))
            spans_.append([{"start": s, "end": e} for s, e in own])
        out = {c: table.column(c) for c in (id_col, *carry)}
        out |= {"n_bytes": pa.array(np.diff(off)), "kept": pa.array(kept, pa.string() if as_text else pa.binary()), "removed": pa.array(spans_, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))}
        return pa.table(out)

    packed = pack(docs, text_col, batch_bytes)
    work = Repeats(_runs(width, q, id_col, text_col), _content(width), _hashes(width), _decide(width), n, moving=False)
    return work.resolve(packed, use, schema, partitions(spark))
