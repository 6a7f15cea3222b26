"""Substring deduplication by seed and extend.

Words are `[^\\x20\\x09-\\x0D]+`, unchanged. Seeds are winnowed anchors: in every window of `window` words the least of its
`seed`-word grams, so any repeat of the threshold length shares a seed at the same place in it. Documents are joined on seeds
(once for each batch of documents and each different surrounding, never as pairs of documents). Surroundings that equal an
earlier one are settled whole (see `repeats`); the others meet in the seed's bucket with their words, and matches are extended
there from the seed to the right and to the left, word by word, for all documents of the seed at a time: those that go on alike
stay together, and one that no other follows ends. A match that reaches `window` words is kept, compared word for word, and
overlapping ones are merged to maximal repeats. The first place of a repeat in (id, start) order stays, every later one goes.

Cases: null and empty texts have no words; a null id comes before all others; rows that share an id count as one document
whose texts are compared by start alone (equal starts keep both); texts under `window` words stay whole; words longer than
a batch are no trouble; other columns are carried only on request.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import buckets, order_key, pack, partitions, text_bytes
from .repeats import Repeats, Runs, covered, late_windows, stretches
from .textkernel import BASES, column_bytes, grams, minimizers, mix, prefix, slices, spans, word_bounds, word_hashes

WINDOW, SEED = 20, 10


def _words(table: pa.Table, text_col: str):
    """Word bounds (bytes), hashes, and the first word of each row, for a whole batch."""
    buf, off = column_bytes(table.column(text_col))
    starts, ends, hashes, first, have = [], [], [], [np.zeros(1, np.int64)], 0
    for i, j in slices(off):
        part = buf[off[i] : off[j]]
        s, e, f = word_bounds(part, off[i : j + 1] - off[i])
        hashes.append(word_hashes(part, s, e))
        starts.append(s + off[i])
        ends.append(e + off[i])
        first.append(f[1:] + have)
        have += len(s)
    join = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
    return buf, join(starts, np.int64), join(ends, np.int64), join(hashes, np.uint64), np.concatenate(first)


def _runs(window: int, seed: int, id_col: str, text_col: str):
    def runs(table: pa.Table):
        buf, starts, ends, words, first = _words(table, text_col)
        ids = order_key(table.column(id_col))
        out = [[] for _ in range(7)]
        for i, j in slices(first, 1 << 18):
            part, o = words[first[i] : first[j]], first[i : j + 1] - first[i]
            if len(part) < window:
                continue
            gram = mix(grams(prefix(part, BASES[0]), seed, BASES[0]))
            at, head, tail = minimizers(gram, seed, window, o)
            row = np.searchsorted(o, at, "right") - 1
            segment = mix(spans(prefix(part, BASES[1]), head, tail + window, BASES[1]) + (tail - head).astype(np.uint64)) >> np.uint64(16)
            base = int(first[i])
            for have, x in zip(out, (gram[at], segment, ids[i:j][row], (head - o[row] + 1).astype(np.uint64), at + base, head + base, tail + base), strict=True):
                have.append(x)
        kinds = (np.uint64, np.uint64, np.uint64, np.uint64, np.int64, np.int64, np.int64)
        return (buf, starts, ends, words), Runs(*(np.concatenate(x) if x else np.zeros(0, k) for x, k in zip(out, kinds, strict=True)))

    return runs


def _content(window: int):
    def content(state: tuple, r: Runs, which: np.ndarray) -> tuple[bytes, np.ndarray]:
        """The words of runs, each followed by a space."""
        buf, starts, ends, _ = state
        out = []
        for i, j in zip(r.first[which].tolist(), (r.last[which] + window).tolist(), strict=True):
            out.append(b"".join([buf[s:e].tobytes() + b" " for s, e in zip(starts[i:j].tolist(), ends[i:j].tolist(), strict=True)]))
        return b"".join(out), np.array([len(x) for x in out], np.int64)

    return content


def _hashes(window: int):
    def keys(state: tuple, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Two hashes of the windows that start at the words `at`, a stretch of the batch at a time."""
        words = state[3]
        out = np.zeros(len(at), np.uint64), np.zeros(len(at), np.uint64)
        step = 1 << 19
        for lo in range(0, len(words), step):
            own = np.flatnonzero((at >= lo) & (at < lo + step))
            if len(own):
                part, w = words[lo : lo + step + window], at[own] - lo
                for o, base in zip(out, BASES, strict=True):
                    o[own] = mix(spans(prefix(part, base), w, w + window, base))
        return out

    return keys


def _extended(known: np.ndarray, word: np.ndarray) -> np.ndarray:
    """Groups of matches that go on with the same word; -1 for those that have ended or that no other follows."""
    out = np.full(len(known), -1)
    on = np.flatnonzero(known >= 0)
    if len(on):
        order = np.lexsort((word[on], known[on]))
        k, w = known[on][order], word[on][order]
        new = np.append([True], (k[1:] != k[:-1]) | (w[1:] != w[:-1]))
        group = np.cumsum(new) - 1
        out[on[order]] = np.where(np.bincount(group)[group] > 1, group, -1)
    return out


def _decide(window: int, seed: int):
    def decide(text: np.ndarray, size: np.ndarray, windows: np.ndarray, at: np.ndarray, doc: np.ndarray, start: np.ndarray):
        off = np.append(0, np.cumsum(size))
        starts, ends, first = word_bounds(text, off)
        words = word_hashes(text, starts, ends)
        n, length = len(size), windows + window - 1
        # to the right of the seed's first word: the groups that share 1, 2, ... words
        right = [np.zeros(n, np.int64)]
        for k in range(window):
            there = at + k < length
            go = np.where(there, right[-1], -1)
            right.append(_extended(go, words[np.minimum(first[:-1] + at + k, len(words) - 1)]))
        left = [right[seed]]
        for k in range(1, window - seed + 1):
            there = at - k >= 0
            left.append(_extended(np.where(there, left[-1], -1), words[np.maximum(first[:-1] + at - k, 0)]))
        # a window with k words before its seed has `window` - k from the seed on; both extensions must have company
        run, step = [], []
        for k in range(window - seed + 1):
            good = np.flatnonzero((at >= k) & (at - k < windows) & (left[k] >= 0) & (right[window - k] >= 0))
            run.append(good)
            step.append(at[good] - k)
        run, step = np.concatenate(run), np.concatenate(step)
        order = np.lexsort((step, run))
        run, step = run[order], step[order]
        raw, names = text.tobytes(), {}
        head = first[:-1][run] + step
        group = np.array([names.setdefault(raw[i:j], len(names)) for i, j in zip(starts[head].tolist(), ends[head + window - 1].tolist(), strict=True)], np.int64)
        late = late_windows(group, doc[run], start[run] + step.astype(np.uint64))
        # windows that do not follow one another are different stretches
        keep = np.flatnonzero(late)
        run, step = run[keep], step[keep]
        if not len(run):
            return stretches(np.zeros(0, bool), run, step)
        cut = np.flatnonzero((np.diff(step) != 1) | (np.diff(run) != 0)) + 1
        low, high = np.append(0, cut), np.append(cut, len(run)) - 1
        return run[low], step[low], step[high]

    return decide


def substring_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, seed: int = SEED, carry: tuple[str, ...] = (), batch_bytes: int = 4 << 20) -> DataFrame:
    """One row a document: id, carried columns, n_words, n_removed, kept (words that stay, joined by a space), removed (word spans)."""
    if not 2 <= seed <= window:
        raise ValueError("seed lies between 2 and window")
    docs = docs.select(id_col, text_col, *carry)
    n = buckets(docs.sparkSession, text_bytes(docs, text_col))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(id_col, *carry).schema)
    schema += ", n_words long, n_removed long, kept string, removed array<struct<start:long,end:long>>"

    def use(table: pa.Table, found: tuple[np.ndarray, np.ndarray]) -> pa.Table:
        buf, starts, ends, words, first = _words(table, text_col)
        gone = covered(len(words), *found, window)
        raw, counts, kept, spans_ = buf.tobytes(), np.zeros(len(first) - 1, np.int64), [], []
        for i in range(len(first) - 1):
            a, z = int(first[i]), int(first[i + 1])
            own = gone[a:z]
            counts[i] = own.sum()
            stay = np.flatnonzero(~own) + a
            kept.append(b" ".join([raw[s:e] for s, e in zip(starts[stay].tolist(), ends[stay].tolist(), strict=True)]))
            edge = np.flatnonzero(np.diff(np.concatenate([[0], own.astype(np.int8), [0]])))
            spans_.append([{"start": int(s), "end": int(e)} for s, e in zip(edge[::2], edge[1::2], strict=True)])
        out = {c: table.column(c) for c in (id_col, *carry)}
        out |= {"n_words": pa.array(np.diff(first)), "n_removed": pa.array(counts), "kept": pa.array(kept, pa.binary()).cast(pa.string()), "removed": pa.array(spans_, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))}
        return pa.table(out)

    packed = pack(docs, text_col, batch_bytes)
    work = Repeats(_runs(window, seed, id_col, text_col), _content(window), _hashes(window), _decide(window, seed), n, moving=True)
    return work.resolve(packed, use, schema, partitions(docs.sparkSession))
