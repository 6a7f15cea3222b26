"""Finds windows of items that also start earlier in the corpus, exactly, without pairs of places.

Every window of `width` items holds one anchor, the least of its k-grams, so equal windows have equal anchors. A run is
the longest stretch of window starts with one anchor; its segment is all that those windows cover. Two rounds of a
packed exchange decide every window:

1. Each batch sends (anchor, segment, first place) once for each different segment. A segment that has an earlier
   place is decided whole. Segments whose anchor has no second place have no earlier windows.
2. What is left are first places of segments whose anchor also has other segments: the ends of shared passages. Their
   content goes to the anchor's bucket, and the operator decides there which of its windows have an earlier place, by
   comparing content itself (`decide`).

An anchor that a batch holds in over HOT different segments (one inside a short, very common phrase) would gather a segment
for each text in one bucket. Such a batch sends the anchor once, marked, and no segment of it; the bucket marks it for all
other batches too, and its windows go one by one to buckets of their own content, under two 64-bit hashes, once a batch.

Segments are told apart by 48 bits, with 40 bits of the anchor, within the anchor's bucket: at 10^12 different segments a wrong
match has a chance of about 10^-3 or less. Places are pairs (document, start) in order; an operator that compares documents
alone uses start 0 throughout.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import Cells, answer, ask, cell_batch, decode, encode, meet

#: Bytes sent of: anchor, segment, document, start, marks (1: the batch has a second place, 2: hot).
ASK1 = (5, 6, 8, 5, 1)
#: Place in the cell, first document, first start, verdict (0: no other segment, 1: content is to be compared, 2: hot).
TELL1 = (5, 8, 5, 1)
#: Anchor, document, start, windows, place of the anchor in the content, length of the content.
ASK2 = (5, 8, 5, 4, 4, 5)
#: Place in the cell, first and last late window.
TELL2 = (5, 4, 4)
#: Two hashes of a window's content, document, start.
ASK3 = (8, 8, 8, 5)
TELL3 = (5, 8, 5)
HOT = 64
#: Bytes of content that a bucket compares at once, where several anchors fill them.
CONTENT = 1 << 20
CODEC = "zstd"


@dataclass
class Runs:
    """Runs of one batch: anchor and segment hashes, place, first and last window start (items of the batch)."""

    anchor: np.ndarray
    segment: np.ndarray
    doc: np.ndarray
    start: np.ndarray
    at: np.ndarray
    first: np.ndarray
    last: np.ndarray


def _first_of(keys: list[np.ndarray], doc: np.ndarray, start: np.ndarray):
    """Groups by keys: the order, group starts in it, and for each input row its group."""
    order = np.lexsort((start, doc, *keys[::-1]))
    new = np.zeros(len(order), bool)
    new[:1] = True
    for k in keys:
        s = k[order]
        new[1:] |= s[1:] != s[:-1]
    head = np.flatnonzero(new)
    group = np.empty(len(order), np.int64)
    group[order] = np.cumsum(new) - 1
    return order, head, group


def _spread(head: np.ndarray, n: int) -> np.ndarray:
    return np.repeat(np.arange(len(head)), np.diff(np.append(head, n)))


def late_windows(group: np.ndarray, doc: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Which windows of equal groups (numbers from 0) have an earlier place in their group."""
    if not len(group):
        return np.zeros(0, bool)
    order = np.lexsort((start, doc, group))
    new = np.append([True], group[order][1:] != group[order][:-1])
    lead = order[np.flatnonzero(new)][np.cumsum(new) - 1]
    late = np.zeros(len(group), bool)
    late[order] = (doc[order] != doc[lead]) | (start[order] != start[lead])
    return late


def stretches(late: np.ndarray, run: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Run, first and last place of each stretch of late windows; run and place ascend."""
    at = np.flatnonzero(late)
    if not len(at):
        return (np.zeros(0, np.int64),) * 3
    cut = np.flatnonzero((np.diff(at) != 1) | (run[at][1:] != run[at][:-1])) + 1
    head, tail = at[np.append(0, cut)], at[np.append(cut, len(at)) - 1]
    return run[head], place[head], place[tail]


class Repeats:
    """runs(rows) -> (state, Runs); content(state, runs, which) -> (bytes, their lengths); keys(state, windows) -> two hashes of
    each window's content; decide(bytes, lengths, windows, anchor places, doc, start) -> run, first and last late window."""

    def __init__(self, runs: Callable, content: Callable, keys: Callable, decide: Callable, n_buckets: int, moving: bool):
        self.runs, self.content, self.keys, self.decide, self.n, self.moving = runs, content, keys, decide, n_buckets, moving

    # first round
    def _round1(self, table: pa.Table):
        state, r = self.runs(table)
        order, head, group = _first_of([r.anchor, r.segment], r.doc, r.start)
        lead = order[head]
        tail = order[np.append(head[1:], len(order)) - 1] if len(order) else lead
        more = (r.doc[lead] != r.doc[tail]) | (r.start[lead] != r.start[tail])
        # groups are in the order of anchors
        a = r.anchor[lead]
        first = np.flatnonzero(np.append([True], a[1:] != a[:-1])[: len(a)])
        size = np.diff(np.append(first, len(a)))
        hot = np.repeat(size > HOT, size)
        sent = ~hot
        sent[first] = True
        sent = np.flatnonzero(sent)
        return state, r, group, lead, more, hot, sent, Cells(a[sent] >> np.uint64(24), self.n)

    def ask1(self, batch: int, table: pa.Table) -> list[tuple]:
        _, r, _, lead, more, hot, sent, cells = self._round1(table)
        low, own = np.uint64((1 << 40) - 1), lead[sent]
        marks = more[sent].astype(np.uint64) + 2 * hot[sent].astype(np.uint64)
        return cells.rows(0, batch, [r.anchor[own] & low, r.segment[own], r.doc[own], r.start[own], marks], ASK1)

    @staticmethod
    def reply1(rows: list[tuple]) -> list[tuple]:
        parts = [decode(x[3], ASK1) for x in rows]
        sizes = [len(p[0]) for p in parts]
        a, s, d, t, m = (np.concatenate([p[i] for p in parts]) for i in range(5))
        del parts
        order = np.lexsort((t, d, s, a))
        n = len(order)
        a, s, d, t, m = a[order], s[order], d[order], t[order], m[order]
        new_a = np.append([True], a[1:] != a[:-1])
        new_s = new_a | np.append([True], s[1:] != s[:-1])
        head_a, head_s = np.flatnonzero(new_a), np.flatnonzero(new_s)
        at_a, at_s = _spread(head_a, n), _spread(head_s, n)
        varied = np.append([False], (d[1:] != d[:-1]) | (t[1:] != t[:-1])) & ~new_a
        hot = np.add.reduceat((m >> np.uint64(1)).astype(np.int64), head_a) > 0
        many = hot | (np.add.reduceat(varied.astype(np.int64) + (m & np.uint64(1)).astype(np.int64), head_a) > 0)
        segments = np.add.reduceat(new_s.astype(np.int64), head_a)
        keep = many[at_a]
        place, first = order[keep], head_s[at_s[keep]]
        d0, t0, verdict = d[first], t[first], np.where(hot, 2, segments > 1)[at_a[keep]].astype(np.uint64)
        bound = np.append(0, np.cumsum(sizes))
        by = np.argsort(place, kind="stable")
        place, d0, t0, verdict = place[by], d0[by], t0[by], verdict[by]
        cut = np.searchsorted(place, bound)
        return [(0, x[1], x[2], encode([(place[i:j] - b).astype(np.uint64), d0[i:j], t0[i:j], verdict[i:j]], TELL1)) for x, b, i, j in zip(rows, bound, cut, cut[1:], strict=False) if j > i]

    # second round
    def _round2(self, table: pa.Table, answers: list[tuple]):
        """Runs that are late as a whole, and the leads of groups whose windows are compared by content and by hash."""
        state, r, group, lead, more, hot, sent, cells = self._round1(table)
        doc0, start0, verdict = r.doc[lead].copy(), r.start[lead].copy(), np.where(hot, 2, 0)
        told = more.copy()
        for kind, bucket, _, cell in answers:
            if kind == 0:
                at, d, t, v = decode(cell, TELL1)
                q = sent[cells.places(bucket, at.astype(np.int64))]
                cold = v != 2
                doc0[q[cold]], start0[q[cold]], told[q[cold]] = d[cold], t[cold], True
                verdict[q] = np.maximum(verdict[q], v.astype(np.int64))
        late = (r.doc[lead] > doc0) | ((r.doc[lead] == doc0) & (r.start[lead] > start0))
        d0, t0 = doc0[group], start0[group]
        whole = told[group] & ((r.doc > d0) | ((r.doc == d0) & (r.start > t0)))
        groups = np.flatnonzero((verdict == 1) & ~late)
        return state, r, group, lead, whole, groups, Cells(r.anchor[lead[groups]] >> np.uint64(24), self.n), np.flatnonzero((verdict == 2) & ~late)

    def _single(self, state, r: Runs, lead: np.ndarray, groups: np.ndarray):
        """Windows of hot anchors: their groups, places in the run, different contents and the first of each."""
        own = lead[groups]
        length = (r.last - r.first + 1)[own]
        of = np.repeat(np.arange(len(own)), length)
        step = np.arange(len(of)) - np.repeat(np.cumsum(length) - length, length)
        k1, k2 = self.keys(state, r.first[own][of] + step)
        doc = r.doc[own][of]
        start = r.start[own][of] + step.astype(np.uint64) if self.moving else r.start[own][of]
        order, head, same = _first_of([k1, k2], doc, start)
        first = order[head]
        return of, step, same, first, k1, k2, doc, start, Cells(k1[first], self.n)

    def ask2(self, batch: int, table: pa.Table, answers: list[tuple]) -> list[tuple]:
        state, r, _, lead, _, groups, cells, hot = self._round2(table, answers)
        out = [(0, (batch + x[1]) % self.n, batch, np.array([x[1]], "<i8").tobytes() + x[3]) for x in answers]
        if len(groups):
            own = lead[groups][cells.order]
            blob, size = self.content(state, r, own)
            low, ends = np.uint64((1 << 40) - 1), np.append(0, np.cumsum(size))
            fields = [r.anchor[own] & low, r.doc[own], r.start[own], (r.last - r.first + 1)[own], (r.at - r.first)[own], size]
            codec = pa.Codec(CODEC, 1)
            for b, i, j in zip(cells.names, cells.start, cells.end, strict=True):
                front = encode([x[i:j].astype(np.uint64) for x in fields], ASK2)
                out.append((1, int(b), batch, np.array([len(front)], "<i8").tobytes() + front + codec.compress(blob[ends[i] : ends[j]], asbytes=True)))
        if len(hot):
            _, _, _, first, k1, k2, doc, start, cells = self._single(state, r, lead, hot)
            out += cells.rows(2, batch, [k1[first], k2[first], doc[first], start[first]], ASK3)
        return out

    def reply2(self, rows: list[tuple]) -> list[tuple]:
        out = [(0, int(np.frombuffer(x[3], "<i8", 1)[0]), x[2], x[3][8:]) for x in rows if x[0] == 0]
        return out + self._compared([x for x in rows if x[0] == 1]) + self._hashed([x for x in rows if x[0] == 2])

    def _compared(self, rows: list[tuple]) -> list[tuple]:
        if not rows:
            return []
        parts, blobs, codec = [], [], pa.Codec(CODEC, 1)
        for x in rows:
            n = int(np.frombuffer(x[3], "<i8", 1)[0])
            parts.append(decode(x[3][8 : 8 + n], ASK2))
            blobs.append(codec.decompress(x[3][8 + n :], int(parts[-1][5].sum()), asbytes=True))
        bound = np.append(0, np.cumsum([len(p[0]) for p in parts]))
        anchor, doc, start, windows, at, size = (np.concatenate([p[i] for p in parts]) for i in range(6))
        windows, at, size = (x.astype(np.int64) for x in (windows, at, size))
        text = np.frombuffer(b"".join(blobs), np.uint8)
        del parts, blobs
        off = np.append(0, np.cumsum(size))
        order = np.argsort(anchor, kind="stable")
        sorted_ = anchor[order]
        edge = np.append(np.flatnonzero(np.append([True], sorted_[1:] != sorted_[:-1])), len(order))
        total = np.append(0, np.cumsum(size[order]))
        found, i = [], 0
        while i < len(edge) - 1:
            j = max(i + 1, int(np.searchsorted(total[edge], total[edge[i]] + CONTENT, "right")) - 1)
            own = order[edge[i] : edge[j]]
            i = j
            if len(own) > 1:
                piece = np.repeat(off[own] - np.append(0, np.cumsum(size[own])[:-1]), size[own]) + np.arange(int(size[own].sum()))
                run, low, high = self.decide(text[piece], size[own], windows[own], at[own], doc[own], start[own])
                found.append((own[run], low, high))
        run, low, high = (np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 3
        by = np.lexsort((low, run))
        run, low, high = run[by], low[by], high[by]
        cut = np.searchsorted(run, bound)
        return [(1, x[1], x[2], encode([(run[i:j] - b).astype(np.uint64), low[i:j].astype(np.uint64), high[i:j].astype(np.uint64)], TELL2)) for x, b, i, j in zip(rows, bound, cut, cut[1:], strict=False) if j > i]

    @staticmethod
    def _hashed(rows: list[tuple]) -> list[tuple]:
        if not rows:
            return []
        parts = [decode(x[3], ASK3) for x in rows]
        k, l, d, t = (np.concatenate([p[i] for p in parts]) for i in range(4))
        order = np.lexsort((t, d, l, k))
        new = np.append([True], (k[order][1:] != k[order][:-1]) | (l[order][1:] != l[order][:-1]))
        lead = order[np.flatnonzero(new)][np.cumsum(new) - 1]
        later = (d[order] != d[lead]) | (t[order] != t[lead])
        place, lead = order[later], lead[later]
        by = np.argsort(place, kind="stable")
        place, lead = place[by], lead[by]
        bound = np.append(0, np.cumsum([len(p[0]) for p in parts]))
        cut = np.searchsorted(place, bound)
        return [(2, x[1], x[2], encode([(place[i:j] - b).astype(np.uint64), d[lead[i:j]], t[lead[i:j]]], TELL3)) for x, b, i, j in zip(rows, bound, cut, cut[1:], strict=False) if j > i]

    def found(self, table: pa.Table, answers: list[tuple]) -> tuple[np.ndarray, np.ndarray]:
        """First and last window starts (items of the batch) of stretches whose windows all start earlier too."""
        state, r, group, lead, whole, groups, cells, hot = self._round2(table, answers)
        first, last = [r.first[whole]], [r.last[whole]]
        got = [(groups[cells.places(b, at.astype(np.int64))], low, high) for kind, b, _, cell in answers if kind == 1 for at, low, high in [decode(cell, TELL2)]]
        if len(hot):
            of, step, same, one, _, _, doc, start, own = self._single(state, r, lead, hot)
            d0, t0 = doc[one].copy(), start[one].copy()
            for kind, b, _, cell in answers:
                if kind == 2:
                    at, d, t = decode(cell, TELL3)
                    q = own.places(b, at.astype(np.int64))
                    d0[q], t0[q] = d, t
            late = (doc > d0[same]) | ((doc == d0[same]) & (start > t0[same]))
            run, low, high = stretches(late, of, step)
            got.append((hot[run], low, high))
        if got:
            # what holds for a group's first run holds for its others that are not late as a whole (texts of one id)
            g, low, high = (np.concatenate(x).astype(np.int64) for x in zip(*got, strict=True))
            runs = np.flatnonzero(~whole)
            runs = runs[np.argsort(group[runs], kind="stable")]
            lo, hi = np.searchsorted(group[runs], g), np.searchsorted(group[runs], g, "right")
            many = hi - lo
            at = np.repeat(lo - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
            own = r.first[runs[at]]
            first.append(own + np.repeat(low, many))
            last.append(own + np.repeat(high, many))
        return np.concatenate(first), np.concatenate(last)

    def resolve(self, packed: DataFrame, use: Callable[[pa.Table, tuple[np.ndarray, np.ndarray]], pa.Table], schema: str, n_parts: int) -> DataFrame:
        """use(rows, found windows) -> result rows, over all packed batches."""
        packed = packed.repartition(n_parts, "batch")
        first = answer(ask(packed, self.ask1), self.reply1, self.n)
        ask2 = self.ask2
        asked = meet(packed, first, lambda batch, table, answers: pa.Table.from_batches([cell_batch(ask2(batch, table, answers))]), "kind int, bucket long, batch long, cell binary")
        second = answer(asked, self.reply2, self.n)
        found = self.found
        return meet(packed, second, lambda batch, table, answers: use(table, found(table, answers)), schema)


def covered(n: int, first: np.ndarray, last: np.ndarray, width: int) -> np.ndarray:
    """Which of n items the windows that start in [first, last] cover."""
    edge = np.zeros(n + 1, np.int32)
    np.add.at(edge, first, 1)
    np.add.at(edge, last + width, -1)
    return np.cumsum(edge[:n]) > 0
