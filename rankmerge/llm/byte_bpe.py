"""Byte-level BPE by corpus-level merge replay.

The different pieces of a slice of the corpus are laid end to end as linked token places. An inverted index leads from the
rank of a token pair to the places where the pair stands; merges are replayed in the order of ranks, each over all its places
at once, and only the pairs that touch a merged place are ranked anew and indexed. Pieces are then mapped back to texts.

A pair's rank is the vocabulary's rank of its joined bytes, whichever split it has, as byte-pair encoders of rank files do.

Cases: null and empty texts give no tokens; special-token strings are ordinary text; pieces of any length are replayed
like others (a very long piece is only a longer stretch of places); rows are mapped one to one, so repeated rows, ties of
ids and null ids pass through; other columns are carried only on request. The vocabulary, whose size is fixed by its file,
is broadcast.
"""

from __future__ import annotations

import base64
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from .common import trim
from .textkernel import BASES, mix, prefix, slices, spans

#: Fixed value: the pattern whose pieces `pieces` finds without a regular expression.
GPT_PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
NONE = np.int32(1 << 30)
#: Code points whose new pieces are gathered, and of those the ones that are cut into pieces at a time; bytes replayed together.
SLICE, PART, REPLAY = 4 << 20, 1 << 18, 1 << 19
#: Pieces that a worker knows at most, beside those of one slice.
CACHE = 1 << 19
_READY: dict[int, Merges] = {}


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def kinds() -> np.ndarray:
    """For every code point: 0 letter, 1 number, 2 white space, 3 other."""
    import regex

    points = np.r_[0:0xD800, 0xE000:0x110000].astype("<u4").tobytes().decode("utf-32-le")  # 4 MB; not a million strings
    out = np.full(0x110000, 3, np.uint8)
    for k, what in enumerate((r"\p{L}+", r"\p{N}+", r"\s+")):
        for m in regex.finditer(what, points):
            a, z = m.span()
            place = lambda i: i if i < 0xD800 else i + 0x800
            out[place(a) : place(z - 1) + 1] = k
    out[0xD800:0xE000] = 3
    return out


class Merges:
    """Pairs of a vocabulary by their two ids, and the replay over many pieces."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        import regex

        self.ranks, self.split = ranks, regex.compile(pattern).findall
        self.token = [b""] * (max(ranks.values()) + 1)
        for t, r in ranks.items():
            self.token[r] = t
        self.byte = np.full(256, -1, np.int32)
        keys, values = [], []
        for t, r in ranks.items():
            if len(t) == 1:
                self.byte[t[0]] = r
            for k in range(1, len(t)):
                left, right = ranks.get(t[:k]), ranks.get(t[k:])
                if left is not None and right is not None:
                    keys.append(left << 32 | right)
                    values.append(r)
        if (self.byte < 0).any():
            raise ValueError("the vocabulary lacks single bytes")
        # open addressing in arrays: pair keys, and their ranks
        size = 1 << (4 * len(keys) + 16).bit_length()
        self.mask = np.uint64(size - 1)
        self.slot, self.rank = np.full(size, -1, np.int64), np.full(size, NONE, np.int32)
        left, val = np.array(keys, np.int64), np.array(values, np.int32)
        at = self._hash(left)
        while len(left):
            _, first = np.unique(at, return_index=True)
            free = first[self.slot[at[first]] == -1]
            self.slot[at[free]], self.rank[at[free]] = left[free], val[free]
            rest = np.ones(len(left), bool)
            rest[free] = False
            left, val, at = left[rest], val[rest], (at[rest] + np.uint64(1)) & self.mask
        self.forget()
        self.kind = kinds() if pattern == GPT_PATTERN else None

    def _hash(self, keys: np.ndarray) -> np.ndarray:
        h = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return (h ^ (h >> np.uint64(29))) & self.mask

    def pair_rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys = left.astype(np.int64) << 32 | right
        at = self._hash(keys)
        out = np.full(len(keys), NONE, np.int32)
        todo = np.arange(len(keys))
        while len(todo):
            have = self.slot[at]
            hit = have == keys[todo]
            out[todo[hit]] = self.rank[at[hit]]
            on = ~hit & (have != -1)
            todo, at = todo[on], (at[on] + np.uint64(1)) & self.mask
        return out

    def replay(self, pieces: list[bytes]) -> list[bytes]:
        """Token ids of each piece, as little-endian 32-bit numbers."""
        lengths = np.fromiter(map(len, pieces), np.int64, len(pieces))
        end = np.cumsum(lengths)
        raw = np.frombuffer(b"".join(pieces), np.uint8)
        n = len(raw)
        token = self.byte[raw]
        follow = np.arange(1, n + 2, dtype=np.int32)  # the next place, or n at the end of a piece
        follow[end - 1] = n
        before = np.arange(-1, n, dtype=np.int32)
        before[end - lengths] = -1
        alive, mark = np.ones(n, bool), np.zeros(n, bool)
        rank = np.full(n + 1, NONE, np.int32)
        inner = np.flatnonzero(follow[:n] < n)
        rank[inner] = self.pair_rank(token[inner], token[follow[inner]])
        have = inner[rank[inner] < NONE]
        by = have[np.argsort(rank[have], kind="stable")]
        index: dict[int, list[np.ndarray]] = {}
        if len(by):
            names, start = np.unique(rank[by], return_index=True)
            for name, part in zip(names.tolist(), np.split(by, start[1:]), strict=True):
                index[name] = [part]
        queue = list(index)
        heapq.heapify(queue)
        while queue:
            r = heapq.heappop(queue)
            parts = index.pop(r)
            at = parts[0] if len(parts) == 1 else np.concatenate(parts)
            at = at[rank[at] == r]
            if not len(at):
                continue
            at = np.sort(at)
            if len(parts) > 1:
                at = at[np.append([True], at[1:] != at[:-1])]
            if len(at) > 1:
                touch = follow[at[:-1]] == at[1:]
                if touch.any():  # in a row of overlapping places, every other one from the left
                    head = np.flatnonzero(np.append([True], ~touch))
                    step = np.arange(len(at)) - np.repeat(head, np.diff(np.append(head, len(at))))
                    at = at[step % 2 == 0]
            gone = follow[at]
            token[at] = r
            alive[gone] = False
            rank[gone] = NONE
            after = follow[gone]
            follow[at] = after
            more = after < n
            before[after[more]] = at[more]
            near = before[at]
            near = near[near >= 0]
            mark[at] = True
            near = near[~mark[near]]
            mark[at] = False
            both = np.concatenate([at, near]) if len(near) else at
            right = follow[both]
            ok = right < n
            fresh = np.full(len(both), NONE, np.int32)
            fresh[ok] = self.pair_rank(token[both[ok]], token[right[ok]])
            rank[both] = fresh
            new = np.flatnonzero(fresh < NONE)
            if len(new):
                new = new[np.argsort(fresh[new], kind="stable")]
                where, names = both[new], fresh[new]
                cut = np.flatnonzero(names[1:] != names[:-1]) + 1
                edges = [0, *cut.tolist(), len(names)]
                for i, j in zip(edges, edges[1:], strict=False):
                    name = int(names[i])
                    if name in index:
                        index[name].append(where[i:j])
                    else:
                        index[name] = [where[i:j]]
                        heapq.heappush(queue, name)
        ids = token[alive].astype("<u4").tobytes()
        count = np.cumsum(alive)
        stop = (count[end - 1] * 4).tolist()
        return [ids[a:b] for a, b in zip([0, *stop], stop, strict=False)]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Token ids of each text: its pieces are looked up, and those not met before are gathered and replayed.

        Texts are cut into pieces, and ids are laid out, PART code points at a time, so that little is held at once; between the
        two passes a piece is 4 bytes, its place among its part's different pieces.
        """
        parts, fresh, spell = [], [np.zeros(0, np.uint64)], []
        stop = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)))
        for i, j in slices(np.append(0, stop), PART):
            names, first, which, cut, spelt = self._names(texts[i:j], stop[i:j] - (stop[i - 1] if i else 0))
            new = ~self._met(names)
            fresh.append(names[new])
            spell += [spelt(k) for k in first[new].tolist()]
            parts.append((names, which, cut))
        names, first = np.unique(np.concatenate(fresh), return_index=True)
        if len(names):
            if len(self.known) + len(names) > CACHE:  # keep what this slice uses
                used = np.unique(np.searchsorted(self.known, np.concatenate([x[self._met(x)] for x, _, _ in parts])))
                self._keep(self.known[used], self.size[used], self._take(used))
            spell = [spell[k] for k in first.tolist()]
            for i, j in slices(np.append(0, np.cumsum(np.fromiter(map(len, spell), np.int64, len(spell)))), REPLAY):
                self._add(names[i:j], self.replay(spell[i:j]))
        out = []
        for names, which, cut in parts:
            slot = np.searchsorted(self.known, names)[which]
            ids = self._take(slot).astype("<u4", copy=False).tobytes()
            cut = (np.append(0, np.cumsum(self.size[slot], dtype=np.int64))[cut] * 4).tolist()
            out += [ids[i:j] for i, j in zip([0, *cut], cut, strict=False)]
        return out

    def _names(self, texts: list[str], stop: np.ndarray):
        """Of the texts' pieces: different names, sorted; a piece that has each; which name each has; how many come before the end
        of each text; and how a piece is spelt."""
        whole = "".join(texts)
        code = np.frombuffer(whole.encode("utf-32-le"), np.uint32)
        start = self.pieces(code, stop, texts)
        end = np.append(start[1:], len(code))
        key = np.empty(len(start), np.uint64)
        for i, j in slices(np.append(start, len(code))):  # whole pieces, about a megabyte at a time
            low, s, e = int(start[i]), start[i:j], end[i:j]
            one, two = (spans(prefix(code[low : int(e[-1])], b), s - low, e - low, b) for b in BASES)
            key[i:j] = mix(one + mix(two + (e - s).astype(np.uint64)))
        names, first, which = np.unique(key, return_index=True, return_inverse=True)
        return names, first, which.astype(np.int32), np.searchsorted(start, stop), lambda k: whole[start[k] : end[k]].encode()

    def _met(self, names: np.ndarray) -> np.ndarray:
        if not len(self.known):
            return np.zeros(len(names), bool)
        return self.known[np.minimum(np.searchsorted(self.known, names), len(self.known) - 1)] == names

    def _add(self, names: np.ndarray, ids: list[bytes]) -> None:
        size = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
        by = np.argsort(known := np.concatenate([self.known, names]))
        self.where = np.concatenate([self.where, len(self.flat) + np.cumsum(size) - size])[by]
        self.size = np.concatenate([self.size, size.astype(np.int32)])[by]
        self.flat = np.concatenate([self.flat, np.frombuffer(b"".join(ids), "<u4")])
        self.known = known[by]

    def _take(self, slot: np.ndarray) -> np.ndarray:
        """The ids of known pieces, one after another."""
        size = self.size[slot].astype(np.int64)
        shift = self.where[slot] - (np.cumsum(size) - size)
        return self.flat[np.repeat(shift, size) + np.arange(int(size.sum()))]

    def _keep(self, known: np.ndarray, size: np.ndarray, flat: np.ndarray) -> None:
        self.known, self.size, self.flat, self.where = known, size, flat, np.cumsum(size, dtype=np.int64) - size

    def forget(self) -> None:
        """Drops the pieces met so far; the vocabulary's tables stay."""
        self._keep(np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, "<u4"))

    def pieces(self, code: np.ndarray, stop: np.ndarray, texts: list[str]) -> np.ndarray:
        """Where the pieces start, in code points of the joined texts."""
        n = len(code)
        if self.kind is None:
            lengths = np.array([len(w) for t in texts for w in self.split(t)], np.int64)
            return np.cumsum(lengths) - lengths
        kind = self.kind[code]
        mark = np.zeros(n + 1, bool)
        mark[0] = mark[stop] = True
        mark[1:-1] |= kind[1:] != kind[:-1]
        run = np.flatnonzero(mark)
        run_end = run[1:]
        run = run[:-1]
        text_end = np.zeros(n + 1, bool)
        text_end[stop] = True
        white = kind[run] == 2
        ahead = white & ~text_end[run_end]
        last = run_end[ahead] - 1  # the last white character before something else
        mark[last] = True
        mark[last[code[last] == 32] + 1] = False
        quote = run[(code[run] == 39) & (run_end - run == 1) & mark[run] & ~text_end[run_end]]
        quote = quote[kind[quote + 1] == 0]
        if len(quote):
            padded = np.append(code, [0, 0])
            a, b = padded[quote + 1], padded[quote + 2]
            b = np.where(text_end[np.minimum(quote + 2, n)], 0, b)
            long_ = ((a == 114) | (a == 118)) & (b == 101) | (a == 108) & (b == 108)
            brief = np.isin(a, (115, 116, 109, 100))
            size = np.where(long_, 2, np.where(brief, 1, 0))
            quote, size = quote[size > 0], size[size > 0]
            mark[quote + 1] = False
            mark[quote + 1 + size] = True
        return np.flatnonzero(mark[:n])

    def decode(self, ids: bytes) -> bytes:
        token = self.token
        return b"".join([token[i] for i in np.frombuffer(ids, "<u4").tolist()])


def merges_for(key: int, ranks: dict[bytes, int], pattern: str) -> Merges:
    """One table a worker process."""
    if key not in _READY:
        _READY.clear()
        _READY[key] = Merges(ranks, pattern)
    return _READY[key]


def _vocabulary(spark: SparkSession, path: str, pattern: str | None):
    from rankmerge import _tokenizer_assets

    return spark.sparkContext.broadcast((load_ranks(path), pattern or _tokenizer_assets.PATTERN)), hash((path, pattern)) & 0xFFFFFFFF


def bpe_encode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", pattern: str | None = None, carry: tuple[str, ...] = (), decoded: bool = False) -> DataFrame:
    """id, carried columns, n_tokens, ids (little-endian unsigned 32-bit), and if asked decoded (the bytes that the ids give)."""
    shared, key = _vocabulary(docs.sparkSession, path, pattern)
    keep = [id_col, *carry]

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merges = merges_for(key, *shared.value)
        for p in parts:
            # lengths without the strings: an Arrow batch can hold tens of megabytes
            stop = np.cumsum(np.asarray(pc.fill_null(pc.utf8_length(p.column(text_col)), 0)).astype(np.int64))
            i = 0
            while i < p.num_rows:
                j = max(i + 1, int(np.searchsorted(stop, (stop[i - 1] if i else 0) + SLICE, "right")))
                part = p.slice(i, j - i)
                ids = merges.encode([x or "" for x in part.column(text_col).to_pylist()])
                cols = {c: part.column(c) for c in keep} | {"n_tokens": pa.array([len(x) // 4 for x in ids], pa.int64()), "ids": pa.array(ids, pa.binary())}
                if decoded:
                    cols["decoded"] = pa.array([merges.decode(x) for x in ids], pa.binary())
                yield pa.record_batch(cols)
                del part, ids, cols
                trim()
                i = j
        merges.forget()
        trim()

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema)
    return docs.select(*dict.fromkeys([*keep, text_col])).mapInArrow(run, f"{schema}, n_tokens long, ids binary" + ", decoded binary" * decoded)


def bpe_decode(rows: DataFrame, path: str, ids_col: str = "ids", id_col: str = "doc_id", pattern: str | None = None) -> DataFrame:
    """id and the bytes that its ids give, as decoded."""
    shared, key = _vocabulary(rows.sparkSession, path, pattern)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merges = merges_for(key, *shared.value)
        for p in parts:
            out = [merges.decode(x or b"") for x in p.column(ids_col).to_pylist()]
            yield pa.record_batch({id_col: p.column(id_col), "decoded": pa.array(out, pa.binary())})

    kind = rows.schema[id_col].dataType.simpleString()
    return rows.select(id_col, ids_col).mapInArrow(run, f"`{id_col}` {kind}, decoded binary")
