"""Near-duplicates by the similarity of word shingles, with candidates from Golay keys of wide SimHash fingerprints.

The 64-bit fingerprints of `golay_simhash` cover 3 differing bits; documents whose sets of five-word shingles are alike to
0.8 differ in about 15 % of all bits. So here a fingerprint has SEGMENTS segments of 23 bits (majority bits over the set of
different shingles), each is decoded to the indices of all Golay codewords within 4 bits (5.3 on average), and a key is a
pair of such indices of two neighbouring segments of the ring: 24 bits, about 28 keys a pair of segments. Errors spread over the
ring (pigeonhole): some pair of neighbouring segments is decoded to a common pair of codewords with a chance of 0.994 at a
similarity of 0.8, 0.998 at 0.82, 0.9992 at 0.85, more above. Pairs that share a key are verified on whole shingle sets, so
no pair below the threshold is ever linked.

Keys travel in packed cells to buckets. There, classes (different sets; copies are one class from the start) that share a
key become candidates if sizes allow it and 64 further bits differ in CHECK or fewer; a key of over FEW classes gives its
least class with each other only, and a bucket sends a few spanning forests of its candidates, the least differences first: so a group
of very many near copies gives a few candidates a member, not all its pairs.
Candidates whose whole fingerprints differ in FAR bits or fewer make neighbourhoods (components). Within a neighbourhood
every pair, whether or not a key gave it, is compared by fingerprint, and verified on the sets of shingles, the nearest first,
unless verified links join it already. Neighbourhoods over CHUNK classes (or ITEMS shingles) are dealt to pairs of chunks; a
task gives a spanning forest of its links, and no pair is ever a row. A batch that holds a key often sends one class for all.

What the keys, the check bits, FEW, OFTEN, the forests or FAR leave out is found by an exact second pass (`_rest`): two sets that are
alike to the threshold share one of the first n - ceil(0.8 n) + 1 shingles of either, in any one order of all shingles. Shingles
that several classes of a batch hold come last in the order, by how many do in all batches together, so that they are rarely among
the first. These numbers are kept for 2**PLACES hashed places, not for shingles, so the driver and workers hold a table of one size;
shingles of one place stand by their hashes, and the order is the same everywhere. Classes of different components that
share such a shingle, at places and with sizes that allow the similarity, are all compared; none is left out. First by parities
(`parities`, a bit and a half for each shingle): at least as many shingles are in one of two sets alone as parities differ, so a pair
that this shows to be below the threshold is so. Whole sets, of 64 bits a shingle, are sent and verified for the other pairs alone.

Cases: null and empty texts have one shingle, the empty one, and are alike; fewer words than a shingle: the whole sequence
is one (sets under four shingles are alike to 0.8 only if they are equal, and need no keys); ASCII letters count without
case; repeated rows share a component, named by its least id; null ids count as no name unless a component has no other.
Classes and shingles are told apart by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CELL_SCHEMA, Cells, cell_batch, decode, encode, partitions, stored, trim
from .golay_simhash import components, forest, near_keys
from .textkernel import LOWER, column_bytes, mix, shingles, slices, word_bounds, word_hashes

SHINGLE, THRESHOLD = 5, (4, 5)
SEGMENTS, WORDS = 16, 6
#: Bits of 64 and of 368 in which candidates may differ: 99.9 % of pairs at a similarity of 0.8 differ in no more.
CHECK, FAR = 20, 80
FEW, OFTEN, BATCH, BUCKET = 5, 8, 4096, 1 << 20
CHUNK, ITEMS = 1024, 4 << 20
#: Forests that all buckets send together, at least, where there are few buckets; at least two each.
FORESTS = 24
#: Bytes sent of: key (difference to the one before), class number, check bits, set size.
ENTRY = (4, 8, 8, 4)
MET = "a long, b long"
#: Classes of a batch that hold a shingle, from which on they are counted at its place, one of 2**PLACES; bytes of a shingle sent
#: by the second pass.
FREQUENT, PLACES, KEY_BYTES = 2, 21, 5
#: Bytes sent of: shingle (difference to the one before), class number, component, set size, place.
SHARED = (KEY_BYTES, 8, 8, 4, 4)
_LANES = (np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little")).astype(np.uint8).view(np.uint64).reshape(256)


def shingle_sets(column: pa.Array, k: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For slices of rows: the different shingles, sorted in each row; offsets of rows; class of each row."""
    buf, off = column_bytes(column)
    for i, j in slices(off, 1 << 18):
        part = LOWER[buf[off[i] : off[j]]]
        starts, ends, first = word_bounds(part, off[i : j + 1] - off[i])
        h, row = shingles(word_hashes(part, starts, ends), first, k)
        order = np.lexsort((h, row))
        h, row = h[order], row[order]
        new = np.append([True], (h[1:] != h[:-1]) | (row[1:] != row[:-1]))[: len(h)]
        h, row = h[new], row[new]
        to = np.searchsorted(row, np.arange(j - i + 1))
        total = np.add.reduceat(mix(h + np.uint64(0x9E3779B97F4A7C15)), to[:-1])
        yield h, to, mix(total ^ np.diff(to).astype(np.uint64))


def wide_prints(h: np.ndarray, to: np.ndarray) -> np.ndarray:
    """Majority bits over the shingles of each row: rows x WORDS, 64 bits each; every row has a shingle."""
    n = np.diff(to)
    # stretches of at most 255 shingles, so that eight counts fit the bytes of one number
    pieces = -(-n // 255)
    row = np.repeat(np.arange(len(n)), pieces)
    place = np.arange(len(row)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    head = to[:-1][row] + place * 255
    out = np.empty((len(n), WORDS), np.uint64)
    stop = np.append(head, to[-1])
    for w in range(WORDS):
        counts = np.zeros((len(n), 64), np.int64)
        salt = np.uint64((0xC2B2AE3D27D4EB4F * (w + 1)) & (2**64 - 1))
        for i in range(0, len(row), 1024):
            j = min(i + 1024, len(row))
            raw = mix(h[stop[i] : stop[j]] + salt).view(np.uint8).reshape(-1, 8)
            lanes = np.add.reduceat(_LANES[raw], head[i:j] - stop[i], axis=0)
            new = np.flatnonzero(np.append([True], row[i + 1 : j] != row[i : j - 1]))
            counts[row[i:j][new]] += np.add.reduceat(lanes.view(np.uint8).reshape(j - i, 64), new, axis=0, dtype=np.int64)
        out[:, w] = np.packbits(counts * 2 > n[:, None], axis=1, bitorder="little").view("<u8").reshape(-1)
    return out


def parities(h: np.ndarray, to: np.ndarray) -> list[bytes]:
    """For each row, whether an odd number of its shingles falls on each of so many places: a power of two, as many as shingles
    at least, and 64. The low half of a place's number is its place among half as many."""
    n = np.diff(to)
    places = np.int64(1) << np.ceil(np.log2(np.maximum(n, 64))).astype(np.int64)
    head = np.cumsum(places) - places
    at = (mix(h) & np.repeat(places - 1, n).astype(np.uint64)).astype(np.int64) + np.repeat(head, n)
    odd = np.packbits((np.bincount(at, minlength=int(places.sum())) & 1).astype(np.uint8), bitorder="little")
    return [odd[i : i + k].tobytes() for i, k in zip((head // 8).tolist(), (places // 8).tolist(), strict=True)]


def apart(x: bytes, y: bytes) -> int:
    """At least so many shingles are in one of two sets alone: a place whose parities differ has one of them."""
    u, v = (np.frombuffer(z, np.uint64) for z in ((x, y) if len(x) < len(y) else (y, x)))
    return int(np.bitwise_count(np.bitwise_xor.reduce(v.reshape(-1, len(u)), axis=0) ^ u).sum())


def ring_keys(prints: np.ndarray, p: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, key and check bits of the pair of segments p, p + 1 of each fingerprint."""
    groups = np.ascontiguousarray(prints).view(np.uint8).reshape(len(prints), 2 * SEGMENTS * 3 // 2)

    def segment(i: int) -> np.ndarray:
        b = groups[:, 3 * i : 3 * i + 3].astype(np.int64)
        return (b[:, 0] | b[:, 1] << 8 | b[:, 2] << 16) & 0x7FFFFF

    one, two = near_keys(segment(p)), near_keys(segment((p + 1) % SEGMENTS))
    good = (one >= 0)[:, :, None] & (two >= 0)[:, None, :]
    key = (one[:, :, None] << 12 | two[:, None, :]) | p << 24
    row = np.broadcast_to(np.arange(len(prints))[:, None, None], key.shape)[good]
    bits = prints[:, (p * 24 // 64 + 3) % WORDS]
    return row, key[good].astype(np.uint64), bits[row]


def _alike(n: np.ndarray, m: np.ndarray, x: np.ndarray, y: np.ndarray, threshold: tuple[int, int]) -> np.ndarray:
    """Whether sizes allow the similarity, and the check bits differ in few places."""
    return (np.minimum(n, m) * threshold[1] >= threshold[0] * np.maximum(n, m)) & (np.bitwise_count(x ^ y) <= CHECK)


def spanning(a: np.ndarray, b: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Places of links that form a spanning forest of least weights: each round, every component takes its least link out."""
    if not len(a):
        return np.zeros(0, np.int64)
    names, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    order = np.argsort(weight, kind="stable")
    i, j, rank = flat[: len(a)][order], flat[len(a) :][order], np.arange(len(a))
    root, taken = np.arange(len(names)), []
    while True:
        x, y = root[i], root[j]
        on = x != y
        if not on.any():
            return order[np.concatenate(taken)] if taken else np.zeros(0, np.int64)
        i, j, rank, x, y = i[on], j[on], rank[on], x[on], y[on]
        best = np.full(len(names), len(a))
        np.minimum.at(best, x, rank)
        np.minimum.at(best, y, rank)
        pick = np.unique(best[best < len(a)])
        taken.append(pick)
        at = np.searchsorted(rank, pick)
        node, least = forest(x[at].astype(np.uint64), y[at].astype(np.uint64))
        to = np.arange(len(names))
        to[node.astype(np.int64)] = least.astype(np.int64)
        root = to[root]


def _least(threshold: tuple[int, int]) -> int:
    """Smaller sets are alike only if they are equal: n of n + 1 is less than the threshold."""
    return -(-threshold[0] // max(1, threshold[1] - threshold[0]))


def _place(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - PLACES)).astype(np.int64)


def _often(sets: list[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> bytes:
    """Places of the shingles that FREQUENT or more classes hold, and by how many they are held."""
    cls = np.concatenate([c for _, _, c in sets]) if sets else np.zeros(0, np.uint64)
    one = np.zeros(len(cls), bool)
    one[np.unique(cls, return_index=True)[1]] = True
    places, counts = [], []
    for r in range(8):  # an eighth of the shingles at a time, by the first bits of their places
        at, held = 0, [np.zeros(0, np.uint64)]
        for h, to, c in sets:
            held.append(h[np.repeat(one[at : at + len(c)], np.diff(to)) & (h >> np.uint64(61) == r)])
            at += len(c)
        every, many = np.unique(np.concatenate(held), return_counts=True)
        place, which = np.unique(_place(every[many >= FREQUENT]), return_inverse=True)
        places.append(place)
        counts.append(np.bincount(which, many[many >= FREQUENT], len(place)).astype(np.uint64))
    return encode([np.concatenate(places), np.concatenate(counts)], (4, 4))


def _counted(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for p in parts:
        told = np.zeros(1 << PLACES, np.int64)
        for x in p.column("often"):
            place, many = decode(x.as_py(), (4, 4))
            told[place.astype(np.int64)] += many.astype(np.int64)
        at = np.flatnonzero(told)
        yield pa.record_batch({"place": pa.array(at.astype(np.int32)), "many": pa.array(told[at])})


def _ranks(rows: DataFrame) -> np.ndarray:
    """How frequent the shingles of each place are, up to the most that two bytes hold."""
    told = rows.where("often is not null").select("often").mapInArrow(_counted, "place int, many long")
    told = told.groupBy("place").agg(F.least(F.sum("many"), F.lit(65_535)).cast("int").alias("many")).toArrow()
    out = np.zeros(1 << PLACES, np.uint16)
    out[np.asarray(told.column("place"))] = np.asarray(told.column("many"))
    return out


def _classes(docs: DataFrame, id_col: str, text_col: str, carry: tuple[str, ...], k: int) -> DataFrame:
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            sets = list(shingle_sets(p.column(text_col), k))
            out = [(np.diff(to), cls, wide_prints(h, to)) for h, to, cls in sets]
            odd = [x for h, to, _ in sets for x in parities(h, to)]
            often = _often(sets)
            del sets
            n, cls, fp = (np.concatenate([x[i] for x in out]) for i in range(3)) if out else (np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros((0, WORDS), np.uint64))
            yield pa.record_batch({**{c: p.column(c) for c in (id_col, *carry)}, "cls": pa.array(cls.view(np.int64)), "n": pa.array(n.astype(np.int64)), "fp": pa.array([x.tobytes() for x in fp], pa.binary()), "odd": pa.array(odd, pa.binary()), "often": pa.array([often, *[None] * (p.num_rows - 1)][: p.num_rows], pa.binary())})
        trim()

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(id_col, *carry).schema)
    return docs.select(id_col, text_col, *carry).mapInArrow(run, f"{kinds}, cls long, n long, fp binary, odd binary, often binary")


def _sent(n_buckets: int, threshold: tuple[int, int]):
    """Cells of the keys of batches of classes; kind 1: candidates of classes withheld with the one that stands for them."""

    def cells(node: np.ndarray, n: np.ndarray, prints: np.ndarray) -> Iterator[pa.RecordBatch]:
        batch = int(node[0])
        out = []
        for p in range(SEGMENTS):
            row, key, bits = ring_keys(prints, p)
            order = np.lexsort((row, key))
            row, key, bits = row[order], key[order], bits[order]
            head = np.flatnonzero(np.append([True], key[1:] != key[:-1]))
            size = np.diff(np.append(head, len(key)))
            often = np.repeat(size > OFTEN, size)
            lead = np.repeat(head, size)
            held = often & (np.arange(len(key)) != lead)
            if held.any():
                i, j = lead[held], np.flatnonzero(held)
                good = _alike(n[row[i]], n[row[j]], bits[i], bits[j], threshold)
                out.append((1, n_buckets + batch % n_buckets, batch, encode([node[row[i[good]]], node[row[j[good]]]], (8, 8))))
                held[j[~good]] = False  # what is unlike the one that stands for the key goes itself
            row, key, bits = row[~held], key[~held], bits[~held]
            dealt = Cells(mix(key), n_buckets)
            for b, i, j in zip(dealt.names, dealt.start, dealt.end, strict=True):
                own = np.sort(dealt.order[i:j])  # ascending keys
                step = np.diff(key[own], prepend=np.uint64(0))
                out.append((0, int(b), batch, encode([step, node[row[own]], bits[own], n[row[own]].astype(np.uint64)], ENTRY)))
            yield cell_batch(out)
            out = []

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            node, n = np.asarray(p.column("node")).view(np.uint64), np.asarray(p.column("n"))
            prints = np.frombuffer(b"".join(p.column("fp").to_pylist()), np.uint64).reshape(-1, WORDS)
            for i in range(0, len(node), BATCH):
                yield from cells(node[i : i + BATCH], n[i : i + BATCH], prints[i : i + BATCH])
        trim()

    return run


def _met(threshold: tuple[int, int], forests: int):
    def run(table: pa.Table) -> pa.Table:
        """Candidates a < b of a bucket's keys, each once."""
        key, pairs = np.zeros(0, np.uint64), [(np.zeros(0, np.uint64), np.zeros(0, np.uint64))]
        kinds, cells = table.column("kind").to_pylist(), table.column("cell").to_pylist()
        for kind, cell in zip(kinds, cells, strict=True):
            if kind == 1:
                pairs.append(tuple(decode(cell, (8, 8))))
        parts = [decode(c, ENTRY) for k, c in zip(kinds, cells, strict=True) if k == 0]
        if parts:
            for x in parts:
                x[0] = np.cumsum(x[0], dtype=np.uint64)
            key, node, bits, n = (np.concatenate([x[i] for x in parts]) for i in range(4))
            del parts
            order = np.lexsort((node, key))
            key = key[order]
            head = np.append([True], key[1:] != key[:-1])
            alone = head & np.append(head[1:], True)
            order, key = order[~alone], key[~alone]
            node, bits, n = node[order], bits[order], n[order].astype(np.int64)
        if len(key):
            head = np.flatnonzero(np.append([True], key[1:] != key[:-1]))
            size = np.diff(np.append(head, len(key)))
            big = np.repeat(size > FEW, size)
            at = [(np.repeat(head, size)[big], np.flatnonzero(big))]
            for d in range(1, FEW):
                i = np.flatnonzero(~big[:-d] & (key[d:] == key[:-d])) if d < len(key) else np.zeros(0, np.int64)
                at.append((i, i + d))
            i, j = (np.concatenate(x) for x in zip(*at, strict=True))
            good = (node[i] != node[j]) & _alike(n[i], n[j], bits[i], bits[j], threshold)
            i, j = i[good], j[good]
            key = (np.minimum(node[i], node[j]), np.maximum(node[i], node[j]))
            _, first = np.unique(np.stack(key), axis=1, return_index=True) if len(i) else (None, np.zeros(0, np.int64))
            i, j = i[first], j[first]
            for _ in range(forests):
                if not len(i):
                    break
                keep = spanning(node[i], node[j], np.bitwise_count(bits[i] ^ bits[j]))
                pairs.append((node[i[keep]], node[j[keep]]))
                i, j = np.delete(i, keep), np.delete(j, keep)
        a, b = (np.concatenate(x) for x in zip(*pairs, strict=True))
        trim()
        return pa.table({"a": pa.array(np.minimum(a, b).view(np.int64)), "b": pa.array(np.maximum(a, b).view(np.int64))})

    return run


_MASK = np.frombuffer(np.tile(np.array([0xFF, 0xFF, 0x7F], np.uint8), SEGMENTS).tobytes(), np.uint64)


def _near(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Candidates whose fingerprints x and y differ in FAR bits or fewer."""
    for p in parts:
        x, y = (np.frombuffer(b"".join(p.column(c).to_pylist()), np.uint64).reshape(-1, WORDS) for c in ("x", "y"))
        apart = np.bitwise_count((x ^ y) & _MASK).sum(axis=1, dtype=np.int64)
        yield p.select(["a", "b"]).filter(pa.array(apart <= FAR))


def _verified(threshold: tuple[int, int]):
    """Rows sorted by (root, lo, hi): a forest of the links of each block."""
    num, den = threshold

    def solve(home: np.ndarray, node: np.ndarray, n: np.ndarray, prints: np.ndarray, words: list, one: bool) -> list[tuple]:
        found = []
        step = max(1, (1 << 18) // len(node))
        for lo in range(0, len(node), step):
            i = np.arange(lo, min(lo + step, len(node)))
            apart = np.bitwise_count((prints[i][:, None, :] ^ prints[None, :, :]) & _MASK).sum(axis=2, dtype=np.int64)
            good = (apart <= FAR) & (np.minimum(n[i][:, None], n) * den >= num * np.maximum(n[i][:, None], n)) & (i[:, None] < np.arange(len(node)))
            if not one:
                good &= home[i][:, None] != home
            x, y = np.nonzero(good)
            found.append((apart[x, y], i[x], y))
        apart, a, b = (np.concatenate(x) for x in zip(*found, strict=True))
        up, out = list(range(len(node))), []

        def find(x: int) -> int:
            while up[x] != x:
                up[x] = up[up[x]]
                x = up[x]
            return x

        sets: dict[int, np.ndarray] = {}
        for k in np.argsort(apart, kind="stable").tolist():
            i, j = int(a[k]), int(b[k])
            x, y = find(i), find(j)
            if x == y:
                continue
            for q in (i, j):
                if q not in sets:
                    sets[q] = np.frombuffer(words[q].as_buffer(), np.uint64)
            u, v = (sets[i], sets[j]) if len(sets[i]) < len(sets[j]) else (sets[j], sets[i])
            both = int((v[np.minimum(np.searchsorted(v, u), len(v) - 1)] == u).sum())
            if both * (num + den) >= num * (len(u) + len(v)):
                up[max(x, y)] = min(x, y)
                out.append((int(node[i]), int(node[j])))
        return out

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def done() -> pa.RecordBatch:
            t = pa.Table.from_batches(held).combine_chunks()
            cols = [np.asarray(t.column(c)) for c in ("home", "node", "n")]
            prints = np.frombuffer(b"".join(t.column("fp").to_pylist()), np.uint64).reshape(-1, WORDS)
            one = t.column("lo")[0].as_py() == t.column("hi")[0].as_py()
            links = solve(*cols, prints, [x for c in t.column("words").chunks for x in c], one)
            return pa.record_batch({"a": pa.array([x for x, _ in links], pa.int64()), "b": pa.array([y for _, y in links], pa.int64())})

        last = None
        for p in parts:
            keys = [np.asarray(p.column(c)) for c in ("root", "lo", "hi")]
            cut = np.flatnonzero(np.logical_or.reduce([k[1:] != k[:-1] for k in keys])) + 1
            for i, j in zip([0, *cut.tolist()], [*cut.tolist(), p.num_rows], strict=True):
                if i == j:
                    continue
                at = tuple(int(k[i]) for k in keys)
                if held and at != last:
                    yield done()
                    held = []
                last = at
                held.append(p.slice(i, j - i))
        if held:
            yield done()

    return run


def _sets(docs: DataFrame, need: DataFrame, id_col: str, text_col: str, k: int) -> DataFrame:
    """need (cls, node, owner and more; a row for each class) with the words of each class: a row that holds the class is found
    again by its id, and known by the set itself."""
    def sets(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            for h, to, cls in shingle_sets(p.column(text_col), k):
                yield pa.record_batch({"cls": pa.array(cls.view(np.int64)), "words": pa.array([h[i:j].tobytes() for i, j in zip(to, to[1:], strict=False)], pa.binary())})

    ids = need.select(F.col("owner").alias("own")).distinct()
    texts = docs.join(ids, docs[id_col].eqNullSafe(ids.own), "left_semi").select(text_col)
    # words are exchanged once: the join finds them dealt by class
    return stored(texts.mapInArrow(sets, "cls long, words binary").dropDuplicates(["cls"]).join(need.drop("owner"), "cls").drop("cls"), "sets")


def _first(rank: np.ndarray, k: int, text_col: str, threshold: tuple[int, int]):
    """The shingles of each set, each class once a batch, that one of any other set alike to the threshold must be among."""
    num, den = threshold

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            for h, to, cls in shingle_sets(p.column(text_col), k):
                n = np.diff(to)
                row = np.repeat(np.arange(len(n)), n)
                h = h[np.lexsort((h, rank[_place(h)], row))]
                raw = (mix(h) >> np.uint64(64 - 8 * KEY_BYTES)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :KEY_BYTES]
                stop = to[:-1] + n - -(-n * num // den) + 1
                _, once = np.unique(cls, return_index=True)
                once = once[n[once] >= _least(threshold)]
                yield pa.record_batch({"cls": pa.array(cls[once].view(np.int64)), "keys": pa.array([raw[to[i] : stop[i]].tobytes() for i in once.tolist()], pa.binary())})
        trim()

    return run


def _dealt(n_buckets: int):
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            for i in range(0, p.num_rows, BATCH):
                q = p.slice(i, BATCH)
                node, root, n = (np.asarray(q.column(c)).astype(np.int64).view(np.uint64) for c in ("node", "group", "n"))
                blobs = q.column("keys").to_pylist()
                many = np.array([len(x) // KEY_BYTES for x in blobs])
                key = np.zeros((many.sum(), 8), np.uint8)
                key[:, :KEY_BYTES] = np.frombuffer(b"".join(blobs), np.uint8).reshape(-1, KEY_BYTES)
                key = key.view("<u8").reshape(-1)
                row = np.repeat(np.arange(len(many)), many)
                place = np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)
                order = np.argsort(key, kind="stable")
                key, row, place = key[order], row[order], place[order].astype(np.uint64)
                dealt, out = Cells(mix(key), n_buckets), []
                for b, lo, hi in zip(dealt.names, dealt.start, dealt.end, strict=True):
                    own = np.sort(dealt.order[lo:hi])
                    out.append((0, int(b), int(node[0].view(np.int64)), encode([np.diff(key[own], prepend=np.uint64(0)), node[row[own]], root[row[own]], n[row[own]], place[own]], SHARED)))
                yield cell_batch(out)
        trim()

    return run


def _sharing(threshold: tuple[int, int]):
    num, den = threshold

    def run(table: pa.Table) -> pa.Table:
        """Classes of different components, each pair once, that share a key of the bucket and may be alike to the threshold."""
        parts = [decode(c.as_py(), SHARED) for c in table.column("cell")]
        for x in parts:
            x[0] = np.cumsum(x[0], dtype=np.uint64)
        key, node, root, n, place = (np.concatenate([x[i] for x in parts]) for i in range(5))
        del parts
        n, place = n.astype(np.int64), place.astype(np.int64)
        order = np.lexsort((n, key))
        key, root = key[order], root[order]
        head = np.flatnonzero(np.append([True], key[1:] != key[:-1]))
        size = np.diff(np.append(head, len(key)))
        mixed = np.repeat(np.minimum.reduceat(root, head) != np.maximum.reduceat(root, head), size)
        order, key, root = order[mixed], key[mixed], root[mixed]
        node, n, place = node[order], n[order], place[order]
        found, i, d = [(np.zeros(0, np.uint64), np.zeros(0, np.uint64))], np.arange(len(key)), 0
        while len(i):
            d += 1
            i = i[i + d < len(key)]
            i = i[(key[i + d] == key[i]) & (n[i] * den >= num * n[i + d])]  # sizes ascend within a key: no later one fits again
            j = i + d
            good = (root[i] != root[j]) & (np.minimum(n[i] - place[i], n[j] - place[j]) * (num + den) >= num * (n[i] + n[j]))
            if good.any():
                found.append((node[i[good]], node[j[good]]))
        a, b = (np.concatenate(x) for x in zip(*found, strict=True))
        both = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)]), axis=1) if len(a) else np.zeros((2, 0), np.uint64)
        trim()
        return pa.table({"a": pa.array(both[0].view(np.int64)), "b": pa.array(both[1].view(np.int64))})

    return run


def _allowed(threshold: tuple[int, int]):
    num, den = threshold

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Pairs a, b of m shingles in all whose parities leave the similarity possible: (den - num) / (num + den) of m, at most, are not in both."""
        for p in parts:
            m = np.asarray(p.column("m")).tolist()
            keep = [apart(x.as_py(), y.as_py()) * (num + den) <= (den - num) * k for x, y, k in zip(p.column("x"), p.column("y"), m, strict=True)]
            yield p.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def _alike_sets(threshold: tuple[int, int]):
    num, den = threshold

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            keep = []
            for x, y in zip(p.column("x"), p.column("y"), strict=True):
                u, v = (np.frombuffer(z.as_buffer(), np.uint64) for z in (x, y))
                u, v = (u, v) if len(u) < len(v) else (v, u)
                both = int((v[np.minimum(np.searchsorted(v, u), len(v) - 1)] == u).sum())
                keep.append(both * (num + den) >= num * (len(u) + len(v)))
            yield p.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def _rest(docs: DataFrame, rows: DataFrame, nodes: DataFrame, home: DataFrame, id_col: str, text_col: str, k: int, threshold: tuple[int, int]) -> DataFrame:
    """Links a, b between components of `home` (cls, node, n, group), whose classes are alike to the threshold: all there are."""
    rank = _ranks(rows)
    total = home.agg(F.sum("n")).first()[0] or 0
    n_buckets = max(partitions(docs.sparkSession), -(-int(total) * (threshold[1] - threshold[0]) // (threshold[1] * BUCKET)))
    first = docs.select(text_col).mapInArrow(_first(rank, k, text_col, threshold), "cls long, keys binary").dropDuplicates(["cls"])
    cells = first.join(home, "cls").select("node", "group", "n", "keys").mapInArrow(_dealt(n_buckets), CELL_SCHEMA)
    pairs = cells.repartition(n_buckets, "bucket").groupBy("bucket").applyInArrow(_sharing(threshold), MET).distinct()
    x, y = (nodes.select(F.col("node").alias(c), F.col("odd").alias(o), F.col("n").alias(m)) for c, o, m in (("a", "x", "na"), ("b", "y", "nb")))
    met = pairs.join(x, "a").join(y, "b").select("a", "b", "x", "y", (F.col("na") + F.col("nb")).alias("m"))
    pairs = stored(met.mapInArrow(_allowed(threshold), MET), "sharing")
    owner = rows.groupBy("cls").agg(F.min(id_col).alias("owner"))
    ends = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()
    need = stored(ends.join(home, "node").join(owner, "cls").select("node", "cls", "group", "owner"), "ends")
    held = _sets(docs, need, id_col, text_col, k)
    x, y = (held.select(F.col("node").alias(c), F.col("words").alias(w), F.col("group").alias(g)) for c, w, g in (("a", "x", "ga"), ("b", "y", "gb")))
    met = pairs.join(x, "a").join(y, "b").select(F.col("ga").alias("a"), F.col("gb").alias("b"), "x", "y")
    return met.mapInArrow(_alike_sets(threshold), MET).distinct()


def _links(docs: DataFrame, rows: DataFrame, nodes: DataFrame, near: DataFrame, id_col: str, text_col: str, k: int, threshold: tuple[int, int], n: int) -> DataFrame:
    """Links a, b that span the classes linked at the threshold, from candidates."""
    around = components(near)
    owner = rows.groupBy("cls").agg(F.min(id_col).alias("owner"))
    need = stored(around.join(nodes, "node").join(owner, "cls").select("node", "root", "cls", "n", "fp", "owner"), "need")
    held = _sets(docs, need, id_col, text_col, k)
    size = need.groupBy("root").agg(F.greatest(F.ceil(F.count("*") / CHUNK), F.ceil(F.sum("n") / ITEMS)).cast("int").alias("chunks")).where("chunks > 1")
    dealt = held.join(size, "root", "left").withColumn("chunks", F.coalesce("chunks", F.lit(1)))
    dealt = dealt.withColumn("home", F.pmod(F.xxhash64("node"), F.col("chunks")).cast("int")).withColumn("other", F.explode(F.expr("sequence(0, chunks - 1)")))
    dealt = dealt.select("root", F.least("home", "other").alias("lo"), F.greatest("home", "other").alias("hi"), "home", "node", "n", "fp", "words")
    dealt = dealt.repartition(n, "root", "lo", "hi").sortWithinPartitions("root", "lo", "hi", "node")
    return dealt.mapInArrow(_verified(threshold), "a long, b long")


def similar_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, threshold: tuple[int, int] = THRESHOLD, carry: tuple[str, ...] = ()) -> DataFrame:
    """id, carried columns, group (a number of the component) and component_id (its least id) of every row.

    Rows are linked where the Jaccard similarity of their sets of `shingle`-word shingles is the threshold (num / den) or more.
    """
    if not 0 < threshold[0] <= threshold[1]:
        raise ValueError("the threshold lies between 0 and 1")
    spark = docs.sparkSession
    docs = docs.select(id_col, text_col, *carry)
    rows = stored(_classes(docs, id_col, text_col, carry, shingle), "rows")
    one = rows.groupBy("cls").agg(*(F.first(c).alias(c) for c in ("n", "fp", "odd")))
    nodes = stored(one.withColumn("node", F.monotonically_increasing_id()), "nodes")
    least = _least(threshold)
    keyed = nodes.where(F.col("n") >= (least if threshold[0] < threshold[1] else 1 << 62))
    count = keyed.count()
    n = max(partitions(spark), -(-count // (2 * BATCH)))
    n_buckets = max(1, -(-count * 29 * SEGMENTS // BUCKET))  # by the keys alone: each gathers what its keys join
    sent = keyed.select("node", "n", "fp").repartition(n, "node").mapInArrow(_sent(n_buckets, threshold), CELL_SCHEMA)
    pairs = sent.repartition(n_buckets, "bucket").groupBy("bucket").applyInArrow(_met(threshold, max(2, FORESTS // n_buckets)), MET).distinct()
    x, y = (nodes.select(F.col("node").alias(c), F.col("fp").alias(f)) for c, f in (("a", "x"), ("b", "y")))
    near = stored(pairs.join(x, "a").join(y, "b").select("a", "b", "x", "y").mapInArrow(_near, MET), "near")
    label = components(_links(docs, rows, nodes, near, id_col, text_col, shingle, threshold, n))
    home = nodes.select("cls", "node", "n").join(label, "node", "left").select("cls", "node", "n", F.coalesce("root", "node").alias("group"))
    home = stored(home, "home")
    if threshold[0] < threshold[1]:
        more = components(_rest(docs, rows, nodes, home, id_col, text_col, shingle, threshold))
        home = home.join(more.withColumnRenamed("node", "group"), "group", "left").select("cls", F.coalesce("root", "group").alias("group"))
    placed = rows.drop("n", "fp", "odd", "often").join(home.select("cls", "group"), "cls").drop("cls")
    names = placed.groupBy("group").agg(F.min(id_col).alias("component_id"))
    return placed.join(names, "group").select(id_col, *carry, "group", "component_id")
