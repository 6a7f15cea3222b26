"""SimHash near-duplicates by Golay-code fuzzy hashing.

A fingerprint of 64 bits is cut into two segments of 23 bits and a rest of 18. The binary Golay code [23, 12] is perfect, so
a segment has one codeword within 3 bits and few within 4; the indices of the codewords within 4 are its near keys, the index
of the one within 3 its own key. Two segments at distance 1 or less: the own key of either is a near key of the other.
At distance 2 or less they share a near key.

At most 3 differing bits fall on the three parts in one of these ways, and each has keys of 30 bits or more:

A. the rest agrees, and one segment differs in 1 bit or less: (rest, own key | near keys of that segment);
B. one segment agrees, the other differs in 2 bits or less and one half of the rest agrees: (segment, near keys, half);
C. both segments differ in 1 bit or less and one half of the rest agrees: (own keys of both | near keys of both, half).

(With the rest equal and 2 + 1 errors A applies; with 3 errors in one segment, the other agrees and so does the rest: A.
With errors in the rest at most 2 fall on the segments: B or C; with both halves of the rest hit, at most 1 does: A's
segment part with the other segment equal, which is case D: (both segments but for 1 bit): (segment, own | near keys).)

Fingerprints that share a key meet in the key's bucket, are verified by counting differing bits, and linked. Buckets over
`bucket_rows` fingerprints are dealt to pairs of chunks, so that no task holds one whole. A task keeps a spanning forest of
its links, not the links. Components come from rounds of pointer jumping over stored edge tables.

Equal fingerprints are one fingerprint from the start, so copies never meet as rows.

Cases: null and empty texts have fingerprint 0 and link like others; fewer than `shingle` words: the whole sequence is one
shingle; repeated rows and ties share a component, named by its least id; null ids count as no name unless a component
has no other; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import partitions, stored, trim
from .textkernel import LOWER, column_bytes, slices, word_bounds

SEED, BITS, LIMIT = 42, 64, 3
#: Fingerprints whose keys one task makes.
TASK_PRINTS = 16_384
#: Fixed value: the generator polynomial of the [23, 12] Golay code, x^11 + x^9 + x^7 + x^6 + x^5 + x + 1.
GENERATOR = 0b101011100011
_TABLE: dict[str, np.ndarray] = {}


def golay_table() -> tuple[np.ndarray, np.ndarray]:
    """Syndromes of all 23-bit unit errors, and for each of 2048 syndromes the error patterns of weight 4 or less.

    Row s of the second holds the one pattern of weight 3 or less first, then those of weight 4, then repeats of the first.
    """
    if not _TABLE:
        from itertools import combinations

        unit = np.zeros(23, np.int64)
        for k in range(23):
            x = 1 << k
            for d in range(22, 10, -1):
                if x >> d & 1:
                    x ^= GENERATOR << (d - 11)
            unit[k] = x
        lists: list[list[int]] = [[] for _ in range(2048)]
        for weight in range(5):
            for c in combinations(range(23), weight):
                s = 0
                for k in c:
                    s ^= int(unit[k])
                lists[s].append(sum(1 << k for k in c))
        most = max(map(len, lists))
        _TABLE["unit"], _TABLE["errors"] = unit, np.array([x + [x[0]] * (most - len(x)) for x in lists], np.int64)
    return _TABLE["unit"], _TABLE["errors"]


def near_keys(segment: np.ndarray) -> np.ndarray:
    """Codeword indices (their high 12 bits) within 4 bits of each segment: own key first, the others after, -1 for none."""
    unit, errors = golay_table()
    syndrome = np.zeros(len(segment), np.int64)
    for k in range(23):
        syndrome ^= np.where(segment >> k & 1, unit[k], 0)
    e = errors[syndrome]
    keys = (segment[:, None] ^ e) >> 11
    keys[:, 1:][e[:, 1:] == e[:, :1]] = -1
    return keys


def fuzzy_keys(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Place of the fingerprint, key, and side (1 meets 2, 3 meets 3) of all keys of 64-bit fingerprints."""
    x = fp.astype(np.int64)
    a, b, rest = x & 0x7FFFFF, x >> 23 & 0x7FFFFF, x >> 46 & 0x3FFFF
    halves = (rest & 0x1FF, rest >> 9)
    ka, kb = near_keys(a), near_keys(b)
    n, out, at = len(fp), [], np.arange(len(fp))

    def put(case: int, key: np.ndarray, side: int, good: np.ndarray) -> None:
        where = np.broadcast_to(at.reshape(-1, *[1] * (key.ndim - 1)), key.shape)[good]
        out.append((where, (key[good] << 5) | case, np.full(len(where), side, np.int32)))

    every = np.ones(n, bool)
    for case, k in ((0, ka), (1, kb)):  # A
        key = rest[:, None] << 12 | k
        put(case, key[:, 0], 1, every)
        put(case, key, 2, k >= 0)
    for case, whole, k in ((2, a, kb), (3, b, ka)):
        for h, half in enumerate(halves):  # B
            put(case + 2 * h, (half[:, None] << 35 | whole[:, None] << 12) | k, 3, k >= 0)
        key = whole[:, None] << 12 | k  # D
        put(case + 4, key[:, 0], 1, every)
        put(case + 4, key, 2, k >= 0)
    pair = ka[:, :, None] << 12 | kb[:, None, :]
    good = (ka >= 0)[:, :, None] & (kb >= 0)[:, None, :]
    for h, half in enumerate(halves):  # C
        key = half[:, None, None] << 24 | pair
        put(8 + h, key[:, 0, 0], 1, every)
        put(8 + h, key, 2, good)
    where, key, side = (np.concatenate(p) for p in zip(*out, strict=True))
    return where, key, side


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of stars over the links (a, b): each node and the least node of its component."""
    nodes, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    i, j = flat[: len(a)], flat[len(a) :]
    root = np.arange(len(nodes))
    while True:
        low = np.minimum(root[i], root[j])
        before = root.copy()
        np.minimum.at(root, root[i], low)
        np.minimum.at(root, root[j], low)
        while True:
            jump = root[root]
            if (jump == root).all():
                break
            root = jump
        if (root == before).all():
            break
    own = root != np.arange(len(nodes))
    return nodes[own], nodes[root[own]]


def simhash_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """id and fp (long, the 64 bits): majority bits over the XXH64 hashes of all word shingles."""
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        digest = xxhash.xxh64_intdigest
        for p in parts:
            buf, off = column_bytes(p.column(text_col))
            out = np.zeros(p.num_rows, np.uint64)
            for i, j in slices(off, 1 << 18):
                part = LOWER[buf[off[i] : off[j]]]
                starts, ends, first = word_bounds(part, off[i : j + 1] - off[i])
                # words joined by one space: shingles are slices of it
                length = ends - starts
                to = np.cumsum(length + 1)
                low = to - length - 1
                raw = part.tobytes()
                joined = b" ".join([raw[s:e] for s, e in zip(starts.tolist(), ends.tolist(), strict=True)])
                count = np.diff(first)
                head = np.concatenate([np.arange(f, max(f + 1, e - shingle + 1)) for f, e in zip(first[:-1], first[1:], strict=True) if e > f] or [np.zeros(0, np.int64)])
                row = np.repeat(np.arange(j - i), np.where(count > 0, np.maximum(1, count - shingle + 1), 0))
                tail = np.minimum(head + shingle, first[1:][row]) - 1
                h = np.array([digest(joined[s:e], SEED) for s, e in zip(low[head].tolist(), (to[tail] - 1).tolist(), strict=True)], np.uint64)
                out[i:j] = majority(h, row, j - i)
            yield pa.record_batch({id_col: p.column(id_col), "fp": pa.array(out.view(np.int64))})
        trim()

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, fp long")


def majority(h: np.ndarray, row: np.ndarray, n: int) -> np.ndarray:
    """Bits that are set in over half of the hashes of each of n rows (rows ascend)."""
    out = np.zeros(n, np.uint64)
    if not len(h):
        return out
    head = np.flatnonzero(np.append([True], row[1:] != row[:-1]))
    size = np.diff(np.append(head, len(row)))
    bits = np.zeros((len(head), 64), np.int64)
    step = 1 << 16
    for lo in range(0, len(h), step):
        part = np.unpackbits(h[lo : lo + step].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        a, z = int(np.searchsorted(head, lo, "right")) - 1, int(np.searchsorted(head, lo + len(part)))
        cut = np.maximum(head[a:z] - lo, 0)
        bits[a:z] += np.add.reduceat(part, cut, axis=0, dtype=np.int32)
    won = np.packbits(bits * 2 > size[:, None], axis=1, bitorder="little").view("<u8").reshape(-1)
    out[row[head]] = won
    return out


def _links(limit: int):
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows sorted by key (key, chunk pair): links of each key's bucket, as a forest."""
        held: list[np.ndarray] | None = None

        def solve(cols: list[np.ndarray]) -> pa.RecordBatch:
            key, lo, hi, fp, side, home = cols
            new = np.append([True], (key[1:] != key[:-1]) | (lo[1:] != lo[:-1]) | (hi[1:] != hi[:-1]))
            run_id = np.cumsum(new) - 1
            a, b, d = [], [], 1
            alive = np.arange(len(key))
            while True:
                alive = alive[alive + d < len(key)]
                alive = alive[run_id[alive] == run_id[alive + d]]
                if not len(alive):
                    break
                i, j = alive, alive + d
                meets = ((side[i] + side[j] == 3) | ((side[i] == 3) & (side[j] == 3))) & ((lo[i] == hi[i]) | (home[i] != home[j]))
                i, j = i[meets], j[meets]
                near = np.bitwise_count(fp[i] ^ fp[j]) <= limit
                a.append(fp[i[near]])
                b.append(fp[j[near]])
                if sum(map(len, a)) > 1 << 20:
                    x, y = forest(np.concatenate(a), np.concatenate(b))
                    a, b = [x], [y]
                d += 1
            x, y = forest(np.concatenate(a), np.concatenate(b)) if a else (np.zeros(0, np.uint64),) * 2
            keep = x != y
            return pa.record_batch({"a": pa.array(x[keep].view(np.int64)), "b": pa.array(y[keep].view(np.int64))})

        for p in parts:
            cols = [np.asarray(p.column(c)) for c in ("key", "lo", "hi", "fp", "side", "home")]
            cols[3] = cols[3].view(np.uint64)
            if held is not None:
                cols = [np.concatenate([h, c]) for h, c in zip(held, cols, strict=True)]
            if not len(cols[0]):
                continue
            key, lo, hi = cols[:3]
            same = (key == key[-1]) & (lo == lo[-1]) & (hi == hi[-1])
            cut = len(key) if not same.any() else int(np.argmax(same))
            held = [c[cut:] for c in cols]
            if cut:
                yield solve([c[:cut] for c in cols])
        if held is not None and len(held[0]):
            yield solve(held)

    return run


def near_fingerprints(prints: DataFrame, limit: int = LIMIT, bucket_rows: int = 4000) -> DataFrame:
    """Links a, b that span the components of different fingerprints (column fp) at `limit` or fewer differing bits."""
    if not 0 <= limit <= LIMIT:
        raise ValueError("the keys cover 3 bits at most")
    spark = prints.sparkSession
    # the table is small and its fan-out is not: as many tasks as the keys need
    n = max(partitions(spark), -(-prints.count() // TASK_PRINTS))
    prints = stored(prints.select("fp").repartition(n, "fp").sortWithinPartitions("fp"), "dealt").repartition(n, "fp")
    floor = max(1, bucket_rows // n)

    def local(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Keys that this task holds more often than any key that is not heavy can be held by every task."""
        have = [fuzzy_keys(np.asarray(p.column("fp")).view(np.uint64)[i : i + 4096])[1] for p in parts for i in range(0, p.num_rows, 4096)]
        key, many = np.unique(np.concatenate(have), return_counts=True) if have else (np.zeros(0, np.int64),) * 2
        yield pa.record_batch({"key": pa.array(key[many > floor]), "part": pa.array(many[many > floor].astype(np.int64))})

    def keyed(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            fp = np.asarray(p.column("fp")).view(np.uint64)
            for i in range(0, len(fp), 4096):
                own = fp[i : i + 4096]
                where, key, side = fuzzy_keys(own)
                yield pa.record_batch({"fp": pa.array(own[where].view(np.int64)), "key": pa.array(key), "side": pa.array(side)})

    keys = prints.mapInArrow(keyed, "fp long, key long, side int")
    # a key over bucket_rows is over its share in some task; what other tasks may hold of it unseen is at most floor each
    counts = prints.mapInArrow(local, "key long, part long").groupBy("key").agg((F.sum("part") + F.lit(floor) * (F.lit(n) - F.count("*"))).alias("many")).where(F.col("many") > bucket_rows)
    heavy = stored(counts.select("key", F.ceil(F.col("many") / bucket_rows).cast("int").alias("chunks")), "heavy")
    if heavy.isEmpty():
        dealt = keys.select("key", F.lit(0).alias("lo"), F.lit(0).alias("hi"), "fp", "side", F.lit(0).alias("home"))
    else:
        home = F.pmod(F.xxhash64("fp"), F.coalesce("chunks", F.lit(1))).cast("int")
        dealt = keys.join(heavy, "key", "left").withColumn("home", home).withColumn("other", F.explode(F.expr("sequence(0, coalesce(chunks, 1) - 1)")))
        dealt = dealt.select("key", F.least("home", "other").alias("lo"), F.greatest("home", "other").alias("hi"), "fp", "side", "home")
    sorted_ = dealt.repartition(n, "key", "lo", "hi").sortWithinPartitions("key", "lo", "hi")
    return sorted_.mapInArrow(_links(limit), "a long, b long").distinct()


def _solved(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All links in one task: every node and the least node of its component."""
    have = [(np.asarray(p.column("a")), np.asarray(p.column("b"))) for p in parts]
    if have:
        node, root = forest(*(np.concatenate(x) for x in zip(*have, strict=True)))
        alone = np.unique(root)
        yield pa.record_batch({"node": pa.array(np.concatenate([node, alone])), "root": pa.array(np.concatenate([root, alone]))})


def components(links: DataFrame, few: int = 1 << 20) -> DataFrame:
    """node and root (the least node that it reaches) of every node of links a, b, by rounds over stored tables.

    Each round hooks every node's root under the least root among its neighbours', then jumps pointers. Rounds grow
    with the logarithm of the longest path. Up to `few` links are solved by one task instead, whose memory that bounds.
    """
    edges = stored(links.where("a <> b").select("a", "b"), "edges")
    if edges.count() <= few:
        return stored(edges.repartition(1).mapInArrow(_solved, "node long, root long"), "labels")
    both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    label = stored(both.groupBy(F.col("a").alias("node")).agg(F.least("node", F.min("b")).alias("root")), "labels")
    while True:
        # contract: edges between roots that still differ
        left = edges.join(label.select(F.col("node").alias("a"), F.col("root").alias("ra")), "a").join(label.select(F.col("node").alias("b"), F.col("root").alias("rb")), "b")
        between = left.where("ra <> rb").select(F.greatest("ra", "rb").alias("a"), F.least("ra", "rb").alias("b"))
        hook = between.groupBy("a").agg(F.min("b").alias("to"))
        # a root's own label may already point lower: follow it first
        jump = label.select(F.col("node").alias("root"), F.col("root").alias("next"))
        moved = label.join(jump, "root", "left").select("node", F.coalesce("next", "root").alias("root"))
        moved = moved.join(hook.withColumnRenamed("a", "root"), "root", "left").select("node", F.least("root", F.coalesce("to", "root")).alias("root"))
        new = stored(moved, "labels")
        same = new.join(label.withColumnRenamed("root", "old"), "node").where("root <> old").isEmpty()
        label = new
        if same:
            return label


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, limit: int = LIMIT) -> DataFrame:
    """id, fp (long), component_id (the least id of the near-duplicates that the row reaches)."""
    rows = stored(simhash_fingerprints(docs, id_col, text_col, shingle), "prints")
    one = stored(rows.groupBy("fp").agg(F.min(id_col).alias("least")), "classes")
    root = components(near_fingerprints(one.select("fp"), limit))
    member = root.join(one, one.fp == root.node).select("node", "root", "least").union(root.select(F.col("root").alias("node"), "root").distinct().join(one, F.col("fp") == F.col("node")).select("node", "root", "least"))
    least = member.groupBy("root").agg(F.min("least").alias("component"))
    named = root.join(least, "root").select(F.col("node").alias("fp"), "component")
    named = stored(one.join(named, "fp", "left").select("fp", F.coalesce("component", "least").alias("component")), "named")
    return rows.join(named, "fp").select(id_col, "fp", F.col("component").alias("component_id"))
