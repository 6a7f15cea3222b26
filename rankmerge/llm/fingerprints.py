"""Document fingerprints by one-permutation MinHash.

Every word shingle is hashed once; the hash's high bits name one of `bins` bins, and each bin keeps its least hash. An empty
bin takes the value of a bin that a universal hash of (bin, attempt) picks, tried until it picks one that was not empty
(optimal densification), the same picks for all texts. Of each bin `bits` low-order bits are stored, packed. The share of
agreeing bins overstates likeness by chance agreements of 2**-bits; likeness() corrects for that.

Cases: null and empty texts have the fingerprint of the empty shingle set, a constant, and likeness 1 to each other; fewer
words than `shingle`: the whole sequence is one shingle; equal texts have equal fingerprints, so ties and repeated rows do;
rows of equal ids follow each other in the order of their texts; a null id comes first; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import partitions
from .textkernel import column_bytes, mix, shingles, slices, word_bounds, word_hashes

BINS, BITS, SHINGLE = 128, 8, 5


def one_permutation(h: np.ndarray, row: np.ndarray, n: int, bins: int = BINS) -> np.ndarray:
    """The densified bins (n x bins) of n rows of shingle hashes; a row of none is all ones."""
    shift = np.uint64(64 - (bins - 1).bit_length())
    none = np.uint64((1 << 64) - 1)
    least = np.full(n * bins, none, np.uint64)
    np.minimum.at(least, row * bins + (h >> shift).astype(np.int64), h)
    least = least.reshape(n, bins)
    full = least != none
    some = full.any(axis=1)
    out, attempt = least.copy(), 0
    todo = np.argwhere(~full & some[:, None])
    while len(todo):
        attempt += 1
        pick = (mix(todo[:, 1].astype(np.uint64) * np.uint64(0x2545F4914F6CDD1D) + np.uint64(attempt)) % np.uint64(bins)).astype(np.int64)
        hit = full[todo[:, 0], pick]
        out[todo[hit, 0], todo[hit, 1]] = least[todo[hit, 0], pick[hit]]
        todo = todo[~hit]
    return out


def packed_bits(values: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Low-order bits of each bin, packed: rows of bytes."""
    low = (mix(values) & np.uint64((1 << bits) - 1)).astype("<u2" if bits > 8 else np.uint8)
    if bits in (8, 16):
        return low.view(np.uint8).reshape(len(values), -1)
    each = np.unpackbits(low.view(np.uint8).reshape(len(values), values.shape[1], -1), axis=2, bitorder="little")[:, :, :bits]
    return np.packbits(each.reshape(len(values), -1), axis=1, bitorder="little")


def fingerprint(column: pa.Array, shingle: int = SHINGLE, bins: int = BINS, bits: int = BITS) -> np.ndarray:
    """Packed fingerprints of a string column, a row of bytes each."""
    buf, off = column_bytes(column)
    out = np.zeros((len(off) - 1, bins * bits // 8), np.uint8)
    for i, j in slices(off):
        part = buf[off[i] : off[j]]
        starts, ends, first = word_bounds(part, off[i : j + 1] - off[i])
        h, row = shingles(word_hashes(part, starts, ends), first, shingle)
        out[i:j] = packed_bits(one_permutation(h, row, j - i, bins), bits)
    return out


def likeness(a: np.ndarray, b: np.ndarray, bins: int = BINS, bits: int = BITS) -> np.ndarray:
    """Estimated Jaccard likeness of packed fingerprints, row by row, corrected for chance agreement."""
    if bits == 8:
        same = (a == b).mean(axis=1)
    else:
        open_ = [np.unpackbits(x, axis=1, bitorder="little")[:, : bins * bits].reshape(len(x), bins, bits) for x in (a, b)]
        same = (open_[0] == open_[1]).all(axis=2).mean(axis=1)
    chance = 2.0**-bits
    return np.clip((same - chance) / (1 - chance), 0.0, 1.0)


def minhash(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, bins: int = BINS, bits: int = BITS) -> DataFrame:
    """id and fingerprint (binary) of every text."""
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            yield pa.record_batch({id_col: p.column(id_col), "fingerprint": pa.array([x.tobytes() for x in fingerprint(p.column(text_col), shingle, bins, bits)], pa.binary())})

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, fingerprint binary")


def edited_text(text: str, other: str) -> str:
    """The last half (rounded down) of the text's code points replaced by as many of the other's first, or all."""
    half = len(text) // 2
    return text[: len(text) - half] + other[:half]


def next_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, bins: int = BINS, bits: int = BITS, block_chars: int = 2 << 20) -> DataFrame:
    """Each text with the text that follows it in ascending id (the first follows the last).

    id, n_chars, edited_sha256, fingerprint, edited_fingerprint (hex), near_edited, near_next. Texts are dealt once by id
    range; the first row of a range is sent to the range before it too, so that no task needs all rows in order.
    """
    spark = docs.sparkSession
    n = partitions(spark)
    least = -(1 << 63)
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(least)).alias("key"), F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    cuts = rows.agg(F.percentile_approx("key", F.array(*[F.lit(k / n) for k in range(n)]), F.lit(max(10_000, 20 * n)))).first()[0] or []
    edges = np.unique(np.array([least, *cuts], np.int64))

    def ranged(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            part = np.searchsorted(edges, np.asarray(p.column("key")), "right") - 1
            yield pa.record_batch({"key": p.column("key"), "part": pa.array(part, pa.int64())})

    heads = sorted((r.part, r.head) for r in rows.select("key").mapInArrow(ranged, "key long, part long").groupBy("part").agg(F.min("key").alias("head")).collect())
    if not heads:
        return spark.createDataFrame([], _schema(docs, id_col))
    firsts = np.array([h for _, h in heads], np.int64)

    def dealt(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            key = np.asarray(p.column("key"))
            part = np.searchsorted(firsts, key, "right") - 1
            head = np.flatnonzero(firsts[part] == key)
            yield pa.RecordBatch.from_arrays([*p.columns, pa.array(part), pa.array(np.zeros(len(key), np.int32))], [*p.schema.names, "part", "after"])
            if len(head):
                again = p.take(pa.array(head))
                yield pa.RecordBatch.from_arrays([*again.columns, pa.array((part[head] - 1) % len(firsts)), pa.array(np.ones(len(head), np.int32))], [*again.schema.names, "part", "after"])

    kind = docs.schema[id_col].dataType.simpleString()
    order = rows.mapInArrow(dealt, f"key long, id {kind}, text string, part long, after int").repartition(n, "part").sortWithinPartitions("part", "after", "key", F.xxhash64("text"), "text")

    def result(ids: list, texts: list[str], follow: list[str]) -> pa.RecordBatch:
        from hashlib import sha256

        edited = [edited_text(t, o) for t, o in zip(texts, follow, strict=True)]
        own, new, nxt = (fingerprint(pa.array(x, pa.large_string()), shingle, bins, bits) for x in (texts, edited, [*follow[-1:]]))
        # the next text of a row is the next row's own, but for the last of a range
        after = np.concatenate([own[1:], nxt])
        moved = [k for k in range(len(texts) - 1) if follow[k] is not texts[k + 1]]
        if moved:
            after[moved] = fingerprint(pa.array([follow[k] for k in moved], pa.large_string()), shingle, bins, bits)
        return pa.record_batch({
            "id": ids, "n_chars": pa.array([len(t) for t in texts], pa.int64()), "edited_sha256": pa.array([sha256(e.encode()).hexdigest() for e in edited]),
            "fingerprint": pa.array([x.tobytes().hex() for x in own]), "edited_fingerprint": pa.array([x.tobytes().hex() for x in new]),
            "near_edited": pa.array(likeness(own, new, bins, bits)), "near_next": pa.array(likeness(own, after, bins, bits))})

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = None
        ids: list = []
        texts: list[str] = []
        follow: list[str] = []
        size, id_type = 0, None
        for p in parts:
            id_type = p.schema.field("id").type
            for i, t, part, after in zip(p.column("id").to_pylist(), p.column("text").to_pylist(), p.column("part").to_pylist(), p.column("after").to_pylist(), strict=True):
                if last is not None and last[2] == part and not last[3]:
                    ids.append(last[0])
                    texts.append(last[1])
                    follow.append(t)
                    size += len(t)
                if last is None or last[2] != part or not last[3]:
                    last = (i, t, part, after)
                if size >= block_chars:
                    yield result(pa.array(ids, id_type), texts, follow)
                    ids, texts, follow, size = [], [], [], 0
        if ids:
            yield result(pa.array(ids, id_type), texts, follow)

    return order.mapInArrow(run, _schema(docs, id_col).replace(f"`{id_col}`", "id")).withColumnRenamed("id", id_col)


def _schema(docs: DataFrame, id_col: str) -> str:
    kind = docs.schema[id_col].dataType.simpleString()
    return f"`{id_col}` {kind}, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
