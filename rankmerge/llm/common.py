"""What the corpus operators share: reading, shipping the package, tables that cut lineage, packed exchanges.

A packed exchange lets tasks ask questions about keys that are spread over the whole corpus. Documents are packed
into batches (one compressed row each). Each batch sends every key that it holds once, in cells of one bucket each;
a bucket's task answers from all the cells; the answers go back to their batch, which computes its requests anew in
the same order. A key that a third of all documents hold thus arrives once for each batch, not once for each place.
"""

from __future__ import annotations

import ctypes
import math
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship

#: Spark's setting by which a query's shuffle files go when it ends.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
CELL_SCHEMA = "kind int, bucket long, batch long, cell binary"
SIGN = np.uint64(1 << 63)
_WRITTEN: list[str] = []
_LIBC: list = []


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, from spark.checkpoint.dir. Where that is unset, a local session (as in tests) gets a
    temporary folder; on a cluster it is an error."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        folder = tempfile.mkdtemp(prefix="rankmerge-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder


def stored(df: DataFrame, name: str) -> DataFrame:
    """The rows as a written table in the shared folder: lineage ends there, and executors may be lost. The shuffle files of the
    write go with it; else they stay until the driver happens to collect its garbage."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    _WRITTEN.append(path)
    return spark.read.schema(df.schema).parquet(path)


def written() -> int:
    """How many tables `stored` has written: a mark for forget()."""
    return len(_WRITTEN)


def forget(spark: SparkSession, mark: int) -> None:
    """Deletes the tables that `stored` has written since the mark; whatever was made from them must be written itself."""
    context = spark.sparkContext
    paths, _WRITTEN[mark:] = _WRITTEN[mark:], []
    for path in paths:
        where = context._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(context._jsc.hadoopConfiguration()).delete(where, True)


def text_bytes(docs: DataFrame, text: str) -> int:
    return int(docs.agg(F.sum(F.octet_length(text).cast("long"))).first()[0] or 0)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def buckets(spark: SparkSession, total: int, each: int = 24 << 20) -> int:
    """How many buckets keep what one answers to about that many bytes of text."""
    return max(partitions(spark), math.ceil(total / each))


def order_key(ids: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Ids as unsigned numbers in the ids' order; null comes first, with the least."""
    ids = ids.combine_chunks() if isinstance(ids, pa.ChunkedArray) else ids
    return np.asarray(ids.cast(pa.int64()).fill_null(-(1 << 63))).astype(np.int64).view(np.uint64) ^ SIGN


# --- packing ---------------------------------------------------------------------------------------------------


def _ipc(table: pa.Table) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", 1))) as out:
        out.write_table(table)
    return sink.getvalue().to_pybytes()


def unpack(blob: bytes) -> pa.Table:
    return pa.ipc.open_stream(pa.py_buffer(blob)).read_all().combine_chunks()


def pack(docs: DataFrame, text: str, batch_bytes: int, group: Callable[[pa.RecordBatch], np.ndarray] | None = None) -> DataFrame:
    """Packs rows, in the order of the scan, into batches of about batch_bytes of text: batch long, part int, blob binary.

    A batch's number is its partition and its place therein: computed anew from the same files it is the same. Rows of
    different groups (small numbers from `group`) are packed apart; part is the group.
    """
    return docs.mapInArrow(_packer(text, batch_bytes, group), "batch long, part int, blob binary")


def _packer(text: str, batch_bytes: int, group: Callable[[pa.RecordBatch], np.ndarray] | None = None):
    def packed(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        partition, count = TaskContext.get().partitionId(), 0
        have: dict[int, list[pa.RecordBatch]] = {}
        size: dict[int, int] = {}

        def out(kind: int) -> pa.RecordBatch:
            nonlocal count
            table = pa.Table.from_batches(have.pop(kind))
            size.pop(kind)
            row = pa.record_batch({"batch": pa.array([(partition << 32) + count], pa.int64()), "part": pa.array([kind], pa.int32()), "blob": pa.array([_ipc(table)], pa.binary())})
            count += 1
            return row

        for whole in parts:
            kinds = group(whole) if group else np.zeros(whole.num_rows, np.int64)
            for kind in np.unique(kinds).tolist():
                p = whole if (kinds == kind).all() else whole.filter(pa.array(kinds == kind))
                at = 0
                lengths = np.asarray(pa.compute.fill_null(pa.compute.binary_length(p.column(text)), 0)).astype(np.int64)
                ends = np.cumsum(lengths)
                while at < p.num_rows:
                    done = int(ends[at - 1]) if at else 0
                    stop = max(at + 1, int(np.searchsorted(ends, done + batch_bytes - size.get(kind, 0), "right")))
                    have.setdefault(kind, []).append(p.slice(at, stop - at))
                    size[kind] = size.get(kind, 0) + int(ends[stop - 1]) - done
                    at = stop
                    if size[kind] >= batch_bytes or at < p.num_rows:
                        yield out(kind)
        for kind in sorted(have):
            yield out(kind)

    import pyarrow.compute  # noqa: F401

    return packed


# --- cells -----------------------------------------------------------------------------------------------------


def encode(arrays: list[np.ndarray], widths: tuple[int, ...]) -> bytes:
    """Unsigned numbers as planes of bytes, low plane first, so that planes of zeros cost nothing once compressed."""
    n = len(arrays[0])
    parts = [np.array([n], "<u8").tobytes()]
    for a, w in zip(arrays, widths, strict=True):
        parts.append(np.ascontiguousarray(np.ascontiguousarray(a, "<u8").view(np.uint8).reshape(n, 8)[:, :w].T).tobytes())
    return b"".join(parts)


def decode(blob: bytes, widths: tuple[int, ...]) -> list[np.ndarray]:
    n, at, out = int(np.frombuffer(blob, "<u8", 1)[0]), 8, []
    for w in widths:
        full = np.zeros((n, 8), np.uint8)
        full[:, :w] = np.frombuffer(blob, np.uint8, n * w, at).reshape(w, n).T
        out.append(full.view("<u8").reshape(n))
        at += n * w
    return out


class Cells:
    """Requests of one batch, dealt to buckets; `order` tells which request each place of a cell is."""

    def __init__(self, route: np.ndarray, n_buckets: int):
        bucket = (route % np.uint64(n_buckets)).astype(np.int64)
        self.order = np.argsort(bucket, kind="stable")
        self.bucket = bucket[self.order]
        self.names, self.start = np.unique(self.bucket, return_index=True)
        self.end = np.append(self.start[1:], len(bucket))[: len(self.names)]

    def rows(self, kind: int, batch: int, arrays: list[np.ndarray], widths: tuple[int, ...]) -> list[tuple]:
        dealt = [a[self.order] for a in arrays]
        return [(kind, int(b), batch, encode([a[i:j] for a in dealt], widths)) for b, i, j in zip(self.names, self.start, self.end, strict=True)]

    def places(self, bucket: int, at: np.ndarray) -> np.ndarray:
        """The requests that the places `at` of a bucket's cell stand for."""
        return self.order[int(self.start[np.searchsorted(self.names, bucket)]) + at]


def cell_batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds, bucket, batch, cell = zip(*rows, strict=True) if rows else ((), (), (), ())
    return pa.record_batch({"kind": pa.array(kinds, pa.int32()), "bucket": pa.array(bucket, pa.int64()), "batch": pa.array(batch, pa.int64()), "cell": pa.array(cell, pa.binary())})


def trim() -> None:
    """Gives memory that is no longer used back to the system: workers live on between batches, tasks and stages."""
    pa.default_memory_pool().release_unused()
    if not _LIBC:
        try:
            _LIBC.append(ctypes.CDLL("libc.so.6").malloc_trim)
        except (OSError, AttributeError):  # another C library: it keeps what it has
            _LIBC.append(lambda _: 0)
    _LIBC[0](0)


def ask(packed: DataFrame, request: Callable[[int, pa.Table], list[tuple]]) -> DataFrame:
    """request(batch, rows) -> cells, for every packed batch."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            for batch, blob in zip(p.column("batch").to_pylist(), p.column("blob"), strict=True):
                yield cell_batch(request(batch, unpack(blob.as_py())))
                trim()

    return packed.select("batch", "blob").mapInArrow(run, CELL_SCHEMA)


def pack_and_ask(docs: DataFrame, text: str, batch_bytes: int, group: Callable[[pa.RecordBatch], np.ndarray] | None, request: Callable[[int, pa.Table], list[tuple]]) -> DataFrame:
    """The cells of ask(pack(...)), by one worker a task."""
    packer = _packer(text, batch_bytes, group)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in packer(parts):
            yield cell_batch(request(p.column("batch")[0].as_py(), unpack(p.column("blob")[0].as_py())))
            trim()

    return docs.mapInArrow(run, CELL_SCHEMA)


def answer(cells: DataFrame, reply: Callable[[list[tuple]], list[tuple]], n: int) -> DataFrame:
    """reply(all cells of one bucket) -> cells for the batches."""

    def run(table: pa.Table) -> pa.Table:
        rows = sorted(zip(*(table.column(c).to_pylist() for c in ("kind", "bucket", "batch", "cell")), strict=True), key=lambda r: r[:3])
        out = pa.Table.from_batches([cell_batch(reply(rows))])
        del rows
        trim()
        return out

    return cells.repartition(n, "bucket").groupBy("bucket").applyInArrow(run, CELL_SCHEMA)


def meet(packed: DataFrame, replies: DataFrame, use: Callable[[int, pa.Table, list[tuple]], pa.Table], schema: str) -> DataFrame:
    """use(batch, rows, replies) -> result rows, for every packed batch."""
    from pyspark.sql.pandas.types import to_arrow_schema

    empty = to_arrow_schema(packed.sparkSession.createDataFrame([], schema).schema)

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        answers = sorted(zip(*(right.column(c).to_pylist() for c in ("kind", "bucket", "batch", "cell")), strict=True), key=lambda r: r[:3])
        for batch, blob in zip(left.column("batch").to_pylist(), left.column("blob"), strict=True):
            out.append(use(batch, unpack(blob.as_py()), answers))
            trim()
        return pa.concat_tables(out).cast(empty) if out else empty.empty_table()

    return packed.select("batch", "blob").groupBy("batch").cogroup(replies.groupBy("batch")).applyInArrow(run, schema)
