"""Directed concept similarity in set form.

The recursion over references is unfolded to walk masses: mass 1 starts at a concept, and each concept passes an equal share
to each of its attributes and along each outgoing edge. Mass is keyed by (root, level, concept), so diamonds collapse and a
cycle only adds levels. A concept's similarity to another sums, over attributes in its walks, share times the best match
among attributes in the other's reach, weakened by the difference of levels.
"""

from __future__ import annotations

import uuid
import warnings
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import kappa
from ..model import UNIT, Scenario, local_frame, settled, written

KEY = ["scenario_id", "schema_id"]
MOST_LEVELS = 32


def roots(scn: Scenario) -> DataFrame:
    """Concepts without outgoing references."""
    return scn.concepts.join(scn.edges.select(*KEY, F.col("src_id").alias("concept_id")), [*KEY, "concept_id"], "left_anti")


def walk_mass(scn: Scenario, levels: int | None = None) -> DataFrame:
    """scenario_id, schema_id, root, level, concept_id, mass, share: what reaches each concept after `level` references.

    Masses do not grow from level to level, so what a cap leaves out is bounded by the mass that moves on from the last level
    (residual_mass). Without `levels` there are as many as it takes to bring that below half a unit for every root, at most
    MOST_LEVELS; what is then left is warned of. Each level is settled as it is made. With `levels` the level tables are
    unrolled into one plan of small joins.
    """
    size = scn.concepts.select(*KEY, "concept_id", (F.col("n_attr") + F.col("n_has")).alias("parts"))
    hop = scn.edges.select(*KEY, F.col("src_id").alias("concept_id"), F.col("dst_id").alias("to"))
    level = size.select(*KEY, F.col("concept_id").alias("root"), F.lit(0).alias("level"), "concept_id", F.lit(1.0).alias("mass"), "parts")
    out = level
    for k in range(1, (MOST_LEVELS if levels is None else levels) + 1):
        moved = level.join(hop, [*KEY, "concept_id"]).groupBy(*KEY, "root", F.col("to").alias("concept_id")).agg(F.sum(F.col("mass") / F.col("parts")).alias("mass"))
        level = moved.join(size, [*KEY, "concept_id"]).select(*KEY, "root", F.lit(k).alias("level"), "concept_id", "mass", "parts")
        if levels is None:
            level = settled(level)
        out = out.unionByName(level)
        if levels is None:
            left = _moving(level.withColumn("share", F.col("mass") / F.col("parts")), scn).agg(F.max("residual")).first()[0] or 0.0
            if left < 0.5 / UNIT:
                break
    else:
        if levels is None:
            warnings.warn(f"walks stopped after {MOST_LEVELS} levels with a mass of {left} under way", stacklevel=2)
    if levels is None:
        out = settled(out)
    return out.withColumn("share", F.when(F.col("parts") > 0, F.col("mass") / F.col("parts")).otherwise(0.0)).drop("parts")


def _moving(last: DataFrame, scn: Scenario) -> DataFrame:
    hop = scn.edges.groupBy(*KEY, F.col("src_id").alias("concept_id")).agg(F.count("*").alias("out"))
    return last.join(hop, [*KEY, "concept_id"]).groupBy(*KEY, "root").agg(F.sum(F.col("share") * F.col("out")).alias("residual"))


def residual_mass(scn: Scenario, levels: int) -> DataFrame:
    """For each root, the mass still under way after the last level: a bound of what more levels could add."""
    return _moving(walk_mass(scn, levels).where(F.col("level") == levels), scn)


def _directed(scn: Scenario, walks: DataFrame, pairs: DataFrame, alpha: float | None) -> DataFrame:
    """pairs: scenario_id, from_schema, from_attr, to_schema, to_attr, w."""
    attrs = scn.attributes.select(*KEY, "concept_id", "attr_id")
    held = walks.join(attrs, [*KEY, "concept_id"])
    a = held.select("scenario_id", F.col("schema_id").alias("from_schema"), F.col("root").alias("a"), F.col("level").alias("l"), F.col("attr_id").alias("from_attr"), "share")
    b = held.select("scenario_id", F.col("schema_id").alias("to_schema"), F.col("root").alias("b"), F.col("level").alias("r"), F.col("attr_id").alias("to_attr")).distinct()
    met = a.join(pairs, ["scenario_id", "from_schema", "from_attr"]).join(b, ["scenario_id", "to_schema", "to_attr"])
    best = met.groupBy("scenario_id", "from_schema", "to_schema", "a", "b", "l", "from_attr", "share").agg(F.max(kappa(alpha, F.abs(F.col("l") - F.col("r"))) * F.col("w")).alias("best"))
    total = best.groupBy("scenario_id", "from_schema", "to_schema", "a", "b").agg(F.sum(F.col("share") * F.col("best")).alias("s"))
    return total.withColumn("s", F.round(F.col("s") * UNIT).cast("long"))


def similarity_table(scn: Scenario, alpha: float | None = 1.0, levels: int | None = None) -> DataFrame:
    """scenario_id, left_schema, right_schema, left_id, right_id, s_lr, s_rl of all pairs with any non-zero similarity."""
    walks = walk_mass(scn, levels) if levels is None else settled(walk_mass(scn, levels))  # once, for both directions and sides
    m = scn.matches
    lr = m.select("scenario_id", F.col("left_schema").alias("from_schema"), F.col("left_attr").alias("from_attr"), F.col("right_schema").alias("to_schema"), F.col("right_attr").alias("to_attr"), F.col("w_lr").alias("w"))
    rl = m.select("scenario_id", F.col("right_schema").alias("from_schema"), F.col("right_attr").alias("from_attr"), F.col("left_schema").alias("to_schema"), F.col("left_attr").alias("to_attr"), F.col("w_rl").alias("w"))
    one = _directed(scn, walks, lr, alpha).select("scenario_id", F.col("from_schema").alias("left_schema"), F.col("to_schema").alias("right_schema"), F.col("a").alias("left_id"), F.col("b").alias("right_id"), F.col("s").alias("s_lr"), F.lit(0).cast("long").alias("s_rl"))
    two = _directed(scn, walks, rl, alpha).select("scenario_id", F.col("to_schema").alias("left_schema"), F.col("from_schema").alias("right_schema"), F.col("b").alias("left_id"), F.col("a").alias("right_id"), F.lit(0).cast("long").alias("s_lr"), F.col("s").alias("s_rl"))
    pair = ["scenario_id", "left_schema", "right_schema", "left_id", "right_id"]
    return one.unionByName(two).groupBy(*pair).agg(F.max("s_lr").alias("s_lr"), F.max("s_rl").alias("s_rl"))


def undirected(s_lr: Column, s_rl: Column, how: str = "min", weight: float = 0.5) -> Column:
    """One number from both directions, in units."""
    ways = {
        "min": lambda: F.least(s_lr, s_rl), "max": lambda: F.greatest(s_lr, s_rl), "avg": lambda: F.floor((s_lr + s_rl) / 2),
        "wavg": lambda: F.floor(s_lr * weight + s_rl * (1 - weight)), "product": lambda: F.floor(s_lr.cast("double") * s_rl / UNIT)}
    return ways[how]().cast("long")


def correspondences(table: DataFrame, min_und: float = 0.0, how: str = "min", weight: float = 0.5) -> DataFrame:
    """The non-zero pairs, numbered as bits by (left, right) in each scenario. Any table of directed similarities will do."""
    t = table.where("s_lr > 0 or s_rl > 0").withColumn("s_und", undirected(F.col("s_lr"), F.col("s_rl"), how, weight)).where(F.col("s_und") >= F.lit(int(min_und * UNIT)))
    schemas = [c for c in ("left_schema", "right_schema") if c in table.columns]
    order = Window.partitionBy("scenario_id").orderBy(*schemas, "left_id", "right_id")
    return t.withColumn("bit", (F.row_number().over(order) - 1).cast("int")).select("scenario_id", "bit", *schemas, "left_id", "right_id", "s_lr", "s_rl", "s_und")


def point_to_set(distances: DataFrame, left: list[str], right_set: str, d: str = "d") -> DataFrame:
    """Distance of each object to its nearest member of a set."""
    return distances.groupBy(*left, right_set).agg(F.min(d).alias("d"))


def directed_hausdorff(distances: DataFrame, left_set: str, left_obj: str, right_set: str, how: str = "mean", d: str = "d") -> DataFrame:
    """Set to set: mean, max, min or median of the points' distances to the other set; similarity is its complement."""
    outer = {"mean": F.avg, "max": F.max, "min": F.min, "median": lambda c: F.percentile(c, 0.5)}[how]
    near = point_to_set(distances, [left_set, left_obj], right_set, d)
    return near.groupBy(left_set, right_set).agg(outer("d").alias("distance")).withColumn("similarity", 1 - F.col("distance"))


def _ipc(table: pa.Table) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema) as out:
        out.write_table(table)
    return sink.getvalue().to_pybytes()


#: Sizes up to which sets are compared in packed numbers: the most common words, the bits of a count, the counts in a float32.
_LANES = ((63, 6, 4), (255, 8, 3), (4095, 12, 2), ((1 << 24) - 1, 24, 1))


def _packs(most: int):
    """Packs of at most about `most` words, of sets that are alike: words are places in the pack's own vocabulary.

    Rows are in the order of their size's class (of _LANES), their sets' names and their size.
    """
    def pack(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(held)
        size = np.concatenate([np.diff(np.asarray(p.column("w").offsets)) for p in held])
        t = t.append_column("size", pa.array(size.astype(np.int64))).append_column("class", pa.array(np.searchsorted([x for x, _, _ in _LANES], size)))
        t = t.sort_by([("class", "ascending"), ("left_set", "ascending"), ("size", "ascending")]).combine_chunks()
        words = t.column("w").combine_chunks()
        off = np.asarray(words.offsets).astype(np.int64)
        vocabulary, at = np.unique(np.asarray(words.values)[off[0] : off[-1]], return_inverse=True)
        name = t.column("left_set").combine_chunks().dictionary_encode()
        parts = {"vocabulary": vocabulary, "words": at.astype(np.int32), "sizes": np.diff(off).astype(np.int32), "names": np.asarray(name.indices).astype(np.int32)}
        return pa.record_batch({
            "pack": pa.array([str(uuid.uuid4())]), "many": pa.array([len(at)], pa.int64()), "names": pa.array([name.dictionary.to_pylist()], pa.list_(pa.string())), "objects": pa.array([_ipc(t.select(["left_set", "obj"]))], pa.binary()),
            "sets": pa.array([_ipc(pa.table({k: pa.array([v.tobytes()], pa.binary()) for k, v in parts.items()}))], pa.binary())})

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[pa.RecordBatch]] = {}
        many: dict[int, int] = {}
        for batch in parts:
            for kind in np.unique(np.asarray(batch.column("like"))).tolist():
                p = batch.filter(pa.compute.equal(batch.column("like"), pa.scalar(kind, batch.column("like").type)))
                ends = np.cumsum(np.diff(np.asarray(p.column("w").offsets).astype(np.int64)))
                at = 0
                while at < p.num_rows:
                    done = int(ends[at - 1]) if at else 0
                    stop = max(at + 1, int(np.searchsorted(ends, done + most - many.get(kind, 0), "right")))
                    held.setdefault(kind, []).append(p.slice(at, stop - at))
                    many[kind] = many.get(kind, 0) + int(ends[stop - 1]) - done
                    at = stop
                    if many[kind] >= most or at < p.num_rows:
                        yield pack(held.pop(kind))
                        del many[kind]
            while sum(many.values()) > 2 * most:  # of many kinds
                kind = max(many, key=many.get)
                yield pack(held.pop(kind))
                del many[kind]
        for x in held.values():
            yield pack(x)

    import pyarrow.compute  # noqa: F401

    return run


class _Chunk:
    """Sets of one class of sizes: words by set, with `known` places of words only."""

    def __init__(self, words: np.ndarray, sizes: np.ndarray, first: int, spans: list[tuple[str, int, int]], known: np.ndarray | None = None):
        self.size, self.first, self.spans = sizes, first, spans
        row = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)
        if known is not None:
            words = known[words]
            keep = words >= 0
            words, row = words[keep], row[keep]
        self.words, self.row, self.start = words, row, np.concatenate([[0], np.cumsum(np.bincount(row, minlength=len(sizes)))])

    def count(self, n: int) -> np.ndarray:
        return np.bincount(self.words, minlength=n)

    def turn(self, n: int) -> None:
        """The sets by word: `member[low[w] : low[w + 1]]`."""
        self.many = self.count(n).astype(np.int32)
        self.low, self.member = np.concatenate([[0], np.cumsum(self.many)]), self.row[np.argsort(self.words, kind="stable")].astype(np.uint16 if len(self.size) < 1 << 16 else np.int32)


class _Pack:
    def __init__(self, names: list[str], blob: bytes, rows: int):
        t = pa.ipc.open_stream(pa.py_buffer(blob)).read_all()
        raw = lambda c, kind: np.frombuffer(t.column(c)[0].as_py(), kind)
        self.vocabulary, self.words, self.size, self.name = raw("vocabulary", np.int64), raw("words", np.int32), raw("sizes", np.int32).astype(np.int64), raw("names", np.int32)
        self.names, self.rows = names, rows

    def chunks(self, known: np.ndarray | None = None) -> list[_Chunk]:
        kind, start = np.searchsorted([x for x, _, _ in _LANES], self.size), np.concatenate([[0], np.cumsum(self.size)])
        out, end = [], np.flatnonzero(np.append(kind[1:] != kind[:-1], True)) + 1 if len(kind) else []
        for a, b in zip([0, *end], end, strict=False):
            n = -(-(b - a) // self.rows)
            for i, j in ((a + (b - a) * k // n, a + (b - a) * (k + 1) // n) for k in range(n)):
                name = self.name[i:j]
                cut = np.flatnonzero(np.append([True], name[1:] != name[:-1]))
                spans = [(self.names[name[x]], int(x), int(y)) for x, y in zip(cut, [*cut[1:], j - i], strict=True)]
                out.append(_Chunk(self.words[start[i] : start[j]], self.size[i:j], int(i), spans, known))
        return out

    def turned(self) -> list[_Chunk]:
        out = self.chunks()
        for c in out:
            c.turn(len(self.vocabulary))
        return out


def _ranges(low: np.ndarray, many: np.ndarray) -> np.ndarray:
    return np.arange(many.sum()) + np.repeat(low - np.cumsum(many) + many, many)


#: What counting takes for a pair of sets: a column of a matrix product, a meeting of two sets (only their ratio matters).
_PRODUCT, _MEETING = 0.045, 14.0


def _compare(x: _Chunk, y: _Chunk, y_many: np.ndarray, common: int, of_x: np.ndarray, of_y: np.ndarray) -> None:
    """Every set of x with every set of y; of_x, of_y: largest shares by the spans of the other chunk and set.

    Words of many sets are columns of a matrix product whose numbers hold the counts of several sets of y at once, in bits of
    their own; the others meet through x's inverted index. Strips are small, since arrays beyond the cache take several times as long.
    """
    nx, ny = len(x.size), len(y.size)
    _, bits, lanes = next(k for k in _LANES if min(x.size.max(), y.size.max()) <= k[0])
    meetings = x.many * y_many  # y_many: 64 bits
    dense = np.flatnonzero(meetings > _PRODUCT / lanes / _MEETING * nx * ny)
    if len(dense) > common:
        dense = dense[np.argpartition(-meetings[dense], common)[:common]]
    kind = x.many.copy()  # how often a rare word is met; below zero: a column
    kind[dense] = -1 - np.arange(len(dense), dtype=np.int32)
    table = np.zeros((len(dense), nx), np.float32)
    table[np.repeat(np.arange(len(dense)), x.many[dense]), x.member[_ranges(x.low[dense], x.many[dense])]] = 1
    at = kind[y.words]
    head, rare = np.flatnonzero(at < 0), np.flatnonzero(at > 0)
    head_row, head_at, head_start = y.row[head], -1 - at[head], np.searchsorted(head, y.start)
    rare_row, rare_start, times, low = y.row[rare], np.searchsorted(rare, y.start), at[rare], x.low[y.words[rare]]
    del at, head, rare
    spans = [i for _, i, _ in x.spans]
    sizes, own = x.size.astype(np.float64), np.maximum(y.size, 1).astype(np.float64)
    mask, deep = np.int32((1 << bits) - 1), -(-ny // lanes)
    step, strip = max(1, min(256, (1 << 20) // nx)), max(1, (1 << 16) // nx)
    for r in range(0, deep, step):
        far = min(r + step, deep)
        few = np.zeros((far - r, len(dense)), np.float32)
        for k in range(lanes):
            a, b = min(k * deep + r, ny), min(k * deep + far, ny)
            s = slice(head_start[a], head_start[b])
            few[head_row[s] - a, head_at[s]] += 1 << bits * k
        both = few @ table
        for lo in range(r, far, strip):
            packed = both[lo - r : lo - r + strip].astype(np.int32)
            for k in range(lanes):
                a, b = k * deep + lo, min(k * deep + lo + len(packed), (k + 1) * deep, ny)
                if a >= b:
                    continue
                met = packed[: b - a] >> bits * k
                met &= mask
                s = slice(rare_start[a], rare_start[b])
                if s.start < s.stop:
                    # from one place of the index to the next, and from row to row in the upper half
                    to = low[s] + ((rare_row[s] - a).astype(np.int64) * nx << 32)
                    ends = np.cumsum(times[s])
                    where = np.ones(ends[-1], np.int64)
                    where[0] = to[0]
                    where[ends[:-1]] = np.diff(to) - times[s][:-1] + 1
                    np.cumsum(where, out=where)
                    found = x.member[where & 0xFFFFFFFF]
                    where >>= 32
                    where += found
                    met += np.bincount(where, minlength=met.size).reshape(met.shape)
                share = own[a:b, None] + sizes
                np.divide(met, share, out=share)
                for n, (_, i, j) in enumerate(y.spans):
                    i, j = max(i, a), min(j, b)
                    if i < j:
                        np.maximum(of_x[n], share[i - a : j - a].max(axis=0), out=of_x[n])
                of_y[:, a:b] = (np.maximum.reduceat(share, spans, axis=1) if len(spans) > 1 else share.max(axis=1, keepdims=True)).T


def _likest(x: _Pack, y: _Pack, common: int, turned: list[_Chunk] | None = None) -> tuple[dict, dict]:
    """By name of the other pack's sets, the largest share of common words in both sizes' sum for each set of x, and of y."""
    to = np.minimum(np.searchsorted(x.vocabulary, y.vocabulary), max(0, len(x.vocabulary) - 1))
    known = np.where(x.vocabulary[to] == y.vocabulary, to, -1) if len(x.vocabulary) else np.full(len(y.vocabulary), -1)
    of_x = {name: np.zeros(len(x.size)) for name in y.names}
    of_y = {name: np.zeros(len(y.size)) for name in x.names}
    turned = x.turned() if turned is None else turned
    for c in y.chunks(known):
        many = c.count(len(x.vocabulary))
        for own in turned:
            if len(own.spans) == len(c.spans) == 1 and own.spans[0][0] == c.spans[0][0]:
                continue
            here, there = np.zeros((len(c.spans), len(own.size))), np.zeros((len(own.spans), len(c.size)))
            _compare(own, c, many, common, here, there)
            for of, mine, spans, at in ((of_x, own, c.spans, here), (of_y, c, own.spans, there)):
                for (name, _, _), share in zip(spans, at, strict=True):
                    best = of[name][mine.first : mine.first + len(mine.size)]
                    np.maximum(best, share, out=best)
    return of_x, of_y


def _nearest(common: int, rows: int):
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Pairs of packs, each pair once: for every pack and name, the largest shares of its sets so far."""
        best: dict[tuple[str, str], np.ndarray] = {}
        last, x, turned = None, None, None
        for p in parts:
            cols = [p.column(c) for c in ("pack", "names", "sets", "other", "other_names", "other_sets")]
            for k in range(p.num_rows):
                pack, names, other, other_names = (cols[c][k].as_py() for c in (0, 1, 3, 4))
                if pack != last:
                    x = _Pack(names, cols[2][k].as_py(), rows)
                    last, turned = pack, x.turned()
                found = _likest(x, x if pack == other else _Pack(other_names, cols[5][k].as_py(), rows), common, turned)
                for of, at in zip((pack, other), found, strict=True):
                    for name, share in at.items():
                        best[of, name] = np.maximum(best[of, name], share) if (of, name) in best else share
        for (of, name), share in best.items():
            yield pa.record_batch({"pack": pa.array([of]), "right_set": pa.array([name]), "share": pa.array([share.tobytes()], pa.binary())})

    return run


def _distances(schema: pa.Schema):
    def run(shares: pa.Table, packs: pa.Table) -> pa.Table:
        objects = pa.ipc.open_stream(pa.py_buffer(packs.column("objects")[0].as_py())).read_all()
        best: dict[str, np.ndarray] = {}
        for name, share in zip(shares.column("right_set").to_pylist(), shares.column("share"), strict=True):
            x = np.frombuffer(share.as_py())
            best[name] = np.maximum(best[name], x) if name in best else x
        out = []
        for name, x in best.items():
            # c common words of a + b: c / (a + b - c)
            t = pa.table({"left_set": objects.column("left_set"), "obj": objects.column("obj"), "right_set": pa.array([name] * len(x), pa.string()), "d": pa.array(1 - x / (1 - x))})
            out.append(t.filter(pa.compute.not_equal(t.column("left_set"), t.column("right_set"))).cast(schema))
        return pa.concat_tables(out) if out else schema.empty_table()

    import pyarrow.compute  # noqa: F401

    return run


def _nearest_vectors(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (slice, side): the slice's own vectors, then every vector there is, with the sets' names in order."""
    own: list[pa.RecordBatch] = []
    state: tuple | None = None
    at = None

    def unit(p: pa.RecordBatch) -> np.ndarray:
        v = p.column("v")
        off = np.asarray(v.offsets).astype(np.int64)
        m = np.asarray(v.values)[off[0] : off[-1]].astype(np.float64).reshape(p.num_rows, -1)
        norm = np.sqrt((m * m).sum(axis=1))
        return m / np.where(norm > 0, norm, 1)[:, None]

    def result() -> Iterator[pa.RecordBatch]:
        batches, _, best = state
        for name, least in best.items():
            low = 0
            for p in batches:
                out = pa.record_batch({"left_set": p.column("left_set"), "obj": p.column("obj"), "right_set": pa.array([name] * p.num_rows, p.column("left_set").type), "d": pa.array(least[low : low + p.num_rows])})
                yield out.filter(pa.compute.not_equal(out.column("left_set"), out.column("right_set")))
                low += p.num_rows

    import pyarrow.compute  # noqa: F401

    for p in parts:
        for k in np.unique(np.asarray(p.column("slice"))):
            q = p.filter(pa.compute.equal(p.column("slice"), pa.scalar(k, p.column("slice").type)))
            if k != at:
                if state is not None:
                    yield from result()
                own, state, at = [], None, k
            cut = int(np.searchsorted(np.asarray(q.column("side")), 1))
            if cut:
                own.append(q.slice(0, cut))
            if cut < q.num_rows and own:
                if state is None:
                    state = own, np.concatenate([unit(x) for x in own]), {}
                _, mine, best = state
                q = q.slice(cut)
                names, other = q.column("left_set").to_pylist(), unit(q)
                edge = [0, *(i for i in range(1, len(names)) if names[i] != names[i - 1]), len(names)]
                for i, j in zip(edge, edge[1:], strict=False):
                    least = best.setdefault(names[i], np.full(len(mine), np.inf))
                    for lo in range(i, j, 1024):
                        np.minimum(least, np.clip(1 - mine @ other[lo : min(lo + 1024, j)].T, 0, 1).min(axis=1), out=least)
    if state is not None:
        yield from result()


def nearest_vectors(sets: DataFrame, slice_rows: int = 32_768, least_slices: int = 8) -> DataFrame:
    """left_set, obj, right_set, d: cosine distance of each object's vector to the nearest of each other set's.

    sets: left_set, obj, v (numbers, of one length). Slices of objects hold a matrix; every vector streams past each slice, and a
    task keeps the least distance by object and set, so that pairs are never rows. Work grows with the square of the objects.
    """
    kind, name = (sets.schema[c].dataType.simpleString() for c in ("obj", "left_set"))
    rows = sets.where("left_set is not null and v is not null").select("left_set", "obj", F.transform("v", lambda x: x.cast("double")).alias("v"))
    n = max(least_slices, -(-rows.count() // slice_rows))
    own = rows.withColumn("slice", F.pmod(F.xxhash64("left_set", "obj"), F.lit(n)).cast("int")).withColumn("side", F.lit(0))
    every = rows.withColumn("slice", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).withColumn("side", F.lit(1))
    dealt = own.unionByName(every).repartition(n, "slice").sortWithinPartitions("slice", "side", "left_set")
    return dealt.select("slice", "side", "left_set", "obj", "v").mapInArrow(_nearest_vectors, f"left_set {name}, obj {kind}, right_set {name}, d double")


def nearest_sets(sets: DataFrame, slice_words: int = 1_500_000, common: int = 3072, chunk_rows: int = 8192) -> DataFrame:
    """left_set, obj, right_set, d: Jaccard distance of each object's word set to the nearest of each other set's objects.

    sets: left_set, obj, words (distinct), and maybe like: objects of one kind (a language) share more words and are packed
    together, which changes the time alone. Exact over all objects. Packs are dealt to parts, and tasks read pairs of parts again
    as they need them (a product of the parts, without a further exchange), so packs are written once. A pair of packs is compared
    once, in both directions; what leaves a task is a number an object and set. Work still grows with the square of the objects.
    Words are told apart by 64-bit hashes. Objects without a set count nowhere; two without words are at distance 1. A row holds two
    packs, so the session's Arrow batches are held to 8 MB: a batch is a row then.
    """
    from pyspark.sql.pandas.types import to_arrow_schema

    sets.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "8m")
    kind = sets.schema["obj"].dataType.simpleString()
    like = F.pmod(F.xxhash64("like"), F.lit(64)).cast("int") if "like" in sets.columns else F.lit(0)
    rows = sets.where("left_set is not null").select("left_set", "obj", F.coalesce(F.transform("words", lambda w: F.xxhash64(w)), F.array().cast("array<long>")).alias("w"), like.alias("like"))
    total, kinds = rows.agg(F.sum(F.size("w").cast("long")), F.approx_count_distinct("like")).first()
    n = max(8, -(-(total or 0) // slice_words))
    salts = -(-2 * n // max(1, kinds))
    dealt = rows.repartition(n, "like", F.pmod(F.xxhash64("w", "obj"), F.lit(salts)))
    packs = dealt.mapInArrow(_packs(slice_words), "pack string, many long, names array<string>, objects binary, sets binary")
    packs = written(packs.select("pack", "many", "names", "objects", "sets"), "packs")
    # the largest packs first, there and back, so that parts hold about as much
    ids = [r.pack for r in packs.select("pack", "many").orderBy(F.desc("many"), "pack").collect()]
    m = max(8, -(-len(ids) // 6))
    part = {p: min(k % (2 * m), 2 * m - 1 - k % (2 * m)) for k, p in enumerate(ids)}
    where = local_frame(sets.sparkSession, list(part.items()), "pack string, part int")
    parts = packs.select("pack", "names", "sets").join(F.broadcast(where), "pack").repartitionById(m, F.col("part")).drop("part")
    other = parts.select(F.col("pack").alias("other"), F.col("names").alias("other_names"), F.col("sets").alias("other_sets"))
    pairs = parts.join(other.hint("shuffle_replicate_nl"), F.col("pack") <= F.col("other"))
    shares = pairs.mapInArrow(_nearest(common, chunk_rows), "pack string, right_set string, share binary")
    out = f"left_set string, obj {kind}, right_set string, d double"
    schema = to_arrow_schema(sets.sparkSession.createDataFrame([], out).schema)
    return shares.groupBy("pack").cogroup(packs.select("pack", "objects").groupBy("pack")).applyInArrow(_distances(schema), out)
