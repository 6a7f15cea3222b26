"""Language-model scoring by deleted interpolation.

P(w | p) = l2 * c(p, w) / c(p) + l1 * c(w) / N + l0 / (V + 1), with one mixture (l2, l1, l0) for each bucket of the context's
frequency (powers of two, unseen apart). The mixtures are learned by expectation-maximisation on the counts of training
documents held out from the estimates (those of one fold); afterwards all training documents give the estimates.

Counts cover the whole corpus. Every batch of documents sends its different words and word pairs once, with its counts; each
key's bucket adds them up and answers the batches whose own count is not the corpus's. Documents of the held-out fold have
batches of their own, so that learning reads no others. Expectation-maximisation reads one cell for each (bucket, pair
estimate, word estimate) in eighths of octaves, with the cell's mean estimates; the number of cells is bounded whatever the corpus.

Cases: null and empty texts are one end token; a null id counts as the empty text for its fold; repeated rows count as
often as they stand; an empty training set gives l0 = 1; unseen words and contexts have finite scores; other columns are
not read. The documents must come in an order that reading them again repeats, as a table's files do; a batch that has
changed between passes raises an error. Words and pairs are told apart by 64-bit hashes.
"""

from __future__ import annotations

import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Cells, answer, buckets, decode, encode, meet, pack, pack_and_ask, partitions, stored, text_bytes
from .textkernel import LOWER, column_bytes, mix, slices, word_bounds, word_hashes

END, BOS = np.uint64(0x5851F42D4C957F2D), np.uint64(0x14057B7EF767814F)
FOLDS, TEST_FOLD, TUNE_FOLD = 5, 1, 0
CONTEXTS, STEPS = 40, 8
#: Bytes sent of: key, training count of the batch.
ASK = (8, 4)
#: Step to the place in the cell, training count of the corpus, that without the held-out fold (told to that fold only).
TELL = (4, 5, 5)


def fold(ids: pa.ChunkedArray) -> np.ndarray:
    return np.array([zlib.crc32(b"" if x is None else str(x).encode()) % FOLDS for x in ids.to_pylist()], np.int64)


class Tokens:
    """Tokens of a batch with their contexts, its different words and pairs, and their training counts."""

    def __init__(self, table: pa.Table, id_col: str, text_col: str):
        buf, off = column_bytes(table.column(text_col))
        self.fold = fold(table.column(id_col))
        n = table.num_rows
        parts, counts = [np.zeros(0, np.uint64)], np.zeros(n, np.int64)
        for i, j in slices(off):
            part = LOWER[buf[off[i] : off[j]]]
            s, e, f = word_bounds(part, off[i : j + 1] - off[i])
            parts.append(word_hashes(part, s, e))
            counts[i:j] = np.diff(f)
        words = np.concatenate(parts)
        self.count = counts + 1
        stop = np.cumsum(self.count)
        self.row = np.repeat(np.arange(n, dtype=np.int32), self.count)
        token = np.empty(len(words) + n, np.uint64)
        last = np.zeros(len(token), bool)
        last[stop - 1] = True
        token[last], token[~last] = END, words
        context = np.empty(len(token), np.uint64)
        context[1:] = token[:-1]
        context[stop - self.count] = BOS
        train = self.fold != TEST_FOLD
        pair = mix(context * np.uint64(0x9E3779B97F4A7C15) + mix(token))
        del words, parts, context, last, buf
        self.word, at = np.unique(np.concatenate([token, np.full(n, BOS)]), return_inverse=True)
        del token
        at = at.astype(np.int32)  # places within a batch
        self.token, bos = at[: len(pair)], at[len(pair) :]
        self.context = np.empty(len(pair), np.int32)
        self.context[1:] = self.token[:-1]
        if n:
            self.context[stop - self.count] = bos[0]
        self.word_count = np.bincount(at[np.concatenate([train[self.row], train])], minlength=len(self.word))
        self.pair, at_pair = np.unique(pair, return_inverse=True)
        del pair
        self.at_pair = at_pair.astype(np.int32)
        self.pair_count = np.bincount(self.at_pair[train[self.row]], minlength=len(self.pair))

    def cells(self, n: int) -> list[Cells]:
        return [Cells(k >> np.uint64(20), n) for k in (self.word, self.pair)]


def held_out_fold(id_col: str):
    return lambda batch: (fold(batch.column(id_col)) == TUNE_FOLD).astype(np.int64)


def _requests(n: int, id_col: str, text_col: str):
    def request(batch: int, table: pa.Table) -> list[tuple]:
        t = Tokens(table, id_col, text_col)
        words, pairs = t.cells(n)
        tune = 2 * int(len(t.fold) > 0 and t.fold[0] == TUNE_FOLD)
        return words.rows(tune, batch, [t.word, t.word_count.astype(np.uint64)], ASK) + pairs.rows(tune + 1, batch, [t.pair, t.pair_count.astype(np.uint64)], ASK)

    return request


def _reply(rows: list[tuple]) -> list[tuple]:
    """Kinds: 0 words, 1 pairs; 2 and 3 the same of the held-out fold; 4: sums of a bucket's words."""
    out = []
    for pairs in (0, 1):
        own = [r for r in rows if r[0] % 2 == pairs]
        if not own:
            continue
        parts = [decode(r[3], ASK) for r in own]
        tune = np.repeat([r[0] >= 2 for r in own], [len(p[0]) for p in parts])
        key, count = (np.concatenate([p[i] for p in parts]) for i in range(2))
        names, at = np.unique(key, return_inverse=True)
        del key
        train = np.bincount(at, count).astype(np.uint64)
        core = np.bincount(at, np.where(tune, 0, count)).astype(np.uint64)
        stop = np.cumsum([len(p[0]) for p in parts])
        for r, i, j in zip(own, [0, *stop[:-1]], stop, strict=True):
            a = at[i:j]
            news = train[a] != count[i:j]
            if r[0] >= 2:
                news |= core[a] > 0
            place = np.flatnonzero(news)
            fields = [np.diff(place, prepend=0).astype(np.uint64), train[a[place]], core[a[place]] if r[0] >= 2 else np.zeros(len(place), np.uint64)]
            out.append((r[0], r[1], r[2], np.array([j - i], "<i8").tobytes() + encode(fields, TELL)))
        if not pairs:
            real = names != BOS
            sums = [int(x) for x in (core[real].sum(), train[real].sum(), (core[real] > 0).sum(), (train[real] > 0).sum())]
            out.append((4, own[0][1], -1, np.array(sums, "<i8").tobytes()))
    return out


def _told(t: Tokens, answers: list[tuple], n: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Training counts of the batch's words and pairs, and those without the held-out fold (of that fold's batches)."""
    cells = t.cells(n)
    train = [t.word_count.copy(), t.pair_count.copy()]
    core = [np.zeros(len(k), np.int64) for k in (t.word, t.pair)]
    have = [0, 0]
    for kind, bucket, _, cell in answers:
        own = cells[kind % 2]
        at = int(np.searchsorted(own.names, bucket))
        many = int(np.frombuffer(cell, "<i8", 1)[0])
        if at == len(own.names) or own.names[at] != bucket or own.end[at] - own.start[at] != many:
            raise RuntimeError("a batch has changed between passes: its documents must come in a repeatable order")
        step, a, b = decode(cell[8:], TELL)
        place = own.places(bucket, np.cumsum(step).astype(np.int64))
        have[kind % 2] += many
        train[kind % 2][place], core[kind % 2][place] = a, b
    if have != [len(t.word), len(t.pair)]:
        raise RuntimeError("a batch has changed between passes: its documents must come in a repeatable order")
    return train, core


def context_bucket(count: np.ndarray) -> np.ndarray:
    return np.where(count > 0, np.minimum(np.frexp(count.astype(np.float64))[1], CONTEXTS - 1), 0)


def learn_mixtures(cells: list[tuple[int, float, float, int]], uniform: float, rounds: int = 60) -> np.ndarray:
    """Mixtures (CONTEXTS x 3: pair, word, uniform) from cells (bucket, pair estimate, word estimate, held-out count)."""
    out = np.tile([0.3, 0.6, 0.1], (CONTEXTS, 1))
    by = defaultdict(list)
    for b, *x in cells:
        by[b].append(x)
    for b, rows in by.items():
        pair, word, n = np.array(rows, np.float64).T
        mix_ = out[b]
        f = np.stack([pair, word, np.full(len(n), uniform)], axis=1)
        for _ in range(rounds):
            share = f * mix_
            share /= share.sum(axis=1, keepdims=True)
            mix_ = (share * n[:, None]).sum(axis=0) + 1e-3  # no component ever vanishes
            mix_ /= mix_.sum()
        out[b] = mix_
    out[0, 0] = 0
    out[0] /= out[0].sum()
    return out


def interpolated_scores(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", batch_bytes: int = 4 << 20) -> DataFrame:
    """id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row."""
    spark = docs.sparkSession
    docs = docs.select(id_col, text_col)
    total = text_bytes(docs, text_col)
    n, parts = buckets(spark, total, 8 << 20), max(partitions(spark), -(-total // (32 << 20)))
    packed = pack(docs, text_col, batch_bytes, held_out_fold(id_col))
    asked = pack_and_ask(docs, text_col, batch_bytes, held_out_fold(id_col), _requests(n, id_col, text_col))
    replies = stored(answer(asked, _reply, n), "counts")
    # one row a bucket: sums of tokens and types
    sums = np.sum([np.frombuffer(r.cell, "<i8") for r in replies.where("kind = 4").select("cell").collect()] or [np.zeros(4, np.int64)], axis=0)
    n_core, n_train, v_core, v_train = (int(x) for x in sums)

    def tuned(_batch: int, table: pa.Table, answers: list[tuple]) -> pa.Table:
        t = Tokens(table, id_col, text_col)
        _, (word, pair) = _told(t, answers, n)
        c = word[t.context]
        two, one = pair[t.at_pair] / np.maximum(c, 1), word[t.token] / max(n_core, 1)
        quant = lambda x: np.where(x > 0, np.round(np.log2(np.maximum(x, 1e-300)) * STEPS), 1).astype(np.int64)
        cells = np.stack([context_bucket(c), quant(two), quant(one)], axis=1)
        names, at, many = np.unique(cells, axis=0, return_inverse=True, return_counts=True)
        at = at.reshape(-1)
        return pa.table({"context": names[:, 0].astype(np.int32), "x": names[:, 1].astype(np.int32), "y": names[:, 2].astype(np.int32), "n": many.astype(np.int64),
            "two": np.bincount(at, two, len(names)), "one": np.bincount(at, one, len(names))})

    learn = packed.where("part = 1").repartition(parts, "batch")
    cells = meet(learn, replies.where("kind in (2, 3)"), tuned, "context int, x int, y int, n long, two double, one double")
    cells = cells.groupBy("context", "x", "y").agg(F.sum("n").alias("n"), F.sum("two").alias("two"), F.sum("one").alias("one")).orderBy("context", "x", "y").collect()
    brief = lambda x: float(f"{x:.11e}")  # noqa: E731  the order of a sum shows in no digit kept
    mixtures = learn_mixtures([(r.context, brief(r.two / r.n), brief(r.one / r.n), r.n) for r in cells], 1 / (v_core + 1))
    if not n_train:
        mixtures = np.tile([0.0, 0.0, 1.0], (CONTEXTS, 1))
    uniform = 1 / (v_train + 1)

    def scored(_batch: int, table: pa.Table, answers: list[tuple]) -> pa.Table:
        t = Tokens(table, id_col, text_col)
        (word, pair), _ = _told(t, answers, n)
        rows = table.num_rows
        c, ctx = word[t.token], word[t.context]
        lam = mixtures[context_bucket(ctx)]
        p = lam[:, 0] * pair[t.at_pair] / np.maximum(ctx, 1) + lam[:, 1] * c / max(n_train, 1) + lam[:, 2] * uniform
        base = np.log10((c + 0.5) / (n_train + 0.5 * (v_train + 1)))
        total_ = lambda x: np.bincount(t.row, x, rows)
        return pa.table({
            id_col: table.column(id_col), "held_out": t.fold == TEST_FOLD, "n_tokens": t.count.astype(np.int64), "n_known": total_(c > 0).astype(np.int64),
            "train_tokens": np.full(rows, n_train, np.int64), "base_score": total_(base), "score": total_(np.log10(p))})

    kind = docs.schema[id_col].dataType.simpleString()
    return meet(packed.repartition(parts, "batch"), replies.where("kind < 4"), scored, f"`{id_col}` {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
