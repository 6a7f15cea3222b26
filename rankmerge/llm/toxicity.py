"""Toxicity by a subsequence string-kernel support vector machine with Nyström landmarks.

The kernel of two strings sums, over all subsequences of `order` characters that both have, decay to the power of the
lengths that the subsequence spans in either; gaps and inserted characters weaken a match and do not end it. Landmarks are
strings that labelled texts of the one class have and the other lacks. Each word of a text (punctuation inside it dropped,
letters standing alone joined) is compared with every landmark, relative to the landmark's kernel with itself; a text's
features are its best comparisons, whitened by the landmarks' own kernel matrix (Nyström). A linear support vector machine on
them is the kernel machine; its margin is turned into a probability by a sigmoid fitted on the training rows.

A comparison below LEAST counts as 0. Which these are is known for most words without the kernel, from a sound bound: with
A_b and C_b the gap-weighted pairs (a, b) and (b, c) that a word shares with a landmark, summed over a and over c, the kernel of
order 3 is at most decay**2 times the sum of A_b * C_b over b. (Each common subsequence a, b, c counts there with its own
weight; products of pairs whose middle letters differ only add.) So no value of LEAST or more is missed, whatever the gaps: a word
with two characters inserted between all of its letters is still above. Other orders put every word through the kernel.

A text's features are best comparisons, at most 1 each, not the kernel of whole texts: the machine is linear in them.

The machine is fitted on a sample of labelled rows, at most about max_rows of them, with landmarks among the 5 * pool strings
that most toxic texts hold; scoring covers every row and whole texts.

Cases: null and empty texts score as texts without a match; labels that are null or lack a document are not used, a doubly
labelled document counts as toxic if any label says so; with no labelled rows of both classes every score is the share of
toxic labels (0 without labels); words over 24 characters are compared in overlapping stretches; repeated rows and ties score
alike; null ids are scored; columns other than id and text are never read for a score.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, trim
from .textkernel import BASES, mix, prefix, spans

ORDER, DECAY, LANDMARKS, MAX_ROWS = 3, 0.6, 64, 20_000
LONG, STEP, SLICE_CHARS = 24, 12, 1 << 18
LEAST, BOUNDED = 0.08, 2048
PAIRS, KNOWN_WORDS, KNOWN_PAIRS = 2048, 200_000, 1_500_000


def string_kernel(s: np.ndarray, t: np.ndarray, order: int = ORDER, decay: float = DECAY) -> np.ndarray:
    """Gap-weighted subsequence kernel of row pairs of s and t: code points, 0 for padding."""
    n, ls = s.shape
    lt = t.shape[1]
    s, t = np.ascontiguousarray(s.T), np.ascontiguousarray(t.T)
    d2 = decay * decay
    # row j of a level needs only row j - 1 of itself and of the level below; the lowest is 1 everywhere
    levels = [np.zeros((lt, n)) for _ in range(order - 1)]
    total, met, step = np.zeros((lt, n)), np.empty((lt, n)), np.empty((lt, n))
    for j in range(ls):
        np.multiply((t == s[j]) & (s[j] != 0), d2, out=met)
        total += met * levels[-1] if levels else met
        for i in range(order - 2, -1, -1):
            # a level's column k stands for prefixes of k characters, and column 0 of all but the lowest is 0
            np.multiply(met, levels[i - 1], out=step) if i else np.copyto(step, met)
            for k in range(1, lt):
                step[k] += decay * step[k - 1]
            levels[i] *= decay
            levels[i][1:] += step[:-1]
    return total.sum(axis=0)


def as_codes(words: list[str], width: int) -> np.ndarray:
    out = np.zeros((len(words), width), np.uint32)
    for i, w in enumerate(words):
        out[i, : len(w)] = [ord(c) for c in w[:width]]
    return out


@dataclass
class Words:
    """The different words of some texts, and which text each place of a word is in."""

    code: np.ndarray
    start: np.ndarray
    size: np.ndarray
    place: np.ndarray
    text: np.ndarray
    key: np.ndarray

    def spell(self, at: np.ndarray) -> np.ndarray:
        col = np.arange(LONG)
        ok = col < self.size[at][:, None]
        return np.where(ok, self.code[np.minimum(self.start[at][:, None] + col, max(len(self.code) - 1, 0))], 0)


def words_of(texts: list[str | None]) -> Words:
    low = [(t or "").lower() for t in texts]
    code = np.frombuffer("\n".join(low).encode("utf-32-le"), np.uint32)
    stop = np.cumsum([len(t) + 1 for t in low])
    code = np.append(code, np.uint32(10))
    white = (code == 32) | ((code >= 9) & (code <= 13)) | (code == 0xA0)
    plain = ((code >= 97) & (code <= 122)) | ((code >= 48) & (code <= 57)) | ((code >= 0xC0) & ~((code >= 0x2000) & (code <= 0x206F)))
    word = np.cumsum(white)
    at = np.flatnonzero(plain)
    code_, word, text = code[at], word[at], np.searchsorted(stop, at, "right")
    if not len(at):
        none = np.zeros(0, np.int64)
        return Words(code_, none, none, none, none, none.astype(np.uint64))
    head = np.flatnonzero(np.append([True], word[1:] != word[:-1]))
    size = np.diff(np.append(head, len(word)))
    alone = (size == 1)
    join = np.append([False], alone[1:] & alone[:-1] & (text[head][1:] == text[head][:-1]))
    head = head[~join]
    size = np.diff(np.append(head, len(word)))
    more = np.maximum(0, -(-(size - LONG) // STEP))  # further stretches of long words
    of = np.repeat(np.arange(len(head)), more + 1)
    k = np.arange(len(of)) - np.repeat(np.cumsum(more + 1) - (more + 1), more + 1)
    start = head[of] + k * STEP
    size = np.minimum(LONG, head[of] + size[of] - start)
    key = mix(spans(prefix(code_, BASES[0]), start, start + size, BASES[0]) + size.astype(np.uint64))
    key, first, place = np.unique(key, return_index=True, return_inverse=True)
    return Words(code_, start[first], size[first], place, text[start], key)


@dataclass
class Known:
    """Comparisons of words met before, by hash of the word: results are those of computing them anew."""

    key: np.ndarray
    start: np.ndarray
    mark: np.ndarray
    value: np.ndarray

    @classmethod
    def none(cls) -> Known:
        return cls(np.zeros(0, np.uint64), np.zeros(1, np.int64), np.zeros(0, np.int64), np.zeros(0, np.float32))

    def take(self, at: np.ndarray) -> Known:
        many = self.start[at + 1] - self.start[at]
        start = np.append(0, np.cumsum(many))
        pair = np.repeat(self.start[at] - start[:-1], many) + np.arange(int(start[-1]))
        return Known(self.key[at], start, self.mark[pair], self.value[pair])

    def merged(self, other: Known) -> Known:
        if not len(self.key) or not len(other.key):
            return self if len(self.key) else other
        key = np.concatenate([self.key, other.key])
        both = Known(key, np.append(self.start, self.start[-1] + other.start[1:]), np.concatenate([self.mark, other.mark]), np.concatenate([self.value, other.value]))
        return both.take(np.argsort(key, kind="stable"))


class Landmarks:
    def __init__(self, strings: list[str], order: int = ORDER, decay: float = DECAY):
        self.strings, self.order, self.decay = strings, order, decay
        self.width = max(map(len, strings), default=1)
        self.codes = as_codes(strings, self.width)
        m = len(strings)
        i, j = (x.ravel() for x in np.meshgrid(np.arange(m), np.arange(m), indexing="ij"))
        self.kernel = string_kernel(self.codes[i], self.codes[j], order, decay).reshape(m, m) if m else np.zeros((0, 0))
        self.own = np.diag(self.kernel).copy()
        scaled = self.kernel / np.outer(self.own, self.own)
        value, vector = np.linalg.eigh(scaled / max(scaled.max(initial=0), 1e-12)) if m else (np.zeros(0), np.zeros((0, 0)))
        self.whiten = vector / np.sqrt(np.maximum(value, 1e-3)) @ vector.T if m else np.zeros((0, 0))
        self.known = Known.none()
        self.least = LEAST
        self.letters = np.unique(self.codes[self.codes > 0]) if m else np.zeros(0, np.uint32)
        shared = self._shared(self.codes, np.array([len(x) for x in strings], np.int64)) if m else np.zeros((0, 0, 0), np.float32)
        self.before, self.after = (np.ascontiguousarray(shared.transpose(x)) for x in ((2, 1, 0), (1, 2, 0)))

    def _shared(self, code: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Gap-weighted counts of the ordered pairs of landmarks' letters: words x letters x letters."""
        n, width = len(code), int(size.max(initial=0))
        of = np.minimum(np.searchsorted(self.letters, code[:, :width]), len(self.letters) - 1)
        good = (self.letters[of] == code[:, :width]) & (code[:, :width] > 0)
        many = len(self.letters)
        flat = np.arange(n)[:, None] * (many * many) + of * many
        place, weight = [np.zeros(0, np.int64)], [np.zeros(0)]
        for gap in range(1, width):
            x = (flat[:, : width - gap] + of[:, gap:])[good[:, : width - gap] & good[:, gap:]]
            place.append(x)
            weight.append(np.full(len(x), self.decay**gap))
        return np.bincount(np.concatenate(place), np.concatenate(weight), n * many * many).astype(np.float32).reshape(n, many, many)

    def bound(self, w: Words, of: np.ndarray) -> np.ndarray:
        """Words x landmarks: at least the comparison by the kernel of order 3."""
        shared = self._shared(w.spell(of), w.size[of])
        out = np.zeros((len(of), len(self.strings)), np.float32)
        for b in range(len(self.letters)):
            rows = np.flatnonzero(shared[:, b, :].any(axis=1) & shared[:, :, b].any(axis=1))
            if len(rows):
                out[rows] += (shared[rows, :, b] @ self.before[b]) * (shared[rows, b, :] @ self.after[b])
        return out * (self.decay**2 * (1 + 1e-5)) / self.own  # rounding never makes it too small

    def __getstate__(self) -> dict:
        return self.__dict__ | {"known": Known.none()}

    def compare(self, texts: list[str | None]) -> np.ndarray:
        """For each text and landmark, the best comparison of any word, at most 1."""
        out = np.zeros((len(texts), len(self.strings)), np.float32)
        i = 0
        while i < len(texts):
            j, size = i, 0
            while j < len(texts) and (j == i or size + len(texts[j] or "") <= SLICE_CHARS):
                size += len(texts[j] or "")
                j += 1
            self._compare(texts[i:j], out[i:j])
            i = j
        return out

    def _compare(self, texts: list[str | None], out: np.ndarray) -> None:
        w = words_of(texts)
        if not len(w.start) or not self.strings:
            return
        known = self.known
        at = np.searchsorted(known.key, w.key)
        hit = at < len(known.key)
        hit[hit] = known.key[at[hit]] == w.key[hit]
        fresh = np.flatnonzero(~hit)
        mark, value, count = self._pairs(w, fresh)
        new = Known(w.key[fresh], np.append(0, np.cumsum(count)), mark, value)
        have = known.take(at[hit]).merged(new)
        self.known = have if len(known.key) + len(fresh) > KNOWN_WORDS or len(known.mark) + len(mark) > KNOWN_PAIRS else known.merged(new)
        lo, many = have.start[w.place], (have.start[1:] - have.start[:-1])[w.place]
        some = np.flatnonzero(many)
        many = many[some]
        at = np.repeat(lo[some] - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
        np.maximum.at(out, (np.repeat(w.text[some], many), have.mark[at]), have.value[at])

    def _pairs(self, w: Words, of: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Landmarks and comparisons of some words, word by word, and how many each word has."""
        size = w.size[of]
        if not len(of):
            return np.zeros(0, np.int64), np.zeros(0, np.float32), np.zeros(0, np.int64)
        found_w, found_l = [], []
        near = np.argsort(size, kind="stable")
        for i in range(0, len(near), BOUNDED):
            own = near[i : i + BOUNDED]
            hit, mark = np.nonzero(self.bound(w, of[own]) >= self.least) if self.order == 3 else np.indices((len(own), len(self.strings))).reshape(2, -1)
            found_w.append(own[hit])
            found_l.append(mark)
        word, mark = np.concatenate(found_w), np.concatenate(found_l)
        by = np.argsort(size[word], kind="stable")  # pairs of like length together, so that little is padding
        word, mark = word[by], mark[by]
        value = np.empty(len(word), np.float32)
        for i in range(0, len(word), PAIRS):
            a, b = word[i : i + PAIRS], mark[i : i + PAIRS]
            value[i : i + PAIRS] = np.minimum(1.0, string_kernel(w.spell(of[a])[:, : int(size[a[-1]])], self.codes[b], self.order, self.decay) / self.own[b])
        keep = value >= self.least
        word, mark, value = word[keep], mark[keep], value[keep]
        by = np.argsort(word, kind="stable")
        return mark[by], value[by], np.bincount(word, minlength=len(of))


@lru_cache(20_000)
def _word_grams(s: str, sizes: tuple[int, ...]) -> tuple[str, ...]:
    own = [s] if 3 <= len(s) <= 12 else []
    return (*own, *(s[i : i + k] for k in sizes for i in range(len(s) - k + 1)))


def _grams(text: str | None, sizes: tuple[int, ...] = (4, 5, 6)) -> set[str]:
    w = words_of([text])
    out: set[str] = set()
    whole = w.code.astype("<u4").tobytes().decode("utf-32-le")
    for a, n in zip(w.start.tolist(), w.size.tolist(), strict=True):
        out.update(_word_grams(whole[a : a + n], sizes))
    return out


def _counted(rows: DataFrame, text_col: str, wanted=None) -> DataFrame:
    """In how many texts each string stands; of strings in `wanted` (a broadcast set) where given."""
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count: Counter = Counter()
        for p in parts:
            for t in p.column(text_col).to_pylist():
                g = _grams(t)
                count.update(g & wanted.value if wanted is not None else g)
            if len(count) > 200_000:
                yield pa.record_batch({"gram": list(count), "n": pa.array(count.values(), pa.int64())})
                count = Counter()
        if count:
            yield pa.record_batch({"gram": list(count), "n": pa.array(count.values(), pa.int64())})
        _word_grams.cache_clear()  # workers live on
        trim()

    return rows.select(text_col).mapInArrow(run, "gram string, n long").groupBy("gram").agg(F.sum("n").alias("n"))


def choose_landmarks(rows: DataFrame, text_col: str, label_col: str, count: int = LANDMARKS, pool: int = 20_000) -> list[str]:
    """Strings that most tell the classes apart, none within another."""
    n = {r[0]: r[1] for r in rows.groupBy(label_col).count().collect()}
    if not n.get(1) or not n.get(0):
        return []
    spark = rows.sparkSession
    most = _counted(rows.where(F.col(label_col) == 1), text_col).where(F.col("n") >= max(2, n[1] // 400)).orderBy(F.desc("n"), "gram").limit(pool * 5).collect()
    if not most:
        return []
    wanted = spark.sparkContext.broadcast({r.gram for r in most})
    other = {r.gram: r.n for r in _counted(rows.where(F.col(label_col) == 0), text_col, wanted).collect()}
    wanted.unpersist()
    ranked = []
    for r in most:
        p, q = (r.n + 0.1) / (n[1] + 0.2), (other.get(r.gram, 0) + 0.1) / (n[0] + 0.2)
        if p > 4 * q:
            ranked.append((-r.n * float(np.log(p / q)), -len(r.gram), r.gram))
    out: list[str] = []
    for _, _, g in sorted(ranked):
        if not any(g in o or o in g or sum(g[i : i + 3] in o for i in range(len(g) - 2)) * 2 > len(g) - 2 for o in out):
            out.append(g)
            if len(out) == count:
                break
    return out


def fit_margin(x: np.ndarray, y: np.ndarray, penalty: float = 1e-3, rounds: int = 400) -> np.ndarray:
    """Weights and bias of a linear machine with squared hinge loss, by accelerated gradient steps."""
    n, m = x.shape
    a = np.hstack([x, np.ones((n, 1))])
    sign = np.where(y > 0, 1.0, -1.0)
    step = 1 / (2 * np.linalg.norm(a, 2) ** 2 / n + penalty)
    w = v = np.zeros(m + 1)
    for k in range(rounds):
        slack = np.maximum(0, 1 - sign * (a @ v))
        grad = -2 * (a * (sign * slack)[:, None]).mean(axis=0) + penalty * np.append(v[:-1], 0)
        new = v - step * grad
        v, w = new + k / (k + 3) * (new - w), new
    return w


def fit_sigmoid(f: np.ndarray, y: np.ndarray, rounds: int = 50) -> tuple[float, float]:
    """Slope and offset of the probability of class 1, by Newton steps on smoothed targets."""
    pos, neg = (y > 0).sum(), (y <= 0).sum()
    target = np.where(y > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))
    a = np.stack([f, np.ones(len(f))], axis=1)
    w = np.array([1.0, 0.0])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        h = a.T @ (a * (p * (1 - p))[:, None]) + 1e-6 * np.eye(2)
        step = np.linalg.solve(h, a.T @ (p - target))
        w = w - step * min(1.0, 5 / max(1e-9, float(np.abs(step).max())))
        if np.abs(step).max() < 1e-8:
            break
    return float(w[0]), float(w[1])


@dataclass
class Model:
    landmarks: Landmarks
    weights: np.ndarray
    slope: float
    offset: float
    share: float

    def score(self, texts: list[str | None]) -> np.ndarray:
        if not self.landmarks.strings:
            return np.full(len(texts), self.share)
        f = self.landmarks.compare(texts) @ self.landmarks.whiten @ self.weights[:-1] + self.weights[-1]
        return 1 / (1 + np.exp(-np.clip(self.slope * f + self.offset, -30, 30)))


def train(labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", landmarks: int = LANDMARKS, max_rows: int = MAX_ROWS, order: int = ORDER, decay: float = DECAY) -> Model:
    """Fits the machine on labelled texts (documents or sentences), a hash sample of about max_rows of them."""
    rows = labelled.where(F.col(label_col).isin(0, 1)).select(id_col, text_col, label_col)
    n = rows.count()
    if n > max_rows:
        rows = rows.where(F.pmod(F.xxhash64(F.col(id_col), F.lit("sample")), F.lit(n)) < max_rows)
    rows = stored(rows, "labelled")
    marks = Landmarks(choose_landmarks(rows, text_col, label_col, landmarks), order, decay)
    share = rows.agg(F.avg(label_col)).first()[0] or 0.0
    if not marks.strings:
        return Model(marks, np.zeros(1), 1.0, 0.0, float(share))

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            x = marks.compare(p.column(text_col).to_pylist())
            yield pa.record_batch({"x": pa.array(list(x), pa.list_(pa.float32())), "y": p.column(label_col).cast(pa.int32())})
        marks.known = Known.none()
        trim()

    got = rows.select(text_col, label_col).mapInArrow(run, "x array<float>, y int").toArrow()
    x = np.asarray(got.column("x").combine_chunks().flatten()).reshape(-1, len(marks.strings)).astype(np.float64) @ marks.whiten
    y = np.asarray(got.column("y").combine_chunks())
    w = fit_margin(x, y)
    slope, offset = fit_sigmoid(x @ w[:-1] + w[-1], y)
    return Model(marks, w, slope, offset, float(share))


def score(docs: DataFrame, model: Model, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Kept columns and score of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the number of landmarks

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in parts:
            yield pa.record_batch({c: p.column(c) for c in keep} | {"score": pa.array(shared.value.score(p.column(text_col).to_pylist()))})
        shared.value.landmarks.known = Known.none()  # workers live on
        trim()

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema)
    return docs.select(*dict.fromkeys([*keep, text_col])).mapInArrow(run, f"{schema}, score double")


def labelled_texts(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, text, toxic of documents that have a label."""
    marks = labels.where(F.col("toxic").isNotNull() & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.max("toxic").alias("toxic"))
    return docs.select(id_col, text_col).join(marks, id_col)
