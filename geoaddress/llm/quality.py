"""Quality classifier: Naive Bayes support vectors over n-gram indicators.

Method. A text's features are the indicators of hashed word unigrams and of 1- to 3-grams of word shapes (runs of letters by case, digits and
marks, and a sign for a word that repeats its predecessor). Each indicator is scaled by its class log-count ratio, and a linear hinge-loss
model over the scaled indicators is fitted by dual coordinate descent. A logistic curve, fitted on margins of the other half of the
training rows and weighted to the labels' shares, turns margins into scores.

Training rows. At most ``per_class`` labelled rows of each class, and of them no more than have ``FEATURES`` features a class together (two documented
bounds), those with the smallest hash of their id. Their features are gathered in one place; everything else reads all rows.

Scale. Scoring is map-only; the model broadcast is ``4 * 2**BUCKET_BITS`` bytes. Ids of training rows are at most ``2 * per_class``.

Defined results. Null or empty text: the score of no feature at all. A class without training rows: the score is the other class's share.
Several labels of one id: the smallest. Repeated rows repeat; extra columns are not read by ``score``, and kept by ``accepted``.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import by_bytes, claim, cut, texts_of

BUCKET_BITS = 20
#: Rows of each class that are trained on, at most.
PER_CLASS = 3000
#: Features of all training rows of a class, at most (a row alone may have more): 4 bytes each on the driver.
FEATURES = 12_000_000
THRESHOLD = 0.3
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9))
_SAME = np.uint64(0x7F4A7C159E3779B9)
_runs = ((re.compile(r"[a-zß-ɏ]+"), "a"), (re.compile(r"[A-ZÀ-Þ]+"), "A"), (re.compile(r"[0-9]+"), "0"), (re.compile(r"([^aA0])\1+"), r"\1\1"))


class Words(dict):
    """Numbers words; the hash of each word and of its shape stand in arrays by number. Emptied when full.

    Words of more than ``LONG`` bytes are known by a digest, so an entry has a bounded size.
    """

    MOST, LONG = 400_000, 64

    def __init__(self):
        super().__init__()
        self.word, self.shape = np.zeros(self.MOST + 200_000, np.uint64), np.zeros(self.MOST + 200_000, np.uint64)

    def __missing__(self, key: bytes) -> int:
        name = key if len(key) <= self.LONG else b"\0" + xxhash.xxh3_128_digest(key)
        if name is not key and (known := self.get(name)) is not None:
            return known
        at = len(self)
        if at == len(self.word):
            self.word, self.shape = np.r_[self.word, np.zeros_like(self.word)], np.r_[self.shape, np.zeros_like(self.shape)]
        self.word[at] = xxhash.xxh3_64_intdigest(key.lower())
        shape = key.decode("utf-8", "replace")
        for pattern, sign in _runs:
            shape = pattern.sub(sign, shape)
        self.shape[at] = xxhash.xxh3_64_intdigest(shape)
        self[name] = at
        return at

    def room(self) -> None:
        if len(self) > self.MOST:
            self.clear()


_words = Words()


def make_room() -> None:
    """Bounds the table of words. Functions of tasks use this one, as they carry copies of a module's variables."""
    claim("quality", _words.clear)
    _words.room()


def features(text: str) -> np.ndarray:
    """The buckets of the text's indicators, sorted and distinct."""
    raw = text.encode().split()
    if not raw:
        return np.empty(0, np.int64)
    at = np.fromiter(map(_words.__getitem__, raw), np.int64, len(raw))
    word, s = _words.word[at], _words.shape[at]
    s[1:][at[1:] == at[:-1]] ^= _SAME
    grams = [word * _A, s * _B]
    if len(s) > 1:
        pair = s[:-1] * _A + (s[1:] ^ _C) * _B
        grams.append(pair ^ (pair >> np.uint64(29)))
    if len(s) > 2:
        triple = (pair[:-1] ^ _SAME) * _C + s[2:] * _A
        grams.append(triple ^ (triple >> np.uint64(29)))
    h = np.concatenate(grams)
    h *= _C
    h >>= np.uint64(64 - BUCKET_BITS)
    h.sort()
    return h[np.r_[True, h[1:] != h[:-1]]].astype(np.int64)


@dataclass(frozen=True)
class Model:
    weights: np.ndarray
    slope: float
    offset: float

    def margin(self, at: np.ndarray) -> float:
        return float(self.weights[at].sum(dtype=np.float64))

    def score(self, at: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * self.margin(at) + self.offset, -60, 60))))


def log_count_ratio(rows: list[np.ndarray], positive: np.ndarray, smooth: float = 1.0) -> np.ndarray:
    """log of the classes' smoothed, normalised indicator counts, over each other."""
    counts = []
    for sign in (True, False):
        mine = [r for r, y in zip(rows, positive) if y == sign]
        c = np.bincount(np.concatenate(mine), minlength=1 << BUCKET_BITS).astype(np.float64) if mine else np.zeros(1 << BUCKET_BITS)
        seen = c + smooth
        counts.append(seen / seen.sum())
    return np.log(counts[0] / counts[1])


def dual_descent(rows: list[np.ndarray], positive: np.ndarray, ratio: np.ndarray, cost: float = 1.0, passes: int = 12, seed: int = 5) -> np.ndarray:
    """Weights on scaled indicators by dual coordinate descent for the hinge loss with an L2 penalty.

    Rows are scaled to unit length; feature weights are returned for the unscaled indicators.
    """
    scaled = []
    for r in rows:
        x = ratio[r]
        scaled.append(x / max(np.sqrt(x @ x), 1e-12))
    y = np.where(positive, 1.0, -1.0)
    alpha, w, random = np.zeros(len(rows)), np.zeros(1 << BUCKET_BITS), np.random.default_rng(seed)
    for _ in range(passes):
        moved = 0.0
        for i in random.permutation(len(rows)).tolist():
            r, x = rows[i], scaled[i]
            slack = y[i] * (w[r] @ x) - 1
            after = min(max(alpha[i] - slack, 0.0), cost)
            if after != alpha[i]:
                w[r] += (after - alpha[i]) * y[i] * x
                moved = max(moved, abs(after - alpha[i]))
                alpha[i] = after
        if moved < 1e-4:
            break
    return w


def fit(rows: list[np.ndarray], positive: np.ndarray, share: float) -> Model:
    """A model from training rows; ``share`` is the share of positive labels among all training labels."""
    positive = np.asarray(positive, bool)
    if not positive.any() or positive.all():
        p = min(max(share, 1e-6), 1 - 1e-6)
        return Model(np.zeros(1 << BUCKET_BITS, np.float32), 1.0, float(np.log(p / (1 - p))))

    def train(rows: list[np.ndarray], positive: np.ndarray) -> np.ndarray:
        ratio = log_count_ratio(rows, positive)
        return dual_descent(rows, positive, ratio) * ratio

    halves = np.arange(len(rows)) % 2 == 0
    margins = np.zeros(len(rows))
    for held in (halves, ~halves):
        mine = np.flatnonzero(~held)
        if len(set(positive[mine].tolist())) < 2:
            mine = np.arange(len(rows))
        w = train([rows[i] for i in mine], positive[mine])
        for i in np.flatnonzero(held):
            margins[i] = w[rows[i]].sum()
    weight = np.where(positive, share / positive.sum(), (1 - share) / (~positive).sum())
    weight *= len(rows)
    spread = max(margins.std(), 1e-9)
    a, b = 1.0 / spread, 0.0
    x = np.stack([margins, np.ones(len(rows))], 1)
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(a * margins + b, -60, 60)))
        gradient = x.T @ (weight * (p - positive)) + [1e-3 * (a * spread - 1) * spread, 1e-3 * b]
        curve = (x * (weight * p * (1 - p))[:, None]).T @ x + np.diag([1e-3 * spread**2, 1e-3])
        step = np.linalg.solve(curve, gradient)
        a, b = a - step[0], b - step[1]
        if abs(step[0]) * spread + abs(step[1]) < 1e-8:
            break
    return Model(train(rows, positive).astype(np.float32), float(a), float(b))


def held_out(id_column: Column) -> Column:
    return F.crc32(id_column.cast("string")) % 5 == 0


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Model:
    """Fits on labelled rows that are not held out."""
    usable = labels.filter(F.col(id_col).isNotNull() & F.col(label_col).isNotNull() & ~held_out(F.col(id_col)))
    usable = usable.groupBy(F.col(id_col).alias("id")).agg(F.min(label_col).alias("label"))
    mark = F.xxhash64("id", F.lit(11))
    sample = usable.filter("label = 1").orderBy(mark, "id").limit(per_class).union(usable.filter("label <> 1").orderBy(mark, "id").limit(per_class))
    share = usable.agg(F.avg((F.col("label") == 1).cast("double"))).first()[0]
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).join(F.broadcast(sample), "id").select("id", "text", "label")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches):
            make_room()
            found = [features(text).astype("<i4").tobytes() for text in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(found, pa.binary())], names=["id", "label", "found"])

    kept = cut(rows.mapInArrow(run, T.StructType([rows.schema["id"], rows.schema["label"], T.StructField("found", T.BinaryType())])).dropDuplicates(["id"]))
    # Sizes of at most 2 * per_class rows decide which of them are gathered.
    sizes = sorted(((mark_, id_, label == 1, size) for id_, label, mark_, size in kept.select("id", "label", mark, F.octet_length("found")).collect()), key=lambda r: r[:2])
    held, few = {True: 0, False: 0}, []
    for _, id_, good, size in sizes:
        if held[good] == 0 or held[good] + size // 4 <= FEATURES:
            held[good] += size // 4
            few.append(id_)
    got = kept.collect() if len(few) == len(sizes) else kept.filter(F.col("id").isin(few)).collect()
    got.sort(key=lambda row: row[0])
    return fit([np.frombuffer(row[2], "<i4").astype(np.int64) for row in got], np.array([row[1] == 1 for row in got], bool), 0.5 if share is None else share)


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, held_out, score, predicted`` for every row."""
    source = texts_of(docs, id_col, text_col).withColumn("held_out", F.coalesce(held_out(F.col(id_col)), F.lit(False)))
    held = docs.sparkSession.sparkContext.broadcast(model)
    schema = T.StructType([source.schema[0], T.StructField("held_out", T.BooleanType()), T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = held.value
        for batch in by_bytes(batches):
            make_room()
            scores = [fitted.score(features(text)) for text in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(scores, pa.float64()), pa.array([int(s >= threshold) for s in scores], pa.int32())], names=schema.names)

    return source.mapInArrow(run, schema)


def accepted(docs: DataFrame, model: Model, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose score reaches the threshold, with all their columns; one pass, no join."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    schema = docs.schema
    column = schema.names.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = held.value
        for batch in by_bytes(batches, column):
            make_room()
            keep = [fitted.score(features(text or "")) >= threshold for text in batch.column(column).to_pylist()]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, schema)
