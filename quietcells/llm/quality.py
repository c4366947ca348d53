"""Quality classifier: naive-Bayes support vectors.

n-gram indicators are scaled by the classes' log-count ratios, a linear hinge-loss model
is fitted over them by dual coordinate descent, and its margin is mapped to (0, 1) by a
logistic curve.  n-grams are of three kinds, hashed into one table: characters in lower
case; "shapes", where runs of small letters, capitals and digits shrink to one sign
each, so that invented words share their shape; and signs that say whether a word
repeats the one before it.  An indicator is set from a document's
whole text.

The model is fitted on at most about ``TRAIN_ROWS`` labelled rows, chosen by a hash of
the id (rows, not prefixes: whole texts are used); scoring covers every row.

Defined cases: null and empty texts have no indicator and get the score of the
intercept; rows without a label, or whose label is null, are scored but not learned
from; a one-class training set, or one of fewer than ten rows, gives the share of label 1
(smoothed; 0.5 when empty); an id with several labels has the largest, an id with several rows
is learned from once; equal texts get equal scores; a very long text is read in pieces; columns
other than doc_id and text are not read; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ._base import small_batches, table

#: Slots of the hashed indicator table.
SLOTS = 1 << 16
#: Expected bound of labelled rows in the fit.
TRAIN_ROWS = 3000
CHAR_GRAMS = (2, 3)
SHAPE_GRAMS = (1, 2, 3, 4, 5, 6, 7)
REPEAT_GRAMS = (2, 3, 4)
THRESHOLD = 0.7
#: Characters handled at once; a longer text is hashed in overlapping pieces, which changes no indicator.
PIECE = 1 << 19


def _classes() -> tuple[np.ndarray, np.ndarray]:
    """Per code point of the basic plane: its sign in a shape, and its simple lower case."""
    sign = np.arange(0x10000, dtype=np.uint32)
    low = np.arange(0x10000, dtype=np.uint32)
    for c in range(0x10000):
        ch = chr(c)
        small = ch.lower()
        if len(small) == 1:
            low[c] = ord(small)
        if ch.isdigit():
            sign[c] = ord("0")
        elif ch.isalpha():
            sign[c] = ord("A") if ch.isupper() else ord("a")
    return sign, low


def _slots(codes: np.ndarray, n: int, salt: int) -> np.ndarray:
    """Slot of every n-gram of ``codes``."""
    if len(codes) < n:
        return np.empty(0, np.int64)
    h = np.full(len(codes) - n + 1, salt * 0x9E3779B1 & 0xFFFFFFFF, np.uint32)
    for k in range(n):
        h = (h ^ codes[k : len(codes) - n + 1 + k]) * np.uint32(0x01000193)
        h ^= h >> np.uint32(15)
    return ((h * np.uint32(0x9E3779B1)) >> np.uint32(16)).astype(np.int64) % SLOTS


class Indicators:
    """The set of n-gram slots of one text."""

    def __init__(self) -> None:
        self.sign, self.low = _classes()
        self.seen = np.zeros(SLOTS, bool)

    def __call__(self, text: str | None) -> np.ndarray:
        self.seen[:] = False
        tail = np.empty(0, np.uint32)
        chars = np.empty(0, np.uint32)
        text = text or ""
        for at in range(0, len(text), PIECE):
            codes = np.frombuffer(text[at : at + PIECE].encode("utf-32-le", "surrogatepass"), np.uint32)
            basic = np.minimum(codes, 0xFFFF)
            low = np.concatenate((chars, np.where(codes > 0xFFFF, codes, self.low[basic])))
            for n in CHAR_GRAMS:
                self.seen[_slots(low, n, n)] = True
            chars = low[-max(CHAR_GRAMS) :].copy()
            shape = np.where(codes > 0xFFFF, np.uint32(0x2A), self.sign[basic])
            shape = np.concatenate((tail, shape))
            run = (shape[1:] == shape[:-1]) & np.isin(shape[1:], RUNS)
            shape = shape[np.concatenate(([True], ~run))] if len(shape) else shape
            for n in SHAPE_GRAMS:
                self.seen[_slots(shape, n, 100 + n)] = True
            tail = shape[-max(SHAPE_GRAMS) :].copy()
        words = text.split()
        again = np.fromiter(map(eq, words, words[1:]), np.uint32, max(0, len(words) - 1))
        for n in REPEAT_GRAMS:
            self.seen[_slots(again, n, 200 + n)] = True
        return np.flatnonzero(self.seen)


RUNS = np.array([ord("a"), ord("A"), ord("0")], np.uint32)


def log_count_ratio(rows: list[np.ndarray], labels: np.ndarray, smooth: float = 1.0) -> np.ndarray:
    pos, neg = np.full(SLOTS, smooth), np.full(SLOTS, smooth)
    for slots, y in zip(rows, labels):
        (pos if y > 0 else neg)[slots] += 1
    return np.log(pos / pos.sum()) - np.log(neg / neg.sum())


def dual_coordinate_descent(rows: list[np.ndarray], labels: np.ndarray, scale: np.ndarray, cost: float = 1.0, sweeps: int = 40, tol: float = 1e-3, seed: int = 7) -> tuple[np.ndarray, float]:
    """Weights and intercept that minimise |w|^2 / 2 + cost * sum(hinge); rows are unit vectors of scaled indicators.

    Each dual variable lies in [0, cost] (classes weighted by their counts) and is moved to its one-dimensional optimum in random order.
    """
    rng = np.random.default_rng(seed)
    values = [scale[s] for s in rows]
    values = [v / max(1e-12, np.sqrt(v @ v)) for v in values]
    n, share = len(rows), (labels > 0).mean()
    top = np.where(labels > 0, cost * 0.5 / share, cost * 0.5 / (1 - share))
    w, bias, alpha = np.zeros(SLOTS), 0.0, np.zeros(n)
    for _ in range(sweeps):
        worst = 0.0
        for i in rng.permutation(n):
            slots, x, y = rows[i], values[i], labels[i]
            slope = y * (w[slots] @ x + bias) - 1
            size = x @ x + 1
            new = min(max(alpha[i] - slope / size, 0.0), top[i])
            if new != alpha[i]:
                step = (new - alpha[i]) * y
                w[slots] += step * x
                bias += step
                worst = max(worst, abs(new - alpha[i]))
                alpha[i] = new
        if worst < tol:
            break
    return w, bias


def logistic(margin: np.ndarray, labels: np.ndarray, rounds: int = 50) -> tuple[float, float]:
    """Slope and offset of P(1) = 1 / (1 + exp(-(slope * margin + offset))), by Newton's method with a small ridge."""
    x = np.stack([margin, np.ones_like(margin)], 1)
    y, b = (labels > 0).astype(float), np.zeros(2)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(2)
        step = np.linalg.solve(h, x.T @ (y - p) - 1e-2 * b)
        b += step
        if np.abs(step).max() < 1e-8:
            break
    return float(b[0]), float(b[1])


def fit(rows: list[np.ndarray], labels: np.ndarray) -> dict:
    """A scoring table from indicator sets and labels of -1 and 1."""
    share = (labels > 0).mean() if len(labels) else 0.5
    if share in (0.0, 1.0) or len(labels) < 10:
        return {"w": np.zeros(SLOTS, np.float32), "r2": np.zeros(SLOTS, np.float32), "bias": 0.0, "slope": 0.0, "offset": float(np.log((share * len(labels) + 1) / ((1 - share) * len(labels) + 1)))}
    r = log_count_ratio(rows, labels)
    # Margins for the logistic curve come from two models, each scored on the half it has not seen.
    half = np.arange(len(rows)) % 2 == 0
    margin = np.zeros(len(rows))
    for fold in (half, ~half):
        mine = [i for i in range(len(rows)) if fold[i]]
        y = labels[mine]
        if len(set(y.tolist())) < 2:
            continue
        ratio = log_count_ratio([rows[i] for i in mine], y)
        w, b = dual_coordinate_descent([rows[i] for i in mine], y, ratio)
        for i in range(len(rows)):
            if not fold[i]:
                v = ratio[rows[i]]
                margin[i] = w[rows[i]] @ v / max(1e-12, np.sqrt(v @ v)) + b
    slope, offset = logistic(margin, labels)
    w, b = dual_coordinate_descent(rows, labels, r)
    return {"w": (w * r).astype(np.float32), "r2": (r * r).astype(np.float32), "bias": b, "slope": slope, "offset": offset}


def apply(model: dict, slots: np.ndarray) -> float:
    norm = float(np.sqrt(model["r2"][slots].sum(dtype=np.float64))) if len(slots) else 0.0
    margin = float(model["w"][slots].sum(dtype=np.float64)) / norm if norm > 0 else 0.0
    return float(1 / (1 + np.exp(-np.clip(model["slope"] * (margin + model["bias"]) + model["offset"], -30, 30))))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS) -> dict:
    """Fit on about ``rows`` labelled documents outside the held-out part; only indicator slots reach the driver."""
    small_batches(docs.sparkSession)
    usable = labels.where(F.col("quality").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    n = usable.count()
    pick = F.pmod(F.xxhash64("doc_id", F.lit("quality")), F.lit(1 << 30)) < int(min(1.0, rows / max(1, n)) * (1 << 30))
    chosen = F.broadcast(usable.where(pick))  # about `rows` rows at any input size
    sample = docs.select("doc_id", "text").join(chosen, "doc_id").select("doc_id", "quality", "text")

    def slots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mark = Indicators()
        for b in batches:
            found = [mark(t.as_py()).astype(np.uint16).tobytes() for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), b.column("quality").cast(pa.int32()), pa.array(found, pa.binary())], ["doc_id", "quality", "slots"])

    marked = sample.mapInArrow(slots, "doc_id long, quality int, slots binary").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.min("slots").alias("slots"))
    got = sorted((r["doc_id"], r["quality"], bytes(r["slots"])) for r in marked.where("doc_id is not null").collect())
    sets = [np.frombuffer(b, np.uint16).astype(np.int32) for _, _, b in got]
    return fit(sets, np.array([1.0 if q == 1 else -1.0 for _, q, _ in got]))


def scores(docs: DataFrame, model: dict, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, score and predicted of every document, from whole texts."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mark, model = Indicators(), shared.value
        for b in batches:
            s = np.array([apply(model, mark(t.as_py())) for t in b.column("text")], np.float64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "score", "predicted"])

    return docs.select("doc_id", "text").mapInArrow(score, f"doc_id {kind}, score double, predicted int")


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = train(docs, table(spark, sf_dir, "labels"))
    return scores(docs, model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
