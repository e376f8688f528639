"""Quality classifier: naive-Bayes-scaled n-gram indicators under a linear support vector machine.

Indicators of byte n-grams are scaled by the log ratio of their class counts; a hinge-loss
model is fitted to them by dual coordinate descent; a logistic curve through the margins
of the fitting rows makes scores between 0 and 1.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridsqueeze.llm.common import clear_names, crc_mod, shelved, text_udf
from gridsqueeze.llm.textgrams import Grams, texts

BITS = 18
#: Labelled rows that the model is fitted to: all of them, or a seeded sample of this size.
MAX_FIT = 4_000
THRESHOLD = 0.7


@dataclass
class Model:
    weight: np.ndarray  # of an indicator: log-count ratio times support-vector weight
    bias: float
    slope: float
    shift: float

    def margin(self, found: np.ndarray) -> float:
        return float(self.weight[found].sum() / np.sqrt(max(1, len(found)))) + self.bias

    def score(self, found: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * self.margin(found) + self.shift, -35, 35))))


def log_count_ratio(rows: list[np.ndarray], good: np.ndarray, size: int, alpha: float = 1.0) -> np.ndarray:
    """log of (smoothed share of the gram among good rows' indicators / among bad rows')."""
    p, q = np.full(size, alpha), np.full(size, alpha)
    for x, y in zip(rows, good, strict=True):
        (p if y else q)[x] += 1
    return np.log((p / p.sum()) / (q / q.sum()))


def dual_descent(rows: list[np.ndarray], values: list[np.ndarray], y: np.ndarray, size: int, c: np.ndarray, rounds: int = 30, seed: int = 42, tol: float = 1e-3) -> tuple[np.ndarray, float]:
    """Weights and bias of the L1-loss support vector machine, by coordinate descent on its dual.

    c: upper bound of each row's dual variable. The bias is the weight of a constant feature.
    """
    w, b, a = np.zeros(size), 0.0, np.zeros(len(rows))
    norm = np.array([float(v @ v) + 1.0 for v in values])
    turn = np.random.default_rng(seed)
    for _ in range(rounds):
        worst = 0.0
        for i in turn.permutation(len(rows)):
            grad = y[i] * (float(w[rows[i]] @ values[i]) + b) - 1
            step = np.clip(a[i] - grad / norm[i], 0, c[i]) - a[i]
            if step:
                a[i] += step
                w[rows[i]] += step * y[i] * values[i]
                b += step * y[i]
                worst = max(worst, abs(step))
        if worst < tol:
            break
    return w, b


def fit_model(rows: list[np.ndarray], good: np.ndarray, bits: int = BITS, cost: float = 1.0) -> Model:
    """The model of labelled indicator sets. With one class only, or no row, every score is that class's smoothed share."""
    size, good = 1 << bits, np.asarray(good, bool)
    if good.all() or not good.any():
        share = (good.sum() + 1) / (len(good) + 2)
        return Model(np.zeros(size), 0.0, 0.0, float(np.log(share / (1 - share))))
    r = log_count_ratio(rows, good, size)
    values = [r[x] / np.sqrt(max(1, len(x))) for x in rows]
    y = np.where(good, 1.0, -1.0)
    c = cost * np.where(good, len(good) / (2 * good.sum()), len(good) / (2 * (~good).sum()))
    w, b = dual_descent(rows, values, y, size, c)
    model = Model(r * w, b, 1.0, 0.0)
    m = np.array([model.margin(x) for x in rows])
    t = np.where(good, (good.sum() + 1) / (good.sum() + 2), 1 / ((~good).sum() + 2))
    slope, shift = 1.0, 0.0
    for _ in range(100):  # Newton steps for the logistic curve
        p = 1 / (1 + np.exp(-np.clip(slope * m + shift, -35, 35)))
        g = np.array([((p - t) * m).sum() + 1e-3 * slope, (p - t).sum()])
        v = p * (1 - p) + 1e-9
        h = np.array([[(v * m * m).sum() + 1e-3, (v * m).sum()], [(v * m).sum(), v.sum() + 1e-6]])
        d = np.linalg.solve(h, g)
        d *= min(1.0, 2 / max(1e-12, np.abs(d).max()))
        slope, shift = slope - d[0], shift - d[1]
        if np.abs(d).max() < 1e-6:
            break
    model.slope, model.shift = float(max(slope, 1e-3)), float(shift)
    return model


def labelled(docs: DataFrame, labels: DataFrame, label: str, may_learn, limit: int, seed: int) -> tuple[list[np.ndarray], np.ndarray]:
    """Indicator sets and 0/1 labels of at most about `limit` learnable rows, picked by a seeded hash of doc_id.

    Labels that are null or have no doc_id are passed over; of a doc_id with several labels
    the largest counts. Only the picked labels, bounded by `limit`, are broadcast.
    """
    known = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & may_learn).groupBy(F.col("doc_id").alias("l_id")).agg(F.max(F.col(label).cast("int")).alias("y"))
    n = known.count()
    if n > limit:
        known = known.where(F.pmod(F.xxhash64(F.lit(seed), "l_id"), F.lit(1 << 30)) < int((1 << 30) * limit / n))
    picked = docs.select(F.col("doc_id"), F.col("text")).join(F.broadcast(known), F.col("doc_id") == F.col("l_id")).select("doc_id", "text", "y")

    def grams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        maker = Grams(bits=BITS)
        for b in batches:
            found = [maker.indicators(t).astype(np.int32).tobytes() for t in texts(b.column("text"))]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(found, pa.binary()), b.column("y")], ["doc_id", "found", "y"])

    rows = sorted(picked.mapInArrow(grams, "doc_id long, found binary, y int").collect(), key=lambda r: (r["doc_id"], r["found"]))
    return [np.frombuffer(r["found"], np.int32) for r in rows], np.array([r["y"] > 0 for r in rows], bool)


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", limit: int = MAX_FIT, seed: int = 42) -> Model:
    """The model fitted to labelled rows whose crc32(doc_id) mod 4 is not 2."""
    docs, labels = clear_names(docs, "doc_id", "text"), clear_names(labels, "doc_id", label)
    return fit_model(*labelled(docs, labels, label, crc_mod(F.col("doc_id"), 4) != 2, limit, seed))


def score_of(df: DataFrame, model: Model) -> Column:
    """The score of df's column text, read whole. Null and empty texts have no grams and get the score of the bias."""
    weight, rest = model.weight.astype(np.float32), (model.bias, model.slope, model.shift)
    shared = df.sparkSession.sparkContext.broadcast(weight)

    def make():
        own, maker = Model(shared.value, *rest), Grams(bits=BITS)
        return lambda column: pa.array([own.score(maker.indicators(t)) for t in texts(column)], pa.float64())

    return text_udf(make, "double")(F.col("text").cast("string"))


def accepted(df: DataFrame, model: Model, least: float = THRESHOLD) -> DataFrame:
    """The rows of df that score at least so much; its columns, whatever they are called, stay."""
    inner, back = shelved(df, "text")
    return back(inner.withColumn("gsq_score", score_of(inner, model)).where(F.col("gsq_score") >= least))


def classify(docs: DataFrame, labels: DataFrame, limit: int = MAX_FIT) -> DataFrame:
    """Rows (doc_id, held_out, score, predicted) for every row of docs, which needs doc_id and text.

    Labels need doc_id and quality. A null doc_id is not held out and never learnt from; repeated
    rows are each scored; an empty table gives no rows; extra columns of both are ignored.
    """
    docs = clear_names(docs, "doc_id", "text")
    model = train(docs, labels, limit=limit)
    held = F.coalesce(crc_mod(F.col("doc_id"), 4) == 2, F.lit(False))
    out = docs.withColumn("score", score_of(docs, model))
    return out.select("doc_id", held.alias("held_out"), "score", F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).alias("predicted"))
