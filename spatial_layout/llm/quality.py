"""Quality classifier: n-gram indicators scaled by class log-count ratios, linear hinge loss by dual coordinate descent.

Features of a text are the distinct words and punctuation runs, their pairs, and triples of their
shapes, hashed to FEATURES places. The model is fitted on at most TRAIN_ROWS labelled documents in
hash order of their ids, and on at most TRAIN_FEATURES features of them together (documented bounds);
four fifths give ratios and weights, the rest turns margins into probabilities. Every document is
scored on its whole text.

Defined cases: a null or empty text has no features and gets the score of the intercept; labels
that are null or not 0 / 1 are ignored, of several labels of a document the largest holds; without
labels of both classes every score is the smoothed share of class 1; rows with a null doc_id are
scored and count as not held out; repeated rows return as often as they come, of rows that share an
id the fit takes one; columns named quality_score or quality_label are replaced by scored().
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, StructType

from .common import MIX, cut, handed_out, mixed, sliced

FEATURES = 1 << 18
TRAIN_ROWS, TRAIN_FEATURES = 6000, 30_000_000
TOKEN = re.compile(r"\w+|[^\w\s]+")


class Tokens(dict):
    """token -> its hash and its shape (case, digits, punctuation, length up to 3)."""

    def __missing__(self, token):
        if len(self) > 200_000:
            self.clear()
        kind = "d" if token.isdigit() else "U" if token.isupper() else "l" if token.islower() else "T" if token.istitle() else "p" if not token[0].isalnum() else "m"
        value = self[token] = xxhash.xxh3_64_intdigest(token), xxhash.xxh3_64_intdigest(kind + (token[0] if kind == "p" else "") + str(min(len(token), 3)))
        return value


def features(text: str | None, known: Tokens) -> np.ndarray:
    """Sorted distinct feature numbers of a text."""
    found = [known[t] for t in TOKEN.findall(text)] if text else []
    if not found:
        return np.zeros(0, np.int32)
    h, shape = np.array(found, np.uint64).T
    parts = [mixed(h), mixed(h[:-1] * MIX + h[1:]), mixed((shape[:-2] * MIX + shape[1:-1]) * MIX + shape[2:])]
    return np.unique((np.concatenate(parts) & np.uint64(FEATURES - 1)).astype(np.int32))


def log_count_ratios(rows: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    of = [np.bincount(np.concatenate([x for x, c in zip(rows, y, strict=True) if c == v] or [np.zeros(0, np.int32)]), minlength=FEATURES) + 1.0 for v in (1, 0)]
    return np.log(of[0] / of[0].sum()) - np.log(of[1] / of[1].sum())


def dual_coordinate_descent(rows: list[np.ndarray], values: list[np.ndarray], y: np.ndarray, cost: float = 1.0, rounds: int = 12, seed: int = 42) -> tuple[np.ndarray, float]:
    """Weights and intercept of min (w'w + b b) / 2 + cost * sum of hinge losses (y is -1 or 1)."""
    w, bias, alpha = np.zeros(FEATURES), 0.0, np.zeros(len(rows))
    square = np.array([v @ v for v in values]) + 1.0
    order = np.random.default_rng(seed)
    for _ in range(rounds):
        largest = 0.0
        for i in order.permutation(len(rows)):
            gradient = y[i] * (w[rows[i]] @ values[i] + bias) - 1
            new = min(max(alpha[i] - gradient / square[i], 0.0), cost)
            if step := (new - alpha[i]) * y[i]:
                w[rows[i]] += step * values[i]
                bias += step
                largest = max(largest, abs(step))
            alpha[i] = new
        if largest < 1e-3:
            break
    return w, bias


def platt(margin: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """a, b of the logistic of a * margin + b, by Newton steps with smoothed targets."""
    n1 = (y > 0).sum()
    target = np.where(y > 0, (n1 + 1) / (n1 + 2), 1 / (len(y) - n1 + 2))
    x, v = np.stack([margin, np.ones(len(margin))], 1), np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ v, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p) + 1e-9)[:, None]).T @ x + 1e-6 * np.eye(2), x.T @ (p - target))
        v = v - np.clip(step, -2, 2)
        if abs(step).max() < 1e-8:
            break
    return float(v[0]), float(v[1])


class Model:
    """Scores feature rows; beta mixes the weights with their mean size."""

    def __init__(self, rows: list[np.ndarray], quality: np.ndarray, beta: float = 0.5):
        self.constant = None
        fifth = np.arange(len(rows)) % 5 == 4
        if len(rows) < 10 or min((quality[fifth] == v).sum() + (quality[~fifth] == v).sum() for v in (0, 1)) == 0:
            self.constant = float(((quality == 1).sum() + 1) / (len(rows) + 2))
            return
        y = np.where(quality == 1, 1.0, -1.0)
        fit = np.flatnonzero(~fifth)
        ratio = log_count_ratios([rows[i] for i in fit], quality[fit])
        self.square = (ratio * ratio).astype(np.float32)
        values = [ratio[rows[i]] / max(np.sqrt((ratio[rows[i]] ** 2).sum()), 1e-9) for i in fit]
        w, self.bias = dual_coordinate_descent([rows[i] for i in fit], values, y[fit])
        w = beta * w + (1 - beta) * np.abs(w[w != 0]).mean() * np.ones(FEATURES) if (w != 0).any() else w
        self.weight = (w * ratio).astype(np.float32)
        held = np.flatnonzero(fifth)
        self.a, self.b = platt(np.array([self.margin(rows[i]) for i in held]), y[held]) if len(set(y[held])) == 2 else (1.0, 0.0)

    def margin(self, row: np.ndarray) -> float:
        return float(self.weight[row].sum(dtype=np.float64) / max(np.sqrt(self.square[row].sum(dtype=np.float64)), 1e-9)) + self.bias

    def score(self, row: np.ndarray) -> float:
        if self.constant is not None:
            return self.constant
        return float(1 / (1 + np.exp(-np.clip(self.a * self.margin(row) + self.b, -30, 30))))


def is_held_out(doc_id):
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> Model:
    """Model from at most train_rows labelled documents that aren't held out."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).where("doc_id is not null and quality in (0, 1)")
    known = known.where(~is_held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    known = known.join(docs.select(F.col("doc_id").cast("long").alias("doc_id")).distinct(), "doc_id", "left_semi")
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(train_rows)
    text = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    text = text.join(F.broadcast(known), "doc_id")  # at most train_rows rows

    def counted(batches):
        held = Tokens()
        for batch in sliced(batches):
            rows = [features(t, held).tobytes() for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(rows, pa.binary())], ["doc_id", "quality", "row"])

    got = text.select("doc_id", "quality", "text").mapInArrow(counted, "doc_id long, quality int, row binary")
    got = cut(got.groupBy("doc_id").agg(F.min("quality").alias("quality"), F.min("row").alias("row")), "features")
    # ids and sizes of at most train_rows rows, in order, as far as the features go
    upto = got.select("doc_id", F.sum(F.octet_length("row") / 4).over(Window.orderBy(F.xxhash64("doc_id"), "doc_id")).alias("upto"))
    got = got.join(F.broadcast(upto.where(F.col("upto") <= TRAIN_FEATURES).select("doc_id")), "doc_id").toPandas()
    got["order"] = [xxhash.xxh3_64_intdigest(str(d)) for d in got.doc_id]
    got = got.sort_values(["order", "row"])
    return Model([np.frombuffer(r, np.int32) for r in got.row], got.quality.to_numpy())


def scored(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """All columns of docs, and quality_score double, quality_label int."""
    docs = docs.drop("quality_score", "quality_label")
    held = handed_out(docs.sparkSession, model)
    at = docs.columns.index("text")

    def run(batches):
        known, model = Tokens(), held()
        for batch in sliced(batches):
            score = [model.score(features(t, known)) for t in batch.column(at).cast(pa.string()).to_pylist()]
            label = [int(s >= threshold) for s in score]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score, pa.float64()), pa.array(label, pa.int32())], [*batch.schema.names, "quality_score", "quality_label"])

    return docs.mapInArrow(run, StructType([*docs.schema.fields]).add("quality_score", DoubleType()).add("quality_label", IntegerType()))


def accepted(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """The rows of docs whose text scores threshold or more, with docs' own columns whatever their names."""
    held = handed_out(docs.sparkSession, model)
    at = docs.columns.index("text")

    def run(batches):
        known, model = Tokens(), held()
        for batch in sliced(batches):
            keep = [model.score(features(t, known)) >= threshold for t in batch.column(at).cast(pa.string()).to_pylist()]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    slim = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    done = scored(slim, fit(docs, labels))
    return done.select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), F.col("quality_score").alias("score"), F.col("quality_label").alias("predicted"))
