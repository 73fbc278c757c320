"""Quality by ordinal cumulative-link regression on hashed text.

P(grade <= k) = sigmoid(threshold[k] - w.x): one weight vector for all grades and
ordered thresholds. A text's features are its blank-separated tokens, each hashed
twice: its letters in lower case, and its shape (upper, lower, digit and other
runs), both of the whole token; x is their mean. The model is fitted on a bounded sample
of graded texts by full-batch Adam, then gives each text its expected grade and the
probability of reaching the grade to keep.

The sample: at most ``SAMPLE`` texts by the hash of their id and, in that order, no more
than ``FEATURES`` hashed features, since those come to the driver. Scores are for whole texts.

The grades of the given labels are 0 (quality 0), 1 (quality 1 and toxic) and 2
(quality 1 and not toxic); a null label of either kind leaves the row out. Of several labels
of one id the best grade counts, of several texts the least.

Null and blank texts have no feature: x = 0 and only the thresholds speak. Without
grades below and above each threshold (an empty table of labels or documents among that)
nothing is learnt: the model is None, the expected grade and tail probability are null and
everything is kept. A tail probability that equals the least one is kept. Rows repeat as
they come; extra columns are ignored by ``grade_documents`` and kept by ``keep_good``; an
empty table gives an empty result.
"""
from __future__ import annotations

import re
import uuid
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import CACHED_CHARS, bounded, cut_lineage, labelled_texts, table, worker_cache

BUCKETS, SAMPLE, FEATURES, ROUNDS, RATE, RIDGE = 1 << 18, 6000, 20_000_000, 150, 0.3, 1e-7
CACHE_TOKENS = 200_000
SCHEMA = "doc_id long, expected_grade double, tail_probability double, keep boolean"
SHAPES = ((re.compile(r"[^\W\d_]+"), lambda m: "A" if len(m[0]) > 1 and m[0].isupper() else "a"), (re.compile(r"\d+"), "9"), (re.compile(r"([^\w\s])\1+"), r"\1+"))


def graded(quality: str = "quality", toxic: str = "toxic") -> Column:
    q, t = F.col(quality), F.col(toxic)
    return F.when(q.isNull() | t.isNull(), None).when(q <= 0, 0).when(t > 0, 1).otherwise(2)


def token_buckets(token: str) -> tuple[int, int]:
    shape = token
    for pattern, mark in SHAPES:
        shape = pattern.sub(mark, shape)
    word = "".join(c for c in token.lower() if c.isalnum())
    return zlib.crc32(b"w" + word.encode()) % BUCKETS, zlib.crc32(b"s" + shape.encode()) % BUCKETS


def remembered(tokens: set[str], cache: dict, value) -> dict:
    """Puts the values of new tokens into the cache; those of long ones are handed back."""
    long = {}
    for t in tokens:
        if t not in cache:
            (cache if len(t) <= CACHED_CHARS else long)[t] = value(t)
    return long


def features(text: str | None, cache: dict) -> tuple[np.ndarray, np.ndarray]:
    """Buckets and mean counts of a text."""
    tokens = (text or "").split()
    long = remembered(set(tokens), cache, token_buckets)
    idx = np.array([b for t in tokens for b in (cache[t] if t in cache else long[t])], dtype=np.int64)
    where, n = np.unique(idx, return_counts=True)
    return where, n / max(1, len(tokens))


class Ordinal:
    """Weights and ordered thresholds."""

    def __init__(self, weights: np.ndarray, thresholds: np.ndarray):
        self.weights, self.thresholds = weights, thresholds

    def tails(self, z: np.ndarray) -> np.ndarray:
        """P(grade > k) for every threshold k, given z = w.x."""
        return 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - np.asarray(z)[:, None], -500, 500)))


def fit_ordinal(rows: list[np.ndarray], values: list[np.ndarray], grades: np.ndarray, buckets: int = BUCKETS, rounds: int = ROUNDS, rate: float = RATE) -> Ordinal | None:
    """Maximum likelihood by full-batch Adam; None unless at least two grades occur."""
    top = int(grades.max()) if grades.size else 0
    if np.unique(grades).size < 2:
        return None
    idx, val = np.concatenate(rows), np.concatenate(values)
    doc = np.repeat(np.arange(len(rows)), [r.size for r in rows])
    w = np.zeros(buckets)
    share = np.array([np.clip((grades > k).mean(), 0.01, 0.99) for k in range(top)])
    cut = np.log(1 / share - 1)
    # ordered by construction: the first threshold and the logs of the steps
    free = np.r_[cut[:1], np.log(np.maximum(np.diff(cut), 0.05))]
    moment, square = [np.zeros_like(w), np.zeros_like(free)], [np.zeros_like(w), np.zeros_like(free)]
    for t in range(1, rounds + 1):
        z = np.bincount(doc, val * w[idx], minlength=len(rows))
        theta = np.cumsum(np.r_[free[:1], np.exp(free[1:])])
        at_most = 1 / (1 + np.exp(-np.clip(theta[None, :] - z[:, None], -30, 30)))
        full = np.c_[np.zeros(z.size), at_most, np.ones(z.size)]
        slope = np.c_[np.zeros(z.size), at_most * (1 - at_most), np.zeros(z.size)]
        r = np.arange(z.size)
        p = np.maximum(full[r, grades + 1] - full[r, grades], 1e-12)
        up, down = slope[r, grades + 1] / p, slope[r, grades] / p
        dz = (up - down) / z.size  # derivative of the mean loss by z
        gw = np.bincount(idx, val * dz[doc], minlength=buckets) + RIDGE * w
        by_theta = np.zeros((z.size, top + 2))
        by_theta[r, grades + 1] -= up
        by_theta[r, grades] += down
        gt = by_theta[:, 1:-1].sum(axis=0) / z.size
        later = np.cumsum(gt[::-1])[::-1]
        gf = np.r_[later[:1], later[1:] * np.exp(free[1:])]
        for k, (x, g, lr) in enumerate(((w, gw, rate), (free, gf, rate / 10))):
            moment[k] = 0.9 * moment[k] + 0.1 * g
            square[k] = 0.999 * square[k] + 0.001 * g * g
            x -= lr * (moment[k] / (1 - 0.9**t)) / (np.sqrt(square[k] / (1 - 0.999**t)) + 1e-10)
    return Ordinal(w, np.cumsum(np.r_[free[:1], np.exp(free[1:])]))


def fit_quality(docs: DataFrame, labels: DataFrame, grade: Column | None = None, bound: int = SAMPLE, most: int = FEATURES) -> Ordinal | None:
    """The model from at most ``bound`` graded texts outside the held-out fold with at most
    ``most`` features."""
    sample = labelled_texts(docs, labels, graded() if grade is None else grade, bound)

    def hashed(batches):
        cache: dict = {}
        for frame in batches:
            bounded(cache, CACHE_TOKENS)
            both = [features(t, cache) for t in frame["text"]]
            yield pd.DataFrame({"h": frame["h"], "y": frame["y"].astype("int32"), "idx": [b[0].astype("int32") for b in both], "val": [b[1].astype("float32") for b in both]})

    h = F.xxhash64(F.lit("sample"), "doc_id").alias("h")
    held = cut_lineage(sample.select(h, "text", "y").mapInPandas(hashed, "h long, y int, idx array<int>, val array<float>"))
    total, last = 0, None
    for row in held.select("h", F.size("idx").alias("n")).orderBy("h").collect():  # at most ``bound`` rows
        total += row["n"]
        if total > most and last is not None:
            break
        last = row["h"]
    got = held.where(F.col("h") <= F.lit(last)).orderBy("h").drop("h").toPandas()  # at most ``most`` features, or one text
    if not len(got):
        return None
    return fit_ordinal([np.asarray(x, dtype=np.int64) for x in got["idx"]], [np.asarray(x, dtype=float) for x in got["val"]], got["y"].to_numpy(np.int64))


class Grader:
    """Scores texts by the mean weight of their tokens; remembers tokens within a bound."""

    def __init__(self, model: Ordinal):
        self.model, self.cache = model, {}

    def z(self, text: str | None) -> float:
        tokens = (text or "").split()
        if not tokens:
            return 0.0
        bounded(self.cache, CACHE_TOKENS)
        long = remembered(set(tokens), self.cache, self.weight)
        get = self.cache.__getitem__ if not long else lambda t: long[t] if t in long else self.cache[t]
        return sum(map(get, tokens)) / len(tokens)

    def weight(self, token: str) -> float:
        a, b = token_buckets(token)
        return float(self.model.weights[a] + self.model.weights[b])


def grade_documents(docs: DataFrame, model: Ordinal | None, keep_from: int = 1, least: float = 0.5, step: int = 512) -> DataFrame:
    """doc_id, expected grade, P(grade >= keep_from) and whether that reaches ``least``."""
    sent = docs.sparkSession.sparkContext.broadcast(model and (model.weights, model.thresholds))

    def run(batches):
        model = sent.value and Ordinal(*sent.value)
        grader = model and Grader(model)
        for batch in batches:
            for lo in range(0, batch.num_rows, step):
                part = batch.slice(lo, step)
                if model:
                    tails = model.tails(np.array([grader.z(t) for t in part.column(1).to_pylist()]))
                    tail = tails[:, min(keep_from, tails.shape[1]) - 1]
                    cols = [pa.array(tails.sum(axis=1)), pa.array(tail), pa.array(tail >= least)]
                else:
                    cols = [pa.nulls(part.num_rows, pa.float64())] * 2 + [pa.array([True] * part.num_rows)]
                yield pa.RecordBatch.from_arrays([part.column(0), *cols], names=["doc_id", "expected_grade", "tail_probability", "keep"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, SCHEMA)


def keep_good(docs: DataFrame, model: Ordinal | None, keep_from: int = 1, least: float = 0.5) -> DataFrame:
    """The rows of ``docs``, all columns, that reach the grade with that probability."""
    if model is None:
        return docs
    sent = docs.sparkSession.sparkContext.broadcast((model.weights, model.thresholds))

    version = uuid.uuid4().hex

    @F.pandas_udf("boolean")
    def good(text: pd.Series) -> pd.Series:
        model = Ordinal(*sent.value)
        grader = worker_cache("grader", lambda: Grader(model), version)
        tails = model.tails(np.array([grader.z(t) for t in text], dtype=float))
        return pd.Series(tails[:, min(keep_from, tails.shape[1]) - 1] >= least)

    return docs.where(good(F.col("text").cast("string")))


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return grade_documents(docs, fit_quality(docs, table(spark, sf_dir, "labels")))
