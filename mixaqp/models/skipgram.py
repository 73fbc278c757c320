"""Skip-gram vectors of attribute values from weighted pairs.

Two backends. ``counts``: negative-sampling descent over distinct weighted pairs, the
work bounded by vocabularies and not by rows, one task for each target attribute.
``word2vec``: Spark's own Word2Vec on two-token sentences.
"""
from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SIZE, EPOCHS, NEGATIVES, RATE, SEED, PAIR_CAP = 20, 30, 5, 0.05, 42, 10_000_000


def descend(target: np.ndarray, context: np.ndarray, weight: np.ndarray, size: int, epochs: int = EPOCHS, negatives: int = NEGATIVES, rate: float = RATE, seed: int = SEED) -> np.ndarray:
    """Target vectors. An epoch draws as many pairs as there are, by their weights, so that a
    heavy pair is met as often as it occurs; negatives by context counts to the 3/4."""
    rng = np.random.default_rng(seed)
    nt, nc = int(target.max()) + 1, int(context.max()) + 1
    u, c = rng.normal(0, 0.1, (nt, size)), rng.normal(0, 0.1, (nc, size))
    share = np.bincount(context, weight, minlength=nc) ** 0.75
    share = np.cumsum(share / share.sum())
    often = np.cumsum(weight / weight.sum())
    gu, gc = np.full((nt, 1), 1e-8), np.full((nc, 1), 1e-8)
    for _ in range(epochs):
        # systematic draws: every pair within one of its expected number of times
        drawn = np.minimum(np.searchsorted(often, (np.arange(len(target)) + rng.random()) / len(target)), len(target) - 1)
        for part in np.array_split(rng.permutation(drawn), max(1, len(drawn) // 4096)):
            t, k = target[part], context[part]
            neg = np.minimum(np.searchsorted(share, rng.random((len(part), negatives))), nc - 1)
            ut, ck, cn = u[t], c[k], c[neg]
            pos = (1 - 1 / (1 + np.exp(-np.clip((ut * ck).sum(1), -30, 30))))
            off = -1 / (1 + np.exp(-np.clip(np.einsum("ij,ikj->ik", ut, cn), -30, 30)))
            du = pos[:, None] * ck + np.einsum("ik,ikj->ij", off, cn)
            step_u, step_c = np.zeros_like(u), np.zeros_like(c)
            np.add.at(step_u, t, du)
            np.add.at(step_c, k, pos[:, None] * ut)
            np.add.at(step_c, neg.ravel(), (off[:, :, None] * ut[:, None, :]).reshape(-1, size))
            gu += (step_u**2).mean(1, keepdims=True)
            gc += (step_c**2).mean(1, keepdims=True)
            u += rate * step_u / np.sqrt(gu) * 2
            c += rate * step_c / np.sqrt(gc) * 2
    return u


def fit_skipgram(pairs: DataFrame, size: int = SIZE, epochs: int = EPOCHS, seed: int = SEED) -> DataFrame:
    """(attr, value, vec) from (target, context, weight); one task for each target attribute.
    ``fits_one_task`` tells whether that does."""
    def fit(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["target", "context"])
        tokens, t = np.unique(frame["target"].to_numpy(str), return_inverse=True)
        _, c = np.unique(frame["context"].to_numpy(str), return_inverse=True)
        u = descend(t, c, frame["weight"].to_numpy(float), size, epochs, seed=seed)
        attr = frame["attr"].iloc[0]
        return pd.DataFrame({"attr": attr, "value": [x[len(attr) + 1 :] for x in tokens], "vec": list(u)})

    return pairs.groupBy("attr").applyInPandas(fit, "attr string, value string, vec array<double>")


def fits_one_task(pairs: DataFrame) -> bool:
    """No attribute has over ``PAIR_CAP`` distinct pairs; beyond, Word2Vec shards them."""
    return (pairs.groupBy("attr").count().agg(F.max("count")).first()[0] or 0) <= PAIR_CAP


def with_attr(pairs: DataFrame, columns: list[str]) -> DataFrame:
    """Pairs with the attribute their target belongs to; longer names first."""
    attr = F.coalesce(*[F.when(F.startswith("target", F.lit(c + "_")), F.lit(c)) for c in sorted(columns, key=len, reverse=True)])
    return pairs.withColumn("attr", attr)


def fit_word2vec(pairs: DataFrame, columns: list[str], size: int = SIZE, seed: int = SEED, per_pair: int = 8) -> DataFrame:
    """The same dictionary by Spark's Word2Vec; a pair's sentence repeats with its weight,
    in steps of a share of the mean, at most ``per_pair`` times."""
    from pyspark.ml.feature import Word2Vec

    parts = max(1, min(64, pairs.count() // 1_000_000))
    mean = pairs.agg(F.avg("weight").alias("mean"))
    times = F.least(F.lit(per_pair), F.greatest(F.lit(1), F.round(F.col("weight") / F.col("mean") * 2))).cast("int")
    sentences = pairs.crossJoin(F.broadcast(mean)).select(F.explode(F.array_repeat(F.array("target", "context"), times)).alias("s"))
    model = Word2Vec(vectorSize=size, minCount=1, windowSize=1, numPartitions=parts, seed=seed, inputCol="s", outputCol="v").fit(sentences)
    from pyspark.ml.functions import vector_to_array

    got = model.getVectors().select(F.col("word").alias("target"), vector_to_array("vector").alias("vec"))
    named = with_attr(got, columns).where(F.col("attr").isNotNull())
    return named.select("attr", F.substring("target", F.length("attr") + 2, F.lit(1 << 30)).alias("value"), "vec")
