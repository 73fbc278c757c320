"""Python functions for SQL where a user wants them; the engine's own paths are native."""
from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


@F.pandas_udf(DoubleType())
def norm_cdf_udf(x: pd.Series, mu: pd.Series, sigma: pd.Series) -> pd.Series:
    z = (x - mu) / (sigma * math.sqrt(2))
    return 0.5 * (1 + pd.Series([math.erf(v) if v == v else float("nan") for v in z]))


@F.pandas_udf(DoubleType())
def mixture_cdf_udf(x: pd.Series, w: pd.Series, mu: pd.Series, sigma: pd.Series) -> pd.Series:
    def one(v, a, m, s):
        return float(sum(p * 0.5 * (1 + math.erf((v - c) / (d * math.sqrt(2)))) for p, c, d in zip(a, m, s)))

    return pd.Series([one(*t) for t in zip(x, w, mu, sigma)])


@F.pandas_udf(DoubleType())
def weighted_mean_udf(v: pd.Series, w: pd.Series) -> float:
    total = float(w.sum())
    return float((v * w).sum() / total) if total else float("nan")


def register_udtf(spark: SparkSession) -> None:
    """representative_points(lo, hi, points, rule) for LATERAL joins."""
    @F.udtf(returnType="x double, wt double")
    class RepresentativePoints:
        def eval(self, lo: float, hi: float, points: int, rule: str):
            if hi < lo:
                return
            if rule == "gauss_legendre":
                x, w = np.polynomial.legendre.leggauss(points)
                rows = zip((lo + hi) / 2 + (hi - lo) / 2 * x, (hi - lo) / 2 * w)
            else:
                h = (hi - lo) / (points - 1)
                inner = (lambda i: 4 * h / 3 if i % 2 else 2 * h / 3) if rule == "simpson" else (lambda i: h)
                end = h / 3 if rule == "simpson" else h / 2
                rows = ((lo + i * h, end if i in (0, points - 1) else inner(i)) for i in range(points))
            for a, b in rows:
                yield float(a), float(b)

    spark.udtf.register("representative_points", RepresentativePoints)
