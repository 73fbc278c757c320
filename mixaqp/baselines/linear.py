"""The saturated one-component case: a Gaussian of x and a line of y on x per key.

Both are closed-form aggregates, and so are COUNT, SUM and AVG: an end-to-end learned
answer that stays in Column expressions.
"""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import norm_cdf, norm_pdf


def fit_gauss(sample: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """(keys..., n, mu, sigma): the minimiser of the likelihood loss with one component."""
    return sample.groupBy(*keys).agg(F.count("x").cast("double").alias("n"), F.avg("x").alias("mu"), F.stddev_pop("x").alias("sigma"))


def fit_line(sample: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """(keys..., r0, r1) by least squares; a constant x gives the mean."""
    both = sample.where("x IS NOT NULL AND y IS NOT NULL")
    got = both.groupBy(*keys).agg(F.regr_slope("y", "x").alias("r1"), F.avg("x").alias("mx"), F.avg("y").alias("my"))
    slope = F.coalesce(F.col("r1"), F.lit(0.0))
    return got.select(*keys, (F.col("my") - slope * F.col("mx")).alias("r0"), slope.alias("r1"))


def gauss_line_answer(gauss: DataFrame, line: DataFrame, keys: tuple[str, ...], lo: float, hi: float, scale: float = 1.0) -> DataFrame:
    """(keys..., cnt, total, mean) over [lo, hi]."""
    df = gauss.join(line, list(keys)) if keys else gauss.crossJoin(line)
    mu, s = F.col("mu"), F.col("sigma")
    a, b = F.lit(float(lo)), F.lit(float(hi))
    mass = norm_cdf(b, mu, s) - norm_cdf(a, mu, s)
    first = mu * mass - s * s * (norm_pdf(b, mu, s) - norm_pdf(a, mu, s))
    n = F.col("n") * scale
    total = n * (F.col("r0") * mass + F.col("r1") * first)
    return df.select(*keys, (n * mass).alias("cnt"), total.alias("total"), (total / F.nullif(n * mass, F.lit(0.0))).alias("mean"))
