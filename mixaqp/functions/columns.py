"""Column expressions that stay in the JVM: offsets, the normal law and mixtures.

A mixture is a struct-free triple of arrays (w, mu, sigma). Spark has no error
function, so the normal distribution function uses the classical five-term rational
approximation (error below 1.5e-7); its constants are shared with the SQL oracles.
"""
from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

# The rational approximation of the error function.
ERF_P = 0.3275911
ERF_A = (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429)
SQRT_2PI = math.sqrt(2 * math.pi)


def day_offset(ts: Column, base: str) -> Column:
    return F.datediff(F.to_date(ts), F.lit(base).cast("date")).cast("bigint")


def hour_offset(ts: Column, base: str) -> Column:
    return F.timestamp_diff("MICROSECOND", F.lit(base).cast("timestamp_ntz"), ts) / 3.6e9


def erf(z: Column) -> Column:
    t = 1.0 / (1.0 + ERF_P * F.abs(z))
    poly = F.lit(0.0)
    for a in reversed(ERF_A):
        poly = (poly + a) * t
    return F.signum(z) * (1.0 - poly * F.exp(-z * z))


def norm_pdf(x: Column, mu: Column, sigma: Column) -> Column:
    z = (x - mu) / sigma
    return F.exp(-z * z / 2.0) / (sigma * SQRT_2PI)


def norm_cdf(x: Column, mu: Column, sigma: Column) -> Column:
    return 0.5 * (1.0 + erf((x - mu) / (sigma * math.sqrt(2.0))))


def mixture_sum(w: Column, mu: Column, sigma: Column, term) -> Column:
    """Sum over components of w * term(mu, sigma)."""
    parts = F.zip_with(mu, sigma, lambda m, s: term(m, s))
    return F.aggregate(F.zip_with(w, parts, lambda a, b: a * b), F.lit(0.0), lambda a, x: a + x)


def mixture_pdf(x: Column, w: Column, mu: Column, sigma: Column) -> Column:
    return mixture_sum(w, mu, sigma, lambda m, s: norm_pdf(x, m, s))


def mixture_cdf(x: Column, w: Column, mu: Column, sigma: Column) -> Column:
    return mixture_sum(w, mu, sigma, lambda m, s: norm_cdf(x, m, s))


def mixture_mean(w: Column, mu: Column) -> Column:
    return F.aggregate(F.zip_with(w, mu, lambda a, b: a * b), F.lit(0.0), lambda a, x: a + x)


def mixture_var(w: Column, mu: Column, sigma: Column) -> Column:
    """Variance within components plus variance of their means."""
    mean = mixture_mean(w, mu)
    return mixture_sum(w, mu, sigma, lambda m, s: s * s + (m - mean) * (m - mean))


def mixture_between(lo: Column, hi: Column, w: Column, mu: Column, sigma: Column) -> Column:
    """Mass in [lo, hi]; 0 where the bounds cross."""
    return F.when(hi < lo, 0.0).otherwise(mixture_sum(w, mu, sigma, lambda m, s: norm_cdf(hi, m, s) - norm_cdf(lo, m, s)))


def mixture_first_moment(lo: Column, hi: Column, w: Column, mu: Column, sigma: Column) -> Column:
    """Integral of x times the density over [lo, hi]."""
    def term(m, s):
        return m * (norm_cdf(hi, m, s) - norm_cdf(lo, m, s)) - s * s * (norm_pdf(hi, m, s) - norm_pdf(lo, m, s))

    return F.when(hi < lo, 0.0).otherwise(mixture_sum(w, mu, sigma, term))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column, b: Column) -> Column:
    return dot(a, b) / F.nullif(F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)), F.lit(0.0))


def log_sum_exp(a: Column) -> Column:
    top = F.array_max(a)
    return top + F.ln(F.aggregate(a, F.lit(0.0), lambda s, x: s + F.exp(x - top)))


# --- the same expressions as SQL text, for the oracles -----------------------


def sql_cdf(x: str, mu: str, sigma: str) -> str:
    z = f"(({x}) - ({mu})) / (({sigma}) * sqrt(2.0))"
    t = f"(1.0 / (1.0 + {ERF_P} * abs({z})))"
    poly = "0.0"
    for a in reversed(ERF_A):
        poly = f"(({poly}) + ({a})) * {t}"
    return f"(0.5 * (1.0 + sign({z}) * (1.0 - {poly} * exp(-({z}) * ({z})))))"


def sql_pdf(x: str, mu: str, sigma: str) -> str:
    z = f"((({x}) - ({mu})) / ({sigma}))"
    return f"(exp(-{z} * {z} / 2.0) / (({sigma}) * {SQRT_2PI!r}))"
