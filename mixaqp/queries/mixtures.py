"""Literal mixtures, quadrature, and the closed-form one-component models."""
from __future__ import annotations

from pyspark.sql import functions as F

from ..baselines import linear as L
from ..baselines.exact import exact_answer
from ..functions import columns as C
from ..measures import errors as M
from ..models.quadrature import nodes
from ..plans.engine import AqpQuery
from ..plans.template import TEMPLATES
from ..sources.tables import table, view
from .base import frame, frame_sql, query, rounded

# Three mixtures with one, two and three components, and their frequencies.
MIXTURES = (
    ("a", 100.0, [1.0], [10.0], [2.0]),
    ("b", 250.0, [0.25, 0.75], [5.0, 15.0], [1.0, 3.0]),
    ("c", 50.0, [0.2, 0.3, 0.5], [2.0, 8.0, 20.0], [0.5, 2.0, 4.0]),
)
POINTS_AT = (-1.0, 4.0, 9.5, 16.0, 25.0)
LO, HI, POINTS = 4.0, 16.0, 129
R0, R1 = 3.0, 0.5  # a straight regression, so that SUM has a closed form

_ROWS = ", ".join(f"('{g}', {n}, {w}, {m}, {s})" for g, n, w, m, s in MIXTURES)
_M = f"(SELECT * FROM (VALUES {_ROWS}) v(g, n, w, mu, sigma))"
# one row a component
_C = f"(SELECT g, CAST(n AS DOUBLE) AS n, CAST(unnest(w) AS DOUBLE) AS w, CAST(unnest(mu) AS DOUBLE) AS mu, CAST(unnest(sigma) AS DOUBLE) AS sigma FROM {_M} m)"
_X = "(SELECT CAST(x AS DOUBLE) AS x FROM (VALUES " + ", ".join(f"({x})" for x in POINTS_AT) + ") p(x))"


def mixtures(spark):
    return spark.createDataFrame(list(MIXTURES), "g string, n double, w array<double>, mu array<double>, sigma array<double>")


# Mixtures of quantities: a component a bin of ten, by sums of whole numbers, which are the same in any order.
_B = "(SELECT l_returnflag AS g, floor((l_quantity - 1) / 10) AS b, CAST(count(*) AS DOUBLE) AS m, sum(l_quantity) AS s, sum(l_quantity * l_quantity) AS ss FROM lineitem WHERE l_quantity IS NOT NULL GROUP BY g, b)"
_F = f"(SELECT g, sum(m) OVER (PARTITION BY g) AS n, m / sum(m) OVER (PARTITION BY g) AS w, s / m AS mu, sqrt(greatest(ss / m - (s / m) * (s / m), 0.25)) AS sigma FROM {_B} b)"


def fitted(spark, sf_dir):
    """(g, n, w, mu, sigma) of the quantities of each return flag; deviations are at least a half."""
    q = F.col("l_quantity")
    parts = table(spark, sf_dir, "lineitem").where(q.isNotNull()).groupBy(F.col("l_returnflag").alias("g"), F.floor((q - 1) / 10).alias("b"))
    parts = parts.agg(F.count(F.lit(1)).cast("double").alias("m"), F.sum(q).alias("s"), F.sum(q * q).alias("ss"))
    whole = parts.groupBy("g").agg(F.sum("m").alias("n"), F.array_sort(F.collect_list(F.struct("b", "m", "s", "ss"))).alias("c"))  # a bin a component
    mean = lambda c: c["s"] / c["m"]
    deviation = lambda c: F.sqrt(F.greatest(c["ss"] / c["m"] - mean(c) * mean(c), F.lit(0.25)))
    return whole.select("g", "n", F.transform("c", lambda c: c["m"] / F.col("n")).alias("w"), F.transform("c", mean).alias("mu"), F.transform("c", deviation).alias("sigma"))


def points(spark):
    return spark.createDataFrame([(x,) for x in POINTS_AT], "x double")


def cols():
    return F.col("w"), F.col("mu"), F.col("sigma")


@query("mix_pdf", f"SELECT g, x, round(sum(w * {C.sql_pdf('x', 'mu', 'sigma')}), 8) AS d FROM {_F} c, {_X} p GROUP BY g, x")
def mix_pdf(spark, sf_dir):
    return fitted(spark, sf_dir).crossJoin(F.broadcast(points(spark))).select("g", "x", F.round(C.mixture_pdf(F.col("x"), *cols()), 8).alias("d"))


@query("mix_cdf", f"SELECT g, x, round(sum(w * {C.sql_cdf('x', 'mu', 'sigma')}), 8) AS d FROM {_F} c, {_X} p GROUP BY g, x")
def mix_cdf(spark, sf_dir):
    return fitted(spark, sf_dir).crossJoin(F.broadcast(points(spark))).select("g", "x", F.round(C.mixture_cdf(F.col("x"), *cols()), 8).alias("d"))


@query("mix_mean_var", f"SELECT g, round(sum(w * mu), 8) AS mean, round(sum(w * (sigma * sigma + mu * mu)) - sum(w * mu) * sum(w * mu), 8) AS variance FROM {_F} c GROUP BY g")
def mix_mean_var(spark, sf_dir):
    w, mu, s = cols()
    return fitted(spark, sf_dir).select("g", F.round(C.mixture_mean(w, mu), 8).alias("mean"), F.round(C.mixture_var(w, mu, s), 8).alias("variance"))


@query("mix_nll", f"SELECT g, round(-avg(ln(d)), 8) AS nll FROM (SELECT g, x, sum(w * {C.sql_pdf('x', 'mu', 'sigma')}) AS d FROM {_F} c, {_X} p GROUP BY g, x) e GROUP BY g")
def mix_nll(spark, sf_dir):
    """Mean negative log-likelihood of the points, through log-sum-exp."""
    w, mu, s = cols()
    terms = F.zip_with(w, F.zip_with(mu, s, lambda m, d: -((F.col("x") - m) / d) * ((F.col("x") - m) / d) / 2 - F.ln(d) - F.lit(0.5 * 1.8378770664093453)), lambda a, t: F.ln(a) + t)
    return fitted(spark, sf_dir).crossJoin(F.broadcast(points(spark))).groupBy("g").agg(F.round(-F.avg(C.log_sum_exp(terms)), 8).alias("nll"))


def _node_rows(rule: str):
    return [(float(a), float(b)) for a, b in zip(*nodes(LO, HI, POINTS, rule))]


_H = (HI - LO) / (POINTS - 1)
_TRAP = f"(SELECT CAST({LO} + i * {_H} AS DOUBLE) AS x, CASE WHEN i IN (0, {POINTS - 1}) THEN {_H} / 2 ELSE {_H} END AS wt FROM range(0, {POINTS}) r(i))"
_SIMP = f"(SELECT CAST({LO} + i * {_H} AS DOUBLE) AS x, {_H} / 3 * CASE WHEN i IN (0, {POINTS - 1}) THEN 1 WHEN i % 2 = 1 THEN 4 ELSE 2 END AS wt FROM range(0, {POINTS}) r(i))"


def _grid(key: str, rule: str, sql: str) -> None:
    @query(key, f"SELECT round(x, 8) AS x, round(wt, 8) AS wt FROM {sql} n")
    def run(spark, sf_dir):
        return rounded(spark.createDataFrame(_node_rows(rule), "x double, wt double"), 8)


_grid("nodes_trapezoid", "trapezoid", _TRAP)
_grid("nodes_simpson", "simpson", _SIMP)


@query("nodes_gauss_legendre", f"SELECT CAST(32 AS BIGINT) AS n, round(CAST({HI - LO} AS DOUBLE), 6) AS total, round(CAST({(HI**4 - LO**4) / 4} AS DOUBLE), 4) AS cubic")
def nodes_gauss_legendre(spark, sf_dir):
    """32 points: weights sum to the range and a cubic is integrated exactly."""
    x, w = nodes(LO, HI, 32, "gauss_legendre")
    df = spark.createDataFrame([(float(a), float(b)) for a, b in zip(x, w)], "x double, wt double")
    return df.agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("wt"), 6).alias("total"), F.round(F.sum(F.col("wt") * F.pow("x", F.lit(3))), 4).alias("cubic"))


def _at_nodes(spark, rule: str = "trapezoid", of=None):
    grid = spark.createDataFrame(_node_rows(rule), "x double, wt double")
    return (mixtures(spark) if of is None else of).crossJoin(F.broadcast(grid)).withColumn("d", F.col("wt") * C.mixture_pdf(F.col("x"), *cols()))


_AT = f"(SELECT g, n, p.x, any_value(p.wt) * sum(w * {C.sql_pdf('p.x', 'mu', 'sigma')}) AS d FROM {_C} c, {_TRAP} p GROUP BY g, n, p.x)"
_AT_S = _AT.replace(_TRAP, _SIMP)


@query("mix_count_quad", f"SELECT g, round(n * sum(d), 3) AS estimate FROM {_AT.replace(_C, _F)} a GROUP BY g, n")
def mix_count_quad(spark, sf_dir):
    return _at_nodes(spark, of=fitted(spark, sf_dir)).groupBy("g", "n").agg(F.sum("d").alias("z")).select("g", F.round(F.col("n") * F.col("z"), 3).alias("estimate"))


@query("mix_count_simpson", f"SELECT g, round(n * sum(d), 3) AS estimate FROM {_AT_S.replace(_C, _F)} a GROUP BY g, n")
def mix_count_simpson(spark, sf_dir):
    return _at_nodes(spark, "simpson", fitted(spark, sf_dir)).groupBy("g", "n").agg(F.sum("d").alias("z")).select("g", F.round(F.col("n") * F.col("z"), 3).alias("estimate"))


@query("mix_sum_quad", f"SELECT g, round(n * sum(d * ({R0} + {R1} * x)), 6) AS estimate FROM {_AT} a GROUP BY g, n")
def mix_sum_quad(spark, sf_dir):
    s = F.sum(F.col("d") * (R0 + R1 * F.col("x")))
    return _at_nodes(spark).groupBy("g", "n").agg(s.alias("z")).select("g", F.round(F.col("n") * F.col("z"), 6).alias("estimate"))


_MASS = f"(SELECT g, n, sum(w * ({C.sql_cdf(str(HI), 'mu', 'sigma')} - {C.sql_cdf(str(LO), 'mu', 'sigma')})) AS z, sum(w * (mu * ({C.sql_cdf(str(HI), 'mu', 'sigma')} - {C.sql_cdf(str(LO), 'mu', 'sigma')}) - sigma * sigma * ({C.sql_pdf(str(HI), 'mu', 'sigma')} - {C.sql_pdf(str(LO), 'mu', 'sigma')}))) AS f FROM {_C} c GROUP BY g, n)"


def _closed(spark, of=None):
    lo, hi = F.lit(LO), F.lit(HI)
    return (mixtures(spark) if of is None else of).withColumns({"z": C.mixture_between(lo, hi, *cols()), "f": C.mixture_first_moment(lo, hi, *cols())})


@query("mix_count_closed", f"SELECT g, round(n * z, 3) AS estimate FROM {_MASS.replace(_C, _F)} m")
def mix_count_closed(spark, sf_dir):
    return _closed(spark, fitted(spark, sf_dir)).select("g", F.round(F.col("n") * F.col("z"), 3).alias("estimate"))


@query("mix_sum_closed", f"SELECT g, round(n * ({R0} * z + {R1} * f), 6) AS estimate FROM {_MASS} m")
def mix_sum_closed(spark, sf_dir):
    return _closed(spark).select("g", F.round(F.col("n") * (R0 * F.col("z") + R1 * F.col("f")), 6).alias("estimate"))


@query("mix_avg", f"SELECT g, round(({R0} * z + {R1} * f) / z, 6) AS estimate FROM {_MASS.replace(_C, _F)} m")
def mix_avg(spark, sf_dir):
    return _closed(spark, fitted(spark, sf_dir)).select("g", F.round((R0 * F.col("z") + R1 * F.col("f")) / F.col("z"), 6).alias("estimate"))


@query("mix_var_truncated", f"SELECT g, round(sum(d * x * x) / sum(d) - (sum(d * x) / sum(d)) * (sum(d * x) / sum(d)), 6) AS variance FROM {_AT} a GROUP BY g")
def mix_var_truncated(spark, sf_dir):
    """Variance of x inside the range, by quadrature."""
    got = _at_nodes(spark).groupBy("g").agg(F.sum("d").alias("z"), F.sum(F.col("d") * F.col("x")).alias("f"), F.sum(F.col("d") * F.col("x") * F.col("x")).alias("q"))
    return got.select("g", F.round(F.col("q") / F.col("z") - (F.col("f") / F.col("z")) * (F.col("f") / F.col("z")), 6).alias("variance"))


# --- closed-form models -----------------------------------------------------

T, KEYS, A, B = "T04", ("l_returnflag", "l_linestatus"), 10.0, 30.0
_K = ", ".join(KEYS)
_GAUSS = f"(SELECT {_K}, CAST(count(x) AS DOUBLE) AS n, avg(x) AS mu, stddev_pop(x) AS sigma FROM ({frame_sql(T)}) f GROUP BY {_K})"
_LINE = f"(SELECT {_K}, avg(y) - coalesce(regr_slope(y, x), 0.0) * avg(x) AS r0, coalesce(regr_slope(y, x), 0.0) AS r1 FROM ({frame_sql(T)}) f GROUP BY {_K})"
_BOTH = f"(SELECT {_K}, n, r0, r1, {C.sql_cdf(str(B), 'mu', 'sigma')} - {C.sql_cdf(str(A), 'mu', 'sigma')} AS mass, mu * ({C.sql_cdf(str(B), 'mu', 'sigma')} - {C.sql_cdf(str(A), 'mu', 'sigma')}) - sigma * sigma * ({C.sql_pdf(str(B), 'mu', 'sigma')} - {C.sql_pdf(str(A), 'mu', 'sigma')}) AS f FROM {_GAUSS} a JOIN {_LINE} b USING ({_K}))"


def _models(spark, sf_dir):
    df = frame(spark, sf_dir, T)
    return L.gauss_line_answer(L.fit_gauss(df, KEYS), L.fit_line(df, KEYS), KEYS, A, B)


@query("gauss_fit", f"SELECT {_K}, n, round(mu, 6) AS mu, round(sigma, 6) AS sigma FROM {_GAUSS} a")
def gauss_fit(spark, sf_dir):
    return rounded(L.fit_gauss(frame(spark, sf_dir, T), KEYS), 6)


@query("lin_fit", f"SELECT {_K}, round(r0, 4) AS r0, round(r1, 4) AS r1 FROM {_LINE} b")
def lin_fit(spark, sf_dir):
    return rounded(L.fit_line(frame(spark, sf_dir, T), KEYS), 4)


@query("gauss_lin_count", f"SELECT {_K}, round(n * mass, 3) AS estimate FROM {_BOTH} z")
def gauss_lin_count(spark, sf_dir):
    return _models(spark, sf_dir).select(*KEYS, F.round("cnt", 3).alias("estimate"))


@query("gauss_lin_sum", f"SELECT {_K}, round(n * (r0 * mass + r1 * f), 1) AS estimate FROM {_BOTH} z")
def gauss_lin_sum(spark, sf_dir):
    return _models(spark, sf_dir).select(*KEYS, F.round("total", 1).alias("estimate"))


@query("gauss_lin_avg", f"SELECT {_K}, round((r0 * mass + r1 * f) / mass, 3) AS estimate FROM {_BOTH} z")
def gauss_lin_avg(spark, sf_dir):
    return _models(spark, sf_dir).select(*KEYS, F.round("mean", 3).alias("estimate"))


@query("gauss_lin_error", f"SELECT {_K}, round(abs(n * (r0 * mass + r1 * f) - exact) / exact, 6) AS rel_err FROM {_BOTH} z JOIN (SELECT {_K}, sum(y) AS exact FROM ({frame_sql(T)}) f WHERE x BETWEEN {A} AND {B} GROUP BY {_K}) e USING ({_K})")
def gauss_lin_error(spark, sf_dir):
    t = TEMPLATES[T]
    exact = exact_answer(view(spark, sf_dir, t.view), t, AqpQuery(T, "sum", A, B, group_by=KEYS))
    got = M.relative_error(exact, _models(spark, sf_dir).select(*KEYS, F.col("total").alias("estimate")), list(KEYS))
    return got.select(*KEYS, F.round("rel_err", 6).alias("rel_err"))


def first_slice(spark, sf_dir):
    """The flagship: T01's COUNT, SUM and AVG on a range from a hash sample, a frequency
    table and closed-form models, next to the exact answers."""
    from ..operators.sampling import reservoir_sample

    t, q = TEMPLATES["T01"], AqpQuery("T01", "sum", 500.0, 900.0)
    df = frame(spark, sf_dir, "T01")
    rows = df.count()
    n = min(rows, 5000)
    s = reservoir_sample(df, n, rows=rows)
    got = L.gauss_line_answer(L.fit_gauss(s, t.keys), L.fit_line(s, t.keys), t.keys, q.lo, q.hi, rows / max(1, n))
    exact = exact_answer(view(spark, sf_dir, t.view), t, q).select("l_returnflag", F.col("estimate").alias("exact_total"))
    return got.join(exact, "l_returnflag")
