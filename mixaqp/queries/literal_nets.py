"""The engine's whole path on networks with fixed weights, next to the same in SQL.

Frequency table, ordinal vectors, both networks, quadrature and sums over keys are the
engine's own; only training is left out, so that SQL can say what the answer is. Networks run
in single precision inside, hence results are rounded to four or five digits.
"""
from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..functions.columns import sql_cdf, sql_pdf
from ..models.axis import Axis
from ..models.mdn import MixtureNetwork, NetConfig
from ..models.training import ModelSet, TrainConfig
from ..operators.encoders import dictionary
from ..operators.frequency import ft_counts
from ..plans.engine import AqpQuery, answer, answer_ranges
from ..plans.template import QueryTemplate
from ..sources.lineage import cut_lineage
from ..sources.tables import SQL_VIEWS, view
from .base import query

T = QueryTemplate("N04", "line_parts", "l_quantity", "line_value", ("l_returnflag",), ("l_linestatus",), axis="linear")
# Layers, scales of inputs and label of a density and a regression network.
DENSITY = (
    [[[0.8, -0.5], [0.3, 0.9]], [0.1, -0.2], [[0.7, 0.4], [-0.6, 0.5]], [0.05, 0.1], [[0.5, -0.4, 0.3, -0.2, 0.1, 0.2], [0.2, 0.6, -0.3, 0.4, -0.1, 0.3]], [0.1, -0.1, -0.6, 0.7, -0.4, -0.2]],
    [0.5, 0.5], [1.0, 1.0], 25.0, 14.0,
)
REGRESSION = (
    [[[0.6, 0.2], [-0.4, 0.7], [0.9, -0.8]], [0.0, 0.3], [[0.5, -0.7], [0.8, 0.6]], [-0.1, 0.2], [[0.3, -0.3, 0.6, 0.2, 0.1, -0.1], [-0.2, 0.4, -0.5, 0.3, 0.2, 0.1]], [0.2, -0.2, -0.3, 0.4, -0.9, -0.7]],
    [0.5, 0.5, 25.0], [1.0, 1.0, 14.0], 40_000.0, 30_000.0,
)
LO, HI, POINTS = 10.0, 30.0, 129


def network(spec) -> MixtureNetwork:
    params, *scales = spec
    return MixtureNetwork([np.array(p) for p in params], *scales, NetConfig(components=2, hidden=2))


def literal_model(spark, sf_dir) -> ModelSet:
    df = T.project(view(spark, sf_dir, T.view))
    ends = df.agg(F.min("x"), F.max("x"), F.count(F.lit(1))).first()
    return ModelSet("N04", T, TrainConfig(), ends[2], ends[2], cut_lineage(ft_counts(df, T.keys)), cut_lineage(dictionary(df, T.keys, "ordinal")), network(DENSITY), network(REGRESSION), ends[0], ends[1], Axis("linear"), "exact")


def _layers(source: str, inputs: list[str], spec, keep: str) -> str:
    """SQL of a network over ``source``: keep, then w, mu and sigma of both components."""
    (w0, b0, w1, b1, w2, b2), means, scales, y_mean, y_scale = spec
    z = [f"((({c}) - ({m})) / ({s}))" for c, m, s in zip(inputs, means, scales)]
    dot = lambda xs, w, b, j: " + ".join(f"({x}) * ({w[i][j]})" for i, x in enumerate(xs)) + f" + ({b[j]})"
    tanh = lambda v: f"(1.0 - 2.0 / (exp(2.0 * ({v})) + 1.0))"
    first = f"SELECT {keep}, {', '.join(f'{tanh(dot(z, w0, b0, j))} AS h{j}' for j in (0, 1))} FROM {source}"
    second = f"SELECT {keep}, {', '.join(f'{tanh(dot(['h0', 'h1'], w1, b1, j))} AS g{j}' for j in (0, 1))} FROM ({first}) l1"
    out = f"SELECT {keep}, {', '.join(f'{dot(['g0', 'g1'], w2, b2, j)} AS o{j}' for j in range(6))} FROM ({second}) l2"
    parts = ", ".join(f"exp(o{k}) / (exp(o0) + exp(o1)) AS w{k}, o{k + 2} * {y_scale} + {y_mean} AS mu{k}, exp(o{k + 4}) * {y_scale} AS s{k}" for k in (0, 1))
    return f"SELECT {keep}, {parts} FROM ({out}) l3"


def sums_sql(lo: float | None, hi: float | None, rule: str = "trapezoid") -> str:
    """(l_returnflag, l_linestatus, cnt, base, total, square) of a range, one row a key."""
    mass = lambda a, b: " + ".join(f"w{k} * ({sql_cdf(b, f'mu{k}', f's{k}')} - {sql_cdf(a, f'mu{k}', f's{k}')})" for k in (0, 1))
    low, high = (f"greatest({lo}, x_min)" if lo is not None else "x_min"), (f"least({hi}, x_max)" if hi is not None else "x_max")
    step = f"((b - a) / {POINTS - 1})"
    ends = f"CASE WHEN i IN (0, {POINTS - 1}) THEN 0.5 ELSE 1.0 END" if rule == "trapezoid" else f"CASE WHEN i IN (0, {POINTS - 1}) THEN 1.0 WHEN i % 2 = 1 THEN 4.0 ELSE 2.0 END / 3.0"
    rows, values = ("n", "ny") if lo is None and hi is None else ("nx", "nxy")
    keys = "l_returnflag, l_linestatus"
    return f"""WITH f AS (SELECT l_returnflag, l_linestatus, CAST(l_quantity AS DOUBLE) AS x, CAST(line_value AS DOUBLE) AS y FROM ({SQL_VIEWS['line_parts']}) v),
e AS (SELECT min(x) AS x_min, max(x) AS x_max FROM f),
k AS (SELECT {keys}, CAST(count(*) AS DOUBLE) AS n, CAST(count(x) AS DOUBLE) AS nx, CAST(count(y) AS DOUBLE) AS ny, CAST(count(CASE WHEN x IS NOT NULL THEN y END) AS DOUBLE) AS nxy,
  CAST(dense_rank() OVER (ORDER BY l_returnflag) - 1 AS DOUBLE) AS f0, CAST(dense_rank() OVER (ORDER BY l_linestatus) - 1 AS DOUBLE) AS f1 FROM f GROUP BY {keys}),
d AS ({_layers("k", ["f0", "f1"], DENSITY, f"{keys}, n, nx, ny, nxy, f0, f1")}),
m AS (SELECT d.*, {low} AS a, {high} AS b, {mass('x_min', 'x_max')} AS whole FROM d, e),
q AS (SELECT m.*, {mass('a', 'b')} AS fine, a + i * {step} AS p, {step} * {ends} AS wt FROM m, range(0, {POINTS}) r(i)),
c AS (SELECT {keys}, p, wt * (w0 * {sql_pdf('p', 'mu0', 's0')} + w1 * {sql_pdf('p', 'mu1', 's1')}) AS mass, {rows} * fine / whole AS cnt, {values} * fine / whole AS base, f0, f1 FROM q),
g AS ({_layers("c", ["f0", "f1", "p"], REGRESSION, f"{keys}, mass, cnt, base")})
SELECT {keys}, any_value(cnt) AS cnt, any_value(base) AS base, any_value(base) * sum(mass * (w0 * mu0 + w1 * mu1)) / sum(mass) AS total,
  any_value(base) * sum(mass * (w0 * (s0 * s0 + mu0 * mu0) + w1 * (s1 * s1 + mu1 * mu1))) / sum(mass) AS square FROM g GROUP BY {keys}"""


OF = {"count": "sum(cnt)", "sum": "sum(total)", "avg": "sum(total) / sum(base)", "variance": "sum(square) / sum(base) - (sum(total) / sum(base)) * (sum(total) / sum(base))"}
OF |= {"stddev": f"sqrt({OF['variance']})", "var_samp": f"({OF['variance']}) * sum(base) / (sum(base) - 1)"}
PLACES = {"count": 4, "sum": -4, "avg": -1, "variance": -5, "stddev": -1, "var_samp": -5}


def answer_sql(af: str, sums: str, group: str = "l_returnflag", where: str = "TRUE") -> str:
    return f"SELECT {group + ', ' if group else ''}round({OF[af]}, {PLACES[af]}) AS estimate FROM ({sums}) s WHERE {where}{' GROUP BY ' + group if group else ''}"


def _net(key: str, af: str, lo: float | None = LO, hi: float | None = HI, group: tuple[str, ...] = ("l_returnflag",), equals: dict | None = None, rule: str = "trapezoid", parallelism: int | None = None) -> None:
    where = " AND ".join(f"{c} = '{v}'" for c, v in (equals or {}).items()) or "TRUE"

    @query(key, answer_sql(af, sums_sql(lo, hi, rule), ", ".join(group), where))
    def run(spark, sf_dir):
        got = answer(literal_model(spark, sf_dir), AqpQuery("N04", af, lo, hi, equals or {}, group), rule=rule, parallelism=parallelism)
        return got.select(*group, F.round("estimate", PLACES[af]).alias("estimate"))


for _af in PLACES:
    _net(f"net_{_af}", _af)
_net("net_sum_open_range", "sum", None, None)
_net("net_count_one_sided", "count", 25.0, None)
_net("net_sum_equality", "sum", equals={"l_linestatus": "O"})
_net("net_avg_by_keys", "avg", group=("l_returnflag", "l_linestatus"))
_net("net_sum_ungrouped", "sum", group=())
_net("net_sum_simpson", "sum", rule="simpson")
_net("net_sum_parallel", "sum", parallelism=4)


@query("net_count_or_of_ranges", f"SELECT l_returnflag, round(sum(cnt), 4) AS estimate FROM ({sums_sql(5.0, 20.0)} UNION ALL SELECT * FROM ({sums_sql(40.0, 45.0)}) z) s GROUP BY l_returnflag")
def net_count_or_of_ranges(spark, sf_dir):
    """Three ranges, two of which overlap."""
    got = answer_ranges(literal_model(spark, sf_dir), AqpQuery("N04", "count"), [(5.0, 15.0), (12.0, 20.0), (40.0, 45.0)])
    return got.select("l_returnflag", F.round("estimate", 4).alias("estimate"))
