"""Answers from models: frequency table -> vectors -> networks -> quadrature -> groups.

The cost depends on the groups, not on the table. Several queries of one template
are answered in one pass: each key's mixture and regression inputs are computed once
per batch. COUNT, SUM and the second moment add up over keys that a query neither
groups by nor fixes; AVG, VARIANCE and STDDEV follow from their sums.
"""
from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import DoubleType, IntegerType, StructField, StructType

from ..models.quadrature import POINTS, combine, mixture_cdf, mixture_pdf, nodes
from ..models.training import ModelSet
from ..operators.encoders import encode

CHUNK = 1024  # keys whose curves are in memory at once
SUMS = ("cnt", "base", "total", "square")
NEEDS = {"count": ("cnt",), "count_of": ("base",), "sum": ("total",), "avg": ("base", "total")}  # the others take base, total and square
# Each aggregate from the four sums: rows, rows with a value, their sum and their squares. An
# empty range has COUNT and SUM 0 and no average. ``variance`` and ``stddev`` are the
# population's; the sample forms, which SQL means by VARIANCE and STDDEV, need two rows.
_VARIANCE = "greatest(0.0D, square / base - (total / base) * (total / base))"
ESTIMATES = {
    "count": "greatest(0.0D, cnt)",
    "count_of": "greatest(0.0D, base)",
    "sum": "total",
    "avg": "CASE WHEN base > 1e-9D THEN total / base END",
    "variance": f"CASE WHEN base > 1e-9D THEN {_VARIANCE} END",
    "stddev": f"CASE WHEN base > 1e-9D THEN sqrt({_VARIANCE}) END",
    "var_samp": f"CASE WHEN base > 1 + 1e-9D THEN {_VARIANCE} * base / (base - 1) END",
    "stddev_samp": f"CASE WHEN base > 1 + 1e-9D THEN sqrt({_VARIANCE} * base / (base - 1)) END",
}


@dataclass(frozen=True)
class AqpQuery:
    """An aggregate of y (or of x) over a range of x, by groups, under equalities. ``count`` counts
    rows, ``count_of`` those whose y (or x) is not null."""

    template: str
    af: str
    lo: float | None = None
    hi: float | None = None
    equals: dict = field(default_factory=dict)
    group_by: tuple[str, ...] | None = None  # None: the template's groups
    of: str = "y"
    lo_open: bool = False
    hi_open: bool = False
    qid: int = 0


def bounds(model: ModelSet, q: AqpQuery) -> tuple[float, float, float, float]:
    """(lo, hi) of the query and of the domain, on the density's axis. Bounds of a
    discrete x move by half a step; an open end is the domain's."""
    t = model.template
    half = t.step / 2 if t.x_kind == "discrete" else 0.0
    lowest, highest = model.x_min - half, model.x_max + half
    lo = lowest if q.lo is None else q.lo + (half if q.lo_open else -half)
    hi = highest if q.hi is None else q.hi + (-half if q.hi_open else half)
    lo, hi = max(lo, lowest), min(hi, highest)
    return tuple(float(model.axis.forward(np.float64(v))) for v in (lo, hi, lowest, highest))


class Points:
    """A query's points on the axis, the same for all keys."""

    def __init__(self, model, q: AqpQuery, points: int, rule: str):
        self.q, self.qid = q, q.qid
        self.lo, self.hi, lowest, highest = bounds(model, q)
        self.empty = self.hi < self.lo
        if highest <= lowest:  # a constant x: all its mass is at one point
            self.lo = self.hi = lowest
        self.whole = self.lo <= lowest and self.hi >= highest
        self.p, self.weight = nodes(self.lo, self.hi, points, rule) if self.hi > self.lo else (np.array([self.lo]), np.ones(1))
        self.x = model.axis.inverse(self.p)
        self.of_x = q.of == "x" or model.template.x == model.template.y


class Plan:
    """What all keys share: the points of every query and, for several queries, the points of a
    grid over the whole domain that these lie between; the regression is linear between them."""

    def __init__(self, model, queries: list[AqpQuery], points: int, rule: str, renorm: bool, sums: tuple[str, ...], own: bool = False):
        self.model, self.renorm = model, renorm
        self.own = own  # each query's integrals serve its own aggregate only
        _, _, self.lowest, self.highest = bounds(model, AqpQuery(model.template.name, "count"))
        self.asked = [Points(model, q, points, rule) for q in queries]
        self.values, self.squares = "total" in sums or "square" in sums, "square" in sums
        learnt = [a for a in self.asked if self.values and not a.of_x and not a.empty]
        self.grid = None
        if len(queries) > 1 and self.highest > self.lowest and learnt:
            grid = np.linspace(self.lowest, self.highest, POINTS)
            for a in learnt:
                at = np.clip((a.p - grid[0]) / (grid[-1] - grid[0]) * (len(grid) - 1), 0, len(grid) - 1)
                a.left = np.minimum(at.astype(int), len(grid) - 2)
                a.share = (at - a.left)[:, None]
            between = np.unique(np.concatenate([b for a in learnt for b in (a.left, a.left + 1)]))
            for a in learnt:
                a.left, a.right = np.searchsorted(between, a.left), np.searchsorted(between, a.left + 1)
            self.grid = model.axis.inverse(grid[between])

    def integrals(self, keys: np.ndarray) -> np.ndarray:
        """[query, integral, key]: integrals of D, D*R and D*(V + R^2) over the query's range; what no
        sum asks for is 0. D is divided by its mass on the domain, so that an open range has
        mass 1."""
        regression = self.model.regression
        w, mu, sigma = self.model.density.mixture(keys)
        laws: dict[float, np.ndarray] = {}  # queries share bounds

        def mass_in(lo: float, hi: float) -> np.ndarray:
            for v in (lo, hi):
                if v not in laws:
                    laws[v] = mixture_cdf(v, mu, sigma)
            return (w * (laws[hi] - laws[lo])).sum(axis=1)

        whole = np.maximum(mass_in(self.lowest, self.highest), 1e-12) if self.renorm else np.ones(len(keys))
        curves = None if self.grid is None else [c if c is None else c.T for c in regression.curve(keys, self.grid, self.squares)]
        out = np.zeros((len(self.asked), 3, len(keys)))
        for k, a in enumerate(self.asked):
            if a.empty:
                continue
            fine = whole if self.renorm and a.whole else mass_in(a.lo, a.hi)
            if self.own and a.q.af == "count":  # its share is the exact mass
                out[k, 0] = fine / whole
                continue
            d = mixture_pdf(a.p, w, mu, sigma).T * a.weight[:, None]
            mass = d.sum(0)
            # the points' mass follows the exact mass, for components narrower than a step
            adjust = np.where(mass > 1e-300, fine / np.maximum(mass, 1e-300), 0.0) / whole
            out[k, 0] = mass * adjust
            if not self.values:
                continue
            if a.of_x:
                mean, var = a.x[:, None], 0.0
            elif curves is None:
                mean, var = (c if c is None else c.T for c in regression.curve(keys, a.x, self.squares))
            else:
                mean, var = (c if c is None else c[a.left] * (1 - a.share) + c[a.right] * a.share for c in curves)
            out[k, 1] = (d * mean).sum(0) * adjust
            if self.squares:
                out[k, 2] = (d * (var + mean * mean)).sum(0) * adjust
        return out


def distinct(features: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The unlike rows, and the place among them of each row. Keys whose values have no vector of
    their own share their attribute's mean, so that one answer serves them all."""
    bits = np.ascontiguousarray(features).view(np.uint64)
    odd = np.random.default_rng(0).integers(0, 2**63, bits.shape[1], dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    _, first, place = np.unique((bits * odd).sum(axis=1, dtype=np.uint64), return_index=True, return_inverse=True)
    if len(first) < len(bits) and not np.array_equal(bits[first][place], bits):  # unlike rows of equal sums
        return features, np.arange(len(features))
    return features[first], place


def series(column: pa.Array, zone: str) -> pd.Series:
    """A column's values as Spark gives them to pandas, instants at the session's clock."""
    found = column.to_pandas()
    return found.dt.tz_convert(zone).dt.tz_localize(None) if isinstance(found.dtype, pd.DatetimeTZDtype) else found


def held_counts(q: AqpQuery) -> tuple[str, str]:
    """The counts of a key that a query's rows and values are shares of. A range holds only rows
    with x."""
    if q.lo is None and q.hi is None:
        return "n", "nx" if q.of == "x" else "ny"
    return "nx", "nx" if q.of == "x" else "nxy"


def estimates(queries: list[AqpQuery], found: np.ndarray, counts: dict[str, np.ndarray]) -> np.ndarray:
    """[key, query]: ESTIMATES of COUNT, SUM and AVG where each group is one key, from its integrals and
    counts. NaN: none."""
    out = np.full((found.shape[2], len(queries)), np.nan)
    for k, q in enumerate(queries):
        got = combine(*(counts[c] for c in held_counts(q)), *found[k])
        if q.af == "avg":
            np.divide(got["total"], got["base"], out=out[:, k], where=got["base"] > 1e-9)
        else:
            out[:, k] = {"count": lambda: np.maximum(0.0, got["cnt"]), "sum": lambda: got["total"]}[q.af]()
    return out


def answer_keys(model: ModelSet, queries: list[AqpQuery], points: int = POINTS, rule: str = "trapezoid", parallelism: int | None = None, ft: DataFrame | None = None, renorm: bool = True, sums: tuple[str, ...] = SUMS) -> DataFrame:
    """(keys..., qid, sums...) for each key of the frequency table; ``sums`` are those of SUMS that
    are asked for. Few keys are answered where the models are, many in parallel tasks."""
    keys = model.template.keys
    slim, zone = _slim(model), model.ft.sparkSession.conf.get("spark.sql.session.timeZone")

    def infer(batches):
        plan = Plan(slim, queries, points, rule, renorm, sums)
        for batch in batches:
            on = [np.ones(batch.num_rows, dtype=bool) for _ in queries]
            for k, q in enumerate(queries):
                for c, v in q.equals.items():
                    on[k] &= series(batch.column(c), zone).isin(list(v) if isinstance(v, (list, tuple, set)) else [v]).to_numpy()
            some = np.logical_or.reduce(on)
            if not some.any():
                continue
            if not some.all():
                batch, on = batch.filter(pa.array(some)), [o[some] for o in on]
            flat = batch.column("features").flatten().to_numpy(zero_copy_only=False)
            unlike, place = distinct(flat.reshape(batch.num_rows, len(flat) // batch.num_rows))
            found = np.concatenate([plan.integrals(unlike[lo : lo + CHUNK]) for lo in range(0, len(unlike), CHUNK)], axis=2)
            for k, q in enumerate(queries):
                part, at = (batch, place) if on[k].all() else (batch.filter(pa.array(on[k])), place[on[k]])
                if part.num_rows:
                    rows, values = (part.column(c).to_numpy(zero_copy_only=False) for c in held_counts(q))
                    got = combine(rows, values, *found[k][:, at])
                    arrays = [*[part.column(c) for c in keys], pa.array(np.full(part.num_rows, q.qid, dtype=np.int32)), *[pa.array(got[c]) for c in sums]]
                    yield pa.RecordBatch.from_arrays(arrays, names=[*keys, "qid", *sums])

    kinds = {f.name: f.dataType for f in (model.ft if ft is None else ft).schema}
    schema = StructType([*[StructField(k, kinds[k]) for k in keys], StructField("qid", IntegerType()), *[StructField(c, DoubleType()) for c in sums]])
    near = model.near() if ft is None and parallelism is None else None
    if near is not None:
        got = list(infer(near.to_batches()))
        return model.ft.sparkSession.createDataFrame(pa.Table.from_batches(got) if got else to_arrow_schema(schema).empty_table(), schema)
    coded = model.features() if ft is None else encode(ft, keys, model.vectors)
    if parallelism:
        coded = coded.repartition(parallelism, *keys) if keys else coded.coalesce(1)
    return coded.mapInArrow(infer, schema)


class _Slim:
    """What executors need of a model set."""


def _slim(model: ModelSet) -> _Slim:
    s = _Slim()
    for k in ("template", "axis", "density", "regression", "x_min", "x_max"):
        setattr(s, k, getattr(model, k))
    return s


def finish(per_key: DataFrame, queries: list[AqpQuery], group: tuple[str, ...], keys: tuple[str, ...] | None = None) -> DataFrame:
    """(group..., qid, estimate): sums over keys, which need no shuffle where the groups
    are the keys, then the aggregate. An empty range has
    COUNT and SUM 0 and no average."""
    whole = keys is not None and set(group) == set(keys) and len(keys) > 0
    sums = per_key if whole else per_key.groupBy(*group, "qid").agg(*[F.sum(c).alias(c) for c in SUMS if c in per_key.columns])
    cases = {}
    for q in queries:
        cases.setdefault(q.af, []).append(str(q.qid))
    est = ESTIMATES[next(iter(cases))]
    if len(cases) > 1:
        est = "CASE " + " ".join(f"WHEN qid IN ({', '.join(ids)}) THEN {ESTIMATES[af]}" for af, ids in cases.items()) + " END"
    return sums.selectExpr(*[f"`{g}`" for g in group], "qid", f"{est} AS estimate")


def answer(model: ModelSet, queries: list[AqpQuery] | AqpQuery, **how) -> DataFrame:
    """(group..., qid, estimate). Queries with unlike groups are answered apart."""
    queries = [queries] if isinstance(queries, AqpQuery) else list(queries)
    groups = {q.group_by if q.group_by is not None else model.template.group for q in queries}
    if len(groups) > 1:
        raise ValueError("queries of one call share their groups")
    unknown = {c for q in queries for c in q.equals} | set(next(iter(groups)))
    if not unknown <= set(model.template.keys):
        raise ValueError(f"not a key of {model.name}: {sorted(unknown - set(model.template.keys))}")
    asked = {c for q in queries for c in NEEDS.get(q.af, ("base", "total", "square"))}
    return finish(answer_keys(model, queries, sums=tuple(c for c in SUMS if c in asked), **how), queries, next(iter(groups)), model.template.keys)


def disjoint(ranges: list[tuple[float, float]]) -> list[tuple[float, float]]:
    """The same points as disjoint closed ranges in order."""
    out: list[list[float]] = []
    for lo, hi in sorted(r for r in ranges if r[0] <= r[1]):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [tuple(r) for r in out]


def answer_ranges(model: ModelSet, q: AqpQuery, ranges: list[tuple[float, float]], **how) -> DataFrame:
    """An OR of ranges on x: COUNT, SUM and second moment add over disjoint ranges."""
    parts = [replace(q, lo=lo, hi=hi, qid=k) for k, (lo, hi) in enumerate(disjoint(ranges))]
    if not parts:
        parts = [replace(q, lo=1.0, hi=0.0, qid=0)]
    one = answer_keys(model, parts, **how).withColumn("qid", F.lit(q.qid))
    return finish(one, [q], q.group_by if q.group_by is not None else model.template.group)


def answer_with_spread(model: ModelSet, q: AqpQuery, z: float = 1.96, **how) -> DataFrame:
    """(group..., qid, estimate, y_deviation, half_width) for COUNT and SUM: the deviation of y
    in the range from the mixtures, and what a sampled frequency table alone adds, by
    the binomial law of the group's share. An indication, not an interval with a guarantee."""
    group = q.group_by if q.group_by is not None else model.template.group
    sums = answer_keys(model, [q], **how).groupBy(*group, "qid").agg(*[F.sum(c).alias(c) for c in SUMS])
    mean = F.col("total") / F.nullif(F.col("base"), F.lit(0.0))
    deviation = F.sqrt(F.greatest(F.lit(0.0), F.col("square") / F.nullif(F.col("base"), F.lit(0.0)) - mean * mean))
    n = model.ft.groupBy(*group).agg(F.sum("n").alias("n"))
    both = sums.join(n, list(group)) if group else sums.crossJoin(n)
    share = F.col("n") / max(1, model.rows)
    noise = 0.0 if model.ft_kind == "exact" else z * F.sqrt((1 - share) / (share * max(1, model.sampled)) * (1 - model.sampled / max(1, model.rows)))
    est = F.col("cnt") if q.af == "count" else F.col("total")
    return both.select(*group, "qid", est.alias("estimate"), deviation.alias("y_deviation"), (F.abs(est) * noise).alias("half_width"))
