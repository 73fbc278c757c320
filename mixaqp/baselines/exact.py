"""Ground truth, and the answers that plain samples and straight lines give."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.engine import AqpQuery
from ..plans.template import QueryTemplate


def in_range(q: AqpQuery, x: str = "x") -> Column:
    cond = F.lit(True)
    if q.lo is not None:
        cond = cond & ((F.col(x) > q.lo) if q.lo_open else (F.col(x) >= q.lo))
    if q.hi is not None:
        cond = cond & ((F.col(x) < q.hi) if q.hi_open else (F.col(x) <= q.hi))
    for c, v in q.equals.items():
        cond = cond & (F.col(c).isin(*v) if isinstance(v, (list, tuple, set)) else (F.col(c) == v))
    return cond


def groups_of(t: QueryTemplate, q: AqpQuery) -> list[str]:
    return list(t.group if q.group_by is None else q.group_by)


def aggregate_of(q: AqpQuery, scale: Column | float = 1.0) -> Column:
    v = F.col(q.of)
    return {
        "count": F.count(F.lit(1)) * scale, "count_of": F.count(v) * scale, "sum": F.sum(v) * scale, "avg": F.avg(v),
        "variance": F.var_pop(v), "stddev": F.stddev_pop(v), "var_samp": F.var_samp(v), "stddev_samp": F.stddev_samp(v),
    }[q.af].cast("double").alias("estimate")


def exact_answer(df: DataFrame, t: QueryTemplate, q: AqpQuery) -> DataFrame:
    """(group..., qid, estimate) by a scan."""
    got = t.project(df).where(in_range(q)).groupBy(*groups_of(t, q)).agg(aggregate_of(q))
    return got.select(*groups_of(t, q), F.lit(q.qid).alias("qid"), "estimate")


def answers(df: DataFrame, t: QueryTemplate, queries: list[AqpQuery], scale: float = 1.0, project: bool = True) -> DataFrame:
    """(group..., qid, estimate) of several queries of the same groups in one pass: conditional
    aggregates per group, then a row for each query that has rows there."""
    group = groups_of(t, queries[0])
    if any(groups_of(t, q) != group for q in queries):
        raise ValueError("queries of one call share their groups")
    source = t.project(df) if project else df
    aggregates = []
    for k, q in enumerate(queries):
        inside, v = in_range(q), F.col(q.of)
        held = F.when(inside, v)
        est = {"count": F.count_if(inside) * scale, "count_of": F.count(held) * scale, "sum": F.sum(held) * scale, "avg": F.avg(held), "variance": F.var_pop(held), "stddev": F.stddev_pop(held), "var_samp": F.var_samp(held), "stddev_samp": F.stddev_samp(held)}[q.af]
        aggregates += [F.count_if(inside).alias(f"_n{k}"), est.cast("double").alias(f"_e{k}")]
    rows = F.array(*[F.struct(F.lit(q.qid).alias("qid"), F.col(f"_e{k}").alias("estimate"), F.col(f"_n{k}").alias("n")) for k, q in enumerate(queries)])
    return source.groupBy(*group).agg(*aggregates).select(*group, F.explode(rows).alias("r")).where("r.n > 0").select(*group, "r.qid", "r.estimate")


def sample_answer(sample: DataFrame, t: QueryTemplate, q: AqpQuery, rows: int, sampled: int) -> DataFrame:
    """The sample's answer, COUNT and SUM scaled. ``sample`` has the keys, x and y."""
    got = sample.where(in_range(q)).groupBy(*groups_of(t, q)).agg(aggregate_of(q, rows / max(1, sampled)))
    return got.select(*groups_of(t, q), F.lit(q.qid).alias("qid"), "estimate")


def sample_error(sample: DataFrame, t: QueryTemplate, q: AqpQuery, rows: int, sampled: int, z: float = 1.96) -> DataFrame:
    """Scaled sum of each group with the half-width of its normal-theory interval: rows
    out of the range or of other groups count as zeros."""
    total = rows / max(1, sampled)
    v = F.col(q.of)
    got = sample.where(in_range(q)).groupBy(*groups_of(t, q)).agg(F.sum(v).alias("s"), F.sum(v * v).alias("ss"))
    mean = F.col("s") / sampled
    var = (F.col("ss") / sampled - mean * mean) * (sampled / max(1, sampled - 1))
    half = z * rows * F.sqrt(F.greatest(F.lit(0.0), var) / sampled * (1 - sampled / rows))
    return got.select(*groups_of(t, q), (F.col("s") * total).alias("estimate"), half.alias("half_width"))


def stratified_answer(sample: DataFrame, t: QueryTemplate, q: AqpQuery) -> DataFrame:
    """Weighted sums over a stratified sample with a weight for each row."""
    w, v = F.col("weight"), F.col(q.of)
    est = {"count": F.sum(w), "sum": F.sum(w * v), "avg": F.sum(w * v) / F.sum(w)}[q.af]
    got = sample.where(in_range(q)).groupBy(*groups_of(t, q)).agg(est.cast("double").alias("estimate"))
    return got.select(*groups_of(t, q), F.lit(q.qid).alias("qid"), "estimate")


def online_sample_answer(df: DataFrame, t: QueryTemplate, q: AqpQuery, fraction: float, seed: int = 42) -> DataFrame:
    """A Bernoulli sample of the filtered rows, drawn when the query arrives."""
    got = t.project(df).where(in_range(q)).sample(fraction=fraction, seed=seed).groupBy(*groups_of(t, q)).agg(aggregate_of(q, 1 / fraction))
    return got.select(*groups_of(t, q), F.lit(q.qid).alias("qid"), "estimate")
