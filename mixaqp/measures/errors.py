"""Measures: relative error and its summaries, space, times, ratios."""
from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def relative_error(exact: DataFrame, estimate: DataFrame, keys: list[str]) -> DataFrame:
    """(keys..., exact, estimate, rel_err). A group that the answer lacks scores 1; a group
    whose exact value is 0 or null has no error; an answer's extra group has no exact."""
    e = exact.select(*keys, F.col("estimate").alias("exact"))
    both = e.join(estimate.select(*keys, "estimate"), keys, "full_outer")
    err = F.when(F.coalesce(F.col("exact"), F.lit(0.0)) == 0, None).when(F.col("estimate").isNull(), 1.0).otherwise(F.abs(F.col("estimate") - F.col("exact")) / F.abs("exact"))
    return both.withColumn("rel_err", err)


def error_summary(errors: DataFrame) -> DataFrame:
    """Mean error per aggregate function and over all: groups within a query first, then
    queries. ``errors`` has qid, af and rel_err."""
    per_query = errors.where("rel_err IS NOT NULL").groupBy("af", "qid").agg(F.avg("rel_err").alias("rel_err"))
    return per_query.groupingSets([["af"], []], "af").agg(F.avg("rel_err").alias("mean_error"), F.count(F.lit(1)).alias("n_queries"))


def error_percentiles(errors: DataFrame, by: list[str]) -> DataFrame:
    miss = F.avg((F.col("estimate").isNull() & F.col("exact").isNotNull()).cast("double"))
    return errors.groupBy(*by).agg(
        F.percentile("rel_err", 0.5).alias("median"), F.percentile("rel_err", 0.95).alias("p95"), F.max("rel_err").alias("worst"), miss.alias("missing_share")
    )


def worst_groups(errors: DataFrame, k: int, per_query: bool = False, ties: list[str] | None = None) -> DataFrame:
    """The k groups of greatest error, over all or of each query; ties by the key columns."""
    order = [F.col("rel_err").desc_nulls_last(), *[F.col(c) for c in (ties or [])]]
    if not per_query:
        return errors.orderBy(*order).limit(k)
    return errors.withColumn("place", F.row_number().over(Window.partitionBy("qid").orderBy(*order))).where(F.col("place") <= k)


def error_change(by_batch: DataFrame) -> DataFrame:
    """Error of each batch and its change from the batch before."""
    w = Window.partitionBy("method").orderBy("batch_id")
    return by_batch.withColumn("change", F.col("rel_err") - F.lag("rel_err").over(w))


def ratios(costs: DataFrame, base: str) -> DataFrame:
    """(engine, measure, value, ratio) against the base engine, by a self-join."""
    b = costs.where(F.col("engine") == base).select("measure", F.col("value").alias("base_value"))
    return costs.join(b, "measure").select("engine", "measure", "value", (F.col("value") / F.col("base_value")).alias("ratio"))


def speedup(times: DataFrame) -> DataFrame:
    """(workers, seconds, speedup) against one worker."""
    one = times.where("workers = 1").select(F.col("seconds").alias("one"))
    return times.crossJoin(F.broadcast(one)).select("workers", "seconds", (F.col("one") / F.col("seconds")).alias("speedup"))


@contextmanager
def timed(into: dict, name: str):
    """Wall seconds of a block."""
    began = time.perf_counter()
    yield
    into[name] = time.perf_counter() - began
