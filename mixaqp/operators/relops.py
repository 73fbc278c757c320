"""Relational operators around the methods: joins by range, time and interval, moments,
top rows per group, and comparisons."""
from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

TIE = 1e-11  # relative errors nearer than sums of doubles are exact


def sim_price() -> Column:
    """A price that makes ten classes of like suppliers."""
    return F.col("l_extendedprice") * (1 + (F.col("l_suppkey") % 10) / 5.0)


def range_join(data: DataFrame, ranges: DataFrame, x: str, width: float) -> DataFrame:
    """``data`` rows with every range [lo, hi] that holds their x: an equi-join on bins of
    ``width`` that ranges are expanded to, then the exact test. No nested loop."""
    bins = ranges.withColumn("_bin", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    met = data.withColumn("_bin", F.floor(F.col(x) / width)).join(bins, "_bin")
    return met.where(F.col(x).between(F.col("lo"), F.col("hi"))).drop("_bin")


SHORT_HISTORY, SPANS = 10_000, 256


def asof(left: DataFrame, right: DataFrame, at: str, since: str, values: list[str]) -> DataFrame:
    """``left`` with the right row in force at ``at``. A history of up to ``SHORT_HISTORY`` rows
    becomes one sorted array that each row searches; a longer one is cut into spans of time, see
    ``asof_spans``."""
    if right.limit(SHORT_HISTORY + 1).count() > SHORT_HISTORY:
        return asof_spans(left, right, at, since, values)
    rows = F.sort_array(F.collect_list(F.struct(F.col(since), *[F.col(v) for v in values])))
    history = right.agg(rows.alias("_history"))
    met = left.crossJoin(F.broadcast(history)).withColumn("_row", F.element_at(F.filter("_history", lambda r: r[since] <= F.col(at)), -1))
    return met.withColumns({v: F.col("_row")[v] for v in values}).drop("_history", "_row")


def asof_spans(left: DataFrame, right: DataFrame, at: str, since: str, values: list[str], spans: int = SPANS) -> DataFrame:
    """The same for long histories without a key: quantiles of the history cut time into spans,
    each a key of its own, and a span starts with the last row of the spans before it."""
    cuts = right.agg(F.percentile_approx(since, [k / spans for k in range(1, spans)], 10_000).alias("c")).first()["c"] or []
    edges = F.array(*[F.lit(c) for c in sorted(set(cuts))]) if cuts else F.array().cast("array<double>")
    span = lambda c: F.size(F.filter(edges, lambda e: e <= F.col(c)))
    r = right.select(since, *values, span(since).alias("_span"))
    # the last row of each span, carried into all later ones until another takes over: spans of them
    last = r.groupBy("_span").agg(F.max(F.struct(F.col(since), *values)).alias("_last"))
    carried = last.select((F.col("_span") + 1).alias("_first"), "_last", F.coalesce(F.lead("_span").over(Window.orderBy("_span")), F.lit(len(set(cuts)))).alias("_until"))
    carried = carried.where("_first <= _until").select(F.explode(F.sequence("_first", "_until")).alias("_span"), "_last").select("_last.*", "_span")
    return asof_keyed(left.withColumn("_span", span(at)), r.unionByName(carried), "_span", at, since, values).drop("_span")


def asof_keyed(left: DataFrame, right: DataFrame, key: str, at: str, since: str, values: list[str]) -> DataFrame:
    """The same per key for long histories: both sides in one order per key, the last right
    row carried forward."""
    r = right.select(key, F.col(since).alias("_t"), F.struct(*values).alias("_row"), F.lit(0).alias("_side"))
    both = left.withColumns({"_t": F.col(at), "_side": F.lit(1)}).unionByName(r, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    got = both.withColumn("_row", F.last("_row", ignorenulls=True).over(w)).where("_side = 1")
    return got.withColumns({v: F.col("_row")[v] for v in values}).drop("_t", "_row", "_side")


def interval_join(a: DataFrame, b: DataFrame, key: str, x: str, width: float, ident: str) -> DataFrame:
    """Pairs of one key with 0 <= b.x - a.x <= width and unlike ids: an equi-join on key and
    bin, each a-row looking into its bin and the next."""
    left = a.select(F.col(key).alias("_k"), F.col(x).alias("a_x"), F.col(ident).alias("a_id"), F.explode(F.array(F.floor(F.col(x) / width), F.floor(F.col(x) / width) + 1)).alias("_bin"))
    right = b.select(F.col(key).alias("_k"), F.col(x).alias("b_x"), F.col(ident).alias("b_id"), F.floor(F.col(x) / width).alias("_bin"))
    met = left.join(right, ["_k", "_bin"])
    return met.where((F.col("a_id") != F.col("b_id")) & (F.col("b_x") - F.col("a_x") >= 0) & (F.col("b_x") - F.col("a_x") <= width)).select(F.col("_k").alias(key), "a_id", "b_id", "a_x", "b_x")


def moments(df: DataFrame, keys: list[str], v: str) -> DataFrame:
    """(keys..., n, mean, m2): mergeable moments without cancellation."""
    return df.groupBy(*keys).agg(F.count(v).alias("n"), F.avg(v).alias("mean"), (F.var_pop(v) * F.count(v)).alias("m2"))


def merge_moments(parts: DataFrame, keys: list[str]) -> DataFrame:
    """Moments of unions of groups: (keys..., n, mean, variance)."""
    both = parts.groupBy(*keys).agg(
        F.sum("n").alias("n"), (F.sum(F.col("n") * F.col("mean")) / F.sum("n")).alias("mean"),
        F.sum("m2").alias("within"), F.sum(F.col("n") * F.col("mean") * F.col("mean")).alias("square"),
    )
    between = F.col("square") - F.col("n") * F.col("mean") * F.col("mean")
    return both.select(*keys, "n", "mean", ((F.col("within") + between) / F.col("n")).alias("variance"))


def top_per_group(df: DataFrame, keys: list[str], order: list[Column], k: int) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy(*order)
    return df.withColumn("_place", F.row_number().over(w)).where(F.col("_place") <= k).drop("_place")


def winsorised(v: Column, lo: float, hi: float, missing: float) -> Column:
    """NaN and null become ``missing``, the rest is clipped to [lo, hi]."""
    return F.greatest(F.lit(lo), F.least(F.lit(hi), F.coalesce(F.nanvl(v, F.lit(None).cast("double")), F.lit(missing))))


def heavy_groups(df: DataFrame, key: str, k: int) -> DataFrame:
    """(value, n): approximate counts of the k heaviest values, one small sketch a task."""
    top = df.agg(F.expr(f"approx_top_k({key}, {k})").alias("top"))
    return top.select(F.explode("top").alias("t")).select(F.col("t.item").cast("string").alias("value"), F.col("t.count").alias("n"))


def compare_answers(a: DataFrame, b: DataFrame) -> DataFrame:
    """(qid, groups, first_nearer): per query, in how many groups the first answer's error is
    smaller; the groups of one query meet in Python. Errors of the same value differ by the order
    in which sums were added up: those within ``TIE`` are equal. A null group meets none."""
    def nearer(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        both = x.dropna(subset="l_suppkey").merge(y.dropna(subset="l_suppkey"), on=["qid", "l_suppkey"], suffixes=("_a", "_b"))
        less = both["rel_err_a"] < both["rel_err_b"] - TIE
        return pd.DataFrame({"qid": [int(both["qid"].iloc[0])] if len(both) else [], "groups": [len(both)] if len(both) else [], "first_nearer": [int(less.sum())] if len(both) else []})

    return a.groupBy("qid").cogroup(b.groupBy("qid")).applyInPandas(nearer, "qid int, groups long, first_nearer long")
