"""Encoders of categorical attributes: dictionaries (attr, value, vec).

Index encoders number the values of an attribute in ascending order, so ties cannot
arise. Skip-gram vectors come from pairs of values that share a row.
"""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

ONE_HOT_CAP = 4096


def bins_width(df: DataFrame, c: str, lo: float, hi: float, bins: int) -> Column:
    """Equal-width bin 0..bins-1 of a column; values outside go to the border bins."""
    at = F.floor((F.col(c) - lo) / (hi - lo) * bins)
    return F.greatest(F.lit(0), F.least(F.lit(bins - 1), at)).cast("int")


def bins_quantile(df: DataFrame, c: str, bins: int) -> DataFrame:
    """``df`` with <c>_bin by exact quantile edges; the edges are a scalar aggregate."""
    shares = [k / bins for k in range(1, bins)]
    edges = df.agg(F.percentile(F.col(c), shares).alias("edges"))
    return df.crossJoin(F.broadcast(edges)).withColumn(f"{c}_bin", F.size(F.filter("edges", lambda e: e < F.col(c)))).drop("edges")


def token(c: str, value: Column | None = None) -> Column:
    """``attribute_value``, so that equal values of two attributes differ."""
    v = (F.col(c) if value is None else value).cast("string")
    return F.concat_ws("_", F.lit(c), F.coalesce(v, F.lit("null")))


def tokens(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.select(*[token(c).alias(c) for c in columns])


def value_pairs(df: DataFrame, columns: list[str], targets: list[str]) -> DataFrame:
    """(target, context, weight): how often a target attribute's token shares a row with
    a token of another attribute. Pairs are pre-aggregated, so what is shuffled is
    bounded by vocabularies, not rows."""
    as_tokens = tokens(df, columns)
    pairs = F.array(*[F.struct(F.col(t).alias("target"), F.col(c).alias("context")) for t in targets for c in columns if c != t])
    return as_tokens.select(F.explode(pairs).alias("p")).groupBy("p.target", "p.context").agg(F.count(F.lit(1)).alias("weight"))


def value_index(df: DataFrame, c: str) -> DataFrame:
    """(attr, value, idx, size): distinct values numbered in ascending order. The
    vocabulary of one attribute is ordered, never the table."""
    values = df.select(F.col(c)).where(F.col(c).isNotNull()).distinct()
    idx = F.row_number().over(Window.orderBy(c)) - 1
    return values.select(F.lit(c).alias("attr"), F.col(c).cast("string").alias("value"), idx.alias("idx"), F.count(F.lit(1)).over(Window.partitionBy()).alias("size"))


def index_vectors(index: DataFrame, kind: str) -> DataFrame:
    """Dictionary of one attribute: onehot, dummy (first level dropped), binary or ordinal."""
    if kind == "ordinal":
        vec = F.array(F.col("idx").cast("double"))
    elif kind == "binary":
        width = F.length(F.bin(F.greatest(F.col("size") - 1, F.lit(1))))
        vec = F.transform(F.sequence(F.lit(1), width), lambda k: F.substring(F.lpad(F.bin("idx"), width, F.lit("0")), k, F.lit(1)).cast("double"))
    elif kind in ("onehot", "dummy"):
        first = 1 if kind == "dummy" else 0
        vec = F.filter(F.transform(F.sequence(F.lit(0), F.col("size") - 1), lambda k: F.when(k < first, -1.0).when(k == F.col("idx"), 1.0).otherwise(0.0)), lambda v: v >= 0)
    else:
        raise ValueError(f"no encoder {kind}")
    return index.select("attr", "value", vec.alias("vec"))


def dictionary(df: DataFrame, columns: tuple[str, ...], kind: str) -> DataFrame:
    """Dictionary of several attributes. One-hot and dummy refuse vocabularies above a
    cap: their width is the vocabulary."""
    parts = None
    for c in columns:
        index = value_index(df, c)
        if kind in ("onehot", "dummy") and df.select(c).distinct().limit(ONE_HOT_CAP + 1).count() > ONE_HOT_CAP:
            raise MemoryError(f"{kind} of {c}: more than {ONE_HOT_CAP} values")
        got = index_vectors(index, kind)
        parts = got if parts is None else parts.unionByName(got)
    return parts


def encode(df: DataFrame, columns: tuple[str, ...], vectors: DataFrame, out: str = "features") -> DataFrame:
    """``df`` with the columns' vectors end to end. A value without a vector gets its
    attribute's mean vector. The optimizer broadcasts the dictionary or shuffles."""
    if not columns:
        return df.withColumn(out, F.array(F.lit(1.0)))
    flat = vectors.select("attr", F.posexplode("vec").alias("pos", "v")).groupBy("attr", "pos").agg(F.avg("v").alias("v"))
    mean = flat.groupBy("attr").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "v"))), lambda p: p["v"]).alias("mean_vec"))
    for c in columns:
        own = vectors.where(F.col("attr") == c).select(F.col("value").alias(f"_value_{c}"), F.col("vec").alias(f"_vec_{c}"))
        fallback = mean.where(F.col("attr") == c).select(F.col("mean_vec").alias(f"_mean_{c}"))
        df = df.join(own, F.col(c).cast("string") == F.col(f"_value_{c}"), "left").join(F.broadcast(fallback), F.lit(True), "left")  # one row, none without any value
    vecs = [F.coalesce(F.col(f"_vec_{c}"), F.col(f"_mean_{c}"), F.array().cast("array<double>")) for c in columns]
    drop = [f"_{k}_{c}" for c in columns for k in ("value", "vec", "mean")]
    return df.withColumn(out, F.concat(*vecs)).drop(*drop)
