"""Uniform, stratified and split samples, all by hashes of a row key.

Taking the rows of least hash is a uniform sample without replacement that doesn't
depend on row order or on retries. A small share of a table is taken by a hash threshold, which
thins it in one scan, and bucket counts, which find the exact cut: what meets in a task is
one bucket, whatever the number of partitions.
"""
from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.lineage import cut_lineage, stored

SEED, TOP, BUCKETS, SHARE = 42, 100_000, 4096, 4


def sample_key(seed: int = SEED, key: str = "row_key") -> Column:
    return F.md5(F.concat_ws("|", F.col(key), F.lit(str(seed))).cast("binary"))


def reservoir_sample(df: DataFrame, n: int, seed: int = SEED, key: str = "row_key", rows: int | None = None) -> DataFrame:
    """``n`` rows with their sample_key; ``rows`` is the table's count if that is known. A sample
    of over 1 / ``SHARE`` of the table, up to ``TOP`` rows, is one top-n, which then moves no more than
    the table. Else counts of hash buckets tell which are taken whole, and only the one
    where the cut falls is ordered."""
    return least(df.withColumn("sample_key", sample_key(seed, key)), n, df.count() if rows is None else rows)


def nested_samples(df: DataFrame, sizes: list[int], rows: int, seed: int = SEED, key: str = "row_key") -> dict[int, DataFrame]:
    """``reservoir_sample`` of several sizes, written tables without the row key. The table is scanned
    for the largest only: its rows of least hash are the table's."""
    out, found, total = {}, df.withColumn("sample_key", sample_key(seed, key)), rows
    for n in sorted(set(sizes), reverse=True):
        found = out[n] = stored(least(found, n, total).drop(key))
        total = min(n, total)
    return out


def least(keyed: DataFrame, n: int, total: int) -> DataFrame:
    """The ``n`` of ``total`` rows whose sample_key is least."""
    if n >= total:
        return keyed
    if n <= TOP and total <= SHARE * n:
        return keyed.orderBy("sample_key").limit(n)
    most = min(2**32, int((n + 6 * math.sqrt(n) + 10) / total * 2**32) + 1)
    number = F.conv(F.substring("sample_key", 1, 8), 16, 10).cast("bigint")
    while True:
        bucket = F.floor(number * BUCKETS / most)
        thin = keyed.where(number < most)
        if n <= TOP:  # about as many rows as the sample: written once, so that the table isn't scanned again
            thin = cut_lineage(thin)
        taken, cut = 0, None
        for row in thin.groupBy(bucket.alias("b")).count().orderBy("b").collect():  # at most BUCKETS rows
            if taken + row["count"] >= n:
                cut = row["b"]
                break
            taken += row["count"]
        if cut is not None:
            return thin.where(bucket < cut).unionByName(thin.where(bucket == cut).orderBy("sample_key").limit(n - taken))
        most = min(2**32, 4 * most)  # rows that share a key can leave the threshold short


def bernoulli(df: DataFrame, fraction: float, seed: int = SEED, key: str = "row_key") -> DataFrame:
    """Rows whose hash, as a fraction, is below ``fraction``."""
    cut = f"{int(fraction * 2**32):08x}"
    return df.where(F.substring(sample_key(seed, key), 1, 8) < cut) if fraction < 1 else df


def stratified(df: DataFrame, by: list[str], cap: int, seed: int = SEED, key: str = "row_key") -> DataFrame:
    """At most ``cap`` rows of each group with the weight of the rows they stand for."""
    w = Window.partitionBy(*by)
    keyed = df.withColumn("sample_key", sample_key(seed, key))
    ranked = keyed.withColumns({"place": F.row_number().over(w.orderBy("sample_key")), "n_group": F.count(F.lit(1)).over(w)})
    return ranked.where(F.col("place") <= cap).withColumn("weight", F.col("n_group") / F.least(F.col("n_group"), F.lit(cap))).drop("place")


def split_bucket(buckets: int, seed: int = SEED, key: str = "row_key") -> Column:
    """0..buckets-1 from the hash: splits without replacement."""
    return F.conv(F.substring(sample_key(seed, key), 1, 8), 16, 10).cast("bigint") % buckets


def insert_batches(df: DataFrame, batches: int, each: int, seed: int = SEED, key: str = "row_key") -> DataFrame:
    """``batches`` disjoint batches of ``each`` rows, in hash order, with batch_id."""
    top = reservoir_sample(df, batches * each, seed, key)
    place = F.row_number().over(Window.orderBy("sample_key"))
    return top.withColumn("batch_id", ((place - 1) / each).cast("int"))


def reservoir_merge(df: DataFrame, n: int, seed: int = SEED) -> DataFrame:
    """A classic reservoir in each partition, merged by drawing from the partitions in
    proportion to the rows they have seen; at most n rows leave a partition."""
    columns = df.columns
    schema = df.schema.simpleString()[7:-1]

    def fill(batches):
        from pyspark import TaskContext

        rng = np.random.default_rng([seed, TaskContext.get().partitionId()])
        kept, seen = None, 0
        for frame in batches:
            frame = frame.reset_index(drop=True)
            tags = rng.random(len(frame))
            seen += len(frame)
            both = frame.assign(_tag=tags)
            kept = both if kept is None else pd.concat([kept, both], ignore_index=True)
            if len(kept) > n:
                kept = kept.nsmallest(n, "_tag")
        if kept is not None and len(kept):
            yield kept

    # the n least of independent uniform tags are a uniform sample whatever the partitioning
    return df.mapInPandas(fill, f"{schema}, _tag double").orderBy("_tag").limit(n).select(*columns)
