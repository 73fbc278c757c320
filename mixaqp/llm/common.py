"""Shared helpers: reading tables, the hold-out rule, bounded label samples and caches that
live as long as a Python worker."""
from __future__ import annotations

import sys

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.lineage import cut_lineage, stored  # noqa: F401 - used by the operators

CACHED_CHARS = 64  # longer strings are not kept in caches, whose bounds count entries
SHIFT = 48  # bits of a hash below its bucket's: 65,536 buckets


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold_remainder(doc_id: str | Column = "doc_id") -> Column:
    """crc32 of the id as text, modulo 5; null for a null id."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.crc32(c.cast("string").cast("binary")) % 5


def held_out(doc_id: str | Column = "doc_id") -> Column:
    """True where the remainder is 0; a null id is not held out."""
    return F.coalesce(fold_remainder(doc_id) == 0, F.lit(False))


def least_ids(df: DataFrame, seed: str, bound: int) -> DataFrame:
    """At most ``bound`` rows of distinct doc_id, those whose id hashes lowest. Sketches of the
    ids in each hash bucket tell how far the lowest reach, with half as many again to be safe,
    so that only rows up to there are put in order, whatever the number of partitions.
    ``df`` must have one row an id, or doc_id only."""
    h = F.xxhash64(F.lit(seed), "doc_id")
    reach = F.shiftright(h, SHIFT)
    taken, last = 0, None
    for row in df.groupBy(reach.alias("b")).agg(F.approx_count_distinct("doc_id", 0.1).alias("n")).orderBy("b").collect():  # at most 65,536 rows
        taken, last = taken + row["n"], row["b"]
        if taken >= 1.5 * bound:
            break
    low = df.where(F.lit(False) if last is None else reach <= last).distinct()
    return low.orderBy(h, "doc_id").limit(bound)


def label_sample(labels: DataFrame, value: Column, bound: int) -> DataFrame:
    """At most ``bound`` (doc_id, y) rows outside the held-out fold, drawn by a hash
    of the id. Rows with a null id or value are left out; of several rows for one
    id the largest value counts."""
    known = (
        labels.select(F.col("doc_id"), value.cast("int").alias("y"))
        .where(F.col("doc_id").isNotNull() & F.col("y").isNotNull() & (fold_remainder() != 0))
        .groupBy("doc_id")
        .agg(F.max("y").alias("y"))
    )
    return least_ids(known, "sample", bound)


def labelled_texts(docs: DataFrame, labels: DataFrame, value: Column, bound: int) -> DataFrame:
    """(doc_id, text, y), at most ``bound`` rows: of several texts of one id the least counts.
    The sample of labels is what is broadcast."""
    sample = label_sample(labels, value, bound)
    met = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(sample), "doc_id")
    return met.groupBy("doc_id").agg(F.min("text").alias("text"), F.max("y").alias("y"))


def worker_cache(name: str, make, version: str = ""):
    """A value that a Python worker process keeps between tasks, built on first use and
    again for another version. A worker keeps one value, so that the stages of a
    pipeline don't add up."""
    kept = sys.__dict__.setdefault("_mixaqp_worker_cache", {})
    if name not in kept or kept[name][0] != version:
        kept.clear()
        kept[name] = (version, make())
    return kept[name][1]


def bounded(cache: dict, most: int) -> dict:
    """Empties a cache that has outgrown its bound."""
    if len(cache) > most:
        cache.clear()
    return cache
