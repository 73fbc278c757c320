"""What the two vector searches share: usable rows, shards of a bounded size that meet all
queries, and merging of top lists as a tree.

A shard's rows travel to one task once; queries travel to every shard and stream past it, so
neither side is held whole and the larger one never moves twice.
"""
from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FAN_IN = 32
SHARD_BYTES = 256 << 20  # of a shard's vectors in double precision


def usable(df: DataFrame, zero: bool = True) -> DataFrame:
    """vec_id, embedding and dims of rows that take part: non-null id and
    vector, at least one component, all components present and finite; without
    ``zero`` the zero vector stays out too."""
    v = F.col("embedding")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    if not zero:
        fine = fine & F.exists(v, lambda x: x != 0)
    return (
        df.select(F.col("vec_id").cast("long").alias("vec_id"), F.concat("embedding").alias("embedding"))
        .where(F.col("vec_id").isNotNull() & v.isNotNull() & (F.size("embedding") > 0) & F.coalesce(fine, F.lit(False)))
        .withColumn("dims", F.size("embedding"))
    )


def distinct_queries(q: DataFrame) -> DataFrame:
    """One row for each id and number of dimensions, the least vector."""
    return q.groupBy("vec_id", "dims").agg(F.min("embedding").alias("embedding")).select("vec_id", "embedding", "dims")


def parts(n: int, each: int) -> int:
    return max(1, math.ceil(n / each))


def shards_of(candidates: DataFrame, least: int, most: int, share: int) -> int:
    """Shards for a frame of vec_id and dims: 1 / share of all rows each within bounds, and never
    over ``SHARD_BYTES``. Larger shards mean fewer copies of the queries; the bounds are
    what a task holds."""
    n, dims = candidates.agg(F.count(F.lit(1)), F.max("dims")).first()
    fits = max(1, SHARD_BYTES // (8 * (dims or 1)))
    return parts(n, min(fits, most, max(least, n // share)))


def bucket(n: int, seed: str) -> Column:
    return F.pmod(F.xxhash64(F.lit(seed), "vec_id"), F.lit(n)).cast("int")


def matrix(column: pa.ChunkedArray | pa.Array, dims: int) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(-1, dims).astype(np.float64)


def to_every_shard(queries: DataFrame, shards: int) -> DataFrame:
    """(dims, shard, vec_id, embedding), a row for each shard."""
    return queries.select("dims", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), "vec_id", "embedding")


def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, int, pa.RecordBatch]]:
    """(dims, shard, side, rows): sorted batches cut where one of the three changes."""
    for batch in batches:
        if not batch.num_rows:
            continue
        key = np.stack([batch.column(n).to_numpy(zero_copy_only=False) for n in ("dims", "shard", "side")], axis=1)
        edges = np.r_[0, np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1, len(key)]
        for lo, hi in zip(edges[:-1], edges[1:]):
            yield (*map(int, key[lo]), batch.slice(lo, hi - lo))


def meet(held: DataFrame, queries: DataFrame, shards: int, order: list[str], load: Callable, ask: Callable, schema: str) -> DataFrame:
    """Each shard's rows of ``held`` (dims, shard and more), in the order given, go to
    ``load(dims, batches)``; every batch of queries (dims, shard, vec_id, embedding) then to
    ``ask(loaded, dims, shard, batch)``, which gives a batch of ``schema``. One shard is in
    memory at a time."""
    both = held.withColumn("side", F.lit(0)).unionByName(queries.withColumn("side", F.lit(1)), allowMissingColumns=True)
    dealt = both.repartition(shards, "dims", "shard").sortWithinPartitions("dims", "shard", "side", *order)

    def run(batches):
        at, waiting, loaded = None, [], None
        for dims, shard, side, rows in runs(batches):
            if (dims, shard) != at:
                at, waiting, loaded = (dims, shard), [], None
            if side == 0:
                waiting.append(rows)
                continue
            if loaded is None and waiting:
                loaded, waiting = load(dims, waiting), []
            if loaded is not None:
                yield ask(loaded, dims, shard, rows)

    return dealt.mapInArrow(run, schema)


def merge_tree(lists: DataFrame, k: int, shards: int, best_first: list[Column]) -> DataFrame:
    """(query_id, shard, vec_id, score) to (query_id, rank, vec_id, score): the top k of
    every ``FAN_IN`` shards, level by level, so that no step gathers over
    ``FAN_IN * k`` rows. An id and score met twice counts once. ``best_first`` are
    the fields of the order as columns over (vec_id, score)."""
    def top(df: DataFrame, keys: list) -> DataFrame:
        entry = F.struct(*[c.alias(f"o{i}") for i, c in enumerate(best_first)], F.col("vec_id"), F.col("score"))
        return df.groupBy(*keys).agg(F.slice(F.array_sort(F.array_distinct(F.collect_list(entry))), 1, k).alias("best"))

    level = lists
    while shards > FAN_IN:
        shards = parts(shards, FAN_IN)
        level = top(level.withColumn("shard", F.floor(F.col("shard") / FAN_IN)), ["query_id", "shard"])
        level = level.select("query_id", "shard", F.explode("best").alias("b")).select("query_id", "shard", "b.vec_id", "b.score")
    done = top(level, ["query_id"]).select("query_id", F.posexplode("best").alias("at", "b"))
    return done.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), "b.vec_id", "b.score")
