"""Exact top-k search by tiled matrix products.

Vectors become whole numbers, floor(1024 x). Candidates are dealt over shards by a hash
of their id, bounded by rows and by bytes, and each shard meets all queries, which stream
past it: a batch of queries multiplies the shard tile by tile, a partial selection keeps k
a tile and query, and the shards' lists merge as a tree. The query set, a hundredth of all
rows, is what is copied, once for each shard; candidates move once.

A product is exact: in double precision while |x|.|y| cannot reach 2^53, else in
64-bit or unbounded integers; a score beyond 64 bits raises an error. Vectors of
unlike lengths never meet. Rows that repeat an id count once, by their least vector;
a query's own id is no candidate of its. Ties in score go to the smaller id. Extra columns
are ignored; an empty table of either side, or one without a usable vector, gives an
empty result, and fewer than k candidates give as many rows.
"""
from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table
from .vectors import bucket, distinct_queries, matrix, meet, merge_tree, parts, shards_of, to_every_shard, usable

K, SCALE, TILE = 10, 1024, 4096
SHARDS = (16_384, 262_144, 64)  # least and most rows of a shard, and shards aimed at
LISTS = "query_id long, shard int, vec_id long, score long"


def whole(m: np.ndarray, scale: int) -> np.ndarray:
    """floor(scale * x); objects of unbounded size where 64 bits don't do."""
    m = np.floor(m * scale)
    return m.astype(np.int64) if not m.size or np.abs(m).max() < 2.0**62 else np.array([[int(x) for x in r] for r in m], dtype=object)


def first_rows(ids: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One row for each id."""
    if np.unique(ids).size < ids.size:
        order = np.lexsort((*m.T[::-1], ids))
        order = order[np.r_[True, np.diff(ids[order]) > 0]]
        ids, m = ids[order], m[order]
    return ids, m


def tile_scores(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    if q.dtype == object or c.dtype == object:
        got = q.astype(object) @ c.astype(object).T
        if max(abs(int(x)) for x in (got.max(), got.min())) >= 2**63:
            raise OverflowError("a score does not fit 64 bits")
        return got.astype(np.int64)
    bound = float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * q.shape[1]
    if bound < 2.0**53:
        return (q.astype(np.float64) @ c.astype(np.float64).T).astype(np.int64)
    return q @ c.T if bound < 2.0**62 else tile_scores(q.astype(object), c.astype(object))


def select(score: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Per row the k highest scores, ties to smaller ids; partial selection first."""
    if score.shape[1] > k:
        cut = np.partition(score, score.shape[1] - k, axis=1)[:, score.shape[1] - k]
        row, col = np.nonzero(score >= cut[:, None])
    else:
        row, col = np.nonzero(np.ones_like(score, dtype=bool))
    order = np.lexsort((ids[col], -score[row, col], row))
    row, col = row[order], col[order]
    place = np.arange(row.size) - np.searchsorted(row, row)
    return row[place < k], col[place < k]


def load(dims: int, batches: list[pa.RecordBatch], scale: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids and whole vectors of a shard, one row for each id; repeated rows go batch by batch."""
    ids, rows = np.zeros(0, dtype=np.int64), np.zeros((0, dims))
    kept = []
    for batch in batches:
        got = first_rows(batch.column("vec_id").to_numpy(), matrix(batch.column("embedding"), dims))
        if ids.size and got[0].size and got[0][0] == ids[-1]:  # rows come by id: only the border can repeat
            border = first_rows(np.r_[ids[-1:], got[0][:1]], np.r_[rows[-1:], got[1][:1]])
            kept[-1] = (kept[-1][0][:-1], kept[-1][1][:-1])
            got = (got[0], np.r_[border[1], got[1][1:]])
        ids, rows = got
        kept.append(got)
    ids, rows = (np.concatenate(x) for x in zip(*kept))
    return ids, whole(rows, scale)


def best_of(qid: np.ndarray, qm: np.ndarray, cid: np.ndarray, cm: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query ids, candidate ids, scores): the k best of a shard for each query."""
    lowest, kept = np.iinfo(np.int64).min, []
    for b in range(0, cid.size, TILE):
        ids = cid[b : b + TILE]
        s = tile_scores(qm, cm[b : b + TILE])
        own = qid[:, None] == ids[None, :]
        # its own id leaves its place to the next best
        row, col = select(np.where(own, lowest, s), ids, k)
        ok = ~own[row, col]
        kept.append((row[ok], ids[col[ok]], s[row[ok], col[ok]]))
    row, ids, s = (np.concatenate(x) for x in zip(*kept))
    order = np.lexsort((ids, -s, row))
    row, ids, s = row[order], ids[order], s[order]
    best = np.arange(row.size) - np.searchsorted(row, row) < k
    return qid[row[best]], ids[best], s[best]


def top_k(queries: DataFrame, candidates: DataFrame, k: int = K, scale: int = SCALE, shard: int | None = None) -> DataFrame:
    """query_id, rank, vec_id and score over frames of vec_id and embedding."""
    c = usable(candidates)
    shards = parts(c.count(), shard) if shard else shards_of(c, *SHARDS)

    def ask(loaded, dims: int, number: int, batch: pa.RecordBatch) -> pa.RecordBatch:
        cid, cm = loaded
        qid, qm = batch.column("vec_id").to_numpy(), whole(matrix(batch.column("embedding"), dims), scale)
        got = [best_of(qid[a : a + TILE // 4], qm[a : a + TILE // 4], cid, cm, k) for a in range(0, qid.size, TILE // 4)]
        q, ids, s = (np.concatenate(x) for x in zip(*got))
        return pa.RecordBatch.from_arrays([pa.array(q), pa.array(np.full(q.size, number, dtype=np.int32)), pa.array(ids), pa.array(s)], names=["query_id", "shard", "vec_id", "score"])

    held = c.select("dims", bucket(shards, "shard").alias("shard"), "vec_id", "embedding")
    lists = meet(held, to_every_shard(distinct_queries(usable(queries)), shards), shards, ["vec_id"], lambda dims, rows: load(dims, rows, scale), ask, LISTS)
    return merge_tree(lists, k, shards, [-F.col("score"), F.col("vec_id")])


def op3_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return top_k(rows.where(F.col("vec_id") % 100 == 0), rows)


OP3_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS e
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id,
         CAST(list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.e) = len(c.e)
  WHERE q.vec_id % 100 = 0
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
  FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""
