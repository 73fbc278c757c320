"""Approximate nearest neighbours: one navigable small-world hierarchy per shard.

A shard holds at most 131,072 vectors and ``SHARD_BYTES``, dealt by a hash of the id. Its graph is
kept as flat arrays: for every layer a (nodes, degree) table of neighbour numbers, -1
where empty. Building inserts batches of nodes: a batch searches the layers above
for entry points, then each of its layers with a beam, picks diverse neighbours and
links back. Beam search runs for many queries at once over those arrays. Equal
vectors of a shard are one node with all their ids. Shards' lists merge as a tree.

The index is a DataFrame, one row a node (its vector, its ids and its rows of the neighbour
tables), kept by a reliable checkpoint, so that no cell grows with a shard and lost tasks
don't build anew. A search brings each shard's rows to one task once, and all queries stream
past it. Every usable row is indexed. The beam grows with the square root of a shard's nodes
beyond the least shard size; README has the recall measured up to the largest.

Distances are Euclidean in double precision on the original vectors; ties go to the smaller
id. Null and zero vectors and vectors with null or non-finite components take no part;
vectors of unlike lengths never meet; rows that repeat an id and a vector count once; of
several queries with one id the least vector counts. Extra columns are ignored; an empty table
of either side gives an empty result, and fewer than k candidates give as many rows.
"""
from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut_lineage, table
from .vectors import bucket, distinct_queries, matrix, meet, merge_tree, parts, runs, shards_of, to_every_shard, usable

K, SHARDS = 10, (8192, 131_072, 64)  # least and most rows of a shard, and shards aimed at
DEGREE, BUILD_BEAM, SEARCH_BEAM, EXPAND, BATCH = 16, 64, 160, 4, 512
INDEX = "dims int, shard int, node int, entry boolean, level int, vector array<double>, ids array<long>, links array<int>"
LISTS = "query_id long, shard int, vec_id long, score double"


def levels_of(n: int, degree: int = DEGREE) -> np.ndarray:
    """Layer of each node, geometric, from a fixed pseudo-random sequence."""
    u = np.random.default_rng(n).random(n)
    return np.minimum(np.floor(-np.log(1 - u) / np.log(degree)), 4).astype(np.int64)


class Beam:
    """Best-first search of one layer for many queries at once."""

    def __init__(self, vectors: np.ndarray):
        self.vectors = vectors
        self.norms = np.einsum("ij,ij->i", vectors, vectors)

    def distances(self, q: np.ndarray, q_norm: np.ndarray, nodes: np.ndarray) -> np.ndarray:
        """Squared distance of each query to its row of nodes; inf where the node is -1."""
        safe = np.maximum(nodes, 0)
        d = self.norms[safe] - 2 * np.einsum("bkd,bd->bk", self.vectors[safe], q) + q_norm[:, None]
        return np.where(nodes < 0, np.inf, d)

    def search(self, q: np.ndarray, entry: np.ndarray, links: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        """(nodes, distances) of the ``width`` nearest found, nearest first, -1 where fewer."""
        rows = np.arange(len(q))
        q_norm = np.einsum("ij,ij->i", q, q)
        seen = np.zeros((len(q), len(links) + 1), dtype=bool)  # the last column stands for -1
        seen[:, -1] = True
        ids = np.full((len(q), width), -1)
        dist = np.full((len(q), width), np.inf)
        entry = entry[:, :width]
        for j in range(entry.shape[1]):
            again = seen[rows, entry[:, j]]
            entry[:, j] = np.where(again, -1, entry[:, j])
            seen[rows, entry[:, j]] = True
        ids[:, : entry.shape[1]] = entry
        dist[:, : entry.shape[1]] = self.distances(q, q_norm, entry)
        order = np.argsort(dist, axis=1, kind="stable")
        ids, dist = np.take_along_axis(ids, order, 1), np.take_along_axis(dist, order, 1)
        opened = ids < 0
        live = rows
        while live.size:
            # the nearest unopened of each beam
            rank = np.cumsum(~opened[live], axis=1)
            pick = ~opened[live] & (rank <= EXPAND)
            spot = np.where(pick, np.arange(width)[None, :], width)
            spot = np.sort(spot, axis=1)[:, :EXPAND]
            node = np.where(spot < width, ids[live[:, None], np.minimum(spot, width - 1)], -1)
            sub = opened[live]
            sub[pick] = True
            opened[live] = sub
            near = np.where(node[:, :, None] >= 0, links[np.maximum(node, 0)], -1).reshape(live.size, -1)
            near[seen[live[:, None], near]] = -1
            near = np.sort(near, axis=1)
            near[:, 1:][near[:, 1:] == near[:, :-1]] = -1  # met twice in this round
            seen[live[:, None], near] = True
            use = (near >= 0).any(axis=0)
            near = near[:, use]
            d = self.distances(q[live], q_norm[live], near)
            all_ids = np.concatenate([ids[live], near], axis=1)
            all_d = np.concatenate([dist[live], d], axis=1)
            all_open = np.concatenate([opened[live], near < 0], axis=1)
            order = np.argsort(all_d, axis=1, kind="stable")[:, :width]
            ids[live], dist[live] = np.take_along_axis(all_ids, order, 1), np.take_along_axis(all_d, order, 1)
            opened[live] = np.take_along_axis(all_open, order, 1)
            live = live[~opened[live].all(axis=1)]
        return ids, dist


def diverse(beam: Beam, cand: np.ndarray, dist: np.ndarray, most: int) -> np.ndarray:
    """Per row up to ``most`` candidates, nearest first, each nearer to the row's node
    than to those already taken; free places go to the nearest left out."""
    n, width = cand.shape
    v = beam.vectors[np.maximum(cand, 0)]
    norm = beam.norms[np.maximum(cand, 0)]
    between = norm[:, :, None] + norm[:, None, :] - 2 * np.matmul(v, v.transpose(0, 2, 1))
    taken = np.zeros((n, width), dtype=bool)
    count = np.zeros(n, dtype=np.int64)
    for j in range(width):
        near = np.where(taken, between[:, j, :], np.inf).min(axis=1)
        ok = (cand[:, j] >= 0) & (count < most) & (dist[:, j] <= near)
        taken[:, j] = ok
        count += ok
    priority = np.where(cand < 0, 3 * width, np.where(taken, 0, width) + np.arange(width)[None, :])
    order = np.argsort(priority, axis=1)[:, :most]
    got = np.take_along_axis(cand, order, 1)
    if got.shape[1] < most:
        got = np.pad(got, ((0, 0), (0, most - got.shape[1])), constant_values=-1)
    return got


def build_graph(vectors: np.ndarray, degree: int = DEGREE, width: int = BUILD_BEAM) -> tuple[list[np.ndarray], int]:
    """Neighbour tables, lowest layer first, and the entry node. The lowest layer has
    twice the degree."""
    n = len(vectors)
    level = levels_of(n, degree)
    if n:
        level[int(level.argmax())] = level.max()
    layers = [np.full((n, degree * (2 if k == 0 else 1)), -1, dtype=np.int64) for k in range(int(level.max(initial=0)) + 1)]
    beam = Beam(vectors)
    order = np.argsort(-level, kind="stable")  # top layers first, so that the entry stays
    entry, done = int(order[0]) if n else -1, 1
    while done < n:
        batch = order[done : done + min(BATCH, max(1, done // 2))]
        q = vectors[batch]
        at = np.full((len(batch), 1), entry)
        mutual = beam.norms[batch][:, None] + beam.norms[batch][None, :] - 2 * q @ q.T
        np.fill_diagonal(mutual, np.inf)
        for k in range(len(layers) - 1, -1, -1):
            mine = np.flatnonzero(level[batch] >= k)
            found, d = beam.search(q, at, layers[k], width if mine.size else 4)
            at = found[:, :1].copy() if not mine.size else found[:, :4].copy()
            at[at[:, 0] < 0, 0] = entry
            if not mine.size:
                continue
            links = layers[k]
            most = links.shape[1]
            # nodes of the batch that came in together are candidates as well
            peers = np.where(np.isin(np.arange(len(batch)), mine)[None, :], mutual[mine], np.inf)
            few = min(16, len(batch))
            close = np.argpartition(peers, few - 1, axis=1)[:, :few]
            close_d = np.take_along_axis(peers, close, 1)
            cand = np.concatenate([found[mine], np.where(np.isfinite(close_d), batch[close], -1)], axis=1)
            dist = np.concatenate([d[mine], close_d], axis=1)
            o = np.argsort(dist, axis=1, kind="stable")[:, :width]
            picked = diverse(beam, np.take_along_axis(cand, o, 1), np.take_along_axis(dist, o, 1), degree)
            links[batch[mine], :degree] = picked
            # links back: free places first, else choose anew among old and new
            to, by = picked.ravel(), np.repeat(batch[mine], picked.shape[1])
            to, by = to[to >= 0], by[to >= 0]
            o = np.argsort(to, kind="stable")
            to, by = to[o], by[o]
            nodes, start, new = np.unique(to, return_index=True, return_counts=True)
            fresh = np.full((len(nodes), int(new.max(initial=0))), -1, dtype=np.int64)
            fresh[np.repeat(np.arange(len(nodes)), new), np.arange(len(to)) - np.repeat(start, new)] = by
            both = np.concatenate([links[nodes], fresh], axis=1)
            both = np.sort(both, axis=1)[:, ::-1]
            both[:, 1:][both[:, 1:] == both[:, :-1]] = -1
            both = np.sort(both, axis=1)[:, ::-1]
            size = (both >= 0).sum(axis=1)
            simple = size <= most
            wide = max(most, both.shape[1])
            both = np.pad(both, ((0, 0), (0, wide - both.shape[1])), constant_values=-1)
            links[nodes[simple]] = both[simple][:, :most]
            full = np.flatnonzero(~simple)
            for lo in range(0, full.size, 256):
                part = full[lo : lo + 256]
                c = both[part][:, : int(size[part].max())]
                dc = beam.distances(vectors[nodes[part]], beam.norms[nodes[part]], c)
                o = np.argsort(dc, axis=1, kind="stable")[:, : 2 * most]
                links[nodes[part]] = diverse(beam, np.take_along_axis(c, o, 1), np.take_along_axis(dc, o, 1), most)
        done += len(batch)
    return layers, entry


def search_graph(vectors: np.ndarray, layers: list[np.ndarray], entry: int, q: np.ndarray, width: int) -> np.ndarray:
    """Node numbers of the nearest found for each query, -1 where fewer."""
    beam = Beam(vectors)
    at = np.full((len(q), 1), entry)
    for links in layers[:0:-1]:
        at = beam.search(q, at, links, 4)[0]
        at = np.where(at < 0, -1, at)
    return beam.search(q, at, layers[0], width)[0]


def node_rows(dims: int, shard: int, batches: list[pa.RecordBatch], step: int = 2048):
    """The index rows of a shard: its graph, cut by node."""
    pairs, vectors = [], []
    for batch in batches:  # repeated rows go batch by batch
        m, at = np.unique(matrix(batch.column("embedding"), dims), axis=0, return_inverse=True)
        both = np.unique(np.stack([at.ravel(), batch.column("vec_id").to_numpy()], axis=1), axis=0)
        vectors.append(m[both[:, 0]])
        pairs.append(both[:, 1])
    m, ids = np.concatenate(vectors), np.concatenate(pairs)
    vectors, node = np.unique(m, axis=0, return_inverse=True)
    own = np.unique(np.stack([node.ravel(), ids], axis=1), axis=0)
    starts = np.searchsorted(own[:, 0], np.arange(len(vectors) + 1))
    layers, entry = build_graph(vectors)
    present = np.stack([(x >= 0).any(axis=1) for x in layers], axis=1)
    level = (present * np.arange(1, len(layers) + 1)).max(axis=1, initial=1)  # layers with links
    for lo in range(0, len(vectors), step):
        hi = min(len(vectors), lo + step)
        flat = [np.concatenate([layers[k][i] for k in range(level[i])]) for i in range(lo, hi)]
        sizes = np.array([x.size for x in flat])
        lists = lambda offsets, values, kind: pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(offsets)], pa.int32()), pa.array(values, kind))
        yield pa.RecordBatch.from_arrays(
            [
                pa.array(np.full(hi - lo, dims), pa.int32()), pa.array(np.full(hi - lo, shard), pa.int32()), pa.array(np.arange(lo, hi), pa.int32()), pa.array(np.arange(lo, hi) == entry), pa.array(level[lo:hi], pa.int32()),
                lists(np.full(hi - lo, dims), vectors[lo:hi].ravel(), pa.float64()), lists(np.diff(starts[lo : hi + 1]), own[starts[lo] : starts[hi], 1], pa.int64()), lists(sizes, np.concatenate(flat), pa.int32()),
            ],
            names=["dims", "shard", "node", "entry", "level", "vector", "ids", "links"],
        )


def build_index(candidates: DataFrame, shard: int | None = None) -> tuple[DataFrame, int]:
    """One row a node, and the number of shards."""
    c = usable(candidates, zero=False)
    shards = parts(c.count(), shard) if shard else shards_of(c, *SHARDS)
    held = c.select("dims", bucket(shards, "shard").alias("shard"), F.lit(0).alias("side"), "vec_id", "embedding")
    dealt = held.repartition(shards, "dims", "shard").sortWithinPartitions("dims", "shard", "vec_id")

    def build(batches):
        at, waiting = None, []
        for dims, number, _, rows in runs(batches):
            if (dims, number) != at and at:
                yield from node_rows(*at, waiting)
                waiting = []
            at = (dims, number)
            waiting.append(rows)
        if at:
            yield from node_rows(*at, waiting)

    return cut_lineage(dealt.mapInArrow(build, INDEX)), shards


class Shard:
    """A shard's rows as flat arrays again."""

    def __init__(self, dims: int, batches: list[pa.RecordBatch]):
        self.vectors = np.concatenate([matrix(b.column("vector"), dims) for b in batches])
        n, depth = len(self.vectors), np.concatenate([b.column("level").to_numpy() for b in batches])
        self.entry = int(np.flatnonzero(np.concatenate([b.column("entry").to_numpy(zero_copy_only=False) for b in batches]).astype(bool))[0])
        self.ids = np.concatenate([b.column("ids").flatten().to_numpy() for b in batches])
        self.starts = np.r_[0, np.cumsum(np.concatenate([b.column("ids").value_lengths().to_numpy() for b in batches]))]
        links = np.concatenate([b.column("links").flatten().to_numpy() for b in batches])
        at = np.r_[0, np.cumsum(np.concatenate([b.column("links").value_lengths().to_numpy() for b in batches]))][:-1]
        self.layers = []
        for k in range(int(depth.max())):
            wide, on = DEGREE * (2 if k == 0 else 1), np.flatnonzero(depth > k)
            table_ = np.full((n, wide), -1, dtype=np.int64)
            table_[on] = links[at[on][:, None] + np.arange(wide)]
            at = at + wide
            self.layers.append(table_)

    def nearest(self, qid: np.ndarray, qm: np.ndarray, k: int, width: int) -> list[tuple[int, int, float]]:
        """(query id, id, distance) of the k nearest found of each query."""
        beam, out = max(k + 1, round(width * max(1.0, len(self.vectors) / SHARDS[0]) ** 0.5)), []
        for lo in range(0, len(qm), 256):
            for i, nodes in enumerate(search_graph(self.vectors, self.layers, self.entry, qm[lo : lo + 256], beam)):
                nodes = nodes[nodes >= 0]
                d = np.sqrt(((self.vectors[nodes] - qm[lo + i]) ** 2).sum(axis=1))
                best: list[tuple[float, int]] = []
                for j in np.argsort(d, kind="stable"):
                    if len(best) > k and d[j] > best[k][0]:
                        break
                    a, b = self.starts[nodes[j]], self.starts[nodes[j] + 1]
                    mine = self.ids[a : min(b, a + k + 1)]  # ascending: the first k but itself are enough
                    best += [(float(d[j]), int(x)) for x in mine if x != qid[lo + i]]
                    best.sort()
                out += [(int(qid[lo + i]), x, s) for s, x in best[:k]]
        return out


def search_index(queries: DataFrame, index: DataFrame, shards: int, k: int = K, width: int = SEARCH_BEAM) -> DataFrame:
    """query_id, rank, vec_id and score; every query meets every shard. The beam is ``width``
    in a shard of up to ``SHARDS[0]`` nodes and grows with the root of the nodes beyond."""
    def ask(shard: Shard, dims: int, number: int, batch: pa.RecordBatch) -> pa.RecordBatch:
        got = shard.nearest(batch.column("vec_id").to_numpy(), matrix(batch.column("embedding"), dims), k, width)
        q, ids, d = zip(*got) if got else ((), (), ())
        return pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array([number] * len(q), pa.int32()), pa.array(ids, pa.int64()), pa.array(d, pa.float64())], names=["query_id", "shard", "vec_id", "score"])

    q = to_every_shard(distinct_queries(usable(queries, zero=False)), shards)
    lists = meet(index, q, shards, ["node"], Shard, ask, LISTS)
    return merge_tree(lists, k, shards, [F.col("score"), F.col("vec_id")])


def op10_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return search_index(rows.where(F.col("vec_id") % 100 == 0), *build_index(rows))
