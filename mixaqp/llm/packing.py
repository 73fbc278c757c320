"""Packing documents into sequences by linear grouping, from a histogram of lengths.

A document is its token ids and one end id; only a longer one is cut, from its end
backwards into full pieces, so that the first piece may be shorter. Lengths are
whole numbers up to the capacity, hence the whole packing problem is a histogram
of at most ``capacity`` counts, whatever the number of documents:

1. sizes above ``capacity * small`` are put in order and cut into groups of equal
   cardinality; each group counts as its largest size;
2. a configuration program over those few sizes is solved by column generation
   and rounded down;
3. the slots of each configuration are filled with actual lengths, as runs of
   equal sequences, which frees the gap that rounding up had reserved;
4. what is left, and all small pieces, go by best fit into the runs' gaps and then
   into new sequences.

The plan is a bounded list of runs (length, ranks lo..hi, first sequence, offset);
a piece finds its run by its rank among pieces of its length. Ranks come from a
window over (length, salt), the salt being a hash of the checkpointed partition that holds
the piece: neither a common length nor rows that repeat an id meet in one task.

Null text counts as empty (only the end id); extra columns are ignored; repeated
rows and rows without an id are separate documents; texts of any length are encoded
whole; an empty table gives an empty result.
"""
from __future__ import annotations

import math
import zlib
from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut_lineage, table, worker_cache
from .token_counts import vocabulary_path

CAPACITY, END_ID = 1024, 2
TWIN = "byte_bpe_50k.tiktoken"
SALTS, PER_SALT = 256, 1_000_000  # at least so many salts, one more for so many pieces
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


class Encoder:
    """Ids of whole texts as little-endian bytes, those of tokenizers for the file at
    ``path``. ``ranks`` names a file of the same vocabulary for tiktoken, which gives the
    same ids in a quarter of the time; texts that hold a special string, and all
    texts where there is no such file, go to tokenizers itself."""

    def __init__(self, path: str, ranks: str | None, pattern: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.twin = None
        if ranks:
            import base64

            import tiktoken

            with open(ranks, "rb") as f:
                held = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.twin = tiktoken.Encoding("twin", pat_str=pattern, mergeable_ranks=held, special_tokens={})

    def encode(self, text: str) -> bytes:
        if self.twin is None or any(s in text for s in self.special):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
        return self.twin.encode_to_numpy(text, disallowed_special=()).astype("<u4").tobytes()


def token_pieces(docs: DataFrame, path: str | None = None, ranks: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID, step: int = 256) -> DataFrame:
    """The pieces of every document, with the CRC of their ids. Without ``path`` both files
    are the default vocabulary's."""
    from mixaqp import _tokenizer_assets

    pattern = _tokenizer_assets.PATTERN
    if path is None:
        path, ranks = vocabulary_path(), vocabulary_path(TWIN)
    end = np.array([end_id], dtype="<u4").tobytes()

    def run(batches):
        encoder = worker_cache("encoder", lambda: Encoder(path, ranks, pattern), f"{path} {ranks}")
        for batch in batches:
            for lo in range(0, batch.num_rows, step):
                part = batch.slice(lo, step)
                rows = []
                for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    ids = encoder.encode(text or "") + end
                    n, at, k = len(ids) // 4, 0, 0
                    size = n % capacity or capacity
                    while at < n:
                        rows.append((doc, k, at, size, zlib.crc32(ids[4 * at : 4 * (at + size)])))
                        at, k, size = at + size, k + 1, capacity
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, PIECES)


# --- the plan ---------------------------------------------------------------


def knapsack(sizes: list[int], values: np.ndarray, capacity: int) -> np.ndarray:
    """The configuration of greatest value: how often each size is used."""
    best, last = np.zeros(capacity + 1), np.full(capacity + 1, -1)
    s = np.array(sizes)
    for c in range(int(s.min()), capacity + 1):
        fit = np.flatnonzero(s <= c)
        v = best[c - s[fit]] + values[fit]
        k = int(v.argmax())
        if v[k] > best[c - 1]:
            best[c], last[c] = v[k], fit[k]
        else:
            best[c], last[c] = best[c - 1], -1
    use, c = np.zeros(len(sizes), dtype=np.int64), capacity
    while c > 0:
        if last[c] < 0:
            c -= 1
        else:
            use[last[c]] += 1
            c -= sizes[last[c]]
    return use


def configurations(sizes: list[int], demand: list[int], capacity: int, rounds: int = 400) -> list[tuple[np.ndarray, float]]:
    """Configuration program by column generation with a revised simplex."""
    k = len(sizes)
    columns = [np.eye(k, dtype=np.int64)[i] * (capacity // sizes[i]) for i in range(k)]
    basis, b = list(range(k)), np.array(demand, dtype=float)
    inverse = np.diag([1.0 / c[i] for i, c in enumerate(columns)])
    x = inverse @ b
    for step in range(rounds):
        if step % 50 == 49:
            inverse = np.linalg.inv(np.array([columns[j] for j in basis], dtype=float).T)
            x = inverse @ b
        dual = inverse.sum(axis=0)
        new = knapsack(sizes, dual, capacity)
        if dual @ new <= 1 + 1e-7:
            break
        way = inverse @ new
        up = way > 1e-9
        ratio = np.where(up, x / np.where(up, way, 1), np.inf)
        out = int(ratio.argmin())
        columns.append(new)
        basis[out] = len(columns) - 1
        pivot = inverse[out] / way[out]
        inverse = inverse - np.outer(way, pivot)
        inverse[out] = pivot
        x = inverse @ b
    return [(columns[j], max(0.0, v)) for j, v in zip(basis, x)]


def linear_grouping(count: np.ndarray, capacity: int, groups: int, small: float) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Runs (length, rank lo, rank hi, first sequence, offset) for all pieces of the
    histogram ``count`` (index: length), and the number of sequences."""
    runs: list[tuple[int, int, int, int, int]] = []
    used = np.zeros(capacity + 1, dtype=np.int64)  # ranks given out, by length
    sequences = 0

    def place(length: int, n: int, first: int, offset: int) -> None:
        runs.append((length, int(used[length]), int(used[length]) + n, first, offset))
        used[length] += n

    # whole sequences
    if count[capacity]:
        place(capacity, int(count[capacity]), 0, 0)
        sequences = int(count[capacity])
    gaps: dict[int, list[tuple[int, int]]] = {}  # gap: (first sequence, how many)
    large = [(s, int(count[s])) for s in range(capacity - 1, int(capacity * small), -1) if count[s]]
    total = sum(n for _, n in large)
    left = count.copy()
    left[capacity] = 0
    if total:
        each, grouped, room = math.ceil(total / groups), [], 0
        for s, n in large:
            while n:
                if not room:
                    if grouped and grouped[-1][0] == s:
                        grouped[-1][1].append([s, 0])
                    else:
                        grouped.append((s, [[s, 0]]))
                    room = each
                members = grouped[-1][1]
                if members[-1][0] != s:
                    members.append([s, 0])
                take = min(n, room)
                members[-1][1] += take
                n, room = n - take, room - take
        sizes = [g[0] for g in grouped]
        demand = [sum(n for _, n in g[1]) for g in grouped]
        for use, times in configurations(sizes, demand, capacity):
            times = int(times + 1e-6)
            slots = [g for g, n in enumerate(use) for _ in range(n)]
            times = min([times, *(demand[g] // int(use[g]) for g in set(slots))])
            if not times or not slots:
                continue
            for g in set(slots):
                demand[g] -= int(use[g]) * times
            # one run of members for each slot, then cut where any slot changes length
            filled = []
            for g in slots:
                need, row = times, []
                while need:
                    member = grouped[g][1][0]
                    take = min(need, member[1])
                    if take:
                        row.append([member[0], take])
                    member[1] -= take
                    need -= take
                    if not member[1]:
                        grouped[g][1].pop(0)
                filled.append(row)
            while filled[0]:
                n = min(row[0][1] for row in filled)
                offset = 0
                for row in filled:
                    place(row[0][0], n, sequences, offset)
                    left[row[0][0]] -= n
                    offset += row[0][0]
                    row[0][1] -= n
                    if not row[0][1]:
                        row.pop(0)
                if offset < capacity:
                    gaps.setdefault(capacity - offset, []).append((sequences, n))
                sequences += n
    # best fit, longest first, run by run
    open_gaps = sorted(gaps)

    def opened(gap: int, first: int, n: int) -> None:
        if gap and n:
            if gap not in gaps:
                gaps[gap] = []
                open_gaps.insert(bisect_left(open_gaps, gap), gap)
            gaps[gap].append((first, n))

    for s in range(capacity - 1, 0, -1):
        n = int(left[s])
        while n:
            at = bisect_left(open_gaps, s)
            if at < len(open_gaps):
                gap = open_gaps[at]
                first, m = gaps[gap].pop()
                if not gaps[gap]:
                    del gaps[gap]
                    open_gaps.pop(at)
            else:
                gap, first, m = capacity, sequences, math.ceil(n / (capacity // s))
                sequences += m
            q = min(gap // s, n)
            full = min(m, n // q)
            for j in range(q):
                place(s, full, first, capacity - gap + j * s)
            opened(gap - q * s, first, full)
            n -= full * q
            if full < m and n and n < q:
                for j in range(n):
                    place(s, 1, first + full, capacity - gap + j * s)
                opened(gap - n * s, first + full, 1)
                full, n = full + 1, 0
            opened(gap, first + full, m - full)
    return runs, sequences


def packing_plan(count: np.ndarray, capacity: int = CAPACITY, groups: tuple[int, ...] = (24, 96), small: tuple[float, ...] = (1 / 8, 1 / 3, 1 / 2)) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """The best of a few group numbers and borders of smallness."""
    return min((linear_grouping(count, capacity, k, s) for k in groups for s in small), key=lambda p: p[1])


# --- the operator -----------------------------------------------------------


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` with sequence_id and offset. The pieces are kept by a reliable
    checkpoint, since ranks and plan must see the same rows."""
    pieces = cut_lineage(pieces)
    n = pieces.count()
    salts = max(SALTS, math.ceil(n / PER_SALT))
    # a partition of a checkpoint is the same whenever it is read
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64(F.spark_partition_id()), F.lit(salts)))
    counts = salted.groupBy("length", "salt").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    starts = cut_lineage(counts.select("length", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"), "n"))
    count = np.zeros(capacity + 1, dtype=np.int64)
    for row in starts.groupBy("length").agg(F.sum("n").alias("n")).collect():  # at most ``capacity`` rows
        count[row["length"]] = row["n"]
    runs, _ = packing_plan(count, capacity)
    by_length: dict[int, np.ndarray] = {}
    for length in {r[0] for r in runs}:
        by_length[length] = np.array(sorted(r[1:] for r in runs if r[0] == length), dtype=np.int64)
    plan = pieces.sparkSession.sparkContext.broadcast(by_length)  # bounded by capacity, not by rows

    def find(batches):
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            sequence, offset = np.zeros(length.size, dtype=np.int64), np.zeros(length.size, dtype=np.int64)
            for s in np.unique(length):
                mine, run = np.flatnonzero(length == s), plan.value[int(s)]
                at = np.searchsorted(run[:, 0], rank[mine], side="right") - 1
                sequence[mine] = run[at, 2] + rank[mine] - run[at, 0]
                offset[mine] = run[at, 3]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence), pa.array(offset)], names=[*batch.schema.names[:5], "sequence_id", "offset"])

    inside = Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "start", "ids_crc32")  # rows equal in all may trade places
    ranked = salted.join(starts.drop("n"), ["length", "salt"]).select(
        "doc_id", "piece", "start", "length", "ids_crc32", (F.col("first") + F.row_number().over(inside) - 1).alias("rank")
    )
    return ranked.mapInArrow(find, PIECES + ", sequence_id long, offset long")


def pack_documents(docs: DataFrame, path: str | None = None, ranks: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    return pack(token_pieces(docs, path, ranks, capacity), capacity)


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))
