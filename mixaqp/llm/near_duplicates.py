"""Near-duplicate join on five-word shingles with Bayesian candidate pruning.

A text is the set of its five-word shingles (words: runs of non-blank characters; a
text of one to four words has the one shingle it is). Two rows are linked if the
Jaccard similarity of their sets is at least ``THRESHOLD``; classes are connected
components of links. A class id is its smallest doc_id.

1. Rows with equal sets collapse to their smallest id and a count.
2. Each set gets a signature of one-byte MinHash values; a band is a few of them.
   Bands that two or more sets share are buckets. Within a bucket, pairs are
   compared value by value and dropped as soon as the posterior probability that
   their similarity reaches the threshold falls below ``TOLERANCE``. Only pairs that
   would join two parts are compared, and a bucket gives a spanning forest of its
   survivors, not its pairs. Bands move once, and signatures only where a bucket is shared.
3. Components of the survivors bound what must be verified: sets of a component meet
   once, are pruned the same way, and the rest are compared exactly. A set gets the
   number of rows it is linked to, and a component a spanning forest of links.
4. Components of the exact links are the classes.

Buckets of over ``BUCKET`` sets and components of over ``BLOCK`` are cut into blocks by a
hash, and a task takes one pair of blocks, so no task holds an unbounded group. In a component that
is cut, a set goes only to the tasks where it has a survivor: the copies of a text are
bounded by its survivors' blocks and not by the component. No pair is ever
written out, and none between different texts that share a band is lost but through
the tolerance. At the threshold itself two sets miss all bands with probability 1e-7.

Many copies of one text are counted before they move, and the class of a set with very many
copies comes to them by a broadcast of such sets, of which there are ``HOT_SETS`` at most.

Null and blank texts, and rows without an id, have no shingles: each is its own class
with no links (class id null without an id). Rows that repeat an id are rows of their
own. Extra columns are ignored; an empty table gives an empty result.
"""
from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import CACHED_CHARS, bounded, cut_lineage, stored, table, worker_cache

WORDS, THRESHOLD, TOLERANCE = 5, 0.8, 1e-6
BANDS, ROWS = 40, 5
STEP = 20  # values compared between two looks at the posterior
BUCKET, BLOCK = 4096, 1024  # signatures are smaller than texts
BLOCK_CHARS = 8_000_000  # of the texts of a block, on average
FEW_TASKS = 250_000  # places of sets, about 100 bytes each, that a broadcast may hold
HOT_SETS, HOT_LEAST = 10_000, 1000  # at most so many sets have over 1 / HOT_SETS of all rows; fewer copies are never many
CACHE_WORDS = 200_000
FEW_EDGES = 250_000  # edges whose components one task may find
MULTIPLY, SHIFT = np.uint64(0xFF51AFD7ED558CCD), np.uint64(32)
SIGNED = "doc_id long, set_id binary, signature binary, chars long, text_key long"


# --- sets and signatures ----------------------------------------------------


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> SHIFT)) * MULTIPLY
    return h ^ (h >> SHIFT)


def word_hash(word: str) -> int:
    return int.from_bytes(hashlib.blake2b(word.encode(), digest_size=8).digest(), "little")


def shingles(text: str | None, cache: dict) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes of a text."""
    words = (text or "").split()
    long = {}
    for w in set(words):
        if w not in cache:
            (cache if len(w) <= CACHED_CHARS else long)[w] = word_hash(w)
    get = cache.__getitem__ if not long else lambda w: long[w] if w in long else cache[w]
    h = np.fromiter(map(get, words), dtype=np.uint64, count=len(words))
    if not h.size:
        return h
    wide = min(WORDS, h.size)
    out = np.full(h.size - wide + 1, wide, dtype=np.uint64)
    for k in range(wide):
        out = mix(out * MULTIPLY + h[k : h.size - wide + 1 + k])
    return np.unique(out)


def set_digest(s: np.ndarray) -> bytes:
    return hashlib.blake2b(s.tobytes(), digest_size=16).digest()


def hash_family(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240229)
    return rng.integers(0, 2**32, n, dtype=np.uint32), rng.integers(0, 2**32, n, dtype=np.uint32) | np.uint32(1)


def signature(s: np.ndarray, family: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """One byte of the least hash under each function, 255 functions or fewer at a time."""
    turn, factor = family
    low = (s ^ (s >> SHIFT)).astype(np.uint32)
    least = np.full(turn.size, 0xFFFFFFFF, dtype=np.uint32)
    for lo in range(0, low.size, 512):
        part = (low[lo : lo + 512, None] ^ turn[None, :]) * factor[None, :]
        np.minimum(least, part.min(axis=0), out=least)
    least = least * np.uint32(0x9E3779B1)
    return (least >> np.uint32(24)).astype(np.uint8)


def sign(docs: DataFrame, step: int = 256) -> DataFrame:
    """doc_id, set_id (16 bytes of the whole set), signature, length and a hash of the text of
    every row; set_id and signature null where there is no shingle or no id."""

    def run(batches):
        family = hash_family(BANDS * ROWS)
        cache = worker_cache("shingle words", dict)
        for batch in batches:
            for lo in range(0, batch.num_rows, step):
                part = batch.slice(lo, step)
                bounded(cache, CACHE_WORDS)
                sets, signatures = [], []
                for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    s = shingles(None if doc is None else text, cache)
                    sets.append(set_digest(s) if s.size else None)
                    signatures.append(signature(s, family).tobytes() if s.size else None)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sets, pa.binary()), pa.array(signatures, pa.binary()), pc.utf8_length(part.column(1)).cast(pa.int64()), part.column(2)], names=["doc_id", "set_id", "signature", "chars", "text_key"])

    return docs.select("doc_id", "text", F.xxhash64("text").alias("text_key")).mapInArrow(run, SIGNED)


# --- Bayesian pruning -------------------------------------------------------


def least_agreements(threshold: float = THRESHOLD, tolerance: float = TOLERANCE, hashes: int = BANDS * ROWS, step: int = STEP) -> list[tuple[int, int]]:
    """(values compared, fewest agreements that stay): below, the posterior probability
    of similarity >= threshold is under the tolerance. The prior is uniform; values of
    one byte agree with probability s + (1 - s) / 256."""
    s = (np.arange(4000) + 0.5) / 4000
    agree = s + (1 - s) / 256
    out = []
    for m in range(step, hashes + 1, step):
        need = m + 1
        for a in range(m, -1, -1):
            log = a * np.log(agree) + (m - a) * np.log1p(-agree)
            like = np.exp(log - log.max())
            if like[s >= threshold].sum() / like.sum() < tolerance:
                break
            need = a
        out.append((m, need))
    return out


def alike(one: np.ndarray, many: np.ndarray, stages: list[tuple[int, int]]) -> np.ndarray:
    """Which rows of ``many`` survive the comparison with ``one``."""
    left, agreed, done = np.arange(len(many)), np.zeros(len(many), dtype=np.int64), 0
    for m, need in stages:
        if not left.size:
            break
        agreed = agreed + (many[left, done:m] == one[None, done:m]).sum(axis=1)
        on = agreed >= need
        left, agreed, done = left[on], agreed[on], m
    return left


def forest_of_survivors(ids: np.ndarray, sig: np.ndarray, own: np.ndarray | None, stages: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Edges that connect all surviving pairs of a bucket; with ``own`` (two blocks)
    only pairs across blocks count. Pairs already connected aren't compared."""
    parent = np.arange(len(ids))
    edges = []

    for i in range(len(ids)):
        others = np.flatnonzero(parent != parent[i])
        others = others[others > i] if own is None else others[(others > i) & (own[others] != own[i])]
        if not others.size:
            continue
        for j in others[alike(sig[i], sig[others], stages)]:
            if parent[j] != parent[i]:
                edges.append((int(ids[i]), int(ids[j])))
                parent[parent == parent[j]] = parent[i]
    return edges


def block_of(item: str, blocks: Column) -> Column:
    return F.pmod(F.xxhash64(item), blocks).cast("int")


def dealt_to_pairs(df: DataFrame, others: Column) -> DataFrame:
    """Rows with ``part``, their own block, dealt to the task (i, j) of each of the ``others``."""
    pair = F.transform(others, lambda o: F.struct(F.least(o, F.col("part")).alias("i"), F.greatest(o, F.col("part")).alias("j")))
    return df.withColumn("task", F.explode(pair)).select("*", "task.i", "task.j").drop("task")


def own_blocks(i: int, j: int, part: np.ndarray) -> np.ndarray | None:
    """For a task of two different blocks, whose pairs within a block belong elsewhere."""
    return None if i == j else part


# --- connected components ---------------------------------------------------


def components(edges: DataFrame, most: int = 60) -> DataFrame:
    """(node, root): the least node of each component, for nodes with an edge.
    Alternating large-star and small-star steps until nothing changes; both only
    gather least neighbours, and a hub's neighbours stay rows. Up to ``FEW_EDGES`` edges
    are one partition, whose steps need no exchange."""
    edges = cut_lineage(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    mark = fingerprint(edges)
    if mark[0] <= FEW_EDGES:
        edges = edges.coalesce(1)
    for _ in range(most):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a")
        new = small.select("a", F.col("m").alias("b")).unionByName(small.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))).where("a <> b").distinct()
        new = cut_lineage(new)
        new = new.coalesce(1) if mark[0] <= FEW_EDGES else new
        mark, before = fingerprint(new), mark
        edges = new
        if mark == before:
            break
    else:
        raise RuntimeError("components did not settle")
    roots = edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return roots.unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def fingerprint(edges: DataFrame) -> tuple:
    """Count and hash of a set of edges."""
    return tuple(edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.xxhash64("b", "a") % 1_000_003)).first())


# --- exact verification -----------------------------------------------------


def exact_links(sets: list[np.ndarray], sig: np.ndarray, own: np.ndarray | None, weight: np.ndarray, threshold: float, stages) -> tuple[np.ndarray, list[tuple[int, int]]]:
    """Linked rows of each set and a spanning forest of the links. Pairs that survive
    pruning are compared exactly, as bit sets over the shingles that occur in two sets
    or more."""
    n = len(sets)
    links, edges = np.zeros(n, dtype=np.int64), []
    size = np.array([s.size for s in sets])
    value, code = np.unique(np.concatenate(sets), return_inverse=True)
    owner = np.repeat(np.arange(n), size)
    shared = np.bincount(code, minlength=value.size) > 1
    number = np.cumsum(shared) - 1
    on = shared[code]
    owner, code = owner[on], number[code[on]]
    wide = max(1, math.ceil(int(shared.sum()) / 64))
    start = np.searchsorted(owner, np.arange(n + 1))
    parent = np.arange(n)
    # bits of the shared vocabulary, in strips so that the table stays small
    strip = max(1, min(wide, (256 << 20) // (8 * n)))
    tables = [] if wide > strip else [bit_table(owner, code, n, 0, wide)]
    for i in range(n):
        others = np.arange(i + 1, n)
        if own is not None:
            others = others[own[others] != own[i]]
        if not others.size:
            continue
        j = others[alike(sig[i], sig[others], stages)]
        j = j[np.minimum(size[j], size[i]) >= threshold * np.maximum(size[j], size[i])]
        if not j.size:
            continue
        if tables:
            mine = tables[0][i]
            used = np.flatnonzero(mine)
            both = np.bitwise_count(tables[0][np.ix_(j, used)] & mine[used]).sum(axis=1, dtype=np.int64) if used.size else np.zeros(j.size, dtype=np.int64)
        else:
            mine = code[start[i] : start[i + 1]]
            both = np.array([np.intersect1d(mine, code[start[x] : start[x + 1]], assume_unique=True).size for x in j])
        linked = j[both >= threshold * (size[i] + size[j] - both) - 1e-9]
        links[i] += weight[linked].sum()
        links[linked] += weight[i]
        for x in linked[parent[linked] != parent[i]]:
            if parent[x] != parent[i]:
                edges.append((i, int(x)))
                parent[parent == parent[x]] = parent[i]
    return links, edges


def bit_table(owner: np.ndarray, code: np.ndarray, n: int, first: int, wide: int) -> np.ndarray:
    t = np.zeros((n, wide), dtype=np.uint64)
    np.bitwise_or.at(t, (owner, code // 64 - first), np.uint64(1) << (code % 64).astype(np.uint64))
    return t


# --- the operator -----------------------------------------------------------


def bands_of(sets: DataFrame, *more: str) -> DataFrame:
    """(more..., node, band) for every band of every set."""
    named = F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda b: F.concat(F.lpad(F.hex(b), 2, "0"), F.hex(F.substring("signature", b * ROWS + 1, F.lit(ROWS)))))
    bands = sets.select(*more, "node", F.explode(named).alias("band")).select(*more, "node", F.conv("band", 16, 10).cast("long").alias("band"))
    return bands.where("node IS NOT NULL AND band IS NOT NULL")  # never null; said here, no join's own filter tells two readers apart


def bucket_forests(sets: DataFrame, stages: list[tuple[int, int]]) -> DataFrame:
    """(a, b): edges that connect the surviving pairs of every bucket."""
    rows = bands_of(sets).repartition("band")  # one exchange for the counts and for the buckets, as both read the node
    shared = rows.groupBy("band").agg(F.count("node").alias("members")).where("members > 1")
    # a set's buckets, at most BANDS, come to its signature, not the signature to each band
    met = rows.join(shared, "band").groupBy("node").agg(F.collect_list(F.struct("band", "members")).alias("buckets"))
    bucketed = met.join(sets.select("node", "signature"), "node").select("node", "signature", F.explode("buckets").alias("x")).select("node", "signature", "x.band", "x.members")
    blocks = F.ceil(F.col("members") / BUCKET).cast("int")
    dealt = dealt_to_pairs(bucketed.withColumn("part", block_of("node", blocks)), F.sequence(F.lit(0), blocks - 1))

    def survivors(t: pa.Table) -> pa.Table:
        ids = t.column("node").to_numpy()
        sig = np.frombuffer(b"".join(t.column("signature").to_pylist()), dtype=np.uint8).reshape(len(ids), -1)
        own = own_blocks(t.column("i")[0].as_py(), t.column("j")[0].as_py(), t.column("part").to_numpy())
        edges = forest_of_survivors(ids, sig, own, stages)
        return pa.table({"a": pa.array([e[0] for e in edges], pa.int64()), "b": pa.array([e[1] for e in edges], pa.int64())})

    return dealt.groupBy("band", "i", "j").applyInArrow(survivors, "a long, b long")


def tasks_of(wanted: DataFrame, sets: DataFrame) -> DataFrame:
    """``wanted`` (node, root, chars and more) dealt to the tasks (i, j) of its component: one
    task for a component of up to ``BLOCK`` sets and ``BLOCK_CHARS`` of text; else those
    pairs of blocks where the set shares a band with a set of the other block."""
    size = wanted.groupBy("root").agg(F.count(F.lit(1)).alias("members"), F.sum("chars").alias("all_chars"))
    blocks = F.greatest(F.ceil(F.col("members") / BLOCK), F.least(F.col("members"), F.ceil(F.col("all_chars") / BLOCK_CHARS))).cast("int")
    sized = wanted.join(size.select("root", blocks.alias("blocks")), "root").withColumn("part", block_of("node", F.col("blocks")))
    cut = sized.where("blocks > 1").select("node", "root", "part")
    near = bands_of(sets.select("node", "signature").join(cut, "node"), "root", "part").repartition("root", "band")
    reach = near.groupBy("root", "band").agg(F.collect_set("part").alias("reach"), F.count("node").alias("n"))  # the node, for one exchange
    reach = reach.where("n > 0").drop("n")
    others = near.join(reach, ["root", "band"]).groupBy("node").agg(F.array_distinct(F.flatten(F.collect_list("reach"))).alias("others"))
    whole = sized.where("blocks = 1").withColumn("others", F.array(F.lit(0)))
    return dealt_to_pairs(whole.unionByName(sized.where("blocks > 1").join(others, "node")), F.col("others")).drop("others", "blocks", "chars")


def once(batches):
    """Rows without those that repeat an earlier row's task and node in the partition."""
    seen = set()
    for batch in batches:
        keep = []
        for k, key in enumerate(zip(*(batch.column(n).to_pylist() for n in ("node", "i", "j")))):
            if key not in seen:
                seen.add(key)
                keep.append(k)
        yield batch if len(keep) == batch.num_rows else batch.take(pa.array(keep, pa.int64()))


def classes(docs: DataFrame, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> DataFrame:
    """doc_id, a hash of the text, class_id and n_links (rows of similarity >= threshold) of
    every row."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    signed = stored(sign(rows))
    placed = signed.where(F.col("set_id").isNotNull())
    sets = stored(
        placed.groupBy("set_id")
        .agg(F.min(F.struct("doc_id", "text_key")).alias("r"), F.count(F.lit(1)).alias("copies"), F.first("signature").alias("signature"), F.max("chars").alias("chars"))
        .select("set_id", F.col("r.doc_id").alias("rep"), F.col("r.text_key").alias("text_key"), "copies", "signature", "chars")
    )
    # a node is a set: its least id, or a hash where that id has several texts
    several = stored(sets.groupBy("rep").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("rep", F.lit(True).alias("several")))
    if several.isEmpty():
        sets = sets.withColumn("node", F.col("rep"))
    else:
        sets = stored(sets.join(several, "rep", "left").withColumn("node", F.when(F.col("several"), -F.abs(F.xxhash64("set_id"))).otherwise(F.col("rep"))).drop("several"))
    stages = least_agreements(threshold, tolerance)
    candidates = cut_lineage(components(bucket_forests(sets, stages)))

    # sets of a component meet, each with a text of its own
    wanted = candidates.join(sets.select("node", "rep", "text_key", "copies", "set_id", "chars"), "node")
    tasks = cut_lineage(tasks_of(wanted, sets).withColumnRenamed("rep", "doc_id"))
    tied = (F.broadcast(tasks) if tasks.count() <= FEW_TASKS else tasks).join(rows.withColumn("text_key", F.xxhash64("text")), ["doc_id", "text_key"])
    tied = tied.select("node", "root", "i", "j", "part", "copies", "set_id", "text")
    tied = tied.mapInArrow(once, tied.schema)

    def verify(t: pa.Table) -> pa.Table:
        cache: dict = {}
        family = hash_family(BANDS * ROWS)
        keep, found, seen = [], [], set()
        for k, (node, text, meant) in enumerate(zip(t.column("node").to_pylist(), t.column("text").to_pylist(), t.column("set_id").to_pylist())):
            s = shingles(text, cache) if node not in seen else None
            if s is not None and set_digest(s) == meant:  # rows may repeat
                seen.add(node)
                keep.append(k)
                found.append(s)
        t = t.take(pa.array(keep, pa.int64()))
        ids, weight = t.column("node").to_numpy(), t.column("copies").to_numpy()
        sig = np.array([signature(s, family) for s in found])
        own = own_blocks(t.column("i")[0].as_py(), t.column("j")[0].as_py(), t.column("part").to_numpy())
        links, edges = exact_links(found, sig, own, weight, threshold, stages)
        # one row a set with its links, one row a forest edge
        a = [*ids.tolist(), *(int(ids[x]) for x, _ in edges)]
        b = [None] * len(ids) + [int(ids[y]) for _, y in edges]
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "links": pa.array([*links.tolist(), *([0] * len(edges))], pa.int64())})

    verified = cut_lineage(tied.groupBy("root", "i", "j").applyInArrow(verify, "a long, b long, links long"))
    linked = verified.where(F.col("b").isNull()).groupBy(F.col("a").alias("node")).agg(F.sum("links").alias("links"))
    roots = components(verified.where(F.col("b").isNotNull()).select("a", "b"))
    nodes = sets.select("set_id", "node", "rep", "copies").join(linked, "node", "left").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    least = nodes.groupBy("root").agg(F.min("rep").alias("class_id"))
    of_set = cut_lineage(nodes.join(least, "root").select("set_id", "copies", "class_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links")))
    # sets with so many copies that these must not meet in one task are few
    many = max(HOT_LEAST, (of_set.agg(F.sum("copies")).first()[0] or 0) // HOT_SETS)
    hot, rest = of_set.where(F.col("copies") > many).drop("copies"), of_set.where(F.col("copies") <= many).drop("copies")
    here = placed.select("doc_id", "text_key", "set_id")
    of_hot = here.join(F.broadcast(hot), "set_id")
    of_rest = here.join(F.broadcast(hot.select("set_id")), "set_id", "left_anti").join(rest, "set_id")
    alone = signed.where(F.col("set_id").isNull()).select("doc_id", "text_key", F.col("doc_id").alias("class_id"), F.lit(0).cast("long").alias("n_links"))
    return of_hot.unionByName(of_rest).select("doc_id", "text_key", "class_id", "n_links").unionByName(alone)


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> DataFrame:
    """doc_id, class_id and n_links (rows of similarity >= threshold) of every row."""
    return classes(docs, threshold, tolerance).drop("text_key")


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of ``docs``, all columns, without all but one row of each class. Rows
    that repeat the kept id stay with it; rows without an id stay. An id under several
    texts is a row for each: only those of other ids' classes go."""
    gone = classes(docs).where("doc_id <> class_id").select(F.col("doc_id").alias("gone_id"), "text_key").distinct()
    at = (docs["doc_id"].cast("long") == gone["gone_id"]) & (F.xxhash64(docs["text"].cast("string")) == gone["text_key"])
    return docs.join(gone, at, "left_anti")


def op8_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


OP8_SQL = """
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(text, '[ \t\n\r\f\v]+'), lambda x: x <> '') AS words FROM documents
), g AS (
  SELECT doc_id, CASE WHEN words IS NULL OR len(words) = 0 THEN NULL
    WHEN len(words) < 5 THEN [array_to_string(words, ' ')]
    ELSE list_distinct(list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i:i + 4], ' '))) END AS s
  FROM w
), e AS (SELECT doc_id, len(s) AS n, unnest(s) AS shingle FROM g),
p AS (
  SELECT a.doc_id AS x, b.doc_id AS y, any_value(a.n) AS n, any_value(b.n) AS m, count(*) AS common
  FROM e a JOIN e b ON a.shingle = b.shingle AND a.doc_id <> b.doc_id
  GROUP BY a.doc_id, b.doc_id
), l AS (SELECT x, y FROM p WHERE common >= 0.8 * (n + m - common) - 1e-9),
r AS (
  SELECT doc_id AS x, doc_id AS y FROM documents
  UNION
  SELECT r.x, l.y FROM r JOIN l ON r.y = l.x
)
SELECT d.doc_id, c.class_id, CAST(coalesce(k.n, 0) AS BIGINT) AS n_links
FROM documents d
JOIN (SELECT x, min(y) AS class_id FROM r GROUP BY x) c ON c.x = d.doc_id
LEFT JOIN (SELECT x, count(*) AS n FROM l GROUP BY x) k ON k.x = d.doc_id
"""
