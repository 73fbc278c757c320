"""Exact token counts of byte-level BPE by rank-synchronous merging.

Unique pre-tokens of a batch are laid end to end in one symbol array. In each
round every sequence finds its lowest-ranked adjacent pair and all of them merge
that pair at once; what survives is the number of tokens. A pair built from a
merged symbol always has a later rank than the merge that made the symbol, so
rounds give what one-at-a-time merging gives.

Texts are cut at single blanks, where the pre-tokenizer always cuts as well, and
the count of each short piece is remembered within a bounded cache. A text with
neighbouring white space is pre-tokenized whole.

Null text counts as empty: 0 bytes, 0 tokens. Any other column is ignored; rows
repeat as they come; an empty table gives an empty result.
"""
from __future__ import annotations

import json
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import CACHED_CHARS, bounded, table, worker_cache

VOCABULARY = "byte_bpe_50k.json"
CACHE_PIECES = 400_000
LIMIT = 1024
SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


def vocabulary_path(name: str = VOCABULARY) -> str:
    from mixaqp import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte: printable Latin-1 bytes stand for
    themselves, the others follow from U+0100 in order."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(spare)) for b in range(256)]


class MergeTable:
    """Ranks of symbol pairs as sorted arrays."""

    def __init__(self, path: str, pattern: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        pairs = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        self.width = max(vocab.values()) + 1
        left = np.array([vocab[a] for a, _ in pairs], dtype=np.int64)
        right = np.array([vocab[b] for _, b in pairs], dtype=np.int64)
        made = np.array([vocab[a + b] for a, b in pairs], dtype=np.int64)
        keys = left * self.width + right
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks, self.made = keys[order], order.astype(np.int64), made[order]
        self.first = np.array([vocab[c] for c in byte_alphabet()], dtype=np.int64)
        self.pattern = regex.compile(pattern)
        self.special = [t["content"] for t in spec["added_tokens"]]

    def counts(self, words: list[bytes]) -> np.ndarray:
        """Number of symbols left of each byte string once no pair can merge."""
        result = np.array([len(w) for w in words], dtype=np.int64)
        live = np.flatnonzero(result > 1)
        if not live.size:
            return result
        sym = self.first[np.frombuffer(b"".join([words[i] for i in live]), dtype=np.uint8)]
        seq = np.repeat(np.arange(live.size), result[live])
        never = np.iinfo(np.int64).max
        while sym.size > 1:
            key = sym[:-1] * self.width + sym[1:]
            at = np.searchsorted(self.keys, key)
            at[at == self.keys.size] = 0
            rank = np.where((self.keys[at] == key) & (seq[:-1] == seq[1:]), self.ranks[at], never)
            starts = np.flatnonzero(np.r_[True, seq[1:] != seq[:-1]])
            best = np.minimum.reduceat(np.r_[rank, never], starts)
            sizes = np.diff(np.r_[starts, sym.size])
            ids = seq[starts]
            done = best == never
            result[live[ids[done]]] = sizes[done]
            lowest = np.repeat(best, sizes)
            hit = (rank == lowest[:-1]) & (rank != never)
            # equal neighbours overlap (aaa): every other pair of a run merges
            spot = np.flatnonzero(hit)
            if spot.size:
                new_run = np.r_[True, np.diff(spot) > 1]
                run_start = spot[np.flatnonzero(new_run)][np.cumsum(new_run) - 1]
                spot = spot[(spot - run_start) % 2 == 0]
            sym[spot] = self.made[at[spot]]
            keep = np.repeat(~done, sizes)
            keep[spot + 1] = False
            sym, seq = sym[keep], seq[keep]
        return result


# Two neighbouring white-space characters, or one at the end, may tie pieces together.
TIED = re.compile(r"\s\s|\s\Z")


class Counter:
    def __init__(self, path: str, pattern: str):
        self.table = MergeTable(path, pattern)
        self.cache: dict[str, int] = {}

    def learn(self, pieces: set[str]) -> dict[str, int]:
        """Counts new pieces into the cache, and long ones, which it doesn't keep, for the caller."""
        new = [p for p in pieces if p not in self.cache]
        words: dict[str, int] = {}
        cut = [[words.setdefault(w, len(words)) for w in self.table.pattern.findall(p)] for p in new]
        n = self.table.counts([w.encode() for w in words]).tolist()
        long: dict[str, int] = {}
        for p, ws in zip(new, cut):
            (self.cache if len(p) <= CACHED_CHARS else long)[p] = sum(n[w] for w in ws)
        return long

    def count(self, texts: list[str]) -> list[int]:
        bounded(self.cache, CACHE_PIECES)
        parts, specials = [], []
        for text in texts:
            cuts = [text]
            for s in self.table.special:
                cuts = [y for x in cuts for y in x.split(s)]
            specials.append(len(cuts) - 1)
            pieces: list[str] = []
            for x in cuts:
                if TIED.search(x):
                    pieces += self.table.pattern.findall(x)
                else:
                    head, *rest = x.split(" ")
                    pieces.append(head)
                    pieces += [" " + r for r in rest]
            parts.append(pieces)
        long = self.learn(set().union(*parts) if parts else set())
        get = self.cache.__getitem__ if not long else lambda p: long[p] if p in long else self.cache[p]
        return [sum(map(get, p)) + s for p, s in zip(parts, specials)]


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = LIMIT, step: int = 256) -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit of every row; ``path`` names a
    byte-level BPE file, and texts are handled ``step`` at a time to bound memory."""
    from mixaqp import _tokenizer_assets

    path, pattern = path or vocabulary_path(), _tokenizer_assets.PATTERN

    def run(batches):
        counter = worker_cache(f"counter:{path}", lambda: Counter(path, pattern))
        for batch in batches:
            for lo in range(0, batch.num_rows, step):
                part = batch.slice(lo, step)
                text = pc.fill_null(part.column(1), "")
                n = pa.array(counter.count(text.to_pylist()), pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pc.binary_length(text).cast(pa.int64()), n, pc.greater(n, limit)],
                    names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
                )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, SCHEMA)


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"))
