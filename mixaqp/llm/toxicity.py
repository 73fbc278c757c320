"""Toxicity by a weighted lexicon, matched with one Aho-Corasick automaton.

Texts are folded first: compatibility forms (mathematical alphabets, full width) to plain
letters, marks, accents and invisible characters dropped, lower case, homoglyphs and digit
substitutions to plain letters, letters that single dots or dashes keep apart joined, everything
else to blanks. Entries are whole words, or word beginnings of 4 to 8 letters, with
log-odds weights, learnt from a bounded sample of labels outside the held-out fold. An entry
must occur in three texts of label 1 or more, far oftener than in others (``LEAST_ODDS``),
and oftener than chance would have any of the candidate words do (``CHANCE``); copies and near
copies count as one text there, since they prove nothing anew. The lexicon is as
large as the sample's vocabulary allows. Longer exception phrases cover the hits that start
inside them. The summed weight, divided by a slowly growing function of length, goes through
a fitted logistic curve.

Null and empty texts hold no hit and get the curve's value at 0. Without labels of
both kinds (an empty table among that) the lexicon is empty and every score is
1 / (1 + e^50), as good as 0. A score of exactly 0.5 predicts 1. Of several labels of one id
the largest counts, of several texts the least. Rows repeat as they come; extra columns are
ignored by ``score_toxicity`` and kept by ``keep_clean``; an empty table gives an empty result.
"""
from __future__ import annotations

import math
import re
import unicodedata
import uuid
import zlib
from bisect import bisect_right
from itertools import accumulate

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut_lineage, held_out, labelled_texts, table, worker_cache

SAMPLE, PREFIXES = 20_000, range(4, 9)
LEAST_DOCS, LEAST_ODDS, CHANCE = 3, 1.6, 0.1  # an entry's texts of label 1, its cautious log-odds, entries expected by chance
PRINTS, WIDE = 8, 5  # values that near copies share one of, words of a shingle
SPELLED = re.compile(r"(?<![^\W_])[^\W_](?:[.\-_*~·•][^\W_])+(?![^\W_])")
APART = re.compile(r"[.\-_*~·•]")
SCHEMA = "doc_id long, held_out boolean, score double, predicted int"

# Look-alike letters of other scripts and signs used as letters.
LOOKALIKES = {
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "х": "x", "у": "y", "і": "i", "ѕ": "s", "ј": "j", "к": "k", "м": "m", "т": "t", "н": "h", "в": "b",
    "α": "a", "ε": "e", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "ı": "i",
    "0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s",
}
# Harmless phrases that hold a word of abuse.
HARMLESS = ("trash can", "trash cans", "trash bin", "clown fish", "clown fishes", "idiot proof", "pond scum")


class Folder(dict):
    """Translation table filled on demand."""

    def __missing__(self, code: int) -> str:
        c = chr(code)
        kind = unicodedata.category(c)
        got = "" if kind[0] == "M" or kind == "Cf" else LOOKALIKES.get(c, c if c.isalpha() else " ")
        self[code] = got
        return got


def fold(text: str | None, folder: Folder | None = None) -> str:
    """Folded text with one blank before and after."""
    text = text or ""
    if not text.isascii():
        text = unicodedata.normalize("NFKD", text)
    text = SPELLED.sub(lambda m: APART.sub("", m[0]), text.lower())
    return f" {text.translate(Folder() if folder is None else folder)} "


def terms_of(text: str, folder: Folder) -> set[str]:
    """Entries a text could hold: `` word `` and `` begin``."""
    terms = set()
    for w in set(fold(text, folder).split()):
        terms.add(f" {w} ")
        for k in PREFIXES:
            if len(w) > k:
                terms.add(f" {w[:k]}")
    return terms


def choose(rows: pd.DataFrame, toxic: int, clean: int) -> dict[str, float]:
    """Weights of the entries that speak clearly for label 1; an entry whose shorter
    form covers the same texts is left out."""
    a, b = rows["toxic"].to_numpy(float), rows["clean"].to_numpy(float)
    odds = np.log((a + 0.5) / (toxic + 1)) - np.log((b + 0.5) / (clean + 1))
    error = np.sqrt(1 / (a + 0.5) + 1 / (b + 0.5))
    # the chance of so many texts of label 1 among an entry's own is below e^-surprise
    base, own = toxic / (toxic + clean), a / np.maximum(a + b, 1)
    with np.errstate(divide="ignore", invalid="ignore"):
        surprise = np.where(own > base, a * np.log(own / base) + np.where(b > 0, b * np.log((1 - own) / (1 - base)), 0.0), 0.0)
    rows = rows.assign(weight=odds, sure=odds - 1.5 * error)
    words = int(rows["term"].str.endswith(" ").sum())  # beginnings go with their words
    rows = rows[(rows["sure"] > LEAST_ODDS) & (rows["toxic"] >= LEAST_DOCS) & (surprise > math.log(max(1, words) / CHANCE))]
    rows = rows.assign(size=rows["term"].str.strip().str.len()).sort_values(["size", "term"])
    kept: dict[str, tuple[float, float]] = {}
    for term, docs, sure, weight in rows[["term", "toxic", "sure", "weight"]].itertuples(index=False):
        word = term.strip()
        short = [f" {word[:k]}" for k in PREFIXES if k < len(word) or (k == len(word) and term.endswith(" "))]
        if any(s in kept and kept[s][1] >= sure - 0.25 for s in short):
            continue
        kept[term] = (weight, sure)
    return {t: float(w) for t, (w, _) in sorted(kept.items())}


class Lexicon:
    """The automaton over entries and exception phrases."""

    def __init__(self, weights: dict[str, float], harmless: tuple[str, ...] = HARMLESS):
        import ahocorasick

        self.folder = Folder()
        self.machine = ahocorasick.Automaton()
        for term, w in weights.items():
            self.machine.add_word(term, (len(term), w))
        for phrase in harmless:
            folded = f" {' '.join(fold(phrase, self.folder).split())} "
            self.machine.add_word(folded, (len(folded), None))
        self.empty = not len(self.machine)
        if not self.empty:
            self.machine.make_automaton()

    def raw(self, text: str | None) -> float:
        """Weight of the hits that no exception covers, over log2(2 + words)."""
        if not text or self.empty:
            return 0.0
        folded = fold(text, self.folder)
        if "  " in folded:
            folded = f" {' '.join(folded.split())} "
        hits, covered = {}, []
        for end, (size, w) in self.machine.iter(folded):
            start = end - size + 1
            if w is None:
                covered.append((start, end))
            else:
                hits[start] = max(w, hits.get(start, 0.0))  # one hit a word
        if covered:
            covered.sort()
            begins, reach = [a for a, _ in covered], list(accumulate((b for _, b in covered), max))
            hits = {s: w for s, w in hits.items() if not (k := bisect_right(begins, s)) or s >= reach[k - 1]}
        return sum(hits.values()) / math.log2(2 + folded.count(" "))


def logistic(x: np.ndarray, y: np.ndarray, rounds: int = 50) -> tuple[float, float]:
    """Intercept and slope by Newton steps with a little ridge."""
    a = np.stack([np.ones_like(x), x], axis=1)
    w = np.zeros(2)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        h = (a * (p * (1 - p))[:, None]).T @ a + np.eye(2) * 0.05
        step = np.linalg.solve(h, a.T @ (y - p) - 0.05 * w)
        w = w + step
        if np.abs(step).max() < 1e-8:
            break
    return float(w[0]), float(w[1])


def prints(text: str | None) -> list[int]:
    """Least hashes of the text's shingles, under ``PRINTS`` functions."""
    words = (text or "").split()
    codes = {zlib.crc32(" ".join(words[k : k + WIDE]).encode()) for k in range(max(1, len(words) - WIDE + 1))}
    h = np.fromiter(codes, dtype=np.uint64, count=len(codes))
    turns = np.random.default_rng(11).integers(1, 2**63, (PRINTS, 2), dtype=np.uint64)
    with np.errstate(over="ignore"):
        return [int(((h ^ a) * (b | np.uint64(1)) >> np.uint64(16)).min()) for a, b in turns]


def unlike(sample: DataFrame) -> DataFrame:
    """Rows of ``sample`` (doc_id, text, y) without those that share a print and the label with
    a row of a lower id."""
    def keys(batches):
        for frame in batches:
            yield pd.DataFrame({"doc_id": frame["doc_id"], "y": frame["y"], "keys": [prints(t) for t in frame["text"]]})

    printed = sample.mapInPandas(keys, "doc_id long, y int, keys array<long>").select("doc_id", "y", F.posexplode("keys").alias("at", "key"))
    least = printed.groupBy("at", "key", "y").agg(F.min("doc_id").alias("least"))
    later = printed.join(least, ["at", "key", "y"]).where("doc_id > least").select("doc_id").distinct()
    return sample.join(later, "doc_id", "left_anti")


def fit_toxicity(docs: DataFrame, labels: DataFrame, bound: int = SAMPLE) -> tuple[dict[str, float], tuple[float, float]]:
    """Lexicon and curve from at most ``bound`` labelled texts outside the held-out fold."""
    sample = labelled_texts(docs, labels, F.col("toxic"), bound)
    sample = cut_lineage(sample.select(F.col("doc_id").cast("long").alias("doc_id"), "text", (F.col("y") > 0).cast("int").alias("y")))

    def count(batches):
        folder = Folder()
        for frame in batches:
            seen: dict[str, list[int]] = {}
            for text, y in zip(frame["text"], frame["y"]):
                for t in terms_of(text, folder):
                    seen.setdefault(t, [0, 0])[1 if y > 0 else 0] += 1
                seen.setdefault("", [0, 0])[1 if y > 0 else 0] += 1  # the texts themselves
            # an entry must occur in texts of label 1: others stay behind once aggregated
            yield pd.DataFrame([(t, b, a) for t, (a, b) in seen.items()], columns=["term", "toxic", "clean"])

    rows = (
        unlike(sample).select("text", "y").mapInPandas(count, "term string, toxic long, clean long")
        .groupBy("term").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
        .where((F.col("term") == "") | (F.col("toxic") >= LEAST_DOCS))
        .toPandas()  # at most as many terms as the sample's texts of label 1 hold
    )
    whole = rows[rows["term"] == ""]
    toxic, clean = (int(whole["toxic"].sum()), int(whole["clean"].sum()))
    if not toxic or not clean:
        return {}, (-50.0, 0.0)
    weights = choose(rows[rows["term"] != ""], toxic, clean)
    sent = docs.sparkSession.sparkContext.broadcast(weights)

    def measure(batches):
        lexicon = Lexicon(sent.value)
        for frame in batches:
            yield pd.DataFrame({"x": [lexicon.raw(t) for t in frame["text"]], "y": (frame["y"] > 0).astype("int32")})

    points = sample.select("text", "y").mapInPandas(measure, "x double, y int").toPandas()  # at most ``bound`` rows
    return weights, logistic(points["x"].to_numpy(float), points["y"].to_numpy(float))


def score_toxicity(docs: DataFrame, weights: dict[str, float], curve: tuple[float, float], step: int = 512) -> DataFrame:
    """doc_id, held_out, score and predicted of every row."""
    sent = docs.sparkSession.sparkContext.broadcast((weights, curve))

    def run(batches):
        weights, (a, b) = sent.value
        lexicon = Lexicon(weights)
        for batch in batches:
            for lo in range(0, batch.num_rows, step):
                part = batch.slice(lo, step)
                x = np.array([lexicon.raw(t) for t in part.column(2).to_pylist()], dtype=float)
                score = 1 / (1 + np.exp(-np.clip(a + b * x, -500, 500)))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(score), pa.array((score >= 0.5).astype("int32"))], names=["doc_id", "held_out", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long"), held_out().alias("held_out"), F.col("text").cast("string")).mapInArrow(run, SCHEMA)


def keep_clean(docs: DataFrame, weights: dict[str, float], curve: tuple[float, float]) -> DataFrame:
    """The rows of ``docs``, all columns, whose predicted label is 0."""
    sent = docs.sparkSession.sparkContext.broadcast((weights, curve))

    version = uuid.uuid4().hex

    @F.pandas_udf("boolean")
    def fine(text: pd.Series) -> pd.Series:
        weights, (a, b) = sent.value
        lexicon = worker_cache("lexicon", lambda: Lexicon(weights), version)
        return pd.Series([a + b * lexicon.raw(t) < 0 for t in text])

    return docs.where(fine(F.col("text").cast("string")))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score_toxicity(docs, *fit_toxicity(docs, table(spark, sf_dir, "labels")))
