"""Language identification by unigram pieces, marginalised over segmentations.

Each language has a probability for every piece of one fixed public vocabulary. A
word's probability is the sum over all ways to cut it into pieces, found by a
forward recursion; a text's is the product over its words. The tables are fitted by
expectation-maximisation (forward-backward expected counts) on a bounded sample of
labelled texts; every text is then scored whole.

Words are runs of letters (and of the few number-like signs that count as parts of words),
in lower case, with the vocabulary's word-start mark. Words of up to ``SHORT`` characters
are summed many at a time; longer ones, whose probabilities would underflow, one by one
in logarithms: the same sum over the whole word. A character outside the vocabulary has one
small fixed probability in every language.

Null texts and texts without a letter give ``und`` and score 0. Without any usable
label (an empty table of documents among them) every text gives ``und`` and 0. Ties go to
the alphabetically first language. Rows repeat as they come, and of rows that repeat an id
all are learnt from; extra columns are ignored; an empty table gives an empty result.
"""
from __future__ import annotations

import re

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded, cut_lineage, fold_remainder, held_out, least_ids, table, worker_cache
from .token_counts import vocabulary_path

VOCABULARY = "piece_bpe_32k.model"
WORD = re.compile(r"[^\W\d_]+")
SAMPLE, ROUNDS, SMOOTHING, SHORT, UNKNOWN = 6000, 2, 0.05, 30, 1e-7
CACHE_WORDS = 400_000
SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double"
UND = "und"
MIX = np.uint64(0x9E3779B97F4A7C15)


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


def has_letter(words: list[str]) -> bool:
    return any(w.isalpha() or any(map(str.isalpha, w)) for w in words)


class Pieces:
    """The vocabulary's pieces by a hash of their characters."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        names = {model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))}
        self.names = sorted(names)
        self.longest = max(map(len, self.names))
        hashes = np.array([self.one(p) for p in self.names], dtype=np.uint64)
        order = np.argsort(hashes)
        self.hashes, self.ids = hashes[order], order

    @staticmethod
    def one(piece: str) -> np.uint64:
        h = np.uint64(0)
        with np.errstate(over="ignore"):
            for c in piece:
                h = h * MIX + np.uint64(ord(c)) + np.uint64(1)
        return h

    def spans(self, words: list[str]):
        """Arrays (word, start, end, piece) of every vocabulary piece in every word,
        piece -1 for single characters outside the vocabulary; ends ascending."""
        marked = ["▁" + w for w in words]
        n = np.array([len(w) for w in marked])
        wide = int(n.max())
        code = np.zeros((len(marked), wide), dtype=np.uint64)
        flat = np.frombuffer("".join(marked).encode("utf-32-le"), dtype=np.uint32).astype(np.uint64)
        code[np.arange(wide)[None, :] < n[:, None]] = flat + np.uint64(1)
        found = []
        with np.errstate(over="ignore"):
            for start in range(wide):
                rows = np.flatnonzero(n > start)
                h = np.zeros(rows.size, dtype=np.uint64)
                for size in range(1, min(self.longest, wide - start) + 1):
                    on = n[rows] >= start + size
                    rows, h = rows[on], h[on]
                    if not rows.size:
                        break
                    h = h * MIX + code[rows, start + size - 1]
                    at = np.minimum(np.searchsorted(self.hashes, h), self.hashes.size - 1)
                    hit = self.hashes[at] == h
                    if size == 1:
                        piece = np.where(hit, self.ids[at], -1)
                        found.append((rows, np.full(rows.size, start), np.full(rows.size, start + 1), piece))
                    elif hit.any():
                        r = rows[hit]
                        found.append((r, np.full(r.size, start), np.full(r.size, start + size), self.ids[at[hit]]))
        word, start, end, piece = (np.concatenate(x) for x in zip(*found))
        return n, word, start, end, piece


    def spans_of_long(self, word: str):
        """The same (start, end, piece) for one word of any length, a piece size at a time."""
        flat = np.frombuffer(("▁" + word).encode("utf-32-le"), dtype=np.uint32).astype(np.uint64) + np.uint64(1)
        h, found = np.zeros(flat.size, dtype=np.uint64), []
        with np.errstate(over="ignore"):
            for size in range(1, min(self.longest, flat.size) + 1):
                start = np.arange(flat.size - size + 1)
                h = h[: start.size] * MIX + flat[size - 1 :]
                at = np.minimum(np.searchsorted(self.hashes, h), self.hashes.size - 1)
                hit = self.hashes[at] == h
                piece = np.where(hit, self.ids[at], -1)
                on = slice(None) if size == 1 else hit
                found.append((start[on], start[on] + size, piece[on]))
        start, end, piece = (np.concatenate(x) for x in zip(*found))
        order = np.lexsort((start, end))
        return start[order], end[order], piece[order]


def log_sum(a: np.ndarray) -> np.ndarray:
    """Logarithm of the sum of exponentials down the columns."""
    top = a.max(axis=0)
    return top + np.log(np.exp(a - top).sum(axis=0))


def log_forward(size: int, start: np.ndarray, end: np.ndarray, log_weight: np.ndarray) -> np.ndarray:
    """log of the summed probability of all cuts of each prefix of one word, by language."""
    alpha = np.full((size + 1, log_weight.shape[1]), -np.inf)
    alpha[0] = 0.0
    edge = np.searchsorted(end, np.arange(1, size + 2))
    for e in range(1, size + 1):
        on = slice(edge[e - 1], edge[e])
        alpha[e] = log_sum(alpha[start[on]] + log_weight[on])
    return alpha


def log_backward(size: int, start: np.ndarray, end: np.ndarray, log_weight: np.ndarray) -> np.ndarray:
    beta = np.full((size + 1, log_weight.shape[1]), -np.inf)
    beta[size] = 0.0
    order = np.argsort(start, kind="stable")
    edge = np.searchsorted(start[order], np.arange(size + 1))
    for s in range(size - 1, -1, -1):
        on = order[edge[s] : edge[s + 1]]
        beta[s] = log_sum(beta[end[on]] + log_weight[on])
    return beta


def forward(n, word, start, end, weight):
    """alpha[word, position, language]: summed probability of all cuts of a prefix."""
    alpha = np.zeros((n.size, int(n.max()) + 1, weight.shape[1]))
    alpha[:, 0] = 1.0
    order = np.lexsort((start, end))
    key = end[order]
    edges = np.searchsorted(key, np.arange(1, int(n.max()) + 2))
    for e in range(1, int(n.max()) + 1):
        mine = order[edges[e - 1] : edges[e]]
        for s in np.unique(start[mine]):
            part = mine[start[mine] == s]  # one span a word
            alpha[word[part], e] += alpha[word[part], s] * weight[part]
    return alpha


def backward(n, word, start, end, weight):
    beta = np.zeros((n.size, int(n.max()) + 1, weight.shape[1]))
    beta[np.arange(n.size), n] = 1.0
    for s in range(int(n.max()) - 1, -1, -1):
        mine = np.flatnonzero(start == s)
        for e in np.unique(end[mine]):
            part = mine[end[mine] == e]
            beta[word[part], s] += weight[part] * beta[word[part], e]
    return beta


def with_unknown(prob: np.ndarray) -> np.ndarray:
    return np.vstack([prob, np.full((1, prob.shape[1]), UNKNOWN)])


def word_scores(pieces: Pieces, prob: np.ndarray, words: list[str]) -> np.ndarray:
    """Log probability of each word by language."""
    short = [k for k, w in enumerate(words) if len(w) <= SHORT]
    out = np.zeros((len(words), prob.shape[1]))
    weight = with_unknown(prob)
    if short:
        n, word, start, end, piece = pieces.spans([words[k] for k in short])
        alpha = forward(n, word, start, end, weight[piece])
        out[short] = np.log(np.maximum(alpha[np.arange(n.size), n], 1e-300))
    for k in sorted(set(range(len(words))) - set(short)):
        start, end, piece = pieces.spans_of_long(words[k])
        out[k] = log_forward(len(words[k]) + 1, start, end, np.log(weight[piece]))[-1]
    return out


def expected_counts(pieces: Pieces, prob: np.ndarray, words: list[str], times: np.ndarray) -> np.ndarray:
    """Expected uses of each piece by language, ``times`` being uses of each word."""
    weight, total = with_unknown(prob), np.zeros(prob.shape)
    short = np.array([len(w) <= SHORT for w in words], dtype=bool)

    def add(piece: np.ndarray, share: np.ndarray) -> None:
        known = piece >= 0
        for k in range(prob.shape[1]):
            total[:, k] += np.bincount(piece[known], share[known, k], minlength=len(pieces.names))

    if short.any():
        n, word, start, end, piece = pieces.spans([w for w, s in zip(words, short) if s])
        a, b = forward(n, word, start, end, weight[piece]), backward(n, word, start, end, weight[piece])
        whole = np.maximum(a[np.arange(n.size), n], 1e-300)
        add(piece, a[word, start] * weight[piece] * b[word, end] / whole[word] * times[short][word][:, None])
    for k in np.flatnonzero(~short):
        start, end, piece = pieces.spans_of_long(words[k])
        w, size = np.log(weight[piece]), len(words[k]) + 1
        a, b = log_forward(size, start, end, w), log_backward(size, start, end, w)
        add(piece, np.exp(a[start] + w + b[end] - a[-1]) * times[k])
    return total


def fit_languages(docs: DataFrame, path: str | None = None, bound: int = SAMPLE, rounds: int = ROUNDS) -> tuple[list[str], np.ndarray]:
    """Languages and piece probabilities, from at most ``bound`` labelled texts
    outside the held-out fold, drawn by a hash of the id."""
    path = path or vocabulary_path(VOCABULARY)
    known = docs.select("doc_id", F.col("lang").alias("y"), "text").where(
        F.col("y").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & (fold_remainder() != 0)
    )
    ids = least_ids(known.select("doc_id"), "lang", bound)

    def count_words(batches):
        for frame in batches:
            seen: dict[tuple[str, str], int] = {}
            for y, text in zip(frame["y"], frame["text"]):
                for w in words_of(text):
                    seen[y, w] = seen.get((y, w), 0) + 1
            if seen:
                yield pd.DataFrame([(y, w, n) for (y, w), n in seen.items()], columns=["y", "w", "n"])

    counts = (
        known.join(F.broadcast(ids), "doc_id").select("y", "text").mapInPandas(count_words, "y string, w string, n long")
        .groupBy("y", "w").agg(F.sum("n").alias("n"))
    )
    counts = cut_lineage(counts)
    langs = [r["y"] for r in counts.select("y").distinct().orderBy("y").collect()]
    pieces = Pieces(path)
    prob = np.full((len(pieces.names), len(langs)), 1.0 / len(pieces.names))
    for _ in range(rounds if langs else 0):
        sent = docs.sparkSession.sparkContext.broadcast(prob)

        def expect(batches):
            own = worker_cache(f"pieces:{path}", lambda: Pieces(path))
            total = np.zeros(sent.value.shape)
            for frame in batches:
                col = frame["y"].map({y: k for k, y in enumerate(langs)}).to_numpy()
                for lo in range(0, len(frame), 20_000):
                    part = slice(lo, lo + 20_000)
                    for k in np.unique(col[part]):
                        on = np.flatnonzero(col[part] == k) + lo
                        got = expected_counts(own, sent.value[:, [k]], frame["w"].iloc[on].tolist(), frame["n"].to_numpy(float)[on])
                        total[:, k] += got[:, 0]
            p, k = np.nonzero(total)
            yield pd.DataFrame({"p": p, "k": k, "n": total[p, k]})

        new = np.full(prob.shape, SMOOTHING)
        got = counts.mapInPandas(expect, "p int, k int, n double").groupBy("p", "k").agg(F.sum("n").alias("n")).toPandas()  # at most vocabulary times languages
        np.add.at(new, (got["p"].to_numpy(), got["k"].to_numpy()), got["n"].to_numpy())
        prob = new / new.sum(axis=0)
    return langs, prob


class Scorer:
    """Remembers the scores of words within a bound."""

    def __init__(self, path: str, prob: np.ndarray):
        self.pieces, self.prob = worker_cache(f"pieces:{path}", lambda: Pieces(path)), prob
        self.cache: dict[str, int] = {}
        self.scores = np.zeros((CACHE_WORDS // 4, prob.shape[1]))

    def totals(self, texts: list[str | None]) -> np.ndarray:
        """Summed log probabilities of each text by language; NaN without a letter. Long words
        are not remembered, so that the bound on entries bounds the bytes."""
        bounded(self.cache, CACHE_WORDS)
        words = [words_of(t) for t in texts]
        new = list({w for ws in words for w in ws if w not in self.cache and len(w) <= SHORT})
        base = len(self.cache)
        while base + len(new) > len(self.scores):
            self.scores = np.vstack([self.scores, np.zeros_like(self.scores)])
        for lo in range(0, len(new), 4000):
            part = sorted(new[lo : lo + 4000], key=len)
            self.cache.update((w, base + lo + k) for k, w in enumerate(part))
            self.scores[base + lo : base + lo + len(part)] = word_scores(self.pieces, self.prob, part)
        out = np.full((len(texts), self.prob.shape[1]), np.nan)
        for i, ws in enumerate(words):
            if has_letter(ws):
                known = [self.cache[w] for w in ws if len(w) <= SHORT]
                out[i] = self.scores[np.array(known, dtype=np.int64)].sum(axis=0)
                if len(known) < len(ws):
                    out[i] += word_scores(self.pieces, self.prob, [w for w in ws if len(w) > SHORT]).sum(axis=0)
        return out


def identify(docs: DataFrame, langs: list[str], prob: np.ndarray, path: str | None = None, step: int = 256) -> DataFrame:
    """doc_id, held_out, lang_pred and score (posterior under equal priors) of every row."""
    path = path or vocabulary_path(VOCABULARY)
    sent = docs.sparkSession.sparkContext.broadcast((langs, prob))

    def run(batches):
        langs, prob = sent.value
        scorer = Scorer(path, prob)
        for batch in batches:
            for lo in range(0, batch.num_rows, step):
                part = batch.slice(lo, step)
                names, scores = [UND] * part.num_rows, np.zeros(part.num_rows)
                if langs:
                    total = scorer.totals(part.column(2).to_pylist())
                    ok = np.flatnonzero(~np.isnan(total[:, 0]))
                    best = total[ok].argmax(axis=1)
                    scores[ok] = 1.0 / np.exp(total[ok] - total[ok].max(axis=1, keepdims=True)).sum(axis=1)
                    for i, k in zip(ok, best):
                        names[i] = langs[k]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(names, pa.string()), pa.array(scores)], names=["doc_id", "held_out", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long"), held_out().alias("held_out"), F.col("text").cast("string")).mapInArrow(run, SCHEMA)


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return identify(docs, *fit_languages(docs))
