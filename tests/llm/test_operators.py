"""The training-data operators against brute force, exact round trips, held-out accuracy and
odd inputs."""
import itertools
import math
import zlib

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from mixaqp.llm import exact_topk, graph_search, language_id, mixing, near_duplicates, packing, quality, registry, token_counts, toxicity, url_filters
from mixaqp.llm import vectors as vector_parts

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word " * 30_000
ODD = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t ", "en", "a", 4), (4, "short", "en", None, 5), (5, "short", "en", "a", 5), (5, "short", "en", "a", 5),
    (6, LONG, "en", "a", len(LONG)), (7, "x" * 5000, None, "b", 5000), (8, "12345 !!! ---", "de", "b", 13), (9, "<|endoftext|> a<|endoftext|>", "fr", "b", 28), (None, "no id here", "en", "b", 10), (10, "日本語 テスト ñandú 😀  two", "es", "b", 20),
]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, and columns whose names the operators use inside."""
    names = ("length", "rank", "shard", "node", "mix_source", "features", "y", "set_id", "tokens", "probability")
    return spark.createDataFrame(ODD, DOCS).select("*", *[F.lit("other").alias(n) for n in names])


@pytest.fixture(scope="module")
def docs(spark, sf01):
    return spark.read.parquet(f"{sf01}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark, sf01):
    return spark.read.parquet(f"{sf01}/labels.parquet")


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(token_counts.vocabulary_path())


def duck(sf, sql):
    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con.execute(sql).fetchdf()


def same(a: pd.DataFrame, b: pd.DataFrame):
    cols = sorted(a.columns)
    assert cols == sorted(b.columns)
    x, y = (d[cols].sort_values(cols).reset_index(drop=True) for d in (a, b))
    pd.testing.assert_frame_equal(x, y, check_dtype=False)


@pytest.mark.parametrize("key", list(registry.SQL))
def test_equals_sql(spark, sf, key):
    same(registry.QUERIES[key](spark, sf).toPandas(), duck(sf, registry.SQL[key]))


# --- 7 token counts, 6 packing ----------------------------------------------


def random_texts(n=400):
    rng = np.random.default_rng(3)
    parts = ["a", "b", "the", " ", "\n", "  ", "é", "1", "'s", "!", "日", "\t", "<|endoftext|>", "\u2003", "aaaa", "\x1c"]
    return ["".join(rng.choice(parts, rng.integers(0, 40))) for _ in range(n)]


def test_token_counts_equal_the_library(spark, odd, tokenizer):
    texts = [t for _, t, *_ in ODD] + random_texts()
    df = spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in token_counts.count_tokens(df).collect()}
    for k, t in enumerate(texts):
        want = len(tokenizer.encode(t or "", add_special_tokens=False).ids)
        assert (got[k]["n_tokens"], got[k]["n_bytes"], got[k]["over_limit"]) == (want, len((t or "").encode()), want > 1024)
    assert token_counts.count_tokens(odd).count() == len(ODD) and token_counts.count_tokens(odd.limit(0)).count() == 0


def test_packing_is_exact(spark, odd, tokenizer):
    got = packing.pack_documents(odd.where("doc_id <> 5")).toPandas()
    for doc, text, *_ in ODD:
        if doc is None or doc == 5:
            continue
        ids = np.array(tokenizer.encode(text or "", add_special_tokens=False).ids + [2], dtype="<u4")
        p = got[got.doc_id == doc].sort_values("piece")
        assert p.length.sum() == len(ids) and list(p.start) == [0, *np.cumsum(p.length)[:-1]]
        assert (p.length.iloc[1:] == 1024).all() and [zlib.crc32(ids[a : a + n].tobytes()) for a, n in zip(p.start, p.length)] == list(p.ids_crc32)
    check_sequences(got)
    assert packing.pack_documents(odd.limit(0)).count() == 0 and packing.pack_documents(odd).count() == len(got) + 3


def check_sequences(got, capacity=1024):
    for _, g in got.sort_values("offset").groupby("sequence_id"):
        assert list(g.offset) == [0, *np.cumsum(g.length)[:-1]] and g.length.sum() <= capacity


def test_packing_without_the_twin_gives_the_same(spark, docs):
    few = docs.limit(40)
    a = packing.token_pieces(few).toPandas()
    b = packing.token_pieces(few, path=token_counts.vocabulary_path()).toPandas()
    same(a, b)


def test_encoders_agree_on_random_unicode(tokenizer):
    """The faster library gives the ids of the one that the contract names: all white space, marks,
    unassigned and private code points, long runs, and special strings."""
    from mixaqp import _tokenizer_assets

    path = token_counts.vocabulary_path()
    encoder = packing.Encoder(path, token_counts.vocabulary_path(packing.TWIN), _tokenizer_assets.PATTERN)
    rng = np.random.default_rng(12)
    blanks = [chr(c) for c in range(0x110000) if chr(c).isspace()]
    odd = ["\u0301", "\u200d", "\u0378", "\ue000", "\U000e0001", "\U0001f468", "\ufeff", "\ufffd", "\x00", "\x7f", "'s", "'LL", "²", "½", "٣", "<|endoftext|>", "ß", "İ", "ǅ", "日", "한"]
    pick = lambda: (chr(rng.integers(1, 0xD800)) if (kind := rng.integers(0, 6)) == 0 else chr(rng.integers(0xE000, 0x110000)) if kind == 1 else rng.choice(blanks) if kind == 2 else rng.choice(odd) if kind == 3 else chr(rng.integers(32, 127)))
    texts = ["".join(str(pick()) * int(rng.integers(1, 4)) for _ in range(rng.integers(0, 30))) for _ in range(4000)]
    texts += [c * n for c in ("a", " ", "\n", "0", "!", "é", "\u3000") for n in (1, 7, 1000, 20_000)]
    for t in texts:
        assert np.frombuffer(encoder.encode(t), dtype="<u4").tolist() == tokenizer.encode(t, add_special_tokens=False).ids, t
    counter = token_counts.Counter(path, _tokenizer_assets.PATTERN)
    assert counter.count(texts) == [len(tokenizer.encode(t, add_special_tokens=False).ids) for t in texts]


def test_ranks_do_not_meet_on_one_key(spark):
    """Rows of one id and one length, in many partitions, are dealt by partition."""
    df = spark.range(0, 6000, 1, 12).select(F.lit(None).cast("long").alias("doc_id"), F.lit(0).alias("piece"), F.lit(0).cast("long").alias("start"), F.lit(7).cast("long").alias("length"), F.lit(1).cast("long").alias("ids_crc32"))
    got = packing.pack(df)
    assert "hashpartitioning(length" in got._jdf.queryExecution().toString()
    p = got.toPandas()
    check_sequences(p)
    assert len(p) == 6000 and len(p[["sequence_id", "offset"]].drop_duplicates()) == 6000 and p.sequence_id.nunique() == math.ceil(6000 / (1024 // 7))


def test_packing_is_close_to_the_bound(spark, docs):
    got = packing.pack_documents(docs).toPandas()
    check_sequences(got)
    assert got.sequence_id.nunique() <= 1.01 * math.ceil(got.length.sum() / 1024) + 1


@pytest.mark.parametrize("lengths", [[400] * 100, [513] * 10 + [511] * 10, [1024] * 3, [1], list(range(1, 1025)), [341] * 50 + [342] * 50, [700] * 30 + [300] * 29 + [24] * 60])
def test_plan_places_each_piece_once(lengths):
    count = np.bincount(lengths, minlength=1025)
    runs, n = packing.packing_plan(count)
    placed, fill = np.zeros(1025, dtype=int), {}
    for length, lo, hi, first, offset in runs:
        assert lo == placed[length]
        placed[length] = hi
        for s in range(first, first + hi - lo):
            fill.setdefault(s, []).append((offset, length))
    assert (placed == count).all() and len(fill) == n
    for parts in fill.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024


# --- 2 language, 9 toxicity, 1 quality --------------------------------------


def brute_segmentations(pieces, prob, word):
    """Summed probability over every way to cut the marked word."""
    word, index, total = "▁" + word, {p: i for i, p in enumerate(pieces.names)}, np.zeros(prob.shape[1])
    for cuts in itertools.product((0, 1), repeat=len(word) - 1):
        p, start, ok = np.ones(prob.shape[1]), 0, True
        for end in [k + 1 for k, c in enumerate(cuts) if c] + [len(word)]:
            piece = word[start:end]
            if piece in index:
                p = p * prob[index[piece]]
            elif len(piece) == 1:
                p = p * language_id.UNKNOWN
            else:
                ok = False
                break
            start = end
        total += p if ok else 0
    return total


def test_forward_sums_all_segmentations():
    pieces = language_id.Pieces(token_counts.vocabulary_path(language_id.VOCABULARY))
    prob = np.random.default_rng(0).dirichlet(np.ones(len(pieces.names)), 2).T
    words = ["the", "ñandú", "a", "日本語", "hello", "zzqq"]
    got = language_id.word_scores(pieces, prob, words)
    for w, g in zip(words, got):
        assert np.allclose(np.exp(g), brute_segmentations(pieces, prob, w))
    counts = language_id.expected_counts(pieces, prob, ["the"], np.array([3.0]))
    sizes = np.array([len(p) for p in pieces.names])
    assert np.allclose(sizes @ counts, 3 * 4)  # every character of "▁the" is covered once a use


def brute_log(pieces, prob, word):
    """The same sum by a plain recursion in logarithms, for words too long to enumerate."""
    index, marked = {p: i for i, p in enumerate(pieces.names)}, "▁" + word
    out = np.full((len(marked) + 1, prob.shape[1]), -np.inf)
    out[0] = 0
    for e in range(1, len(marked) + 1):
        for s in range(max(0, e - pieces.longest), e):
            piece = marked[s:e]
            if piece in index or len(piece) == 1:
                out[e] = np.logaddexp(out[e], out[s] + np.log(prob[index[piece]] if piece in index else np.full(prob.shape[1], language_id.UNKNOWN)))
    return out[-1]


def test_long_words_are_summed_whole():
    pieces = language_id.Pieces(token_counts.vocabulary_path(language_id.VOCABULARY))
    prob = np.random.default_rng(0).dirichlet(np.ones(len(pieces.names)), 2).T
    rng = np.random.default_rng(1)
    words = ["".join(rng.choice(list("abcdefghñ"), n)) for n in (29, 30, 31, 60, 200, 1500)] + ["日" * 200]
    got = language_id.word_scores(pieces, prob, words)
    assert np.isfinite(got).all() and np.allclose(got, [brute_log(pieces, prob, w) for w in words], rtol=1e-9)
    sizes = np.array([len(p) for p in pieces.names])
    counts = language_id.expected_counts(pieces, prob, [words[4], "the", words[5]], np.array([2.0, 1.0, 1.0]))
    assert np.allclose(sizes @ counts, 2 * 201 + 4 + 1501)
    # the bound between the two ways is no bound of the result
    short = language_id.SHORT
    try:
        language_id.SHORT = 3
        assert np.allclose(language_id.word_scores(pieces, prob, words), got)
        assert np.allclose(language_id.expected_counts(pieces, prob, ["hello", "the"], np.ones(2)), one_by_one(pieces, prob))
    finally:
        language_id.SHORT = short


def one_by_one(pieces, prob):
    keep, language_id.SHORT = language_id.SHORT, 30
    try:
        return language_id.expected_counts(pieces, prob, ["hello", "the"], np.ones(2))
    finally:
        language_id.SHORT = keep


def test_letters_beside_number_like_signs(spark):
    prob = np.full((len(language_id.Pieces(token_counts.vocabulary_path(language_id.VOCABULARY)).names), 2), 1e-5)
    df = spark.createDataFrame([(1, "H₂O"), (2, "½cup"), (3, "² ½ 12"), (4, "x" * 4000), (5, "٣٤")], "doc_id long, text string")
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.identify(df, ["aa", "bb"], prob).collect()}
    assert got == {1: ("aa", 0.5), 2: ("aa", 0.5), 3: ("und", 0.0), 4: ("aa", 0.5), 5: ("und", 0.0)}


def test_least_ids_are_the_lowest_hashes(spark):
    from mixaqp.llm import common

    df = spark.range(3000).select((F.col("id") % 1000).alias("doc_id"))
    want = [r["doc_id"] for r in df.distinct().orderBy(F.xxhash64(F.lit("s"), "doc_id")).limit(40).collect()]
    assert [r["doc_id"] for r in common.least_ids(df, "s", 40).collect()] == want
    assert common.least_ids(df, "s", 5000).count() == 1000 and common.least_ids(df.limit(0), "s", 5).count() == 0


def test_repeated_ids_add_no_labelled_texts(spark):
    from mixaqp.llm import common

    docs = spark.createDataFrame([(k % 3, f"text {k}") for k in range(90)] + [(None, "x"), (1, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(0, 1), (1, 0), (1, 1), (2, None), (None, 1)], "doc_id long, toxic int")
    got = {r["doc_id"]: (r["text"], r["y"]) for r in common.labelled_texts(docs, labels, F.col("toxic"), 10).collect()}
    assert got == {k: v for k, v in {0: ("text 0", 1), 1: ("text 1", 1)}.items() if zlib.crc32(str(k).encode()) % 5}


def test_language_held_out_accuracy(spark, docs, odd):
    langs, prob = language_id.fit_languages(docs)
    got = language_id.identify(docs, langs, prob).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert len(got) > 100 and (got.lang_pred == got.lang).mean() > 0.95 and got.score.between(0, 1).all()
    o = {r["doc_id"]: r for r in language_id.identify(odd, langs, prob).collect()}
    assert all(o[k]["lang_pred"] == "und" and o[k]["score"] == 0 for k in (1, 2, 3, 8)) and o[6]["lang_pred"] in langs
    assert language_id.identify(odd, [], prob[:, :0]).where("lang_pred <> 'und'").count() == 0
    assert language_id.fit_languages(odd.limit(0))[0] == [] and language_id.identify(odd.limit(0), langs, prob).count() == 0


def test_held_out_rule(docs):
    for r in language_id.identify(docs.limit(50), [], np.zeros((1, 0))).collect():
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)


def test_toxicity_held_out(spark, sf01, odd):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    weights, curve = toxicity.fit_toxicity(docs, labels)
    got = toxicity.score_toxicity(docs, weights, curve).join(labels, "doc_id").where("held_out").toPandas()
    assert ((got.predicted == 1) == (got.toxic == 1)).mean() > 0.98 and got.score.between(0, 1).all()
    scores = {r["doc_id"]: r for r in toxicity.score_toxicity(odd, weights, curve).collect()}
    assert scores[1]["score"] == scores[2]["score"] and scores[1]["predicted"] == 0
    assert toxicity.score_toxicity(odd, {}, (-50.0, 0.0)).where("predicted = 1").count() == 0
    assert toxicity.fit_toxicity(docs.limit(0), labels)[0] == {} and toxicity.keep_clean(odd, weights, curve).columns == odd.columns


def brute_raw(text, weights, harmless):
    """Weight of a text by looking for every entry at every place."""
    words = toxicity.fold(text).split()
    line = f" {' '.join(words)} "
    covered = set()
    for phrase in harmless:
        p = f" {' '.join(toxicity.fold(phrase).split())} "
        for at in range(len(line)):
            if line.startswith(p, at):
                covered |= set(range(at, at + len(p) - 1))
    total = 0.0
    for at in range(len(line)):
        found = [w for t, w in weights.items() if line.startswith(t, at)]
        total += max(found) if found and at not in covered else 0.0
    return total / math.log2(2 + line.count(" ")) if text else 0.0


def test_toxicity_scores_equal_brute_force(spark, sf01, odd):
    """The whole result of the query, from its lexicon and curve."""
    docs, labels = (spark.read.parquet(f"{sf01}/{t}.parquet") for t in ("documents", "labels"))
    weights, (a, b) = toxicity.fit_toxicity(docs, labels)
    texts = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()] + [(i, t) for i, t, *_ in ODD]
    texts += [(k, t) for k, t in enumerate([f"{w.strip()} trash can {w.strip()}x clown fish {w.strip()}" for w in list(weights)[:5]])]
    got = toxicity.score_toxicity(spark.createDataFrame(texts, "doc_id long, text string"), weights, (a, b)).collect()
    assert len(got) == len(texts) and len(weights) > 0
    for r, (doc, text) in zip(got, texts):
        z = a + b * brute_raw(text, weights, toxicity.HARMLESS)
        assert r["doc_id"] == doc and r["score"] == pytest.approx(1 / (1 + math.exp(-z)), rel=1e-9) and r["predicted"] == int(r["score"] >= 0.5)
        assert r["held_out"] == (doc is not None and zlib.crc32(str(doc).encode()) % 5 == 0)


def test_rare_entries_are_learnt_and_copies_prove_nothing(spark):
    """Fourteen texts of 4,000, 3 % of those of label 1, have a word of their own; another word is in
    fourteen copies of one text."""
    rng = np.random.default_rng(4)
    filler = lambda: " ".join(f"f{v}" for v in rng.integers(0, 900, 12))
    one = filler() + " copyword"
    rows = [(k + 1, "vilepest " + filler() if k < 400 else filler(), int(k < 428)) for k in range(4000)]
    rows[400:414] = [(k + 1, f"xenoabuse {filler()}", 1) for k in range(400, 414)]
    rows[414:428] = [(k + 1, one, 1) for k in range(414, 428)]
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    weights, _ = toxicity.fit_toxicity(docs, spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int"))
    assert any(t.startswith(" vile") for t in weights) and any(t.startswith(" xeno") for t in weights) and not any(t.startswith(" copy") for t in weights)


def test_folding_and_exceptions():
    lex = toxicity.Lexicon({" idiot ": 2.0, " foul": 1.0, " trash ": 3.0}, ("trash can",))
    assert all(lex.raw(t) > 0 for t in ("you idiot!", "1D10T", "іdiоt", "ｉｄｉｏｔ", "idiot", "foulness", "x,trash.", "i\u200bdiot", "id\u00adiot", "i\u0308diot", "ïdïöt", "𝐢𝐝𝐢𝐨𝐭", "𝓘𝓓𝓘𝓞𝓣", "i.d.i.o.t", "i-d-i-o-t!", "İDİOT"))
    assert all(lex.raw(t) == 0 for t in ("idiotic", "a trash can", "a trash  can.", "", None, "afoul"))
    assert lex.raw("idiot") > lex.raw("idiot " + "calm words " * 50) > 0


def test_quality(spark, docs, labels, odd):
    model = quality.fit_quality(docs, labels)
    assert (np.diff(model.thresholds) > 0).all()
    got = quality.grade_documents(docs, model).join(labels, "doc_id").withColumn("out", F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0).where("out").toPandas()
    assert (got.keep == (got.quality == 1)).mean() > 0.9 and got[got.quality == 1].keep.mean() > 0.97
    assert (got.tail_probability <= got.expected_grade + 1e-9).all()
    assert quality.grade_documents(odd, model).count() == len(ODD) and quality.keep_good(odd, model).columns == odd.columns
    assert quality.fit_quality(docs, labels.limit(0)) is None and quality.keep_good(odd, None).count() == len(ODD)
    none = quality.grade_documents(odd, None).toPandas()
    assert none.keep.all() and none.expected_grade.isna().all()


def brute_tails(model, text):
    """P(grade > k) of a text, token by token."""
    z, words = 0.0, (text or "").split()
    for w in words:
        letters = "".join(c for c in w.lower() if c.isalnum())
        shape = quality.SHAPES[2][0].sub(r"\1+", quality.SHAPES[1][0].sub("9", quality.SHAPES[0][0].sub(quality.SHAPES[0][1], w)))
        z += sum(model.weights[zlib.crc32(p + x.encode()) % quality.BUCKETS] for p, x in ((b"w", letters), (b"s", shape)))
    z /= max(1, len(words))
    return [1 / (1 + math.exp(min(500, t - z))) for t in model.thresholds]


def test_quality_scores_equal_brute_force(spark, sf):
    """The whole result of the query, from its weights and thresholds."""
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    model = quality.fit_quality(docs, labels)
    texts = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()] + [(i, t) for i, t, *_ in ODD]
    got = quality.grade_documents(spark.createDataFrame(texts, "doc_id long, text string"), model).collect()
    assert [r["doc_id"] for r in got] == [i for i, _ in texts]
    for r, (_, text) in zip(got, texts):
        tails = brute_tails(model, text)
        assert r["expected_grade"] == pytest.approx(sum(tails), rel=1e-9) and r["tail_probability"] == pytest.approx(tails[0], rel=1e-9) and r["keep"] == (r["tail_probability"] >= 0.5)


def test_quality_looks_at_whole_tokens_and_bounds_what_it_learns_from(spark, docs, labels):
    a, b = "x" * 300 + "!!!!", "x" * 300 + "7"
    assert quality.token_buckets(a)[1] != quality.token_buckets(b)[1] != quality.token_buckets("x" * 400)[1]
    cache = {}
    assert quality.features(a, cache)[0].size == 2 and a not in cache
    held = quality.fit_quality(docs, labels, most=3000)
    assert held is None or np.count_nonzero(held.weights) <= 3000 < np.count_nonzero(quality.fit_quality(docs, labels).weights)


def test_ordinal_recovers_thresholds():
    rng = np.random.default_rng(0)
    x = rng.normal(size=4000)
    z = 2 * x + rng.logistic(size=4000)
    y = (z > -1).astype(int) + (z > 1.5)
    m = quality.fit_ordinal([np.array([0])] * 4000, [np.array([v]) for v in x], y, buckets=1, rounds=600, rate=0.1)
    assert m.weights[0] == pytest.approx(2, abs=0.2) and np.allclose(m.thresholds, [-1, 1.5], atol=0.2)


# --- 3 exact search, 10 graph search ----------------------------------------


def vectors(spark, rows):
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, shard string")


def test_exact_search_on_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [0.5, 0.25], "s"), (1, [0.5, 0.25], "s"), (2, [-1.0, 1.0], "s"), (3, None, "s"), (4, [nan, 1.0], "s"), (5, [inf, 1.0], "s"), (6, [None, 1.0], "s"), (7, [1.0, 2.0, 3.0], "s"), (None, [1.0, 1.0], "s"), (2, [-1.0, 1.0], "s"), (100, [0.0, 0.0], "s"), (8, [], "s")]
    df = vectors(spark, rows)
    got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in exact_topk.top_k(df.where("vec_id % 100 = 0"), df).collect()}
    assert got[0, 1] == (1, 512 * 512 + 256 * 256) and got[0, 2] == (100, 0) and got[0, 3] == (2, 512 * -1024 + 256 * 1024)
    assert (0, 4) not in got and [got[100, k][0] for k in (1, 2, 3)] == [0, 1, 2]
    assert exact_topk.top_k(df.limit(0), df).count() == 0 and exact_topk.top_k(df, df.limit(0)).count() == 0


def test_exact_search_over_many_shards_and_large_numbers(spark):
    rng = np.random.default_rng(1)
    m = np.round(rng.normal(size=(700, 3)), 2)
    m[:40] *= 1e5
    df = spark.createDataFrame([(k, [float(v) for v in r]) for k, r in enumerate(m)], "vec_id long, embedding array<double>")
    w = [[int(math.floor(1024 * v)) for v in r] for r in m]
    got = exact_topk.top_k(df.where("vec_id % 100 = 0"), df, shard=15).toPandas()
    for q in range(0, 700, 100):
        want = sorted((-sum(a * b for a, b in zip(w[q], w[c])), c) for c in range(700) if c != q)[:10]
        g = got[got.query_id == q].sort_values("rank")
        assert [(-s, c) for s, c in zip(g.score, g.vec_id)] == want
    with pytest.raises(OverflowError):
        exact_topk.tile_scores(np.array([[2**40]]), np.array([[2**40]]))


def test_exact_search_takes_repeated_rows_once(spark):
    """Repeats of one id span batches; the least vector counts."""
    rows = [(k % 50, [float(k % 7), float(k // 50 % 3)], "s") for k in range(1500)]
    df = vectors(spark, rows).repartition(5)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = exact_topk.top_k(df.where("vec_id = 0"), df, shard=400).toPandas()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    least = {}
    for k, v, _ in rows:
        least[k] = min(least.get(k, v), v)
    w = {k: [int(1024 * x) for x in v] for k, v in least.items()}
    want = sorted((-sum(a * b for a, b in zip(w[0], w[c])), c) for c in w if c)[:10]
    assert [(-s, c) for s, c in zip(got.sort_values("rank").score, got.sort_values("rank").vec_id)] == want


def test_shards_are_bounded_by_bytes(spark):
    df = spark.range(100).select(F.col("id").alias("vec_id"), F.lit(1 << 20).alias("dims"))
    assert vector_parts.shards_of(df, 16_384, 262_144, 64) == 4  # 32 vectors of 8 MB fit 256 MB
    assert vector_parts.shards_of(df.withColumn("dims", F.lit(64)), 16_384, 262_144, 64) == 1
    assert vector_parts.shards_of(df.limit(0), 16_384, 262_144, 64) == 1


def recall(got, m, ids, k=10):
    """Share of the true nearest among those found, and whether every score is the distance."""
    hits = 0
    for q in np.unique(got.query_id):
        d = np.sqrt(((m - m[ids == q]) ** 2).sum(1))
        order = np.argsort(d, kind="stable")[: k + 1]
        want = [ids[j] for j in order if ids[j] != q][:k]
        g = got[got.query_id == q].sort_values("rank")
        hits += len(set(want) & set(g.vec_id))
        assert np.allclose(g.score, [d[ids == v][0] for v in g.vec_id], rtol=1e-12) and len(g) == k
    return hits / (k * got.query_id.nunique())


def test_graph_search_recall_on_large_shards(spark):
    """Two shards of over 10,000 nodes, clustered vectors of 64 dimensions, queries by id."""
    rng = np.random.default_rng(5)
    n = 21_000
    m = (rng.normal(size=(50, 64)) * 1.5)[rng.integers(0, 50, n)] + rng.normal(size=(n, 64))
    df = spark.createDataFrame(list(enumerate(m.tolist())), "vec_id long, embedding array<double>")
    index, shards = graph_search.build_index(df, shard=10_500)
    assert shards == 2 and index.groupBy("shard").count().agg(F.min("count")).first()[0] > 10_000
    got = graph_search.search_index(df.where("vec_id % 100 = 0"), index, shards).toPandas()
    assert got.query_id.nunique() == 210 and recall(got, m, np.arange(n)) >= 0.9


def test_graph_search_recall(spark, sf01):
    df = spark.read.parquet(f"{sf01}/embeddings.parquet")
    p = df.toPandas()
    m, ids = np.stack(p.embedding).astype(float), p.vec_id.to_numpy()
    index, shards = graph_search.build_index(df, shard=200)
    got = graph_search.search_index(df.where("vec_id % 20 = 0"), index, shards).toPandas()
    hits = 0
    for q in np.unique(got.query_id):
        d = np.sqrt(((m - m[ids == q]) ** 2).sum(1))
        want = [ids[k] for k in np.lexsort((ids, d)) if ids[k] != q][:10]
        g = got[got.query_id == q].sort_values("rank")
        hits += len(set(want) & set(g.vec_id))
        assert list(g.score) == [d[ids == v][0] for v in g.vec_id] and (np.diff(g.score) >= 0).all()
    assert hits / (10 * got.query_id.nunique()) >= 0.9


def test_graph_search_on_odd_vectors(spark):
    rows = [(k, [1.0, 1.0], "s") for k in range(60)] + [(100, [1.0, 1.0], "s"), (100, [1.0, 1.0], "s"), (101, [2.0, 1.0], "s"), (102, [0.0, 0.0], "s"), (103, None, "s"), (104, [float("nan"), 1.0], "s"), (200, [2.0, 1.5], "s")]
    df = vectors(spark, rows)
    index, shards = graph_search.build_index(df, shard=16)
    got = graph_search.search_index(df.where("vec_id % 100 = 0"), index, shards).toPandas()
    assert list(got[got.query_id == 100].sort_values("rank").vec_id) == list(range(10))
    assert list(got[got.query_id == 200].sort_values("rank").vec_id)[:3] == [101, 0, 1]
    index, shards = graph_search.build_index(df.limit(0))
    assert graph_search.search_index(df, index, shards).count() == 0


# --- 8 near duplicates ------------------------------------------------------


def brute(rows):
    """(class, links) of each row by all pairs."""
    def sets(t):
        w = (t or "").split()
        return frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()

    s = [sets(t) if i is not None else frozenset() for i, t in rows]
    link = [[j for j in range(len(s)) if j != k and s[k] and s[j] and len(s[k] & s[j]) >= 0.8 * len(s[k] | s[j]) - 1e-9] for k in range(len(s))]
    out = []
    for k in range(len(s)):
        seen, todo = {k}, [k]
        while todo:
            new = [j for j in link[todo.pop()] if j not in seen]
            seen |= set(new)
            todo += new
        out.append((rows[k][0], min(rows[j][0] for j in seen) if rows[k][0] is not None else None, len(link[k])))
    return sorted(out, key=repr)


def copies(seed=0, n=120):
    """Chains of near copies, exact copies, and texts that share a passage only."""
    rng = np.random.default_rng(seed)
    word = lambda k: [f"w{v}" for v in rng.integers(0, 5000, k)]
    rows, passage = [], word(30)
    base = word(120)
    for k in range(n):
        kind = k % 4
        if kind == 0:
            t = list(base)
            for p in rng.integers(0, 120, rng.integers(0, 4)):
                t[p] = f"n{k}"
        elif kind == 1:
            t = passage + word(40)
        elif kind == 2:
            t = word(60)
        else:
            t = rows[rng.integers(0, len(rows))][1].split()
            if k % 8 == 3 and len(t) > 50:
                t[rng.integers(0, len(t))] = "z"
        rows.append((k, " ".join(t)))
    return rows


@pytest.mark.parametrize("block", [2048, 8])
def test_near_duplicates_equal_brute_force(spark, monkeypatch, block):
    monkeypatch.setattr(near_duplicates, "BLOCK", block)
    monkeypatch.setattr(near_duplicates, "BUCKET", block)
    monkeypatch.setattr(near_duplicates, "FEW_EDGES", 1000 if block > 100 else 0)
    monkeypatch.setattr(near_duplicates, "FEW_TASKS", 1000 if block > 100 else 0)
    monkeypatch.setattr(near_duplicates, "BLOCK_CHARS", 8_000_000 if block > 100 else 3000)
    rows = copies() + [(i, t) for i, t, *_ in ODD]
    got = near_duplicates.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(((r["doc_id"], r["class_id"], r["n_links"]) for r in got.collect()), key=repr) == brute(rows)


def test_near_duplicates_on_odd_tables(spark, odd):
    assert near_duplicates.near_duplicates(odd.limit(0)).count() == 0
    kept = near_duplicates.one_of_each(odd)
    assert kept.columns == odd.columns and sorted((r["doc_id"] or 0) for r in kept.collect()) == [0, 1, 2, 3, 4, 6, 7, 8, 9, 10]
    # one id under two texts: each text keeps its own class members
    rows = [(1, "a b c d e f"), (1, "g h i j k l"), (2, "a b c d e f"), (3, "g h i j k l")]
    got = near_duplicates.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r["doc_id"], r["class_id"], r["n_links"]) for r in got) == [(1, 1, 1), (1, 1, 1), (2, 1, 1), (3, 1, 1)]


def test_one_of_each_takes_an_id_under_two_texts_as_two(spark):
    a, b = " ".join(f"alpha{k}" for k in range(40)), " ".join(f"beta{k}" for k in range(40))
    df = spark.createDataFrame([(3, b, "x"), (5, a, "y"), (5, b, "z"), (6, a, "w"), (7, None, "n"), (None, a, "m")], "doc_id long, text string, lang string")
    got = near_duplicates.one_of_each(df)
    assert got.columns == df.columns
    assert sorted(r["lang"] for r in got.collect()) == ["m", "n", "x", "y"]


def test_hot_copies_and_repeated_rows(spark, monkeypatch):
    """A third of all rows are one text, another third one id under many texts."""
    monkeypatch.setattr(near_duplicates, "HOT_SETS", 4)
    monkeypatch.setattr(near_duplicates, "HOT_LEAST", 50)
    monkeypatch.setattr(near_duplicates, "BLOCK", 16)
    rng = np.random.default_rng(9)
    base = [f"w{v}" for v in rng.integers(0, 500, 60)]
    rows = [(k if k % 7 else 0, " ".join(base)) for k in range(150)]
    for k in range(60):
        t = list(base)
        t[rng.integers(0, 60)] = f"n{k}"
        rows.append((5000, " ".join(t)))
    rows += [(6000 + k, " ".join(f"u{v}" for v in rng.integers(0, 500, 40))) for k in range(60)]
    got = near_duplicates.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(6))
    assert sorted(((r["doc_id"], r["class_id"], r["n_links"]) for r in got.collect()), key=repr) == brute(rows)


def test_a_set_of_a_cut_component_goes_where_it_has_neighbours(spark, monkeypatch):
    """A long chain of neighbours: its sets must not travel to every block."""
    monkeypatch.setattr(near_duplicates, "BLOCK", 4)
    n = 64
    sets = [(k, 0, 100, [k // 4, 100 + (k + 1) // 4, *[(b << 16) + k for b in range(2, near_duplicates.BANDS)]]) for k in range(n)]
    wanted = spark.createDataFrame([s[:3] for s in sets], "node long, root long, chars long")
    signed = spark.createDataFrame([(s[0], b"".join(b.to_bytes(near_duplicates.ROWS, "big") for b in s[3])) for s in sets], "node long, signature binary")
    got = near_duplicates.tasks_of(wanted, signed).toPandas()
    assert set(got.node) == set(range(n)) and got.part.nunique() > 4 and len(got) < n * 8  # 16 blocks each otherwise
    place = dict(zip(got.node, got.part))
    for a, _, _, x in sets:
        for b, _, _, y in sets:
            if set(x) & set(y):
                both = (min(place[a], place[b]), max(place[a], place[b]))
                assert all(((got.node == v) & (got.i == both[0]) & (got.j == both[1])).any() for v in (a, b))


def test_pruning_keeps_pairs_at_the_threshold():
    """The chance that a pair of similarity 0.8 is dropped anywhere stays tiny."""
    stages = near_duplicates.least_agreements()
    rng = np.random.default_rng(0)
    agree = rng.random((20_000, 200)) < 0.8 + 0.2 / 256
    lost = np.zeros(len(agree), dtype=bool)
    for m, need in stages:
        lost |= agree[:, :m].sum(axis=1) < need
    assert lost.sum() <= 2
    far = rng.random((2000, 200)) < 0.4
    assert sum((far[:, :m].sum(axis=1) >= need).all() for m, need in stages) < len(stages)


def test_components(spark):
    rng = np.random.default_rng(2)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (200, 2))] + [(k, k + 1) for k in range(1000, 1060)]
    got = {r["node"]: r["root"] for r in near_duplicates.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    parent = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a != b:
            x, y = sorted((find(a), find(b)))
            parent[y] = x
    assert got == {x: find(x) for x in list(parent) if any(x in e and e[0] != e[1] for e in edges)}


# --- 4 mixing, 5 url filters ------------------------------------------------


def test_mixing_meets_targets(spark, docs):
    targets = {"lang": {"en": 0.4, "de": 0.2, "fr": 0.2, "es": 0.2}}
    got = mixing.calibrated(docs, targets=targets, rounds=24).toPandas()
    w = got.mix_tokens * got.mix_weight
    share = w.groupby(got.mix_lang).sum() / w.sum()
    assert all(share[k] == pytest.approx(v, abs=0.01) for k, v in targets["lang"].items())
    assert (got.mix_tokens * got.mix_probability).sum() / got.mix_tokens.sum() == pytest.approx(mixing.BUDGET, abs=0.01)
    assert got.mix_probability.between(0, 1).all()
    drawn = mixing.mix(docs, targets=targets)
    assert drawn.columns == docs.columns and 0 < drawn.count() < docs.count()


def test_raking_equals_numpy_and_needs_no_single_task(spark, monkeypatch):
    """Cells that share few values: raked one by one, with the windows of many partitions."""
    monkeypatch.setattr(mixing, "SMALL", 0)
    rng = np.random.default_rng(3)
    t = rng.integers(1, 400, (6, 3, 2)).astype(float)
    t[0, 0, 0] = 1e7  # one cell holds most
    t[5, 2, 1] = 1e-3
    df = spark.createDataFrame([(f"s{i}", f"l{j}", f"t{k}", float(t[i, j, k])) for i in range(6) for j in range(3) for k in range(2)], "mix_source string, mix_lang string, mix_topic string, t double")
    got = mixing.rake(df, rounds=200).toPandas()
    w = t.copy()
    for _ in range(200):
        for axis, m in enumerate(mixing.MARGINS):
            others = tuple(x for x in range(3) if x != axis)
            share = (t.sum(axis=others) / t.sum()) ** mixing.POWERS[m]
            goal = share / share.sum() * t.sum()
            w *= np.expand_dims(goal / w.sum(axis=others), others)
    for r in got.itertuples():
        i, j, k = int(r.mix_source[1:]), int(r.mix_lang[1:]), int(r.mix_topic[1:])
        assert r.weight == pytest.approx(w[i, j, k] / t[i, j, k], rel=1e-8)
    assert (got.probability * got.t).sum() == pytest.approx(mixing.BUDGET * t.sum(), rel=1e-9) and got.probability.between(0, 1).all()
    plan = mixing.rake(df, rounds=1)._jdf.queryExecution().toString()
    assert "SinglePartition" not in plan


def test_words_are_runs_of_non_blanks(spark):
    texts = ["", " ", "a", " a", "a ", " a  b\n\tc ", "a\x0bb\x0cc", "\n", "ñ 日 x", "a\u00a0b"]
    df = spark.createDataFrame(list(enumerate(texts)), "k long, text string")
    got = {r["k"]: r["n"] for r in df.select("k", mixing.words(F.col("text")).alias("n")).collect()}
    assert got == {k: len([w for w in __import__("re").split("[ \t\n\r\f\v]+", t) if w]) for k, t in enumerate(texts)}


def test_mixing_is_native(docs):
    plan = mixing.mix(docs)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_mixing_on_odd_tables(odd):
    assert mixing.mix(odd.limit(0)).count() == 0 and mixing.mix(odd).columns == odd.columns
    got = mixing.calibrated(odd.select("doc_id", "text", "lang", "source"))
    assert got.count() == len(ODD) and got.where("mix_probability IS NULL OR mix_weight IS NULL").count() == 0
    blank = odd.where("doc_id IN (1, 2)")
    assert mixing.mix(blank).count() == 2


def brute_rule(url):
    """Host, path and longest rule that fits, as the contract words it."""
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut])
        path = rest[cut:]
        path = path[: min([path.find(c) for c in "?#" if c in path], default=len(path))]
    fits = []
    for verdict, rule in url_filters.RULES:
        name, _, rest = rule.partition("/")
        if (host == name or host.endswith("." + name)) and path.startswith("/" + rest):
            fits.append((len(rule), rule, verdict))
    best = max(fits, default=None)
    return host, path, best and best[1], best and best[2]


URLS = [None, "", "no scheme", "http://", "HTTP://EXAMPLE.COM/en/7", "https://a.example.com/en/71?x=1#y", "https://b.com/en/1", "https://com/en/", "https://xcom/en/", "http://e.net/de/8", "http://example.net/de/8", "http://a.example.net/de/81/", "http://x.org?q=/es/", "http://x.org/es/#f", "a://b://c.com/en/", "http://É.com/en/x", "http://x.com\n/en/", "http://a.example.com/EN/7"]


def test_rules_and_hosts(spark):
    df = spark.createDataFrame([(k, u, "c") for k, u in enumerate(URLS)], "page_id long, url string, host string")
    got = {r["page_id"]: r for r in url_filters.judge(df).collect()}
    for k, u in enumerate(URLS):
        host, path, rule, verdict = brute_rule(u)
        assert (got[k]["host"], got[k]["path"], got[k]["rule"]) == (host, path, rule), u
        assert got[k]["verdict"] in ("allow", "block") and (verdict is None or got[k]["verdict"] == verdict)
    assert url_filters.judge(df.limit(0)).count() == 0


def test_mined_rules_equal_brute_force(spark, sf01):
    pages = spark.read.parquet(f"{sf01}/pages.parquet").select("page_id", "url")
    url = F.col("url")
    split = pages.withColumns({"host": url_filters.host_of(url), "path": url_filters.path_of(url)})
    listed = split.withColumn("hit", url_filters.longest_rule(F.col("host"), F.col("path"))).withColumn("tokens", url_filters.tokens_of(url, F.col("host"), F.col("path")))
    labelled = listed.where("hit IS NOT NULL").select("tokens", F.col("hit.verdict").alias("verdict"))
    mined = dict(url_filters.mine(labelled, support=0.1, confidence=0.9))
    rows = [(frozenset(r["tokens"]), r["verdict"]) for r in labelled.collect()]
    base = sum(v == "block" for _, v in rows) / len(rows)
    found = {}
    items = {t for s, _ in rows for t in s}
    frequent = [t for t in items if sum(t in s for s, _ in rows) >= 0.1 * len(rows)]
    for size in (1, 2, 3):
        for combo in itertools.combinations(sorted(frequent), size):
            has = [v for s, v in rows if set(combo) <= s]
            block = sum(v == "block" for v in has)
            if block >= math.ceil(0.1 * len(rows)) and block / len(has) >= 0.9 and block / len(has) / base >= url_filters.LIFT:
                if not any(set(k) <= set(combo) for k in found):  # whatever it matches, the shorter one does
                    found[combo] = block / len(has)
    assert {tuple(sorted(k)): pytest.approx(v) for k, v in mined.items() if len(k) <= 3} == found
    rarity = {t: sum(t in s for s, _ in rows) for t in items}
    assert all(rarity[k[0]] == min(rarity[t] for t in k) for k in mined)
    tokens = [r["tokens"] for r in listed.select("tokens").collect()]
    hit = [r["m"] for r in listed.select(url_filters.matches(F.col("tokens"), sorted(mined.items())).alias("m")).collect()]
    assert hit == [any(set(k) <= set(t) for k in mined) for t in tokens]


def brute_verdicts(pages, tokens, support, confidence, most=None):
    """Verdicts with every combination of tokens of a blocked row tried as a rule."""
    judged = {k: brute_rule(u) for k, u in pages}
    rows = [(frozenset(tokens[k]), j[3] == "block") for k, j in judged.items() if j[3]]
    base, need, rules = sum(b for _, b in rows) / len(rows), math.ceil(support * len(rows)), set()
    for held in {s for s, b in rows if b}:
        for size in range(1, (most or len(held)) + 1):
            for combo in map(frozenset, itertools.combinations(sorted(held), size)):
                if combo in rules or any(r < combo for r in rules):
                    continue
                has = [b for s, b in rows if combo <= s]
                if sum(has) >= need and url_filters.suffices(sum(has) / len(has), base, confidence):
                    rules.add(combo)
    return {k: j[3] or ("block" if any(r <= set(tokens[k]) for r in rules) else "allow") for k, j in judged.items()}


@pytest.mark.parametrize("lattice", [url_filters.LATTICE, 0])
def test_verdicts_equal_brute_force(spark, monkeypatch, lattice):
    """The whole result, by FP-growth and, where that could take too long, by pairs."""
    rng = np.random.default_rng(7)
    hosts, segments = ["a.com", "b.com", "www.c.net", "org", "x.org", "d.io", "example.net", "example.com"], ["en", "de", "es", "fr", "7", "8"]
    urls = [f"{rng.choice(['http', 'https'])}://{rng.choice(hosts)}/{rng.choice(segments)}/{rng.choice(segments)}{rng.choice(['', '/', '.html'])}{rng.choice(['', '?u=1', '?v=2'])}" for _ in range(160)]
    pages = list(enumerate([*urls, *URLS]))
    df = spark.createDataFrame(pages, "page_id long, url string")
    url = F.col("url")
    tokens = {r["page_id"]: r["t"] for r in df.select("page_id", url_filters.tokens_of(url, url_filters.host_of(url), url_filters.path_of(url)).alias("t")).collect()}
    mine = url_filters.mine
    monkeypatch.setattr(url_filters, "mine", lambda *a: mine(*a, lattice=lattice))
    got = {r["page_id"]: r["verdict"] for r in url_filters.judge(df, support=0.05, confidence=0.85).collect()}
    assert got == brute_verdicts(pages, tokens, 0.05, 0.85, 2 if lattice == 0 else None)
    assert 0 < sum(v == "block" for v in got.values()) < len(got)


def test_many_shared_query_keys_finish(spark):
    """30 keys, each in nine of ten urls: 2^30 combinations are frequent."""
    rng = np.random.default_rng(2)
    pages = [(k, f"https://h{k % 7}.{'com/en' if k % 4 else 'net/de'}/p{k % 9}?" + "&".join(f"k{j}=1" for j in np.flatnonzero(rng.random(30) < 0.9))) for k in range(400)]
    pages += [(1000, "http://x.io/en/p?k1=1&k2=2"), (1001, "http://x.io/fr/p?k1=1&k2=2")]
    df = spark.createDataFrame(pages, "page_id long, url string")
    url = F.col("url")
    tokens = {r["page_id"]: r["t"] for r in df.select("page_id", url_filters.tokens_of(url, url_filters.host_of(url), url_filters.path_of(url)).alias("t")).collect()}
    got = {r["page_id"]: r["verdict"] for r in url_filters.judge(df).collect()}
    assert got == brute_verdicts(pages, tokens, url_filters.SUPPORT, url_filters.CONFIDENCE, 2)
    assert got[1000] == "block" and got[1001] == "allow"


def test_rules_of_three_tokens_whatever_the_size(spark):
    """Rows of 20 tokens besides make 2^20 combinations; the rule of three tokens is mined all the same."""
    noise = [f"n{j}" for j in range(20)]
    sets = [(["a", "b", "c"], "block"), (["a", "b"], "allow"), (["a", "c"], "allow"), (["b", "c"], "allow")]
    rng = np.random.default_rng(3)
    rows = [(t + [x for x in noise if rng.random() < 0.9], v) for t, v in sets for _ in range(60)]
    rows.append(([*sets[0][0], *noise], "block"))
    labelled = spark.createDataFrame(rows, "tokens array<string>, verdict string")
    judged = spark.createDataFrame([(["a", "b", "c", "z"],), (["a", "b", "z"],)], "tokens array<string>")
    mined = url_filters.mine(labelled, 0.05, 0.9, judged)
    assert [sorted(a) for a, _ in mined] == [["a", "b", "c"]] and mined[0][1] == 1.0


def listed_pages(spark, marked, unlisted, blocked=20, allowed=20):
    """Listed urls, of which only the blocked ones are ``marked``, and unlisted ones."""
    urls = [f"https://{marked(k)[0]}.com/en/{marked(k)[1]}" for k in range(blocked)]
    urls += [f"https://h{k}.net/de/p{k}" for k in range(allowed)]
    return spark.createDataFrame(list(enumerate(urls + unlisted)), "page_id long, url string")


def test_deep_segments_and_middle_labels_are_mined(spark):
    # neither scheme nor end nor any other token is shared with the blocked ones only
    deep = listed_pages(spark, lambda k: (f"h{k}", f"q{k}/r{k}/ads/p{k}"), ["http://z.io/a/b/c/ads/d", "http://z.io/a/b/c/no/d"])
    got = {r["url"]: r["verdict"] for r in deep.join(url_filters.judge(deep), "page_id").collect()}
    assert got["http://z.io/a/b/c/ads/d"] == "block" and got["http://z.io/a/b/c/no/d"] == "allow"
    middle = listed_pages(spark, lambda k: (f"a{k}.b{k}.ads.c{k}.d{k}", f"p{k}"), ["http://v.w.ads.x.y.io/", "http://v.w.no.x.y.io/"])
    got = {r["url"]: r["verdict"] for r in middle.join(url_filters.judge(middle), "page_id").collect()}
    assert got["http://v.w.ads.x.y.io/"] == "block" and got["http://v.w.no.x.y.io/"] == "allow"


def test_rules_are_mined_where_most_labels_are_blocked(spark):
    pages = listed_pages(spark, lambda k: (f"h{k}", f"ads/p{k}"), ["http://z.io/a/ads", "http://z.io/a/no"], 190, 10)
    assert 190 / 200 > 1 / url_filters.LIFT
    got = {r["url"]: r["verdict"] for r in pages.join(url_filters.judge(pages), "page_id").collect()}
    assert got["http://z.io/a/ads"] == "block" and got["http://z.io/a/no"] == "allow"
    # a token of the share of blocked labels says nothing; one of half the allowed ones does
    rows = [(["all", "half"], "block")] * 170 + [(["all"], "block")] * 20 + [(["all", "half"], "allow")] * 4 + [(["all"], "allow")] * 6
    mined = dict(url_filters.mine(spark.createDataFrame(rows, "tokens array<string>, verdict string")))
    assert mined == {("half",): pytest.approx(170 / 174)}


def test_long_urls_do_not_multiply_rules(spark):
    """40 segments that always come together: FP-growth on all would find 2^40 combinations."""
    path = "/".join(f"s{i}" for i in range(40))
    long = listed_pages(spark, lambda k: (f"h{k}", f"q/{path}"), [f"http://z.io/a/b/{path}"])
    long = long.unionByName(spark.createDataFrame([(99, f"https://example.com/en/7/{path}")], "page_id long, url string"))  # not always blocked
    assert {r["verdict"] for r in url_filters.judge(long).where("host = 'z.io'").collect()} == {"block"}


# --- the pipeline -----------------------------------------------------------


def test_pipeline_stages(spark, sf01):
    import corpus_pipeline as C

    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    labels = spark.read.parquet(f"{sf01}/labels.parquet").toPandas().set_index("doc_id")
    kept = {}
    for name, stage in C.STAGES[:-1]:
        out = stage(spark, docs, sf01)
        assert out.columns == docs.columns
        kept[name] = (docs.toPandas(), out.toPandas())
        docs = spark.createDataFrame(kept[name][1], docs.schema)
    labels_df = spark.read.parquet(f"{sf01}/labels.parquet")
    before, after = kept["toxicity"]
    weights, (a, b) = toxicity.fit_toxicity(spark.read.parquet(f"{sf01}/documents.parquet"), labels_df)
    assert list(after.doc_id) == [i for i, t in zip(before.doc_id, before.text) if a + b * brute_raw(t, weights, toxicity.HARMLESS) < 0]
    lost = set(before.doc_id) - set(after.doc_id)
    clean = set(labels.index[labels.toxic == 0])
    assert len(lost) > 20 and len(lost & clean) <= 0.03 * len(clean)
    before, after = kept["quality"]
    model = quality.fit_quality(spark.createDataFrame(before, docs.schema), labels_df)
    assert list(after.doc_id) == [i for i, t in zip(before.doc_id, before.text) if brute_tails(model, t)[0] >= 0.5]
    lost, good = set(before.doc_id) - set(after.doc_id), set(labels.index[(labels.quality == 1)])
    assert len(lost) > 20 and len(lost & good) <= 0.03 * len(good)
    before, after = kept["mixing"]
    con = duckdb.connect()
    con.register("documents", before)
    assert sorted(after.doc_id) == sorted(con.execute(f"SELECT doc_id FROM ({mixing.op4_sql()}) m WHERE sampled").fetchdf().doc_id)
    before, after = kept["near_duplicates"]
    rows = [(int(i), t) for i, t in zip(before.doc_id, before.text)]
    assert set(after.doc_id) == {i for i, c, _ in brute(rows) if i == c}
    packed = C.STAGES[-1][1](spark, docs, sf01).toPandas()
    assert set(packed.doc_id) == set(kept["mixing"][1].doc_id)
    check_sequences(packed)


def odd_folder(spark, path, rows, labels):
    """documents and labels with clashing extra columns."""
    extra = [F.lit("other").alias(n) for n in ("salt", "band", "mix_row", "mix_tokens", "keep", "class_id", "gone_id", "text_key", "rank")]
    spark.createDataFrame(rows, DOCS).select("*", *extra).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").select("*", F.lit("t").alias("text")).write.parquet(f"{path}/labels.parquet")


def test_pipeline_on_odd_tables(spark, tmp_path, tokenizer):
    """Nulls everywhere, empty and long texts, repeated rows and ids, clashing names, no labels of use."""
    import corpus_pipeline as C

    rows = [*ODD, (11, LONG, "en", "a", 1), (12, "one two three four five six", None, None, None), (13, "one two three four five six", "en", "a", 1)]
    odd_folder(spark, tmp_path / "odd", rows, [(1, None, None), (None, 1, 0), (2, 1, None), (4, None, 1)])
    got = C.run(spark, str(tmp_path / "odd")).toPandas()
    check_sequences(got)
    # 11 copies 6 and 13 copies 12; 5 copies 4, twice: no classifier was learnt, and mixing draws from the rest
    ids = set(got.doc_id.dropna().astype(int))
    assert ids <= {1, 2, 3, 4, 6, 7, 8, 9, 10, 12} and {1, 2, 3} <= ids and got.doc_id.isna().any()
    for doc, text, *_ in rows:
        if doc in ids:
            want = len(tokenizer.encode(text or "", add_special_tokens=False).ids) + 1
            assert got[got.doc_id == doc].length.sum() == want
    stages = [docs_of(spark, C, name, str(tmp_path / "odd")) for name in ("toxicity", "quality", "near_duplicates", "mixing")]
    assert all(out.columns == before.columns for before, out in stages)


def docs_of(spark, pipeline, name, folder):
    before = spark.read.parquet(f"{folder}/documents.parquet")
    return before, dict(pipeline.STAGES)[name](spark, before, folder)


def test_pipeline_on_empty_tables(spark, tmp_path):
    import corpus_pipeline as C

    odd_folder(spark, tmp_path / "empty", [], [])
    assert C.run(spark, str(tmp_path / "empty")).count() == 0
    odd_folder(spark, tmp_path / "unlabelled", [(1, "a b c", "en", "a", 3)], [])
    assert C.run(spark, str(tmp_path / "unlabelled")).count() <= 1


def test_pipeline_leaves_one_folder(spark, sf, tmp_path, monkeypatch):
    import os

    import corpus_pipeline as C

    monkeypatch.setattr(C, "shared_folder", lambda spark: str(tmp_path))
    got = C.run(spark, sf)
    (folder,) = os.listdir(tmp_path)
    assert os.listdir(tmp_path / folder) == ["4-packing"] and got.count() > 0
