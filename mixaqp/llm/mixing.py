"""Mixing sources to target weights by iterative proportional fitting.

Token weights of the cells (source, language, topic) are raked in turn to the target
marginals, until no marginal moves or ``ROUNDS`` are over; a document's calibration weight is
its cell's raked over its own weight. Probabilities are the weights times one factor, at
most 1, such that the expected tokens meet the budget; each document is then drawn by a
hash of its id, with 52 bits, so that the rarest cells have their chance too.

Targets are given per marginal, or follow from the corpus: shares to a power below
1 (flatter) for source and language, kept for topic. ``documents`` has no topic, so
the default topic is the coarse form of the text (``form_topic``); any column will do. A text's
weight is its number of words, runs of non-blank characters.

A null source, language or topic is a value of its own. Null, empty and blank texts weigh 0
tokens and take their cell's probability, 1 if the whole cell weighs nothing; very long
texts count whole. A row without an id is always drawn. Repeated rows share their fate, and
cells of equal weight are treated alike. Extra columns are kept by ``mix``, whatever their
names, and must not begin with ``mix_`` in ``calibrated``; an empty table gives an empty result.
DataFrame functions only; windows hold the cells of one value, and what all cells share comes
from one-row aggregates.
"""
from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut_lineage, table

MARGINS = ("source", "lang", "topic")
POWERS = {"source": 0.7, "lang": 0.7, "topic": 1.0}
ROUNDS, BUDGET, SEED = 24, 0.75, 17
STILL = 1e-12  # a relative change of marginals below which raking is over
SMALL = 50_000  # cells that one task may rake, and a broadcast may hold
NONE = "(none)"


BLANKS = r"[ \t\n\r\f\x0B]+"


def words(text: Column) -> Column:
    """Runs of non-blank characters, the token weight of a text that is not null."""
    pieces = F.split(text, BLANKS)
    return (F.size(pieces) - (pieces[0] == "").cast("int") - F.when(F.size(pieces) > 1, (F.element_at(pieces, -1) == "").cast("int")).otherwise(0)).cast("long")


def form_topic(text: Column, n: Column) -> Column:
    """Coarse form of a text of n words: listing, shouting, long or prose."""
    bars = F.length(text) - F.length(F.replace(text, F.lit("|")))
    cries = F.length(text) - F.length(F.replace(text, F.lit("!")))
    return F.when(bars * 8 >= n, "listing").when(cries * 4 >= n, "shouting").when(n >= 2000, "long").otherwise("prose")


def weighed(docs: DataFrame, topic: Column | None = None) -> DataFrame:
    """``docs`` with mix_source, mix_lang, mix_topic and mix_tokens."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    n = words(text)
    return docs.withColumns(
        {
            "mix_source": F.coalesce(F.col("source").cast("string"), F.lit(NONE)),
            "mix_lang": F.coalesce(F.col("lang").cast("string"), F.lit(NONE)),
            "mix_topic": F.coalesce(topic if topic is not None else F.when(n == 0, "prose").otherwise(form_topic(text, n)), F.lit(NONE)),
            "mix_tokens": n,
        }
    )


def goals(cells: DataFrame, targets: dict[str, dict[str, float]]) -> DataFrame:
    """Cells with t as a number and goal_*, the target tokens of their value of each marginal."""
    total = cells.agg(F.sum(F.col("t").cast("double"))).first()[0] or 0.0
    out = cells.withColumn("t", F.col("t").cast("double"))
    for m in MARGINS:
        own = F.sum("t").over(Window.partitionBy(f"mix_{m}"))
        out = out.withColumn(f"own_{m}", own)
        if m in targets:
            values = F.create_map(*[x for k, v in sorted(targets[m].items()) for x in (F.lit(k), F.lit(float(v)))])
            raw = F.coalesce(values[F.col(f"mix_{m}")], F.lit(0.0))
        else:
            raw = F.pow(F.col(f"own_{m}") / total, F.lit(POWERS[m]))
        out = out.withColumn(f"raw_{m}", raw)
    out = cut_lineage(out)
    norms = out.agg(*[F.sum(F.col(f"raw_{m}") * F.col("t") / F.col(f"own_{m}")).alias(m) for m in MARGINS]).first()
    for m in MARGINS:
        out = out.withColumn(f"goal_{m}", F.col(f"raw_{m}") / F.nullif(F.lit(norms[m]), F.lit(0.0)) * total).drop(f"raw_{m}", f"own_{m}")
    return out


def rake(cells: DataFrame, targets: dict[str, dict[str, float]] | None = None, rounds: int = ROUNDS, budget: float = BUDGET) -> DataFrame:
    """Cells with their weight and probability. ``cells``: mix_* keys and tokens t > 0."""
    out = goals(cells, targets or {}).withColumn("w", F.col("t"))
    for r in range(rounds):
        for m in MARGINS:
            now = F.sum("w").over(Window.partitionBy(f"mix_{m}"))
            if r % 4 == 3 and m == MARGINS[0]:
                out = out.withColumn("off", F.abs(F.col(f"goal_{m}") / F.nullif(now, F.lit(0.0)) - 1))
            out = out.withColumn("w", F.when(now > 0, F.col("w") * F.col(f"goal_{m}") / now).otherwise(0.0))
        if r % 4 == 3:
            out = cut_lineage(out)
            if (out.agg(F.max("off")).first()[0] or 0.0) <= STILL:
                break
    out = out.withColumn("weight", F.col("w") / F.col("t"))
    factor = factor_of(out, budget)
    return out.withColumn("probability", F.least(F.lit(1.0), F.col("weight") * factor) if factor is not None else F.lit(1.0))


def factor_of(cells: DataFrame, budget: float) -> float | None:
    """The factor of the weights with which probabilities of at most 1 meet the budget: cells
    that reach 1 are full, and the factor for the rest rises until no more cells do."""
    total = cells.agg(F.sum("t")).first()[0]
    if not total:
        return None
    factor = 0.0
    while True:
        full = F.col("weight") * factor > 1
        got = cells.agg(F.sum(F.when(full, F.col("t")).otherwise(0.0)).alias("full"), F.sum(F.when(full, 0.0).otherwise(F.col("w"))).alias("rest")).first()
        if not got["rest"]:
            return factor
        new = (total * budget - got["full"]) / got["rest"]
        if new <= factor * (1 + 1e-15):
            return factor
        factor = new


def drawn(doc_id: Column, probability: Column, seed: int = SEED) -> Column:
    """Whether the hash of the id, as a fraction, is below the probability."""
    digest = F.md5(F.concat_ws("|", doc_id.cast("string"), F.lit(str(seed))).cast("binary"))
    u = F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") / float(1 << 52)
    return doc_id.isNull() | (u < probability)


def calibrated(docs: DataFrame, topic: Column | None = None, targets=None, rounds: int = ROUNDS, budget: float = BUDGET) -> DataFrame:
    """``docs`` with mix_* columns, mix_weight and mix_probability."""
    rows = weighed(docs, topic)
    keys = [f"mix_{m}" for m in MARGINS]
    cells = cut_lineage(rows.groupBy(*keys).agg(F.sum("mix_tokens").alias("t")).where("t > 0"))
    small = cells.count() <= SMALL
    if small:
        cells = cells.coalesce(1)  # windows over few cells need no exchange
    raked = cut_lineage(rake(cells, targets, rounds, budget).select(*keys, F.col("weight").alias("mix_weight"), F.col("probability").alias("mix_probability")))
    joined = rows.join(F.broadcast(raked) if small else raked, keys, "left")
    return joined.withColumns({"mix_weight": F.coalesce("mix_weight", F.lit(1.0)), "mix_probability": F.coalesce("mix_probability", F.lit(1.0))})


def mix(docs: DataFrame, **how) -> DataFrame:
    """The drawn rows of ``docs``, all columns, which go along as one struct so that no
    name can clash."""
    held = docs.select("doc_id", "text", "lang", "source", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("mix_row"))
    return calibrated(held, **how).where(drawn(F.col("doc_id"), F.col("mix_probability"))).select("mix_row.*")


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = calibrated(table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source"))
    return docs.select(
        "doc_id", *[F.col(f"mix_{m}").alias(m) for m in MARGINS], F.col("mix_tokens").alias("tokens"), F.round("mix_weight", 6).alias("weight"),
        F.round("mix_probability", 6).alias("probability"), drawn(F.col("doc_id"), F.col("mix_probability")).alias("sampled"),
    )


def op4_sql(rounds: int = ROUNDS, budget: float = BUDGET) -> str:
    """The same in SQL: one step of the raking is one common table expression."""
    steps = ["""d AS (
  SELECT doc_id, coalesce(source, '(none)') AS source, coalesce(lang, '(none)') AS lang, coalesce(text, '') AS text,
    len(list_filter(string_split_regex(coalesce(text, ''), '[ \t\n\r\f\v]+'), lambda x: x <> '')) AS tokens
  FROM documents
)""", """f AS (
  SELECT doc_id, source, lang, CAST(tokens AS BIGINT) AS tokens,
    CASE WHEN tokens = 0 THEN 'prose' WHEN (length(text) - length(replace(text, '|', ''))) * 8 >= tokens THEN 'listing'
      WHEN (length(text) - length(replace(text, '!', ''))) * 4 >= tokens THEN 'shouting' WHEN tokens >= 2000 THEN 'long' ELSE 'prose' END AS topic
  FROM d
)""", """c AS (
  SELECT source, lang, topic, CAST(sum(tokens) AS DOUBLE) AS t FROM f GROUP BY source, lang, topic HAVING sum(tokens) > 0
)""", """o AS (
  SELECT *, sum(t) OVER () AS total, sum(t) OVER (PARTITION BY source) AS o_source, sum(t) OVER (PARTITION BY lang) AS o_lang, sum(t) OVER (PARTITION BY topic) AS o_topic FROM c
)"""]
    goals = ", ".join(f"pow(o_{m} / total, {p}) / sum(pow(o_{m} / total, {p}) * t / o_{m}) OVER () * total AS g_{m}" for m, p in POWERS.items())
    steps.append(f"s0 AS (SELECT source, lang, topic, t, {goals}, t AS w FROM o)")
    k = 0
    for _ in range(rounds):
        for m in MARGINS:
            steps.append(f"s{k + 1} AS (SELECT source, lang, topic, t, g_source, g_lang, g_topic, w * g_{m} / sum(w) OVER (PARTITION BY {m}) AS w FROM s{k})")
            k += 1
    above = "OVER (ORDER BY w / t DESC, source, lang, topic ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
    steps.append(f"a AS (SELECT *, w / t AS weight, coalesce(sum(t) {above}, 0) AS full_t, coalesce(sum(w) {above}, 0) AS used, sum(t) OVER () AS total, sum(w) OVER () AS all_w FROM s{k})")
    steps.append(f"b AS (SELECT *, (total * {budget} - full_t) / nullif(all_w - used, 0) AS factor FROM a)")
    steps.append("z AS (SELECT factor FROM b WHERE factor * weight <= 1 ORDER BY full_t, factor LIMIT 1)")
    steps.append("p AS (SELECT source, lang, topic, weight, least(1.0, z.factor * weight) AS probability FROM b, z)")
    return "WITH " + ",\n".join(steps) + f"""
SELECT f.doc_id, f.source, f.lang, f.topic, f.tokens, round(coalesce(p.weight, 1.0), 6) AS weight, round(coalesce(p.probability, 1.0), 6) AS probability,
  f.doc_id IS NULL OR CAST('0x' || substr(md5(CAST(f.doc_id AS VARCHAR) || '|{SEED}'), 1, 13) AS BIGINT) / 4503599627370496.0 < coalesce(p.probability, 1.0) AS sampled
FROM f LEFT JOIN p ON f.source = p.source AND f.lang = p.lang AND f.topic = p.topic"""
