"""URL filters: listed rules first, association rules mined by FP-growth for the rest.

The listed rules judge part of the urls; those verdicts are the labels. Their tokens
(scheme, all host suffixes and labels, all path segments, file ending, query keys)
form transactions with the verdict as one more item. FP-growth finds the frequent
combinations; rules ``tokens -> block`` stay if support and confidence suffice and confidence
beats the share of blocked labels (1.15 times that share, or at most half its share of
allowed ones, which confidence 1.0 always has). A rule that holds all tokens of another is
needless, for whatever it matches the shorter one matches too, and is left out.

What can't be in a rule that stays, or in one that judges, is kept out of FP-growth: tokens
that suffice alone, that too few blocked rows hold, that all rows hold, or that no unlisted url
holds; tokens of the very same rows enter as one. That leaves few tokens a url. All their
frequent combinations are tried, whatever the size of the table: urls that share dozens of
tokens of which none suffices alone take long, for each doubles the combinations.

An inverted index leads from a rule's rarest token to its rules; it is a literal, so that a
url looks up only rules that share that token, without a shuffle. The rules are no more than
tokens of a url over support, and combinations. Everything is DataFrame functions and
Spark's own FP-growth.

Null urls and urls without ``://`` have an empty host and path, fit no rule and are
allowed unless a mined rule speaks. Of listed rules that fit and are equally long the
alphabetically first wins. Rows repeat as they come, and repeated labels count as often;
extra columns are ignored; urls of any length count whole. Without labels (an empty table
among that), or without both verdicts, nothing is mined; an empty table gives an empty result.
"""
from __future__ import annotations

import math
from itertools import product

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

BLOCK, ALLOW = "block", "allow"
# The listed rules, host and path.
RULES = ((BLOCK, "com/en/"), (ALLOW, "example.com/en/7"), (ALLOW, "net/de/"), (BLOCK, "example.net/de/8"), (BLOCK, "org/es/"))
SUPPORT, CONFIDENCE, LIFT, CONVICTION = 0.01, 0.9, 1.15, 2.0  # lift or conviction must suffice
LATTICE = None  # combinations beyond which a caller wants rules of two tokens at most; none: all rules always
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(url, PARTS, 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, PARTS, 2), F.lit(""))


def longest_rule(host: Column, path: Column, rules=RULES) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, else null. A rule fits its
    host and all subdomains where the path starts with the rule's."""
    fits = []
    for verdict, rule in sorted(rules, key=lambda r: (-len(r[1]), r[1])):
        name, slash, rest = rule.partition("/")
        at = (host == name) | F.endswith(host, F.lit("." + name))
        fits.append(F.when(at & F.startswith(path, F.lit(slash + rest)), F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))))
    return F.coalesce(*fits) if fits else F.lit(None).cast("struct<rule:string,verdict:string>")


def tokens_of(url: Column, host: Column, path: Column) -> Column:
    """Distinct tokens of a url."""
    labels = F.split(host, r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda k: F.concat(F.lit("host:"), F.array_join(F.slice(labels, -k, k), ".")))
    inner = F.slice(labels, 2, F.greatest(F.size(labels) - 2, F.lit(0)))  # the first and the last have tokens of their own
    segments = F.filter(F.split(path, "/"), lambda s: s != "")
    keys = F.filter(F.split(F.regexp_extract(url, r"(?s)\?([^#]*)", 1), "&"), lambda s: s != "")
    parts = F.concat(
        F.array(F.concat(F.lit("scheme:"), F.lower(F.regexp_extract(url, r"(?s)^(.*?)://", 1))), F.concat(F.lit("first:"), labels[0])),
        F.when(host == "", F.array().cast("array<string>")).otherwise(suffixes),
        F.transform(F.filter(inner, lambda s: s != ""), lambda s: F.concat(F.lit("label:"), s)),
        F.transform(segments, lambda s, i: F.concat(F.lit("path"), i.cast("string"), F.lit(":"), s)),
        F.transform(keys, lambda s: F.concat(F.lit("key:"), F.split(s, "=")[0])),
        F.array(F.concat(F.lit("end:"), F.regexp_extract(path, r"(?s)(\.[^./]+|/)$", 1))),
    )
    return F.array_distinct(F.coalesce(parts, F.array().cast("array<string>")))


def token_classes(labelled: DataFrame, need: int) -> list[tuple[list[str], int, int]]:
    """(tokens, rows, blocked rows) of the tokens with ``need`` blocked rows; tokens of the
    very same rows are together. At most tokens of a url / support of them."""
    blocked = F.sum(F.when(F.col("verdict") == BLOCK, 1).otherwise(0))
    prints = [F.sum(F.xxhash64("tokens", F.lit(k)).cast("decimal(20,0)")) for k in (0, 1)]  # of the rows
    rows = labelled.select("tokens", "verdict", F.explode("tokens").alias("token")).groupBy("token")
    rows = rows.agg(F.count(F.lit(1)).alias("rows"), blocked.alias("blocked"), *[p.alias(f"p{k}") for k, p in enumerate(prints)])
    held: dict[tuple, list[str]] = {}
    for r in sorted(rows.where(F.col("blocked") >= need).collect()):
        held.setdefault(tuple(r)[1:], []).append(r["token"])
    return [(tokens, k[0], k[1]) for k, tokens in held.items()]


def suffices(confidence: Column | float, base: float, least: float) -> Column | bool:
    """Whether a rule of this confidence stays, ``base`` being the share of blocked labels."""
    return (confidence >= least) & ((confidence >= LIFT * base) | ((1 - confidence) * CONVICTION <= 1 - base))


def held_in(rows: DataFrame, tokens: list[str]) -> set[str]:
    """Those of the tokens that any of the rows holds."""
    met = rows.select(F.explode(F.array_intersect("tokens", F.array(*map(F.lit, tokens)))).alias("token")).distinct()
    return {r["token"] for r in met.collect()}  # at most ``tokens``


def mine(labelled: DataFrame, support: float = SUPPORT, confidence: float = CONFIDENCE, judged: DataFrame | None = None, lattice: int | None = LATTICE) -> list[tuple[tuple[str, ...], float]]:
    """(antecedent, confidence) of the minimal rules that end in block, from rows of ``tokens``
    and ``verdict``. An antecedent begins with its rarest token. Given the rows to be ``judged``, rules
    of several tokens are only of tokens that these hold."""
    counts = {r["verdict"]: r["count"] for r in labelled.groupBy("verdict").count().collect()}
    if len(counts) < 2:
        return []
    total, base = sum(counts.values()), counts[BLOCK] / sum(counts.values())
    need = math.ceil(support * total)
    classes = token_classes(labelled, need)
    members, rows = {tokens[0]: tokens for tokens, _, _ in classes}, {tokens[0]: n for tokens, n, _ in classes}
    found = {(tokens[0],): blocked / n for tokens, n, blocked in classes if suffices(blocked / n, base, confidence)}
    asked = [tokens[0] for tokens, n, _ in classes if n < total and (tokens[0],) not in found]
    if judged is not None and len(asked) > 1:
        held = held_in(judged, [t for k in asked for t in members[k]])
        asked = [k for k in asked if not held.isdisjoint(members[k])]
    if len(asked) > 1:
        items = F.array_sort(F.array_intersect("tokens", F.array(*map(F.lit, asked))))
        slim = labelled.select(items.alias("items"), (F.col("verdict") == BLOCK).alias("blocked"))
        rules = by_growth(slim, support, confidence) if lattice is None or combinations(slim) <= lattice else pairs(slim, need)
        for antecedent, c in rules.where(suffices(F.col("confidence"), base, confidence)).collect():  # frequent combinations of few tokens
            found[tuple(antecedent)] = c
    kept: dict[str, list[tuple[tuple[str, ...], float]]] = {}  # by rarest token
    for antecedent in sorted(found, key=lambda a: (len(a), sorted(a))):
        tokens = tuple(sorted(antecedent, key=lambda t: (rows[t], t)))
        if not any(set(k) <= set(tokens) for t in tokens for k, _ in kept.get(t, ())):
            kept.setdefault(tokens[0], []).append((tokens, found[antecedent]))
    return sorted((c, p) for held in kept.values() for k, p in held for c in product(*[members[t] for t in k]))


def combinations(slim: DataFrame) -> float:
    """2 to the tokens of a row, summed over unlike rows."""
    return slim.select("items").distinct().agg(F.sum(F.pow(F.lit(2.0), F.size("items")))).first()[0]


def by_growth(slim: DataFrame, support: float, confidence: float) -> DataFrame:
    """(antecedent, confidence) of all rules to the verdict, by FP-growth over rows of ``items``
    and ``blocked``. A row that isn't blocked has no verdict item, so that no itemset of
    allowed rows is twice as long."""
    mark = "= block"  # no token begins so
    held = slim.select(F.when(F.col("blocked"), F.concat("items", F.array(F.lit(mark)))).otherwise(F.col("items")).alias("items"))
    rules = FPGrowth(itemsCol="items", minSupport=support, minConfidence=confidence).fit(held).associationRules
    return rules.where(F.element_at("consequent", 1) == mark).select("antecedent", "confidence")


def pairs(slim: DataFrame, need: int) -> DataFrame:
    """(antecedent, confidence) of all pairs of tokens that ``need`` blocked rows hold."""
    two = F.flatten(F.transform("items", lambda a: F.transform(F.filter("items", lambda b: b > a), lambda b: F.array(a, b))))
    counted = slim.select(F.explode(two).alias("antecedent"), F.col("blocked").cast("int").alias("b")).groupBy("antecedent")
    counted = counted.agg(F.sum("b").alias("n"), F.avg("b").alias("confidence"))
    return counted.where(F.col("n") >= need).select("antecedent", "confidence")


def matches(tokens: Column, rules: list[tuple[tuple[str, ...], float]]) -> Column:
    """Whether any rule's tokens are all there: rules of one token by a set, others through an
    inverted index by their first token, which only the url's tokens in it consult."""
    single = sorted(a[0] for a, _ in rules if len(a) == 1)
    index: dict[str, list[tuple[str, ...]]] = {}
    for antecedent, _ in rules:
        if len(antecedent) > 1:
            index.setdefault(antecedent[0], []).append(antecedent[1:])
    hit = F.exists(tokens, lambda t: t.isin(*single)) if single else F.lit(False)
    if index:
        entries = [x for token, held in sorted(index.items()) for x in (F.lit(token), F.array(*[F.array(*map(F.lit, a)) for a in held]))]
        table_ = F.create_map(*entries)
        led = F.filter(tokens, lambda t: t.isin(*sorted(index)))
        hit = hit | F.exists(led, lambda t: F.exists(F.element_at(table_, t), lambda a: F.size(F.array_except(a, tokens)) == 0))
    return hit


def judge(pages: DataFrame, rules=RULES, support: float = SUPPORT, confidence: float = CONFIDENCE) -> DataFrame:
    """page_id, host, path, rule and verdict of every row of page_id and url."""
    url = F.col("url")
    split = pages.select("page_id", url, host_of(url).alias("host"), path_of(url).alias("path"))
    listed = split.withColumn("hit", longest_rule(F.col("host"), F.col("path"), rules)).withColumn("tokens", tokens_of(url, F.col("host"), F.col("path")))
    mined = mine(listed.where(F.col("hit").isNotNull()).select("tokens", F.col("hit.verdict").alias("verdict")), support, confidence, listed.where("hit IS NULL").select("tokens"))
    own = F.when(matches(F.col("tokens"), mined), F.lit(BLOCK)).otherwise(F.lit(ALLOW))
    return listed.select("page_id", "host", "path", F.col("hit.rule").alias("rule"), F.coalesce(F.col("hit.verdict"), own).alias("verdict"))


def op5_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"))
