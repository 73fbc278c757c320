"""Samples, frequency tables, encoders, and measures over sampled answers."""
from __future__ import annotations

from pyspark.sql import functions as F

from ..baselines.exact import answers, online_sample_answer, sample_answer, sample_error, stratified_answer
from ..measures import errors as M
from ..operators import encoders as E
from ..operators import frequency as FT
from ..operators import sampling as S
from ..plans.engine import AqpQuery
from ..plans.template import TEMPLATES
from ..sources.tables import table, view
from .base import aggregate_sql, frame, frame_sql, list_text, query, rounded, sample_sql, where_sql

N = 5000

# --- samples ----------------------------------------------------------------


@query("sample_bottomk", f"SELECT row_key, sample_key, l_returnflag, x, y FROM ({sample_sql(frame_sql('T01'), N)}) s")
def sample_bottomk(spark, sf_dir):
    return S.reservoir_sample(frame(spark, sf_dir, "T01"), N).select("row_key", "sample_key", "l_returnflag", "x", "y")


_BUCKET = "CAST('0x' || substr(md5(concat_ws('|', row_key, '42')), 1, 8) AS BIGINT) % 10"


@query("sample_split_90_10", f"SELECT part, CAST(count(*) AS BIGINT) AS n, round(sum(y), 2) AS total FROM (SELECT CASE WHEN {_BUCKET} < 9 THEN 'P1' ELSE 'P2' END AS part, y FROM ({frame_sql('T01')}) f) g GROUP BY part")
def sample_split(spark, sf_dir):
    df = frame(spark, sf_dir, "T01").withColumn("part", F.when(S.split_bucket(10) < 9, "P1").otherwise("P2"))
    return df.groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("y"), 2).alias("total"))


@query("sample_stratified", f"""SELECT l_suppkey, row_key, round(weight, 6) AS weight FROM (
  SELECT l_suppkey, row_key, row_number() OVER (PARTITION BY l_suppkey ORDER BY md5(concat_ws('|', row_key, '42'))) AS place,
    count(*) OVER (PARTITION BY l_suppkey) / CAST(least(count(*) OVER (PARTITION BY l_suppkey), 20) AS DOUBLE) AS weight
  FROM ({frame_sql('T03')}) f) g WHERE place <= 20""")
def sample_stratified(spark, sf_dir):
    return S.stratified(frame(spark, sf_dir, "T03"), ["l_suppkey"], 20).select("l_suppkey", "row_key", F.round("weight", 6).alias("weight"))


@query("sample_batches_19", f"SELECT batch_id, CAST(count(*) AS BIGINT) AS n, round(sum(y), 2) AS total FROM (SELECT y, CAST(floor((row_number() OVER (ORDER BY sample_key) - 1) / 300) AS INTEGER) AS batch_id FROM ({sample_sql(frame_sql('T01'), 5700)}) s) b GROUP BY batch_id")
def sample_batches(spark, sf_dir):
    got = S.insert_batches(frame(spark, sf_dir, "T01"), 19, 300)
    return got.groupBy("batch_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("y"), 2).alias("total"))


@query("sample_bernoulli_hash", f"SELECT l_returnflag, CAST(count(*) AS BIGINT) AS n FROM ({frame_sql('T01')}) f WHERE substr(md5(concat_ws('|', row_key, '42')), 1, 8) < '{int(0.05 * 2**32):08x}' GROUP BY l_returnflag")
def sample_bernoulli_hash(spark, sf_dir):
    return S.bernoulli(frame(spark, sf_dir, "T01"), 0.05).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@query("sample_bernoulli")
def sample_bernoulli(spark, sf_dir):
    return frame(spark, sf_dir, "T01").sample(fraction=0.05, seed=42).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@query("sample_reservoir_merge")
def sample_reservoir_merge(spark, sf_dir):
    return S.reservoir_merge(frame(spark, sf_dir, "T01"), N).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


# --- sampled answers --------------------------------------------------------

Q = {"samp_count": AqpQuery("T01", "count", 500.0, 900.0), "samp_sum": AqpQuery("T01", "sum", 500.0, 900.0), "samp_avg": AqpQuery("T01", "avg", 500.0, 900.0)}


def sampled(spark, sf_dir, tid: str, n: int = N):
    """(sample, rows, sampled rows)."""
    df = frame(spark, sf_dir, tid)
    rows = df.count()
    return S.reservoir_sample(df, n, rows=rows), rows, min(n, rows)


def samp_sql(tid: str, q: AqpQuery, n: int = N, extra: str = "") -> str:
    g = ", ".join(TEMPLATES[tid].group)
    scale = f" * (SELECT count(*) FROM ({frame_sql(tid)}) a) / CAST((SELECT count(*) FROM ({sample_sql(frame_sql(tid), n)}) b) AS DOUBLE)" if q.af in ("count", "sum") else ""
    return f"SELECT {g}, CAST({q.qid} AS INTEGER) AS qid, {aggregate_sql(q)}{scale} AS estimate FROM ({sample_sql(frame_sql(tid), n)}) s WHERE {where_sql(q)} GROUP BY {g}"


def _samp(key: str, q: AqpQuery) -> None:
    @query(key, f"SELECT l_returnflag, qid, round(estimate, 3) AS estimate FROM ({samp_sql('T01', q)}) r")
    def run(spark, sf_dir):
        s, rows, n = sampled(spark, sf_dir, "T01")
        return rounded(sample_answer(s, TEMPLATES["T01"], q, rows, n), 3)


for _k, _q in Q.items():
    _samp(_k, _q)


@query("samp_stratified_sum", f"""SELECT l_suppkey, CAST(0 AS INTEGER) AS qid, round(sum(weight * y), 3) AS estimate FROM (
  SELECT l_suppkey, x, y, row_number() OVER (PARTITION BY l_suppkey ORDER BY md5(concat_ws('|', row_key, '42'))) AS place,
    count(*) OVER (PARTITION BY l_suppkey) / CAST(least(count(*) OVER (PARTITION BY l_suppkey), 50) AS DOUBLE) AS weight
  FROM ({frame_sql('T03')}) f) g WHERE place <= 50 AND x BETWEEN 500 AND 900 GROUP BY l_suppkey""")
def samp_stratified_sum(spark, sf_dir):
    s = S.stratified(frame(spark, sf_dir, "T03"), ["l_suppkey"], 50)
    return rounded(stratified_answer(s, TEMPLATES["T03"], AqpQuery("T03", "sum", 500.0, 900.0)), 3)


@query("samp_support", f"SELECT CAST(count(*) AS BIGINT) AS n_groups, CAST(min(n) AS BIGINT) AS fewest, round(avg(n), 4) AS mean, CAST(max(n) AS BIGINT) AS most FROM (SELECT l_suppkey, count(*) AS n FROM ({sample_sql(frame_sql('T03'), N)}) s GROUP BY l_suppkey) g")
def samp_support(spark, sf_dir):
    return rounded(FT.group_support(sampled(spark, sf_dir, "T03")[0], ("l_suppkey",)))


@query("samp_normal_error", f"""WITH c AS (SELECT count(*) AS rows FROM ({frame_sql('T01')}) a), s AS ({sample_sql(frame_sql('T01'), N)}), k AS (SELECT CAST(count(*) AS DOUBLE) AS n FROM s),
g AS (SELECT l_returnflag, sum(y) AS t, sum(y * y) AS tt FROM s WHERE x BETWEEN 500 AND 900 GROUP BY l_returnflag)
SELECT l_returnflag, round(t * rows / n, 2) AS estimate, round(1.96 * rows * sqrt(greatest(0.0, (tt / n - (t / n) * (t / n)) * (n / (n - 1))) / n * (1 - n / rows)), 2) AS half_width FROM g, c, k""")
def samp_normal_error(spark, sf_dir):
    s, rows, n = sampled(spark, sf_dir, "T01")
    return rounded(sample_error(s, TEMPLATES["T01"], AqpQuery("T01", "sum", 500.0, 900.0), rows, n), 2)


@query("samp_online")
def samp_online(spark, sf_dir):
    t = TEMPLATES["T01"]
    return rounded(online_sample_answer(view(spark, sf_dir, t.view), t, AqpQuery("T01", "sum", 500.0, 900.0), 0.1), 3)


# --- frequency tables -------------------------------------------------------


@query("ft_exact", f"SELECT l_returnflag, CAST(count(*) AS DOUBLE) AS n FROM ({frame_sql('T01')}) f GROUP BY l_returnflag")
def ft_exact(spark, sf_dir):
    return FT.ft_exact(frame(spark, sf_dir, "T01"), ("l_returnflag",))


@query("ft_sampled", f"SELECT l_returnflag, l_linestatus, l_quantity, round(count(*) * ((SELECT count(*) FROM ({frame_sql('T17')}) a) / {float(N)}), 4) AS n FROM ({sample_sql(frame_sql('T17'), N)}) s GROUP BY ALL")
def ft_sampled(spark, sf_dir):
    s, rows, n = sampled(spark, sf_dir, "T17")
    return rounded(FT.ft_from_sample(s, TEMPLATES["T17"].keys, rows, n))


@query("ft_composite", f"SELECT l_suppkey, l_quantity, CAST(count(*) AS DOUBLE) AS n FROM ({frame_sql('T02')}) f GROUP BY l_suppkey, l_quantity")
def ft_composite(spark, sf_dir):
    return FT.ft_exact(frame(spark, sf_dir, "T02"), TEMPLATES["T02"].keys)


@query("ft_update", f"SELECT l_returnflag, CAST(count(*) AS DOUBLE) AS n FROM ({frame_sql('T01')}) f GROUP BY l_returnflag")
def ft_update(spark, sf_dir):
    df = frame(spark, sf_dir, "T01").withColumn("b", S.split_bucket(10))
    base = FT.ft_exact(df.where("b < 9"), ("l_returnflag",))
    return FT.update_ft(base, df.where("b = 9"), ("l_returnflag",))


@query("ft_missing_groups", f"SELECT DISTINCT l_suppkey, l_quantity FROM ({frame_sql('T02')}) f WHERE (l_suppkey, l_quantity) NOT IN (SELECT l_suppkey, l_quantity FROM ({sample_sql(frame_sql('T02'), N)}) s)")
def ft_missing_groups(spark, sf_dir):
    return FT.missing_groups(frame(spark, sf_dir, "T02"), sampled(spark, sf_dir, "T02")[0], TEMPLATES["T02"].group)


@query("ft_choice", f"SELECT CAST(count(*) AS BIGINT) AS sampled, CAST(count(DISTINCT (l_suppkey, l_quantity)) AS BIGINT) AS n_groups, CASE WHEN count(*) < count(DISTINCT (l_suppkey, l_quantity)) * 100 THEN 'exact' ELSE 'sample' END AS ft FROM ({sample_sql(frame_sql('T02'), N)}) s")
def ft_choice(spark, sf_dir):
    return FT.choose_ft(sampled(spark, sf_dir, "T02")[0], TEMPLATES["T02"].group)


# --- encoders ---------------------------------------------------------------


@query("enc_bins_width", f"SELECT bin, CAST(count(*) AS BIGINT) AS n FROM (SELECT CAST(greatest(0, least(9, floor((y - 900.0) / (105000.0 - 900.0) * 10))) AS INTEGER) AS bin FROM ({frame_sql('T01')}) f) b GROUP BY bin")
def enc_bins_width(spark, sf_dir):
    df = frame(spark, sf_dir, "T01")
    return df.select(E.bins_width(df, "y", 900.0, 105000.0, 10).alias("bin")).groupBy("bin").agg(F.count(F.lit(1)).alias("n"))


@query("enc_bins_quantile", f"WITH f AS ({frame_sql('T08')}), e AS (SELECT quantile_cont(x, [0.25, 0.5, 0.75]) AS edges FROM f) SELECT x_bin, CAST(count(*) AS BIGINT) AS n FROM (SELECT CAST(len(list_filter(edges, lambda v: v < x)) AS INTEGER) AS x_bin FROM f, e) b GROUP BY x_bin")
def enc_bins_quantile(spark, sf_dir):
    return E.bins_quantile(frame(spark, sf_dir, "T08"), "x", 4).groupBy("x_bin").agg(F.count(F.lit(1)).alias("n"))


@query("enc_tokens", "SELECT DISTINCT concat_ws('_', 'p_brand', p_brand) AS p_brand, concat_ws('_', 'p_type', p_type) AS p_type FROM part")
def enc_tokens(spark, sf_dir):
    return E.tokens(frame(spark, sf_dir, "T10"), ["p_brand", "p_type"]).distinct()


_TOK = f"SELECT concat_ws('_', 'l_returnflag', l_returnflag) AS a, concat_ws('_', 'l_linestatus', l_linestatus) AS b, concat_ws('_', 'x_bin', CAST(greatest(0, least(9, floor((x - 1.0) / 49.0 * 10))) AS INTEGER)) AS c FROM ({frame_sql('T04')}) f"


def _binned(spark, sf_dir):
    df = frame(spark, sf_dir, "T04")
    return df.withColumn("x_bin", E.bins_width(df, "x", 1.0, 50.0, 10))


@query("pairs_targets", f"SELECT target, context, CAST(count(*) AS BIGINT) AS weight FROM (SELECT a AS target, b AS context FROM ({_TOK}) t UNION ALL SELECT a, c FROM ({_TOK}) t) p GROUP BY target, context")
def pairs_targets(spark, sf_dir):
    return E.value_pairs(_binned(spark, sf_dir), ["l_returnflag", "l_linestatus", "x_bin"], ["l_returnflag"])


@query("pairs_weighted", f"SELECT target, context, CAST(count(*) AS BIGINT) AS weight FROM (SELECT a AS target, b AS context FROM ({_TOK}) t UNION ALL SELECT a, c FROM ({_TOK}) t UNION ALL SELECT b, a FROM ({_TOK}) t UNION ALL SELECT b, c FROM ({_TOK}) t) p GROUP BY target, context")
def pairs_weighted(spark, sf_dir):
    return E.value_pairs(_binned(spark, sf_dir), ["l_returnflag", "l_linestatus", "x_bin"], ["l_returnflag", "l_linestatus"])


_INDEX = "WITH i AS (SELECT p_brand AS value, row_number() OVER (ORDER BY p_brand) - 1 AS idx, count(*) OVER () AS size FROM (SELECT DISTINCT p_brand FROM part) d)"
_VECS = {
    "enc_onehot": "array_to_string(list_transform(range(0, size), lambda k: CASE WHEN k = idx THEN '1.0' ELSE '0.0' END), ',')",
    "enc_dummy": "array_to_string(list_transform(range(1, size), lambda k: CASE WHEN k = idx THEN '1.0' ELSE '0.0' END), ',')",
    "enc_binary": "array_to_string(list_transform(range(CAST(length(bin(greatest(size - 1, 1))) AS BIGINT) - 1, -1, -1), lambda k: CASE WHEN (idx >> k) & 1 = 1 THEN '1.0' ELSE '0.0' END), ',')",
    "enc_ordinal": "CAST(CAST(idx AS DOUBLE) AS VARCHAR)",
}


def _dictionary(key: str) -> None:
    @query(key, f"{_INDEX} SELECT 'p_brand' AS attr, value, {_VECS[key]} AS vec FROM i")
    def run(spark, sf_dir):
        got = E.dictionary(frame(spark, sf_dir, "T10"), ("p_brand",), key[4:])
        return got.select("attr", "value", list_text(F.col("vec")).alias("vec"))


for _k in _VECS:
    _dictionary(_k)


@query("enc_encode_rows", f"{_INDEX} SELECT p_partkey, concat(CAST(CAST(idx AS DOUBLE) AS VARCHAR)) AS features FROM part JOIN i ON p_brand = value")
def enc_encode_rows(spark, sf_dir):
    df = view(spark, sf_dir, "part")
    return E.encode(df, ("p_brand",), E.dictionary(df, ("p_brand",), "ordinal")).select("p_partkey", list_text(F.col("features")).alias("features"))


# --- measures ---------------------------------------------------------------

ERR_Q = [AqpQuery("T03", af, lo, hi, qid=k) for k, (af, lo, hi) in enumerate((a, *r) for r in ((500.0, 900.0), (100.0, 1400.0)) for a in ("count", "sum", "avg"))]


def sampling_errors(spark, sf_dir, n: int = N):
    """Errors of the sample's answers on T03: (qid, af, l_suppkey, exact, estimate, rel_err). One
    pass of the table for the truth and one of the sample for all queries."""
    t = TEMPLATES["T03"]
    s, rows, k = sampled(spark, sf_dir, "T03", n)
    e = M.relative_error(answers(view(spark, sf_dir, t.view), t, ERR_Q), answers(s, t, ERR_Q, rows / max(1, k), project=False), ["qid", "l_suppkey"])
    af = F.create_map(*[x for q in ERR_Q for x in (F.lit(q.qid), F.lit(q.af))])
    return e.select("qid", af[F.col("qid")].alias("af"), "l_suppkey", "exact", "estimate", "rel_err")


def errors_sql(n: int = N) -> str:
    parts = []
    for q in ERR_Q:
        exact = f"SELECT l_suppkey, {aggregate_sql(q)} AS exact FROM ({frame_sql('T03')}) f WHERE {where_sql(q)} GROUP BY l_suppkey"
        parts.append(f"""SELECT CAST({q.qid} AS INTEGER) AS qid, '{q.af}' AS af, coalesce(e.l_suppkey, a.l_suppkey) AS l_suppkey, exact, estimate,
  CASE WHEN coalesce(exact, 0) = 0 THEN NULL WHEN estimate IS NULL THEN 1.0 ELSE abs(estimate - exact) / abs(exact) END AS rel_err
FROM ({exact}) e FULL JOIN ({samp_sql('T03', q, n)}) a ON e.l_suppkey = a.l_suppkey""")
    return " UNION ALL ".join(parts)


@query("err_relative", f"SELECT qid, af, l_suppkey, round(exact, 3) AS exact, round(estimate, 3) AS estimate, round(rel_err, 6) AS rel_err FROM ({errors_sql()}) r")
def err_relative(spark, sf_dir):
    return rounded(rounded(sampling_errors(spark, sf_dir), 3, "exact", "estimate"), 6, "rel_err")


@query("err_summary", f"SELECT af, round(avg(rel_err), 6) AS mean_error, CAST(count(*) AS BIGINT) AS n_queries FROM (SELECT af, qid, avg(rel_err) AS rel_err FROM ({errors_sql()}) r WHERE rel_err IS NOT NULL GROUP BY af, qid) g GROUP BY GROUPING SETS ((af), ())")
def err_summary(spark, sf_dir):
    return rounded(M.error_summary(sampling_errors(spark, sf_dir)), 6)


@query("err_cube", f"SELECT af, qid, round(avg(rel_err), 6) AS mean_error, CAST(count(rel_err) AS BIGINT) AS n FROM ({errors_sql()}) r GROUP BY CUBE (af, qid)")
def err_cube(spark, sf_dir):
    return sampling_errors(spark, sf_dir).cube("af", "qid").agg(F.round(F.avg("rel_err"), 6).alias("mean_error"), F.count("rel_err").alias("n"))


@query("err_percentiles", f"SELECT af, round(quantile_cont(rel_err, 0.5), 6) AS median, round(quantile_cont(rel_err, 0.95), 6) AS p95, round(max(rel_err), 6) AS worst, round(avg(CASE WHEN estimate IS NULL AND exact IS NOT NULL THEN 1.0 ELSE 0.0 END), 6) AS missing_share FROM ({errors_sql()}) r GROUP BY af")
def err_percentiles(spark, sf_dir):
    return rounded(M.error_percentiles(sampling_errors(spark, sf_dir), ["af"]), 6)


@query("err_topk_groups", f"SELECT qid, l_suppkey, round(rel_err, 6) AS rel_err FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY rel_err DESC NULLS LAST, l_suppkey) AS place FROM ({errors_sql()}) r) p WHERE place <= 10")
def err_topk_groups(spark, sf_dir):
    top = M.worst_groups(sampling_errors(spark, sf_dir), 10, per_query=True, ties=["l_suppkey"])
    return top.select("qid", "l_suppkey", F.round("rel_err", 6).alias("rel_err"))


LADDER = (1000, 3000, 6000, 15000)


@query("err_by_sample", " UNION ALL ".join(f"SELECT CAST({n} AS BIGINT) AS sampled, af, round(avg(rel_err), 6) AS mean_error FROM ({errors_sql(n)}) r GROUP BY af" for n in LADDER))
def err_by_sample(spark, sf_dir):
    out = None
    for n in LADDER:
        e = sampling_errors(spark, sf_dir, n).groupBy("af").agg(F.round(F.avg("rel_err"), 6).alias("mean_error")).select(F.lit(n).cast("bigint").alias("sampled"), "af", "mean_error")
        out = e if out is None else out.unionByName(e)
    return out


_TRACK = f"""WITH s AS ({sample_sql(frame_sql('T01'), 5700)}), b AS (SELECT *, CAST(floor((row_number() OVER (ORDER BY sample_key) - 1) / 300) AS INTEGER) AS batch_id FROM s),
c AS (SELECT batch_id, l_returnflag, CAST(count(*) AS DOUBLE) AS n FROM b WHERE x BETWEEN 500 AND 900 GROUP BY batch_id, l_returnflag),
r AS (SELECT batch_id, l_returnflag, sum(n) OVER (PARTITION BY l_returnflag ORDER BY batch_id) / ((batch_id + 1) * 300) AS share FROM c),
z AS (SELECT l_returnflag, count(*) / (SELECT CAST(count(*) AS DOUBLE) FROM ({frame_sql('T01')}) a) AS truth FROM ({frame_sql('T01')}) f WHERE x BETWEEN 500 AND 900 GROUP BY l_returnflag),
e AS (SELECT batch_id, avg(abs(share - truth) / truth) AS rel_err FROM r JOIN z USING (l_returnflag) GROUP BY batch_id)
SELECT 'running' AS method, batch_id, round(rel_err, 6) AS rel_err, round(rel_err - lag(rel_err) OVER (ORDER BY batch_id), 6) AS change FROM e"""


@query("err_by_batch_lag", _TRACK)
def err_by_batch_lag(spark, sf_dir):
    """Error of the running share of in-range rows after each insert batch."""
    from pyspark.sql.window import Window

    df = frame(spark, sf_dir, "T01")
    inside = F.col("x").between(500, 900)
    c = S.insert_batches(df, 19, 300).where(inside).groupBy("batch_id", "l_returnflag").agg(F.count(F.lit(1)).cast("double").alias("n"))
    run = F.sum("n").over(Window.partitionBy("l_returnflag").orderBy("batch_id").rangeBetween(Window.unboundedPreceding, 0))
    share = c.select("batch_id", "l_returnflag", (run / ((F.col("batch_id") + 1) * 300)).alias("share"))
    rows = df.count()
    truth = df.where(inside).groupBy("l_returnflag").agg((F.count(F.lit(1)) / rows).alias("truth"))
    err = share.join(truth, "l_returnflag").groupBy("batch_id").agg(F.avg(F.abs(F.col("share") - F.col("truth")) / F.col("truth")).alias("rel_err"))
    return rounded(M.error_change(err.withColumn("method", F.lit("running"))), 6).select("method", "batch_id", "rel_err", "change")


_COSTS = "SELECT l_returnflag AS engine, unnest(['rows', 'quantity']) AS measure, unnest([CAST(count(*) AS DOUBLE), sum(l_quantity)]) AS value FROM lineitem GROUP BY l_returnflag"


@query("cost_ratios", f"SELECT c.engine, c.measure, c.value, round(c.value / b.value, 6) AS ratio FROM ({_COSTS}) c JOIN ({_COSTS}) b ON c.measure = b.measure WHERE b.engine = 'N'")
def cost_ratios(spark, sf_dir):
    """The ratio measure on what the return flags hold, against N; experiments feed it with measured costs."""
    kinds = F.array(F.struct(F.lit("rows").alias("measure"), F.count(F.lit(1)).cast("double").alias("value")), F.struct(F.lit("quantity").alias("measure"), F.sum("l_quantity").alias("value")))
    costs = table(spark, sf_dir, "lineitem").groupBy(F.col("l_returnflag").alias("engine")).agg(F.explode(kinds).alias("c")).select("engine", "c.measure", "c.value")
    return rounded(M.ratios(costs, "N"), 6, "ratio")


_TIMES = """SELECT workers, max(n) / 1e6 AS seconds FROM (SELECT workers, r % workers, CAST(sum(n) AS DOUBLE) AS n
  FROM (SELECT l_orderkey % 4 AS r, count(*) AS n FROM lineitem GROUP BY r) c, (VALUES (1), (2), (4)) v(workers) GROUP BY workers, r % workers) w GROUP BY workers"""


@query("cost_speedup", f"SELECT workers, seconds, round((SELECT seconds FROM ({_TIMES}) o WHERE workers = 1) / seconds, 4) AS speedup FROM ({_TIMES}) t")
def cost_speedup(spark, sf_dir):
    """The speed-up measure where orders are dealt to workers of a million lines a second: the most loaded one takes longest."""
    dealt = table(spark, sf_dir, "lineitem").groupBy((F.col("l_orderkey") % 4).alias("r")).count()
    dealt = dealt.select("r", "count", F.explode(F.array(*map(F.lit, (1, 2, 4)))).alias("workers"))
    loads = dealt.groupBy("workers", F.col("r") % F.col("workers")).agg(F.sum("count").alias("n"))
    return rounded(M.speedup(loads.groupBy("workers").agg((F.max("n").cast("double") / F.lit(1e6)).alias("seconds"))), 4, "speedup")
