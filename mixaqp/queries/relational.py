"""The operators a user needs around the methods, each with its SQL."""
from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import columns as C
from ..functions.udfs import norm_cdf_udf, register_udtf, weighted_mean_udf
from ..operators import relops as R
from ..sources.tables import table
from .base import frame, frame_sql, list_text, query, rounded


def lines(spark, sf_dir):
    return frame(spark, sf_dir, "T17")


_L = frame_sql("T17")


@query("op_scan_prune", "SELECT l_returnflag, CAST(count(*) AS BIGINT) AS n FROM lineitem WHERE l_quantity > 45 GROUP BY l_returnflag")
def op_scan_prune(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").where("l_quantity > 45").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


for _t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):

    def _scan(name: str) -> None:
        @query(f"op_scan_{name}", f"SELECT CAST(count(*) AS BIGINT) AS n FROM {name}")
        def run(spark, sf_dir):
            return table(spark, sf_dir, name).agg(F.count(F.lit(1)).alias("n"))

    _scan(_t)


@query("op_filter_forms", f"""SELECT CAST(sum(CASE WHEN x BETWEEN 500 AND 900 THEN 1 ELSE 0 END) AS BIGINT) AS closed, CAST(sum(CASE WHEN x > 500 AND x < 900 THEN 1 ELSE 0 END) AS BIGINT) AS opened, CAST(sum(CASE WHEN x <= 900 THEN 1 ELSE 0 END) AS BIGINT) AS one_sided,
CAST(sum(CASE WHEN l_returnflag = 'A' THEN 1 ELSE 0 END) AS BIGINT) AS equal, CAST(sum(CASE WHEN l_returnflag IN ('A', 'R') THEN 1 ELSE 0 END) AS BIGINT) AS member, CAST(sum(CASE WHEN l_returnflag IS NOT DISTINCT FROM 'N' THEN 1 ELSE 0 END) AS BIGINT) AS null_safe, CAST(sum(CASE WHEN x < 300 OR x > 2000 THEN 1 ELSE 0 END) AS BIGINT) AS either FROM ({_L}) l""")
def op_filter_forms(spark, sf_dir):
    x, f = F.col("x"), F.col("l_returnflag")
    forms = {"closed": x.between(500, 900), "opened": (x > 500) & (x < 900), "one_sided": x <= 900, "equal": f == "A", "member": f.isin("A", "R"), "null_safe": f.eqNullSafe("N"), "either": (x < 300) | (x > 2000)}
    return lines(spark, sf_dir).agg(*[F.count_if(c).alias(k) for k, c in forms.items()])


@query("op_project_derive", "SELECT l_suppkey % 10 AS class, round(avg(l_extendedprice * (1 + (l_suppkey % 10) / 5.0)), 4) AS sim_price FROM lineitem GROUP BY l_suppkey % 10")
def op_project_derive(spark, sf_dir):
    df = table(spark, sf_dir, "lineitem").select((F.col("l_suppkey") % 10).alias("class"), R.sim_price().alias("p"))
    return df.groupBy("class").agg(F.round(F.avg("p"), 4).alias("sim_price"))


@query("op_join_star", "SELECT r_name, c_mktsegment, CAST(count(*) AS BIGINT) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, c_mktsegment")
def op_join_star(spark, sf_dir):
    df = frame(spark, sf_dir, "T09")
    return df.groupBy("r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("y"), 2).alias("total"))


@query("op_join_left", "SELECT n_name, CAST(count(s_suppkey) AS BIGINT) AS n FROM nation LEFT JOIN supplier ON n_nationkey = s_nationkey GROUP BY n_name")
def op_join_left(spark, sf_dir):
    n, s = table(spark, sf_dir, "nation"), table(spark, sf_dir, "supplier")
    return n.join(s, F.col("n_nationkey") == F.col("s_nationkey"), "left").groupBy("n_name").agg(F.count("s_suppkey").alias("n"))


@query("op_join_full", "SELECT CAST(count(d.doc_id) AS BIGINT) AS docs, CAST(count(l.doc_id) AS BIGINT) AS labelled, CAST(count(*) AS BIGINT) AS n FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def op_join_full(spark, sf_dir):
    d, lab = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("d")), table(spark, sf_dir, "labels").select(F.col("doc_id").alias("l"))
    return d.join(lab, F.col("d") == F.col("l"), "full").agg(F.count("d").alias("docs"), F.count("l").alias("labelled"), F.count(F.lit(1)).alias("n"))


@query("op_join_merge", "SELECT o_orderpriority, CAST(count(*) AS BIGINT) AS n, round(sum(l_extendedprice), 2) AS total FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority")
def op_join_merge(spark, sf_dir):
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_extendedprice")
    return o.hint("merge").join(li, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("total"))


@query("op_join_shuffle_hash", "SELECT CAST(count(*) AS BIGINT) AS n, CAST(sum(s_nationkey) AS BIGINT) AS total FROM lineitem JOIN supplier ON l_suppkey = s_suppkey")
def op_join_shuffle_hash(spark, sf_dir):
    li, s = table(spark, sf_dir, "lineitem").select("l_suppkey"), table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    return li.join(s.hint("shuffle_hash"), F.col("l_suppkey") == F.col("s_suppkey")).agg(F.count(F.lit(1)).alias("n"), F.sum("s_nationkey").alias("total"))


@query("op_join_nested_loop", f"SELECT qid, CAST(count(*) AS BIGINT) AS n FROM (VALUES (0, 100.0), (1, 110.0), (2, 120.0)) q(qid, least) JOIN (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey) g ON g.n >= q.least * (SELECT count(*) / 20000.0 FROM lineitem) GROUP BY qid")
def op_join_nested_loop(spark, sf_dir):
    """A short query list against frequency rows by an inequality."""
    li = table(spark, sf_dir, "lineitem")
    scale = li.agg((F.count(F.lit(1)) / 20000.0).alias("scale"))
    g = li.groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n_rows")).crossJoin(F.broadcast(scale))
    q = F.broadcast(spark.createDataFrame([(0, 100.0), (1, 110.0), (2, 120.0)], "qid int, least double"))
    return g.join(q, F.col("n_rows") >= F.col("least") * F.col("scale")).groupBy("qid").agg(F.count(F.lit(1)).alias("n"))


@query("op_semi", "SELECT CAST(count(*) AS BIGINT) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def op_semi(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id").join(table(spark, sf_dir, "labels"), "doc_id", "left_semi").agg(F.count(F.lit(1)).alias("n"))


@query("op_anti", "SELECT CAST(count(*) AS BIGINT) AS n FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def op_anti(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id").join(table(spark, sf_dir, "labels"), "doc_id", "left_anti").agg(F.count(F.lit(1)).alias("n"))


_RANGES = [(k, 150.0 * k, 150.0 * k + 400.0) for k in range(10)]
_RV = ", ".join(f"({q}, {a}, {b})" for q, a, b in _RANGES)


@query("op_range_join", f"SELECT qid, CAST(count(*) AS BIGINT) AS n, round(sum(y), 2) AS total FROM (VALUES {_RV}) q(qid, lo, hi) JOIN ({_L}) l ON x BETWEEN lo AND hi GROUP BY qid")
def op_range_join(spark, sf_dir):
    q = spark.createDataFrame(_RANGES, "qid int, lo double, hi double")
    got = R.range_join(lines(spark, sf_dir), q, "x", 200.0)
    return got.groupBy("qid").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("y"), 2).alias("total"))


_VERSIONS = [(0, 0.0), (1, 100.0), (2, 333.5), (3, 600.0)]


@query("op_asof", f"""SELECT version, CAST(count(*) AS BIGINT) AS n FROM (SELECT (SELECT max(version) FROM (VALUES (0, 0.0), (1, 100.0), (2, 333.5), (3, 600.0)) v(version, since) WHERE since <= e.x) AS version FROM ({frame_sql('T06')}) e) r GROUP BY version""")
def op_asof(spark, sf_dir):
    """The model version in force at each event."""
    v = spark.createDataFrame(_VERSIONS, "version int, since double")
    return R.asof(frame(spark, sf_dir, "T06"), v, "x", "since", ["version"]).groupBy("version").agg(F.count(F.lit(1)).alias("n"))


@query("op_interval_join", f"SELECT CAST(count(*) AS BIGINT) AS n FROM (SELECT user_id, row_key, x FROM ({frame_sql('T07')}) a) a JOIN (SELECT user_id, row_key, x FROM ({frame_sql('T07')}) b) b ON a.user_id = b.user_id AND a.row_key <> b.row_key AND b.x - a.x >= 0 AND b.x - a.x <= 1.0")
def op_interval_join(spark, sf_dir):
    """Pairs of one user's events at most an hour apart."""
    df = frame(spark, sf_dir, "T07").select("user_id", "row_key", "x")
    return R.interval_join(df, df, "user_id", "x", 1.0, "row_key").agg(F.count(F.lit(1)).alias("n"))


@query("op_cross_grid", "SELECT l_returnflag, round(x, 6) AS x FROM (SELECT DISTINCT l_returnflag FROM lineitem) g, (SELECT CAST(500 + i * 50.0 AS DOUBLE) AS x FROM range(0, 9) r(i)) p")
def op_cross_grid(spark, sf_dir):
    """Groups times representative points."""
    g = table(spark, sf_dir, "lineitem").select("l_returnflag").distinct()
    p = spark.range(9).select((500 + F.col("id") * 50.0).alias("x"))
    return g.crossJoin(F.broadcast(p)).select("l_returnflag", F.round("x", 6).alias("x"))


@query("op_agg_basic", f"SELECT l_returnflag, CAST(count(*) AS BIGINT) AS n, round(sum(y), 2) AS s, round(avg(y), 4) AS m, min(y) AS lo, max(y) AS hi, round(var_samp(y), 0) AS v, round(stddev_pop(y), 4) AS d FROM ({_L}) l GROUP BY l_returnflag")
def op_agg_basic(spark, sf_dir):
    return lines(spark, sf_dir).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("y"), 2).alias("s"), F.round(F.avg("y"), 4).alias("m"), F.min("y").alias("lo"), F.max("y").alias("hi"), F.round(F.var_samp("y"), 0).alias("v"), F.round(F.stddev_pop("y"), 4).alias("d"))


@query("op_moments_merge", f"SELECT l_returnflag, CAST(count(*) AS BIGINT) AS n, round(avg(y), 4) AS mean, round(var_pop(y) / 1e6, 3) AS variance_m FROM ({_L}) l GROUP BY l_returnflag")
def op_moments_merge(spark, sf_dir):
    """Moments per partial group, then merged: what insert streams keep."""
    part = R.moments(lines(spark, sf_dir), ["l_returnflag", "l_linestatus"], "y")
    got = R.merge_moments(part, ["l_returnflag"])
    return got.select("l_returnflag", "n", F.round("mean", 4).alias("mean"), F.round(F.col("variance") / 1e6, 3).alias("variance_m"))


@query("op_distinct", "SELECT CAST(count(DISTINCT l_suppkey) AS BIGINT) AS suppliers, CAST(count(DISTINCT (l_suppkey, l_quantity)) AS BIGINT) AS pairs FROM lineitem")
def op_distinct(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").agg(F.count_distinct("l_suppkey").alias("suppliers"), F.count_distinct(F.struct("l_suppkey", "l_quantity")).alias("pairs"))


for _kind, _sql in (("rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("cube", "CUBE (l_returnflag, l_linestatus)"), ("grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus), ())")):

    def _sets(kind: str, sql: str) -> None:
        @query(f"op_{kind}", f"SELECT l_returnflag, l_linestatus, CAST(count(*) AS BIGINT) AS n, round(sum(y), 2) AS s FROM ({_L}) l GROUP BY {sql}")
        def run(spark, sf_dir):
            df, keys = lines(spark, sf_dir), ["l_returnflag", "l_linestatus"]
            g = df.groupingSets([["l_returnflag"], ["l_linestatus"], []], *keys) if kind == "grouping_sets" else getattr(df, kind)(*keys)
            return g.agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("y"), 2).alias("s"))

    _sets(_kind, _sql)


@query("op_window_rank", "SELECT s_suppkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER (PARTITION BY s_nationkey ORDER BY round(s_acctbal / 1000)) AS INTEGER) AS rk, CAST(dense_rank() OVER (PARTITION BY s_nationkey ORDER BY round(s_acctbal / 1000)) AS INTEGER) AS dr, round(percent_rank() OVER w, 6) AS pr FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)")
def op_window_rank(spark, sf_dir):
    w = Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    r = Window.partitionBy("s_nationkey").orderBy(F.round(F.col("s_acctbal") / 1000))
    return table(spark, sf_dir, "supplier").select("s_suppkey", F.row_number().over(w).alias("rn"), F.rank().over(r).alias("rk"), F.dense_rank().over(r).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"))


@query("op_window_running", f"SELECT l_returnflag, x, CAST(sum(n) OVER (PARTITION BY l_returnflag ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS running FROM (SELECT l_returnflag, x, count(*) AS n FROM ({_L}) l GROUP BY l_returnflag, x) g")
def op_window_running(spark, sf_dir):
    g = lines(spark, sf_dir).groupBy("l_returnflag", "x").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("l_returnflag").orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
    return g.select("l_returnflag", "x", F.sum("n").over(w).alias("running"))


@query("op_window_range", f"SELECT l_returnflag, x, round(avg(m) OVER (PARTITION BY l_returnflag ORDER BY x RANGE BETWEEN 30 PRECEDING AND 30 FOLLOWING), 3) AS smooth FROM (SELECT l_returnflag, x, avg(y) AS m FROM ({_L}) l GROUP BY l_returnflag, x) g")
def op_window_range(spark, sf_dir):
    g = lines(spark, sf_dir).groupBy("l_returnflag", "x").agg(F.avg("y").alias("m"))
    w = Window.partitionBy("l_returnflag").orderBy("x").rangeBetween(-30, 30)
    return g.select("l_returnflag", "x", F.round(F.avg("m").over(w), 3).alias("smooth"))


@query("op_window_lag", f"SELECT event_type, x_day, n, CAST(n - lag(n) OVER (PARTITION BY event_type ORDER BY x_day) AS BIGINT) AS change FROM (SELECT event_type, CAST(floor(x / 24) AS BIGINT) AS x_day, CAST(count(*) AS BIGINT) AS n FROM ({frame_sql('T06')}) e GROUP BY ALL) g")
def op_window_lag(spark, sf_dir):
    g = frame(spark, sf_dir, "T06").groupBy("event_type", F.floor(F.col("x") / 24).alias("x_day")).agg(F.count(F.lit(1)).alias("n"))
    return g.withColumn("change", F.col("n") - F.lag("n").over(Window.partitionBy("event_type").orderBy("x_day")))


@query("op_ntile", "SELECT bin, CAST(count(*) AS BIGINT) AS n, min(p_retailprice) AS lo, max(p_retailprice) AS hi FROM (SELECT p_retailprice, CAST(ntile(8) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS INTEGER) AS bin FROM part) t GROUP BY bin")
def op_ntile(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")
    return table(spark, sf_dir, "part").withColumn("bin", F.ntile(8).over(w)).groupBy("bin").agg(F.count(F.lit(1)).alias("n"), F.min("p_retailprice").alias("lo"), F.max("p_retailprice").alias("hi"))


@query("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_topk(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(20)


@query("op_topk_group", "SELECT c_nationkey, c_custkey, c_acctbal FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3")
def op_topk_group(spark, sf_dir):
    return R.top_per_group(table(spark, sf_dir, "customer").select("c_nationkey", "c_custkey", "c_acctbal"), ["c_nationkey"], [F.col("c_acctbal").desc(), F.col("c_custkey")], 3)


_OLD, _NEW = "SELECT DISTINCT user_id, event_type FROM events WHERE event_id % 10 < 9", "SELECT DISTINCT user_id, event_type FROM events WHERE event_id % 10 = 9"


def _old_new(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type")
    old, new = e.where("event_id % 10 < 9"), e.where("event_id % 10 = 9")
    return old.drop("event_id").distinct(), new.drop("event_id").distinct()


for _kind, _sql in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):

    def _set_op(kind: str, sql: str) -> None:
        """Keys of the frequency table before and in an insert."""

        @query(f"op_{kind}", f"{_NEW} {sql} {_OLD}")
        def run(spark, sf_dir):
            old, new = _old_new(spark, sf_dir)
            return {"union": lambda: new.unionByName(old).distinct(), "intersect": lambda: new.intersect(old), "except": lambda: new.subtract(old)}[kind]()

    _set_op(_kind, _sql)


@query("op_union_all", "SELECT user_id, CAST(count(*) AS BIGINT) AS n FROM (SELECT user_id FROM events WHERE event_id % 2 = 0 UNION ALL SELECT user_id FROM events) u GROUP BY user_id")
def op_union_all(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_id", "user_id")
    return e.where("event_id % 2 = 0").select("user_id").unionByName(e.select("user_id")).groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))


@query("op_string", "SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, CAST(length(url) AS INTEGER) AS n, concat_ws('_', 'page', page_id) AS token, CAST((length(html) - length(replace(html, '<a ', ''))) / 3 AS INTEGER) AS links FROM pages")
def op_string(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.length("url").alias("n"), F.concat_ws("_", F.lit("page"), F.col("page_id").cast("string")).alias("token"), ((F.length("html") - F.length(F.replace("html", F.lit("<a ")))) / 3).cast("int").alias("links"))


@query("op_date", "SELECT CAST(extract(year FROM l_shipdate) AS INTEGER) AS year, CAST(extract(month FROM l_shipdate) AS INTEGER) AS month, CAST(count(*) AS BIGINT) AS n, CAST(min(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))) AS BIGINT) AS first_day, CAST(min(date_diff('day', DATE '1995-01-01', CAST(date_trunc('month', l_shipdate) AS DATE))) AS BIGINT) AS month_day FROM lineitem GROUP BY ALL")
def op_date(spark, sf_dir):
    d = F.col("l_shipdate")
    return table(spark, sf_dir, "lineitem").groupBy(F.year(d).alias("year"), F.month(d).alias("month")).agg(F.count(F.lit(1)).alias("n"), F.min(C.day_offset(d, "1995-01-01")).alias("first_day"), F.min(C.day_offset(F.date_trunc("month", d), "1995-01-01")).alias("month_day"))


@query("op_math", f"SELECT event_id, round(ln(1 + value), 6) AS l, round(sqrt(value), 6) AS r, round(exp(-value / 50), 6) AS e, round({C.sql_pdf('value', '50.0::DOUBLE', '50.0::DOUBLE')}, 8) AS pdf, round({C.sql_cdf('value', '50.0::DOUBLE', '50.0::DOUBLE')}, 7) AS cdf FROM events")
def op_math(spark, sf_dir):
    v = F.col("value")
    return table(spark, sf_dir, "events").select("event_id", F.round(F.ln(1 + v), 6).alias("l"), F.round(F.sqrt(v), 6).alias("r"), F.round(F.exp(-v / 50), 6).alias("e"), F.round(C.norm_pdf(v, F.lit(50.0), F.lit(50.0)), 8).alias("pdf"), F.round(C.norm_cdf(v, F.lit(50.0), F.lit(50.0)), 7).alias("cdf"))


@query("op_array", "SELECT a.vec_id, round(list_sum(list_transform(range(1, 65), lambda i: CAST(a.embedding[i] AS DOUBLE) * CAST(b.embedding[i] AS DOUBLE))) / sqrt(list_sum(list_transform(a.embedding, lambda v: CAST(v AS DOUBLE) * CAST(v AS DOUBLE)))) / sqrt(list_sum(list_transform(b.embedding, lambda v: CAST(v AS DOUBLE) * CAST(v AS DOUBLE)))), 6) AS cosine FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def op_array(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    b = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("v").alias("u"))
    return e.join(b, "vec_id").select("vec_id", F.round(C.cosine(F.col("v"), F.col("u")), 6).alias("cosine"))


@query("op_map", "SELECT p_brand, CAST(idx AS INTEGER) AS idx, CAST(count(*) AS BIGINT) AS n FROM part JOIN (SELECT p_brand, row_number() OVER (ORDER BY p_brand) - 1 AS idx FROM (SELECT DISTINCT p_brand FROM part) d) i USING (p_brand) GROUP BY p_brand, idx")
def op_map(spark, sf_dir):
    """Codes through a map of one row instead of a join: for small dictionaries."""
    from ..operators.encoders import value_index

    p = table(spark, sf_dir, "part")
    entries = F.sort_array(F.collect_list(F.struct("value", F.col("idx").cast("int").alias("idx"))))
    codes = value_index(p, "p_brand").agg(F.map_from_entries(entries).alias("codes"))
    return p.crossJoin(F.broadcast(codes)).groupBy("p_brand", F.element_at("codes", F.col("p_brand")).alias("idx")).agg(F.count(F.lit(1)).alias("n"))


@query("op_json", "SELECT k, CAST(count(*) AS BIGINT) AS n, round(sum(value), 4) AS total FROM (SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, value FROM events) e GROUP BY k")
def op_json(spark, sf_dir):
    k = F.from_json("props", "k int")["k"]
    return table(spark, sf_dir, "events").groupBy(k.alias("k")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query("op_clean", "SELECT event_id, greatest(5.0, least(150.0, coalesce(CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END, 50.0))) AS v FROM events")
def op_clean(spark, sf_dir):
    """Null and NaN policy, then winsorising to the domain."""
    v = F.when(F.col("event_id") % 7 == 0, F.when(F.col("event_id") % 2 == 0, F.lit(float("nan")))).otherwise(F.col("value"))
    return table(spark, sf_dir, "events").select("event_id", R.winsorised(v, 5.0, 150.0, 50.0).alias("v"))


@query("op_first_component", "SELECT vec_id, round(CAST(embedding[1] AS DOUBLE), 6) AS x, round(sqrt(list_sum(list_transform(embedding, lambda v: CAST(v AS DOUBLE) * CAST(v AS DOUBLE)))), 6) AS y FROM embeddings")
def op_first_component(spark, sf_dir):
    df = frame(spark, sf_dir, "T12")
    return df.select(F.col("row_key").cast("bigint").alias("vec_id"), F.round("x", 6).alias("x"), F.round("y", 6).alias("y"))


@query("op_sort_agg_curves", "SELECT role, array_to_string(list(CAST(n AS VARCHAR) ORDER BY turn), ',') AS curve FROM (SELECT role, turn, count(*) AS n FROM conversations GROUP BY role, turn) g GROUP BY role")
def op_sort_agg_curves(spark, sf_dir):
    """A sorted list per group, over pre-aggregated rows."""
    g = table(spark, sf_dir, "conversations").groupBy("role", "turn").agg(F.count(F.lit(1)).alias("n"))
    pairs = F.array_sort(F.collect_list(F.struct("turn", "n")))
    return g.groupBy("role").agg(F.array_join(F.transform(pairs, lambda p: p["n"].cast("string")), ",").alias("curve"))


# --- sketches, checked within their error, and Python surfaces ----------------


@query("op_hll", "SELECT CAST(count(DISTINCT l_suppkey) AS BIGINT) AS suppliers, CAST(count(DISTINCT (l_suppkey, l_quantity)) AS BIGINT) AS pairs, TRUE AS suppliers_within, TRUE AS pairs_within FROM lineitem")
def op_hll(spark, sf_dir):
    """Sketched distinct counts within a tenth of the exact ones."""
    pair = F.struct("l_suppkey", "l_quantity")
    got = table(spark, sf_dir, "lineitem").agg(
        F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("a"), F.approx_count_distinct(pair, 0.03).alias("b"), F.count_distinct("l_suppkey").alias("suppliers"), F.count_distinct(pair).alias("pairs")
    )
    near = lambda x, y: F.abs(F.col(x) - F.col(y)) <= 0.1 * F.col(y)
    return got.select("suppliers", "pairs", near("a", "suppliers").alias("suppliers_within"), near("b", "pairs").alias("pairs_within"))


@query("op_kll", f"SELECT CAST(count(*) AS BIGINT) AS n, TRUE AS within FROM ({frame_sql('T08')}) f")
def op_kll(spark, sf_dir):
    """Sketched quartiles whose ranks are within a hundredth of what is asked."""
    df = frame(spark, sf_dir, "T08")
    q = df.agg(F.approx_percentile("x", [0.25, 0.5, 0.75], 10000).alias("q"))
    below = lambda k, strict: F.avg(((F.col("x") < F.col("q")[k]) if strict else (F.col("x") <= F.col("q")[k])).cast("double"))
    asked = (0.25, 0.5, 0.75)
    fine = [(below(k, True) <= a + 0.01) & (below(k, False) >= a - 0.01) for k, a in enumerate(asked)]
    return df.crossJoin(F.broadcast(q)).agg(F.count(F.lit(1)).alias("n"), (fine[0] & fine[1] & fine[2]).alias("within"))


@query("op_heavy_groups")
def op_heavy_groups(spark, sf_dir):
    """Heaviest keys by Spark's top-k sketch, for frequency cut-offs."""
    return R.heavy_groups(table(spark, sf_dir, "events"), "user_id", 10)


@query("op_pandas_udf", f"SELECT event_id, round({C.sql_cdf('value', '50.0::DOUBLE', '50.0::DOUBLE')}, 3) AS cdf FROM events")
def op_pandas_udf(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.round(norm_cdf_udf(F.col("value"), F.lit(50.0), F.lit(50.0)), 3).alias("cdf"))


@query("op_udaf", "SELECT event_type, round(sum(value * (event_id % 5 + 1)) / sum(event_id % 5 + 1), 6) AS m FROM events GROUP BY event_type")
def op_udaf(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("w", (F.col("event_id") % 5 + 1).cast("double"))
    return e.groupBy("event_type").agg(F.round(weighted_mean_udf("value", "w"), 6).alias("m"))


@query("op_udtf", "SELECT CAST(q.qid AS INTEGER) AS qid, round(lo + i * (hi - lo) / 4.0, 6) AS x, round((hi - lo) / 4.0 * CASE WHEN i IN (0, 4) THEN 0.5 ELSE 1.0 END, 6) AS wt FROM (VALUES (0, 1.0, 5.0), (1, 10.0, 20.0)) q(qid, lo, hi), range(0, 5) r(i)")
def op_udtf(spark, sf_dir):
    register_udtf(spark)
    q = spark.createDataFrame([(0, 1.0, 5.0), (1, 10.0, 20.0)], "qid int, lo double, hi double")
    return rounded(spark.sql("SELECT q.qid, p.x, p.wt FROM {q} q, LATERAL representative_points(q.lo, q.hi, 5, 'trapezoid') p", q=q), 6)


def _nearer_sql() -> str:
    from .samples import errors_sql

    return f"""SELECT a.qid, CAST(count(*) AS BIGINT) AS groups, CAST(sum(CASE WHEN a.rel_err < b.rel_err THEN 1 ELSE 0 END) AS BIGINT) AS first_nearer
FROM ({errors_sql(1000)}) a JOIN ({errors_sql(5000)}) b ON a.qid = b.qid AND a.l_suppkey = b.l_suppkey GROUP BY a.qid"""


@query("op_cogroup_errors", _nearer_sql())
def op_cogroup_errors(spark, sf_dir):
    """Two answers side by side per group in Python: which of them is nearer to the truth."""
    from .samples import sampling_errors

    a = sampling_errors(spark, sf_dir, 1000).select("qid", "l_suppkey", "rel_err")
    b = sampling_errors(spark, sf_dir, 5000).select("qid", "l_suppkey", "rel_err")
    return R.compare_answers(a, b)


for _fmt in ("csv", "json", "orc", "parquet"):

    def _round_trip(fmt: str) -> None:
        """Written and read again in a format, with an explicit schema."""

        @query(f"source_{fmt}_round_trip", "SELECT o_orderpriority, CAST(count(*) AS BIGINT) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY o_orderpriority")
        def run(spark, sf_dir):
            import uuid

            from ..sources import formats
            from ..sources.lineage import shared_folder

            path = f"{shared_folder(spark)}/format-{uuid.uuid4().hex}"
            formats.write(table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", "o_orderpriority"), path, fmt)
            back = formats.read(spark, path, fmt, "o_orderkey bigint, o_totalprice double, o_orderpriority string")
            return back.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))

    _round_trip(_fmt)


@query("sink_answers", "SELECT template, CAST(count(*) AS BIGINT) AS n FROM (SELECT 'T01' AS template FROM (SELECT DISTINCT l_returnflag FROM lineitem) a UNION ALL SELECT 'T06' FROM (SELECT DISTINCT event_type FROM events) b) u GROUP BY template")
def sink_answers(spark, sf_dir):
    """Answers of two templates in one table, partitioned by template."""
    import uuid

    from ..baselines.exact import exact_answer
    from ..plans.engine import AqpQuery
    from ..plans.template import TEMPLATES
    from ..sources.formats import write_answers
    from ..sources.lineage import shared_folder
    from ..sources.tables import view

    path = f"{shared_folder(spark)}/answers-{uuid.uuid4().hex}"
    for name in ("T01", "T06"):
        t = TEMPLATES[name]
        got = exact_answer(view(spark, sf_dir, t.view), t, AqpQuery(name, "count"))
        write_answers(got.select(F.col(t.group[0]).alias("grp"), "qid", "estimate"), path, name)
    return spark.read.schema("grp string, qid int, estimate double, template string").parquet(path).groupBy("template").agg(F.count(F.lit(1)).alias("n"))
