"""Trained models: networks, vectors, statements, the product network and its kin, updates.

Training is deterministic but not SQL. Where SQL can say the truth, a query gives each group's
exact value and whether the model's estimate is within a stated bound of it, a few times
the error measured at sf0.01, so that SQL checks the learnt answers too. Model sets are
made once a session, folder and configuration.
"""
from __future__ import annotations

import math
from dataclasses import replace

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..baselines import kde_tree, spn
from ..baselines.exact import answers, exact_answer
from ..functions.columns import dot
from ..measures import errors as M
from ..models import skipgram
from ..models.mdn import NetConfig
from ..models.training import ROLES, TrainConfig, fit_distributed, fit_models, fit_vectors, grid_search, matrices, training_rows, with_exact_table
from ..operators import encoders as E
from ..operators import sampling as S
from ..plans import updates as U
from ..plans.engine import AqpQuery, answer, answer_ranges, answer_with_spread
from ..plans.session import Engine
from ..plans.template import TEMPLATES, QueryTemplate
from ..sources.lineage import cut_lineage
from ..sources.tables import SQL_VIEWS, view
from .base import aggregate_sql, frame, frame_sql, groups, query, where_sql

NET = NetConfig(epochs=15)
CFG = TrainConfig(sample=20_000, net=NET)
_MADE: dict = {}


# W4: ten classes of suppliers of like prices
SIMILAR = QueryTemplate("W4", "lineitem", "ship_day", "sim_price", ("l_suppkey",), x_kind="discrete")


def source(spark, sf_dir, tid: str):
    """A template and its view."""
    if tid == SIMILAR.name:
        return SIMILAR, view(spark, sf_dir, SIMILAR.view).withColumn("sim_price", F.col("l_extendedprice") * (1 + (F.col("l_suppkey") % 10) / 5.0))
    t = TEMPLATES[tid]
    return t, view(spark, sf_dir, t.view)


def model(spark, sf_dir, tid: str, cfg: TrainConfig = CFG, drawn=None, ft=None):
    """Networks that a sampled table has are kept for the exact one. ``ft`` is the exact frequency
    table, where it is known."""
    key = (spark.sparkContext.applicationId, sf_dir, tid, cfg)
    if key not in _MADE:
        t, df = source(spark, sf_dir, tid)
        like = _MADE.get((*key[:3], replace(cfg, ft="sample"))) if cfg.ft == "exact" else None
        _MADE[key] = with_exact_table(like, df, ft) if like else fit_models(df, t, cfg, drawn=drawn)
    return _MADE[key]


def judged(spark, sf_dir, q: AqpQuery, cfg: TrainConfig = CFG, **how):
    """(group..., estimate, exact, rel_err) of a model's answer."""
    t = TEMPLATES[q.template]
    g = list(t.group if q.group_by is None else q.group_by)
    exact = exact_answer(view(spark, sf_dir, t.view), t, q)
    got = answer(model(spark, sf_dir, q.template, cfg), q, **how)
    if not g:
        return M.relative_error(exact.withColumn("one", F.lit(1)), got.withColumn("one", F.lit(1)), ["one"]).drop("one")
    return M.relative_error(exact, got, g)


def within(errors, bound: float, *keep: str):
    """(keep..., exact, bound, within) of rows with exact and rel_err."""
    return errors.select(*keep, F.round("exact", 3).alias("exact"), F.lit(bound).alias("bound"), (F.col("rel_err") <= bound).alias("within"))


def within_sql(q: AqpQuery, bound: float, extra: str = "", where: str | None = None) -> str:
    """The same rows by SQL: every estimate is within the bound."""
    g = "".join(f"{c}, " for c in groups(q.template, q))
    return f"SELECT {g}{extra}round({aggregate_sql(q)}, 3) AS exact, CAST({bound} AS DOUBLE) AS bound, TRUE AS within FROM ({frame_sql(q.template)}) f WHERE {where or where_sql(q)}{' GROUP BY ' + g[:-2] if g else ''}"


BOUNDS = {
    "mdn_count_t01": 0.1, "mdn_sum_t01": 0.08, "mdn_avg_t01": 0.05, "mdn_sum_t04": 0.12, "mdn_avg_t11": 0.3, "mdn_count_t08": 0.2, "mdn_sum_t08": 0.2, "mdn_var_t01": 0.08, "mdn_var_t08": 0.7, "mdn_var_t06": 0.3,
    "mdn_stddev_x_t01": 0.05, "mdn_ungrouped_t16": 0.05, "mdn_merge_groups_t04": 0.1, "mdn_open_range_t05": 0.05,
}
ASKED = {
    "mdn_count_t01": AqpQuery("T01", "count", 500.0, 1500.0),
    "mdn_sum_t01": AqpQuery("T01", "sum", 500.0, 1500.0),
    "mdn_avg_t01": AqpQuery("T01", "avg", 500.0, 1500.0),
    "mdn_sum_t04": AqpQuery("T04", "sum", 10.0, 30.0, {"l_linestatus": "O"}),
    "mdn_avg_t11": AqpQuery("T11", "avg", 0.0, 3.0),
    "mdn_count_t08": AqpQuery("T08", "count", 500.0, 6000.0),
    "mdn_sum_t08": AqpQuery("T08", "sum", 500.0, 6000.0),
    "mdn_var_t01": AqpQuery("T01", "variance", 500.0, 1500.0),
    "mdn_var_t08": AqpQuery("T08", "variance", 500.0, 6000.0),
    "mdn_var_t06": AqpQuery("T06", "variance", 100.0, 500.0),
    "mdn_stddev_x_t01": AqpQuery("T01", "stddev", 500.0, 1500.0, of="x"),
    "mdn_x_sum_t15": AqpQuery("T15", "sum", 0.0, 9000.0, of="x"),
    "mdn_ungrouped_t16": AqpQuery("T16", "avg", 100.0, 5000.0),
    "mdn_merge_groups_t04": AqpQuery("T04", "sum", 10.0, 30.0, group_by=()),
    "mdn_open_range_t05": AqpQuery("T05", "sum"),
    "mdn_empty_range_t01": AqpQuery("T01", "count", 900.0, 500.0),
}


def _asked(key: str, q: AqpQuery, bound: float | None) -> None:
    @query(key, within_sql(q, bound) if bound else None)
    def run(spark, sf_dir):
        e = judged(spark, sf_dir, q)
        return within(e, bound, *groups(q.template, q)) if bound else e


for _k, _q in ASKED.items():
    if _k != "mdn_empty_range_t01":
        _asked(_k, _q, BOUNDS.get(_k))


@query("mdn_empty_range_t01", "SELECT DISTINCT l_returnflag, CAST(0 AS DOUBLE) AS estimate FROM lineitem")
def mdn_empty_range_t01(spark, sf_dir):
    """Bounds that cross: COUNT 0 for every group of the table."""
    return answer(model(spark, sf_dir, "T01"), ASKED["mdn_empty_range_t01"]).select("l_returnflag", "estimate")


for _rule, _p in (("simpson", 129), ("gauss_legendre", 32)):

    def _ruled(rule: str, points: int) -> None:
        @query(f"mdn_sum_t01_{rule}", within_sql(ASKED["mdn_sum_t01"], 0.08))
        def run(spark, sf_dir):
            return within(judged(spark, sf_dir, ASKED["mdn_sum_t01"], points=points, rule=rule), 0.08, "l_returnflag")

    _ruled(_rule, _p)


_NULLS = f"(SELECT l_returnflag, CASE WHEN l_partkey % 2 = 0 THEN ship_day END AS x, CASE WHEN l_partkey % 4 < 3 THEN l_extendedprice END AS y FROM ({SQL_VIEWS['lineitem']}) v)"


@query(
    "mdn_nulls",
    f"""SELECT l_returnflag, CAST(count(*) AS DOUBLE) AS all_rows, CAST(count(x) AS DOUBLE) AS in_range, CAST(count(y) AS DOUBLE) AS with_y, CAST(count(CASE WHEN x IS NOT NULL THEN y END) AS DOUBLE) AS with_both,
  round(sum(CASE WHEN x BETWEEN 500 AND 1500 THEN y END), 3) AS exact, TRUE AS within FROM {_NULLS} n GROUP BY l_returnflag""",
)
def mdn_nulls(spark, sf_dir):
    """COUNT and SUM where half of x and a quarter of y are null: counts over everything and over a
    range that holds the whole domain are exact, a SUM is within 8 % of the truth."""
    df = view(spark, sf_dir, "lineitem")
    df = df.withColumns({"nx": F.when(F.col("l_partkey") % 2 == 0, F.col("ship_day")), "ny": F.when(F.col("l_partkey") % 4 < 3, F.col("l_extendedprice"))})
    t = QueryTemplate("nulls", "lineitem", "nx", "ny", ("l_returnflag",), x_kind="discrete")
    key = (spark.sparkContext.applicationId, sf_dir, "nulls")
    if key not in _MADE:
        _MADE[key] = fit_models(df, t, TrainConfig(sample=20_000, ft="exact", net=NET))
    asked = {"all_rows": ("count", None, None), "in_range": ("count", -1e6, 1e6), "with_y": ("count_of", None, None), "with_both": ("count_of", -1e6, 1e6), "estimate": ("sum", 500.0, 1500.0)}
    queries = [AqpQuery("nulls", af, lo, hi, qid=k) for k, (af, lo, hi) in enumerate(asked.values())]
    got = answer(_MADE[key], queries).groupBy("l_returnflag").agg(*[F.round(F.max(F.when(F.col("qid") == k, F.col("estimate"))), 3).alias(n) for k, n in enumerate(asked)])
    exact = exact_answer(df, t, queries[-1]).select("l_returnflag", F.round("estimate", 3).alias("exact"))
    return got.join(exact, "l_returnflag").select("l_returnflag", *list(asked)[:4], "exact", (F.abs(F.col("estimate") - F.col("exact")) <= 0.08 * F.col("exact")).alias("within"))


@query("mdn_t02_parallel", "SELECT l_suppkey, l_quantity, TRUE AS same FROM (SELECT DISTINCT l_suppkey, l_quantity FROM lineitem) d")
def mdn_t02_parallel(spark, sf_dir):
    """Many composite groups over four workers, and whether one gives the same; the exact table
    brings unsampled groups."""
    cfg = TrainConfig(sample=20_000, ft="exact", net=NET)
    m, q = model(spark, sf_dir, "T02", cfg), AqpQuery("T02", "sum", 200.0, 1800.0)
    one = answer(m, q, parallelism=1).withColumnRenamed("estimate", "one")
    both = answer(m, q, parallelism=4).join(one, ["l_suppkey", "l_quantity"])
    return both.select("l_suppkey", "l_quantity", (F.abs(F.col("estimate") - F.col("one")) <= 1e-6 * F.abs("one")).alias("same"))


@query("mdn_t17_ft_vs_sampled", "SELECT ft, CAST((SELECT count(*) FROM (SELECT DISTINCT l_returnflag, l_linestatus, l_quantity FROM lineitem) d) AS BIGINT) AS n_groups, ft = 'exact' AS least_error FROM (VALUES ('sample'), ('exact')) v(ft)")
def mdn_t17_ft_vs_sampled(spark, sf_dir):
    """Which of the sampled and the exact frequency table has the lesser mean COUNT error."""
    q, out = AqpQuery("T17", "count", 300.0, 1800.0), None
    for kind in ("sample", "exact"):
        e = judged(spark, sf_dir, q, TrainConfig(sample=20_000, ft=kind, net=NET))
        e = e.agg(F.avg("rel_err").alias("mean_error"), F.count("rel_err").alias("n_groups")).select(F.lit(kind).alias("ft"), "mean_error", "n_groups")
        out = e if out is None else out.unionByName(e)
    least = F.min("mean_error").over(Window.partitionBy())  # of two rows
    return out.select("ft", "n_groups", (F.col("mean_error") == least).alias("least_error"))


@query("mdn_ft_auto", " UNION ALL ".join(f"SELECT '{t}' AS template, CASE WHEN least(20000, count(*)) < (SELECT count(*) FROM (SELECT DISTINCT {', '.join(TEMPLATES[t].group)} FROM ({frame_sql(t)}) g) d) * 100 THEN 'exact' ELSE 'sample' END AS ft FROM ({frame_sql(t)}) f" for t in ("T01", "T02")))
def mdn_ft_auto(spark, sf_dir):
    """The switch takes the exact table where the sample has few rows a group."""
    kinds = [(t, model(spark, sf_dir, t, TrainConfig(sample=20_000, ft="auto", net=NET)).ft_kind) for t in ("T01", "T02")]
    return spark.createDataFrame(kinds, "template string, ft string")


@query("mdn_grid")
def mdn_grid(spark, sf_dir):
    t = TEMPLATES["T04"]
    got = grid_search(view(spark, sf_dir, t.view), t, [5, 10, 20], [15, 25], TrainConfig(sample=4000, net=NetConfig(epochs=5)))
    return spark.createDataFrame(got)


@query("mdn_space")
def mdn_space(spark, sf_dir):
    """Bytes of the light models, with and without the frequency table."""
    rows = []
    for t in ("T01", "T04", "T08"):
        m = model(spark, sf_dir, t)
        rows.append((t, m.density.weights, m.regression.weights, m.model_bytes(), m.ft_bytes()))
    return spark.createDataFrame(rows, "template string, density_weights bigint, regression_weights bigint, model_bytes bigint, ft_bytes bigint")


@query("mdn_distributed", "SELECT role, TRUE AS within FROM (VALUES ('density'), ('regression')) v(role)")
def mdn_distributed(spark, sf_dir):
    """Both networks of T04 by averaged rounds over partitions: losses within 0.15 of one task's."""
    t = TEMPLATES["T04"]
    s = cut_lineage(S.reservoir_sample(frame(spark, sf_dir, "T04"), 20_000))
    rows = training_rows(s, t, cut_lineage(fit_vectors(s, t, CFG)))
    single = model(spark, sf_dir, "T04")
    few = rows.orderBy("sample_key").limit(5000).toPandas()  # bounded, for the losses
    out = []
    for role in ROLES:
        net = fit_distributed(rows, t, single.axis, role, NetConfig(epochs=15), rounds=3)
        x, y = matrices(few, t, single.axis, role)
        out.append((role, float(net.loss(x, y)), float(getattr(single, role).loss(x, y))))
    losses = spark.createDataFrame(out, "role string, distributed_loss double, single_task_loss double")
    return losses.select("role", (F.col("distributed_loss") <= F.col("single_task_loss") + 0.15).alias("within"))


_W7 = "SELECT event_type, axis, round(CAST(count(*) AS DOUBLE), 3) AS exact, CAST(0.12 AS DOUBLE) AS bound, TRUE AS within FROM events, (VALUES ('linear'), ('log'), ('rank')) a(axis) WHERE value BETWEEN 10 AND 60 GROUP BY event_type, axis"


@query("mdn_skewed_x", _W7)
def mdn_skewed_x(spark, sf_dir):
    """A skewed range attribute on each axis."""
    out = None
    for axis in ("linear", "log", "rank"):
        t = QueryTemplate("W7", "events", "value", "event_hour", ("event_type",), axis=axis)
        df = view(spark, sf_dir, "events")
        key = (spark.sparkContext.applicationId, sf_dir, "W7", axis)
        if key not in _MADE:
            _MADE[key] = fit_models(df, t, CFG)
        q = AqpQuery("W7", "count", 10.0, 60.0)
        e = M.relative_error(exact_answer(df, t, q), answer(_MADE[key], q), ["event_type"]).withColumn("axis", F.lit(axis))
        out = e if out is None else out.unionByName(e)
    return within(out, 0.12, "event_type", "axis")


@query("mdn_or_of_ranges", within_sql(AqpQuery("T01", "sum"), 0.06, where="x BETWEEN 200 AND 700 OR x BETWEEN 1500 AND 2000"))
def mdn_or_of_ranges(spark, sf_dir):
    """Three ranges, two of which overlap, as one predicate."""
    t, ranges = TEMPLATES["T01"], [(200.0, 500.0), (400.0, 700.0), (1500.0, 2000.0)]
    got = answer_ranges(model(spark, sf_dir, "T01"), AqpQuery("T01", "sum"), ranges)
    df = t.project(view(spark, sf_dir, t.view))
    exact = df.where(F.col("x").between(200, 700) | F.col("x").between(1500, 2000)).groupBy(*t.group).agg(F.sum("y").alias("estimate"))
    return within(M.relative_error(exact, got, list(t.group)), 0.06, *t.group)


@query("mdn_spread")
def mdn_spread(spark, sf_dir):
    return answer_with_spread(model(spark, sf_dir, "T01"), AqpQuery("T01", "count", 500.0, 1500.0))


@query("mdn_all_templates")
def mdn_all_templates(spark, sf_dir):
    """Every template with a small model: mean error of COUNT, SUM and AVG over the middle of
    the domain, and bytes."""
    rows = []
    for name, t in TEMPLATES.items():
        m = model(spark, sf_dir, name, TrainConfig(sample=5000, ft="auto", net=NetConfig(epochs=5, least_steps=200)))
        df = view(spark, sf_dir, t.view)
        lo, hi = (m.x_min + s * (m.x_max - m.x_min) for s in (0.1, 0.8))
        queries = [AqpQuery(name, af, lo, hi, qid=k) for k, af in enumerate(("count", "sum", "avg"))]
        got, exact = answer(m, queries), answers(df, t, queries)
        err = M.relative_error(exact, got, [*t.group, "qid"]).groupBy("qid").agg(F.avg("rel_err").alias("e"))
        by = {r["qid"]: r["e"] for r in err.collect()}
        rows.append((name, m.ft_kind, by.get(0), by.get(1), by.get(2), m.model_bytes()))
    return spark.createDataFrame(rows, "template string, ft string, count_error double, sum_error double, avg_error double, bytes bigint")


# --- vectors ----------------------------------------------------------------


def similar_suppliers(spark, sf_dir, pairs_only: bool = False):
    """Suppliers in ten classes of like prices (W4), as pairs."""
    df = view(spark, sf_dir, "lineitem").withColumn("p", F.col("l_extendedprice") * (1 + (F.col("l_suppkey") % 10) / 5.0))
    df = df.select("l_suppkey", E.bins_width(df, "p", 900.0, 300000.0, 30).alias("p_bin"))
    return skipgram.with_attr(E.value_pairs(df, ["l_suppkey", "p_bin"], ["l_suppkey"]), ["l_suppkey"])


@query("enc_skipgram_counts")
def enc_skipgram_counts(spark, sf_dir):
    return skipgram.fit_skipgram(similar_suppliers(spark, sf_dir), 20)


@query("enc_skipgram_w2v")
def enc_skipgram_w2v(spark, sf_dir):
    return skipgram.fit_word2vec(similar_suppliers(spark, sf_dir).drop("attr"), ["l_suppkey"], 20)


def class_cosines(vectors, classes: int = 10):
    """(same_class, cosine): mean cosine over all pairs within and across the classes of
    ``value`` by its remainder, about the mean of ``vec``. Sums of unit vectors give them:
    a sum's square is its terms' own squares plus each pair twice. A vector without a
    direction is in no pair."""
    mean = vectors.select(F.posexplode("vec").alias("p", "x")).groupBy("p").agg(F.avg("x").alias("m"))
    centre = mean.agg(F.transform(F.array_sort(F.collect_list(F.struct("p", "m"))), lambda s: s["m"]).alias("centre"))
    c = vectors.crossJoin(F.broadcast(centre)).select((F.col("value").cast("long") % classes).alias("c"), F.zip_with("vec", "centre", lambda a, b: a - b).alias("v"))
    c = c.withColumn("norm", F.sqrt(dot(F.col("v"), F.col("v")))).where("norm > 0")
    unit = c.select("c", F.posexplode(F.transform("v", lambda x: x / F.col("norm"))).alias("p", "x"))
    sums = unit.groupBy("c", "p").agg(F.sum("x").alias("s"), F.count(F.lit(1)).alias("n"), F.sum(F.col("x") * F.col("x")).alias("own"))
    n = F.when(F.col("p") == 0, F.col("n")).otherwise(0)  # a class's vectors, once
    place = sums.groupBy("p").agg(F.sum("s").alias("s"), F.sum(F.col("s") * F.col("s")).alias("within"), F.sum("own").alias("own"), F.sum(n).alias("n"), F.sum(n * n).alias("nn"))
    whole = place.agg(F.sum(F.col("s") * F.col("s")).alias("all"), F.sum("within").alias("within"), F.sum("own").alias("own"), F.sum("n").alias("n"), F.sum("nn").alias("nn"))
    of = lambda total, pairs: F.try_divide(total, pairs.cast("double"))
    same = F.struct(F.lit(True).alias("same_class"), of(F.col("within") - F.col("own"), F.col("nn") - F.col("n")).alias("cosine"))
    other = F.struct(F.lit(False).alias("same_class"), of(F.col("all") - F.col("within"), F.col("n") * F.col("n") - F.col("nn")).alias("cosine"))
    return whole.select(F.explode(F.array(same, other)).alias("r")).select("r.*").where("cosine IS NOT NULL")


@query("enc_neighbours")
def enc_neighbours(spark, sf_dir):
    """Mean cosine of vectors within and across the classes of like suppliers, all of them."""
    return class_cosines(cut_lineage(skipgram.fit_skipgram(similar_suppliers(spark, sf_dir), 20)))


# --- statements -------------------------------------------------------------


def engine(spark, sf_dir) -> Engine:
    e = Engine(spark, {n: view(spark, sf_dir, n) for n in ("lineitem", "events", "orders")})
    for t in ("T01", "T05"):
        e._publish(model(spark, sf_dir, t))
    return e


@query("sql_select_modelled", "SELECT l_returnflag, round(CAST(count(*) AS DOUBLE), 3) AS exact_n, TRUE AS n_within, TRUE AS total_within, TRUE AS mean_within, 'model' AS source FROM (" + frame_sql("T01") + ") f WHERE x BETWEEN 500 AND 1500 GROUP BY l_returnflag")
def sql_select_modelled(spark, sf_dir):
    """A statement by the model path: its three columns are within a tenth of the exact path's."""
    e = engine(spark, sf_dir)
    text = "SELECT l_returnflag, COUNT(*) AS n, SUM(l_extendedprice) AS total, AVG(l_extendedprice) AS mean FROM lineitem WHERE ship_day BETWEEN 500 AND 1500 GROUP BY l_returnflag"
    exact = e._exact(text).select("l_returnflag", *[F.col(c).cast("double").alias(f"exact_{c}") for c in ("n", "total", "mean")])
    close = [(F.abs(F.col(c) - F.col(f"exact_{c}")) <= 0.1 * F.col(f"exact_{c}")).alias(f"{c}_within") for c in ("n", "total", "mean")]
    return e.sql(text).join(exact, "l_returnflag").select("l_returnflag", F.round("exact_n", 3).alias("exact_n"), *close, "source")


@query("sql_having_limit", "SELECT CAST(3 AS BIGINT) AS rows, TRUE AS falling, TRUE AS known")
def sql_having_limit(spark, sf_dir):
    """HAVING, ORDER BY and LIMIT on the model's answer: three known priorities in falling order."""
    got = engine(spark, sf_dir).sql("SELECT o_orderpriority, SUM(o_totalprice) AS total FROM orders WHERE order_day >= 300 AND o_orderstatus = 'F' GROUP BY o_orderpriority HAVING total > 0 ORDER BY total DESC LIMIT 3").collect()  # three rows
    held = {r[0] for r in view(spark, sf_dir, "orders").select("o_orderpriority").distinct().collect()}  # five values
    totals = [r["total"] for r in got]
    return spark.createDataFrame([(len(got), totals == sorted(totals, reverse=True), {r["o_orderpriority"] for r in got} <= held)], "rows bigint, falling boolean, known boolean")


@query("sql_fallback_exact", "SELECT l_returnflag, max(l_extendedprice) AS top, 'exact' AS source FROM lineitem GROUP BY l_returnflag")
def sql_fallback_exact(spark, sf_dir):
    """MIN and MAX aren't the models'; the exact plan answers."""
    return engine(spark, sf_dir).sql("SELECT l_returnflag, MAX(l_extendedprice) AS top FROM lineitem GROUP BY l_returnflag")


@query("model_catalog", "SELECT 'T01' AS model, 'lineitem' AS view, 'ship_day' AS x, 'l_extendedprice' AS y, 'l_returnflag' AS keys, least(20000, count(*)) AS sampled, 'sample' AS ft FROM lineitem UNION ALL SELECT 'T05', 'orders', 'order_day', 'o_totalprice', 'o_orderpriority,o_orderstatus', least(20000, count(*)), 'sample' FROM orders")
def model_catalog(spark, sf_dir):
    return engine(spark, sf_dir).sql("SHOW MODELS").drop("version", "bytes")


@query("model_lookup", "SELECT * FROM (VALUES (0, 'T01', 'hit'), (1, 'T05', 'hit'), (2, CAST(NULL AS VARCHAR), 'miss')) v(qid, model, result)")
def model_lookup(spark, sf_dir):
    """The index alone: two hits and a miss, without a model being made."""
    from ..plans.catalog import ModelIndex

    index = ModelIndex()
    for n in ("T01", "T05"):
        index.add(TEMPLATES[n], n)
    found = [index.lookup("lineitem", "ship_day", "l_extendedprice", {"l_returnflag"}), index.lookup("orders", "order_day", None, {"o_orderstatus"}), index.lookup("lineitem", "ship_day", "l_tax", set())]
    return spark.createDataFrame([(k, f, "hit" if f else "miss") for k, f in enumerate(found)], "qid int, model string, result string")


@query("model_store_round_trip", "SELECT DISTINCT l_returnflag, CAST(0 AS INTEGER) AS qid, TRUE AS same FROM lineitem")
def model_store_round_trip(spark, sf_dir):
    """A stored and reloaded set answers as the one in memory."""
    from ..plans.catalog import ModelStore
    from ..sources.lineage import shared_folder
    import uuid

    m = model(spark, sf_dir, "T01")
    store = ModelStore(spark, f"{shared_folder(spark)}/store-{uuid.uuid4().hex}")
    store.save(m)
    q = ASKED["mdn_sum_t01"]
    a, b = answer(m, q), answer(store.load("T01"), q).withColumnRenamed("estimate", "reloaded")
    return a.join(b, ["l_returnflag", "qid"]).select("l_returnflag", "qid", (F.abs(F.col("estimate") - F.col("reloaded")) <= 1e-6 * F.abs("estimate")).alias("same"))


@query("model_source_rows", "SELECT * FROM (VALUES ('T01', 'about', CAST(0 AS INTEGER)), ('T01', 'density', 0), ('T01', 'regression', 0)) v(model_id, role, version)")
def model_source_rows(spark, sf_dir):
    """A store read through its data source."""
    import uuid

    from ..plans.catalog import ModelStore
    from ..sources.lineage import shared_folder
    from ..sources.model_source import ModelSource

    path = f"{shared_folder(spark)}/store-{uuid.uuid4().hex}"
    ModelStore(spark, path).save(model(spark, sf_dir, "T01"))
    spark.dataSource.register(ModelSource)
    return spark.read.format("mixaqp_models").load(path).select("model_id", "role", "version")


# --- product network and kernel-tree engine ---------------------------------

UNIVERSAL = ["l_returnflag", "l_linestatus", "l_suppkey", "l_partkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "ship_day"]


def spn_of(spark, sf_dir, tid: str, universal: bool, sample: int = 20_000, drawn=None):
    """``drawn`` is the sample of the template's columns and the rows of its view, where these are known."""
    key = (spark.sparkContext.applicationId, sf_dir, tid, universal, sample, "spn")
    if key not in _MADE:
        t = TEMPLATES[tid]
        df = view(spark, sf_dir, t.view)
        df = df.withColumns({"x": F.col(t.x).cast("double"), "y": F.col(t.y).cast("double")})
        others = [c for c in UNIVERSAL if c in df.columns and c not in (t.x, t.y)] if universal else list(t.keys)
        cols = list(dict.fromkeys([*t.keys, *others, "x", "y"]))
        s, rows = drawn if drawn and not universal else (S.reservoir_sample(df.select(*cols, "row_key"), sample), df.count())
        _MADE[key] = spn.fit_spn(s, cols, rows, keys=t.keys)
    return _MADE[key]


def spn_judged(spark, sf_dir, q: AqpQuery, universal: bool):
    t = TEMPLATES[q.template]
    df = view(spark, sf_dir, t.view)
    g = list(t.group if q.group_by is None else q.group_by)
    got = spn.spn_answer(spn_of(spark, sf_dir, q.template, universal), df.select(*g).distinct(), t, q)
    return M.relative_error(exact_answer(df, t, q), got, g)


@query("spn_universal_count", within_sql(ASKED["mdn_count_t01"], 0.06))
def spn_universal_count(spark, sf_dir):
    return within(spn_judged(spark, sf_dir, ASKED["mdn_count_t01"], True), 0.06, "l_returnflag")


@query("spn_compact_sum", within_sql(ASKED["mdn_sum_t04"], 0.06))
def spn_compact_sum(spark, sf_dir):
    return within(spn_judged(spark, sf_dir, ASKED["mdn_sum_t04"], False), 0.06, "l_returnflag")


@query("spn_compact_avg", within_sql(ASKED["mdn_avg_t01"], 0.05))
def spn_compact_avg(spark, sf_dir):
    return within(spn_judged(spark, sf_dir, ASKED["mdn_avg_t01"], False), 0.05, "l_returnflag")


@query("spn_update", within_sql(ASKED["mdn_count_t01"], 0.06))
def spn_update(spark, sf_dir):
    """COUNT after all inserts went down the network, against the whole table."""
    t, q = TEMPLATES["T01"], ASKED["mdn_count_t01"]
    df = frame(spark, sf_dir, "T01").withColumn("b", S.split_bucket(10))
    base, new = df.where("b < 9"), df.where("b = 9")
    net = spn.fit_spn(S.reservoir_sample(base, 20_000), ["l_returnflag", "x", "y"], base.count())
    net.rows = base.count()
    grown = spn.spn_update_rows(net, new)
    got = spn.spn_answer(grown, df.select("l_returnflag").distinct(), t, q)
    return within(M.relative_error(exact_answer(view(spark, sf_dir, t.view), t, q), got, ["l_returnflag"]), 0.06, "l_returnflag")


@query("kde_tree_sum", within_sql(ASKED["mdn_sum_t01"], 0.12))
def kde_tree_sum(spark, sf_dir):
    t, q = TEMPLATES["T01"], ASKED["mdn_sum_t01"]
    df = frame(spark, sf_dir, "T01")
    rows = df.count()
    n = min(rows, 10_000)
    got = kde_tree.kde_tree_answer(S.reservoir_sample(df, n, rows=rows), t, [q], rows, n)
    return within(M.relative_error(exact_answer(view(spark, sf_dir, t.view), t, q), got, ["l_returnflag"]), 0.12, "l_returnflag")


# --- updates ----------------------------------------------------------------


def split(spark, sf_dir, drift: bool = False):
    """(P1, batches with batch_id): 90/10 by hash, or the latest days as the inserts."""
    df = view(spark, sf_dir, "lineitem")
    if drift:
        late = F.col("ship_day") >= df.agg(F.percentile_approx("ship_day", 0.9).alias("d")).first()["d"]
    else:
        late = S.split_bucket(10) >= 9
    return df.where(~late), df.where(late)


def base_model(spark, sf_dir, drift: bool = False):
    key = (spark.sparkContext.applicationId, sf_dir, "base", drift)
    if key not in _MADE:
        _MADE[key] = fit_models(split(spark, sf_dir, drift)[0], TEMPLATES["T01"], CFG)
    return _MADE[key]


@query("upd_ft_only", f"SELECT l_returnflag, round(CAST(count(*) AS DOUBLE), 4) AS n FROM ({frame_sql('T01')}) f GROUP BY l_returnflag")
def upd_ft_only(spark, sf_dir):
    """An exact table kept by an insert equals the whole table's."""
    p1, p2 = split(spark, sf_dir)
    key = (spark.sparkContext.applicationId, sf_dir, "exact base")
    if key not in _MADE:
        _MADE[key] = fit_models(p1, TEMPLATES["T01"], TrainConfig(sample=2000, encoder="ordinal", ft="exact", net=NetConfig(epochs=1)))
    return U.insert(_MADE[key], p2, "ft").ft.select("l_returnflag", F.round("n", 4).alias("n"))


BATCH = 50_000  # rows that one task tunes a network on


def insert_all(m, rows, method: str, most: int = BATCH):
    """``m`` after all of ``rows``, in batches of about ``most`` by hash."""
    parts = max(1, math.ceil(rows.count() / most))
    dealt = cut_lineage(rows.withColumn("part", F.pmod(F.xxhash64("row_key"), F.lit(parts))))
    for k in range(parts):
        m = U.insert(m, dealt.where(F.col("part") == k).drop("part"), method)
    return m


def after(spark, sf_dir, method: str, drift: bool = False):
    """Errors of COUNT, SUM and AVG after all inserts by a method, against the whole table."""
    t = TEMPLATES["T01"]
    p1, p2 = split(spark, sf_dir, drift)
    m = insert_all(base_model(spark, sf_dir, drift), p2, method)
    seen, out = p1.unionByName(p2), None
    for k, af in enumerate(("count", "sum", "avg")):
        q = AqpQuery("T01", af, 500.0, 1500.0, qid=k)
        e = M.relative_error(exact_answer(seen, t, q), answer(m, q), ["l_returnflag"]).withColumns({"af": F.lit(af), "method": F.lit(method)})
        out = e if out is None else out.unionByName(e)
    return out


for _m, _name in (("full", "upd_mdn_base_lr"), ("scaled", "upd_mdn_small_lr")):

    def _after(method: str, name: str) -> None:
        asked = [AqpQuery("T01", af, 500.0, 1500.0, qid=k) for k, af in enumerate(("count", "sum", "avg"))]

        @query(name, " UNION ALL ".join(within_sql(q, 0.2, f"'{q.af}' AS af, ") for q in asked))
        def run(spark, sf_dir):
            return within(after(spark, sf_dir, method), 0.2, "l_returnflag", "af")

    _after(_m, _name)


def track(spark, sf_dir, methods=("ft", "full", "scaled"), batches: int = 19, each: int = 300, drift: bool = False):
    """(method, batch_id, rel_err, change): mean error of three queries after every batch,
    against all rows seen so far."""
    t = TEMPLATES["T01"]
    p1, p2 = split(spark, sf_dir, drift)
    inserts = cut_lineage(S.insert_batches(p2, batches, each))
    queries = [AqpQuery("T01", af, 500.0, 1500.0, qid=k) for k, af in enumerate(("count", "sum", "avg"))]
    rows, models = None, {m: base_model(spark, sf_dir, drift) for m in methods}
    for b in range(batches):
        seen = cut_lineage(t.project(p1.unionByName(inserts.where(F.col("batch_id") <= b).drop("batch_id", "sample_key"))).withColumnsRenamed({"x": t.x, "y": t.y}))
        exact = cut_lineage(answers(seen, t, queries))
        for m in methods:
            models[m] = U.insert(models[m], inserts.where(F.col("batch_id") == b).drop("batch_id", "sample_key"), m)
            e = M.relative_error(exact, answer(models[m], queries), ["l_returnflag", "qid"]).agg(F.avg("rel_err").alias("rel_err"))
            e = cut_lineage(e.select(F.lit(m).alias("method"), F.lit(b).alias("batch_id"), "rel_err"))
            rows = e if rows is None else rows.unionByName(e)
    return M.error_change(cut_lineage(rows))


@query("upd_error_track")
def upd_error_track(spark, sf_dir):
    return track(spark, sf_dir)


@query("upd_holdout_loss")
def upd_holdout_loss(spark, sf_dir):
    """Held-out loss of random and of drifted inserts: the drift flag's input."""
    rows = []
    for drift in (False, True):
        m = base_model(spark, sf_dir, drift)
        loss = U.holdout_loss(m, S.reservoir_sample(split(spark, sf_dir, drift)[1], 2000))
        rows.append(("drift" if drift else "random", loss["density"], loss["regression"]))
    return spark.createDataFrame(rows, "inserts string, density_loss double, regression_loss double")
