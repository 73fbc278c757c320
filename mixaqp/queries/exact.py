"""Exact answers: the ground truth of each template and of a whole workload."""
from __future__ import annotations

from pyspark.sql import functions as F

from ..baselines.exact import answers, exact_answer
from ..measures.workloads import as_values, by_template, random_queries
from ..plans.engine import AqpQuery
from ..plans.template import TEMPLATES
from ..sources.tables import view
from .base import aggregate_sql, frame, frame_sql, groups, query, rounded, where_sql

ASKED = {
    "exact_t01_count": AqpQuery("T01", "count", 500.0, 900.0),
    "exact_t01_sum": AqpQuery("T01", "sum", 500.0, 900.0),
    "exact_t01_avg": AqpQuery("T01", "avg", 500.0, 900.0, lo_open=True, hi_open=True),
    "exact_t02_sum": AqpQuery("T02", "sum", 200.0, 1800.0),
    "exact_t03_count": AqpQuery("T03", "count", 500.0, 900.0),
    "exact_t04_avg": AqpQuery("T04", "avg", 10.0, 30.0, {"l_linestatus": "O"}),
    "exact_t05_sum": AqpQuery("T05", "sum", 300.0, 1500.0, {"o_orderstatus": "F"}),
    "exact_t06_avg": AqpQuery("T06", "avg", 100.0, 500.0),
    "exact_t07_count": AqpQuery("T07", "count", 100.0, 600.0, {"event_type": "purchase"}),
    "exact_t08_sum": AqpQuery("T08", "sum", 500.0, 5000.0),
    "exact_t09_avg": AqpQuery("T09", "avg", 0.0, 5000.0),
    "exact_t10_avg": AqpQuery("T10", "avg", 5.0, 40.0),
    "exact_t11_avg": AqpQuery("T11", "avg", 0.0, 3.0),
    "exact_t12_avg": AqpQuery("T12", "avg", -0.1, 0.1),
    "exact_t13_sum": AqpQuery("T13", "sum", 1000.0, 6000.0),
    "exact_t14_count": AqpQuery("T14", "count", 500.0, 5000.0, {"toxic": 0}),
    "exact_t15_sum_x": AqpQuery("T15", "sum", 0.0, 9000.0, of="x"),
    "exact_t16_count": AqpQuery("T16", "count", 100.0, 100000.0),
    "exact_t17_count": AqpQuery("T17", "count", 500.0, 900.0),
    "exact_var": AqpQuery("T06", "variance", 100.0, 500.0),
    "exact_stddev_x": AqpQuery("T01", "stddev", 500.0, 900.0, of="x"),
}


def _register(key: str, q: AqpQuery) -> None:
    g = ", ".join(groups(q.template, q))
    sql = f"SELECT {g + ', ' if g else ''}CAST({q.qid} AS INTEGER) AS qid, round({aggregate_sql(q)}, 3) AS estimate FROM ({frame_sql(q.template)}) f WHERE {where_sql(q)}{' GROUP BY ' + g if g else ''}"

    @query(key, sql)
    def run(spark, sf_dir):
        t = TEMPLATES[q.template]
        return rounded(exact_answer(view(spark, sf_dir, t.view), t, q), 3)


for _key, _q in ASKED.items():
    _register(_key, _q)

W1 = ("T01", "T02", "T03", "T04", "T05")
WORKLOAD = random_queries(list(W1))


def _group_sql(t: str) -> str:
    return "concat_ws('|', " + ", ".join(f"CAST({g} AS VARCHAR)" for g in TEMPLATES[t].group) + ")"


_PARTS = " UNION ALL ".join(f"SELECT '{t}' AS template, {_group_sql(t)} AS grp, x, y FROM ({frame_sql(t)}) f" for t in W1)


@query(
    "exact_w1_workload",
    f"""WITH q AS (SELECT * FROM (VALUES {as_values(WORKLOAD)}) v(qid, template, af, lo, hi)), d AS ({_PARTS})
SELECT q.qid, q.template, q.af, d.grp, CASE q.af WHEN 'count' THEN CAST(count(*) AS DOUBLE) WHEN 'sum' THEN round(sum(y), 3) ELSE round(avg(y), 6) END AS estimate
FROM q JOIN d ON q.template = d.template AND d.x BETWEEN q.lo AND q.hi GROUP BY q.qid, q.template, q.af, d.grp""",
)
def exact_w1_workload(spark, sf_dir):
    """All 30 queries of W1, each template's in one pass of its table: the aggregates of a group
    are conditional on the ranges, so that rows are never multiplied."""
    out = None
    for t, queries in by_template(WORKLOAD).items():
        af = F.create_map(*[x for q in queries for x in (F.lit(q.qid), F.lit(q.af))])
        grp = F.concat_ws("|", *[F.col(g).cast("string") for g in TEMPLATES[t].group])
        part = answers(frame(spark, sf_dir, t), TEMPLATES[t], queries, project=False)
        # means of a few rows of two decimals tie at three
        rounded_ = F.when(af[F.col("qid")] == "avg", F.round("estimate", 6)).otherwise(F.round("estimate", 3))
        part = part.select("qid", F.lit(t).alias("template"), af[F.col("qid")].alias("af"), grp.alias("grp"), rounded_.alias("estimate"))
        out = part if out is None else out.unionByName(part)
    return out
