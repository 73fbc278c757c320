"""The registry and what queries share."""
from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.engine import AqpQuery
from ..plans.template import TEMPLATES
from ..sources.tables import SQL_VIEWS, view

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def frame(spark: SparkSession, sf_dir: str, tid: str) -> DataFrame:
    """Keys, x, y and row_key of a template."""
    return TEMPLATES[tid].project(view(spark, sf_dir, TEMPLATES[tid].view), "row_key")


def frame_sql(tid: str) -> str:
    t = TEMPLATES[tid]
    keys = "".join(f"{k}, " for k in t.keys)
    return f"SELECT {keys}CAST({t.x} AS DOUBLE) AS x, CAST({t.y} AS DOUBLE) AS y, row_key FROM ({SQL_VIEWS[t.view]}) v"


def where_sql(q: AqpQuery) -> str:
    cond = ["TRUE"]
    if q.lo is not None:
        cond.append(f"x {'>' if q.lo_open else '>='} {q.lo}")
    if q.hi is not None:
        cond.append(f"x {'<' if q.hi_open else '<='} {q.hi}")
    cond += [f"{c} = '{v}'" if isinstance(v, str) else f"{c} = {v}" for c, v in q.equals.items()]
    return " AND ".join(cond)


AGGREGATES = {"count": "CAST(count(*) AS DOUBLE)", "sum": "sum({0})", "avg": "avg({0})", "variance": "var_pop({0})", "stddev": "stddev_pop({0})"}


def aggregate_sql(q: AqpQuery) -> str:
    return AGGREGATES[q.af].format(q.of)


def groups(tid: str, q: AqpQuery) -> list[str]:
    return list(TEMPLATES[tid].group if q.group_by is None else q.group_by)


def rounded(df: DataFrame, places: int = 4, *columns: str) -> DataFrame:
    names = columns or [n for n, t in df.dtypes if t == "double"]
    return df.withColumns({c: F.round(c, places) for c in names})


def list_text(c: Column, places: int = 4) -> Column:
    """An array of numbers as text."""
    return F.array_join(F.transform(c, lambda v: F.round(v, places).cast("string")), ",")


SEED = 42


def sample_sql(source: str, n: int, seed: int = SEED) -> str:
    return f"SELECT *, md5(concat_ws('|', row_key, '{seed}')) AS sample_key FROM ({source}) s ORDER BY sample_key LIMIT {n}"
