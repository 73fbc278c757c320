"""Every registered query with SQL equals DuckDB; the others give rows."""
import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from mixaqp.baselines.exact import answers
from mixaqp.queries import QUERIES, SQL

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = ("exp_", "mdn_", "upd_", "enc_skip", "enc_neigh", "spn_", "kde_", "stream_fine", "sql_sel", "sql_hav", "model_cat", "model_store")


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con


@pytest.fixture(scope="module")
def duck01(sf01):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf01}/{t}.parquet')")
    return con


def normal(df):
    cols = sorted(df.columns)
    cell = lambda v: None if pd.isna(v) else (round(float(v), 6) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v))
    return cols, sorted((tuple(cell(v) for v in row) for row in df[cols].astype(object).itertuples(index=False)), key=repr)


def equal(got, want):
    (a, x), (b, y) = normal(got), normal(want)
    assert a == b and len(x) == len(y)
    for r, s in zip(x, y):
        for u, v in zip(r, s):
            assert u == v or (isinstance(u, float) and isinstance(v, float) and u == pytest.approx(v, rel=1e-7, abs=1.5e-6)), (r, s)


@pytest.mark.parametrize("key", [k for k in SQL if not k.startswith(SLOW)])
def test_equals_sql(spark, sf, duck, key):
    equal(QUERIES[key](spark, sf).toPandas(), duck.execute(SQL[key]).fetchdf())


@pytest.mark.parametrize("key", [k for k in SQL if k.startswith(SLOW)])
def test_learnt_answers_equal_sql(spark, sf01, duck01, key):
    """Truths and stated bounds of what was trained, at the scale that the bounds are for."""
    equal(QUERIES[key](spark, sf01).toPandas(), duck01.execute(SQL[key]).fetchdf())


@pytest.mark.parametrize("key", [k for k in QUERIES if k not in SQL and not k.startswith(SLOW)])
def test_gives_rows(spark, sf, key):
    assert QUERIES[key](spark, sf).count() > 0


READ_A_TABLE = [
    "cost_ratios",
    "cost_speedup",
    "mix_avg",
    "mix_cdf",
    "mix_count_closed",
    "mix_count_quad",
    "mix_count_simpson",
    "mix_mean_var",
    "mix_nll",
    "mix_pdf",
]


@pytest.mark.parametrize("key", READ_A_TABLE)
def test_reads_a_table(spark, sf, key):
    assert "lineitem.parquet" in " ".join(QUERIES[key](spark, sf).inputFiles())


def test_entry(spark):
    got = entry.entry(spark)
    assert got.count() == 3 and set(entry.oracle_sql()) <= set(entry.queries())


def test_drift_state(spark):
    """The stateful processor flags a batch whose mean is off."""
    import pandas as pd

    from mixaqp.streaming.inserts import DriftState

    class Value:
        v = None

        def exists(self):
            return self.v is not None

        def get(self):
            return self.v

        def update(self, v):
            self.v = v

    p = DriftState()
    p.state = Value()
    calm = [pd.DataFrame({"value": [1.0, 2.0, 3.0] * 30})]
    assert not any([f["drift"].any() for f in p.handleInputRows(("a",), calm, None)])
    assert any([f["drift"].any() for f in p.handleInputRows(("a",), [pd.DataFrame({"value": [9.0] * 30})], None)])
    assert p.state.v[0] == 120


def test_fine_tuner_ignores_a_replayed_batch(monkeypatch):
    from mixaqp.streaming import inserts as I

    calls = []
    monkeypatch.setattr(I.U, "insert", lambda m, b, how: calls.append(b) or m)
    t = I.FineTuner("model")  # without a store, in one process
    t("rows", 3)
    t("rows", 3)
    t("more", 4)
    assert calls == ["rows", "more"]


def test_plans_prune_and_push(spark, sf):
    """Scans read the template's columns only, and filters reach the files."""
    from mixaqp.sources.tables import table

    plan = table(spark, sf, "lineitem").where("l_quantity > 45").groupBy("l_returnflag").agg(F.count(F.lit(1)))._jdf.queryExecution().toString()
    assert "GreaterThan(l_quantity,45.0)" in plan and "ReadSchema: struct<l_quantity:double,l_returnflag:string>" in plan


def test_class_cosines_equal_all_pairs(spark):
    """Values of 100 and more take part."""
    import itertools

    import numpy as np

    from mixaqp.queries.models import class_cosines

    rng = np.random.default_rng(3)
    v = {k: rng.normal(size=4) + k % 3 for k in (1, 2, 11, 12, 99, 101, 102, 131, 250, 1002)}
    df = spark.createDataFrame([(str(k), x.tolist()) for k, x in v.items()], "value string, vec array<double>")
    centre = np.array([r["m"] for r in df.selectExpr("posexplode(vec) AS (p, x)").groupBy("p").agg(F.avg("x").alias("m")).orderBy("p").collect()])
    unit = {k: (x - centre) / np.linalg.norm(x - centre) for k, x in v.items()}
    want = {True: [], False: []}
    for a, b in itertools.combinations(unit, 2):
        want[a % 10 == b % 10].append(unit[a] @ unit[b])
    got = {r["same_class"]: r["cosine"] for r in class_cosines(df).collect()}
    assert got == {k: pytest.approx(np.mean(c)) for k, c in want.items()}


def test_equal_errors_are_no_win(spark):
    """Errors that differ by the order of a sum are ties, and null groups don't meet."""
    from mixaqp.operators.relops import compare_answers

    kind = "qid int, l_suppkey long, rel_err double"
    a = spark.createDataFrame([(0, 1, 0.1 + 0.2 - 1e-16), (0, 2, 0.25), (0, 3, None), (0, None, 0.1)], kind)
    b = spark.createDataFrame([(0, 1, 0.1 + 0.2 + 1e-16), (0, 2, 0.5), (0, 3, 0.5), (0, None, 0.2)], kind)
    assert [tuple(r) for r in compare_answers(a, b).collect()] == [(0, 3, 1)]


def test_product_network_takes_all_rows(spark, sf):
    """Partitions' gains add up to one large batch's, and the network stands for every row."""
    from mixaqp.baselines import spn
    from mixaqp.queries.base import frame

    df = frame(spark, sf, "T01").drop("row_key")
    net = spn.fit_spn(df.where("x < 2000"), ["l_returnflag", "x", "y"], 1000, min_rows=300)
    new = df.union(spark.createDataFrame([("new", 1.0, 5.0), ("A", None, 5.0)], df.schema))
    got, want = spn.spn_update_rows(net, new.repartition(5)), spn.spn_update(net, new.toPandas())
    assert got.rows == want.rows == 1000 + new.count()
    for a, b in zip(spn._walk(got.root), spn._walk(want.root), strict=True):
        assert a.get("count") == b.get("count") and a.get("sum") == (pytest.approx(b["sum"]) if "sum" in b else None)


def test_updates_insert_every_row(spark, sf01, monkeypatch):
    from mixaqp.queries import models as Q

    taken = []
    monkeypatch.setattr(Q.U, "insert", lambda m, b, how: taken.append(b.select("row_key")) or m)
    p2 = Q.split(spark, sf01)[1]
    Q.insert_all("model", p2, "full", most=1500)
    assert len(taken) == -(-p2.count() // 1500)
    got = [r[0] for b in taken for r in b.collect()]
    assert sorted(got) == sorted(r[0] for r in p2.select("row_key").collect()) and len(got) > 3000
    monkeypatch.setattr(Q, "base_model", lambda *a: "model")
    monkeypatch.setattr(Q, "answer", lambda m, q: spark.createDataFrame([("A", 1, 1.0)], "l_returnflag string, qid int, estimate double"))
    taken.clear()
    whole = {r["l_returnflag"]: r["count"] for r in Q.view(spark, sf01, "lineitem").where("ship_day BETWEEN 500 AND 1500").groupBy("l_returnflag").count().collect()}
    got = Q.after(spark, sf01, "full").where("af = 'count'").collect()
    assert sum(b.count() for b in taken) == p2.count() and {r["l_returnflag"]: r["exact"] for r in got} == whole


def test_experiments_run_their_workloads(spark, sf, monkeypatch):
    from collections import Counter

    from mixaqp.queries import experiments as X

    asked = Counter()
    monkeypatch.setattr(X, "compare", lambda spark, sf, tid, queries, *rest: asked.update((tid, q.af) for q in queries) or [("e", tid, "count", 0.0, 0.0, 1)])
    w1 = {(f"T0{k}", af): 2 for k in range(1, 6) for af in ("count", "sum", "avg")}
    for run, want in (
        (X.x1, w1),
        (X.x2, w1),
        (X.x3, {(t, af): 2 * 3 for t in ("T06", "T07") for af in ("count", "sum", "avg")}),
        (X.x4, {k: 4 * n for k, n in (w1 | {(t, af): 10 for t in ("W4", "T11") for af in ("count", "sum", "avg")}).items()}),
        (X.x5, {(t, af): 3 * 10 for t in ("T02", "T03", "T17") for af in ("count", "sum", "avg")}),
    ):
        asked.clear()
        run(spark, sf)
        assert asked == want


def test_compare_takes_ungrouped_and_equality_queries(spark, sf):
    from mixaqp.measures.workloads import simple_queries
    from mixaqp.queries import experiments as X

    for t in ("T06", "T07"):
        rows = X.compare(spark, sf, t, simple_queries(t)[3:6], ("spn-compact", "sample", "light"), 500)
        assert [(r[0], r[2]) for r in rows] == [(e, "sum") for e in ("spn-compact", "sample", "light")]
        assert all(0 <= r[3] < 1 for r in rows), rows


def test_compare_learns_once_for_both_frequency_tables(spark, sf, monkeypatch):
    """Networks and truths are made once, whatever the samples and tables that use them; the exact
    table beside them answers like a model set that was learnt with it."""
    from mixaqp.models.training import fit_models
    from mixaqp.plans.engine import AqpQuery, answer
    from mixaqp.queries import experiments as X
    from mixaqp.queries import models as Q

    fits, truths = [], []
    monkeypatch.setattr(Q, "fit_models", lambda *a, **k: fits.append(a[2]) or fit_models(*a, **k))
    monkeypatch.setattr(X, "answers", lambda df, t, qs, *a, **k: (truths.append(t.name) if not a else None) or answers(df, t, qs, *a, **k))
    queries = [AqpQuery("T05", "sum", 300.0, 1501.0)]
    for sample in (400, 500):
        rows = X.compare(spark, sf, "T05", queries, ("light", "light+ft", "sample"), sample)
        assert [r[0] for r in rows] == ["light", "light+ft", "sample"]
    assert len(fits) == 2 and truths == ["T05"]
    t, df = X.source(spark, sf, "T05")
    cfg = X.of_engine("light+ft", 400, X.CFG)
    got, want = (answer(m, queries).toPandas().sort_values("o_orderpriority") for m in (X.model(spark, sf, "T05", cfg), fit_models(df, t, cfg)))
    pd.testing.assert_frame_equal(got.reset_index(drop=True), want.reset_index(drop=True))


@pytest.mark.parametrize("key", ["exp_x6_updates", "upd_error_track"])
def test_updates_are_tracked_over_19_batches(spark, sf01, monkeypatch, key):
    from collections import Counter

    from mixaqp.queries import models as Q

    taken = Counter()
    monkeypatch.setattr(Q, "base_model", lambda *a: "model")
    monkeypatch.setattr(Q, "answer", lambda m, q: spark.createDataFrame([("A", 1, 1.0)], "l_returnflag string, qid int, estimate double"))
    monkeypatch.setattr(Q.U, "insert", lambda m, b, how: taken.update([how]) or m)
    got = QUERIES[key](spark, sf01)
    assert taken == {"ft": 19, "full": 19, "scaled": 19}
    assert sorted(r[0] for r in got.where("method = 'full'").select("batch_id").collect()) == list(range(19))


def test_the_rest_works_without_the_optional_part(tmp_path):
    """The entry imports from a copy without the training-data operators, and lists all else."""
    import os
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.abspath(entry.__file__))
    away = shutil.ignore_patterns("llm", "corpus_pipeline.py", ".git", "__pycache__")
    shutil.copytree(root, tmp_path / "copy", ignore=away)
    os.makedirs(tmp_path / "copy/mixaqp/llm/__pycache__")  # what a deletion may leave behind
    code = "import __spark_entry__ as e, mixaqp.queries as q; assert set(e.queries()) == set(q.QUERIES) and set(e.oracle_sql()) == set(q.SQL); print(len(e.queries()))"
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path / "copy", env={**os.environ, "PYTHONPATH": str(tmp_path / "copy")}, capture_output=True, text=True)
    assert done.returncode == 0 and int(done.stdout) == len(QUERIES), done.stderr


def test_errors_inside_the_optional_part_are_seen(tmp_path):
    import os
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.abspath(entry.__file__))
    shutil.copytree(root, tmp_path / "copy", ignore=shutil.ignore_patterns(".git", "__pycache__"))
    os.makedirs(tmp_path / "copy/mixaqp/llm", exist_ok=True)
    (tmp_path / "copy/mixaqp/llm/__init__.py").write_text("")
    (tmp_path / "copy/mixaqp/llm/registry.py").write_text("import no_such_module\n")
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__"], cwd=tmp_path / "copy", env={**os.environ, "PYTHONPATH": str(tmp_path / "copy")}, capture_output=True, text=True)
    assert done.returncode != 0 and "no_such_module" in done.stderr


def test_errors_by_group_equal_joined_errors(spark, monkeypatch):
    """One row a group gives the errors that a join of a row a group and query does, with null and
    missing groups, null values and groups that no range meets; the table is scanned for one sample."""
    from mixaqp.measures import wide as W
    from mixaqp.operators import sampling as S
    from mixaqp.plans.engine import AqpQuery
    from mixaqp.plans.template import QueryTemplate
    from mixaqp.queries import experiments as X

    monkeypatch.setattr(W, "BLOCK", 150)
    t = QueryTemplate("wide", "wide", "x", "y", ("g", "h"), x_kind="discrete")
    df = spark.range(1200).selectExpr(
        "IF(id % 97 = 0, NULL, id % 40) AS g", "IF(id % 3 = 0, -0.0D, double(id % 3)) AS h", "IF(id % 31 = 0, NULL, double(id % 50)) AS x",
        "IF(id % 7 = 0, NULL, double(id % 11) - 5) AS y", "string(id) AS row_key",
    )
    queries = [AqpQuery("wide", af, lo, lo and 30.0, qid=k) for k, (af, lo) in enumerate((a, lo) for lo in (10.0, None) for a in ("count", "sum", "avg"))]
    monkeypatch.setattr(X, "source", lambda *a: (t, df))
    engines, samples, cfg = ("light", "light+ft", "spn-compact", "sample"), [150, 600], X.TrainConfig(sample=0, net=X.CFG.net)
    monkeypatch.setattr(X, "spn_of", lambda spark, sf, tid, universal, sample, drawn: X.spn.fit_spn(drawn[0], ["g", "h", "x", "y"], drawn[1], keys=t.keys))
    fitted = {}
    monkeypatch.setattr(X, "model", lambda spark, sf, tid, cfg, drawn, ft=None: fitted.setdefault((cfg.sample, cfg.ft), X_fit(df, t, cfg, drawn=drawn)))
    from mixaqp.models.training import fit_models as X_fit

    joined = [X.compare(spark, "joined", "wide", queries, engines, n, cfg) for n in samples]
    X.meet_ahead(spark, "met", {"wide": (queries, samples)})
    assert X.held(spark, "wide", "met", "wide", repr(queries))
    met = [X.compare(spark, "met", "wide", queries, engines, n, cfg) for n in samples]
    for a, b in zip(joined, met):
        assert [(*r[:3], r[5]) for r in a] == [(*r[:3], r[5]) for r in b]
        assert [r[3] for r in b] == pytest.approx([r[3] for r in a], rel=1e-6)
    ft = {(r["g"], r["h"]): tuple(r)[2:] for r in X.held(spark, "ft", "met", "wide").collect()}
    assert ft == {(r["g"], r["h"]): tuple(r)[2:] for r in X.model(spark, "", "", X.of_engine("light+ft", 150, cfg), None).ft.collect()}
    for n in samples:
        least = {r["sample_key"] for r in df.withColumn("sample_key", S.sample_key()).orderBy("sample_key").limit(n).collect()}
        assert {r["sample_key"] for r in X.held(spark, "drawn", "met", "wide", n).collect()} == least
