"""Answers, invariants, updates, statements and the store."""
import math

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from mixaqp.baselines import kde_tree, spn
from mixaqp.baselines.exact import answers, exact_answer, sample_answer
from mixaqp.measures.errors import error_summary, ratios, relative_error, speedup, worst_groups
from mixaqp.measures.workloads import as_table, random_queries, simple_queries
from mixaqp.models.mdn import MixtureNetwork, NetConfig
from mixaqp.models.training import TrainConfig, fit_models
from mixaqp.operators.sampling import reservoir_merge, reservoir_sample
from mixaqp.plans import parser as P
from mixaqp.plans import updates as U
from mixaqp.plans.catalog import ModelContainer, ModelIndex, ModelStore
from mixaqp.plans.engine import AqpQuery, answer, answer_keys, distinct
from mixaqp.plans.session import Engine
from mixaqp.plans.template import TEMPLATES, QueryTemplate, UnknownColumn, resolve
from mixaqp.sources.tables import view

CFG = TrainConfig(sample=10_000, net=NetConfig(epochs=12))


@pytest.fixture(scope="session")
def t01(spark, sf01):
    return fit_models(view(spark, sf01, "lineitem"), TEMPLATES["T01"], CFG)


@pytest.fixture(scope="session")
def t04(spark, sf01):
    return fit_models(view(spark, sf01, "line_parts"), TEMPLATES["T04"], TrainConfig(sample=10_000, ft="exact", net=NetConfig(epochs=12)))


def values(df, k="l_returnflag", v="estimate"):
    return {r[k]: r[v] for r in df.collect()}


def mean_error(spark, sf01, m, q):
    t = m.template
    e = relative_error(exact_answer(view(spark, sf01, t.view), t, q), answer(m, q), list(t.group if q.group_by is None else q.group_by))
    return e.agg(F.avg("rel_err")).first()[0]


@pytest.mark.parametrize("af,bound", [("count", 0.06), ("sum", 0.08), ("avg", 0.04)])
def test_accuracy_on_t01(spark, sf01, t01, af, bound):
    assert mean_error(spark, sf01, t01, AqpQuery("T01", af, 500.0, 1500.0)) < bound


def test_accuracy_with_an_equality_and_a_strong_regression(spark, sf01, t04):
    assert mean_error(spark, sf01, t04, AqpQuery("T04", "sum", 10.0, 30.0, {"l_linestatus": "O"})) < 0.06
    assert mean_error(spark, sf01, t04, AqpQuery("T04", "avg", 10.0, 30.0)) < 0.05


def test_invariants(t01):
    ask = lambda *a, **k: values(answer(t01, AqpQuery("T01", *a, **k)))
    ft = {r["l_returnflag"]: r["n"] for r in t01.ft.collect()}
    whole = ask("count")
    assert all(whole[g] == pytest.approx(n, rel=1e-6) for g, n in ft.items())
    low, high, both = ask("count", 500.0, 899.0), ask("count", 900.0, 1300.0), ask("count", 500.0, 1300.0)
    assert all(low[g] + high[g] == pytest.approx(both[g], rel=1e-6) for g in ft)
    c, s, a = ask("count", 500.0, 900.0), ask("sum", 500.0, 900.0), ask("avg", 500.0, 900.0)
    assert all(s[g] == pytest.approx(c[g] * a[g], rel=1e-9) for g in ft)
    closed, opened = ask("count", 500.0, 900.0), ask("count", 499.0, 901.0, lo_open=True, hi_open=True)
    assert all(closed[g] == pytest.approx(opened[g], rel=1e-9) for g in ft)
    assert set(ask("count", 900.0, 500.0).values()) == {0.0} and set(ask("avg", 9e6, 9.1e6).values()) == {None}
    assert all(v >= 0 for v in ask("variance", 500.0, 900.0).values())
    one, four = (values(answer(t01, AqpQuery("T01", "sum", 500.0, 900.0), parallelism=p)) for p in (1, 4))
    assert all(one[g] == pytest.approx(four[g]) for g in ft)
    for rule in ("simpson", "gauss_legendre"):
        other = values(answer(t01, AqpQuery("T01", "sum", 500.0, 900.0), rule=rule, points=33))
        assert all(other[g] == pytest.approx(s[g], rel=1e-3) for g in ft)


def test_keys_that_are_neither_grouped_nor_fixed_are_summed(t04):
    total = answer(t04, AqpQuery("T04", "sum", 10.0, 30.0, group_by=())).first()["estimate"]
    parts = values(answer(t04, AqpQuery("T04", "sum", 10.0, 30.0)))
    by_status = [values(answer(t04, AqpQuery("T04", "sum", 10.0, 30.0, {"l_linestatus": s}))) for s in ("O", "F")]
    assert total == pytest.approx(sum(parts.values()))
    assert all(parts[g] == pytest.approx(sum(b[g] for b in by_status)) for g in parts)
    inside = values(answer(t04, AqpQuery("T04", "sum", 10.0, 30.0, {"l_linestatus": ["O", "F"]})))
    assert all(parts[g] == pytest.approx(inside[g]) for g in parts)
    assert answer(t04, AqpQuery("T04", "sum", 10.0, 30.0, {"l_linestatus": "?"})).count() == 0
    with pytest.raises(ValueError):
        answer(t04, AqpQuery("T04", "sum", equals={"l_tax": 1}))


def test_odd_tables(spark):
    t = QueryTemplate("odd", "odd", "x", "y", ("g",))
    schema = "g string, x double, y double, row_key string"
    tiny = TrainConfig(sample=100, ft="exact", net=NetConfig(epochs=1))
    rows = [("a", 1.0, 1.0, "1"), ("a", None, 2.0, "2"), ("b", 1.0, None, "3"), (None, 1.0, float("nan"), "4")]
    m = fit_models(spark.createDataFrame(rows, schema), t, tiny)
    got = {r["g"]: r["estimate"] for r in answer(m, AqpQuery("odd", "count")).collect()}
    assert got.keys() == {"a", "b", None} and got["a"] == pytest.approx(2)
    empty = fit_models(spark.createDataFrame([], schema), t, tiny)
    assert answer(empty, AqpQuery("odd", "sum", 0.0, 1.0)).count() == 0
    with pytest.raises(UnknownColumn):
        resolve(QueryTemplate("no", "odd", "z", "y"), spark.createDataFrame([], schema))
    lone = fit_models(spark.createDataFrame(rows[:1], schema), QueryTemplate("lone", "odd", "x", "y"), tiny)
    assert answer(lone, AqpQuery("lone", "count")).first()["estimate"] == pytest.approx(1)


def test_keys_without_vectors_of_their_own_are_answered_once(spark, monkeypatch):
    """The networks see unlike features only; every key is answered, in memory and in tasks, and
    only the sums that are asked for are made."""
    rows = [(f"g{k % 300}", float(k % 90), 1.0 + k % 7, str(k)) for k in range(1200)]
    df = spark.createDataFrame(rows, "g string, x double, y double, row_key string")
    m = fit_models(df, QueryTemplate("u", "u", "x", "y", ("g",)), TrainConfig(sample=40, ft="exact", net=NetConfig(epochs=1)))
    asked = [AqpQuery("u", "sum", 10.0 * k, 80.0, {"g": [f"g{j}" for j in range(100)]} if k == 2 else {}, qid=k) for k in range(3)]
    seen, mixture = [], MixtureNetwork.mixture
    with monkeypatch.context() as patch:
        patch.setattr(MixtureNetwork, "mixture", lambda self, x: (seen.append(len(x)), mixture(self, x))[1])
        near = {(r["g"], r["qid"]): r["estimate"] for r in answer(m, asked).collect()}
    assert len(near) == 300 + 300 + 100 and 1 < sum(seen) <= 41
    far = {(r["g"], r["qid"]): r["estimate"] for r in answer(m, asked, parallelism=2).collect()}
    full = {(r["g"], r["qid"]): r["total"] for r in answer_keys(m, asked).collect()}
    assert near.keys() == far.keys() == full.keys()
    assert all(near[k] == pytest.approx(far[k], rel=1e-5) == pytest.approx(full[k], rel=1e-5) for k in near)
    for q in asked:  # alone, with the regression at its own points
        assert all(near[g, q.qid] == pytest.approx(v, rel=0.02) for g, v in values(answer(m, q), "g").items())
    assert answer_keys(m, asked, sums=("total",)).columns == ["g", "qid", "total"]


def test_unlike_features_of_equal_sums_stay_apart():
    odd = np.random.default_rng(0).integers(0, 2**63, 2, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    a, b = (int(v) for v in odd)
    twins = np.array([[b, 0], [0, a], [b, 0]], dtype=np.uint64).view(float)  # b * a = a * b
    for features in (twins, np.array([[1.0, 2.0], [np.nan, 2.0], [1.0, 2.0]]), np.zeros((3, 0))):
        kept, place = distinct(features)
        assert np.array_equal(kept[place], features, equal_nan=True)


NULLS = "g string, x double, y double, row_key string"


def with_nulls(n=2000):
    """Half of x null, a quarter of y null, in part in the same rows."""
    return [("ab"[k % 3 == 0], None if k % 2 else float(k % 100), None if k % 4 == 1 else 1.0 + k % 5, str(k)) for k in range(n)]


@pytest.mark.parametrize("kind", ["exact", "sample"])
def test_nulls_count_as_in_sql(spark, kind):
    """Rows without x are in no range, rows without y in no sum; also after an insert."""
    t = QueryTemplate("null", "null", "x", "y", ("g",))
    rows = with_nulls()
    m = fit_models(spark.createDataFrame(rows, NULLS), t, TrainConfig(sample=5000, ft=kind, net=NetConfig(epochs=30)))
    more = [(g, x, y, f"m{k}") for g, x, y, k in rows[:600]]
    for model, held in ((m, rows), (U.insert(m, spark.createDataFrame(more, NULLS)), rows + more)):
        df = spark.createDataFrame(held, NULLS)
        for lo, hi in ((None, None), (0.0, 100.0), (0.0, None)):
            for af, of, bound in (("count", "y", 1e-6), ("count_of", "y", 1e-6), ("count_of", "x", 1e-6), ("sum", "y", 0.05), ("avg", "y", 0.05), ("sum", "x", 0.1), ("var_samp", "y", 0.4)):
                q = AqpQuery("null", af, lo, hi, of=of)
                got, want = values(answer(model, q), "g"), values(exact_answer(df, t, q), "g")
                assert got.keys() == want.keys() and all(got[g] == pytest.approx(want[g], rel=bound) for g in want), (q, got, want)


def test_group_outside_the_sample_is_answered_through_the_exact_table(spark):
    rows = [("a", float(k), 1.0, str(k)) for k in range(50)] + [("rare", 5.0, 1.0, "r")]
    df = spark.createDataFrame(rows, "g string, x double, y double, row_key string")
    m = fit_models(df, QueryTemplate("r", "r", "x", "y", ("g",)), TrainConfig(sample=5, ft="exact", net=NetConfig(epochs=1)))
    assert values(answer(m, AqpQuery("r", "count")), "g")["rare"] == pytest.approx(1)


def test_exact_frequency_table_beats_the_sampled_one(spark, sf01):
    t, q, got = TEMPLATES["T17"], AqpQuery("T17", "count", 300.0, 1800.0), {}
    for kind in ("sample", "exact"):
        m = fit_models(view(spark, sf01, "lineitem"), t, TrainConfig(sample=6000, ft=kind, net=NetConfig(epochs=8)))
        got[kind] = mean_error(spark, sf01, m, q)
    s = reservoir_sample(t.project(view(spark, sf01, "lineitem"), "row_key"), 6000)
    samp = relative_error(exact_answer(view(spark, sf01, "lineitem"), t, q), sample_answer(s, t, q, 60_000, 6000), list(t.group)).agg(F.avg("rel_err")).first()[0]
    assert got["exact"] < got["sample"] < samp


# --- updates ----------------------------------------------------------------


def test_updates(spark, sf01, t01):
    df = view(spark, sf01, "lineitem").limit(400)
    for method in U.METHODS:
        new = U.insert(t01, df, method)
        assert new.version == t01.version + 1 and new.rows == t01.rows + 400
        total = lambda m: m.ft.agg(F.sum("n")).first()[0]
        assert total(new) == pytest.approx(total(t01) + 400)
        assert (new.density is t01.density) == (method == "ft")
    assert U.insert(t01, df.limit(0)) is t01
    assert total(U.delete(U.insert(t01, df), df)) == pytest.approx(total(t01))
    base = t01.cfg.net.rate
    assert U.rate_of("scaled", 100, 10_000, base) == pytest.approx(base / 100) and U.rate_of("full", 100, 10_000, base) == base
    with pytest.raises(NotImplementedError):
        U.unlearn(t01, df)
    with pytest.raises(ValueError):
        U.insert(t01, df, "other")


def test_small_rate_forgets_less_under_drift(spark, sf01, t01):
    late = view(spark, sf01, "lineitem").where("ship_day > 2300").limit(600)
    old = view(spark, sf01, "lineitem").where("ship_day < 1500")
    loss = {m: U.holdout_loss(U.insert(t01, late, m), old.limit(3000))["density"] for m in ("ft", "full", "scaled")}
    assert loss["scaled"] < loss["full"] and abs(loss["scaled"] - loss["ft"]) < abs(loss["full"] - loss["ft"])


# --- statements and catalog -------------------------------------------------


def test_parser():
    s = P.parse("SELECT g, COUNT(*), SUM(y) AS s FROM t WHERE x BETWEEN 1 AND 2.5 AND c = 'it''s' AND d IN (1, 2) GROUP BY g ORDER BY s LIMIT 3")
    assert isinstance(s, P.AqpSelect) and (s.x, s.lo, s.hi) == ("x", 1.0, 2.5)
    assert s.equals == {"c": "it's", "d": [1, 2]} and s.tail.lower().startswith("order by") and s.aggregates[1] == ("sum", "y", "s")
    s = P.parse("select avg(y) from t where x > -3 and x <= 7")
    assert s.lo_open and not s.hi_open and s.lo == -3 and s.group == ()
    c = P.parse("CREATE MODEL m FROM t TARGET y RANGE x BY g, h EQUALS c WITH (sample=100, encoder='binary')")
    assert c == P.CreateModel("m", "t", "y", "x", ("g", "h"), ("c",), {"sample": 100, "encoder": "binary"})
    assert P.parse("REFRESH MODEL m FROM b WITH (method='scaled')") == P.RefreshModel("m", "b", "scaled")
    assert P.parse("DROP MODEL m;") == P.DropModel("m") and P.parse("SHOW MODELS") == P.ShowModels()
    for text in (
        "SELECT max(y) FROM t", "SELECT count(DISTINCT y) FROM t", "SELECT sum(y) FROM t WHERE x > 1 AND z < 2", "SELECT sum(y) FROM t JOIN u", "SELECT sum(y) FROM t WHERE x > 1 OR x < 0",
        "SELECT sum(y) FROM (SELECT 1)", "SELECT y FROM t", "SELECT sum(*) FROM t", "WITH a AS (SELECT 1) SELECT 2", "", "SELECT sum(y) FROM t WHERE x <> 3", "SELECT g, sum(y) FROM t",
    ):
        assert isinstance(P.parse(text), P.NotCovered), text


def test_engine_statements(spark, sf01, tmp_path):
    e = Engine(spark, {"lineitem": view(spark, sf01, "lineitem")}, str(tmp_path / "store"))
    e.sql("CREATE MODEL m FROM lineitem TARGET l_extendedprice RANGE ship_day BY l_returnflag WITH (sample=2000, epochs=2, kind='discrete')")
    forms = "SELECT VARIANCE(l_extendedprice) AS v, VAR_POP(l_extendedprice) AS p, STDDEV(l_extendedprice) AS s, COUNT(l_extendedprice) AS n FROM lineitem WHERE ship_day BETWEEN 100 AND 102"
    a, b = e.sql(forms).first(), e._exact(forms).first()
    assert a["source"] == "model" and a["v"] / a["p"] == pytest.approx(a["n"] / (a["n"] - 1)) and a["s"] == pytest.approx(a["v"] ** 0.5)
    assert b["v"] / b["p"] == pytest.approx(b["n"] / (b["n"] - 1))
    text = "SELECT l_returnflag, COUNT(*) AS n, AVG(l_extendedprice) AS a FROM lineitem WHERE ship_day BETWEEN 100 AND 900 GROUP BY l_returnflag"
    got = e.sql(text)
    assert {r["source"] for r in got.collect()} == {"model"} and e.explain(text)["path"] == "model"
    assert e.sql(text + " HAVING n > 1e12").count() == 0 and e.sql(text + " ORDER BY n LIMIT 2").count() == 2
    exact = e.sql("SELECT max(ship_day) AS top FROM lineitem")
    assert exact.first()["source"] == "exact" and e.explain("SELECT max(x) FROM lineitem")["path"] == "exact"
    e.tables["more"] = view(spark, sf01, "lineitem").limit(50)
    assert e.sql("REFRESH MODEL m FROM more").first()["version"] == 1
    e.container.evict("m")
    assert e.sql(text).count() == 3 and e.container.get("m").version == 1  # reloaded from the store
    assert e.store.load("m", 0).version == 0 and e.store.load("none") is None
    assert e.sql("DROP MODEL m").count() == 0 and e.explain(text)["path"] == "exact"


def test_a_new_session_finds_the_store(spark, sf01, tmp_path):
    """Index and names come from the store; a broken save is invisible; DROP lasts."""
    tables = {"lineitem": view(spark, sf01, "lineitem")}
    store = str(tmp_path / "store")
    a = Engine(spark, tables, store)
    make = "CREATE MODEL m FROM lineitem TARGET l_extendedprice RANGE ship_day BY l_returnflag WITH (sample=1000, epochs=1, kind='discrete')"
    a.sql(make)
    text = "SELECT l_returnflag, COUNT(*) AS n FROM lineitem WHERE ship_day BETWEEN 100 AND 900 GROUP BY l_returnflag"
    want = values(a.sql(text), v="n")
    (tmp_path / "store/m/v1-broken/models").mkdir(parents=True)
    b = Engine(spark, tables, store)
    assert b.explain(text)["path"] == "model" and values(b.sql(text), v="n") == want and b.models().count() == 1
    b.update("m", tables["lineitem"].limit(50))
    assert Engine(spark, tables, store).container.get("m").version == 1
    b.sql("DROP MODEL m")
    c = Engine(spark, tables, store)
    assert c.explain(text)["path"] == "exact" and c.models().count() == 0 and c.store.load("m") is None
    c.sql(make)
    assert Engine(spark, tables, store).container.get("m").version == 0


def test_a_replayed_batch_changes_nothing_after_a_restart(spark, sf01, tmp_path, t01):
    from mixaqp.streaming.inserts import FineTuner

    store = ModelStore(spark, str(tmp_path / "store"))
    store.save(t01)
    batch = view(spark, sf01, "lineitem").limit(40)
    first = FineTuner(t01, "ft", store)
    first(batch, 0)
    first(batch, 1)
    again = FineTuner(t01, "ft", ModelStore(spark, str(tmp_path / "store")))
    assert again.model.version == 2 and again.last == 1 and again.model.rows == t01.rows + 80
    again(batch, 1)
    assert again.model.version == 2
    again(batch, 2)
    assert again.model.version == 3 and store.load("T01").rows == t01.rows + 120
    assert FineTuner(t01, "ft", store, stream="other").last is None


def test_large_samples_train_by_parts(spark, sf01):
    """Averaged rounds reach the losses of one task within 0.1."""
    from dataclasses import replace

    from mixaqp.models.training import ROLES, matrices, training_rows

    df, cfg = view(spark, sf01, "line_parts"), TrainConfig(sample=30_000, net=NetConfig(epochs=15))
    one = fit_models(df, TEMPLATES["T04"], cfg)
    many = fit_models(df, TEMPLATES["T04"], replace(cfg, one_task=10_000))
    t = TEMPLATES["T04"]
    s = reservoir_sample(t.project(df, "row_key"), 5000, seed=7)
    for role in ROLES:
        loss = []
        for m in (one, many):
            x, y = matrices(training_rows(s, t, m.vectors).toPandas(), t, one.axis, role)
            loss.append(getattr(m, role).loss(x, y))
        assert loss[1] < loss[0] + 0.1, (role, loss)


def test_the_best_of_the_grid_is_kept(spark, sf01):
    e = Engine(spark, {"lineitem": view(spark, sf01, "lineitem")})
    import mixaqp.plans.session as session

    seen = []
    keep = session.best_of_grid
    session.best_of_grid = lambda df, t, cfg: seen.append(keep(df, t, (5, 10), (15, 20), cfg)) or seen[-1]
    try:
        e.sql("CREATE MODEL g FROM lineitem TARGET l_extendedprice RANGE ship_day BY l_returnflag WITH (sample=1000, epochs=1, kind='discrete', grid=1)")
    finally:
        session.best_of_grid = keep
    m = e.container.get("g")
    assert m.cfg == seen[0] and m.cfg.net.components in (5, 10) and m.vectors.selectExpr("size(vec) AS k").first()["k"] == m.cfg.size


def test_index_and_container():
    i = ModelIndex()
    i.add(TEMPLATES["T04"], "wide")
    i.add(QueryTemplate("n", "line_parts", "l_quantity", "line_value", ("l_returnflag",)), "narrow")
    assert i.lookup("line_parts", "l_quantity", "line_value", {"l_returnflag"}) == "narrow"
    assert i.lookup("line_parts", "l_quantity", "line_value", {"l_linestatus"}) == "wide"
    assert i.lookup("line_parts", "l_tax", "line_value", set()) is None
    assert i.lookup("line_parts", None, None, set()) == "narrow" and i.lookup("line_parts", "l_quantity", "l_quantity", {"l_linestatus"}) == "wide"
    i.drop("narrow")
    assert i.lookup("line_parts", "l_quantity", None, {"l_returnflag"}) == "wide" and i.lookup("lineitem", None, None, set()) is None
    c = ModelContainer(most_bytes=10)
    c.put("a", "A", 6)
    c.put("b", "B", 6)
    assert c.get("a") is None and c.get("b") == "B"


# --- baselines and measures -------------------------------------------------


def test_product_network(spark, sf01):
    t, df = TEMPLATES["T01"], view(spark, sf01, "lineitem")
    s = reservoir_sample(t.project(df, "row_key"), 8000)
    net = spn.fit_spn(s, ["l_returnflag", "x", "y"], 60_000)
    again = spn.Spn.from_text(net.to_text())
    assert again.bytes() == net.bytes() > 0 and again.nodes() == net.nodes() >= 4
    for af in ("count", "sum", "avg"):
        q = AqpQuery("T01", af, 500.0, 1500.0)
        e = relative_error(exact_answer(df, t, q), spn.spn_answer(net, df.select("l_returnflag").distinct(), t, q), ["l_returnflag"])
        assert e.agg(F.avg("rel_err")).first()[0] < 0.06
    batch = s.limit(500).toPandas()
    grown = spn.spn_update(net, batch)
    assert grown.rows == 60_500 and net.rows == 60_000


def test_dependent_columns_make_sum_nodes():
    import numpy as np
    import pandas as pd

    rng = np.random.default_rng(0)
    x = rng.normal(size=4000)
    node = spn.learn(pd.DataFrame({"x": x, "y": 2 * x + rng.normal(size=4000) * 0.1}), 500)
    assert node["kind"] == "sum" and any(n["kind"] == "bins" for n in spn._walk(node))


def test_numeric_keys_keep_their_values(spark, sf01):
    """100 suppliers are no histogram: their counts are the sample's own."""
    t, df = TEMPLATES["T03"], view(spark, sf01, "lineitem")
    s = t.project(df, "row_key")
    net = spn.fit_spn(s, ["l_suppkey", "x", "y"], 60_000, keys=t.keys)
    assert next(n for n in spn._walk(net.root) if n.get("column") == "l_suppkey")["kind"] == "values"
    q = [AqpQuery("T03", af, None, None, qid=k) for k, af in enumerate(("count", "sum"))]
    got = relative_error(answers(df, t, q), spn.spn_answer(net, df.select("l_suppkey").distinct(), t, q), ["l_suppkey", "qid"])
    worst = {r["qid"]: r["w"] for r in got.groupBy("qid").agg(F.max("rel_err").alias("w")).collect()}
    assert worst[0] < 1e-9 and worst[1] < 0.2


def test_all_queries_in_one_pass_equal_one_by_one(spark, sf01):
    t, df = TEMPLATES["T05"], view(spark, sf01, "orders")
    afs = ("count", "count_of", "sum", "avg", "variance", "stddev", "var_samp", "stddev_samp")
    qs = [AqpQuery("T05", af, lo, hi, eq, of=of, lo_open=lo == 300.0, qid=100 * i + 10 * j + k) for i, (lo, hi, eq) in enumerate(((300.0, 900.0, {}), (None, None, {"o_orderstatus": "F"}), (9e6, 9.1e6, {}))) for j, of in enumerate(("y", "x")) for k, af in enumerate(afs)]
    got = {(r["o_orderpriority"], r["qid"]): r["estimate"] for r in answers(df, t, qs).collect()}
    want = {(r["o_orderpriority"], r["qid"]): r["estimate"] for q in qs for r in exact_answer(df, t, q).collect()}
    assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k], rel=1e-12) for k in want)


def test_asof_over_long_histories(spark, monkeypatch):
    import numpy as np

    from mixaqp.operators import relops as R

    rng = np.random.default_rng(6)
    since, at = np.sort(rng.random(3000) * 100), rng.random(2000) * 110 - 5
    left = spark.createDataFrame([(k, float(v)) for k, v in enumerate(at)], "k long, at double")
    right = spark.createDataFrame([(float(v), j) for j, v in enumerate(since)], "since double, version long")
    monkeypatch.setattr(R, "SHORT_HISTORY", 100)
    got = {r["k"]: r["version"] for r in R.asof(left, right, "at", "since", ["version"]).collect()}
    assert got == {k: (int(np.searchsorted(since, v, side="right")) - 1 if v >= since[0] else None) for k, v in enumerate(at)}


def test_kernel_tree_engine(spark, sf01):
    t, df = TEMPLATES["T11"], view(spark, sf01, "conversations")
    q = AqpQuery("T11", "avg", 0.0, 3.0)
    rows = df.count()
    s = reservoir_sample(t.project(df, "row_key"), rows)
    e = relative_error(exact_answer(df, t, q), kde_tree.kde_tree_answer(s, t, [q], rows, rows), ["role"])
    assert e.agg(F.max("rel_err")).first()[0] < 0.15
    many = spark.range(1000).select(F.col("id").alias("g"), F.lit(1.0).alias("x"), F.lit(1.0).alias("y"))
    assert kde_tree.kde_tree_answer(many, QueryTemplate("m", "m", "x", "y", ("g",)), [q], 1000, 1000).count() == 1000


def test_measures(spark):
    e = spark.createDataFrame([("a", 10.0), ("b", 0.0), ("c", 4.0)], "g string, estimate double")
    a = spark.createDataFrame([("a", 11.0), ("b", 5.0), ("d", 1.0)], "g string, estimate double")
    got = {r["g"]: r["rel_err"] for r in relative_error(e, a, ["g"]).collect()}
    assert got == {"a": pytest.approx(0.1), "b": None, "c": 1.0, "d": None}
    errs = spark.createDataFrame([(0, "sum", 0.2), (0, "sum", 0.4), (1, "sum", 0.1), (2, "avg", 0.5)], "qid int, af string, rel_err double")
    s = {r["af"]: r["mean_error"] for r in error_summary(errs).collect()}
    assert s == {"sum": pytest.approx(0.2), "avg": pytest.approx(0.5), None: pytest.approx(0.3)}
    assert worst_groups(errs, 1).first()["rel_err"] == 0.5 and worst_groups(errs, 1, per_query=True).count() == 3
    times = spark.createDataFrame([(1, 8.0), (4, 2.0)], "workers int, seconds double")
    assert {r["workers"]: r["speedup"] for r in speedup(times).collect()} == {1: 1.0, 4: 4.0}
    costs = spark.createDataFrame([("l", "b", 2.0), ("s", "b", 6.0)], "engine string, measure string, value double")
    assert {r["engine"]: r["ratio"] for r in ratios(costs, "l").collect()} == {"l": 1.0, "s": 3.0}


def test_workloads(spark):
    qs = random_queries(["T01", "T05"])
    assert len(qs) == 30 and all(sum(q.af == f for q in qs) == 10 for f in ("count", "sum", "avg"))
    assert all(q.lo < q.hi for q in qs) and qs == random_queries(["T01", "T05"])
    assert as_table(spark, qs).count() == 30 and len(simple_queries()) == 9


def test_reservoir_merge_is_uniform(spark):
    df = spark.range(0, 4000, 1, 7).withColumn("g", (F.col("id") % 4).cast("string"))
    got = reservoir_merge(df, 1000)
    n = {r["g"]: r["count"] for r in got.groupBy("g").count().collect()}
    assert sum(n.values()) == 1000 and sum((v - 250) ** 2 / 250 for v in n.values()) < 16
    assert got.select("id").distinct().count() == 1000


def test_large_bottom_k_takes_the_threshold_path(spark, monkeypatch):
    from mixaqp.operators import sampling as S

    df = spark.range(5000).withColumn("row_key", F.col("id").cast("string"))
    for n in (1, 60, 600, 3000):
        least = {r["id"] for r in df.withColumn("k", S.sample_key()).orderBy("k").limit(n).collect()}
        for top in (100_000, 0):
            monkeypatch.setattr(S, "TOP", top)
            got = S.reservoir_sample(df, n).collect()
            assert {r["id"] for r in got} == least and len(got) == n
    assert S.reservoir_sample(df, 6000).count() == 5000
    # a third of the rows share one key: the threshold widens until it holds enough
    hot = df.withColumn("row_key", F.when(F.col("id") % 3 == 0, "hot").otherwise(F.col("row_key")))
    assert all(S.reservoir_sample(hot, n).count() == n for n in (10, 500, 2000))


def test_keys_without_any_value(spark):
    """An attribute that is null throughout has no vectors; its rows stay."""
    rows = [(None, float(k), 1.0, str(k)) for k in range(20)]
    df = spark.createDataFrame(rows, "g string, x double, y double, row_key string")
    m = fit_models(df, QueryTemplate("nul", "nul", "x", "y", ("g",)), TrainConfig(sample=20, encoder="onehot", ft="exact", net=NetConfig(epochs=1)))
    assert answer(m, AqpQuery("nul", "count")).first()["estimate"] == pytest.approx(20)


def test_small_sample_scans_its_table_once(spark, sf01):
    from mixaqp.operators import sampling as S

    t = TEMPLATES["T01"]
    df = t.project(view(spark, sf01, "lineitem"), "row_key")
    got = S.reservoir_sample(df, 500)
    assert "parquet" not in got._jdf.queryExecution().optimizedPlan().toString().lower()
    least = {r["row_key"] for r in df.withColumn("sample_key", S.sample_key()).orderBy("sample_key").limit(500).collect()}
    assert {r["row_key"] for r in got.collect()} == least


def test_instants_as_keys_follow_the_sessions_clock(spark):
    zone = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", "America/New_York")
    try:
        df = spark.range(60).selectExpr("timestamp'2024-01-01 05:00:00' + make_interval(0, 0, 0, 0, int(id % 2)) AS g", "double(id) AS x", "1.0D AS y", "string(id) AS row_key")
        m = fit_models(df, QueryTemplate("z", "z", "x", "y", ("g",)), TrainConfig(sample=60, ft="exact", net=NetConfig(epochs=1)))
        for p in (None, 2):
            got = answer(m, AqpQuery("z", "count", equals={"g": pd.Timestamp("2024-01-01 06:00:00")}), parallelism=p)
            assert [r["g"] for r in got.selectExpr("string(g) AS g").collect()] == ["2024-01-01 06:00:00"]
    finally:
        spark.conf.set("spark.sql.session.timeZone", zone)
