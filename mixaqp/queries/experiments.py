"""The experiments, re-expressed on the given tables: who wins, and how each measure moves.

Each returns one tidy table of measured values, over the workloads and ladders of the
survey.
"""
from __future__ import annotations

import statistics
import time
from multiprocessing.pool import ThreadPool

from pyspark.sql import functions as F

from ..baselines import spn
from ..baselines.exact import answers, groups_of
from ..measures import errors as M
from ..measures import wide as W
from ..measures.workloads import by_template, random_queries, simple_queries
from ..models.training import TrainConfig, grid_search
from ..operators import sampling as S
from ..plans.engine import AqpQuery, answer
from ..plans.template import TEMPLATES
from ..sources.lineage import cut_lineage, stored
from ..sources.tables import view
from .base import query
from .models import CFG, NET, model, source, spn_of, track

ROW = "engine string, template string, af string, mean_error double, seconds double, bytes bigint"
AT_ONCE = 4  # trainings
_HELD: dict = {}
TIMED = 5  # runs of a single query, after one that warms up


def by_groups(t, queries: list[AqpQuery]) -> list[list[AqpQuery]]:
    """Queries that share their groups."""
    out: dict[tuple, list[AqpQuery]] = {}
    for q in queries:
        out.setdefault(tuple(groups_of(t, q)), []).append(q)
    return list(out.values())


def response(ask, q: AqpQuery) -> float:
    """Median seconds until the answer of one query is here, warm."""
    seconds = []
    for _ in range(TIMED + 1):
        t0 = time.perf_counter()
        ask([q]).toArrow()  # an answer's rows, one a group
        seconds.append(time.perf_counter() - t0)
    return statistics.median(seconds[1:])


def once(spark, make, *key):
    """What ``make`` gives, made once a session."""
    key = (spark.sparkContext.applicationId, make.__name__, *key)
    if key not in _HELD:
        _HELD[key] = make()
    return _HELD[key]


def rows_of(spark, sf_dir, tid: str) -> int:
    def rows():
        return source(spark, sf_dir, tid)[1].count()

    return once(spark, rows, sf_dir, tid)


def drawn_of(spark, sf_dir, tid: str, sample: int):
    """The sample that the engines of a template learn from."""
    def drawn():
        t, df = source(spark, sf_dir, tid)
        rows = rows_of(spark, sf_dir, tid)
        return cut_lineage(S.reservoir_sample(t.project(df, "row_key"), min(sample, rows), rows=rows))

    return once(spark, drawn, sf_dir, tid, sample)


def truths(spark, sf_dir, tid: str, queries: list[AqpQuery]):
    """(groups, queries of the same groups, their exact answers), for all samples and engines."""
    def truth():
        t, df = source(spark, sf_dir, tid)
        batches = by_groups(t, queries)
        return cut_lineage(df.select(*t.group).distinct()), batches, [cut_lineage(answers(df, t, b)) for b in batches]

    return once(spark, truth, sf_dir, tid, repr(queries))


def stored_groups(spark, sf_dir, tid: str):
    """The groups of a template that has met its samples."""
    return held(spark, "ft", sf_dir, tid).select(*source(spark, sf_dir, tid)[0].group)


def held(spark, make: str, *key):
    """What ``once`` holds of ``make``, or None."""
    return _HELD.get((spark.sparkContext.applicationId, make, *key))


def meet_ahead(spark, sf_dir, asked: dict[str, tuple[list[AqpQuery], list[int]]]) -> None:
    """{template: (queries, samples)} of one view: the samples are drawn in one scan, and the exact answers,
    the samples' and the exact frequency tables made in one pass a template; ``compare`` finds them."""
    app, of = spark.sparkContext.applicationId, {tid: source(spark, sf_dir, tid)[0] for tid in asked}
    df = source(spark, sf_dir, next(iter(asked)))[1]
    rows = rows_of(spark, sf_dir, next(iter(asked)))
    columns = list(dict.fromkeys(c for t in of.values() for c in t.columns))
    drawn = S.nested_samples(df.select(*columns, "row_key"), [min(n, rows) for _, ns in asked.values() for n in ns], rows)
    for tid, (queries, ns) in asked.items():
        t = of[tid]
        _HELD[app, "rows", sf_dir, tid] = rows
        for n in ns:
            _HELD[app, "drawn", sf_dir, tid, n] = t.project(drawn[min(n, rows)], "sample_key")
        if W.fits(t, queries):
            sources = [(t.project(df), 1.0), *[(_HELD[app, "drawn", sf_dir, tid, n], rows / max(1, min(n, rows))) for n in ns]]
            wide = stored(W.answers_by_group(sources, t, queries))
            _HELD[app, "wide", sf_dir, tid, repr(queries)] = wide, {n: k + 1 for k, n in enumerate(ns)}
            _HELD[app, "ft", sf_dir, tid] = stored(W.exact_table(wide, t))


def of_engine(name: str, sample: int, cfg: TrainConfig) -> TrainConfig:
    return TrainConfig(sample=sample, encoder=cfg.encoder, size=cfg.size, ft="exact" if name == "light+ft" else "sample", net=cfg.net)


def learn_ahead(spark, sf_dir, jobs: list[tuple]) -> None:
    """The engines of (template, engine, sample, configuration), several at a time, so that no
    answer is timed beside a training; ``compare`` finds them made."""
    def learn(job):
        tid, name, sample, cfg = job
        try:
            if name.startswith("spn"):
                spn_of(spark, sf_dir, tid, name == "spn-universal", sample, (drawn_of(spark, sf_dir, tid, sample), rows_of(spark, sf_dir, tid)))
            else:
                model(spark, sf_dir, tid, of_engine(name, sample, cfg), (drawn_of(spark, sf_dir, tid, sample), rows_of(spark, sf_dir, tid)))
        except MemoryError:  # ``compare`` meets it again
            pass

    for tid, sample in dict.fromkeys((tid, sample) for tid, _, sample, _ in jobs):
        drawn_of(spark, sf_dir, tid, sample)
    with ThreadPool(AT_ONCE) as pool:
        pool.map(learn, jobs, chunksize=1)


def compare(spark, sf_dir, tid: str, queries: list[AqpQuery], engines: tuple[str, ...], sample: int, cfg: TrainConfig = CFG) -> list[tuple]:
    """(engine, template, af, mean error, seconds a query, bytes) on one template. All queries of
    the same groups are answered in one pass; the time is a single query's."""
    t = source(spark, sf_dir, tid)[0]
    rows = rows_of(spark, sf_dir, tid)
    n = min(sample, rows)
    drawn = drawn_of(spark, sf_dir, tid, sample)
    met = held(spark, "wide", sf_dir, tid, repr(queries))
    groups, batches, exact = (stored_groups(spark, sf_dir, tid), [], []) if met else truths(spark, sf_dir, tid, queries)
    af = F.create_map(*[x for q in queries for x in (F.lit(q.qid), F.lit(q.af))])
    asks, sizes, nets = {}, {}, {}
    for name in engines:
        if name.startswith("light"):
            m = nets["light"] = model(spark, sf_dir, tid, of_engine(name, sample, cfg), (drawn, rows), held(spark, "ft", sf_dir, tid))
            sizes[name] = m.model_bytes()
            asks[name] = lambda qs, m=m: answer(m, qs)
        elif name.startswith("spn"):
            net = nets[name] = spn_of(spark, sf_dir, tid, name == "spn-universal", sample, (drawn, rows))
            sizes[name] = net.bytes()
            asks[name] = lambda qs, net=net: spn.spn_answer(net, groups, t, qs)
        else:
            sizes[name] = n * 8 * (len(t.keys) + 2)
            asks[name] = lambda qs: answers(drawn, t, qs, rows / max(1, n), project=False)

    def mean_errors(name: str) -> list:
        errors = None
        for batch, truth in zip(batches, exact):
            e = M.relative_error(truth, asks[name](batch), [*groups_of(t, batch[0]), "qid"]).groupBy("qid").agg(F.avg("rel_err").alias("e"))
            errors = e if errors is None else errors.unionByName(e)
        return errors.where("e IS NOT NULL").groupBy(af[F.col("qid")].alias("af")).agg(F.avg("e").alias("e")).orderBy("af").collect()

    if met:
        wide, places = met
        by = {"light": "some", "light+ft": "all", "sample": "est"}
        found_by = W.mean_errors(wide, source(spark, sf_dir, tid)[0], queries, places[sample], {e: by.get(e, "spn") for e in engines}, nets.get("light"), nets.get("spn-compact"))
        found = [found_by[e] for e in engines]
    else:
        with ThreadPool(AT_ONCE) as pool:
            found = pool.map(mean_errors, engines)
    out = []
    for name, means in zip(engines, found):  # one at a time, with nothing beside
        seconds = response(asks[name], queries[0])
        out += [(name, tid, *r, seconds, int(sizes[name])) for r in means]
    return out


def w1() -> dict[str, list[AqpQuery]]:
    """W1: 30 queries, ten a function, over five templates in turn."""
    return by_template(random_queries(["T01", "T02", "T03", "T04", "T05"], 30))


@query("exp_x1_universal")
def x1(spark, sf_dir):
    """Light engine, universal product network and sampling on W1: error, response time, space."""
    rows = []
    for tid, queries in w1().items():
        rows += compare(spark, sf_dir, tid, queries, ("light", "spn-universal", "sample"), 10_000)
    return spark.createDataFrame(rows, ROW)


DEPENDENT = ["T04", "T08", "T14"]  # templates whose columns depend on each other


@query("exp_x1_dependent")
def x1_dependent(spark, sf_dir):
    """X1 and X2 where columns depend on each other: 30 queries over three templates."""
    rows = []
    for tid, queries in by_template(random_queries(DEPENDENT, 30)).items():
        rows += compare(spark, sf_dir, tid, queries, ("light", "light+ft", "spn-universal", "spn-compact", "sample"), 10_000)
    return spark.createDataFrame(rows, ROW)


@query("exp_x2_compact")
def x2(spark, sf_dir):
    """The product network on the template's columns only, on W1."""
    rows = []
    for tid, queries in w1().items():
        rows += compare(spark, sf_dir, tid, queries, ("light", "spn-compact"), 10_000)
    return spark.createDataFrame(rows, ROW)


@query("exp_x3_simple")
def x3(spark, sf_dir):
    """W3: nine queries on each template of events, also without groups and with an equality,
    with a tenth and a half of the rows as the sample."""
    rows = []
    total = view(spark, sf_dir, "events").count()
    learn_ahead(spark, sf_dir, [(t, e, int(total * share), CFG) for share in (0.5, 0.1) for t in ("T06", "T07") for e in ("light", "spn-compact")])
    for share in (0.1, 0.5):
        for t in ("T06", "T07"):
            got = compare(spark, sf_dir, t, simple_queries(t), ("light", "spn-compact", "sample"), int(total * share))
            rows += [(e, f"{tid} {share}", *rest) for e, tid, *rest in got]
    return spark.createDataFrame(rows, ROW)


@query("exp_x4_encoders")
def x4(spark, sf_dir):
    """Encodings of the keys on W1, on the correlated categories of W4, and on a template with
    natural dependence; 30 queries each."""
    rows = []
    asked = w1() | by_template(random_queries(["W4"], 30)) | by_template(random_queries(["T11"], 30))
    kinds = ("skipgram", "onehot", "binary", "ordinal")
    learn_ahead(spark, sf_dir, [(tid, "light", 10_000, TrainConfig(encoder=kind, net=NET)) for tid in asked for kind in kinds])
    for tid, queries in asked.items():
        for kind in kinds:
            try:
                got = compare(spark, sf_dir, tid, queries, ("light",), 10_000, TrainConfig(encoder=kind, net=NET))
            except MemoryError:  # one-hot refuses a vocabulary: a result of its own, without an error
                got = [("light", tid, "refused", None, None, None)]
            rows += [(kind, *rest) for _, *rest in got]
    return spark.createDataFrame(rows, ROW.replace("engine", "encoder"))


LADDERS = {"T02": (0.025, 0.1, 0.3), "T03": (1 / 12, 0.25, 0.5), "T17": (0.025, 0.1, 0.3)}  # shares of the rows


@query("exp_x5_cardinality")
def x5(spark, sf_dir):
    """W2, many groups: sampled and exact frequency tables, the product network and sampling
    by sample size; 30 queries on each template."""
    rows = []
    total = view(spark, sf_dir, "lineitem").count()
    asked = {t: random_queries([t], 30) for t in LADDERS}
    meet_ahead(spark, sf_dir, {t: (asked[t], [int(total * share) for share in shares]) for t, shares in LADDERS.items()})
    learn_ahead(spark, sf_dir, [(t, e, int(total * share), CFG) for t, shares in LADDERS.items() for share in reversed(shares) for e in ("light", "spn-compact")])
    for t, shares in LADDERS.items():
        for share in shares:
            got = compare(spark, sf_dir, t, asked[t], ("light", "light+ft", "spn-compact", "sample"), int(total * share))
            rows += [(e, f"{tid} {round(share, 3)}", *rest) for e, tid, *rest in got]
    return spark.createDataFrame(rows, ROW)


@query("exp_x6_updates")
def x6(spark, sf_dir):
    """Error after each of 19 insert batches by method, on drifting inserts."""
    return track(spark, sf_dir, drift=True)


@query("exp_x7_parallel")
def x7(spark, sf_dir):
    """Seconds of ten queries over many groups by workers, and speed-up; 32 points."""
    m = model(spark, sf_dir, "T02", TrainConfig(sample=20_000, ft="exact", net=NET))
    queries = [AqpQuery("T02", "sum", 100.0 + 50 * k, 1500.0, qid=k) for k in range(10)]
    how = {"points": 32, "rule": "gauss_legendre"}
    answer(m, queries[:1], parallelism=4, **how).count()  # all workers started
    rows = []
    for p in (1, 2, 4):
        t0 = time.perf_counter()
        answer(m, queries, parallelism=p, **how).agg(F.sum("estimate")).first()
        rows.append((p, time.perf_counter() - t0))
    return M.speedup(spark.createDataFrame(rows, "workers int, seconds double"))


@query("exp_x8_hyper_parameters")
def x8(spark, sf_dir):
    """Loss over components and vector sizes."""
    t = TEMPLATES["T01"]
    got = grid_search(view(spark, sf_dir, t.view), t, [5, 10, 15, 20], [15, 20, 25, 30, 35], CFG)
    return spark.createDataFrame(got)


@query("exp_update_times")
def update_times(spark, sf_dir):
    """Seconds to take one batch of up to 50,000 rows: frequency table only, and with either rate of tuning."""
    from ..plans import updates as U
    from .models import base_model, split

    base, batch = base_model(spark, sf_dir), cut_lineage(S.reservoir_sample(split(spark, sf_dir)[1], 50_000).drop("sample_key"))
    n, rows = batch.count(), []
    for m in ("ft", "full", "scaled"):
        t0 = time.perf_counter()
        U.insert(base, batch, m)
        rows.append((m, n, time.perf_counter() - t0))
    return spark.createDataFrame(rows, "method string, batch_rows bigint, seconds double")


@query("exp_light_bytes")
def light_bytes(spark, sf_dir):
    """Space of the engines on one template, and ratios to the light engine."""
    m = model(spark, sf_dir, "T01")
    costs = [("light", "bytes", float(m.model_bytes())), ("light+table", "bytes", float(m.model_bytes() + m.ft_bytes()))]
    costs += [(f"spn-{k}", "bytes", float(spn_of(spark, sf_dir, "T01", k == "universal").bytes())) for k in ("universal", "compact")]
    costs.append(("sample", "bytes", float(min(m.sampled, CFG.sample) * 8 * 3)))
    return M.ratios(spark.createDataFrame(costs, "engine string, measure string, value double"), "light")
