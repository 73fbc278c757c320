"""From a view to a model set: sample, frequency table, vectors and two networks.

Mode A trains each network in one executor task on the bounded sample, density and
regression (and all configurations of a grid) in parallel. Mode B is for samples
beyond one task (``TrainConfig.one_task`` rows): rounds of local descent on the sample's
partitions, averaged.
"""
from __future__ import annotations

from dataclasses import dataclass, field, replace
from multiprocessing.pool import ThreadPool

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.encoders import bins_width, dictionary, encode, value_pairs
from ..operators.frequency import COUNTS, LEAST_SUPPORT, ft_counts
from ..operators.sampling import SEED, reservoir_sample
from ..plans.template import QueryTemplate, resolve
from ..sources.lineage import cut_lineage
from .axis import Axis, fit_axis, spread_values
from .mdn import MixtureNetwork, NetConfig
from .skipgram import SIZE, fit_skipgram, fit_word2vec, fits_one_task, with_attr

BINS = 10
KEYS_A_TASK, LEAST_A_TASK = 4096, 512
ONE_TASK = 500_000  # sampled rows that one task trains on
PART = 100_000  # rows of a partition beyond
GRID = ((5, 10, 15, 20), (15, 20, 25, 30, 35))  # components and vector sizes
ROLES = ("density", "regression")


@dataclass(frozen=True)
class TrainConfig:
    sample: int = 50_000
    encoder: str = "skipgram"  # skipgram, word2vec, onehot, binary, ordinal or dummy
    size: int = SIZE
    ft: str = "sample"  # sample, exact or auto
    net: NetConfig = field(default_factory=NetConfig)
    seed: int = SEED
    one_task: int = ONE_TASK


@dataclass
class ModelSet:
    """All that answers a template's queries; frames are materialised and small."""

    name: str
    template: QueryTemplate
    cfg: TrainConfig
    rows: int
    sampled: int
    ft: DataFrame
    vectors: DataFrame
    density: MixtureNetwork
    regression: MixtureNetwork
    x_min: float
    x_max: float
    axis: Axis
    ft_kind: str = "sample"
    version: int = 0
    coded: DataFrame | None = None  # the frequency table with its vectors, made on first use
    few: pa.Table | None = None  # the same in memory, of at most KEYS_A_TASK keys

    def features(self) -> DataFrame:
        if self.coded is None:
            # few keys need few tasks, but some for every core; many are spread by the join that encodes them
            n = self.ft.count()
            tasks = max(1, -(-n // KEYS_A_TASK), min(self.ft.sparkSession.sparkContext.defaultParallelism, n // LEAST_A_TASK))
            coded = encode(self.ft, self.template.keys, self.vectors)
            self.coded = cut_lineage(coded.repartition(tasks, *self.template.keys) if tasks > 1 else coded.coalesce(1))
        return self.coded

    def near(self) -> pa.Table | None:
        """The coded table in memory beside the networks; None where it has many keys."""
        if self.few is None and self.features().limit(KEYS_A_TASK + 1).count() <= KEYS_A_TASK:
            self.few = self.coded.toArrow()  # at most KEYS_A_TASK rows
        return self.few

    def model_bytes(self) -> int:
        """Networks, axis and vectors; the frequency table is reported apart."""
        n = self.vectors.agg(F.sum(F.size("vec"))).first()[0] if self.template.keys else 0
        return self.density.bytes() + self.regression.bytes() + self.axis.bytes() + 4 * int(n or 0)

    def ft_bytes(self) -> int:
        return self.ft.count() * 8 * (len(self.template.keys) + len(COUNTS))


def fit_vectors(sample: DataFrame, template: QueryTemplate, cfg: TrainConfig) -> DataFrame:
    """The dictionary of the key columns. Skip-gram pairs them with each other and with
    the bins of x and y; only the template's attributes take part."""
    keys = list(template.keys)
    if not keys:
        return sample.sparkSession.createDataFrame([], "attr string, value string, vec array<double>")
    if cfg.encoder not in ("skipgram", "word2vec"):
        return dictionary(sample, template.keys, cfg.encoder)
    ends = sample.agg(*[F.percentile_approx(c, [0.01, 0.99], 1000).alias(c) for c in ("x", "y")]).first()
    binned = sample
    for c in ("x", "y"):
        lo, hi = ends[c] if ends[c] else (0.0, 1.0)
        binned = binned.withColumn(f"{c}_bin", bins_width(sample, c, lo, max(hi, lo + 1e-9), BINS))
    pairs = cut_lineage(with_attr(value_pairs(binned, [*keys, "x_bin", "y_bin"], keys), keys))
    if cfg.encoder == "word2vec" or not fits_one_task(pairs):
        return fit_word2vec(pairs.drop("attr"), keys, cfg.size, cfg.seed)
    return fit_skipgram(pairs, cfg.size, seed=cfg.seed)


def training_rows(sample: DataFrame, template: QueryTemplate, vectors: DataFrame) -> DataFrame:
    return encode(sample.where("x IS NOT NULL"), template.keys, vectors).select("features", "x", "y", "sample_key")


def flat(features: pa.ChunkedArray) -> np.ndarray:
    """Lists of one length as a matrix."""
    return np.concatenate([c.flatten().to_numpy(zero_copy_only=False) for c in features.chunks]).reshape(len(features), -1)


def matrices(frame: pd.DataFrame, template: QueryTemplate, axis: Axis, role: str, keys: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Inputs and labels of a role, in the order of the sample key. Rows whose features come as a matrix
    (``keys``) are in that order."""
    if keys is None:
        frame = frame.sort_values("sample_key")
        keys = np.stack(frame["features"].to_numpy()).astype(float)
    x = frame["x"].to_numpy(float)
    return (keys, axis.forward(spread_values(frame, template.spread))) if role == "density" else (np.c_[keys, x], frame["y"].to_numpy(float))


def for_role(cfg: NetConfig, role: str) -> NetConfig:
    """Densities share their law between keys more readily than regressions."""
    return cfg if role == "density" else replace(cfg, decay=cfg.decay / 10)


def fit_networks(rows: DataFrame, template: QueryTemplate, axis: Axis, configs: dict[str, NetConfig]) -> pd.DataFrame:
    """(config, role, meta, data, loss) of every configuration and role, each in a task."""
    def fit(frame: pd.DataFrame) -> pd.DataFrame:
        name, role = frame["config"].iloc[0], frame["role"].iloc[0]
        x, y = matrices(frame, template, axis, role)
        net = MixtureNetwork.fit(x, y, for_role(configs[name], role))
        ok = np.isfinite(y)
        meta, data = net.to_row()
        return pd.DataFrame({"config": [name], "role": [role], "meta": [meta], "data": [data], "loss": [net.loss(x[ok], y[ok]) if ok.any() else 0.0]})

    tasks = F.explode(F.array(*[F.struct(F.lit(c).alias("config"), F.lit(r).alias("role")) for c in configs for r in ROLES]))
    dealt = rows.withColumn("task", tasks).select("features", "x", "y", "sample_key", "task.config", "task.role")
    return dealt.groupBy("config", "role").applyInPandas(fit, "config string, role string, meta string, data binary, loss double").toPandas()  # weights only


def fit_models(df: DataFrame, template: QueryTemplate, cfg: TrainConfig = TrainConfig(), name: str | None = None, drawn: tuple[DataFrame, int] | None = None) -> ModelSet:
    """A model set for ``df``, a view with the template's columns and row_key. ``drawn`` is the sample
    that the configuration asks for and the rows of ``df``, where these are known."""
    view = resolve(template, df).project(df, "row_key")
    rows = drawn[1] if drawn else view.count()
    sample = drawn[0] if drawn else cut_lineage(reservoir_sample(view, cfg.sample, cfg.seed, rows=rows))
    sampled = sample.count()
    ft_kind = cfg.ft
    if ft_kind == "auto":
        groups = sample.select(*template.group).distinct().count() if template.group else 1
        ft_kind = "exact" if sampled < groups * LEAST_SUPPORT else "sample"
    ft = cut_lineage(ft_counts(view, template.keys) if ft_kind == "exact" else ft_counts(sample, template.keys, rows / max(1, sampled)))
    vectors = cut_lineage(fit_vectors(sample, template, cfg))
    axis = fit_axis(sample, template.axis, template.spread, sampled)
    learn = training_rows(sample, template, vectors)
    nets: dict[str, MixtureNetwork] = {}
    if sampled > cfg.one_task:
        dealt = deal(learn, -(-sampled // PART))  # both roles read it
        with ThreadPool(len(ROLES)) as pool:
            nets = dict(zip(ROLES, pool.map(lambda role: fit_distributed(dealt, template, axis, role, cfg.net, parts=None), ROLES)))
    elif sampled:
        got = fit_networks(learn, template, axis, {"only": cfg.net})
        nets = {r["role"]: MixtureNetwork.from_row(r["meta"], r["data"]) for _, r in got.iterrows()}
    ends = sample.agg(F.min("x"), F.max("x")).first()
    blank = MixtureNetwork.fit(np.zeros((0, 1)), np.zeros(0), cfg.net)
    return ModelSet(name or template.name, template, cfg, rows, sampled, ft, vectors, nets.get("density", blank), nets.get("regression", blank), ends[0] if ends[0] is not None else 0.0, ends[1] if ends[1] is not None else 0.0, axis, ft_kind)


def with_exact_table(m: ModelSet, df: DataFrame, ft: DataFrame | None = None) -> ModelSet:
    """The same networks beside a frequency table that is counted on all of ``df``, or was before."""
    ft = cut_lineage(ft_counts(m.template.project(df), m.template.keys)) if ft is None else ft
    return replace(m, cfg=replace(m.cfg, ft="exact"), ft=ft, ft_kind="exact", coded=None, few=None)


def grid_search(df: DataFrame, template: QueryTemplate, components: list[int], sizes: list[int], cfg: TrainConfig = TrainConfig()) -> pd.DataFrame:
    """(size, components, role, loss, weights) over the grid, every fit a task of its own."""
    view = resolve(template, df).project(df, "row_key")
    sample = cut_lineage(reservoir_sample(view, cfg.sample, cfg.seed))
    axis = fit_axis(sample, template.axis, template.spread, sample.count())
    out = []
    for size in sizes:
        vectors = fit_vectors(sample, template, replace(cfg, size=size))
        nets = {str(m): replace(cfg.net, components=m) for m in components}
        got = fit_networks(cut_lineage(training_rows(sample, template, vectors)), template, axis, nets)
        weights = [MixtureNetwork.from_row(m, d).weights for m, d in zip(got["meta"], got["data"])]
        out.append(pd.DataFrame({"size": size, "components": got["config"].astype(int), "role": got["role"], "loss": got["loss"], "weights": weights}))
    return pd.concat(out, ignore_index=True)


def best_of_grid(df: DataFrame, template: QueryTemplate, components: tuple[int, ...] = GRID[0], sizes: tuple[int, ...] = GRID[1], cfg: TrainConfig = TrainConfig()) -> TrainConfig:
    """``cfg`` with the components and the vector size of the least summed loss of both roles on
    a sample that one task holds; ties go to the smaller."""
    got = grid_search(df, template, list(components), list(sizes), replace(cfg, sample=min(cfg.sample, cfg.one_task)))
    loss = got.groupby(["components", "size"])["loss"].sum()
    m, k = min(loss.index, key=lambda at: (loss[at], at))
    return replace(cfg, size=int(k), net=replace(cfg.net, components=int(m)))


def deal(rows: DataFrame, parts: int) -> DataFrame:
    """Training rows over partitions by the hash of their key, materialised."""
    return cut_lineage(rows.repartition(parts, F.xxhash64("sample_key")))


def fit_distributed(rows: DataFrame, template: QueryTemplate, axis: Axis, role: str, cfg: NetConfig, rounds: int = 5, parts: int | None = 4) -> MixtureNetwork:
    """Mode B: every round each partition descends for one epoch from the same weights
    and the weights are averaged by rows. What returns is a few small records a round. Without ``parts``
    the rows are dealt."""
    dealt = deal(rows, parts) if parts else rows
    first = dealt.orderBy("sample_key").limit(5000).toPandas()  # scales and first biases, bounded
    x, y = matrices(first, template, axis, role)
    cfg = for_role(cfg, role)
    net = MixtureNetwork.fit(x, y, replace(cfg, epochs=1))
    for r in range(rounds):
        sent = net

        def descend(batches):
            held = [b for b in batches if b.num_rows]
            if held:
                table = pa.Table.from_batches(held).sort_by("sample_key")
                x, y = matrices(table.drop_columns("features").to_pandas(), template, axis, role, flat(table.column("features")))
                ok = np.isfinite(y)
                xs, ys = (x[ok] - sent.x_mean) / sent.x_scale, (y[ok] - sent.y_mean) / sent.y_scale
                local = MixtureNetwork([p.copy() for p in sent.params], sent.x_mean, sent.x_scale, sent.y_mean, sent.y_scale, replace(cfg, seed=cfg.seed + r))
                local._descend(xs, ys, cfg.rate, max(2, cfg.epochs // rounds))
                meta, data = local.to_row()
                yield pa.RecordBatch.from_pydict({"meta": [meta], "data": [data], "n": [int(ok.sum())]})

        got = dealt.mapInArrow(descend, "meta string, data binary, n long").toPandas()
        nets = [MixtureNetwork.from_row(m, d) for m, d in zip(got["meta"], got["data"])]
        share = got["n"].to_numpy(float) / got["n"].sum()
        net = MixtureNetwork([sum(s * o.params[k] for s, o in zip(share, nets)) for k in range(6)], net.x_mean, net.x_scale, net.y_mean, net.y_scale, cfg)
    return net
