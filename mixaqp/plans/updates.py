"""Inserts: the frequency table always, the networks if asked, as a new version.

``ft`` refreshes the table only. ``full`` also trains copies of the networks on the
batch with the optimiser and at the rate that they were trained with; ``scaled`` does so at
that rate cut by batch over sample, a hundredth for batches of a hundredth of the sample,
which keeps what the old data taught. The old version is never changed. New rows are
encoded by the old dictionary; an unseen value has its attribute's mean vector.
"""
from __future__ import annotations

from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..models.mdn import MixtureNetwork
from ..models.training import ROLES, ModelSet, matrices, training_rows
from ..operators.frequency import update_ft
from ..operators.sampling import sample_key
from ..sources.lineage import cut_lineage

METHODS = ("ft", "full", "scaled")


def rate_of(method: str, batch: int, sample: int, base: float) -> float:
    return base if method == "full" else base * min(1.0, batch / max(1, sample))


def insert(model: ModelSet, batch: DataFrame, method: str = "ft") -> ModelSet:
    """The next version of ``model`` after ``batch``, a frame like its view. The batch counts
    exactly on top of a table that may be scaled. An empty batch changes nothing."""
    if method not in METHODS:
        raise ValueError(f"no method {method}")
    t = model.template
    view = cut_lineage(t.project(batch, "row_key").withColumn("sample_key", sample_key(model.cfg.seed)))
    n = view.count()
    if not n:
        return model
    new = replace(model, ft=cut_lineage(update_ft(model.ft, view, t.keys)), rows=model.rows + n, version=model.version + 1, coded=None, few=None)
    ends = view.agg(F.min("x"), F.max("x")).first()
    if ends[0] is not None:
        new.x_min, new.x_max = min(model.x_min, ends[0]), max(model.x_max, ends[1])
    if method != "ft":
        axis = model.axis
        nets = {"density": model.density, "regression": model.regression}
        rate = rate_of(method, n, model.sampled, model.cfg.net.rate)

        def tune(frame: pd.DataFrame) -> pd.DataFrame:
            role = frame["role"].iloc[0]
            net = nets[role].tuned(*matrices(frame, t, axis, role), rate=rate)
            meta, data = net.to_row()
            return pd.DataFrame({"role": [role], "meta": [meta], "data": [data]})

        rows = training_rows(view, t, model.vectors).withColumn("role", F.explode(F.array(*map(F.lit, ROLES))))
        got = rows.groupBy("role").applyInPandas(tune, "role string, meta string, data binary").toPandas()  # weights only
        tuned = {r["role"]: MixtureNetwork.from_row(r["meta"], r["data"]) for _, r in got.iterrows()}
        new.density, new.regression = tuned.get("density", model.density), tuned.get("regression", model.regression)
    return new


def delete(model: ModelSet, batch: DataFrame) -> ModelSet:
    """Deletes lower the frequency table; the networks have no way to unlearn."""
    view = model.template.project(batch)
    ft = cut_lineage(update_ft(model.ft, view, model.template.keys, sign=-1))
    return replace(model, ft=ft, rows=model.rows - batch.count(), version=model.version + 1, coded=None, few=None)


def unlearn(model: ModelSet, batch: DataFrame) -> ModelSet:
    raise NotImplementedError("networks cannot take rows back; use delete() for the frequency table")


def holdout_loss(model: ModelSet, batch: DataFrame) -> dict[str, float]:
    """Mean negative log-likelihood of new rows under each network, and what drift raises."""
    t, axis = model.template, model.axis
    view = t.project(batch, "row_key").withColumn("sample_key", sample_key(model.cfg.seed))
    nets = {"density": model.density, "regression": model.regression}

    def measure(frame: pd.DataFrame) -> pd.DataFrame:
        role = frame["role"].iloc[0]
        x, y = matrices(frame, t, axis, role)
        ok = np.isfinite(y)
        return pd.DataFrame({"role": [role], "loss": [nets[role].loss(x[ok], y[ok]) * int(ok.sum())], "n": [int(ok.sum())]})

    rows = training_rows(view, t, model.vectors).withColumn("part", F.pmod(F.xxhash64("sample_key"), F.lit(16)))
    rows = rows.withColumn("role", F.explode(F.array(*map(F.lit, ROLES))))
    got = rows.groupBy("role", "part").applyInPandas(measure, "role string, loss double, n long").groupBy("role").agg((F.sum("loss") / F.sum("n")).alias("loss")).collect()
    return {r["role"]: r["loss"] for r in got}


def drift_flag(model: ModelSet, batch: DataFrame, usual: dict[str, float], rise: float = 0.25) -> dict[str, bool]:
    """Which network's held-out loss on a batch is over ``rise`` above the usual: a flag only."""
    got = holdout_loss(model, batch)
    return {role: loss > usual[role] + rise for role, loss in got.items()}
