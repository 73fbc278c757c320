"""The axis on which the density of x is learnt.

``linear`` leaves x alone, ``log`` takes log1p, ``rank`` maps x through its sample
quantiles to normal scores, which makes any marginal law easy for a Gaussian mixture:
the network then learns only how groups differ. Integrals run over the axis, with the
regression taken at the x of each point. A discrete x is spread evenly over its step by
the row's hash, so that its law has a density.
"""
from __future__ import annotations

from statistics import NormalDist

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KNOTS = 129
KINDS = ("linear", "log", "rank")


class Axis:
    def __init__(self, kind: str = "linear", x: list[float] | None = None, t: list[float] | None = None):
        if kind not in KINDS:
            raise ValueError(f"no axis {kind}")
        self.kind = kind if kind != "rank" or (x is not None and len(x) > 1) else "linear"
        self.x, self.t = np.asarray(x if x is not None else [], float), np.asarray(t if t is not None else [], float)

    def forward(self, x: np.ndarray) -> np.ndarray:
        if self.kind == "log":
            return np.log1p(np.maximum(x, 0))
        return _beyond(x, self.x, self.t) if self.kind == "rank" else np.asarray(x, float)

    def inverse(self, t: np.ndarray) -> np.ndarray:
        if self.kind == "log":
            return np.expm1(t)
        return _beyond(t, self.t, self.x) if self.kind == "rank" else np.asarray(t, float)

    def bytes(self) -> int:
        return 4 * (self.x.size + self.t.size)

    def to_json(self) -> dict:
        return {"kind": self.kind, "x": self.x.tolist(), "t": self.t.tolist()}


def _beyond(v: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Piecewise linear from a to b, with the end slopes kept outside."""
    v = np.asarray(v, float)
    out = np.interp(v, a, b)
    first, last = (b[1] - b[0]) / (a[1] - a[0]), (b[-1] - b[-2]) / (a[-1] - a[-2])
    out = np.where(v < a[0], b[0] + (v - a[0]) * first, out)
    return np.where(v > a[-1], b[-1] + (v - a[-1]) * last, out)


def spread(step: float) -> Column:
    """x moved evenly within its step by the sample key's hash."""
    return F.col("x") + (F.conv(F.substring("sample_key", 1, 8), 16, 10).cast("double") / float(1 << 32) - 0.5) * step


def spread_values(frame: pd.DataFrame, step: float) -> np.ndarray:
    u = np.array([int(k[:8], 16) for k in frame["sample_key"]], dtype=float) / (1 << 32)
    return frame["x"].to_numpy(float) + (u - 0.5) * step


def fit_axis(sample: DataFrame, kind: str, step: float, rows: int, knots: int = KNOTS) -> Axis:
    """``step`` is 0 for a continuous x. Quantiles come from one sketch aggregate."""
    if kind != "rank":
        return Axis(kind)
    shares = [k / (knots - 1) for k in range(knots)]
    got = sample.where("x IS NOT NULL").agg(F.percentile_approx(spread(step), shares, 10_000).alias("q")).first()["q"]
    if not got or got[-1] <= got[0]:
        return Axis("linear")
    x = np.asarray(got, float)
    x, first = np.unique(x, return_index=True)
    last = np.r_[first[1:], knots] - 1
    # an atom holds several quantiles: its score is their middle
    p = np.clip((np.asarray(shares)[first] + np.asarray(shares)[last]) / 2, 0.5 / max(2, rows), 1 - 0.5 / max(2, rows))
    p[0], p[-1] = 0.5 / max(2, rows), 1 - 0.5 / max(2, rows)
    return Axis("rank", x, [NormalDist().inv_cdf(float(v)) for v in p])
