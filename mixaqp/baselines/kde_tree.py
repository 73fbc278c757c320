"""The predecessor's design: for each group value a kernel density of x and boosted
regression trees of y on x. One model per group, which is its cost: time grows with the
groups, which tasks share out."""
from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..models.quadrature import nodes
from ..plans.engine import AqpQuery
from ..plans.template import QueryTemplate

GRID, TREES, RATE = 256, 40, 0.2


def kernel_density(x: np.ndarray, grid: int = GRID) -> tuple[np.ndarray, np.ndarray]:
    """Grid and density of a binned Gaussian kernel with Silverman's width, mass 1 on the grid."""
    lo, hi = float(x.min()), float(x.max())
    if hi <= lo:
        lo, hi = lo - 0.5, hi + 0.5
    h = max(1.06 * x.std() * len(x) ** -0.2, (hi - lo) / grid)
    at = np.linspace(lo, hi, grid)
    n, _ = np.histogram(x, bins=grid, range=(lo, hi))
    z = (at[:, None] - (at + (hi - lo) / grid / 2)[None, :]) / h
    d = np.exp(-0.5 * z * z) @ n
    # mass that a kernel puts beyond an end comes back in
    d = d / np.maximum(np.exp(-0.5 * z * z).sum(1), 1e-12)
    _, w = nodes(lo, hi, grid)
    return at, d / max(1e-300, (d * w).sum())


def split_once(x: np.ndarray, r: np.ndarray) -> tuple[float, float, float]:
    """Best threshold and the means beside it; x sorted."""
    c, n = np.cumsum(r), np.arange(1, len(r) + 1)
    left = c[:-1] ** 2 / n[:-1]
    right = (c[-1] - c[:-1]) ** 2 / (n[-1] - n[:-1])
    gain = np.where(x[1:] > x[:-1], left + right, -np.inf)
    if not len(gain) or not np.isfinite(gain.max()):
        return float(x[-1]), float(r.mean()), float(r.mean())
    k = int(gain.argmax())
    return float((x[k] + x[k + 1]) / 2), float(c[k] / (k + 1)), float((c[-1] - c[k]) / (n[-1] - k - 1))


def boosted(x: np.ndarray, y: np.ndarray, at: np.ndarray, trees: int = TREES, rate: float = RATE) -> np.ndarray:
    """Predictions at ``at`` of boosted depth-2 trees: a split, then one on either side."""
    o = np.argsort(x, kind="stable")
    x, y = x[o], y[o]
    fit, out = np.full(len(y), y.mean()), np.full(len(at), y.mean())
    for _ in range(trees):
        r = y - fit
        cut, _, _ = split_once(x, r)
        for side, side_at in ((x <= cut, at <= cut), (x > cut, at > cut)):
            if side.any():
                c, a, b = split_once(x[side], r[side])
                fit[side] += rate * np.where(x[side] <= c, a, b)
                out[side_at] += rate * np.where(at[side_at] <= c, a, b)
    return out


def kde_tree_answer(sample: DataFrame, t: QueryTemplate, queries: list[AqpQuery], rows: int, sampled: int) -> DataFrame:
    """(group..., qid, estimate); each group's models are built in its own task."""
    group = list(t.group)
    scale = rows / max(1, sampled)
    half = t.step / 2 if t.x_kind == "discrete" else 0.0

    def fit(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["x", "y"])
        both = frame.dropna(subset=["x", "y"])
        x = frame["x"].dropna().to_numpy(float)
        out = []
        if len(x) and len(both):
            grid, density = kernel_density(x)
            curve = boosted(both["x"].to_numpy(float), both["y"].to_numpy(float), grid)
            for q in queries:
                lo, hi = grid[0] if q.lo is None else max(grid[0], q.lo - half), grid[-1] if q.hi is None else min(grid[-1], q.hi + half)
                p, w = nodes(lo, hi)
                d = np.interp(p, grid, density) * w if len(p) else np.zeros(0)
                mass, first = d.sum(), (d * np.interp(p, grid, curve)).sum() if len(p) else 0.0
                cnt = len(frame) * scale * mass
                est = {"count": cnt, "sum": len(frame) * scale * first, "avg": first / mass if mass > 1e-12 else np.nan}[q.af]
                out.append((*[frame[c].iloc[0] for c in group], q.qid, float(est)))
        return pd.DataFrame(out, columns=[*group, "qid", "estimate"])

    types = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in sample.select(*group).schema)
    keyed = sample if group else sample.withColumn("one", F.lit(1))
    return keyed.groupBy(*(group or ["one"])).applyInPandas(fit, f"{types}{', ' if group else ''}qid int, estimate double")
