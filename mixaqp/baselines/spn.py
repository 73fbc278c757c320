"""A relational sum-product network, universal (all columns) or compact (a template's).

Learnt on a bounded sample in one task. Columns that hardly depend on each other split
into a product; else rows split by 2-means into a sum; small row sets and single
columns end in leaves: value frequencies (of columns that group or are fixed, and of those with
up to ``BINS`` values), or equal-width histograms with bin means. A
conjunctive query is answered bottom-up with the probability of the predicates and
the expectation of y under them, for all group keys at once.
"""
from __future__ import annotations

import base64
import json
import zlib
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.engine import AqpQuery
from ..plans.template import QueryTemplate

MIN_ROWS, DEPENDENCE, BINS = 1000, 0.1, 64


@dataclass
class Spn:
    root: dict
    columns: list[str]
    rows: float  # rows of the table that the network stands for

    def bytes(self) -> int:
        return sum(_bytes(n) for n in _walk(self.root))

    def nodes(self) -> int:
        return sum(1 for _ in _walk(self.root))

    def to_text(self) -> str:
        return base64.b64encode(zlib.compress(json.dumps([self.root, self.columns, self.rows]).encode())).decode()

    @classmethod
    def from_text(cls, text: str) -> Spn:
        return cls(*json.loads(zlib.decompress(base64.b64decode(text))))


def _walk(node: dict):
    yield node
    for c in node.get("children", []):
        yield from _walk(c)


def _bytes(node: dict) -> int:
    kind = node["kind"]
    if kind == "values":
        return 16 + 12 * len(node["count"])
    if kind == "bins":
        return 32 + 8 * len(node["count"])
    return 16 + 8 * len(node["children"]) * (2 if kind == "sum" else 1)


# --- learning ---------------------------------------------------------------


def ranks(v: np.ndarray) -> np.ndarray:
    _, inv, n = np.unique(v, return_inverse=True, return_counts=True)
    return (np.cumsum(n) - n / 2)[inv]


def dependence(a: pd.Series, b: pd.Series) -> float:
    """Rank correlation of two numbers, else normalised mutual information of codes,
    less what independent columns show by chance."""
    if a.dtype.kind in "if" and b.dtype.kind in "if":
        ra, rb = ranks(a.to_numpy()), ranks(b.to_numpy())
        return 0.0 if ra.std() == 0 or rb.std() == 0 else float(abs(np.corrcoef(ra, rb)[0, 1]))
    code = lambda s: pd.factorize(pd.qcut(ranks(s.to_numpy()), 8, duplicates="drop") if s.dtype.kind in "if" else s)[0]
    x, y = code(a), code(b)
    nx, ny = x.max() + 1, y.max() + 1
    if nx < 2 or ny < 2:
        return 0.0
    joint = np.bincount(x * ny + y, minlength=nx * ny).reshape(nx, ny) / len(x)
    px, py = joint.sum(1), joint.sum(0)
    ok = joint > 0
    info = (joint[ok] * np.log(joint[ok] / np.outer(px, py)[ok])).sum() - (nx - 1) * (ny - 1) / (2 * len(x))
    least = min(-(px[px > 0] * np.log(px[px > 0])).sum(), -(py[py > 0] * np.log(py[py > 0])).sum())
    return float(max(0.0, info / max(least, 1e-12)))


def independent_parts(df: pd.DataFrame, threshold: float) -> list[list[str]]:
    """Connected components of the columns under dependence above the threshold."""
    left, parts = list(df.columns), []
    while left:
        part, todo = [left[0]], [left.pop(0)]
        while todo:
            c = todo.pop()
            near = [d for d in left if dependence(df[c], df[d]) > threshold]
            part, todo = part + near, todo + near
            left = [d for d in left if d not in near]
        parts.append(part)
    return parts


def leaf(s: pd.Series, keys: frozenset = frozenset()) -> dict:
    if s.name not in keys and s.dtype.kind in "if" and s.nunique() > BINS:
        v = s.to_numpy(float)
        lo, hi = float(v.min()), float(v.max())
        at = np.minimum(((v - lo) / (hi - lo) * BINS).astype(int), BINS - 1)
        n = np.bincount(at, minlength=BINS)
        return {"kind": "bins", "column": s.name, "lo": lo, "hi": hi, "count": n.tolist(), "sum": np.bincount(at, v, minlength=BINS).tolist()}
    n = s.value_counts().sort_index()
    return {"kind": "values", "column": s.name, "count": {_key(k): float(c) for k, c in n.items()}}


def _key(v) -> str:
    return repr(float(v)) if isinstance(v, (int, float, np.integer, np.floating)) else str(v)


def two_means(df: pd.DataFrame, seed: int, rounds: int = 12) -> tuple[np.ndarray, list[list[float]], list[str]]:
    """Cluster of each row, with centres, by standardised numbers and codes."""
    cols = {c: (df[c].to_numpy(float) if df[c].dtype.kind in "if" else pd.factorize(df[c], sort=True)[0].astype(float)) for c in df.columns}
    m = np.stack(list(cols.values()), axis=1)
    z = (m - m.mean(0)) / np.where(m.std(0) > 0, m.std(0), 1)
    rng = np.random.default_rng(seed)
    centre = z[rng.choice(len(z), 2, replace=False)]
    for _ in range(rounds):
        side = (((z - centre[1]) ** 2).sum(1) < ((z - centre[0]) ** 2).sum(1)).astype(int)
        if side.min() == side.max():
            break
        centre = np.stack([z[side == k].mean(0) for k in (0, 1)])
    return side, centre.tolist(), list(df.columns)


def learn(df: pd.DataFrame, min_rows: int = MIN_ROWS, threshold: float = DEPENDENCE, seed: int = 0, keys: frozenset = frozenset()) -> dict:
    if df.shape[1] == 1:
        return leaf(df.iloc[:, 0], keys)
    flat = lambda: {"kind": "product", "children": [leaf(df[c], keys) for c in df.columns]}
    if len(df) < min_rows:
        return flat()
    parts = independent_parts(df, threshold)
    if len(parts) > 1:
        return {"kind": "product", "children": [learn(df[p], min_rows, threshold, seed + 1, keys) for p in parts]}
    side, _, _ = two_means(df, seed)
    if side.min() == side.max():
        return flat()
    return {"kind": "sum", "count": [float((side == k).sum()) for k in (0, 1)], "children": [learn(df[side == k], min_rows, threshold, seed + 1 + k, keys) for k in (0, 1)]}


def fit_spn(sample: DataFrame, columns: list[str], rows: int, min_rows: int = MIN_ROWS, threshold: float = DEPENDENCE, keys: tuple[str, ...] = ()) -> Spn:
    """One task learns on the bounded sample; null rows of a column set stay out. ``keys`` are the
    columns that queries group by or fix."""
    def fit(frames):
        frame = pd.concat(frames, ignore_index=True).dropna().reset_index(drop=True)
        yield pd.DataFrame({"spn": [Spn(learn(frame[columns], min_rows, threshold, keys=frozenset(keys)), columns, rows).to_text()]})

    row = sample.select(*columns).repartition(1).mapInPandas(fit, "spn string").first()
    return Spn.from_text(row["spn"])


# --- answering --------------------------------------------------------------


def frequencies(count: dict[str, float], values: np.ndarray) -> np.ndarray:
    """The counts of many values; numbers by search among the counted ones."""
    if values.dtype.kind not in "if" or not count:
        return np.array([count.get(_key(k), 0.0) for k in values], dtype=float)
    known, held = np.array([float(k) for k in count]), np.fromiter(count.values(), float, len(count))
    order = np.argsort(known)
    at = np.minimum(np.searchsorted(known, values, sorter=order), len(known) - 1)
    return np.where(known[order[at]] == values, held[order[at]], 0.0)


def evaluate(node: dict, keys: dict[str, np.ndarray], fixed: dict, x: str, lo: float, hi: float, y: str, n: int) -> tuple[np.ndarray, np.ndarray | None]:
    """P(predicates) and, if y is below, E[y; predicates], for n group keys."""
    kind = node["kind"]
    if kind == "product":
        p, e = np.ones(n), None
        done = [evaluate(c, keys, fixed, x, lo, hi, y, n) for c in node["children"]]
        for q, f in done:
            p = p * q
        for k, (_, f) in enumerate(done):
            if f is not None:
                e = f.copy()
                for j, (q, _) in enumerate(done):
                    if j != k:
                        e = e * q
        return p, e
    if kind == "sum":
        share = np.array(node["count"]) / max(1e-12, sum(node["count"]))
        got = [evaluate(c, keys, fixed, x, lo, hi, y, n) for c in node["children"]]
        p = sum(s * q for s, (q, _) in zip(share, got))
        return p, (sum(s * f for s, (_, f) in zip(share, got)) if got[0][1] is not None else None)
    c = node["column"]
    if kind == "values":
        total = max(1e-12, sum(node["count"].values()))
        if c in keys:
            p = frequencies(node["count"], keys[c]) / total
            return p, (p * keys[c].astype(float) if c == y else None)
        mass = first = 0.0
        for k, m in node["count"].items():
            v = float(k) if c in (x, y) else None
            if c in fixed and not any(_key(w) == k for w in (fixed[c] if isinstance(fixed[c], (list, tuple)) else [fixed[c]])):
                continue
            if c == x and not lo <= v <= hi:
                continue
            mass += m
            first += m * v if v is not None else 0.0
        return np.full(n, mass / total), (np.full(n, first / total) if c == y else None)
    count, sums = np.array(node["count"], float), np.array(node["sum"], float)
    total = max(1e-12, count.sum())
    cover = np.ones(len(count))
    if c == x:
        edge = np.linspace(node["lo"], node["hi"], len(count) + 1)
        wide = np.maximum(edge[1:] - edge[:-1], 1e-12)
        cover = np.clip((np.minimum(edge[1:], hi) - np.maximum(edge[:-1], lo)) / wide, 0, 1)
    if c in keys:  # a key with too many values for frequencies: its bin's share of one value
        at = np.clip(((keys[c].astype(float) - node["lo"]) / max(1e-12, node["hi"] - node["lo"]) * len(count)).astype(int), 0, len(count) - 1)
        per = max(1.0, (node["hi"] - node["lo"] + 1) / len(count))
        p = count[at] / total / per
        return p, (p * keys[c].astype(float) if c == y else None)
    return np.full(n, (count * cover).sum() / total), (np.full(n, (sums * cover).sum() / total) if c == y else None)


def spn_estimate(spn: Spn, keys: dict[str, np.ndarray], n: int, q: AqpQuery, half: float, x: str = "x", y: str = "y") -> np.ndarray:
    """A query's estimate for each of n group keys; NaN is no average."""
    lo, hi = -np.inf if q.lo is None else q.lo - half, np.inf if q.hi is None else q.hi + half
    p, e = evaluate(spn.root, keys, q.equals, x, lo, hi, y, n)
    cnt, total = spn.rows * p, spn.rows * (e if e is not None else np.zeros(n))
    return {"count": cnt, "sum": total, "avg": np.where(cnt > 1e-9, total / np.maximum(cnt, 1e-12), np.nan)}[q.af]


def spn_answer(spn: Spn, groups: DataFrame, t: QueryTemplate, q: AqpQuery | list[AqpQuery], x: str = "x", y: str = "y") -> DataFrame:
    """(group..., qid, estimate) for the given distinct groups, in parallel over them; several
    queries of the same groups in one pass."""
    queries = [q] if isinstance(q, AqpQuery) else list(q)
    group = list(t.group if queries[0].group_by is None else queries[0].group_by)
    half = t.step / 2 if t.x_kind == "discrete" else 0.0

    def run(batches):
        for frame in batches:
            keys = {c: frame[c].to_numpy() for c in group}
            for q in queries:
                est = spn_estimate(spn, keys, len(frame), q, half, x, y)
                on = np.ones(len(frame), dtype=bool)
                for c, v in q.equals.items():
                    if c in group:
                        on &= frame[c].isin(list(v) if isinstance(v, (list, tuple, set)) else [v]).to_numpy()
                yield frame.loc[on, group].assign(qid=np.int32(q.qid), estimate=est[on])

    types = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in groups.select(*group).schema)
    source = groups.select(*group) if group else groups.sparkSession.range(1).select(F.lit(1).alias("one"))
    return source.mapInPandas(run, f"{types}{', ' if group else ''}qid int, estimate double")


def spn_update(spn: Spn, batch: pd.DataFrame) -> Spn:
    """Rows of a bounded batch go down to leaves and add to their counts: at a sum node to
    the child under which they are likelier, and new values open a count."""
    new = Spn.from_text(spn.to_text())
    _insert(new.root, batch[spn.columns].dropna().reset_index(drop=True))
    new.rows = spn.rows + len(batch)
    return new


def spn_update_rows(spn: Spn, rows: DataFrame) -> Spn:
    """``spn_update`` with all rows of a frame at once: every partition routes its rows by the
    counts as they were and sends what its leaves and sum nodes gain, no rows."""
    text = spn.to_text()

    def run(batches):
        for batch in batches:
            net = Spn.from_text(text)
            gains: dict[tuple[int, str], list[float]] = {(-1, ""): [float(batch.num_rows), 0.0]}
            frame = batch.to_pandas().dropna().reset_index(drop=True)
            _insert(net.root, frame)
            for k, (old, new) in enumerate(zip(_walk(Spn.from_text(text).root), _walk(net.root))):
                for at, n, total in _gained(old, new):
                    gains[k, at] = [n, total]
            yield pa.RecordBatch.from_pydict(
                {"node": [k for k, _ in gains], "at": [a for _, a in gains], "n": [g[0] for g in gains.values()], "total": [g[1] for g in gains.values()]},
                schema=pa.schema([("node", pa.int64()), ("at", pa.string()), ("n", pa.float64()), ("total", pa.float64())]),
            )

    gains = rows.select(*spn.columns).mapInArrow(run, "node long, at string, n double, total double")
    new = Spn.from_text(text)
    nodes = list(_walk(new.root))
    for r in gains.groupBy("node", "at").agg(F.sum("n").alias("n"), F.sum("total").alias("total")).collect():  # as many as the network has counts
        if r["node"] < 0:
            new.rows = spn.rows + r["n"]
            continue
        node = nodes[r["node"]]
        at = r["at"] if node["kind"] == "values" else int(r["at"])
        node["count"][at] = (node["count"].get(at, 0.0) if node["kind"] == "values" else node["count"][at]) + r["n"]
        if node["kind"] == "bins":
            node["sum"][at] += r["total"]
    return new


def _gained(old: dict, new: dict):
    """(place, rows, sum) of the counts of a node that grew."""
    if old["kind"] == "product":
        return
    if old["kind"] == "values":
        yield from ((k, n - old["count"].get(k, 0.0), 0.0) for k, n in new["count"].items() if n != old["count"].get(k, 0.0))
        return
    for k, (a, b) in enumerate(zip(old["count"], new["count"])):
        if b != a:
            yield str(k), float(b - a), float(new["sum"][k] - old["sum"][k]) if old["kind"] == "bins" else 0.0


def _likelihood(node: dict, df: pd.DataFrame) -> np.ndarray:
    if node["kind"] == "product":
        return sum(_likelihood(c, df) for c in node["children"])
    if node["kind"] == "sum":
        return np.maximum(*[_likelihood(c, df) for c in node["children"]])
    v = df[node["column"]]
    if node["kind"] == "values":
        total = sum(node["count"].values()) + 1
        return np.log(np.array([node["count"].get(_key(k), 0.0) for k in v]) + 0.5) - np.log(total)
    count = np.array(node["count"], float)
    at = ((v.to_numpy(float) - node["lo"]) / max(1e-12, node["hi"] - node["lo"]) * len(count)).astype(int)
    ok = (at >= 0) & (at <= len(count))
    return np.where(ok, np.log(count[np.clip(at, 0, len(count) - 1)] + 0.5), np.log(0.1)) - np.log(count.sum() + 1)


def _insert(node: dict, df: pd.DataFrame) -> None:
    if not len(df):
        return
    if node["kind"] == "product":
        for c in node["children"]:
            _insert(c, df)
    elif node["kind"] == "sum":
        side = np.argmax(np.stack([_likelihood(c, df) for c in node["children"]]), axis=0)
        for k, c in enumerate(node["children"]):
            node["count"][k] += float((side == k).sum())
            _insert(c, df[side == k])
    elif node["kind"] == "values":
        for k, n in df[node["column"]].value_counts().items():
            node["count"][_key(k)] = node["count"].get(_key(k), 0.0) + float(n)
    else:
        count, v = len(node["count"]), df[node["column"]].to_numpy(float)
        at = np.clip(((v - node["lo"]) / max(1e-12, node["hi"] - node["lo"]) * count).astype(int), 0, count - 1)
        for k, x in zip(at, v):
            node["count"][k] += 1
            node["sum"][k] += float(x)
