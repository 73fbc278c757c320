"""A mixture density network in numpy: two tanh layers and a Gaussian mixture head.

Loss: mean negative log-likelihood. Inputs and label are standardised; deviations are
kept within [FLOOR, CEILING] of the label's own. Weights are stored in single
precision. Training is deterministic for a seed.
"""
from __future__ import annotations

import json
import math
from dataclasses import asdict, dataclass

import numpy as np

FLOOR, CEILING = 1e-3, 1e2
CURVE_BLOCK = 8192  # pairs of point and key at once


@dataclass(frozen=True)
class NetConfig:
    components: int = 10
    hidden: int = 32
    rate: float = 2e-3
    batch: int = 512
    epochs: int = 30
    seed: int = 42
    decay: float = 1.0  # of weight matrices: keys that the data don't tell apart share a law
    patience: int = 6
    least_steps: int = 800  # small samples take more epochs to make so many steps


def init_params(width: int, cfg: NetConfig, labels: np.ndarray) -> list[np.ndarray]:
    """Random layers; mean biases at quantiles of the label, so that components start apart."""
    rng = np.random.default_rng(cfg.seed)
    h, m = cfg.hidden, cfg.components
    layer = lambda a, b: rng.normal(0, 1 / math.sqrt(max(1, a)), (a, b))
    head = np.zeros(3 * m)
    head[m : 2 * m] = np.quantile(labels, (np.arange(m) + 0.5) / m) if labels.size else 0.0
    head[2 * m :] = -math.log(max(1.0, m / 2)) / 2
    return [layer(width, h), np.zeros(h), layer(h, h), np.zeros(h), layer(h, 3 * m) * 0.1, head]


def head_of(params: list[np.ndarray], a2: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """log weights, means and deviations from the last hidden layer."""
    out = a2 @ params[4] + params[5]
    m = out.shape[1] // 3
    logits = out[:, :m]
    logits = logits - logits.max(axis=1, keepdims=True)
    log_w = logits - np.log(np.exp(logits).sum(axis=1, keepdims=True))
    sigma = np.exp(np.clip(out[:, 2 * m :], math.log(FLOOR), math.log(CEILING)))
    return log_w, out[:, m : 2 * m], sigma


def hidden(params: list[np.ndarray], x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    a1 = np.tanh(x @ params[0] + params[1])
    return a1, np.tanh(a1 @ params[2] + params[3])


def log_terms(log_w, mu, sigma, y):
    z = (y[:, None] - mu) / sigma
    return log_w - np.log(sigma) - 0.5 * z * z - 0.5 * math.log(2 * math.pi), z


def nll(params: list[np.ndarray], x: np.ndarray, y: np.ndarray) -> float:
    terms, _ = log_terms(*head_of(params, hidden(params, x)[1]), y)
    top = terms.max(axis=1, keepdims=True)
    return float(-(top[:, 0] + np.log(np.exp(terms - top).sum(axis=1))).mean())


def nll_grad(params: list[np.ndarray], x: np.ndarray, y: np.ndarray) -> tuple[float, list[np.ndarray]]:
    a1, a2 = hidden(params, x)
    log_w, mu, sigma = head_of(params, a2)
    terms, z = log_terms(log_w, mu, sigma, y)
    top = terms.max(axis=1, keepdims=True)
    ex = np.exp(terms - top)
    total = ex.sum(axis=1, keepdims=True)
    r = ex / total  # responsibilities
    n = len(y)
    inside = (sigma > FLOOR) & (sigma < CEILING)
    d_out = np.concatenate([np.exp(log_w) - r, -r * z / sigma, r * (1 - z * z) * inside], axis=1) / n
    d_a2 = d_out @ params[4].T * (1 - a2 * a2)
    d_a1 = d_a2 @ params[2].T * (1 - a1 * a1)
    grads = [x.T @ d_a1, d_a1.sum(0), a1.T @ d_a2, d_a2.sum(0), a2.T @ d_out, d_out.sum(0)]
    return float(-(top + np.log(total)).mean()), grads


class Adam:
    """Moments of the gradients; weight matrices decay apart from them."""

    def __init__(self, params: list[np.ndarray], decay: float):
        self.decay, self.t = decay, 0
        self.m1, self.m2 = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]

    def step(self, params: list[np.ndarray], grads: list[np.ndarray], lr: float) -> None:
        self.t += 1
        for k, g in enumerate(grads):
            self.m1[k] = 0.9 * self.m1[k] + 0.1 * g
            self.m2[k] = 0.999 * self.m2[k] + 0.001 * g * g
            keep = 1 - lr * self.decay if k in (0, 2, 4) else 1.0
            params[k] = keep * params[k] - lr * (self.m1[k] / (1 - 0.9**self.t)) / (np.sqrt(self.m2[k] / (1 - 0.999**self.t)) + 1e-8)


def as_matrix(x: np.ndarray) -> np.ndarray:
    x = np.asarray(x, float)
    return x[:, None] if x.ndim == 1 else x


class MixtureNetwork:
    """Trained layers with the scales of inputs and label."""

    def __init__(self, params, x_mean, x_scale, y_mean, y_scale, cfg: NetConfig = NetConfig()):
        self.params = [np.asarray(p, dtype=np.float64) for p in params]
        self.x_mean, self.x_scale = np.asarray(x_mean, float), np.asarray(x_scale, float)
        self.y_mean, self.y_scale, self.cfg = float(y_mean), float(y_scale), cfg

    # --- training

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, cfg: NetConfig = NetConfig()) -> MixtureNetwork:
        """Adam on mini-batches; a tenth is held out, and training stops when its loss
        hasn't improved for ``patience`` epochs. Rows with a non-finite label stay out."""
        x, y = as_matrix(x), np.asarray(y, float)
        ok = np.isfinite(y) & np.isfinite(x).all(axis=1)
        x, y = x[ok], y[ok]
        if not y.size:
            return cls(init_params(x.shape[1], cfg, np.zeros(1)), np.zeros(x.shape[1]), np.ones(x.shape[1]), 0.0, 1.0, cfg)
        scale = lambda v: np.where(v > 1e-12, v, 1.0)
        net = cls([], x.mean(0), scale(x.std(0)), y.mean(), float(scale(y.std())), cfg)
        xs, ys = (x - net.x_mean) / net.x_scale, (y - net.y_mean) / net.y_scale
        net.params = init_params(x.shape[1], cfg, ys)
        net._descend(xs, ys, cfg.rate, cfg.epochs)
        return net

    def _descend(self, x: np.ndarray, y: np.ndarray, rate: float, epochs: int) -> None:
        rng = np.random.default_rng(self.cfg.seed + 1)
        order = rng.permutation(len(y))
        held = order[: len(y) // 10] if len(y) >= 200 else order[:0]
        train = order[len(held) :]
        best, kept, waited = np.inf, None, 0
        adam = Adam(self.params, self.cfg.decay)
        size = int(np.clip(len(train) // 40, 32, self.cfg.batch))
        epochs = max(epochs, min(10 * epochs, -(-self.cfg.least_steps * size // max(1, len(train)))))
        for epoch in range(epochs):
            lr = rate * (0.01 + 0.99 * 0.5 * (1 + math.cos(math.pi * epoch / epochs)))
            rng.shuffle(train)
            for lo in range(0, len(train), size):
                part = train[lo : lo + size]
                adam.step(self.params, nll_grad(self.params, x[part], y[part])[1], lr)
            if len(held):
                loss = nll(self.params, x[held], y[held])
                if loss < best - 1e-5:
                    best, kept, waited = loss, [p.copy() for p in self.params], 0
                else:
                    waited += 1
                    if waited >= self.cfg.patience:
                        break
        if kept is not None:
            self.params = kept

    def tuned(self, x: np.ndarray, y: np.ndarray, rate: float, epochs: int = 5) -> MixtureNetwork:
        """A copy trained further on new rows by the optimiser of training, at a steady rate; this
        network and its scales stay."""
        new = MixtureNetwork([p.copy() for p in self.params], self.x_mean, self.x_scale, self.y_mean, self.y_scale, self.cfg)
        x, y = as_matrix(x), np.asarray(y, float)
        ok = np.isfinite(y) & np.isfinite(x).all(axis=1)
        if ok.any():
            kept_cfg = new.cfg
            xs, ys = (x[ok] - self.x_mean) / self.x_scale, (y[ok] - self.y_mean) / self.y_scale
            rng, adam = np.random.default_rng(kept_cfg.seed), Adam(new.params, kept_cfg.decay)
            for _ in range(epochs):
                order = rng.permutation(len(ys))
                for lo in range(0, len(ys), kept_cfg.batch):
                    part = order[lo : lo + kept_cfg.batch]
                    adam.step(new.params, nll_grad(new.params, xs[part], ys[part])[1], rate)
        return new

    # --- prediction

    def mixture(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Weights, means and deviations of the label for each input row."""
        xs = (as_matrix(x) - self.x_mean) / self.x_scale
        log_w, mu, sigma = head_of(self.params, hidden(self.params, xs)[1])
        return np.exp(log_w), mu * self.y_scale + self.y_mean, sigma * self.y_scale

    def curve(self, key: np.ndarray, points: np.ndarray, spread: bool = True) -> tuple[np.ndarray, np.ndarray | None]:
        """Mean and variance (None without ``spread``) of the label for every key at every point:
        the inputs are [key, point], and the key's share of the first layer is computed once.
        Units run along the first axis and pairs of point and key along the last, in
        blocks that stay in a core's cache."""
        keys = (np.asarray(key, float) - self.x_mean[:-1]) / self.x_scale[:-1]
        p = ((np.asarray(points, float) - self.x_mean[-1]) / self.x_scale[-1]).astype(np.float32)
        w0, _, w1, b1, w2, b2 = (q.astype(np.float32) for q in self.params)  # the precision that weights are stored in
        m, h = len(b2) // 3, len(b1)
        first = np.ascontiguousarray((keys @ self.params[0][:-1] + self.params[1]).astype(np.float32).T)
        at_point = w0[-1][:, None, None] * p[None, :, None]
        outputs = 3 * m if spread else 2 * m  # deviations only where they are asked for
        wide, wide_b1 = np.ascontiguousarray(w1.T), b1[:, None]
        head, head_b = np.ascontiguousarray(w2[:, :outputs].T), b2[:outputs, None]
        mean = np.empty((len(p), len(keys)))
        var = np.empty_like(mean) if spread else None
        step = max(1, CURVE_BLOCK // max(1, len(p)))
        for lo in range(0, len(keys), step):
            part = first[:, None, lo : lo + step]
            a = (part + at_point).reshape(h, -1)
            np.tanh(a, out=a)
            a = wide @ a
            a += wide_b1
            np.tanh(a, out=a)
            out = head @ a
            out += head_b
            w, mu = out[:m], out[m : 2 * m]
            w -= w.max(axis=0)
            np.exp(w, out=w)
            w /= w.sum(axis=0)
            centre = (w * mu).sum(axis=0)
            shape = (len(p), part.shape[2])
            mean[:, lo : lo + step] = centre.reshape(shape)
            if spread:
                sigma = np.exp(np.clip(out[2 * m :], math.log(FLOOR), math.log(CEILING)))
                mu -= centre
                var[:, lo : lo + step] = (w * (sigma * sigma + mu * mu)).sum(axis=0).reshape(shape)
        mean *= self.y_scale
        mean += self.y_mean
        if spread:
            var *= self.y_scale**2
        return mean.T, var.T if spread else None

    def loss(self, x: np.ndarray, y: np.ndarray) -> float:
        xs = (as_matrix(x) - self.x_mean) / self.x_scale
        return nll(self.params, xs, (np.asarray(y, float) - self.y_mean) / self.y_scale) + math.log(self.y_scale)

    # --- storage

    @property
    def weights(self) -> int:
        return sum(p.size for p in self.params)

    def bytes(self) -> int:
        """Single-precision weights and scales."""
        return 4 * (self.weights + 2 * self.x_mean.size + 2)

    def to_row(self) -> tuple[str, bytes]:
        """JSON of shapes and configuration, and the numbers in single precision."""
        arrays = [*self.params, self.x_mean, self.x_scale, np.array([self.y_mean, self.y_scale])]
        meta = {"shapes": [list(a.shape) for a in arrays], "config": asdict(self.cfg)}
        return json.dumps(meta), b"".join(a.astype("<f4").tobytes() for a in arrays)

    @classmethod
    def from_row(cls, meta: str, data: bytes) -> MixtureNetwork:
        spec, flat, arrays, at = json.loads(meta), np.frombuffer(data, "<f4").astype(float), [], 0
        for shape in spec["shapes"]:
            n = int(np.prod(shape))
            arrays.append(flat[at : at + n].reshape(shape))
            at += n
        return cls(arrays[:6], arrays[6], arrays[7], arrays[8][0], arrays[8][1], NetConfig(**spec["config"]))
