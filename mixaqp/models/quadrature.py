"""Representative points of a range with their weights, and what answers need from them."""
from __future__ import annotations

import math

import numpy as np

from ..functions.columns import ERF_A, ERF_P

POINTS = 129
RULES = ("trapezoid", "simpson", "gauss_legendre")


def nodes(lo: float, hi: float, points: int = POINTS, rule: str = "trapezoid") -> tuple[np.ndarray, np.ndarray]:
    """Points in [lo, hi] and weights that sum to hi - lo; none of either if hi < lo."""
    if hi < lo:
        return np.array([]), np.array([])
    if rule == "gauss_legendre":
        x, w = np.polynomial.legendre.leggauss(points)
        return (lo + hi) / 2 + (hi - lo) / 2 * x, (hi - lo) / 2 * w
    x, h = np.linspace(lo, hi, points), (hi - lo) / (points - 1)
    w = np.full(points, h)
    if rule == "trapezoid":
        w[[0, -1]] = h / 2
    elif rule == "simpson":
        if points % 2 == 0:
            raise ValueError("Simpson's rule needs an odd number of points")
        w[1::2], w[2:-1:2], w[[0, -1]] = 4 * h / 3, 2 * h / 3, h / 3
    else:
        raise ValueError(f"no rule {rule}")
    return x, w


def erf(z: np.ndarray) -> np.ndarray:
    """The rational approximation that the Column form uses, error below 1.5e-7."""
    t = 1.0 / (1.0 + ERF_P * np.abs(z))
    poly = np.zeros_like(t)
    for a in reversed(ERF_A):
        poly = (poly + a) * t
    return np.sign(z) * (1.0 - poly * np.exp(-z * z))


def mixture_cdf(v: float, mu: np.ndarray, sigma: np.ndarray) -> np.ndarray:
    """Each component's law at a bound."""
    return 0.5 * (1 + erf((v - mu) / (sigma * math.sqrt(2))))


def mixture_mass(lo: float, hi: float, w: np.ndarray, mu: np.ndarray, sigma: np.ndarray) -> np.ndarray:
    """Exact mass of each row's mixture in [lo, hi]."""
    if hi < lo:
        return np.zeros(len(w))
    return (w * (mixture_cdf(hi, mu, sigma) - mixture_cdf(lo, mu, sigma))).sum(axis=1)


def mixture_pdf(points: np.ndarray, w: np.ndarray, mu: np.ndarray, sigma: np.ndarray) -> np.ndarray:
    """Density of each row's mixture at each point; single precision inside, component by
    component, so that memory stays at rows times points. Rows lie side by side."""
    out = np.zeros((len(points), len(w)), dtype=np.float32)
    p, z = points.astype(np.float32)[:, None], np.empty_like(out)
    scale = np.ascontiguousarray((w / sigma / math.sqrt(2 * math.pi)).astype(np.float32).T)
    inverse, centre = np.ascontiguousarray((1 / sigma).astype(np.float32).T), np.ascontiguousarray(mu.astype(np.float32).T)
    for k in range(w.shape[1]):
        np.subtract(p, centre[k], out=z)
        z *= inverse[k]
        z *= z
        z *= np.float32(-0.5)
        np.exp(z, out=z)
        z *= scale[k]
        out += z
    return out.astype(np.float64).T


def combine(rows: np.ndarray, values: np.ndarray, mass: np.ndarray, first: np.ndarray, second: np.ndarray) -> dict[str, np.ndarray]:
    """Rows, rows with a value, their sum and their squares, of each key from its counts and
    integrals; these add up over keys, and AVG and VARIANCE follow from their sums."""
    return {"cnt": rows * mass, "base": values * mass, "total": values * first, "square": values * second}
