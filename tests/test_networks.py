"""Numeric units: gradients, mixtures, quadrature, training."""
import math

import numpy as np
import pytest

from mixaqp.models import mdn
from mixaqp.models.mdn import MixtureNetwork, NetConfig
from mixaqp.models.quadrature import mixture_mass, mixture_pdf, nodes
from mixaqp.models.skipgram import descend


def net_of(width, m=3, h=5):
    cfg = NetConfig(components=m, hidden=h)
    return mdn.init_params(width, cfg, np.linspace(-1, 1, 50))


def test_gradient_matches_finite_differences():
    rng = np.random.default_rng(0)
    x, y = rng.normal(size=(20, 4)), rng.normal(size=20)
    params = net_of(4)
    _, grads = mdn.nll_grad(params, x, y)
    for p, g in zip(params, grads):
        for k in range(0, p.size, max(1, p.size // 7)):
            at = np.unravel_index(k, p.shape)
            old, e = p[at], 1e-6
            p[at] = old + e
            up = mdn.nll(params, x, y)
            p[at] = old - e
            down = mdn.nll(params, x, y)
            p[at] = old
            assert g[at] == pytest.approx((up - down) / (2 * e), abs=1e-5)


def test_loss_is_finite_at_extreme_outputs():
    params = net_of(1)
    params[5][:] = np.r_[[1e3, -1e3, 0.0], [0.0, 1e6, -1e6], [-1e3, 1e3, 0.0]]
    x, y = np.zeros((3, 1)), np.array([0.0, 5.0, -5.0])
    loss, grads = mdn.nll_grad(params, x, y)
    assert math.isfinite(loss) and all(np.isfinite(g).all() for g in grads)


def test_one_component_learns_group_means_and_deviations():
    rng = np.random.default_rng(1)
    g = rng.integers(0, 3, 6000)
    y = np.array([0.0, 5.0, 20.0])[g] + rng.normal(size=6000) * np.array([1.0, 2.0, 0.5])[g]
    net = MixtureNetwork.fit(np.eye(3)[g], y, NetConfig(components=1, epochs=60))
    w, mu, sigma = net.mixture(np.eye(3))
    assert np.allclose(w, 1)
    assert np.allclose(mu[:, 0], [0, 5, 20], atol=0.4)
    assert np.allclose(sigma[:, 0], [1, 2, 0.5], rtol=0.35)


def test_mixture_beats_a_single_gaussian():
    rng = np.random.default_rng(2)
    y = np.r_[rng.normal(-5, 0.5, 3000), rng.normal(5, 0.5, 3000)]
    x = np.ones((len(y), 1))
    net = MixtureNetwork.fit(x, y, NetConfig(components=4, epochs=30))
    single = 0.5 * math.log(2 * math.pi * y.var()) + 0.5
    assert net.loss(x, y) < single - 0.5


def test_curve_equals_row_by_row_prediction():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(300, 3))
    net = MixtureNetwork.fit(x, x.sum(1), NetConfig(components=3, epochs=3))
    keys, points = rng.normal(size=(4, 2)), np.array([-1.0, 0.0, 2.0])
    mean, var = net.curve(keys, points)
    w, mu, s = net.mixture(np.array([[*k, p] for k in keys for p in points]))
    m = (w * mu).sum(1)
    assert np.allclose(mean.ravel(), m, atol=1e-4)
    assert np.allclose(var.ravel(), (w * (s * s + (mu - m[:, None]) ** 2)).sum(1), atol=1e-3)


def test_storage_round_trip_and_bytes():
    net = MixtureNetwork.fit(np.random.default_rng(0).normal(size=(100, 20)), np.arange(100.0), NetConfig(epochs=1))
    again = MixtureNetwork.from_row(*net.to_row())
    assert net.weights == (20 * 32 + 32) + (32 * 32 + 32) + (32 * 30 + 30)
    assert net.bytes() == len(net.to_row()[1]) == again.bytes()
    assert np.allclose(net.mixture(np.zeros((1, 20)))[1], again.mixture(np.zeros((1, 20)))[1], rtol=1e-4)


def test_empty_constant_and_missing_labels():
    assert MixtureNetwork.fit(np.zeros((0, 2)), np.zeros(0)).weights > 0
    net = MixtureNetwork.fit(np.ones((50, 1)), np.r_[np.full(49, 7.0), np.nan], NetConfig(epochs=5))
    w, mu, _ = net.mixture(np.ones((1, 1)))
    assert (w * mu).sum() == pytest.approx(7, abs=0.2)


def test_tuning_leaves_the_old_network_alone():
    rng = np.random.default_rng(4)
    x, y = rng.normal(size=(400, 2)), rng.normal(size=400)
    net = MixtureNetwork.fit(x, y, NetConfig(epochs=3))
    before = [p.copy() for p in net.params]
    new = net.tuned(x, y + 3, rate=0.05)
    assert all((a == b).all() for a, b in zip(before, net.params))
    assert any((a != b).any() for a, b in zip(new.params, net.params))
    assert net.tuned(x[:0], y[:0], rate=0.05).params[0].tolist() == net.params[0].tolist()


@pytest.mark.parametrize("rule,points", [("trapezoid", 129), ("simpson", 129), ("gauss_legendre", 32)])
def test_quadrature_matches_closed_form(rule, points):
    w, mu, s = np.array([[0.3, 0.7]]), np.array([[2.0, 9.0]]), np.array([[1.0, 3.0]])
    p, q = nodes(0.0, 12.0, points, rule)
    assert q.sum() == pytest.approx(12)
    assert (mixture_pdf(p, w, mu, s) @ q)[0] == pytest.approx(mixture_mass(0.0, 12.0, w, mu, s)[0], abs=1e-3)
    assert mixture_mass(-100.0, 100.0, w, mu, s)[0] == pytest.approx(1)
    assert mixture_mass(5.0, 4.0, w, mu, s)[0] == 0 and not nodes(5.0, 4.0, points, rule)[0].size


def test_simpson_needs_an_odd_number():
    with pytest.raises(ValueError):
        nodes(0, 1, 10, "simpson")


def test_vectors_put_like_values_together():
    rng = np.random.default_rng(5)
    t = np.repeat(np.arange(20), 40)
    c = (t % 2) * 5 + rng.integers(0, 5, t.size)
    u = descend(t, c, np.ones(t.size), 8)
    u = u - u.mean(0)
    cos = (u @ u.T) / np.outer(np.linalg.norm(u, axis=1), np.linalg.norm(u, axis=1))
    same = (np.arange(20)[:, None] % 2) == (np.arange(20)[None, :] % 2)
    off = ~np.eye(20, dtype=bool)
    assert cos[same & off].mean() > cos[~same].mean() + 0.5
    assert (descend(t, c, np.ones(t.size), 8) == descend(t, c, np.ones(t.size), 8)).all()
