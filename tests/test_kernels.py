import numpy as np
import pytest
from hypothesis import given, settings, strategies as st

from seriesmend.config import RecoverConfig, SignConfig
from seriesmend.kernels.baselines import METHODS, UnsupportedGap, pattern_match, subspace_gradient
from seriesmend.kernels.factors import decompose, entropy_keep
from seriesmend.kernels.recovery import fill, recover
from seriesmend.kernels.signs import anticipate, best_signs, search, weights, weights_after_flips

TINY = np.array([[5, 1], [-10, 5], [-9, 4], [4, 6], [2, -4]], float)
MORE = np.vstack([TINY, [[0, 2], [8, 7]]])


def smooth(n=400, m=5, seed=0):
    t, r = np.arange(n), np.random.default_rng(seed)
    x = np.stack([np.sin(t / 20 + p) for p in np.linspace(0, 0.5, m)], 1) + 0.05 * r.standard_normal((n, m))
    return (x - x.mean(0)) / x.std(0)


def test_worked_example():
    z = np.ones(5)
    v = weights(TINY, z)
    assert v.tolist() == [-54, 15, 23, -12, -84]
    v = weights_after_flips(TINY, v, z, np.array([4]))
    assert v.tolist() == [-66, 95, 91, 20, -84]
    for s in ("single_flip", "anticipatory", "multiflip"):
        f = search(TINY, None, SignConfig(s))
        assert f.signs.tolist() == [-1, 1, 1, -1, -1] and f.total.tolist() == [-30, 6]
    assert search(TINY).flips == 0  # the look-ahead is accepted at once
    assert np.linalg.norm(best_signs(TINY) @ TINY) ** 2 == pytest.approx(936)
    assert decompose(TINY).centroids == pytest.approx([30.594117, 17.258220], abs=1e-6)


def test_appended_rows():
    start = np.array([-1, 1, 1, -1, -1, 1, 1])
    assert weights(MORE, start).tolist() == [-69, 170, 161, 54, -84, 26, -184]
    f = search(MORE, start, SignConfig("single_flip"))
    assert f.signs.tolist() == [-1, 1, 1, -1, -1, -1, -1] and f.flips == 2 and f.total @ f.total == 1453
    cache = np.array([[-1, 1, 1, -1, -1], [1, 1, 1, 1, -1]]).T
    assert decompose(MORE, None, SignConfig("single_flip"), cache).centroids == pytest.approx([38.118237, 29.224856], abs=1e-6)
    assert 38.118237 <= 43.224263  # the bound is an upper one


@settings(max_examples=60, deadline=None)
@given(st.integers(2, 10), st.integers(1, 4), st.integers(0, 10**6))
def test_search_properties(n, m, seed):
    x = np.random.default_rng(seed).integers(-9, 9, (n, m)).astype(float)
    best = np.linalg.norm(best_signs(x) @ x)
    for s in ("single_flip", "anticipatory", "multiflip"):
        f = search(x, None, SignConfig(s))
        assert (f.signs * weights(x, f.signs) >= -1e-9).all()
        assert np.linalg.norm(f.total) <= best + 1e-9
    z = np.where(np.random.default_rng(seed + 1).random(n) < 0.5, -1, 1)
    ahead = anticipate(weights(x, z), z)
    assert weights_after_flips(x, weights(x, z), z, np.flatnonzero(ahead != z)) == pytest.approx(weights(x, ahead))


def test_factors():
    x = smooth()
    f = decompose(x)
    assert f.relevance.T @ f.relevance == pytest.approx(np.eye(5), abs=1e-9)
    assert f.loading @ f.relevance.T == pytest.approx(x)
    assert 1 <= entropy_keep(f.centroids) <= 4
    assert entropy_keep(np.array([3.0])) == 1


def test_recovery():
    x = smooth()
    miss = np.zeros_like(x, bool)
    miss[300:340, 0] = True
    r = recover(np.where(miss, 0, x), miss)
    assert (r.values[~miss] == x[~miss]).all() and r.status == "converged"
    error = lambda y: np.sqrt(((y - x)[miss] ** 2).mean())
    assert error(r.values) < 0.6 * error(np.where(miss, 0, x))
    assert recover(x, np.zeros_like(miss)).status == "no_gap"
    dark = np.zeros_like(x, bool)
    dark[-40:] = True
    b = recover(np.where(dark, 0, x), dark)
    assert b.blackout and b.iterations == 1 and (b.values[dark] == 0).all()
    assert np.isfinite(recover(np.zeros((5, 2)), np.ones((5, 2), bool)).values).all()
    assert recover(np.where(miss, 0, x), miss, RecoverConfig(eps=1e-2)).iterations <= r.iterations


def test_fill_edges():
    x = np.array([[0.0], [1], [0], [3], [0]])
    miss = np.array([[True], [False], [True], [False], [True]])
    from seriesmend.config import FillConfig

    assert fill(x, miss).ravel().tolist() == [0, 1, 2, 3, 0]
    assert fill(x, miss, FillConfig(edge="nearest")).ravel().tolist() == [1, 1, 2, 3, 3]
    assert fill(x, miss, FillConfig(edge="linear")).ravel().tolist() == [0, 1, 2, 3, 4]


@pytest.mark.parametrize("name", METHODS)
def test_baselines_touch_only_gaps(name):
    x = smooth(200)
    miss = np.zeros_like(x, bool)
    miss[150:170, 1] = True
    y = METHODS[name](np.where(miss, 0, x), miss)
    assert np.isfinite(y).all() and (y[~miss] == x[~miss]).all()


def test_unsupported_layouts():
    x = smooth(100)
    miss = np.zeros_like(x, bool)
    miss[50:60, :2] = True
    with pytest.raises(UnsupportedGap):
        pattern_match(x, miss)
    miss[50:60] = True
    with pytest.raises(UnsupportedGap):
        subspace_gradient(x, miss)


def test_rescan_after_each_arrival(monkeypatch):
    """A gap that spans arrivals is searched again after each of them, over all rows so far."""
    from seriesmend.kernels import baselines

    x = np.outer(np.sin(np.arange(100) / 5), [1.0, 1.5, -0.8])
    miss = np.zeros(x.shape, bool)
    miss[80:, 0] = True
    seen, loop = [], baselines.recover

    def spy(now, left, cfg):
        seen.append((len(now), int(left.sum())))
        return loop(now, left, cfg)

    monkeypatch.setattr(baselines, "recover", spy)
    out = baselines.decompose_rescan(x, miss)
    assert [s for s in seen if s[1]] == [(88, 8), (96, 8), (100, 4)] and (out[~miss] == x[~miss]).all() and np.isfinite(out).all()


def test_search_does_not_hang_on_the_order_of_rows():
    """Columns of equal signs sum to zero here, but for rounding."""
    from seriesmend.kernels import signs, stacked

    rng = np.random.default_rng(11)
    for _ in range(40):
        x = rng.standard_normal((int(rng.integers(3, 50)), int(rng.integers(1, 6))))
        x -= x.mean(axis=0)
        found, turned = (signs.search(y, None, SignConfig("multiflip")) for y in (x, x[rng.permutation(len(x))]))
        assert np.linalg.norm(found.total) == pytest.approx(np.linalg.norm(turned.total))
        z, total = stacked.search(x[None], np.ones((1, len(x))), 1e-12)
        assert total[0] == pytest.approx(found.total) and z[0] @ x == pytest.approx(found.total)
