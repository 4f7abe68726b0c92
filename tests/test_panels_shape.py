"""workload_panels_shape: what its runs and sources may cost, and that they give what they gave."""

import numpy as np
import pytest

from seriesmend.config import SignConfig
from seriesmend.kernels import signs
from seriesmend.kernels.baselines import ar_gradient, knn_rows


class Counted(np.ndarray):
    """Counts the rows of products with a vector."""

    rows = 0

    def __matmul__(self, other):
        Counted.rows += len(self) if self.ndim == 2 else 0
        return np.asarray(self) @ np.asarray(other)


def plain(x, start, strategy):
    """Passes over all rows, flip by flip."""
    z = np.ones(len(x)) if start is None else start.astype(float)
    norms, flips = np.linalg.norm(x, axis=1), 0
    if strategy == "multiflip":
        lead = z @ x
        if np.linalg.norm(lead) <= signs.VANISHING * norms.sum():
            lead = x[norms.argmax()]
            total = z @ x
        else:
            total = lead
        while len(out := np.flatnonzero(z * (x @ lead) < -1e-12 * np.linalg.norm(lead) * norms.max())):
            flips += len(out)
            total = lead = total - 2 * (z[out] @ x[out])
            z[out] = -z[out]
    v = signs.weights(x, z)
    while len(bad := signs.disagreeing(v, z, 1e-12 * norms * np.linalg.norm(z @ x))):
        p = bad[np.argmax(np.abs(v[bad]))]
        v = signs.weights_after_flips(x, v, z, np.array([p]))
        z[p] = -z[p]
        flips += 1
    return z, flips


@pytest.mark.parametrize("strategy", ["multiflip", "single_flip"])
@pytest.mark.parametrize("n, m, centred", [(6000, 32, True), (6000, 32, False), (3000, 5, False), (1500, 3, True), (7, 2, False)])
def test_near_rows_flip_as_all_rows_do(strategy, n, m, centred):
    rng = np.random.default_rng(n + m)
    x = rng.standard_normal((n, m)) * rng.gamma(1.0, size=(n, 1))
    x[rng.random(n) < 0.02] = 0
    x -= x.mean(axis=0) if centred else 0
    if strategy == "single_flip" and n > 2000:
        x = x[:2000]
    first, flips = plain(x, None, strategy)
    found = signs.search(x, None, SignConfig(strategy))
    assert (found.signs == first).all() and found.flips == flips and found.stable
    turned = np.where(rng.random(len(x)) < 0.03, -first, first)
    again, flips = plain(x, turned, strategy)
    found = signs.search(x, turned, SignConfig(strategy))
    assert (found.signs == again).all() and found.flips == flips


def test_a_flip_needs_no_pass_over_all_rows():
    x = np.random.default_rng(3).standard_normal((20000, 48)).view(Counted)
    Counted.rows = 0
    found = signs.search(x, None, SignConfig("multiflip"))
    assert found.passes > 50 and Counted.rows < found.passes * len(x) / 3


def test_series_side_by_side():
    rng = np.random.default_rng(5)
    x, miss = rng.standard_normal((300, 6)), rng.random((300, 6)) < 0.2
    y = ar_gradient(np.where(miss, 0.0, x), miss)
    for j in range(6):
        assert y[:, j] == pytest.approx(ar_gradient(np.where(miss, 0.0, x)[:, [j]], miss[:, [j]])[:, 0])


def test_nearest_rows_with_ties():
    x = np.random.default_rng(6).integers(0, 3, (80, 4)).astype(float)
    miss = np.zeros(x.shape, bool)
    miss[::3, 1] = True
    whole = np.flatnonzero(~miss.any(axis=1))
    y = knn_rows(np.where(miss, 0.0, x), miss)
    for t in np.flatnonzero(miss[:, 1]):
        away = ((x[whole][:, [0, 2, 3]] - x[t, [0, 2, 3]]) ** 2).sum(axis=1)
        assert y[t, 1] == x[whole[np.argsort(away, kind="stable")[:5]], 1].mean()


def test_runs_go_once_and_lines_are_not_multiplied(spark):
    from seriesmend import workloads
    from seriesmend.operators import gaps
    from seriesmend.sources import panels

    sf = "/root/testdata/sf0.001"
    for source in (panels.lineitem_measures, panels.lineitem_wide):
        assert "Expand" not in source(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    whole = panels.wave(spark, 60, 3).withColumn("group_id", panels.F.lit("wave"))
    hidden = workloads.scenarios(whole, {"mcar": lambda x: gaps.mcar(x, None, 10, 5, 7)})
    found = workloads.scored(hidden, ("linear_fill", "zero_fill"))
    assert "InArrow" not in found._jdf.queryExecution().optimizedPlan().toString()  # measures read stored cells
    assert {(r.method, r.cells) for r in found.collect()} == {("linear_fill", 15), ("zero_fill", 15)}
