"""Methods to compare with, rebuilt from the general published ideas. Each takes a z-scored matrix and its
missing cells and returns the matrix with those cells filled."""

from __future__ import annotations

from dataclasses import replace

import numpy as np

from seriesmend.config import RecoverConfig, SignConfig
from seriesmend.kernels.recovery import fill, recover


class UnsupportedGap(ValueError):
    """The method can't fill gaps of this layout."""


#: What states of recurrences that go side by side may take.
STATE_BYTES = 256 << 20


def _one_series(miss: np.ndarray) -> int:
    found = np.flatnonzero(miss.any(axis=0))
    if len(found) > 1:
        raise UnsupportedGap("one incomplete series at most")
    return int(found[0]) if len(found) else -1


def ar_gradient(x, miss, q: int = 3, lr: float = 0.1):
    """A linear predictor of each series from its last q values, moved by one gradient step a tick."""
    out = np.where(miss, 0.0, x)
    n, m = x.shape
    w = np.full((m, q), 1.0 / q)  # all series go side by side
    for t in range(q, n):
        past = out[t - q : t].T
        guess = np.einsum("ij,ij->i", w, past)
        gone = miss[t]
        step = np.where(gone, 0.0, lr / np.sqrt(t) * (guess - x[t]))
        w = w - step[:, None] * past
        w /= np.where(gone, 1.0, np.maximum(1.0, np.sqrt(np.einsum("ij,ij->i", w, w))))[:, None]
        out[t, gone] = guess[gone]
    return out


def subspace_gradient(x, miss, d: int = 2, lr: float = 0.5):
    """Tracks a d-dimensional subspace row by row with rank-one moves; each row needs d observed values."""
    n, m = x.shape
    d = min(d, m)
    basis = np.linalg.qr(np.random.default_rng(7).standard_normal((m, d)))[0]
    out = np.where(miss, 0.0, x)
    for t in range(n):
        seen = ~miss[t]
        if seen.sum() < d:
            raise UnsupportedGap("a row has fewer observed values than the rank")
        w = np.linalg.lstsq(basis[seen], x[t, seen], rcond=None)[0]
        full = basis @ w
        out[t, ~seen] = full[~seen]
        error = np.where(seen, x[t] - full, 0.0)
        size, weight = np.linalg.norm(error), np.linalg.norm(w)
        if size > 1e-12 and weight > 1e-12:
            step = lr * np.arctan(size / max(np.linalg.norm(full), 1e-12)) / np.sqrt(1 + t / 50)
            basis = basis + np.outer((np.cos(step) - 1) * full / max(np.linalg.norm(full), 1e-12) + np.sin(step) * error / size, w / weight)
        if t % 64 == 63:
            basis = np.linalg.qr(basis)[0]
    return out


def block_stream_pca(x, miss, d: int = 1, block: int = 64):
    """Power iterations over blocks of zero-filled rows, scaled up by their observed share."""
    n, m = x.shape
    d = min(d, m)
    share = np.maximum((~miss).mean(axis=1, keepdims=True), 1 / m)
    rows = np.where(miss, 0.0, x) / share
    basis = np.linalg.qr(np.random.default_rng(11).standard_normal((m, d)))[0]
    for at in range(0, n, block):
        part = rows[at : at + block]
        moved = part.T @ (part @ basis)
        if np.abs(moved).max() > 1e-12:
            basis = np.linalg.qr(moved + 1e-12 * basis)[0]
    return np.where(miss, rows @ basis @ basis.T, x)


def hidden_var_ar(x, miss, forget: float = 0.96, low: float = 0.95, high: float = 0.98, q: int = 3):
    """Follows hidden variables by forgetting updates, forecasts them, and reads the gap from the forecast."""
    hole = _one_series(miss)
    n, m = x.shape
    weight, energy = [np.eye(m)[0]], [1e-3]
    total, held = 1e-3, 1e-3
    history: list[np.ndarray] = []
    coef = np.full(q, 1.0 / q)
    out = np.where(miss, 0.0, x)
    for t in range(n):
        row = out[t].copy()
        if hole >= 0 and miss[t, hole] and len(history) >= q:
            k = min(len(h) for h in history[-q:])
            ahead = coef @ np.array([h[:k] for h in history[-q:]])
            row[hole] = out[t, hole] = float(sum(a * w[hole] for a, w in zip(ahead, weight)))
        rest, hidden = row.copy(), []
        for i in range(len(weight)):
            y = weight[i] @ rest
            energy[i] = forget * energy[i] + y * y
            weight[i] = weight[i] + y * (rest - y * weight[i]) / max(energy[i], 1e-9)
            weight[i] = weight[i] / max(np.linalg.norm(weight[i]), 1e-12)
            y = weight[i] @ rest
            rest = rest - y * weight[i]
            hidden.append(y)
        total, held = forget * total + row @ row, forget * held + float(np.square(hidden).sum())
        if held < low * total and len(weight) < m:
            weight.append(np.eye(m)[len(weight)])
            energy.append(1e-3)
        elif held > high * total and len(weight) > 1:
            weight.pop()
            energy.pop()
        if len(history) >= q and not miss[t].any():
            past = np.array([h[0] for h in history[-q:]])
            coef = coef - 0.1 / np.sqrt(t + 1) * (coef @ past - hidden[0]) * past
            coef /= max(1.0, np.abs(coef).sum())
        history.append(np.array(hidden))
    return out


def pattern_match(x, miss, ell: int = 8, k: int = 3, refs: int = 2):
    """Fills a tick with the mean of the target at the k past places whose reference patterns are nearest
    and don't overlap; the places of least total distance come from a table over their number."""
    hole = _one_series(miss)
    out = np.where(miss, 0.0, x)
    if hole < 0:
        return out
    seen = ~miss[:, hole]
    others = [j for j in range(x.shape[1]) if j != hole]
    close = [abs(np.corrcoef(x[seen, hole], x[seen, j])[0, 1]) if seen.sum() > 2 and x[seen, j].std() > 0 and x[seen, hole].std() > 0 else 0.0 for j in others]
    chosen = [others[i] for i in np.argsort(-np.nan_to_num(np.array(close)), kind="stable")[:refs]]
    ref = x[:, chosen]
    for t in np.flatnonzero(miss[:, hole]):
        if t < 2 * ell:
            continue
        ends = np.arange(ell - 1, t - ell + 1)
        ends = ends[seen[ends]]
        if not len(ends):
            continue
        windows = np.lib.stride_tricks.sliding_window_view(ref, ell, axis=0)
        distance = np.sqrt(((windows[ends - ell + 1] - windows[t - ell + 1]) ** 2).sum(axis=(1, 2)))
        cost, picks = np.full((k + 1, len(ends) + 1), np.inf), np.zeros((k + 1, len(ends) + 1), bool)
        cost[0] = 0
        before = np.searchsorted(ends, ends - ell, side="right")
        for c in range(1, k + 1):
            for i in range(1, len(ends) + 1):
                take = cost[c - 1, before[i - 1]] + distance[i - 1]
                picks[c, i] = take < cost[c, i - 1]
                cost[c, i] = min(take, cost[c, i - 1])
        c = max((c for c in range(1, k + 1) if np.isfinite(cost[c, -1])), default=0)
        i, found = len(ends), []
        while c and i:
            if picks[c, i]:
                found.append(ends[i - 1])
                i, c = before[i - 1], c - 1
            else:
                i -= 1
        if found:
            out[t, hole] = out[found, hole].mean()
    return out


def recurrent_net(x, miss, h: int = 32, rho: float = 0.9, ridge: float = 1e-2, seed: int = 5):
    """Fixed random recurrences forward and backward and a ridge readout: a declared simplification of a
    trained two-way network with a layer across series."""
    rng = np.random.default_rng(seed)
    n, m = x.shape
    base = fill(x, miss)
    out = base.copy()

    def recurrence():
        w_in, w = rng.standard_normal(h), rng.standard_normal((h, h))
        return w_in, w * (rho / max(np.abs(np.linalg.eigvals(w))))

    def states(w_in, w, series):
        """series: a row for each recurrence; all of them go side by side."""
        s, all_ = np.zeros((len(w), h, 1)), np.empty((len(w), n, h))
        for t in range(n):
            all_[:, t] = s[..., 0]
            s = np.tanh(w_in * series[:, t, None, None] + w @ s)
        return all_

    holed = np.flatnonzero(miss.any(axis=0))
    few = max(1, STATE_BYTES // max(1, 16 * n * h))
    for at in range(0, len(holed), few):
        part = holed[at : at + few]
        w_in, w = map(np.array, zip(*[recurrence() for _ in range(2 * len(part))]))
        both = states(w_in[..., None], w, np.stack([s for j in part for s in (base[:, j], base[::-1, j])]))
        for i, j in enumerate(part):
            features = np.hstack([both[2 * i], both[2 * i + 1][::-1], np.delete(base, j, axis=1), np.ones((n, 1))])
            seen = ~miss[:, j]
            f = features[seen]
            readout = np.linalg.solve(f.T @ f + ridge * len(f) * np.eye(f.shape[1]), f.T @ x[seen, j])
            out[~seen, j] = features[~seen] @ readout
    return out


def decompose_rescan(x, miss, chunk: int = 8, cfg: RecoverConfig | None = None):
    """Recovers after every arrival of `chunk` rows, each time from all-ones signs; an arrival
    without gaps needs no search. An arrival is a few rows, not one, as each costs a search of all rows so far."""
    cfg = replace(cfg or RecoverConfig(), sign=SignConfig("single_flip", warm=False))
    now, left = x.copy(), miss.copy()
    for stop in [*range(chunk, len(x), chunk), len(x)]:
        now[:stop] = recover(now[:stop], left[:stop], cfg).values
        left[:stop] = False
    return now


def batch_recover(x, miss, cfg: RecoverConfig | None = None):
    """The whole history at once, cold signs in every iteration."""
    return recover(x, miss, replace(cfg or RecoverConfig(), sign=SignConfig(warm=False))).values


def svd_recover(x, miss, cfg: RecoverConfig | None = None):
    return recover(x, miss, cfg, factors="svd").values


def centroid_recover(x, miss, cfg: RecoverConfig | None = None):
    return recover(x, miss, cfg).values


def zero_fill(x, miss):
    return np.where(miss, 0.0, x)


def last_value(x, miss):
    out = np.where(miss, np.nan, x)
    for t in range(1, len(out)):
        out[t] = np.where(np.isnan(out[t]), out[t - 1], out[t])
    return np.nan_to_num(out)


def linear_fill(x, miss):
    return fill(x, miss)


def knn_rows(x, miss, k: int = 5):
    """Mean of the cell over the k complete rows nearest in the observed columns."""
    out, whole = np.where(miss, 0.0, x), x[~miss.any(axis=1)]
    for t in np.flatnonzero(miss.any(axis=1)):
        seen = ~miss[t]
        if seen.any() and len(whole):
            distance = ((whole[:, seen] - x[t, seen]) ** 2).sum(axis=1)
            near = np.arange(len(whole))
            if k < len(whole):  # ties included; only these are sorted
                near = np.flatnonzero(distance <= np.partition(distance, k - 1)[k - 1])
            near = near[np.argsort(distance[near], kind="stable")[:k]]
            out[t, ~seen] = whole[near][:, ~seen].mean(axis=0)
    return out


METHODS = {f.__name__: f for f in (centroid_recover, ar_gradient, subspace_gradient, block_stream_pca, hidden_var_ar, pattern_match, recurrent_net, decompose_rescan, batch_recover, svd_recover, zero_fill, last_value, linear_fill, knn_rows)}
