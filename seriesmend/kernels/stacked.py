"""Recovery of many small matrices at once: the steps of kernels.recovery with a leading axis for the group.

x: groups x rows x series. Matrices of fewer rows are padded with rows of zeros, which change no sum. Signs are
searched by multi-flips; every group follows the path that it would follow alone."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from seriesmend.config import RecoverConfig
from seriesmend.kernels.factors import choose_keep, columns_for
from seriesmend.kernels.recovery import blocks_of, fill
from seriesmend.kernels.signs import VANISHING


@dataclass
class Stacked:
    values: np.ndarray
    iterations: np.ndarray
    keep: np.ndarray
    change: np.ndarray
    status: np.ndarray


def _sums(x: np.ndarray, z: np.ndarray) -> np.ndarray:
    return np.matmul(z[:, None, :].astype(float), x)[:, 0]


def _along(x: np.ndarray, v: np.ndarray) -> np.ndarray:
    return np.matmul(x, v[:, :, None])[:, :, 0]


def search(x: np.ndarray, z: np.ndarray, zero_tol: float) -> tuple[np.ndarray, np.ndarray]:
    """Stable signs of each group and their sums."""
    square = np.einsum("gnm,gnm->gn", x, x)
    norms, total, open_ = np.sqrt(square), _sums(x, z), np.arange(len(x))
    z = z.copy()
    gone = np.flatnonzero(np.linalg.norm(total, axis=1) <= VANISHING * norms.sum(axis=1))
    total[gone] = x[gone, norms[gone].argmax(axis=1)]
    while len(open_):
        u = _along(x[open_], total[open_])
        tol = (zero_tol * np.linalg.norm(total[open_], axis=1) * norms[open_].max(axis=1))[:, None]
        new = np.where(u < -tol, -1, np.where(u > tol, 1, z[open_]))
        open_, new = (a[(new != z[open_]).any(axis=1)] for a in (open_, new))
        z[open_] = new
        total[open_] = _sums(x[open_], new)
    total[gone] = _sums(x[gone], z[gone])
    open_ = np.arange(len(x))
    while len(open_):
        v = _along(x[open_], total[open_]) - z[open_] * square[open_]
        bad = (z[open_] * v < 0) & (np.abs(v) > zero_tol * norms[open_] * np.linalg.norm(total[open_], axis=1)[:, None])
        worst = np.where(bad, np.abs(v), -1.0).argmax(axis=1)
        left = bad.any(axis=1)
        open_, worst = open_[left], worst[left]
        total[open_] -= 2 * z[open_, worst][:, None] * x[open_, worst]
        z[open_, worst] *= -1
    return z, _sums(x, z)


def decompose(x: np.ndarray, keep: int, starts: np.ndarray | None, zero_tol: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """relevance (groups x series x keep), centroids, signs (groups x rows x keep)."""
    g, n, m = x.shape
    relevance, centroids, signs = np.zeros((g, m, keep)), np.zeros((g, keep)), np.ones((g, n, keep), np.int64)
    y, live = x.copy(), np.arange(g)
    least = 1e-12 * np.maximum(1.0, np.abs(x).sum(axis=(1, 2)))
    for j in range(keep):
        start = np.ones((len(live), n), np.int64) if starts is None or j >= starts.shape[2] else starts[live, :, j]
        z, total = search(y[live], start, zero_tol)
        size = np.linalg.norm(total, axis=1)
        big = size > least[live]
        live, z, total, size = live[big], z[big], total[big], size[big]
        if not len(live):
            break
        r = total / size[:, None]
        side = np.where(r[np.arange(len(r)), np.abs(r).argmax(axis=1)] < 0, -1, 1)
        relevance[live, :, j], centroids[live, j], signs[live, :, j] = side[:, None] * r, size, side[:, None] * z
        y[live] -= _along(y[live], r)[:, :, None] * r[:, None, :]
    return relevance, centroids, signs


def recover(x: np.ndarray, miss: np.ndarray, cfg: RecoverConfig) -> Stacked:
    """Each group until it settles, diverges or has had max_iter rounds; settled groups leave the stack."""
    g, n, m = x.shape
    now = np.stack([fill(a, b, cfg.fill) for a, b in zip(x, miss)]) if g else x.astype(float)
    iterations, keeps, changes = np.zeros(g, np.int64), np.full(g, m), np.zeros(g)
    status = np.full(g, "no_gap", object)
    on = np.flatnonzero(miss.any(axis=(1, 2)))
    status[on], changes[on] = "max_iter", np.inf
    parts = miss.sum(axis=(1, 2)) if cfg.norm == "per_cell" else np.array([blocks_of(b) for b in miss])
    signs, grew = None, np.zeros(g, np.int64)
    for it in range(1, cfg.max_iter + 1):
        if not len(on):
            break
        full = it == 1 or cfg.rank.refresh == "each"
        relevance, centroids, found = decompose(now[on], (columns_for(cfg.rank) or m) if full else int(keeps[on].max()), signs, cfg.sign.zero_tol)
        if full:
            keeps[on] = [choose_keep(c, cfg.rank) for c in centroids]
        basis = relevance * (np.arange(relevance.shape[2]) < keeps[on][:, None])[:, None, :]
        new = np.matmul(np.matmul(now[on], basis), basis.transpose(0, 2, 1))
        moved = np.where(miss[on], new - now[on], 0.0)
        before, changes[on] = changes[on], np.sqrt((moved**2).sum(axis=(1, 2)) / np.maximum(parts[on], 1))
        now[on] += moved
        iterations[on] = it
        grew[on] = np.where(changes[on] > before, grew[on] + 1, 0)
        done, lost = changes[on] < cfg.eps, grew[on] >= 3
        status[on[done]], status[on[lost & ~done]] = "converged", "diverged"
        stay = ~(done | lost)
        signs, on = found[stay] if cfg.sign.warm else None, on[stay]
    return Stacked(now, iterations, keeps, changes, status)
