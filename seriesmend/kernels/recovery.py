"""Recovery of missing cells of one in-memory matrix."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from seriesmend.config import FillConfig, RecoverConfig
from seriesmend.kernels.factors import choose_keep, columns_for, decompose, svd_factors


@dataclass
class Recovered:
    values: np.ndarray
    iterations: int
    keep: int
    change: float
    status: str  # converged, max_iter, diverged, no_gap
    blackout: bool
    signs: np.ndarray | None
    passes: int


def fill(x: np.ndarray, miss: np.ndarray, cfg: FillConfig | None = None) -> np.ndarray:
    cfg = cfg or FillConfig()
    out = np.where(miss, 0.0, x)
    at = np.arange(len(x))
    for j in range(x.shape[1]):
        seen = at[~miss[:, j]]
        if not len(seen):
            continue
        gap = at[miss[:, j]]
        inner = gap[(gap > seen[0]) & (gap < seen[-1])]
        if cfg.interior == "linear":
            out[inner, j] = np.interp(inner, seen, x[seen, j])
        outer = gap[(gap < seen[0]) | (gap > seen[-1])]
        if cfg.edge == "nearest" or (cfg.edge == "linear" and len(seen) < 2):
            out[outer, j] = np.interp(outer, seen, x[seen, j])
        elif cfg.edge == "linear":
            for side, (a, b) in ((outer[outer < seen[0]], seen[:2]), (outer[outer > seen[-1]], seen[-2:])):
                slope = (x[b, j] - x[a, j]) / (b - a)
                out[side, j] = x[a, j] + slope * (side - a)
    return out


def blocks_of(miss: np.ndarray) -> int:
    return int((miss & ~np.vstack([np.zeros((1, miss.shape[1]), bool), miss[:-1]])).sum())


def recover(x: np.ndarray, miss: np.ndarray, cfg: RecoverConfig | None = None, cache: np.ndarray | None = None, factors: str = "centroid") -> Recovered:
    """Fill, then decompose, truncate, and overwrite missing cells until they settle.

    factors='svd' takes singular vectors instead; sign.warm=False starts every search from ones."""
    cfg = cfg or RecoverConfig()
    now = fill(x, miss, cfg.fill)
    blackout = bool(miss.all(axis=1).any())
    if not miss.any():
        return Recovered(now, 0, x.shape[1], 0.0, "no_gap", blackout, cache, 0)
    rows = np.flatnonzero(miss.any(axis=1))
    cells, part = miss[rows], now[rows]
    parts = cells.sum() if cfg.norm == "per_cell" else blocks_of(miss)
    keep, passes, grew, change, status, it = None, 0, 0, np.inf, "max_iter", 0
    for it in range(1, cfg.max_iter + 1):
        if factors == "svd":
            vectors, sizes = svd_factors(now)
            signs = cache
        else:
            full = keep is None or cfg.rank.refresh == "each"
            found = decompose(now, columns_for(cfg.rank) if full else keep, cfg.sign, cache)
            vectors, sizes, signs = found.relevance, found.centroids, found.signs
            passes += found.passes
        if keep is None or cfg.rank.refresh == "each":
            keep = choose_keep(sizes, cfg.rank)
        basis = vectors[:, :keep]
        new = (part @ basis @ basis.T)[cells]
        before = change
        change = float(np.sqrt(((new - part[cells]) ** 2).sum() / max(parts, 1)))
        part[cells] = new
        now[rows] = part
        cache = signs if cfg.sign.warm else None
        if change < cfg.eps:
            status = "converged"
            break
        grew = grew + 1 if change > before else 0
        if grew >= 3:
            status = "diverged"
            break
    return Recovered(now, it, keep, change, status, blackout, cache, passes)
