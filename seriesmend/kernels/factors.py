"""Factors of one in-memory matrix, and how many of them to keep."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from seriesmend.config import RankConfig, SignConfig
from seriesmend.kernels.signs import search


ROWS = 512


@dataclass
class Factors:
    loading: np.ndarray
    relevance: np.ndarray
    centroids: np.ndarray
    signs: np.ndarray  # a column for each factor
    passes: int
    flips: int


def decompose(x: np.ndarray, keep: int | None = None, cfg: SignConfig | None = None, cache: np.ndarray | None = None) -> Factors:
    """Column by column: signs, relevance, deflation by projection. cache: signs of earlier rows, padded with +1."""
    cfg = cfg or SignConfig()
    n, m = x.shape
    keep = m if keep is None else min(keep, m)
    relevance, centroids, signs = np.zeros((m, keep)), np.zeros(keep), np.ones((n, keep), np.int64)
    y, passes, flips = x.astype(float), 0, 0  # a copy
    for j in range(keep):
        start = None
        if cfg.warm and cache is not None and j < cache.shape[1]:
            start = np.concatenate([cache[:n, j], np.ones(max(0, n - len(cache)), np.int64)])
        found = search(y, start, cfg)
        passes, flips, size = passes + found.passes, flips + found.flips, np.linalg.norm(found.total)
        if size <= 1e-12 * max(1.0, np.abs(x).sum()):
            break
        r = found.total / size
        flip = -1 if r[np.argmax(np.abs(r))] < 0 else 1  # signs and their opposites are one answer; this one is named
        relevance[:, j], centroids[j], signs[:, j] = flip * r, size, flip * found.signs
        r = relevance[:, j]
        for at in range(0, n, ROWS):  # a block stays in the cache
            part = y[at : at + ROWS]
            part -= np.outer(part @ r, r)
    return Factors(x @ relevance, relevance, centroids, signs, passes, flips)


def entropy_keep(centroids: np.ndarray) -> int:
    m = len(centroids)
    power = centroids**2
    if m == 1 or power.sum() == 0:
        return 1
    p = power / power.sum()
    even = -(p[p > 0] * np.log(p[p > 0])).sum() / np.log(m)
    return int(np.clip(np.searchsorted(np.cumsum(p), even - 1e-12) + 1, 1, m - 1))


def energy_keep(centroids: np.ndarray, fraction: float) -> int:
    p = np.cumsum(centroids**2) / max((centroids**2).sum(), 1e-300)
    return int(np.clip(np.searchsorted(p, fraction - 1e-12) + 1, 1, len(centroids)))


def columns_for(cfg: RankConfig) -> int | None:
    """How many columns the rule has to see; None for all."""
    return cfg.keep if cfg.rule == "fixed" else None


def choose_keep(centroids: np.ndarray, cfg: RankConfig) -> int:
    keep = cfg.keep if cfg.rule == "fixed" else energy_keep(centroids, cfg.fraction) if cfg.rule == "energy" else entropy_keep(centroids)
    if cfg.max_keep_fraction:
        keep = min(keep, max(1, int(cfg.max_keep_fraction * len(centroids))))
    return max(1, min(int(keep or 1), len(centroids)))


def svd_factors(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Right singular vectors and singular values, from the Gram matrix."""
    values, vectors = np.linalg.eigh(x.T @ x)
    order = np.argsort(-values)
    return vectors[:, order], np.sqrt(np.maximum(values[order], 0))
