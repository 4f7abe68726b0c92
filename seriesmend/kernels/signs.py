"""Sign search on one in-memory matrix (rows: time points, columns: series)."""

from __future__ import annotations

import math
from dataclasses import dataclass
from itertools import product

import numpy as np

from seriesmend.config import SignConfig


@dataclass
class Found:
    signs: np.ndarray
    total: np.ndarray  # the signed column sums
    passes: int  # weight vectors computed or updated
    flips: int
    stable: bool = True  # False where max_passes ended the search


def weights(x: np.ndarray, z: np.ndarray, total: np.ndarray | None = None) -> np.ndarray:
    """What each row's product with all other signed rows comes to."""
    total = z @ x if total is None else total
    return x @ total - z * np.einsum("ij,ij->i", x, x)


def weights_after_flips(x: np.ndarray, v: np.ndarray, z: np.ndarray, flipped: np.ndarray) -> np.ndarray:
    """v after the rows at `flipped` change sign; z holds the signs before. A flipped row's own square never counts."""
    change = -2 * (z[flipped] @ x[flipped])
    out = v + x @ change
    out[flipped] += 2 * z[flipped] * np.einsum("ij,ij->i", x[flipped], x[flipped])
    return out


def anticipate(v: np.ndarray, z: np.ndarray, tol: float = 0.0) -> np.ndarray:
    return np.where(v < -tol, -1, np.where(v > tol, 1, z))


def disagreeing(v: np.ndarray, z: np.ndarray, tol) -> np.ndarray:
    return np.flatnonzero((z * v < 0) & (np.abs(v) > tol))


#: Sums below this share of all rows' norms are rounding: columns of z-scored series sum to zero under equal signs.
VANISHING = 1e-9


#: Passes over this many rows aren't worth a choice among them.
FEW = 1024


def _size(a: np.ndarray) -> float:
    return math.sqrt(a @ a)


class Near:
    """Rows that can turn soon, chosen from rows that can turn later, and so on up to all rows. What rows are held against
    moves with each flip; a row's product with it changes by the row's norm times the way moved at most, so while that is
    below `reach`, no row outside the choice turns."""

    def __init__(self, x, norms, squares):
        self.levels = [(np.arange(len(x)), x, norms, squares, np.inf, np.zeros(x.shape[1]))]
        self.at, self.x, self.norms, self.squares, self.reach, self.held = self.levels[0]

    def far(self, product: np.ndarray, held: np.ndarray) -> np.ndarray:
        """How far `held` may move before each row can turn; less for rounding."""
        far = np.divide(product, self.norms, out=np.full(len(self.at), np.inf), where=self.norms > 0)
        return (1 - 1e-9) * far - 1e-9 * _size(held)

    def narrow(self, rows: np.ndarray, reach: float, held: np.ndarray) -> None:
        reach = min(reach, self.reach - _size(held - self.held))  # nor do those outside the wider choices turn
        self._take((self.at[rows], self.x[rows], self.norms[rows], self.squares[rows], reach, held))

    def _take(self, level) -> None:
        self.levels.append(level)
        self.at, self.x, self.norms, self.squares, self.reach, self.held = level

    def holds(self, held: np.ndarray) -> bool:
        return _size(held - self.held) < self.reach

    def widen(self, held: np.ndarray) -> None:
        """Back to the last choice that holds; all rows always do."""
        while not self.holds(held) and len(self.levels) > 1:
            self.levels.pop()
            self._take(self.levels.pop())


def _multiflips(near: Near, z, total, cfg, limit) -> tuple[int, int]:
    """Flips all rows against the sums at once, until there are none, in z; passes and flips."""
    passes = flips = 0
    x, norms, lead = near.x, near.norms, total  # lead: what rows are held against
    largest = norms.max(initial=0)
    if len(x) and _size(total) <= VANISHING * norms.sum():
        lead = x[norms.argmax()]
    while passes < limit:
        passes += 1
        signs = z[near.at]
        product = signs * (near.x @ lead)
        out = np.flatnonzero(product < -cfg.zero_tol * _size(lead) * largest)
        if not len(out):
            break
        flips += len(out)
        before = lead
        total = lead = total - 2 * (signs[out] @ near.x[out])
        z[near.at[out]] *= -1
        if len(product) > FEW:
            reach = 4 * _size(lead - before)
            soon = np.flatnonzero(near.far(np.abs(product), before) < reach)
            if 2 * len(soon) < len(product):
                near.narrow(soon, reach, before)
        near.widen(lead)
    return passes, flips


def _single_flips(near: Near, z, total, cfg, limit) -> tuple[int, int]:
    """Flips the row that disagrees most, until none does, in z; passes and flips."""
    passes, flips, v = 1, 0, None
    while passes < limit:
        if v is None:
            near.widen(total)
            signs = z[near.at]
            v = near.x @ total - signs * near.squares
            while len(v) > FEW:
                far, k = near.far(signs * v, total), len(v) // 8
                order = np.argpartition(far, k)
                if not far[order[k]] > 0:
                    break
                soon = np.sort(order[:k])
                near.narrow(soon, far[order[k]], total)  # from a choice that holds, so this one does
                signs, v = signs[soon], v[soon]
        agree, floor = signs * v, cfg.zero_tol * _size(total)
        p = int(agree.argmin()) if len(agree) else -1
        if p < 0 or not agree[p] < -floor * near.norms[p]:
            bad = np.flatnonzero(agree < -floor * near.norms)
            if not len(bad):
                break
            p = int(bad[agree[bad].argmin()])
        change = (-2 * signs[p]) * near.x[p]
        v += near.x @ change
        v[p] += 2 * signs[p] * near.squares[p]
        total = total + change
        signs[p] = -signs[p]
        z[near.at[p]] = signs[p]
        flips, passes = flips + 1, passes + 1
        if not near.holds(total):
            v = None
    return passes, flips


def search(x: np.ndarray, start: np.ndarray | None = None, cfg: SignConfig | None = None) -> Found:
    cfg = cfg or SignConfig()
    z = np.ones(len(x), np.int64) if start is None else start.astype(np.int64).copy()
    squares = np.einsum("ij,ij->i", x, x)
    norms = np.sqrt(squares)
    limit = cfg.max_passes or 1 << 62  # each flip raises the objective, so the search ends by itself
    passes = flips = 0
    z = z.astype(float)  # products of floats alone
    total = z @ x
    if cfg.strategy == "multiflip":
        passes, flips = _multiflips(Near(x, norms, squares), z, total, cfg, limit)
        total = z @ x
    if cfg.strategy == "anticipatory":
        v = weights(x, z, total)
        passes += 1
        while passes < limit:
            tol = cfg.zero_tol * norms * np.linalg.norm(total)
            bad = disagreeing(v, z, tol)
            if not len(bad):
                break
            ahead = anticipate(v, z, tol)
            v_ahead = weights_after_flips(x, v, z, np.flatnonzero(ahead != z))
            passes += 1
            if not len(disagreeing(v_ahead, ahead, tol)):
                z = ahead
                break
            p = bad[np.argmax(np.abs(v[bad]))]
            v = weights_after_flips(x, v, z, np.array([p]))
            total = total - 2 * z[p] * x[p]
            z[p] = -z[p]
            flips += 1
            passes += 1
    else:
        more, singles = _single_flips(Near(x, norms, squares), z, total, cfg, limit - passes)
        passes, flips = passes + more, flips + singles
    total = z @ x
    stable = passes < limit or not len(disagreeing(weights(x, z, total), z, cfg.zero_tol * norms * np.linalg.norm(total)))
    return Found(z.astype(np.int64), total, passes, flips, stable)


def best_signs(x: np.ndarray) -> np.ndarray:
    """The global optimum by trying every sign vector; for a few rows."""
    if len(x) > 16:
        raise ValueError("brute force is for 16 rows at most")
    return max((np.array(z) for z in product((1, -1), repeat=len(x))), key=lambda z: (round(float(((z @ x) ** 2).sum()), 9), tuple(z)))
