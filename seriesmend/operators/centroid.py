"""Decomposition of a panel too large for one task: the panel is read, never rewritten."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, functions as F

from seriesmend.config import SignConfig
from seriesmend.functions.linalg import matvec, outer_sum, project
from seriesmend.operators.panel import append
from seriesmend.operators.signs import SearchState, final_signs, implied, search
from seriesmend.operators.state import SignStore, pack_bits, sign_at


@dataclass
class Decomposition:
    m: int
    relevance: list[np.ndarray]
    centroids: list[float]
    searches: list[SearchState]
    starts: list[Column | None] = field(default_factory=list)  # of each search
    sides: list[int] = field(default_factory=list)  # -1 where the named answer is the opposite of what was found

    @property
    def stable(self) -> bool:
        """Whether every search ended because no row disagreed, and not by max_passes."""
        return all(s.stable for s in self.searches)

    def implied_starts(self) -> list[Column]:
        """The signs of each column again, from its sums alone."""
        return [implied(self.relevance[:j], side * s.total) for j, (s, side) in enumerate(zip(self.searches, self.sides))]

    def frame(self, spark) -> DataFrame:
        rows = [(j + 1, [float(v) for v in r], float(c)) for j, (r, c) in enumerate(zip(self.relevance, self.centroids))]
        return spark.createDataFrame(rows, "j int, r array<double>, centroid double")


def relevance(total: np.ndarray) -> np.ndarray:
    """The signed column sums at length one; signs and their opposites are one answer, and the one whose largest entry
    is positive is named."""
    r = total / np.linalg.norm(total)
    return -r if r[np.argmax(np.abs(r))] < 0 else r


def decompose(panel: DataFrame, m: int, keep: int | None = None, cfg: SignConfig | None = None, cached: bool = False, starts: list[Column] | None = None) -> Decomposition:
    """panel: seq, x, and with cached a `bits` column (state.pack_bits; null: a new row). starts: of each column, instead."""
    out = Decomposition(m, [], [], [])
    for j in range(keep or m):
        start = sign_at(F.col("bits"), j) if cached else starts[j] if starts and j < len(starts) else None
        state = search(panel, m, cfg, out.relevance, start)
        if state.centroid <= 1e-12:
            break
        out.sides.append(1 if relevance(state.total) @ state.total > 0 else -1)
        out.relevance.append(relevance(state.total))
        out.centroids.append(state.centroid)
        out.searches.append(state)
        out.starts.append(start)
    return out


def loadings(panel: DataFrame, found: Decomposition) -> DataFrame:
    return panel.withColumn("loading", matvec(F.col("x"), found.relevance))


def reconstruct(panel: DataFrame, found: Decomposition, keep: int) -> DataFrame:
    return panel.withColumn("rebuilt", project(F.col("x"), found.relevance[:keep]))


def sign_bits(panel: DataFrame, found: Decomposition) -> DataFrame:
    """group_id, seq, bits: bit j set where the row's sign in column j is +1; what the cache keeps. panel: as it was
    decomposed, with the cached bits that the searches started from, if any."""
    rows = panel
    for j, (state, start) in enumerate(zip(found.searches, found.starts)):
        rows = final_signs(rows, state, found.relevance[:j], start).withColumnRenamed("z", f"__z{j}")
    return rows.select("group_id", "seq", pack_bits([F.col(f"__z{j}") * side > 0 for j, side in enumerate(found.sides)]).alias("bits"))


def decompose_incremental(panel: DataFrame, delta: DataFrame, cache: SignStore | DataFrame, m: int, keep: int | None = None, cfg: SignConfig | None = None) -> tuple[DataFrame, Decomposition]:
    """The panel with the rows of delta (and the bits that the searches started from), and its decomposition from
    cached signs padded with +1. A store gets the signs that were found as its next version."""
    bits = cache.read() if isinstance(cache, SignStore) else cache
    whole = append(panel, delta).join(bits, ["group_id", "seq"], "left")
    found = decompose(whole, m, keep, cfg, cached=True)
    if isinstance(cache, SignStore):
        cache.write(sign_bits(whole, found))
    return whole, found


def gram(panel: DataFrame, m: int) -> np.ndarray:
    flat = panel.agg(outer_sum(F.col("x"), m).alias("g")).first()["g"]
    out = np.zeros((m, m))
    out[np.triu_indices(m)] = flat
    return out + np.triu(out, 1).T


def gram_after(before: np.ndarray, delta: DataFrame) -> np.ndarray:
    """The Gram matrix of the longer panel from that of the shorter one and the new rows alone."""
    return before + gram(delta, len(before))
