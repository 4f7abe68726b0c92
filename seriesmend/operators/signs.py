"""Sign search over a panel too large for one task.

Weights are never stored: a row's weight is its product with S, the signed column sums (m numbers), less its
own square. A pass is one aggregate: S goes out with the plan, and back come the number of disagreeing rows,
the worst of them, and the sums under the look-ahead. Signs in between are implied by the start, the last
accepted S and the few rows flipped since, so nothing of the panel's length is written while searching."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, functions as F

from seriesmend.config import SignConfig
from seriesmend.functions.linalg import norm2, residual, unrolled_dot, vector_sum
from seriesmend.kernels.signs import VANISHING
from seriesmend.operators.state import sign_at


@dataclass
class SearchState:
    """z of a row: its start, or the sign of its product with `multi`; then -1 times that if flipped. With
    ahead_of (sums, flipped rows) the signs are the look-ahead of the signs those describe."""

    total: np.ndarray
    passes: int = 0
    flips: int = 0
    flipped: list[int] = field(default_factory=list)
    multi: np.ndarray | None = None
    ahead_of: tuple[np.ndarray, tuple[int, ...]] | None = None
    stable: bool = False

    @property
    def centroid(self) -> float:
        return float(np.linalg.norm(self.total))


def weight(y: Column, z: Column, total) -> Column:
    return unrolled_dot(y, total) - z * norm2(y)


def anticipate(v: Column, z: Column) -> Column:
    return F.when(v < 0, F.lit(-1)).when(v > 0, F.lit(1)).otherwise(z)


def weights(panel: DataFrame, total, z: str = "z") -> DataFrame:
    """panel with v, each row's full weight."""
    return panel.withColumn("v", weight(F.col("x"), F.col(z), total))


def weights_after_flips(panel: DataFrame, change, flipped: Column, z: str = "z", v: str = "v") -> DataFrame:
    """v after rows change sign: change is the sum of -2 z x over them; a flipped row's own share is taken out."""
    moved = F.col(v) + unrolled_dot(F.col("x"), change)
    return panel.withColumn("v_after", F.when(flipped, moved + 2 * F.col(z) * norm2(F.col("x"))).otherwise(moved))


def centroid_sum(panel: DataFrame, m: int, z: str | None = None) -> np.ndarray:
    return np.array(panel.agg(vector_sum(F.col("x"), m, F.col(z) if z else None).alias("s")).first()["s"], float)


def objective(panel: DataFrame, m: int, z: str = "z") -> float:
    """The quadratic form of the signs with products of different rows, from sums alone."""
    row = panel.agg(vector_sum(F.col("x"), m, F.col(z)).alias("s"), F.sum(norm2(F.col("x"))).alias("q")).first()
    return float(np.square(row["s"]).sum() - row["q"])


def signs_expr(y: Column, start: Column, state: SearchState) -> Column:
    flip = lambda z, rows: F.when(F.col("seq").isin(list(rows)), -z).otherwise(z) if rows else z
    if state.ahead_of:
        z = flip(start, state.ahead_of[1])
        return anticipate(weight(y, z, state.ahead_of[0]), z)
    return flip(start if state.multi is None else anticipate(unrolled_dot(y, state.multi), start), state.flipped)


def _weighed(rows: DataFrame, z: Column, total) -> tuple[DataFrame, Column]:
    """rows (with __y) and their signs and weights, and which of them disagree."""
    rows = rows.withColumn("__z", z).withColumn("__v", weight(F.col("__y"), F.col("__z"), total))
    return rows, F.col("__z") * F.col("__v") < -1e-12 * F.sqrt(norm2(F.col("__y"))) * float(np.linalg.norm(total))


def _summary(rows: DataFrame, z: Column, total, m: int):
    """One pass: disagreements, the worst row (ties: smallest seq), and the sums under the look-ahead."""
    rows, bad = _weighed(rows, z, total)
    ahead = anticipate(F.col("__v"), F.col("__z"))
    return rows.agg(
        F.sum(F.when(bad, 1).otherwise(0)).alias("bad"),
        F.max(F.when(bad, F.struct(F.abs("__v").alias("size"), (-F.col("seq")).alias("late"), F.col("__z").alias("z"), F.col("__y").alias("y")))).alias("worst"),
        vector_sum(F.col("__y"), m, ahead).alias("ahead"),
    ).first()


def _lead(rows: DataFrame, total: np.ndarray) -> np.ndarray | None:
    """Where the sums vanish but for rounding, the row of greatest norm (ties: smallest seq), so that no search hangs on
    the order in which rows are added up; else None."""
    size = F.sqrt(norm2(F.col("__y")))
    found = rows.agg(F.sum(size).alias("all"), F.max_by("__y", F.struct(size, -F.col("seq"))).alias("y")).first()
    return np.array(found["y"], float) if found["all"] and np.linalg.norm(total) <= VANISHING * found["all"] else None


def _polish(rows: DataFrame, start: Column, state: SearchState, limit: int, most: int) -> None:
    """Single flips until none disagrees. A pass brings the `most` worst rows, which are flipped one by one as
    long as they disagree with the sums as these change; each flip raises the objective."""
    while state.passes < limit:
        weighed, bad = _weighed(rows, signs_expr(F.col("__y"), start, state), state.total)
        worst = weighed.where(bad).select("seq", "__z", "__y", F.abs("__v").alias("size")).orderBy(F.desc("size"), "seq").limit(most).collect()
        state.passes += 1
        if not worst:
            state.stable = True
            return
        for row in worst:
            y = np.array(row["__y"], float)
            if row["__z"] * (y @ state.total - row["__z"] * (y @ y)) < 0:
                state.total = state.total - 2 * row["__z"] * y
                state.flipped = [*set(state.flipped) ^ {row["seq"]}]
                state.flips += 1


def search(panel: DataFrame, m: int, cfg: SignConfig | None = None, basis=(), start: Column | None = None) -> SearchState:
    """panel: seq, x of one group. basis: relevance vectors already found; rows are deflated on the fly."""
    cfg = cfg or SignConfig()
    start = F.lit(1) if start is None else start
    y = F.col("__y")
    rows = panel.withColumn("__y", residual(F.col("x"), basis))
    sums = lambda z: np.array(rows.agg(vector_sum(y, m, z).alias("s")).first()["s"], float)
    state = SearchState(sums(start), passes=1)
    limit = cfg.max_passes or (1 << 62)  # each flip raises the objective, so the search ends by itself
    if cfg.strategy == "multiflip":
        if limit > 1 and (lead := _lead(rows, state.total)) is not None:
            state.total = lead
        while state.passes < limit:
            new = sums(anticipate(unrolled_dot(y, state.total), signs_expr(y, start, state)))
            state.passes += 1
            same = np.linalg.norm(new - state.total) <= 1e-12 * np.linalg.norm(new)
            state.multi, state.total = state.total, new  # signs depend on the last sums alone, but for exact zeros
            if same:
                break
        _polish(rows, start, state, limit, cfg.polish)
        return state
    while state.passes < limit:
        z = signs_expr(y, start, state)
        found = _summary(rows, z, state.total, m)
        state.passes += 1
        if not found["bad"]:
            state.stable = True
            break
        if cfg.strategy == "anticipatory":
            ahead = np.array(found["ahead"], float)
            after = _summary(rows, anticipate(weight(y, z, state.total), z), ahead, m)
            state.passes += 1
            if not after["bad"]:
                return SearchState(ahead, state.passes, state.flips, ahead_of=(state.total, tuple(state.flipped)), stable=True)
        worst = found["worst"]
        state.total = state.total - 2 * worst["z"] * np.array(worst["y"], float)
        state.flipped = [*set(state.flipped) ^ {-worst["late"]}]
        state.flips += 1
    return state


def seeded_start(panel: DataFrame, m: int, basis=(), share: int = 64) -> Column | None:
    """A start for search: the signs that the sums of a multi-flip search over one row in `share` imply. Only the start
    is sampled; the search from it weighs every row. None where no row falls into the sample."""
    few = panel.where(F.pmod(F.xxhash64("seq"), F.lit(share)) == 0)
    if few.isEmpty():
        return None
    return implied(basis, search(few, m, SignConfig("multiflip"), basis).total)


def final_signs(panel: DataFrame, state: SearchState, basis=(), start: Column | None = None) -> DataFrame:
    """panel with z."""
    start = F.lit(1) if start is None else start
    rows = panel.withColumn("__y", residual(F.col("x"), basis))
    return rows.withColumn("z", signs_expr(F.col("__y"), start, state).cast("int")).drop("__y")


def implied(basis, total) -> Column:
    """The stable signs that belong to these sums, of a row with x. Where no row disagrees, z (x S) is at least the
    row's own square, so z is the sign of x S: a decomposition keeps its signs in m numbers a column."""
    return anticipate(unrolled_dot(residual(F.col("x"), basis), total), F.lit(1))


def disagreeing(panel: DataFrame, m: int, z: str = "z") -> int:
    """How many rows disagree with their weights."""
    rows, bad = _weighed(panel.withColumn("__y", F.col("x")), F.col(z), centroid_sum(panel, m, z))
    return rows.agg(F.count_if(bad).alias("n")).first()["n"]


def is_stable(panel: DataFrame, m: int, z: str = "z") -> bool:
    """Whether the signs are the best that single flips reach."""
    return disagreeing(panel, m, z) == 0


def warm_start(panel: DataFrame, cached: DataFrame, column: int = 0) -> DataFrame:
    """panel with `start`: the cached sign of the row in this column, or +1 for a new row."""
    bits = cached.select("group_id", "seq", "bits")
    return panel.join(bits, ["group_id", "seq"], "left").withColumn("start", sign_at(F.col("bits"), column)).drop("bits")


def apply_signature(panel: DataFrame, z: str = "z") -> DataFrame:
    """Rows multiplied by their signs; all-ones on the result stands for z on the panel."""
    return panel.withColumn("x", F.transform("x", lambda v: v * F.col(z)))


def brute_force(panel: DataFrame, m: int, n: int) -> DataFrame:
    """mask, size2: the sign vectors of greatest squared sum among all 2^n, n <= 16 (bit seq - 1 set: -1)."""
    if n > 16:
        raise ValueError("brute force is for 16 rows at most")
    masks = panel.sparkSession.range(1 << n).select(F.col("id").alias("mask"))
    z = F.when(F.expr("shiftright(mask, cast(seq as int) - 1) & 1") == 1, -1).otherwise(1)
    sums = masks.join(F.broadcast(panel.select("seq", "x"))).groupBy("mask").agg(vector_sum(F.col("x"), m, z).alias("s"))  # at most 16 rows
    return sums.select("mask", norm2(F.col("s")).alias("size2"))
