"""Wider panels from a given one: weighted means of lagged series, noise, smoothing, shuffled blocks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F


def _unit(*c):
    return F.pmod(F.xxhash64(*c), F.lit(1 << 20)) / F.lit(float(1 << 20))


def widen(long: DataFrame, m_target: int, seed: int = 1, noise: float = 0.2, smooth: float = 0.5, block: int = 10) -> DataFrame:
    """long with series up to m_target: each new one the weighted mean of three old ones after a lag each, plus
    normal noise (Box and Muller over hashes), smoothed over three ticks, its blocks of ten in another order."""
    m = F.max("series_ix").over(Window.partitionBy("group_id"))
    rows = long.withColumn("m", m)
    new = F.explode(F.sequence(F.col("m") + 1, F.greatest(F.lit(m_target), F.col("m") + 1))).alias("to")
    picks = rows.select("group_id", "m").distinct().select("group_id", "m", new).where(F.col("to") <= m_target)
    picks = picks.select("group_id", "to", F.explode(F.sequence(F.lit(1), F.lit(3))).alias("k"), "m")
    picks = picks.select("group_id", "to", (F.pmod(F.xxhash64("to", "k", F.lit(seed)), F.col("m")) + 1).cast("int").alias("series_ix"), (_unit("to", "k", F.lit(seed + 1)) + 0.1).alias("w"), F.pmod(F.xxhash64("k", "to"), F.lit(4)).alias("lag"))
    moved = long.join(picks, ["group_id", "series_ix"]).withColumn("seq", F.col("seq") + F.col("lag"))
    base = moved.groupBy("group_id", "seq", "to").agg((F.sum(F.col("w") * F.col("value")) / F.sum("w")).alias("v"))
    base = base.join(long.select("group_id", "seq").distinct(), ["group_id", "seq"])
    u, v = _unit("seq", "to", F.lit(seed + 2)), _unit("seq", "to", F.lit(seed + 3))
    normal = F.sqrt(-2 * F.log(u + F.lit(1e-9))) * F.cos(2 * F.pi() * v)
    noisy = base.withColumn("v", F.col("v") + noise * normal)
    shifted = noisy.select("group_id", "to", F.explode(F.array(*[F.struct((F.col("seq") + d).alias("seq"), (F.lit(smooth * (1 - smooth) ** d) * F.col("v")).alias("part"), F.lit(smooth * (1 - smooth) ** d).alias("w")) for d in range(3)])).alias("p"))
    soft = shifted.groupBy("group_id", "to", F.col("p.seq").alias("seq")).agg((F.sum("p.part") / F.sum("p.w")).alias("value")).join(noisy.select("group_id", "to", "seq"), ["group_id", "to", "seq"])
    last = soft.groupBy("group_id").agg(F.max("seq").alias("n"))
    at, whole = F.floor((F.col("seq") - 1) / block), F.greatest(F.floor(F.col("n") / block), F.lit(1))
    # blocks trade places by a multiplier that is prime to any smaller number of blocks; a last block that is cut off stays
    there = F.pmod(at * F.lit(1_000_003) + F.col("to") * 7 + 3, whole) * block + F.pmod(F.col("seq") - 1, F.lit(block)) + 1
    soft = soft.join(last, "group_id").withColumn("seq", F.when(at < whole, there).otherwise(F.col("seq")).cast("long"))
    return long.select("group_id", "seq", "series_ix", "value").unionByName(soft.select("group_id", "seq", F.col("to").cast("int").alias("series_ix"), "value"))
