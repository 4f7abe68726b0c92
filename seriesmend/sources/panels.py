"""Panels over the given tables. Each function: (spark, sf_dir) -> group_id, seq, t, x."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.operators.panel import from_measures, number

TYPES = ("click", "error", "purchase", "signup", "view")
PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _one(df: DataFrame) -> DataFrame:
    return df.withColumn("group_id", F.lit("all"))


def _month(t: str = "t"):
    return F.date_trunc("year", t)


def _with_distinct(lines: DataFrame, keys: list[str], found: DataFrame, counts: dict[str, str]) -> DataFrame:
    """found, a row for each of keys, with the distinct values of columns (name to column). Each count is an aggregate of
    its own: one aggregate of them all makes a row of every line for each count, with all sums carried along."""
    for name, column in counts.items():
        of = lines.select(*keys, column).distinct().groupBy(*keys).agg(F.count(column).alias(name)).alias("of")
        found = found.alias("found")
        same = [F.col(f"found.{k}").eqNullSafe(F.col(f"of.{k}")) for k in keys]
        found = found.join(of, same).select("found.*", name)
    return found


def lineitem_measures(spark: SparkSession, sf_dir: str, unit: str = "day") -> DataFrame:
    """Ten measures of the lines shipped each day (or week)."""
    price, qty = F.col("l_extendedprice"), F.col("l_quantity")
    lines = table(spark, sf_dir, "lineitem").withColumn("t", F.date_trunc(unit, "l_shipdate"))
    rows = lines.groupBy("t").agg(
        F.count("*").alias("m1"),
        F.sum(qty).alias("m2"),
        F.sum(price).alias("m3"),
        F.sum(price * (1 - F.col("l_discount"))).alias("m4"),
        F.sum(price * F.col("l_tax")).alias("m5"),
        F.sum("l_discount").alias("m8"),
        F.sum("l_tax").alias("m9"),
        F.sum(F.when(F.col("l_linestatus") == "F", qty).otherwise(0.0)).alias("m10"),
    )
    rows = _with_distinct(lines, ["t"], rows, {"m6": "l_partkey", "m7": "l_suppkey"})
    return from_measures(_one(rows), [f"m{i}" for i in range(1, 11)], _month())


def lineitem_lagged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The day's price sum smoothed over 2k + 1 days, lagged k days, with alternating sign, k = 0..4.

    Each day adds to the series and days that it reaches; sums then need no window over all days."""
    prices = table(spark, sf_dir, "lineitem").groupBy(F.date_trunc("day", "l_shipdate").alias("t")).agg(F.sum("l_extendedprice").alias("m3"))
    base = from_measures(_one(prices), ["m3"], _month()).select("group_id", "seq", "t", F.col("x")[0].alias("v"))
    reach = F.explode(F.expr("flatten(transform(sequence(0, 4), k -> transform(sequence(0, 2 * k), j -> struct(k as k, seq + k + j as at))))")).alias("r")
    sums = base.select("v", reach).groupBy(F.col("r.at").alias("at"), F.col("r.k").alias("k")).agg(F.sum("v").alias("s"), F.count("*").alias("c")).where("c = 2 * k + 1")
    value = F.when(F.col("k") % 2 == 0, 1.0).otherwise(-1.0) * F.col("s") / F.col("c")
    wide = sums.groupBy("at").pivot("k", [0, 1, 2, 3, 4]).agg(F.first(value))
    rows = wide.join(base.select("group_id", "t", F.col("seq").alias("at")), "at").where(F.col("4").isNotNull())
    return from_measures(rows, ["0", "1", "2", "3", "4"], _month())


def lineitem_wide(spark: SparkSession, sf_dir: str, unit: str = "week") -> DataFrame:
    """Nine measures of each of seven line numbers; the discount sum is negated."""
    price, qty, disc = F.col("l_extendedprice"), F.col("l_quantity"), F.col("l_discount")
    measures = [F.count("*"), F.sum(qty), F.sum(price), F.sum(price * (1 - disc)), F.sum(price * F.col("l_tax")), -F.sum(disc), F.sum("l_tax"), F.sum(qty * disc)]
    lines = table(spark, sf_dir, "lineitem").withColumn("t", F.date_trunc(unit, "l_shipdate")).withColumn("line", F.col("l_linenumber"))
    cells = lines.groupBy("t", "line").agg(F.array(*[m.cast("double") for m in measures]).alias("sums"))
    cells = _with_distinct(lines, ["t", "line"], cells, {"suppliers": "l_suppkey"}).select("t", "line", F.concat("sums", F.array(F.col("suppliers").cast("double"))).alias("v"))
    rows = cells.groupBy("t").pivot("line", list(range(1, 8))).agg(F.first("v"))
    none = F.array_repeat(F.lit(None).cast("double"), 9)
    x = F.concat(*[F.coalesce(F.col(str(i)), none) for i in range(1, 8)])
    return number(_one(rows).select("group_id", "t", x.alias("x")), _month()).select("group_id", "seq", "t", "x")


def events_type_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Average value of each hour and event type; hours without an event of a type are missing."""
    events = table(spark, sf_dir, "events").select(F.date_trunc("hour", "ts").alias("t"), "event_type", "value")
    bounds = events.agg(F.min("t").alias("a"), F.max("t").alias("b"))
    hours = bounds.select(F.explode(F.expr("sequence(a, b, interval 1 hour)")).alias("t"))
    wide = events.groupBy("t").pivot("event_type", list(TYPES)).agg(F.avg("value"))
    return from_measures(_one(hours.join(wide, "t", "left")), list(TYPES), _month())


def events_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six measures of each hour's events."""
    events = table(spark, sf_dir, "events")
    rows = events.groupBy(F.date_trunc("hour", "ts").alias("t")).agg(
        F.count("*").alias("m1"), F.sum("value").alias("m2"), F.avg("value").alias("m3"), F.max("value").alias("m4"), F.countDistinct("user_id").alias("m5"),
        F.sum(F.when(F.col("event_type").isin("view", "click"), F.col("value")).otherwise(0.0)).alias("m6"),
    )
    return from_measures(_one(rows), [f"m{i}" for i in range(1, 7)], _month())


def embedding_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """P5: one row for each vector, one series for each dimension."""
    rows = table(spark, sf_dir, "embeddings").select(F.timestamp_seconds("vec_id").cast("timestamp_ntz").alias("t"), F.col("embedding").cast("array<double>").alias("x"), "vec_id")
    return number(_one(rows), F.floor(F.col("vec_id") / 4096), order="vec_id").select("group_id", "seq", "t", "x")


def orders_priority(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Count and price sum of each order day and priority."""
    orders = table(spark, sf_dir, "orders")
    wide = orders.groupBy(F.date_trunc("day", "o_orderdate").alias("t")).pivot("o_orderpriority", list(PRIORITIES)).agg(F.count(F.lit(1)).alias("n"), F.sum("o_totalprice").alias("s"))
    return from_measures(_one(wide), [f"`{p}_{k}`" for p in PRIORITIES for k in ("n", "s")], _month())


def user_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A group for each user; average value of each day and event type."""
    events = table(spark, sf_dir, "events").select(F.col("user_id").cast("string").alias("group_id"), F.date_trunc("day", "ts").alias("t"), "event_type", "value")
    bounds = events.agg(F.min("t").alias("a"), F.max("t").alias("b"))
    days = bounds.select(F.explode(F.expr("sequence(a, b, interval 1 day)")).alias("t"))
    grid = events.select("group_id").distinct().join(F.broadcast(days))  # a calendar: its size is that of the time range
    wide = events.groupBy("group_id", "t").pivot("event_type", list(TYPES)).agg(F.avg("value"))
    return from_measures(grid.join(wide, ["group_id", "t"], "left"), list(TYPES), _month())


def supplier_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A group for each region; price sum of each month and nation, nations by rank of key."""
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey").join(table(spark, sf_dir, "region").select(F.col("r_regionkey").alias("n_regionkey"), "r_name"), "n_regionkey")
    places = nation.groupBy("r_name").agg(F.sort_array(F.collect_list("n_nationkey")).alias("keys"))
    nation = nation.join(places, "r_name").select("n_nationkey", F.col("r_name").alias("group_id"), F.array_position("keys", F.col("n_nationkey")).alias("place"))
    suppliers = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("n_nationkey")).join(nation, "n_nationkey")
    lines = table(spark, sf_dir, "lineitem").select("l_suppkey", F.date_trunc("month", "l_shipdate").alias("t"), "l_extendedprice")
    wide = lines.join(suppliers, "l_suppkey").groupBy("group_id", "t").pivot("place", [1, 2, 3, 4, 5]).agg(F.sum("l_extendedprice"))
    return from_measures(wide, ["1", "2", "3", "4", "5"], _month())


def customer_segment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """P10: price sum of each month and market segment."""
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment")
    orders = table(spark, sf_dir, "orders").select("o_custkey", F.date_trunc("month", "o_orderdate").alias("t"), "o_totalprice")
    wide = orders.join(customers, "o_custkey").groupBy("t").pivot("c_mktsegment", list(SEGMENTS)).agg(F.sum("o_totalprice"))
    return from_measures(_one(wide), list(SEGMENTS), _month())


def wave(spark: SparkSession, n: int, m: int, noise: float = 0.1, seed: int = 1, groups: int = 1) -> DataFrame:
    """Seeded sines with shifts and jumps, for any size; every value is a function of (seed, group, seq, series)."""
    rows = spark.range(n * groups).select((F.col("id") % n + 1).alias("seq"), F.floor(F.col("id") / n).cast("string").alias("group_id"))
    unit = lambda *c: F.pmod(F.xxhash64(*c), F.lit(1 << 20)) / F.lit(float(1 << 19)) - 1
    cells = []
    for j in range(m):
        shift, sign = 3 * (j % 7), 1.0 if j % 3 else -1.0
        base = F.sin((F.col("seq") + shift) / F.lit(37.0)) + 0.5 * F.cos((F.col("seq") + shift) / F.lit(211.0))
        jump = F.when(F.floor(F.col("seq") / 997) % 5 == 4, 0.7).otherwise(0.0)
        cells.append(F.lit(sign) * (base + jump) + noise * unit(F.col("seq"), F.col("group_id"), F.lit(j), F.lit(seed)))
    return rows.select("group_id", "seq", F.timestamp_seconds("seq").cast("timestamp_ntz").alias("t"), F.array(*cells).alias("x"))


PANELS = {
    "panel_lineitem_measures": lineitem_measures,
    "panel_lineitem_lagged": lineitem_lagged,
    "panel_lineitem_wide": lineitem_wide,
    "panel_events_type_grid": events_type_grid,
    "panel_events_measures": events_measures,
    "panel_embedding_rows": embedding_rows,
    "panel_orders_priority": orders_priority,
    "panel_user_groups": user_groups,
    "panel_supplier_nation": supplier_nation,
    "panel_customer_segment": customer_segment,
}
