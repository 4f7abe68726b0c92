"""Which way a panel goes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, functions as F

from seriesmend.config import RecoverConfig


@dataclass(frozen=True)
class Choice:
    path: str  # grouped: a task a group; expr: passes over one large group
    groups: int
    largest_bytes: int
    m: int


def sizes(long: DataFrame) -> DataFrame:
    """group_id, bytes of its values, m."""
    return long.groupBy("group_id").agg((F.count("*") * 8).alias("bytes"), F.max("series_ix").alias("m"))


def too_large(cfg: RecoverConfig) -> Column:
    """Of a row of sizes: whether the group takes passes over all tasks."""
    if cfg.path != "auto":
        return F.lit(cfg.path != "grouped")
    return F.col("bytes") > cfg.max_group_bytes


def choose(long: DataFrame, cfg: RecoverConfig | None = None) -> Choice:
    """From the sizes of groups alone: a group goes to one task only below the bound."""
    cfg = cfg or RecoverConfig()
    row = sizes(long).agg(F.count("*").alias("groups"), F.max("bytes").alias("largest"), F.max("m").alias("m")).first()
    largest, m = int(row["largest"] or 0), int(row["m"] or 0)
    path = cfg.path if cfg.path != "auto" else "grouped" if largest <= cfg.max_group_bytes else "expr"
    return Choice(path, int(row["groups"]), largest, m)


def explain_plan(df: DataFrame) -> str:
    """The formatted physical plan as text."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
