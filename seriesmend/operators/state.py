"""The cache of signs: a bit for each row and column, in versions that are never overwritten."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, functions as F


def pack_bits(flags: Sequence[Column]) -> Column:
    """Booleans, as many as there are columns of a panel, as binary: flag j is bit j % 8 of byte j // 8.
    Bits past the last column are 1, so a column that was never searched starts from +1."""
    bytes_ = []
    for at in range(0, len(flags), 8):
        value = F.lit(0xFF & -(1 << len(flags[at : at + 8])))
        for j, flag in enumerate(flags[at : at + 8]):
            value = value + F.when(flag, 1 << j).otherwise(0)
        bytes_.append(F.unhex(F.lpad(F.hex(value.cast("long")), 2, "0")))
    return F.concat(*bytes_) if bytes_ else F.lit(b"")


def bit_at(bits: Column, j: int) -> Column:
    """Bit j as 0 or 1; null where bits are null or have fewer."""
    byte = F.conv(F.nullif(F.hex(F.substring(bits, j // 8 + 1, 1)), F.lit("")), 16, 10).cast("int")
    return F.getbit(byte, F.lit(j % 8))


def sign_at(bits: Column, j: int) -> Column:
    """The cached sign of column j: -1 where its bit is 0, +1 where it is 1 or where nothing is cached (a new row)."""
    return F.when(bit_at(bits, j) == 0, -1).otherwise(1)


class SignStore:
    """Versions are folders version=k below `path`; a reader takes the last that was written whole."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def _versions(self) -> list[int]:
        jvm = self.spark.sparkContext._jvm
        place = jvm.org.apache.hadoop.fs.Path(self.path)
        fs = place.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        if not fs.exists(place):
            return []
        done = [s.getPath() for s in fs.listStatus(place) if fs.exists(jvm.org.apache.hadoop.fs.Path(s.getPath(), "_SUCCESS"))]
        return sorted(int(p.getName().split("=")[1]) for p in done)

    def write(self, bits: DataFrame) -> int:
        version = (self._versions() or [0])[-1] + 1
        bits.select("group_id", "seq", "bits").write.parquet(f"{self.path}/version={version}")
        return version

    def read(self, version: int | None = None) -> DataFrame:
        versions = self._versions()
        if not versions:
            return self.spark.createDataFrame([], "group_id string, seq long, bits binary")
        return self.spark.read.parquet(f"{self.path}/version={version or versions[-1]}").select("group_id", "seq", "bits")


def state_bytes(bits: DataFrame, panel: DataFrame) -> DataFrame:
    """Bytes of the packed signs against those of the panel's values (8 each), both as they are."""
    held = bits.agg(F.sum(F.octet_length("bits")).alias("sign_bytes"))
    data = panel.agg(F.count("*").alias("n"), (F.sum(F.size("x")) * 8).alias("data_bytes"))
    return data.join(held).select("n", "sign_bytes", "data_bytes", (F.col("sign_bytes") / F.col("data_bytes")).alias("ratio"))
