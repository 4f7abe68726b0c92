"""Recovery from SQL: a table function over the long rows of a panel.

    register(spark)
    spark.sql("SELECT * FROM recover_gaps(TABLE(cells) PARTITION BY group_id)")

The table has group_id, seq, series_ix, value (null: missing); the rows that come back are the missing cells, filled.
A partition is a group, held by one task.

    register_functions(spark)
    spark.sql("SELECT seq, lookahead_sign(row_weight(x, array(3D, 4D), 1), 1) FROM panel")

are SQL expressions, which Catalyst puts in the place of the call."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from seriesmend.config import RecoverConfig

CELLS = "group_id string, seq long, series_ix int, value double"


def register(spark: SparkSession, cfg: RecoverConfig | None = None, name: str = "recover_gaps") -> None:
    settings = cfg or RecoverConfig()

    class RecoverGaps:
        def __init__(self):
            self.cells = []

        def eval(self, row):
            self.cells.append((row["group_id"], row["seq"], row["series_ix"], row["value"]))

        def terminate(self):
            from seriesmend.kernels.recovery import recover
            from seriesmend.operators.recover import _matrix

            if not self.cells:
                return
            group, *columns = zip(*self.cells)
            types = (pa.int64(), pa.int32(), pa.float64())
            x, miss, seq, series = _matrix(pa.table([pa.array(c, t) for c, t in zip(columns, types)], ["seq", "series_ix", "value"]))
            found = recover(x, miss, settings).values
            for r, c in zip(*miss.nonzero()):
                yield group[0], int(seq[r]), int(series[c]), float(found[r, c])

    spark.udtf.register(name, udtf(RecoverGaps, returnType=CELLS))


def register_functions(spark: SparkSession) -> None:
    """series_dot(a, b), series_norm2(a), row_weight(x, sums, sign), lookahead_sign(weight, sign), as temporary functions."""
    dot = "aggregate(zip_with({a}, {b}, (p, q) -> p * q), 0D, (s, v) -> s + v)"
    made = {
        "series_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": dot.format(a="a", b="b"),
        "series_norm2(a ARRAY<DOUBLE>) RETURNS DOUBLE": dot.format(a="a", b="a"),
        "row_weight(x ARRAY<DOUBLE>, sums ARRAY<DOUBLE>, sign INT) RETURNS DOUBLE": f"{dot.format(a='x', b='sums')} - sign * {dot.format(a='x', b='x')}",
        "lookahead_sign(weight DOUBLE, sign INT) RETURNS INT": "CASE WHEN weight < 0 THEN -1 WHEN weight > 0 THEN 1 ELSE sign END",
    }
    for head, body in made.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
