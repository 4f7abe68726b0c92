"""Vector expressions over array<double> columns; all stay in the JVM."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, functions as F


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, v: s + v)


def unrolled_dot(x: Column, row: Sequence[float]) -> Column:
    """Against a vector known to the driver: a plain sum of products, which compiles as a whole."""
    out = F.lit(0.0)
    for j, w in enumerate(row):
        if w:
            out = out + x[j] * F.lit(float(w))
    return out


def norm2(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, v: s + v * v)


def axpy(k: Column, a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: k * x + y)


def matvec(x: Column, rows: Sequence[Sequence[float]]) -> Column:
    """rows: a matrix known to the driver."""
    return F.array(*[unrolled_dot(x, r) for r in rows])


def project(x: Column, basis: Sequence[Sequence[float]]) -> Column:
    """The part of x in the span of orthonormal vectors."""
    m = len(basis[0])
    onto = [unrolled_dot(x, b) for b in basis]
    return F.array(*[sum((o * F.lit(float(b[j])) for o, b in zip(onto, basis)), F.lit(0.0)) for j in range(m)])


def residual(x: Column, basis: Sequence[Sequence[float]]) -> Column:
    if not len(basis):
        return x
    return F.zip_with(x, project(x, basis), lambda a, b: a - b)


def vector_sum(x: Column, m: int, weight: Column | None = None) -> Column:
    """Column sums of an array column, signed or weighted: one aggregate of m plain sums."""
    return F.array(*[F.sum(x[j] if weight is None else weight * x[j]) for j in range(m)])


def outer_sum(x: Column, m: int) -> Column:
    """Upper half of the Gram matrix, row by row."""
    return F.array(*[F.sum(x[i] * x[j]) for i in range(m) for j in range(i, m)])
