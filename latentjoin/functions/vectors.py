"""Vector arithmetic on array columns, within Catalyst."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def dot(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")))


def axpy(c, a: Column, b: Column) -> Column:
    """c * a + b."""
    return F.zip_with(a, b, lambda x, y: x.cast("double") * c + y.cast("double"))


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    """Null where a vector is zero."""
    return F.try_divide(dot(a, b), norm(a) * norm(b))


def outer_packed(a: Column) -> Column:
    """The lower triangle of a times its transpose, row by row."""
    return F.flatten(F.transform(a, lambda x, i: F.transform(F.slice(a, 1, i + 1), lambda y: x.cast("double") * y.cast("double"))))


def wide_dot(rank: int, a: str = "u", b: str = "m") -> Column:
    """Dot product of wide factor columns a1..ar and b1..br."""
    return sum((F.col(f"{a}{k}") * F.col(f"{b}{k}") for k in range(2, rank + 1)), F.col(f"{a}1") * F.col(f"{b}1"))
