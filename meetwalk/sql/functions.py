"""Column helpers from native expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def dot(a: Column | str, b: Column | str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)


def axpy(scale: float, x: Column | str, y: Column | str) -> Column:
    return F.zip_with(x, y, lambda a, b: a * scale + b)


def l2norm(a: Column | str) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column | str, b: Column | str) -> Column:
    return F.try_divide(dot(a, b), l2norm(a) * l2norm(b))


def damped(k: Column | str, c: float) -> Column:
    return F.pow(F.lit(c), k if isinstance(k, Column) else F.col(k))
