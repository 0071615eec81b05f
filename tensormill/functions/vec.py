"""Vectors as ``array<double>`` columns, by higher-order functions of the JVM."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def hadamard(*vectors: Column) -> Column:
    return reduce(lambda a, b: F.zip_with(a, b, lambda x, y: x * y), vectors)


def products(rank: int, *vectors: Column) -> list[Column]:
    """The entries of ``hadamard`` as a column each: they stay in generated code, where higher-order functions are interpreted row by row."""
    return [reduce(lambda a, b: a * b, (F.get(v, F.lit(r)) for v in vectors)) for r in range(rank)]


def dot(a: Column, b: Column) -> Column:
    return total(hadamard(a, b))


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    """Null where a norm is zero."""
    return F.when((norm(a) > 0) & (norm(b) > 0), dot(a, b) / (norm(a) * norm(b)))


def euclidean(a: Column, b: Column) -> Column:
    return F.sqrt(total(F.zip_with(a, b, lambda x, y: (x - y) * (x - y))))


def scaled(a: Column, by: Column) -> Column:
    return F.transform(a, lambda x: x * by)


def axpy(a: Column, x: Column, y: Column) -> Column:
    """y + a x"""
    return F.zip_with(x, y, lambda u, v: v + a * u)


def clipped(a: Column, low: float | None = None, high: float | None = None) -> Column:
    out = a if low is None else F.transform(a, lambda x: F.greatest(x, F.lit(float(low))))
    return out if high is None else F.transform(out, lambda x: F.least(x, F.lit(float(high))))


def cp_value(*vectors: Column, rank: int | None = None) -> Column:
    """Value of a cell: the sum over components of the product of its rows. With ``rank`` the same numbers in generated code."""
    return total(hadamard(*vectors)) if rank is None else reduce(lambda a, b: a + b, products(rank, *vectors), F.lit(0.0))


def component_sums(vector: Column, rank: int) -> Column:
    """Aggregate: the sum of vectors, component by component, with partial sums before the shuffle."""
    return F.array(*(F.sum(F.get(vector, F.lit(r))) for r in range(rank)))


def sums_of(rows: DataFrame, parts: list[Column], *more: Column) -> DataFrame:
    """(idx, vec, ...): the sums of columns by ``idx`` as a vector, and further aggregates."""
    names = [f"z{r}" for r in range(len(parts))]
    return rows.select("idx", *(p.alias(n) for p, n in zip(parts, names, strict=True))).groupBy("idx").agg(F.array(*(F.sum(n) for n in names)).alias("vec"), *more)


def hashed_entry(idx: Column, r: Column, mode: int, modulus: int, seed: int = 0) -> Column:
    """A number from 0 to modulus - 1 that any engine can compute."""
    return F.pmod(idx.cast("long") * 7919 + r.cast("long") * 104729 + F.lit(mode * 1299709 + seed * 15485863), F.lit(modulus))
