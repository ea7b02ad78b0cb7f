"""Distances as column expressions, JVM-side only."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from subrange.config import RangeQuery, dim_col


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once, inside higher-order functions too."""
    return F.get(F.transform(F.array(value), body), 0)


def power(gap: Column, p: float) -> Column:
    """A gap's term in the sum of the norm."""
    return gap if p == 1 else gap * gap if p == 2 else F.pow(gap, F.lit(float(p)))


def root(total: Column, p: float) -> Column:
    return total if p == 1 else F.sqrt(total) if p == 2 else F.pow(total, F.lit(1.0 / p))


def gaps(x: Column, y: Column) -> Column:
    return F.zip_with(x, y, lambda a, b: F.abs(a - b))


def norm(g: Column, p: float) -> Column:
    """L_p norm of an array of gaps."""
    if math.isinf(p):
        return F.coalesce(F.array_max(g), F.lit(0.0))
    return root(F.aggregate(g, F.lit(0.0), lambda s, a: s + power(a, p)), p)


def lp_distance(x: Column, y: Column, p: float) -> Column:
    """Distance of two arrays of equal length."""
    return norm(gaps(x, y), p)


def subspace_distance(v: Column, dims: Column, qv: Column, p: float) -> Column:
    """Distance over the dimensions listed in an array column."""
    return norm(F.zip_with(dims, qv, lambda d, q: F.abs(F.get(v, d) - q)), p)


def short_distance(v: Column, dims: Column, qv: Column, p: float, kmax: int) -> Column:
    """``subspace_distance`` over kmax dimensions at most, unrolled for generated code."""
    g = [F.coalesce(F.abs(F.get(v, F.get(dims, F.lit(i))) - F.get(qv, F.lit(i))), F.lit(0.0)) for i in range(kmax)]
    if math.isinf(p):
        return reduce(F.greatest, g) if len(g) > 1 else g[0]
    return root(reduce(lambda a, b: a + b, [power(x, p) for x in g]), p)


def flat_distance(query: RangeQuery, p: float, prefix: str = "") -> Column:
    """Distance of one query's point over flat columns: unrolled arithmetic that reads k columns."""
    g = [F.abs(F.col(prefix + dim_col(d)) - F.lit(v)) for d, v in zip(query.dims, query.values, strict=True)]
    if math.isinf(p):
        return reduce(F.greatest, g) if len(g) > 1 else g[0]
    return root(reduce(lambda a, b: a + b, [power(x, p) for x in g]), p)


def host_distance(x, y, p: float) -> float:
    """The same on the driver, for a handful of numbers."""
    g = [abs(a - b) for a, b in zip(x, y, strict=True)]
    return max(g) if math.isinf(p) else sum(a**p for a in g) ** (1 / p)


def portable_hash(a: Column, b: Column, seed: int = 42) -> Column:
    """An integer hash below 65521 in plain BIGINT arithmetic, the same in any SQL engine."""
    m = 65521
    a, b = a.cast("long"), b.cast("long")
    folded = F.pmod(a, F.lit(m)) + 7 * F.floor(a / m)
    x = F.pmod(folded * 8191 + b * 131 + (seed * 31 + 7), F.lit(m))
    for _ in range(2):
        x = F.pmod(x * x + 12345 * x + 67, F.lit(m))
    return x


#: Coefficients of the classical five-term approximation of the error function.
ERF = (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429)
ERF_P = 0.3275911


def std_normal_cdf(x: Column) -> Column:
    """Normal distribution function to 1e-7, by a polynomial any engine can evaluate."""
    z = F.abs(x) / math.sqrt(2)
    t = 1 / (1 + ERF_P * z)
    poly = reduce(lambda acc, c: acc * t + c, reversed(ERF[:-1]), F.lit(ERF[-1])) * t
    half = poly * F.exp(-z * z) / 2
    return F.when(x >= 0, 1 - half).otherwise(half)


def host_normal_cdf(x: float) -> float:
    return 0.5 * math.erfc(-x / math.sqrt(2))


def register_sql(spark: SparkSession) -> None:
    """SQL temporary functions: native expressions, no Python at run time."""
    arr = "ARRAY<DOUBLE>"
    body = {
        f"lp_distance(x {arr}, y {arr}, p DOUBLE)": "IF(p = double('inf'), array_max(zip_with(x, y, (a, b) -> abs(a - b))), power(aggregate(zip_with(x, y, (a, b) -> abs(a - b)), 0D, (s, g) -> s + power(g, p)), 1 / p))",
        f"subspace_distance(v {arr}, dims ARRAY<INT>, qv {arr}, p DOUBLE)": "IF(p = double('inf'), array_max(zip_with(dims, qv, (d, q) -> abs(get(v, d) - q))), power(aggregate(zip_with(dims, qv, (d, q) -> abs(get(v, d) - q)), 0D, (s, g) -> s + power(g, p)), 1 / p))",
        f"min_avg(gaps {arr}, kmin INT, kmax INT, p DOUBLE)": "array_min(transform(sequence(kmin, kmax), j -> power(aggregate(slice(array_sort(gaps), 1, j), 0D, (s, g) -> s + power(g, p)), 1 / p) / j))",
        f"max_avg(gaps {arr}, kmin INT, kmax INT, p DOUBLE)": "array_max(transform(sequence(kmin, kmax), j -> power(aggregate(slice(reverse(array_sort(gaps)), 1, j), 0D, (s, g) -> s + power(g, p)), 1 / p) / j))",
    }
    for head, expr in body.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS DOUBLE RETURN {expr}")
