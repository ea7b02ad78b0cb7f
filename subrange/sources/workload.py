"""Query batches and pivots drawn by a portable hash, so that any SQL engine draws the same."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from subrange.config import RangeQuery, dim_cols
from subrange.functions.distance import let
from subrange.functions.distance import portable_hash as h
from subrange.sources.vectors import width


def lowest(objects: DataFrame, count: int, salt: int, seed: int = 42) -> DataFrame:
    """The ``count`` objects of lowest (hash, id), with their rank from 0 (count is small)."""
    top = objects.withColumn("_h", h(F.col("obj_id"), F.lit(salt), seed)).orderBy("_h", "obj_id").limit(count)
    return top.withColumn("rank", F.row_number().over(Window.orderBy("_h", "obj_id")) - 1).drop("_h")


def make_queries(objects: DataFrame, count: int, kmin: int, kmax: int, mu: float, sigma: float, seed: int = 42) -> DataFrame:
    """(qid, k, dims, qv, eps, part): points are objects, sizes and dimensions are drawn evenly,
    radii as mean plus spread times a sum of 12 uniforms less 6, at least 0; halves alternate
    between ``train`` and ``test``."""
    return _drawn(objects, count, kmin, kmax, lambda total: _radius(mu, sigma, total), seed)


def make_batches(objects: DataFrame, count: int, kmin: int, kmax: int, radii: Sequence[tuple[float, float]], seed: int = 42) -> DataFrame:
    """``make_queries`` for each (mean, spread) of ``radii``, in one draw: they differ in eps alone,
    which is an array here."""
    return _drawn(objects, count, kmin, kmax, lambda total: let(total, lambda x: F.array(*[_radius(mu, sigma, x) for mu, sigma in radii])), seed)


def _radius(mu: float, sigma: float, total: Column) -> Column:
    return F.greatest(F.lit(0.0), mu + sigma * (total / 65521.0 - 6))


def _drawn(objects: DataFrame, count: int, kmin: int, kmax: int, radius: Callable[[Column], Column], seed: int) -> DataFrame:
    n = width(objects)
    top = lowest(objects, count, 0, seed)
    qid = F.col("obj_id")
    k = (kmin + F.pmod(h(qid, F.lit(1), seed), F.lit(kmax - kmin + 1))).cast("int")
    order = F.array_sort(F.array(*[F.struct(h(qid, F.lit(100 + d), seed).alias("h"), F.lit(d).alias("d")) for d in range(n)]))
    dims = F.array_sort(F.transform(F.slice(order, 1, k), lambda s: s["d"]))
    total = reduce(lambda a, b: a + b, [h(qid, F.lit(1000 + j), seed) for j in range(12)])
    out = top.select(qid.alias("qid"), k.alias("k"), dims.alias("dims"), F.array(*dim_cols(n)).alias("v"), radius(total).alias("eps"), F.when(F.col("rank") % 2 == 0, "train").otherwise("test").alias("part"))
    return out.select("qid", "k", "dims", F.transform("dims", lambda d: F.get("v", d)).alias("qv"), "eps", "part")


def size_frequencies(queries: DataFrame) -> DataFrame:
    """(k, pk): share of the training queries of each size."""
    train = queries.where("part = 'train'")
    return train.groupBy("k").agg(F.count("*").alias("n")).select("k", (F.col("n") / F.sum("n").over(Window.partitionBy())).alias("pk"))


def to_queries(rows) -> list[RangeQuery]:
    return [RangeQuery(tuple(r.dims), tuple(r.qv), r.eps, r.qid) for r in rows]


def random_pivots(objects: DataFrame, m: int, seed: int = 42) -> DataFrame:
    """(piv_no, obj_id, flat columns) of m objects picked by hash."""
    return lowest(objects, m, 7, seed).withColumnRenamed("rank", "piv_no")


def pivot_values(pivots: DataFrame) -> list[list[float]]:
    """The pivots' coordinates on the driver: m * n numbers."""
    n = width(pivots)
    return [[float(r[c]) for c in dim_cols(n)] for r in pivots.orderBy("piv_no").collect()]


def hash_sample(df: DataFrame, id_col: str, percent: int, seed: int = 42) -> DataFrame:
    """A fixed sample: the same rows at each run and in any engine."""
    return df.where(F.pmod(h(F.col(id_col), F.lit(3), seed), F.lit(100)) < percent)


def hash_column(c: Column, salt: int, seed: int = 42) -> Column:
    return h(c, F.lit(salt), seed)
