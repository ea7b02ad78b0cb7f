"""Bounds of an object's distance to a pivot over every subspace of kmin to kmax dimensions."""

from __future__ import annotations

import math
from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subrange.config import RangeConfig, dim_cols
from subrange.functions.distance import gaps, let, norm


def _head(g: Column, j, p: float) -> Column:
    """Norm of the first j gaps of a sorted array."""
    if math.isinf(p):
        return F.get(g, j - 1) if isinstance(j, int) else F.element_at(g, j)
    return norm(F.slice(g, 1, j), p)


def pair_scores(v: Column, pv: Column, cfg: RangeConfig, full: bool = False) -> Column:
    """struct<lo, hi> (averages), with flat_lo and flat_hi (norms) for the forms that use them.

    lo is the least, over j, of the norm of the j smallest gaps divided by j; hi the largest of
    that of the j largest. hi is always reached at j = kmin; ``full`` checks every j instead.
    """
    p = cfg.p

    def of(g: Column) -> Column:
        up, down = g["up"], g["down"]
        average = lambda side, j: _head(side, j, p) / j
        lo = F.array_min(F.transform(F.sequence(F.lit(cfg.kmin), F.lit(cfg.kmax)), lambda j: average(up, j)))
        if math.isinf(p):  # the largest gap stays the norm of the j largest
            hi = F.get(down, 0) / cfg.kmin
        elif full:
            hi = F.array_max(F.transform(F.sequence(F.lit(cfg.kmin), F.lit(cfg.kmax)), lambda j: average(down, j)))
        else:
            hi = _head(down, cfg.kmin, p) / cfg.kmin
        out = [lo.alias("lo"), hi.alias("hi")]
        if cfg.bound in ("flat", "both"):
            top = F.get(down, 0) if math.isinf(p) else _head(down, cfg.kmax, p)
            out += [_head(up, cfg.kmin, p).alias("flat_lo"), top.alias("flat_hi")]
        if cfg.bound == "per_k":
            each = F.sequence(F.lit(cfg.kmin), F.lit(cfg.kmax))
            out.append(F.transform(each, lambda j: _head(up, j, p)).alias("lo_k"))
            out.append(F.transform(each, lambda j: F.get(down, 0) if math.isinf(p) else _head(down, j, p)).alias("hi_k"))
        return F.struct(*out)

    ordered = let(F.array_sort(gaps(v, pv)), lambda a: F.struct(a.alias("up"), F.reverse(a).alias("down")))
    return let(ordered, of)


def score_fields(cfg: RangeConfig) -> list[str]:
    return ["lo", "hi"] + (["flat_lo", "flat_hi"] if cfg.bound in ("flat", "both") else ["lo_k", "hi_k"] if cfg.bound == "per_k" else [])


def literal(values: Sequence[float]) -> Column:
    return F.array(*[F.lit(float(x)) for x in values])


def add_scores(objects: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig, engine: str = "native") -> DataFrame:
    """``objects`` (flat columns) with p0_lo, p0_hi, ...: a map without shuffle or join. Pivots
    are literals, m * n numbers. ``arrow`` computes the same with NumPy, for large n and m."""
    v = F.array(*dim_cols(cfg.n))
    if engine == "arrow":
        scored = score_block_udf(pivots, cfg)(v)
        out = objects.withColumn("_s", scored)
        return out.select(*objects.columns, *[F.get("_s", 2 * i + j).alias(f"p{i}_{f}") for i in range(len(pivots)) for j, f in enumerate(("lo", "hi"))])
    out = objects.withColumns({f"_s{i}": pair_scores(v, literal(pv), cfg) for i, pv in enumerate(pivots)})
    fields = [F.col(f"_s{i}.{f}").alias(f"p{i}_{f}") for i in range(len(pivots)) for f in score_fields(cfg)]
    return out.select(*objects.columns, *fields)


def scores_of_gaps(g: np.ndarray, cfg: RangeConfig) -> tuple[np.ndarray, np.ndarray]:
    """(lo, hi) of rows of gaps, with NumPy."""
    up = np.sort(g, axis=1)
    j = np.arange(cfg.kmin, cfg.kmax + 1)
    if math.isinf(cfg.p):
        return (up[:, j - 1] / j).min(axis=1), up[:, -1] / cfg.kmin
    cum = np.cumsum(up**cfg.p, axis=1)
    lo = (cum[:, j - 1] ** (1 / cfg.p) / j).min(axis=1)
    top = np.cumsum(up[:, ::-1] ** cfg.p, axis=1)
    return lo, (top[:, j - 1] ** (1 / cfg.p) / j).max(axis=1)


def score_block_udf(pivots: Sequence[Sequence[float]], cfg: RangeConfig):
    """Arrow UDF from an array column to [lo, hi] of every pivot in turn."""
    block = np.array(pivots, float)

    @F.pandas_udf("array<double>")
    def pair_scores_block(v: pd.Series) -> pd.Series:
        x = np.stack(v.to_numpy()) if len(v) else np.zeros((0, block.shape[1]))
        cols = [c for pv in block for c in scores_of_gaps(np.abs(x - pv), cfg)]
        return pd.Series(list(np.stack(cols, axis=1)) if len(v) else [])

    return pair_scores_block


def query_block_udf(pivots: Sequence[Sequence[float]], p: float):
    """Arrow UDF from a query's dimensions and values to its distance from every pivot, over those dimensions."""
    block = np.array(pivots, float)

    @F.pandas_udf("array<double>")
    def pivot_distance_block(dims: pd.Series, qv: pd.Series) -> pd.Series:
        gaps = (np.abs(block[:, np.asarray(d, int)] - np.asarray(q, float)) for d, q in zip(dims, qv, strict=True))
        return pd.Series([g.max(axis=1) if math.isinf(p) else (g**p).sum(axis=1) ** (1 / p) for g in gaps], dtype=object)

    return pivot_distance_block


def keep_predicate(cfg: RangeConfig, lqs: Sequence[float], k: int, eps: float) -> Column:
    """Objects that no pivot excludes: comparisons of score columns with literals, which reach
    the scan. The slack only ever keeps more."""
    if not cfg.kmin <= k <= cfg.kmax:
        raise ValueError(f"k = {k} is outside {cfg.kmin} to {cfg.kmax}")
    keep = F.lit(True)
    for i, lq in enumerate(lqs):
        d = cfg.slack * (1 + lq + eps)
        if cfg.bound in ("scaled", "both"):
            keep = keep & (F.col(f"p{i}_lo") <= (lq + eps + d) / k) & (F.col(f"p{i}_hi") >= (lq - eps - d) / k)
        if cfg.bound in ("flat", "both"):
            keep = keep & (F.col(f"p{i}_flat_lo") <= lq + eps + d) & (F.col(f"p{i}_flat_hi") >= lq - eps - d)
        if cfg.bound == "per_k":
            at = k - cfg.kmin
            keep = keep & (F.get(f"p{i}_lo_k", at) <= lq + eps + d) & (F.get(f"p{i}_hi_k", at) >= lq - eps - d)
    return keep


def prune_flags(k: Column, lq: Column, eps: Column, lo: Column, hi: Column) -> tuple[Column, Column]:
    """(excluded by the largest score, excluded by the smallest), for column operands."""
    return k * hi < lq - eps - 1e-9 * (1 + lq + eps), k * lo > lq + eps + 1e-9 * (1 + lq + eps)
