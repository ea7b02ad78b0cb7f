"""Choosing pivots, their number, the list's order and the method."""

from __future__ import annotations

import random
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subrange.config import RangeConfig, RangeQuery, dim_cols
from subrange.functions.distance import lp_distance, portable_hash
from subrange.plans import costmodel as CM
from subrange.sources.vectors import width


@dataclass
class Trial:
    restart: int
    trial: int
    out: int
    into: int
    value: float
    accepted: bool


def swap_search(table, m: int, max_failures: int = 50, max_swaps: int = 200, restarts: int = 3, seed: int = 42, objective: str = "pp") -> tuple[list[int], list[Trial]]:
    """Sets of m candidates improved by random swaps, kept only if the objective rises; several
    starts, the best kept. Works on a small table and runs no job. Same seed, same result."""
    rng = random.Random(seed)
    pool = list(range(table.size))
    m = min(m, len(pool))
    best, best_value, trace = [], -np.inf, []
    for r in range(restarts):
        chosen = rng.sample(pool, m)
        value = table.value(chosen, objective)
        failures = swaps = trial = 0
        while failures < max_failures and swaps < max_swaps and m < len(pool):
            trial += 1
            i = rng.randrange(m)
            new = rng.choice([p for p in pool if p not in chosen])
            other = [*chosen[:i], new, *chosen[i + 1 :]]
            v = table.value(other, objective)
            ok = v > value
            trace.append(Trial(r, trial, chosen[i], new, v, ok))
            if ok:
                chosen, value, failures, swaps = other, v, 0, swaps + 1
            else:
                failures += 1
        if value > best_value:
            best, best_value = sorted(chosen), value
    return best, trace


#: Candidates scored in one pass over the objects, and blocks of them that one draw fetches.
BLOCK, DRAWN = 64, 4


def choose_pivots(objects: DataFrame, train: DataFrame, weights: dict[int, float], cfg: RangeConfig, m: int, n_objects: int, objective: str = "pp", max_failures: int = 50, max_swaps: int = 200, restarts: int = 3, seed: int = 42) -> tuple[list[tuple[int, list[float]]], float, list[Trial]]:
    """m pivots as (obj_id, coordinates), the objective's value and all trials. Replacements come
    from all objects, in an order by hash of each restart's own: every trial has the next object.
    They are scored a block at a time, in one pass over the objects; a round goes on from the
    pivots of the last, until ``max_failures`` trials in a row, whatever their blocks, have failed,
    ``max_swaps`` have succeeded or no object is left. With fewer objects than pivots all are pivots."""
    best, best_value, trace = [], -np.inf, []
    for r in range(restarts):
        rng = random.Random(f"{seed}-{r}")
        drawn = _draw(objects, m + BLOCK * DRAWN, r, seed)
        chosen, at = drawn[:m], m
        failures = swaps = trial = 0
        while True:
            if at == len(drawn):
                drawn = _draw(objects, at + BLOCK * DRAWN, r, seed)
            fresh = drawn[at : at + BLOCK]
            at += len(fresh)
            pool = [*chosen, *fresh]
            table = CM.table_of(CM.pool_statistics(objects, train, [v for _, v in pool], cfg), len(pool), weights, n_objects)
            now = list(range(len(chosen)))
            value = table.value(now, objective)
            for new in range(len(chosen), len(pool)):
                if failures >= max_failures or swaps >= max_swaps:
                    break
                trial += 1
                i = rng.randrange(len(now))
                other = [*now[:i], new, *now[i + 1 :]]
                v = table.value(other, objective)
                ok = v > value
                trace.append(Trial(r, trial, pool[now[i]][0], pool[new][0], v, ok))
                if ok:
                    now, value, failures, swaps = other, v, 0, swaps + 1
                else:
                    failures += 1
            chosen = [pool[i] for i in now]
            if not fresh or failures >= max_failures or swaps >= max_swaps:
                break
        if value > best_value:
            best, best_value = sorted(chosen), value
    return best, float(best_value), trace


def _draw(objects: DataFrame, count: int, restart: int, seed: int) -> list[tuple[int, list[float]]]:
    """The first objects of a restart's order; a few hundred rows."""
    cols = dim_cols(width(objects))
    order = portable_hash(F.col("obj_id"), F.lit(5000 + restart), seed)
    rows = objects.select("obj_id", *cols).orderBy(order, "obj_id").limit(count).collect()
    return [(r.obj_id, [float(r[c]) for c in cols]) for r in rows]


def sweep_m(objects: DataFrame, train: DataFrame, weights: dict[int, float], cfg: RangeConfig, n_objects: int, objective: str = "cc", seed: int = 42) -> list[tuple[int, float]]:
    """(m, value of the pivots chosen) for m = 1, 2, 4, ... up to half the objects, ending after
    the first m whose value isn't above the one before it. Each m is chosen by swaps within the
    first max(BLOCK * DRAWN, 2 m) objects by hash, whose moments come from one pass over all."""
    out: list[tuple[int, float]] = []
    table, m = None, 1
    while m <= max(1, n_objects // 2):
        size = min(n_objects, max(BLOCK * DRAWN, 2 * m))
        if table is None or table.size < size:
            drawn = _draw(objects, size, 0, seed)
            table = CM.table_of(CM.pool_statistics(objects, train, [v for _, v in drawn], cfg), len(drawn), weights, n_objects)
        out.append((m, table.value(swap_search(table, m, seed=seed, restarts=1, objective=objective)[0], objective)))
        if len(out) > 1 and out[-1][1] <= out[-2][1]:
            break
        m *= 2
    return out


def choose_m(table, grid: list[int], objective: str = "pp", seed: int = 42) -> list[tuple[int, float]]:
    """(m, best value) for each number of pivots in the grid."""
    return [(m, table.value(swap_search(table, m, seed=seed, restarts=1, objective=objective)[0], objective)) for m in grid]


def choose_sort(stat: DataFrame) -> tuple[str, float]:
    """The score column and side that leave least of the list to read, by the normal laws:
    ascending lo stops past (lq + eps) / k, descending hi past (lq - eps) / k."""
    rows = CM.unpruned_prob(stat).groupBy("piv_no").agg(F.avg("pr_b").alias("lo"), F.avg("pr_a").alias("hi")).collect()
    options = [(r[side], f"p{r.piv_no}_{side}") for r in rows for side in ("lo", "hi")]
    share, column = min(options)
    return column, share


#: Objects whose distances to each other give the intrinsic dimensionality: a sample of fixed size.
SAMPLED = 512


def intrinsic_dim(objects: DataFrame, p: float = 2.0, seed: int = 42) -> DataFrame:
    """Squared mean over twice the variance of the distances between the SAMPLED objects of the
    lowest hashes: an estimate from a fixed number of pairs at any N."""
    n = width(objects)
    base = objects.select("obj_id", F.array(*dim_cols(n)).alias("v"), portable_hash(F.col("obj_id"), F.lit(11), seed).alias("h")).orderBy("h", "obj_id").limit(SAMPLED)
    pairs = base.join(F.broadcast(base.select(F.col("obj_id").alias("o2"), F.col("v").alias("v2"))), F.col("obj_id") < F.col("o2"))
    d = pairs.select(lp_distance(F.col("v"), F.col("v2"), p).alias("d"))
    return d.agg(F.count("*").alias("pairs"), F.avg("d").alias("mean"), F.var_pop("d").alias("var")).withColumn("rho", F.col("mean") * F.col("mean") / (2 * F.col("var")))


def choose_intervals(cost, kmin: int, kmax: int, budget: int) -> list[int]:
    """Cut points of at most ``budget`` intervals of k of least total cost, by dynamic programming;
    ``cost(first, last)`` is the expected cost of the queries of those sizes."""
    best: dict[tuple[int, int], tuple[float, list[int]]] = {(kmin - 1, 0): (0.0, [])}
    for used in range(1, budget + 1):
        for last in range(kmin, kmax + 1):
            options = [(best[f - 1, used - 1][0] + cost(f, last), [*best[f - 1, used - 1][1], last]) for f in range(kmin, last + 1) if (f - 1, used - 1) in best]
            if options:
                best[last, used] = min(options)
    return min(best[kmax, u] for u in range(1, budget + 1) if (kmax, u) in best)[1][:-1]


def choose_method(expected_candidates: float, expected_scanned: float, n: int, m: int, q: RangeQuery, cfg: RangeConfig) -> str:
    """``pivot`` or ``scan``: numbers read and compared, pivot search against k columns of all."""
    if not cfg.kmin <= q.k <= cfg.kmax:
        return "scan"
    pivot = expected_scanned * n * 2 * m + expected_candidates * n * q.k
    return "pivot" if pivot < n * q.k else "scan"
