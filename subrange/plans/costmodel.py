"""Cost model: how many objects a set of pivots excludes, from moments and normal laws."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subrange.config import RangeConfig, dim_cols
from subrange.functions.distance import std_normal_cdf
from subrange.functions.scores import query_block_udf, score_block_udf
from subrange.operators.search import batch_plan
from subrange.plans.tally import masks


def score_moments(scored: DataFrame, m: int) -> DataFrame:
    """(piv_no, mean and variance of hi and lo averages): one pass; at size k they scale by k
    and by k squared."""
    row = scored.agg(*[f(f"p{i}_{s}").alias(f"{n}{i}{s}") for i in range(m) for s in ("hi", "lo") for n, f in (("m", F.avg), ("v", F.var_pop))])
    each = F.array(*[F.struct(F.lit(i).alias("piv_no"), F.col(f"m{i}hi").alias("mu_hi"), F.col(f"v{i}hi").alias("var_hi"), F.col(f"m{i}lo").alias("mu_lo"), F.col(f"v{i}lo").alias("var_lo")) for i in range(m)])
    return row.select(F.explode(each).alias("s")).select("s.*")


def query_moments(train: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig) -> DataFrame:
    """(piv_no, k, mean and variance of the pivot distance and of the radius) of the training queries."""
    planned = batch_plan(train, pivots, cfg)
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("piv_no"), F.col(f"lq{i}").alias("lq")) for i in range(len(pivots))]))
    return _by_size(planned.select("k", "eps", each.alias("e")).select("k", "eps", "e.*"))


def _by_size(rows: DataFrame) -> DataFrame:
    return rows.groupBy("piv_no", "k").agg(F.avg("lq").alias("mu_q"), F.var_pop("lq").alias("var_q"), F.avg("eps").alias("mu_r"), F.var_pop("eps").alias("var_r"))


def statistics(scored: DataFrame, train: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig) -> DataFrame:
    """All moments of each (pivot, k)."""
    return query_moments(train, pivots, cfg).join(F.broadcast(score_moments(scored, len(pivots))), "piv_no")


def pool_statistics(objects: DataFrame, train: DataFrame, pool: Sequence[Sequence[float]], cfg: RangeConfig) -> DataFrame:
    """``statistics`` of any number of candidates: scores and distances come from Arrow functions
    as arrays, so that plans don't grow with the pool; each candidate adds one row an object to a
    partial aggregation."""
    each = objects.select(F.posexplode(score_block_udf(pool, cfg)(F.array(*dim_cols(cfg.n)))).alias("at", "x"))
    lo = F.col("at") % 2 == 0
    one = each.groupBy("at").agg(F.avg("x").alias("mu"), F.var_pop("x").alias("var"))
    sides = [F.max(F.when(is_side, F.col(c))).alias(f"{c}_{side}") for side, is_side in (("hi", ~lo), ("lo", lo)) for c in ("mu", "var")]
    scores = one.groupBy(F.floor(F.col("at") / 2).cast("int").alias("piv_no")).agg(*sides)
    rows = train.select("k", "eps", F.posexplode(query_block_udf(pool, cfg.p)("dims", "qv")).alias("piv_no", "lq"))
    return _by_size(rows).join(F.broadcast(scores), "piv_no")


def _below(mean: Column, var: Column) -> Column:
    """Probability that a normal variable is below 0; a step where it doesn't vary."""
    z = -mean / F.sqrt(F.when(var > 0, var).otherwise(F.lit(1.0)))
    return F.when(var > 0, std_normal_cdf(z)).otherwise((mean < 0).cast("double"))


def unpruned_prob(stat: DataFrame) -> DataFrame:
    """``stat`` with pr_a (not excluded by the largest score), pr_b (nor by the smallest) and
    pr_c (by neither): their sum less 1, kept within 0 and 1; ``clamped`` says where it wasn't."""
    k = F.col("k")
    # kept by test 1: lq - eps - k hi <= 0; kept by test 2: k lo - lq - eps <= 0
    a = _below(F.col("mu_q") - F.col("mu_r") - k * F.col("mu_hi"), F.col("var_q") + F.col("var_r") + k * k * F.col("var_hi"))
    b = _below(k * F.col("mu_lo") - F.col("mu_q") - F.col("mu_r"), F.col("var_q") + F.col("var_r") + k * k * F.col("var_lo"))
    out = stat.withColumn("pr_a", a).withColumn("pr_b", b)
    raw = F.col("pr_a") + F.col("pr_b") - 1
    return out.withColumn("pr_c", F.least(F.lit(1.0), F.greatest(F.lit(0.0), raw))).withColumn("clamped", (raw < 0) | (raw > 1))


def pruning_power(stat: DataFrame, n_objects: int, m: int) -> DataFrame:
    """(k, pp): expected number of the N - m other objects that at least one pivot excludes,
    the pivots taken as independent."""
    prob = unpruned_prob(stat)
    product = F.aggregate(F.array_sort(F.collect_list("pr_c")), F.lit(1.0), lambda s, x: s * x)
    return prob.groupBy("k").agg(((n_objects - m) * (1 - product)).alias("pp"))


def expected(by_k: DataFrame, pk: DataFrame, column: str) -> DataFrame:
    return by_k.join(F.broadcast(pk), "k").agg(F.sum(F.col("pk") * F.col(column)).alias(column))


def computation_cost(pp: DataFrame, n_objects: int, m: int) -> DataFrame:
    """(k, pp, cc): k times the distances computed, to pivots and to what isn't excluded."""
    return pp.withColumn("cc", F.col("k") * (m + n_objects - F.col("pp")))


# -- the same on the driver, for a pool of candidate pivots ----------------------------------


class PoolTable:
    """pr_c of each candidate pivot and k, and the weight of each k: the swap search's only data."""

    def __init__(self, probability: np.ndarray, sizes: Sequence[int], weights: Sequence[float], n_objects: int):
        self.c, self.k, self.w, self.n, self.size = probability, np.array(sizes), np.array(weights), n_objects, len(probability)

    def value(self, chosen: Sequence[int], objective: str = "pp") -> float:
        """Expected pruning power of a set of candidates, or less its expected cost."""
        m = len(chosen)
        pp = (self.n - m) * (1 - self.c[list(chosen)].prod(axis=0))
        if objective == "pp":
            return float((self.w * pp).sum())
        return -float((self.w * self.k * (m + self.n - pp)).sum())


def pool_table(scored: DataFrame, train: DataFrame, pool: Sequence[Sequence[float]], cfg: RangeConfig, pk: DataFrame, n_objects: int) -> PoolTable:
    return table_of(statistics(scored, train, pool, cfg), len(pool), {r.k: r.pk for r in pk.collect()}, n_objects)


def table_of(stat: DataFrame, size: int, weights: dict[int, float], n_objects: int) -> PoolTable:
    """The table of a pool of so many candidates, from their moments: one row a (candidate, k)."""
    rows = unpruned_prob(stat).select("piv_no", "k", "pr_c").collect()
    sizes = sorted(weights)
    c = np.ones((size, len(sizes)))
    for r in rows:
        if r.k in weights:
            c[r.piv_no, sizes.index(r.k)] = r.pr_c
    return PoolTable(c, sizes, [weights[k] for k in sizes], n_objects)


class JointTable:
    """Counts of all (object, query) pairs by the set of candidates that exclude them: no
    independence, no sample. ``own`` is the candidate that the object is, or -1."""

    def __init__(self, own: np.ndarray, masks: np.ndarray, counts: np.ndarray, size: int, n_queries: int):
        self.own, self.masks, self.counts, self.size, self.n_queries = own, masks, counts, size, n_queries

    def value(self, chosen: Sequence[int], objective: str = "joint") -> float:
        """Mean number of the other objects that a set of candidates excludes, over the queries."""
        bits = sum(1 << i for i in chosen)
        hit = (self.masks & bits != 0) & ~np.isin(self.own, list(chosen))
        return float(self.counts[hit].sum() / max(self.n_queries, 1))


#: Candidates of a joint table: a task keeps at most 2 ** JOINT_MOST counters for pairs of other objects.
JOINT_MOST = 16


def joint_table(scored: DataFrame, train: DataFrame, pool: Sequence[Sequence[float]], cfg: RangeConfig, ids: Sequence[int]) -> JointTable:
    """All objects against all training queries, counted by bit mask; ``ids`` name the pool's objects."""
    if len(pool) > JOINT_MOST:
        raise ValueError(f"{len(pool)} candidates; at most {JOINT_MOST}")
    of, n = masks(scored, train, pool, cfg, ids)
    return JointTable(of[:, 0], of[:, 1], of[:, 2], len(pool), n)


def product(xs: Sequence[float]) -> float:
    return reduce(lambda a, b: a * b, xs, 1.0)
