"""Measures of accuracy and cost, as DataFrames over a batch of test queries."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subrange.config import RangeConfig
from subrange.functions.scores import prune_flags
from subrange.operators.search import batch_plan, multipivot_join, query_blocks, scan_join

#: Bytes of a page, and milliseconds charged for reading one.
PAGE, PAGE_MS = 10_240, 10


def flagged(scored: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig) -> DataFrame:
    """(qid, k, obj_id, x0, x1, ...): which pivots exclude each object for each (test) query.

    Every query meets every object here, by the definition of the measure, in blocks of queries
    that are broadcast; coordinates aren't read."""
    scores = scored.select("obj_id", *[f"p{i}_{f}" for i in range(len(pivots)) for f in ("lo", "hi")])
    met = reduce(DataFrame.unionAll, [scores.join(F.broadcast(batch_plan(q, pivots, cfg).drop("dims", "qv")), F.lit(True)) for q in query_blocks(queries)])
    either = []
    for i in range(len(pivots)):
        hi, lo = prune_flags(F.col("k"), F.col(f"lq{i}"), F.col("eps"), F.col(f"p{i}_lo"), F.col(f"p{i}_hi"))
        either.append((hi | lo).alias(f"x{i}"))
    return met.select("qid", "k", "obj_id", *either)


def actual_pruning(scored: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], pivot_ids: Sequence[int], cfg: RangeConfig) -> DataFrame:
    """(qid, k, pruned, n_others): objects, pivots aside, that some pivot excludes."""
    rows = flagged(scored, queries, pivots, cfg).where(~F.col("obj_id").isin(list(pivot_ids)))
    out = F.greatest(*[F.col(f"x{i}").cast("int") for i in range(len(pivots))]) if len(pivots) > 1 else F.col("x0").cast("int")
    return rows.groupBy("qid", "k").agg(F.sum(out).alias("pruned"), F.count("*").alias("n_others"))


def actual_cc(pruned: DataFrame, m: int) -> DataFrame:
    """``pruned`` with cc: k times the distances computed, to pivots and to objects left."""
    return pruned.withColumn("cc", F.col("k") * (m + F.col("n_others") - F.col("pruned")))


def candidate_report(scored: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig) -> DataFrame:
    """(qid, candidates, answers, false_positives), queries without any included."""
    met = multipivot_join(scored, pivots, queries, cfg, refined=False, distances=True)
    both = met.groupBy("qid").agg(F.count("*").alias("candidates"), F.count_if(F.col("dist") <= F.col("eps")).alias("answers"))
    out = queries.select("qid").join(both, "qid", "left").na.fill(0)
    return out.withColumn("false_positives", F.col("candidates") - F.col("answers"))


def answer_check(scored: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig) -> DataFrame:
    """(found, wanted, common, recall, precision) against the scan."""
    found, wanted = multipivot_join(scored, pivots, queries, cfg).select("qid", "obj_id"), scan_join(scored, queries, cfg.p).select("qid", "obj_id")
    one = found.withColumn("f", F.lit(1)).join(wanted.withColumn("w", F.lit(1)), ["qid", "obj_id"], "full")
    out = one.agg(F.count("f").alias("found"), F.count("w").alias("wanted"), F.count(F.when(F.col("f").isNotNull() & F.col("w").isNotNull(), 1)).alias("common"))
    return out.select("*", F.coalesce(F.try_divide("common", "wanted"), F.lit(1.0)).alias("recall"), F.coalesce(F.try_divide("common", "found"), F.lit(1.0)).alias("precision"))


def per_page(numbers: int) -> int:
    """Rows of so many 8-byte numbers in a page."""
    return max(1, PAGE // (8 * numbers))


def scan_pages(n_objects: Column | int, n: int) -> Column:
    return F.ceil(F.lit(n_objects) / per_page(n + 1))


def score_pages(scanned: Column, m: int) -> Column:
    return F.ceil(scanned / per_page(2 * m + 1))


def list_pages(hits: Column) -> Column:
    return F.ceil(hits / per_page(2))


def data_pages(candidates: Column) -> Column:
    """One page a candidate at most: candidates aren't clustered by position."""
    return candidates


def tree_height(n_objects: int) -> int:
    return max(1, math.ceil(math.log(max(n_objects, 2), per_page(2))))


def scan_fraction(scored: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig, column: str = "p0_lo") -> DataFrame:
    """(qid, scanned, fraction): the part of the sorted list read before the stop."""
    i = int(column[1 : column.index("_")])
    q = batch_plan(queries, pivots, cfg)
    lq, e = F.col(f"lq{i}"), F.col("eps")
    reach = F.col(column) <= (lq + e) / F.col("k") if column.endswith("lo") else F.col(column) >= (lq - e) / F.col("k")
    met = scored.select(column).join(F.broadcast(q), F.lit(True))
    return met.groupBy("qid").agg(F.sum(reach.cast("long")).alias("scanned"), (F.sum(reach.cast("long")) / F.count("*")).alias("fraction"))


def model_error(estimated: DataFrame, actual: DataFrame, on: str = "k") -> DataFrame:
    """Signed, absolute and relative error of an estimate; columns est and act."""
    j = estimated.join(actual, on)
    return j.select(on, "est", "act", (F.col("est") - F.col("act")).alias("signed"), F.abs(F.col("est") - F.col("act")).alias("absolute"), F.try_divide(F.col("est") - F.col("act"), F.col("act")).alias("relative"))


def error_breakdown(scored: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], pivot_ids: Sequence[int], cfg: RangeConfig) -> DataFrame:
    """How the shares of single pivots multiply, against the share that any of them excludes."""
    m = len(pivots)
    rows = flagged(scored, queries, pivots, cfg).where(~F.col("obj_id").isin(list(pivot_ids)))
    each = [F.avg(F.col(f"x{i}").cast("double")) for i in range(m)]
    union = F.avg((F.greatest(*[F.col(f"x{i}").cast("int") for i in range(m)]) if m > 1 else F.col("x0").cast("int")).cast("double"))
    left = F.lit(1.0)
    for e in each:
        left = left * (1 - e)
    return rows.agg((sum(each, F.lit(0.0)) / m).alias("mean_single"), (1 - left).alias("product"), union.alias("union"))


def timed(action: Callable[[], object], runs: int = 3) -> float:
    """Mean seconds of an action, for benches."""
    total = 0.0
    for _ in range(runs):
        t = time.perf_counter()
        action()
        total += time.perf_counter() - t
    return total / runs
