"""The methods that pivot search is compared with. All give the answers of the scan."""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subrange.config import RangeQuery, dim_col, dim_cols
from subrange.operators.search import refine
from subrange.sources.vectors import to_coords, width

MOST_SUBSPACES = 64


def coord_table(objects: DataFrame) -> DataFrame:
    """One ordered list a dimension: (dim, val, obj_id), clustered by dimension and value."""
    return to_coords(objects).select("dim", "val", "obj_id").repartitionByRange("dim", "val").sortWithinPartitions("dim", "val")


def column_hits(coords: DataFrame, q: RangeQuery) -> DataFrame:
    """(obj_id, n): in how many of the k ranges each object is found."""
    ranges = [(F.col("dim") == d) & F.col("val").between(v - q.eps, v + q.eps) for d, v in zip(q.dims, q.values, strict=True)]
    return coords.where(reduce(lambda a, b: a | b, ranges)).groupBy("obj_id").agg(F.count("*").alias("n"))


def column_index_search(coords: DataFrame, objects: DataFrame, q: RangeQuery, p: float, combine: str = "union") -> DataFrame:
    """k range look-ups, combined, then the exact test. Objects in none of the ranges are too
    far; so are, by ``intersect``, those missing from any."""
    hits = column_hits(coords, q)
    if combine == "intersect":
        hits = hits.where(F.col("n") == q.k)
    return refine(objects.join(hits.select("obj_id"), "obj_id", "left_semi"), q, p)


def subspace_count(n: int, kmin: int, kmax: int) -> int:
    return sum(math.comb(n, k) for k in range(kmin, kmax + 1))


def subspaces_of(n: Column, k: Column) -> Column:
    """The same of exactly k dimensions, for columns: each step of the product divides evenly."""
    return F.aggregate(F.sequence(F.lit(1), k), F.lit(1).cast("long"), lambda s, i: (s * (n - i + 1) / i).cast("long"))


def subspace_index_search(objects: DataFrame, subspaces: Sequence[tuple[int, ...]], q: RangeQuery, p: float, cells: int = 16) -> DataFrame:
    """An index for each listed subspace: objects in grid cells of it, looked up by the cells
    that the query's box meets. Refuses more than MOST_SUBSPACES of them."""
    if len(subspaces) > MOST_SUBSPACES:
        raise ValueError(f"{len(subspaces)} subspaces; an index for each is kept for {MOST_SUBSPACES} at most")
    if q.dims not in {tuple(sorted(s)) for s in subspaces}:
        raise ValueError("no index for these dimensions")
    cell = lambda c: F.floor(F.col(c) * cells)
    tests = [cell(dim_col(d)).between(math.floor((v - q.eps) * cells), math.floor((v + q.eps) * cells)) for d, v in zip(q.dims, q.values, strict=True)]
    return refine(objects.where(reduce(lambda a, b: a & b, tests)), q, p)


def bucketed(objects: DataFrame, buckets: int = 32) -> DataFrame:
    """Objects in buckets of equal length along their mean coordinate, the leaves of a box index."""
    n = width(objects)
    mean = reduce(lambda a, b: a + b, [F.col(c) for c in dim_cols(n)]) / n
    return objects.withColumn("bucket", F.least(F.floor(mean * buckets), F.lit(buckets - 1)).cast("int"))


def box_distance(q: RangeQuery, p: float) -> Column:
    """Least distance of the query to a box, over the queried dimensions only."""
    g = [F.greatest(F.lit(0.0), F.col(f"min_{dim_col(d)}") - v, v - F.col(f"max_{dim_col(d)}")) for d, v in zip(q.dims, q.values, strict=True)]
    if math.isinf(p):
        return F.greatest(*g) if len(g) > 1 else g[0]
    return F.pow(reduce(lambda a, b: a + b, [F.pow(x, F.lit(float(p))) for x in g]), F.lit(1.0 / p))


def box_index_search(objects: DataFrame, q: RangeQuery, p: float, buckets: int = 32) -> DataFrame:
    """One box hierarchy over all dimensions, searched by the queried ones only."""
    rows = bucketed(objects, buckets)
    boxes = rows.groupBy("bucket").agg(*[f(dim_col(d)).alias(f"{f.__name__}_{dim_col(d)}") for d in q.dims for f in (F.min, F.max)])
    near = boxes.where(box_distance(q, p) <= q.eps * (1 + 1e-12) + 1e-12).select("bucket")
    return refine(rows.join(F.broadcast(near), "bucket"), q, p)


# -- stored forms: built once, then searched ---------------------------------------------------


def build_lists(objects: DataFrame, path: str) -> DataFrame:
    """The ordered lists in one folder a dimension; a look-up reads k folders, and of them the row
    groups that the pushed range leaves."""
    coord_table(objects).write.partitionBy("dim").parquet(path)
    return objects.sparkSession.read.schema("val double, obj_id long, dim int").parquet(path)


def build_boxes(objects: DataFrame, path: str, buckets: int = 32) -> None:
    """Buckets in a folder each, and their boxes over all dimensions."""
    rows = bucketed(objects, buckets)
    rows.repartition("bucket").write.partitionBy("bucket").parquet(f"{path}/rows")
    stored = objects.sparkSession.read.parquet(f"{path}/rows")
    sides = [f(c).alias(f"{f.__name__}_{c}") for c in dim_cols(width(objects)) for f in (F.min, F.max)]
    stored.groupBy("bucket").agg(*sides).coalesce(1).write.parquet(f"{path}/boxes")


def stored_box_search(spark: SparkSession, path: str, q: RangeQuery, p: float) -> DataFrame:
    """Reads the folders of the boxes that the query's ball meets."""
    boxes = spark.read.parquet(f"{path}/boxes").where(box_distance(q, p) <= q.eps * (1 + 1e-12) + 1e-12)
    near = [r.bucket for r in boxes.select("bucket").collect()]  # one number a bucket at most
    return refine(spark.read.parquet(f"{path}/rows").where(F.col("bucket").isin(near)), q, p)


def build_subspaces(objects: DataFrame, subspaces: Sequence[tuple[int, ...]], path: str, cells: int = 16) -> None:
    """A grid file for each listed subspace: objects sorted by their cells of its dimensions."""
    if len(subspaces) > MOST_SUBSPACES:
        raise ValueError(f"{len(subspaces)} subspaces; an index for each is kept for {MOST_SUBSPACES} at most")
    for dims in map(sorted, subspaces):
        grid = [F.floor(F.col(dim_col(d)) * cells).cast("int").alias(f"g{i}") for i, d in enumerate(dims)]
        names = [f"g{i}" for i in range(len(dims))]
        t = objects.select("obj_id", *[dim_col(d) for d in dims], *grid)
        t.repartitionByRange(*names).sortWithinPartitions(*names).write.parquet(f"{path}/{'-'.join(map(str, dims))}")


def stored_subspace_search(spark: SparkSession, path: str, q: RangeQuery, p: float, cells: int = 16) -> DataFrame:
    """Ranges of cells reach the scan of the subspace's own file."""
    t = spark.read.parquet(f"{path}/{'-'.join(map(str, q.dims))}")
    tests = [F.col(f"g{i}").between(math.floor((v - q.eps) * cells), math.floor((v + q.eps) * cells)) for i, v in enumerate(q.values)]
    return refine(t.where(reduce(lambda a, b: a & b, tests)), q, p)


# -- list merging --------------------------------------------------------------------------------


def frontiers(eps: float, rounds: int, unseen: str, reach: float) -> list[float]:
    """How far from the query the lists have been read after each round. By ``frontier`` equal steps
    to just past eps; by ``zero`` steps that double from there until ``reach``, the lists' ends."""
    step = (eps or 1e-12) / rounds
    out = [step * (i + 1) for i in range(rounds)]
    out[-1] = eps * (1 + 1e-12) + 1e-12
    while unseen == "zero" and out[-1] < reach:
        out.append(out[-1] * 2)
    return out


def list_merge_states(coords: DataFrame, q: RangeQuery, p: float, rounds: int = 8, unseen: str = "frontier") -> tuple[DataFrame, list[float]]:
    """(one row an object met: its gaps by list, dist, first, pruned, whole; the frontiers).

    An object's course depends on its own gaps and the frontiers alone, so one aggregation over
    the entries read stands for the rounds: ``first`` is the round that meets it, ``whole`` the
    round that has seen it in all k lists, ``pruned`` the round whose least possible distance
    (its gaps seen, and for lists where it hasn't been seen 0 or the frontier) exceeds eps.
    Later rounds than the last one count as the number of rounds.
    """
    at = F.lit(None).cast("int")
    value = F.lit(None).cast("double")
    for i, (d, v) in enumerate(zip(q.dims, q.values, strict=True)):
        at, value = F.when(F.col("dim") == d, i).otherwise(at), F.when(F.col("dim") == d, v).otherwise(value)
    own = coords.where(F.col("dim").isin(list(q.dims)))
    reach = 0.0
    if unseen == "zero":  # the widest gap of any list; min and max of a column are in its statistics
        ends = own.groupBy("dim").agg(F.min("val"), F.max("val")).collect()
        reach = max((max(abs(r[1] - v), abs(r[2] - v)) for r in ends for d, v in zip(q.dims, q.values, strict=True) if d == r.dim), default=0.0)
    fronts = frontiers(q.eps, rounds, unseen, reach)
    near = [(F.col("dim") == d) & F.col("val").between(v - fronts[-1], v + fronts[-1]) for d, v in zip(q.dims, q.values, strict=True)]
    read = own.where(reduce(lambda a, b: a | b, near)).select("obj_id", at.alias("list"), F.abs(F.col("val") - value).alias("gap"))
    state = read.groupBy("obj_id").agg(F.array_sort(F.collect_list(F.struct("list", "gap"))).alias("gaps"))
    front = F.array(*map(F.lit, fronts))

    def norm(gaps: Column, missing: Column | None = None, with_: Column | None = None) -> Column:
        if math.isinf(p):
            top = F.coalesce(F.array_max(gaps), F.lit(0.0))
            return top if missing is None else F.greatest(top, F.when(missing > 0, with_).otherwise(F.lit(0.0)))
        term = (lambda x: x) if p == 1 else (lambda x: x * x) if p == 2 else (lambda x: F.pow(x, F.lit(float(p))))
        total = F.aggregate(gaps, F.lit(0.0), lambda acc, x: acc + term(x))
        if missing is not None:
            total = total + missing * term(with_)
        return total if p == 1 else F.sqrt(total) if p == 2 else F.pow(total, F.lit(1.0 / p))

    def least(r: Column) -> Column:
        seen = F.filter(F.transform("gaps", lambda g: g["gap"]), lambda g: g <= F.get(front, r))
        return norm(seen, F.lit(q.k) - F.size(seen), F.lit(0.0) if unseen == "zero" else F.get(front, r))

    steps = F.sequence(F.lit(0), F.lit(len(fronts) - 1))
    last = F.lit(len(fronts))
    round_of = lambda gap: F.coalesce(F.array_min(F.filter(steps, lambda r: F.get(front, r) >= gap)), last)
    out = state.withColumn("first", round_of(F.array_min(F.transform("gaps", lambda g: g["gap"]))))
    far = F.filter(steps, lambda r: (r >= F.col("first")) & (least(r) > q.eps * (1 + 1e-12) + 1e-12))
    out = out.withColumn("pruned", F.coalesce(F.array_min(far), last))
    whole = F.when(F.size("gaps") == q.k, round_of(F.array_max(F.transform("gaps", lambda g: g["gap"])))).otherwise(last)
    return out.withColumn("whole", whole).withColumn("dist", norm(F.transform("gaps", lambda g: g["gap"]))), fronts


def list_merge_search(coords: DataFrame, q: RangeQuery, p: float, rounds: int = 8, unseen: str = "frontier") -> DataFrame:
    """(obj_id, dist) by the nearest-neighbour method with one sorted list a dimension, turned to
    ranges: lists of the queried dimensions are read outward from the query, round by round, and
    objects whose least possible distance exceeds eps are dropped; one seen in every list is decided."""
    states, fronts = list_merge_states(coords, q, p, rounds, unseen)
    done = (F.col("whole") < len(fronts)) & (F.col("dist") <= q.eps)
    return states.where(done).select("obj_id", "dist")


def list_merge_cost(coords: DataFrame, q: RangeQuery, p: float, rounds: int = 8, unseen: str = "frontier") -> DataFrame:
    """One row: rounds until no object met is open and the frontier is past eps, entries read until
    then, objects met, objects dropped by their bound, and bound updates (entries of objects still open)."""
    states, fronts = list_merge_states(coords, q, p, rounds, unseen)
    n = len(fronts)
    decided = F.least("pruned", "whole")
    past = next(i for i, f in enumerate(fronts) if f > q.eps)
    # rounds in which some object is open, from at most n * n counts
    spans = states.groupBy("first", decided.alias("decided")).agg(F.count("*").alias("c")).collect()
    stop = next((r for r in range(past, n) if not any(s["first"] <= r < s["decided"] for s in spans)), n - 1)
    entry = states.select(F.explode("gaps").alias("g"), "first", "pruned", "whole").select(F.col("g.gap").alias("gap"), "first", "pruned", "whole")
    reads = entry.where(F.col("gap") <= fronts[stop]).agg(
        F.count("*").alias("entries_read"), F.count_if(F.col("gap") <= F.get(F.array(*map(F.lit, fronts)), F.least("pruned", F.lit(stop)))).alias("updates")
    )
    objects = states.where(F.col("first") <= stop).agg(F.count("*").alias("met"), F.count_if((F.col("pruned") < n) & (F.col("pruned") <= stop)).alias("dropped"))
    return reads.join(objects, F.lit(True)).select(F.lit(stop + 1).cast("long").alias("rounds"), "entries_read", "updates", "met", "dropped")
