"""Range search over ad-hoc subspaces: one query by literals, batches by joins."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subrange.config import RangeConfig, RangeQuery, dim_cols
from subrange.functions.distance import flat_distance, host_distance, lp_distance, subspace_distance
from subrange.functions.scores import add_scores, keep_predicate, literal
from subrange.sources.vectors import width

#: Queries of a batch that are broadcast at a time; larger batches are cut into blocks.
BLOCK = 20_000


def pivot_distances(q: RangeQuery, pivots: Sequence[Sequence[float]], p: float) -> list[float]:
    return [host_distance([pv[d] for d in q.dims], q.values, p) for pv in pivots]


def refine(df: DataFrame, q: RangeQuery, p: float) -> DataFrame:
    """Exact answers among ``df``: (obj_id, dist)."""
    return df.withColumn("dist", flat_distance(q, p)).where(F.col("dist") <= q.eps).select("obj_id", "dist")


def box_filter(q: RangeQuery) -> Column:
    """Each gap is at most the distance, whatever the norm: k ranges that reach the scan."""
    tests = [F.col(c).between(v - q.eps, v + q.eps) for c, v in zip([dim_cols(d + 1)[-1] for d in q.dims], q.values, strict=True)]
    return reduce(lambda a, b: a & b, tests)


def scan_search(objects: DataFrame, q: RangeQuery, p: float) -> DataFrame:
    """Linear scan of the k columns."""
    return refine(objects, q, p)


def full_space_prune(objects: DataFrame, pivot: Sequence[float], point: Sequence[float], eps: float, p: float) -> DataFrame:
    """Full-space search with one pivot: the stored distance to the pivot against the query's."""
    v = F.array(*dim_cols(len(pivot)))
    stored = objects.withColumn("pd", lp_distance(v, literal(pivot), p))
    lq = host_distance(pivot, point, p)
    slack = 1e-9 * (1 + lq + eps)
    near = stored.where(F.col("pd").between(lq - eps - slack, lq + eps + slack))
    return near.withColumn("dist", lp_distance(v, literal(point), p)).where(F.col("dist") <= eps).select("obj_id", "dist")


def fixed_subspace_search(objects: DataFrame, pivot: Sequence[float], q: RangeQuery, p: float) -> DataFrame:
    """One subspace known in advance: the pivot distance in it is the only score."""
    own = RangeQuery(q.dims, tuple(pivot[d] for d in q.dims), 0.0)
    lq = host_distance(own.values, q.values, p)
    slack = 1e-9 * (1 + lq + q.eps)
    near = objects.withColumn("score", flat_distance(own, p)).where(F.col("score").between(lq - q.eps - slack, lq + q.eps + slack))
    return refine(near, q, p)


def pivot_search(scored: DataFrame, pivots: Sequence[Sequence[float]], q: RangeQuery, cfg: RangeConfig) -> DataFrame:
    """Search with all pivots of a scored table: one filter of pushed comparisons, then the
    exact test, in one stage. One pivot is the case of a list of one."""
    return refine(scored.where(keep_predicate(cfg, pivot_distances(q, pivots, cfg.p), q.k, q.eps)), q, cfg.p)


def candidates(scored: DataFrame, pivots: Sequence[Sequence[float]], q: RangeQuery, cfg: RangeConfig, test: str = "both") -> DataFrame:
    """Ids that test 1 (largest scores), test 2 (smallest scores) or both leave."""
    keep = F.lit(True)
    for i, lq in enumerate(pivot_distances(q, pivots, cfg.p)):
        d = cfg.slack * (1 + lq + q.eps)
        if test in ("1", "both"):
            keep = keep & (F.col(f"p{i}_hi") >= (lq - q.eps - d) / q.k)
        if test in ("2", "both"):
            keep = keep & (F.col(f"p{i}_lo") <= (lq + q.eps + d) / q.k)
    return scored.where(keep).select("obj_id")


def three_stage_search(scored: DataFrame, objects: DataFrame, pivots: Sequence[Sequence[float]], q: RangeQuery, cfg: RangeConfig) -> DataFrame:
    """The same with the two candidate sets kept apart and intersected, for comparison."""
    both = candidates(scored, pivots, q, cfg, "1").intersect(candidates(scored, pivots, q, cfg, "2"))
    return refine(objects.join(both, "obj_id", "left_semi"), q, cfg.p)


def batch_plan(queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig) -> DataFrame:
    """``queries`` with lq0, lq1, ...: distances to pivots that are literals, so no join."""
    return queries.withColumns({f"lq{i}": subspace_distance(literal(pv), F.col("dims"), F.col("qv"), cfg.p) for i, pv in enumerate(pivots)})


def batch_keep(m: int, cfg: RangeConfig) -> Column:
    keep = F.lit(True)
    for i in range(m):
        lq = F.col(f"lq{i}")
        d = cfg.slack * (1 + lq + F.col("eps"))
        keep = keep & (F.col(f"p{i}_lo") * F.col("k") <= lq + F.col("eps") + d) & (F.col(f"p{i}_hi") * F.col("k") >= lq - F.col("eps") - d)
    return keep


CELLS = 4096
#: Objects of a part of the list, about, and parts at most.
PART_ROWS, MOST_PARTS, LEAST_PARTS = 50_000, 1024, 64
#: Objects of one part that a task joins with its queries when a batch is shuffled.
SALT_ROWS = 200_000


@dataclass(frozen=True)
class ListParts:
    """The list sorted on the first smallest score, cut into parts of like sizes: cells of equal
    width, the part of each cell, and of each part its least and largest scores and its rows."""

    low: float
    step: float
    of_cell: tuple[int, ...]
    least: tuple[float, ...]
    most: tuple[float, ...]
    rows: tuple[int, ...]


def _cell(value: Column, low: float, step: float) -> Column:
    return F.least(F.greatest(F.floor((value - low) / step), F.lit(0)), F.lit(CELLS - 1)).cast("int")


def list_bounds(scored: DataFrame) -> ListParts:
    """Two aggregates, of which at most CELLS rows come to the driver."""
    low, high = scored.agg(F.min("p0_lo"), F.max("p0_lo")).first()
    if low is None:
        return ListParts(0.0, 1.0, (0,) * CELLS, (), (), ())
    step = (high - low) / CELLS or 1.0
    cells = scored.groupBy(_cell(F.col("p0_lo"), low, step).alias("cell")).agg(F.count("*").alias("n"), F.min("p0_lo").alias("lo"), F.max("p0_hi").alias("hi")).collect()
    total = sum(c.n for c in cells)
    want = total / min(MOST_PARTS, max(LEAST_PARTS, -(-total // PART_ROWS)))
    of_cell, least, most, rows, end = [0] * CELLS, [], [], [], 0
    for c in sorted(cells):
        if not rows or rows[-1] >= want:
            least, most, rows = [*least, c.lo], [*most, c.hi], [*rows, 0]
        most[-1], rows[-1] = max(most[-1], c.hi), rows[-1] + c.n
        of_cell[end : c.cell + 1] = [len(rows) - 1] * (c.cell + 1 - end)
        end = c.cell + 1
    of_cell[end:] = [len(rows) - 1] * (CELLS - end)
    return ListParts(low, step, tuple(of_cell), tuple(least), tuple(most), tuple(rows))


def _numbers(values: Sequence[float], kind: str) -> Column:
    """A constant array, folded once by the planner."""
    return F.split(F.lit(",".join(map(repr, values))), ",").cast(f"array<{kind}>")


def list_part(value: Column, parts: ListParts) -> Column:
    """The part of a score: one look-up by its cell."""
    return F.get(_numbers(parts.of_cell, "int"), _cell(value, parts.low, parts.step))


def multipivot_join(scored: DataFrame, pivots: Sequence[Sequence[float]], queries: DataFrame, cfg: RangeConfig, bounds: ListParts | None = None, refined: bool = True, distances: bool = False) -> DataFrame:
    """Batch search: (qid, obj_id, dist), or (qid, obj_id) of the candidates, or those with eps
    and their ``distances``.

    A query meets the parts of the sorted list whose least small score and largest large score
    allow a candidate (an equi-join, never a nested loop over the whole table), then the score
    tests and the exact distance. A batch of over BLOCK queries is shuffled instead of
    broadcast; parts with many rows are then dealt to several tasks.
    """
    parts = list_bounds(scored) if bounds is None else bounds
    if not parts.rows:
        out = scored.where("false").select(F.lit(0).cast("long").alias("qid"), "obj_id", F.lit(0.0).alias("eps"), F.lit(0.0).alias("dist"))
        return out if distances else out.select("qid", "obj_id", "dist") if refined else out.select("qid", "obj_id")
    q = batch_plan(queries, pivots, cfg)
    reach = F.col("eps") + cfg.slack * (1 + F.col("lq0") + F.col("eps"))
    up, down = (F.col("lq0") + reach) / F.col("k"), (F.col("lq0") - reach) / F.col("k")
    least, most = _numbers(parts.least, "double"), _numbers(parts.most, "double")
    met = F.filter(F.sequence(F.lit(0), F.lit(len(parts.rows) - 1)), lambda i: (F.get(least, i) <= up) & (F.get(most, i) >= down))
    q = q.withColumn("part_no", F.explode(met))
    need = [f"p{i}_{f}" for i in range(len(pivots)) for f in ("lo", "hi")]
    v = F.array(*dim_cols(width(scored))).alias("v")  # one array an object, not one a pair
    rows = scored.select("obj_id", *need, *([v] if refined or distances else []), list_part(F.col("p0_lo"), parts).alias("part_no"))
    if queries.limit(BLOCK + 1).count() <= BLOCK:
        met = rows.join(F.broadcast(q), "part_no")
    else:
        salts = -(-max(parts.rows) // SALT_ROWS)
        q = q.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
        met = rows.withColumn("salt", F.pmod(F.xxhash64("obj_id"), F.lit(salts)).cast("int")).join(q, ["part_no", "salt"])
    met = met.where(batch_keep(len(pivots), cfg))
    if not refined and not distances:
        return met.select("qid", "obj_id")
    dist = subspace_distance(F.col("v"), F.col("dims"), F.col("qv"), cfg.p)
    if distances:
        return met.select("qid", "obj_id", "eps", dist.alias("dist"))
    return met.withColumn("dist", dist).where(F.col("dist") <= F.col("eps")).select("qid", "obj_id", "dist")


def query_blocks(queries: DataFrame) -> list[DataFrame]:
    """The queries in blocks of about BLOCK, each of which may be broadcast."""
    n = queries.count()
    blocks = -(-n // BLOCK)
    return [queries] if blocks <= 1 else [queries.where(F.pmod(F.xxhash64("qid"), F.lit(blocks)) == i) for i in range(blocks)]


def scan_join(objects: DataFrame, queries: DataFrame, p: float) -> DataFrame:
    """Every query against every object, block by block (the scan as a baseline for batches)."""
    rows = objects.select("obj_id", F.array(*dim_cols(width(objects))).alias("v"))
    dist = subspace_distance(F.col("v"), F.col("dims"), F.col("qv"), p)
    met = [rows.join(F.broadcast(q), dist <= F.col("eps")).select("qid", "obj_id", dist.alias("dist")) for q in query_blocks(queries)]
    return reduce(DataFrame.unionAll, met)


def lower_bound(q_k: int, lqs: Sequence[float]) -> Column:
    """What the scores guarantee of an object's distance to the query."""
    terms = [F.lit(0.0)]
    for i, lq in enumerate(lqs):
        terms += [F.col(f"p{i}_lo") * q_k - lq, F.lit(lq) - F.col(f"p{i}_hi") * q_k]
    return F.greatest(*terms)


def knn_search(scored: DataFrame, pivots: Sequence[Sequence[float]], q: RangeQuery, cfg: RangeConfig, top: int) -> DataFrame:
    """The ``top`` nearest objects, ties by id: a first guess by the bounds gives a radius that
    surely holds enough objects; a range search with it finds them all."""
    lqs = pivot_distances(q, pivots, cfg.p)
    first = scored.withColumn("lb", lower_bound(q.k, lqs)).orderBy("lb", "obj_id").limit(top)
    radius = first.agg(F.max(flat_distance(q, cfg.p))).first()[0]
    wide = RangeQuery(q.dims, q.values, radius if radius is not None else 0.0, q.qid)
    return pivot_search(scored, pivots, wide, cfg).orderBy("dist", "obj_id").limit(top)


def subspace_self_join(objects: DataFrame, dims: Sequence[int], eps: float, p: float) -> DataFrame:
    """Pairs (a, b), a < b, within eps over the dimensions: a grid of cell eps on the first two
    dimensions and an equi-join with the neighbouring cells, then the exact distance."""
    cols = [dim_cols(d + 1)[-1] for d in dims]
    grid = cols[:2]
    base = objects.select("obj_id", F.array(*cols).alias("x"), *[F.floor(F.col(c) / eps).alias(f"g{i}") for i, c in enumerate(grid)])
    steps = F.explode(F.array(*[F.array(*[F.lit(s // 3**i % 3 - 1) for i in range(len(grid))]) for s in range(3 ** len(grid))]))
    near = base.withColumn("s", steps).select(F.col("obj_id").alias("a"), F.col("x").alias("xa"), *[(F.col(f"g{i}") + F.get("s", i)).alias(f"g{i}") for i in range(len(grid))])
    pairs = near.join(base, [f"g{i}" for i in range(len(grid))]).where("a < obj_id")
    return pairs.withColumn("dist", lp_distance(F.col("xa"), F.col("x"), p)).where(F.col("dist") <= eps).select("a", F.col("obj_id").alias("b"), "dist")


def interval_of(k: int, cfg: RangeConfig, cuts: Sequence[int]) -> RangeConfig:
    """The configuration of the interval of sizes that holds k; ``cuts`` are the last sizes of all but the last."""
    first = cfg.kmin
    for last in (*cuts, cfg.kmax):
        if first <= k <= last:
            return RangeConfig(cfg.n, cfg.p, first, last, cfg.bound, cfg.slack)
        first = last + 1
    raise ValueError("k lies in no interval")


def build_intervals(objects: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig, cuts: Sequence[int], path: str) -> None:
    """Scores of each interval of sizes, beside the coordinates, stored in a folder each: 2 m numbers an interval."""
    for last in (*cuts, cfg.kmax):
        own = interval_of(last, cfg, cuts)
        add_scores(objects, pivots, own).write.parquet(f"{path}/{own.kmin}-{own.kmax}")


def stored_interval_search(spark: SparkSession, path: str, pivots: Sequence[Sequence[float]], q: RangeQuery, cfg: RangeConfig, cuts: Sequence[int]) -> DataFrame:
    """A query reads the scores of its interval."""
    own = interval_of(q.k, cfg, cuts)
    return pivot_search(spark.read.parquet(f"{path}/{own.kmin}-{own.kmax}"), pivots, q, own)


def interval_search(objects: DataFrame, pivots: Sequence[Sequence[float]], q: RangeQuery, cfg: RangeConfig, cuts: Sequence[int]) -> DataFrame:
    """The same with the scores of the query's interval made on the way."""
    own = interval_of(q.k, cfg, cuts)
    return pivot_search(add_scores(objects, pivots, own), pivots, q, own)
