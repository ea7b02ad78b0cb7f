"""The experiments, as counts (never times): each row is one setting of one vector set."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Sequence
from functools import partial

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subrange.plans import costmodel as CM
from subrange.plans import measures as ME
from subrange.plans import pivots as PV
from subrange.plans import tally as TA
from subrange.queries import PoolSetting, Setting
from subrange.sources import workload as W

COLUMNS = ("experiment", "vectors", "setting", "n_objects", "est_share", "act_share", "product_share", "candidates", "answers", "scan_pages", "pivot_pages", "column_pages", "merge_pages")
PAGES = COLUMNS[-4:]
#: Ranges of query sizes.
K_RANGES = ((2, 2), (2, 4), (2, 10), (2, 20), (8, 10))
#: What a query pays for its pages, by method.
COSTS = tuple(c.replace("pages", "io_ms") for c in PAGES)


def row(spark: SparkSession, name: str, vectors: str, setting: str, s: Setting, pages: bool = False) -> DataFrame:
    """Estimated and actual pruning power as shares of the other objects, the product of single
    pivots' shares, and mean candidates, answers and pages of a test query. One pass over the
    objects counts all pairs; nothing is stored."""
    return rows(spark, name, vectors, s, [(setting, 0, s.m)], pages)


def rows(spark: SparkSession, name: str, vectors: str, s: Setting, cases: Sequence[tuple[str, int, int]], pages: bool = False) -> DataFrame:
    """A ``row`` for each (setting, batch, m) of ``cases``: the queries of that batch and the first m
    pivots. All cases are counted in the same pass."""
    n, cases = s.objects.count(), [(x, of, min(m, s.m)) for x, of, m in cases]
    b, ms = TA.Batch(s.queries, s.pivots, s.cfg), sorted({m for *_, m in cases})
    counted = dict(zip(ms, TA.tallies(s.objects, b if pages else b.only(b.part == "test"), s.pivots, s.cfg, s.ids, ms, pages), strict=True))
    cut = [(counted[m].only(counted[m].batch.of == of), b.only((b.of == of) & (b.part == "train")), m) for _, of, m in cases]
    mean = lambda x: float(x.mean()) if len(x) else None
    out = []
    for (setting, _, m), est, (t, *_) in zip(cases, estimates(spark, cut, n), cut, strict=True):
        each, union = t.shares("test")
        test = t.batch.part == "test"
        values = [est, union, None if each is None else 1 - CM.product([1 - e for e in each]), mean(t.sums["candidates"][test]), mean(t.sums["answers"][test])]
        values += [mean(x) for x in page_counts(t, n, s.cfg.n, m)] if pages else [None] * len(PAGES)
        out.append((name, vectors, setting, n, *values))
    t = spark.createDataFrame(out, "experiment string, vectors string, setting string, n_objects long, " + ", ".join(f"{c} double" for c in COLUMNS[4:]))
    t = t.withColumns({ms: F.col(c) * ME.PAGE_MS for ms, c in zip(COSTS, PAGES, strict=True)})
    return t.select(*COLUMNS[:4], *[(F.round(F.col(c), 6) + 0.0).alias(c) for c in (*COLUMNS[4:], *COSTS)])


def estimates(spark: SparkSession, cases: Sequence[tuple[TA.Tally, TA.Batch, int]], n: int) -> list[float | None]:
    """The model's share of the other objects for each (tally, training queries, m)."""

    def moments(x: np.ndarray) -> tuple[float | None, float | None]:
        x = x[~np.isnan(x)]
        return (float(x.mean()), float((x - x[0]).var())) if len(x) else (None, None)

    stat = [(at, *of, k, *moments(b.lq[of[0], own]), *moments(b.eps[own])) for at, (t, b, _) in enumerate(cases) for of in t.moments for k, own in b.sizes()]
    if not stat:
        return [None] * len(cases)
    stat = spark.createDataFrame(stat, f"at int, {TA.Tally.MOMENTS}, k int, mu_q double, var_q double, mu_r double, var_r double")
    kept = {(r.at, r.piv_no, r.k): r.pr_c for r in CM.unpruned_prob(stat).select("at", "piv_no", "k", "pr_c").collect()}
    out = []
    for at, (_, b, m) in enumerate(cases):
        sizes = [(k, own) for k, own in b.sizes()]
        c = np.array([[1.0 if kept[at, i, k] is None else kept[at, i, k] for k, _ in sizes] for i in range(m)]).reshape(m, -1)
        table = CM.PoolTable(c, [k for k, _ in sizes], [(own.stop - own.start) / b.size for _, own in sizes], n)
        out.append(table.value(range(m)) / (n - m) if sizes and n > m else None)
    return out


def page_counts(t: TA.Tally, n: int, dims: int, m: int) -> list[np.ndarray]:
    """The columns of ``page_table`` (in the order of PAGES), for the queries that any list has entries for."""
    up = lambda x, numbers: -(-x // ME.per_page(numbers))
    met = t.sums["union"] > 0
    lists = sum(up(t.sums[c], 2) for c in t.sums if c.startswith("hits"))
    scan = np.full(t.batch.size, up(n, dims + 1))
    return [x[met] for x in (scan, up(t.sums["scanned"], 2 * m + 1) + t.sums["candidates"], lists + t.sums["union"], lists)]


def stacked(frames: Iterable[DataFrame]) -> DataFrame:
    out = None
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return out


def k_range(spark: SparkSession, d: str) -> DataFrame:
    """Over the range of query sizes: long ranges prune less."""
    return stacked(row(spark, "k_range", v, f"{a}-{b}", Setting(spark, d, name=v, n=32, m=5, kmin=a, kmax=b, mu=0.01, sigma=0.005)) for v in ("cust", "level") for a, b in K_RANGES)


def k_range_wide(spark: SparkSession, d: str, name: str) -> DataFrame:
    """The same ranges at 64 dimensions."""
    return stacked(row(spark, "k_range", name, f"{a}-{b}", Setting(spark, d, name=name, n=64, m=5, kmin=a, kmax=b, mu=0.01, sigma=0.005)) for a, b in K_RANGES)


class Radii(Setting):
    """A setting with a batch for each (mean, spread) of radii."""

    def __init__(self, spark, d, radii: Sequence[tuple[float, float]], **more):
        self.radii = radii
        super().__init__(spark, d, **more)

    def draw(self, count: int, mu: float, sigma: float) -> DataFrame:
        return W.make_batches(self.objects, count, self.cfg.kmin, self.cfg.kmax, self.radii)


def mu(spark: SparkSession, d: str, name: str = "level", n: int = 48) -> DataFrame:
    """Over the mean of the radii; its settings differ in the radii alone and share a pass."""
    grid = (0.005, 0.008, 0.01, 0.02, 0.05)
    s = Radii(spark, d, [(x, 0.0005) for x in grid], name=name, n=n, m=5, kmin=2, kmax=4)
    return rows(spark, "mu", name, s, [(str(x), of, 5) for of, x in enumerate(grid)])


def sigma(spark: SparkSession, d: str, name: str = "level", n: int = 48) -> DataFrame:
    return stacked(row(spark, "sigma", name, str(x), Setting(spark, d, name=name, n=n, m=5, kmin=2, kmax=4, mu=0.01, sigma=x)) for x in (0.005, 0.007, 0.01))


def pivots(spark: SparkSession, d: str, name: str = "level") -> DataFrame:
    """Over the number of pivots, with pages: more pivots, more score pages. Pivots come in an order
    by hash, so that settings have the first of the same ones and share a pass."""
    grid = (2, 4, 6, 8, 10)
    s = Setting(spark, d, name=name, n=64, m=max(grid), kmin=2, kmax=4, mu=0.01, sigma=0.005)
    return rows(spark, "m", name, s, [(str(m), 0, m) for m in grid], True)


def dimensions(spark: SparkSession, d: str, name: str = "level", grid: tuple[int, ...] = (32, 48, 64, 96)) -> DataFrame:
    """Over n, with pages: a row-wise scan grows with n."""
    return stacked(row(spark, "n", name, str(n), Setting(spark, d, name=name, n=n, m=5, kmin=2, kmax=4, mu=0.01, sigma=0.005), True) for n in grid)


class Part(Setting):
    """A setting on the objects whose hash is in the first share."""

    def __init__(self, spark, d, share: int, **more):
        super().__init__(spark, d, **more)
        keep = lambda t: W.hash_sample(t, "obj_id", share)
        self.objects = keep(self.objects)


def size(spark: SparkSession, d: str, name: str = "level", n: int = 32) -> DataFrame:
    """Over N (hash shares of the set), with pages."""
    return stacked(row(spark, "N", name, f"{x}%", Part(spark, d, x, name=name, n=n, m=5, kmin=2, kmax=4, mu=0.01, sigma=0.005), True) for x in (25, 50, 100))


def norms(spark: SparkSession, d: str, name: str = "level", n: int = 32) -> DataFrame:
    return stacked(row(spark, "norm", name, str(p), Setting(spark, d, p=p, name=name, n=n, m=5, kmin=2, kmax=4, mu=0.01, sigma=0.005), True) for p in (1, 2, 3, math.inf))


def bounds(spark: SparkSession, d: str) -> DataFrame:
    """Candidates of one batch by form of the bound; answers must not change."""
    out = []
    for form in ("scaled", "flat", "both"):
        s = Setting(spark, d, p=math.inf, name="emb", n=64, m=5, kmin=2, kmax=20, mu=0.05, sigma=0.01, bound=form if form != "flat" else "both")
        q = s.queries.join(F.broadcast(s.queries.select("qid")), "qid", "left_semi")
        met = s.scored.join(F.broadcast(ME.batch_plan(q, s.pivots, s.cfg)), F.lit(True))
        keep = F.lit(True)
        for i in range(s.m):
            lq, e = F.col(f"lq{i}"), F.col("eps")
            if form in ("scaled", "both"):
                keep = keep & (F.col(f"p{i}_lo") * F.col("k") <= lq + e + 1e-9) & (F.col(f"p{i}_hi") * F.col("k") >= lq - e - 1e-9)
            if form in ("flat", "both"):
                keep = keep & (F.col(f"p{i}_flat_lo") <= lq + e + 1e-9) & (F.col(f"p{i}_flat_hi") >= lq - e - 1e-9)
        out.append(met.agg(F.lit("bounds").alias("experiment"), F.lit(form).alias("setting"), F.count_if(keep).alias("candidates"), F.count("*").alias("pairs")))
    return stacked(out)


def chosen(spark: SparkSession, d: str) -> DataFrame:
    """Random pivots against pivots chosen by the model and by the joint count; the model's
    value and what is excluded in fact."""
    s = PoolSetting(spark, d, name="level", kmin=2, kmax=4, mu=0.01, sigma=0.005)
    joint = CM.joint_table(s.scored, s.queries.where("part = 'train'"), s.pivots, s.cfg, s.ids)
    test = s.queries.where("part = 'test'")
    sets = {"random": list(range(3)), "model": PV.swap_search(s.table, 3)[0], "joint": PV.swap_search(joint, 3, objective="joint")[0]}

    def actual(chosen: list[int]) -> float:
        t = TA.tally(s.objects, test, [s.pivots[i] for i in chosen], s.cfg, [s.ids[i] for i in chosen])
        return t.shares("test")[1]

    rows = [("pivots", k, float(s.table.value(v)) / (s.n - 3), float(joint.value(v)) / (s.n - 3), float(actual(v))) for k, v in sets.items()]
    return spark.createDataFrame(rows, "experiment string, setting string, model_share double, joint_share double, act_share double")


ALL = {"exp_k_range": k_range, "exp_mu": mu, "exp_sigma": sigma, "exp_m": pivots, "exp_n": dimensions, "exp_N": size, "exp_norm": norms, "exp_ablation_bounds": bounds, "exp_ablation_pivots": chosen}

#: The two sets nearest to those of the reference, with their dimensions for the radius
#: experiments and their grids of n: pairs of documents' densities and suppliers' walks.
TWINS = {"pairs": (48, (32, 40, 48, 56, 64)), "walk": (64, (48, 56, 64, 96, 128))}


def on_twin(name: str) -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    """X2 to X8 on one of TWINS. A setting takes as long as one of a registered experiment, so
    these stay out of the registry."""
    n, grid = TWINS[name]
    return {
        "exp_k_range": partial(k_range_wide, name=name),
        "exp_mu": partial(mu, name=name, n=n),
        "exp_sigma": partial(sigma, name=name, n=n),
        "exp_m": partial(pivots, name=name),
        "exp_n": partial(dimensions, name=name, grid=grid),
        "exp_N": partial(size, name=name, n=64),
        "exp_norm": partial(norms, name=name, n=64),
    }
