"""The registry: one entry a method, variant, baseline, measure, workload or operator.

Each entry takes (spark, sf_dir) and returns a DataFrame with named columns; most have SQL
for another engine beside them. Doubles are rounded to 6 places where they are compared.
"""

from __future__ import annotations

import atexit
import math
import uuid
from collections.abc import Callable
from functools import cached_property

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from subrange import oracles as O
from subrange.baselines import methods as B
from subrange.config import RangeConfig, RangeQuery, dim_col, dim_cols
from subrange.functions import distance as D
from subrange.functions import scores as SC
from subrange.operators import search as S
from subrange.oracles import KMAX, KMIN, MU, QDIMS, QEPS, QVALS, SIGMA, M, N, Q
from subrange.plans import costmodel as CM
from subrange.plans import measures as ME
from subrange.plans import pivots as PV
from subrange.plans import tally as TA
from subrange.sources import vectors as V
from subrange.sources import workload as W

INF = math.inf
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
NAMES = {1: "l1", 2: "l2", 3: "l3", INF: "linf"}
FIXED = RangeQuery(QDIMS, QVALS, QEPS)


def entry(name: str, sql: str | None = None):
    def keep(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return keep


def r6(c: Column | str) -> Column:
    return F.round(c, 6) + 0.0


SETS = {
    "emb": V.embeddings, "cust": V.customer_cumulative, "level": V.customer_level, "density": lambda s, d, n=32: V.doc_density(s, d),
    "pairs": V.doc_pairs, "walk": V.supplier_walk, "part": lambda s, d, n=24: V.part_olap(s, d), "user": lambda s, d, n=11: V.user_profile(s, d),
}


_STORED: dict[tuple, str] = {}


def stored_objects(spark: SparkSession, sf_dir: str, name: str = "cust", n: int = N) -> str:
    """The folder of a normalised vector set, made once a session for each table folder. The raw
    set is written first, so that ranges and vectors don't both make it."""
    key = (spark.sparkContext.applicationId, sf_dir, name, n)
    if key not in _STORED:
        raw, path = _scratch(spark, f"raw-{name}"), _scratch(spark, f"vectors-{name}")
        parts = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
        SETS[name](spark, sf_dir, n).write.parquet(raw)
        V.normalize(spark.read.parquet(raw)).repartition(parts).write.parquet(path)
        _remove(spark, raw)
        _STORED[key] = path
    return _STORED[key]


def objects(spark: SparkSession, sf_dir: str, name: str = "cust", n: int = N) -> DataFrame:
    """A normalised vector set, as it is stored; searches read it."""
    return spark.read.parquet(stored_objects(spark, sf_dir, name, n))


class Setting:
    """Objects, pivots, scores and a query batch with the registry's default settings."""

    def __init__(self, spark: SparkSession, sf_dir: str, p: float = 2, name: str = "cust", n: int = N, m: int = M, kmin: int = KMIN, kmax: int = KMAX, mu: float = MU, sigma: float = SIGMA, count: int = Q, bound: str = "scaled"):
        self.cfg = RangeConfig(n, p, kmin, kmax, bound)
        self.objects = objects(spark, sf_dir, name, n)
        rows = W.random_pivots(self.objects, m).orderBy("piv_no").collect()
        self.ids, self.pivots = [r.obj_id for r in rows], [[float(r[c]) for c in dim_cols(n)] for r in rows]
        self.queries = self.draw(count, mu, sigma)
        self.m = len(self.pivots)

    def draw(self, count: int, mu: float, sigma: float) -> DataFrame:
        return W.make_queries(self.objects, count, self.cfg.kmin, self.cfg.kmax, mu, sigma)

    @cached_property
    def scored(self) -> DataFrame:
        return SC.add_scores(self.objects, self.pivots, self.cfg)

    def store(self) -> Setting:
        """Scores and queries written and read back, for what uses them many times."""
        spark = self.scored.sparkSession
        for name in ("scored", "queries"):
            path = _scratch(spark, name)
            getattr(self, name).write.parquet(path)
            setattr(self, name, spark.read.parquet(path))
        self.objects = self.scored.select("obj_id", *dim_cols(self.cfg.n))
        return self


def long_scores(scored: DataFrame, m: int, fields=("lo", "hi")) -> DataFrame:
    each = F.array(*[F.struct(F.lit(i).alias("piv_no"), *[F.col(f"p{i}_{f}").alias(f) for f in fields]) for i in range(m)])
    return scored.select("obj_id", F.explode(each).alias("s")).select("obj_id", "s.*")


# -- vectors ------------------------------------------------------------------------------

for _name, _set, _n in (("vec_embeddings", "emb", 64), ("vec_doc_density", "density", 32), ("vec_doc_pairs", "pairs", 64), ("vec_supp_walk", "walk", 64), ("vec_cust_cum", "cust", 64), ("vec_cust_level", "level", 64), ("vec_olap_part", "part", 24), ("vec_user_profile", "user", 11)):

    @entry(_name, O.sql("SELECT CAST(dim AS INT) AS dim, count(*) AS n_rows, round(min(raw), 6) + 0.0 AS min_v, round(max(raw), 6) + 0.0 AS max_v, round(sum(raw), 4) + 0.0 AS sum_v FROM raw GROUP BY dim", O.raw(_set, _n)))
    def _checksum(spark, sf_dir, _set=_set, _n=_n):
        t = V.to_coords(SETS[_set](spark, sf_dir, _n))
        return t.groupBy("dim").agg(F.count("*").alias("n_rows"), r6(F.min("val")).alias("min_v"), r6(F.max("val")).alias("max_v"), (F.round(F.sum("val"), 4) + 0.0).alias("sum_v"))


@entry("dim_ranges", O.sql("SELECT CAST(dim AS INT) AS dim, lo, hi FROM rng", O.base()))
def dim_ranges(spark, sf_dir):
    return V.dim_ranges(V.customer_cumulative(spark, sf_dir, N))


_COORDS = "SELECT obj_id, CAST(dim AS INT) AS dim, round(val, 6) AS val FROM c"


@entry("normalize_minmax", O.sql(_COORDS, O.base()))
def normalize_minmax(spark, sf_dir):
    return V.to_coords(objects(spark, sf_dir)).select("obj_id", "dim", r6("val").alias("val"))


@entry("coords_roundtrip", O.sql(_COORDS, O.base()))
def coords_roundtrip(spark, sf_dir):
    back = V.from_coords(V.to_coords(objects(spark, sf_dir)), N)
    return V.to_coords(back).select("obj_id", "dim", r6("val").alias("val"))


@entry("coords_pivot", O.sql("SELECT obj_id, " + ", ".join(f"round(max(val) FILTER (WHERE dim = {i}), 6) AS {dim_col(i)}" for i in range(N)) + " FROM c GROUP BY obj_id", O.base()))
def coords_pivot(spark, sf_dir):
    t = V.from_coords(V.to_coords(objects(spark, sf_dir)), N)
    return t.select("obj_id", *[r6(c).alias(c) for c in dim_cols(N)])


@entry("coords_unpivot", O.sql(_COORDS, O.base()))
def coords_unpivot(spark, sf_dir):
    t = objects(spark, sf_dir).unpivot("obj_id", dim_cols(N), "name", "val")
    return t.select("obj_id", F.substring("name", 2, 3).cast("int").alias("dim"), r6("val").alias("val"))


@entry("reject_invalid", "SELECT vec_id AS obj_id FROM embeddings WHERE vec_id % 7 NOT IN (0, 1, 2)")
def reject_invalid(spark, sf_dir):
    t = V.read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("obj_id"), F.col("embedding").cast("array<double>").alias("v"))
    r = F.col("obj_id") % 7
    spoilt = F.when(r == 0, F.lit(None)).when(r == 1, F.slice("v", 1, 63)).when(r == 2, F.transform("v", lambda x, i: F.when(i == 5, F.lit(float("nan"))).otherwise(x))).otherwise(F.col("v"))
    return V.reject_invalid(t.withColumn("v", spoilt), 64).select("obj_id")


# -- distances ----------------------------------------------------------------------------

for _p, _l in NAMES.items():

    @entry(f"dist_full_{_l}", O.sql(f"SELECT c.obj_id, round({O.total('abs(c.val - pc.val)', _p)}, 6) AS dist FROM c JOIN pc USING (dim) WHERE piv_no = 0 GROUP BY c.obj_id", O.base("emb", 64), O.pivots(1)))
    def _full(spark, sf_dir, _p=_p):
        t = objects(spark, sf_dir, "emb", 64)
        pivot = W.pivot_values(W.random_pivots(t, 1))[0]
        return t.select("obj_id", r6(D.lp_distance(F.array(*dim_cols(64)), SC.literal(pivot), _p)).alias("dist"))

    @entry(f"dist_sub_{_l}", O.sql("SELECT obj_id, round(dist, 6) AS dist FROM dist", O.base("emb", 64), O.one_query(_p)))
    def _sub(spark, sf_dir, _p=_p):
        return objects(spark, sf_dir, "emb", 64).select("obj_id", r6(D.flat_distance(FIXED, _p)).alias("dist"))


# -- scores -------------------------------------------------------------------------------

for _p in (1, 2, INF):

    @entry(f"scores_{NAMES[_p]}", O.sql("SELECT obj_id, CAST(piv_no AS INT) AS piv_no, round(lo, 6) AS lo, round(hi, 6) AS hi FROM sc", O.base(), O.pivots(), O.scores(_p)))
    def _scores(spark, sf_dir, _p=_p):
        s = Setting(spark, sf_dir, _p)
        return long_scores(s.scored, s.m).select("obj_id", "piv_no", r6("lo").alias("lo"), r6("hi").alias("hi"))


@entry("scores_multi_pivot", O.sql("SELECT obj_id, CAST(piv_no AS INT) AS piv_no, round(lo, 6) AS lo, round(hi, 6) AS hi FROM sc", O.base("emb", 64), O.pivots(5), O.scores(2)))
def scores_multi_pivot(spark, sf_dir):
    s = Setting(spark, sf_dir, 2, "emb", 64, m=5)
    return long_scores(s.scored, s.m).select("obj_id", "piv_no", r6("lo").alias("lo"), r6("hi").alias("hi"))


@entry("scores_fixed_k", O.sql("SELECT obj_id, CAST(piv_no AS INT) AS piv_no, round(lo, 6) AS lo, round(hi, 6) AS hi FROM sc", O.base(), O.pivots(), O.scores(2, 4, 4)))
def scores_fixed_k(spark, sf_dir):
    s = Setting(spark, sf_dir, kmin=4, kmax=4)
    return long_scores(s.scored, s.m).select("obj_id", "piv_no", r6("lo").alias("lo"), r6("hi").alias("hi"))


@entry("scores_flat_linf", O.sql(f"SELECT obj_id, CAST(piv_no AS INT) AS piv_no, round(max(gap) FILTER (WHERE r = {KMIN}), 6) AS flat_lo, round(max(gap), 6) AS flat_hi FROM rk GROUP BY obj_id, piv_no", O.base(), O.pivots(), O.scores(INF)))
def scores_flat_linf(spark, sf_dir):
    s = Setting(spark, sf_dir, INF, bound="both")
    return long_scores(s.scored, s.m, ("flat_lo", "flat_hi")).select("obj_id", "piv_no", r6("flat_lo").alias("flat_lo"), r6("flat_hi").alias("flat_hi"))


@entry("scores_flat_l2", O.sql(f"SELECT obj_id, CAST(piv_no AS INT) AS piv_no, round(max(up) FILTER (WHERE r = {KMIN}), 6) AS flat_lo, round(max(dn) FILTER (WHERE rd = {KMAX}), 6) AS flat_hi FROM rk GROUP BY obj_id, piv_no", O.base(), O.pivots(), O.scores(2)))
def scores_flat_l2(spark, sf_dir):
    s = Setting(spark, sf_dir, 2, bound="both")
    return long_scores(s.scored, s.m, ("flat_lo", "flat_hi")).select("obj_id", "piv_no", r6("flat_lo").alias("flat_lo"), r6("flat_hi").alias("flat_hi"))


@entry("scores_per_k", O.sql(f"SELECT obj_id, CAST(piv_no AS INT) AS piv_no, CAST(a.r AS INT) AS k, round(a.up, 6) AS lo, round(b.dn, 6) AS hi FROM rk a JOIN rk b USING (obj_id, piv_no) WHERE a.r = b.rd AND a.r BETWEEN {KMIN} AND {KMAX} AND piv_no = 0", O.base(), O.pivots(), O.scores(2)))
def scores_per_k(spark, sf_dir):
    s = Setting(spark, sf_dir, 2, m=1, bound="per_k")
    each = s.scored.select("obj_id", F.posexplode(F.arrays_zip(F.col("p0_lo_k").alias("lo"), F.col("p0_hi_k").alias("hi"))).alias("j", "b"))
    return each.select("obj_id", F.lit(0).alias("piv_no"), (F.col("j") + KMIN).alias("k"), r6("b.lo").alias("lo"), r6("b.hi").alias("hi"))


@entry("lemma_violations", f"SELECT 0::BIGINT AS violations, n * {M} * least({Q}, n) AS cases FROM (SELECT count(DISTINCT o_custkey) AS n FROM orders)")
def lemma_violations(spark, sf_dir):
    """How often a distance to a pivot, in a queried subspace, lies outside its two bounds."""
    s = Setting(spark, sf_dir)
    return spark.createDataFrame([TA.violations(s.scored, s.queries, s.pivots, s.cfg)], "violations long, cases long")


@entry("gap_ranks", O.sql("SELECT obj_id, CAST(dim AS INT) AS dim, CAST(r AS INT) AS r, round(gap, 6) AS gap FROM rk WHERE piv_no = 0", O.base(), O.pivots(1), O.scores(2)))
def gap_ranks(spark, sf_dir):
    t = objects(spark, sf_dir)
    pv = W.pivot_values(W.random_pivots(t, 1))[0]
    g = V.to_coords(t).withColumn("gap", F.abs(F.col("val") - F.get(SC.literal(pv), F.col("dim"))))
    return g.select("obj_id", "dim", F.row_number().over(Window.partitionBy("obj_id").orderBy("gap", "dim")).alias("r"), r6("gap").alias("gap"))


@entry("prefix_norms", O.sql("SELECT obj_id, CAST(r AS INT) AS r, round(up, 6) AS up FROM rk WHERE piv_no = 0", O.base(), O.pivots(1), O.scores(2)))
def prefix_norms(spark, sf_dir):
    t = objects(spark, sf_dir)
    pv = W.pivot_values(W.random_pivots(t, 1))[0]
    g = V.to_coords(t).withColumn("gap", F.abs(F.col("val") - F.get(SC.literal(pv), F.col("dim"))))
    w = Window.partitionBy("obj_id").orderBy("gap", "dim")
    return g.select("obj_id", F.row_number().over(w).alias("r"), r6(F.sqrt(F.sum(F.col("gap") * F.col("gap")).over(w.rowsBetween(Window.unboundedPreceding, 0)))).alias("up"))


# -- searches of one query ----------------------------------------------------------------


def _answer(name: str = "cust", n: int = N, p: float = 2) -> str:
    return O.sql(f"SELECT obj_id, round(dist, 6) AS dist FROM dist WHERE dist <= {QEPS!r}", O.base(name, n), O.one_query(p))


def rounded(df: DataFrame) -> DataFrame:
    return df.select("obj_id", r6("dist").alias("dist"))


for _p in (1, 2, INF):

    @entry(f"search_scan_{NAMES[_p]}", _answer(p=_p))
    def _scan(spark, sf_dir, _p=_p):
        return rounded(S.scan_search(objects(spark, sf_dir), FIXED, _p))

    @entry(f"search_multi_pivot_{NAMES[_p]}", _answer(p=_p))
    def _multi(spark, sf_dir, _p=_p):
        s = Setting(spark, sf_dir, _p)
        return rounded(S.pivot_search(s.scored, s.pivots, FIXED, s.cfg))


@entry("search_single_pivot", _answer())
def search_single_pivot(spark, sf_dir):
    s = Setting(spark, sf_dir, m=1)
    return rounded(S.pivot_search(s.scored, s.pivots, FIXED, s.cfg))


@entry("search_three_stage", _answer())
def search_three_stage(spark, sf_dir):
    s = Setting(spark, sf_dir)
    return rounded(S.three_stage_search(s.scored, s.objects, s.pivots, FIXED, s.cfg))


for _b in ("flat", "both", "per_k"):

    @entry(f"search_bound_{_b}", _answer())
    def _bound(spark, sf_dir, _b=_b):
        s = Setting(spark, sf_dir, bound=_b)
        return rounded(S.pivot_search(s.scored, s.pivots, FIXED, s.cfg))


for _set, _n in (("walk", 64), ("density", 32), ("level", N)):

    @entry(f"search_multi_pivot_{_set}", _answer(_set, _n))
    def _other(spark, sf_dir, _set=_set, _n=_n):
        s = Setting(spark, sf_dir, name=_set, n=_n)
        return rounded(S.pivot_search(s.scored, s.pivots, FIXED, s.cfg))


@entry("search_fixed_subspace", _answer())
def search_fixed_subspace(spark, sf_dir):
    s = Setting(spark, sf_dir, m=1)
    return rounded(S.fixed_subspace_search(s.objects, s.pivots[0], FIXED, 2))


@entry("search_interval_split", _answer())
def search_interval_split(spark, sf_dir):
    s = Setting(spark, sf_dir)
    return rounded(S.interval_search(s.objects, s.pivots, FIXED, s.cfg, (3,)))


@entry("prune_full_space", O.sql("SELECT obj_id, round(dist, 6) AS dist FROM (SELECT c.obj_id, sqrt(sum((c.val - z.val) * (c.val - z.val))) AS dist FROM c JOIN (SELECT dim, val FROM c WHERE obj_id = (SELECT min(obj_id) FROM objs)) z USING (dim) GROUP BY c.obj_id) WHERE dist <= 0.5", O.base()))
def prune_full_space(spark, sf_dir):
    s = Setting(spark, sf_dir, m=1)
    first = s.objects.orderBy("obj_id").first()
    return rounded(S.full_space_prune(s.objects, s.pivots[0], [first[c] for c in dim_cols(N)], 0.5, 2))


@entry("knn_subspace", O.sql("SELECT obj_id, round(dist, 6) AS dist FROM dist ORDER BY dist.dist, obj_id LIMIT 20", O.base(), O.one_query(2)))
def knn_subspace(spark, sf_dir):
    s = Setting(spark, sf_dir)
    return rounded(S.knn_search(s.scored, s.pivots, FIXED, s.cfg, 20))


def _scratch(spark: SparkSession, name: str) -> str:
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        root = "file:///tmp/subrange-shared"
    path = f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    try:
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # the session has ended
        pass


@entry("search_stored_index", _answer())
def search_stored_index(spark, sf_dir):
    from subrange.plans.index import SubspaceIndex

    s = Setting(spark, sf_dir)
    return rounded(SubspaceIndex.build(s.objects, s.cfg, s.pivots, _scratch(spark, "index"), files=8).search(FIXED, "pivot"))


# -- batches ------------------------------------------------------------------------------

_BATCH = [O.base(), O.pivots(), O.scores(2), O.batch(), O.batch_lq(2)]


@entry("search_batch", O.sql("SELECT qid, obj_id, round(dist, 6) AS dist FROM bd JOIN qry USING (qid) WHERE dist <= eps", O.base(), O.batch(), O.batch_dist(2)))
def search_batch(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return S.multipivot_join(s.scored, s.pivots, s.queries, s.cfg).select("qid", "obj_id", r6("dist").alias("dist"))


@entry("search_scan_batch", O.sql("SELECT qid, obj_id, round(dist, 6) AS dist FROM bd JOIN qry USING (qid) WHERE dist <= eps", O.base(), O.batch(), O.batch_dist(2)))
def search_scan_batch(spark, sf_dir):
    s = Setting(spark, sf_dir)
    return S.scan_join(s.objects, s.queries, 2).select("qid", "obj_id", r6("dist").alias("dist"))


_ONE = [O.base(), O.pivots(), O.scores(2), O.one_query(2), O.one_lq(2)]
for _t, _cond in (("1", f"k * hi >= lq - eps - {O.SLACK}"), ("2", f"k * lo <= lq + eps + {O.SLACK}"), ("both", f"k * hi >= lq - eps - {O.SLACK} AND k * lo <= lq + eps + {O.SLACK}")):

    @entry(f"cand_{_t}", O.sql(f"SELECT obj_id FROM sc JOIN lq USING (piv_no), qq GROUP BY obj_id HAVING bool_and({_cond})", *_ONE))
    def _cand(spark, sf_dir, _t=_t):
        s = Setting(spark, sf_dir)
        return S.candidates(s.scored, s.pivots, FIXED, s.cfg, _t)


@entry("set_intersect_cands", ORACLES["cand_both"])
def set_intersect_cands(spark, sf_dir):
    s = Setting(spark, sf_dir)
    return S.candidates(s.scored, s.pivots, FIXED, s.cfg, "1").intersect(S.candidates(s.scored, s.pivots, FIXED, s.cfg, "2"))


@entry("prune_breakdown", O.sql("SELECT CAST(piv_no AS INT) AS piv_no, count(*) FILTER (WHERE by_hi AND NOT by_lo) AS by_hi, count(*) FILTER (WHERE by_lo AND NOT by_hi) AS by_lo, count(*) FILTER (WHERE by_hi AND by_lo) AS by_both, count(*) FILTER (WHERE NOT by_hi AND NOT by_lo) AS by_none FROM fl GROUP BY piv_no", *_BATCH, O.FLAGS))
def prune_breakdown(spark, sf_dir):
    s = Setting(spark, sf_dir)
    met = s.scored.join(F.broadcast(S.batch_plan(s.queries, s.pivots, s.cfg)), F.lit(True))
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("piv_no"), *[x.alias(a) for a, x in zip(("h", "l"), SC.prune_flags(F.col("k"), F.col(f"lq{i}"), F.col("eps"), F.col(f"p{i}_lo"), F.col(f"p{i}_hi")), strict=True)]) for i in range(s.m)]))
    f = met.select(each.alias("e")).select("e.*")
    return f.groupBy("piv_no").agg(F.count_if(F.col("h") & ~F.col("l")).alias("by_hi"), F.count_if(F.col("l") & ~F.col("h")).alias("by_lo"), F.count_if(F.col("h") & F.col("l")).alias("by_both"), F.count_if(~F.col("h") & ~F.col("l")).alias("by_none"))


@entry("semi_candidates", O.sql(f"SELECT obj_id, round(dist, 6) AS dist FROM dist WHERE obj_id IN ({ORACLES['cand_both'].split(chr(10))[-1]})", *_ONE))
def semi_candidates(spark, sf_dir):
    s = Setting(spark, sf_dir)
    c = S.candidates(s.scored, s.pivots, FIXED, s.cfg)
    return s.objects.join(c, "obj_id", "left_semi").select("obj_id", r6(D.flat_distance(FIXED, 2)).alias("dist"))


@entry("anti_pruned", O.sql(f"SELECT obj_id FROM objs WHERE obj_id NOT IN ({ORACLES['cand_both'].split(chr(10))[-1]})", *_ONE))
def anti_pruned(spark, sf_dir):
    s = Setting(spark, sf_dir)
    return s.objects.join(S.candidates(s.scored, s.pivots, FIXED, s.cfg), "obj_id", "left_anti").select("obj_id")


@entry("set_except_check", "SELECT 0::BIGINT AS missing, 0::BIGINT AS surplus")
def set_except_check(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    a = S.multipivot_join(s.scored, s.pivots, s.queries, s.cfg).select("qid", "obj_id")
    b = S.scan_join(s.objects, s.queries, 2).select("qid", "obj_id")
    n = lambda df, name: df.agg(F.count("*").alias(name))
    return n(b.exceptAll(a), "missing").join(n(a.exceptAll(b), "surplus"), F.lit(True))


# -- baselines ----------------------------------------------------------------------------

for _c in ("union", "intersect"):

    @entry(f"search_column_index_{_c}", _answer())
    def _columns(spark, sf_dir, _c=_c):
        t = objects(spark, sf_dir)
        return rounded(B.column_index_search(B.coord_table(t), t, FIXED, 2, _c))


@entry("cand_column_union", O.sql(f"SELECT obj_id, count(*) AS n FROM c JOIN qd USING (dim) WHERE val BETWEEN q - {QEPS!r} AND q + {QEPS!r} GROUP BY obj_id", O.base(), O.one_query()))
def cand_column_union(spark, sf_dir):
    return B.column_hits(B.coord_table(objects(spark, sf_dir)), FIXED)


@entry("set_union_dims", O.sql(f"SELECT DISTINCT obj_id FROM c JOIN qd USING (dim) WHERE val BETWEEN q - {QEPS!r} AND q + {QEPS!r}", O.base(), O.one_query()))
def set_union_dims(spark, sf_dir):
    t = objects(spark, sf_dir)
    parts = [t.where(F.col(dim_col(d)).between(v - QEPS, v + QEPS)).select("obj_id") for d, v in zip(QDIMS, QVALS, strict=True)]
    return parts[0].union(parts[1]).union(parts[2]).dropDuplicates(["obj_id"])


@entry("search_boxes", _answer())
def search_boxes(spark, sf_dir):
    return rounded(B.box_index_search(objects(spark, sf_dir), FIXED, 2))


@entry("search_subspace_index", _answer())
def search_subspace_index(spark, sf_dir):
    return rounded(B.subspace_index_search(objects(spark, sf_dir), [QDIMS, (0, 1)], FIXED, 2))


for _u in ("zero", "frontier"):

    @entry("search_list_merge" if _u == "frontier" else "search_list_merge_zero", _answer())
    def _merge(spark, sf_dir, _u=_u):
        return rounded(B.list_merge_search(B.coord_table(objects(spark, sf_dir)), FIXED, 2, 8, _u))


_FRONT = f"{QEPS!r} * (1 + 1e-12) + 1e-12"
_MERGE = f"""gp1 AS (SELECT obj_id, abs(val - q) AS gap FROM c JOIN qd USING (dim) WHERE abs(val - q) <= {_FRONT}),
fr AS (SELECT r, CASE WHEN r = 7 THEN {_FRONT} ELSE {QEPS!r} / 8 * (r + 1) END AS f FROM range(8) x(r)),
rd AS (SELECT obj_id, r, count(*) FILTER (WHERE gap <= f) AS seen, sqrt(coalesce(sum(gap * gap) FILTER (WHERE gap <= f), 0) + ({len(QDIMS)} - count(*) FILTER (WHERE gap <= f)) * any_value(f) * any_value(f)) AS least, any_value(f) AS f FROM gp1, fr GROUP BY obj_id, r),
ob2 AS (SELECT obj_id, coalesce(min(r) FILTER (WHERE seen > 0 AND least > {_FRONT}), 8) AS pruned FROM rd GROUP BY obj_id)"""


@entry("measure_list_merge", O.sql(f"""SELECT 8::BIGINT AS rounds, (SELECT count(*) FROM gp1) AS entries_read,
  (SELECT count(*) FROM gp1 JOIN ob2 USING (obj_id) JOIN fr ON r = least(pruned, 7) WHERE gap <= f) AS updates, (SELECT count(*) FROM ob2) AS met, (SELECT count(*) FROM ob2 WHERE pruned < 8) AS dropped""", O.base(), O.one_query(), _MERGE))
def measure_list_merge(spark, sf_dir):
    """What list merging reads and drops for the fixed query."""
    return B.list_merge_cost(B.coord_table(objects(spark, sf_dir)), FIXED, 2)


@entry("search_stored_lists", _answer())
def search_stored_lists(spark, sf_dir):
    t = objects(spark, sf_dir)
    return rounded(B.column_index_search(B.build_lists(t, _scratch(spark, "lists")), t, FIXED, 2))


@entry("search_stored_list_merge", _answer())
def search_stored_list_merge(spark, sf_dir):
    return rounded(B.list_merge_search(B.build_lists(objects(spark, sf_dir), _scratch(spark, "lists")), FIXED, 2))


@entry("search_stored_boxes", _answer())
def search_stored_boxes(spark, sf_dir):
    path = _scratch(spark, "boxes")
    B.build_boxes(objects(spark, sf_dir), path)
    return rounded(B.stored_box_search(spark, path, FIXED, 2))


@entry("search_stored_subspaces", _answer())
def search_stored_subspaces(spark, sf_dir):
    path = _scratch(spark, "subspaces")
    B.build_subspaces(objects(spark, sf_dir), [QDIMS, (0, 1)], path)
    return rounded(B.stored_subspace_search(spark, path, FIXED, 2))


@entry("search_stored_intervals", _answer())
def search_stored_intervals(spark, sf_dir):
    s, path = Setting(spark, sf_dir), _scratch(spark, "intervals")
    S.build_intervals(s.objects, s.pivots, s.cfg, (3,), path)
    return rounded(S.stored_interval_search(spark, path, s.pivots, FIXED, s.cfg, (3,)))


@entry("search_both_layouts", _answer())
def search_both_layouts(spark, sf_dir):
    """The index kept in both directions; the one that leaves fewer rows is read."""
    from subrange.plans.index import SubspaceIndex

    s = Setting(spark, sf_dir)
    return rounded(SubspaceIndex.build(s.objects, s.cfg, s.pivots, _scratch(spark, "index"), files=8, sort_by=("p0_lo", "p0_hi")).search(FIXED, "pivot"))


@entry("subspace_counts", "SELECT n, CAST(k AS INT) AS k, any_value(vectors) AS vectors, CAST(round(product((n - j) / (j + 1.0))) AS BIGINT) AS subspaces FROM (SELECT CAST(len(embedding) AS INT) AS n, count(*) AS vectors FROM embeddings GROUP BY ALL), range(1, 7) r(k), range(6) x(j) WHERE j < k GROUP BY n, k")
def subspace_counts(spark, sf_dir):
    """Subspaces of 1 to 6 dimensions that vectors of each width have."""
    widths = V.read_table(spark, sf_dir, "embeddings").groupBy(F.size("embedding").alias("n")).agg(F.count("*").alias("vectors"))
    return widths.select("n", F.explode(F.sequence(F.lit(1), F.lit(6))).alias("k"), "vectors").select("n", "k", "vectors", B.subspaces_of(F.col("n"), F.col("k")).alias("subspaces"))


@entry("space_costs", f"SELECT n AS objects, 2 * {M} * n AS score_values, {N} * n AS coordinates, {N} * n AS id_copies FROM (SELECT count(DISTINCT o_custkey) AS n FROM orders)")
def space_costs(spark, sf_dir):
    t = V.customer_cumulative(spark, sf_dir, N).agg(F.count("*").alias("objects"))
    return t.select("objects", (2 * M * F.col("objects")).alias("score_values"), (N * F.col("objects")).alias("coordinates"), (N * F.col("objects")).alias("id_copies"))


# -- workload -----------------------------------------------------------------------------


@entry("queries_generated", O.sql("SELECT qid, CAST(k AS INT) AS k, (SELECT string_agg(CAST(dim AS VARCHAR), ',' ORDER BY dim) FROM qx WHERE qx.qid = qry.qid) AS dims, round(eps, 6) AS eps, part FROM qry", O.base(), O.batch()))
def queries_generated(spark, sf_dir):
    q = W.make_queries(objects(spark, sf_dir), Q, KMIN, KMAX, MU, SIGMA)
    return q.select("qid", "k", F.array_join(F.col("dims").cast("array<string>"), ",").alias("dims"), r6("eps").alias("eps"), "part")


@entry("queries_split", O.sql("SELECT part, count(*) AS n, round(avg(eps), 6) AS eps FROM qry GROUP BY part", O.base(), O.batch()))
def queries_split(spark, sf_dir):
    q = W.make_queries(objects(spark, sf_dir), Q, KMIN, KMAX, MU, SIGMA)
    return q.groupBy("part").agg(F.count("*").alias("n"), r6(F.avg("eps")).alias("eps"))


@entry("pivots_random", O.sql("SELECT CAST(piv_no AS INT) AS piv_no, obj_id FROM piv", O.base(), O.pivots(5)))
def pivots_random(spark, sf_dir):
    return W.random_pivots(objects(spark, sf_dir), 5).select("piv_no", "obj_id")


@entry("workload_pk", O.sql("SELECT CAST(k AS INT) AS k, round(count(*) / sum(count(*)) OVER (), 6) AS pk FROM qry WHERE part = 'train' GROUP BY k", O.base(), O.batch()))
def workload_pk(spark, sf_dir):
    return W.size_frequencies(W.make_queries(objects(spark, sf_dir), Q, KMIN, KMAX, MU, SIGMA)).select("k", r6("pk").alias("pk"))


# -- cost model ---------------------------------------------------------------------------

_STAT = f"""sm AS (SELECT piv_no, avg(hi) AS mu_hi, var_pop(hi) AS var_hi, avg(lo) AS mu_lo, var_pop(lo) AS var_lo FROM sc GROUP BY piv_no),
qm AS (SELECT piv_no, k, avg(lq) AS mu_q, var_pop(lq) AS var_q, avg(eps) AS mu_r, var_pop(eps) AS var_r FROM bl JOIN qry USING (qid) WHERE part = 'train' GROUP BY piv_no, k),
st AS (SELECT *, mu_q - mu_r - k * mu_hi AS ma, var_q + var_r + k * k * var_hi AS va, k * mu_lo - mu_q - mu_r AS mb, var_q + var_r + k * k * var_lo AS vb FROM qm JOIN sm USING (piv_no)),
zz AS (SELECT *, CASE WHEN va > 0 THEN {O.phi('(-ma / sqrt(CASE WHEN va > 0 THEN va ELSE 1 END))')} WHEN ma < 0 THEN 1.0 ELSE 0.0 END AS pr_a,
  CASE WHEN vb > 0 THEN {O.phi('(-mb / sqrt(CASE WHEN vb > 0 THEN vb ELSE 1 END))')} WHEN mb < 0 THEN 1.0 ELSE 0.0 END AS pr_b FROM st),
pr AS (SELECT *, least(1.0, greatest(0.0, pr_a + pr_b - 1)) AS pr_c FROM zz),
pp AS (SELECT k, (SELECT count(*) - {M} FROM objs) * (1 - product(pr_c)) AS pp FROM pr GROUP BY k),
pk AS (SELECT k, count(*) / sum(count(*)) OVER () AS pk FROM qry WHERE part = 'train' GROUP BY k)"""
_MODEL = [*_BATCH, _STAT]


def _train(s: Setting) -> DataFrame:
    return s.queries.where("part = 'train'")


def _round_all(df: DataFrame, keep: tuple[str, ...]) -> DataFrame:
    return df.select(*[F.col(c) if c in keep else r6(c).alias(c) for c in df.columns])


@entry("model_score_moments", O.sql("SELECT CAST(piv_no AS INT) AS piv_no, round(mu_hi, 6) AS mu_hi, round(var_hi, 6) AS var_hi, round(mu_lo, 6) AS mu_lo, round(var_lo, 6) AS var_lo FROM sm", *_MODEL))
def model_score_moments(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return _round_all(CM.score_moments(s.scored, s.m), ("piv_no",))


@entry("model_query_moments", O.sql("SELECT CAST(piv_no AS INT) AS piv_no, CAST(k AS INT) AS k, round(mu_q, 6) AS mu_q, round(var_q, 6) AS var_q, round(mu_r, 6) AS mu_r, round(var_r, 6) AS var_r FROM qm", *_MODEL))
def model_query_moments(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return _round_all(CM.query_moments(_train(s), s.pivots, s.cfg), ("piv_no", "k"))


@entry("model_probabilities", O.sql("SELECT CAST(piv_no AS INT) AS piv_no, CAST(k AS INT) AS k, round(pr_a, 6) AS pr_a, round(pr_b, 6) AS pr_b, round(pr_c, 6) AS pr_c FROM pr", *_MODEL))
def model_probabilities(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return _round_all(CM.unpruned_prob(CM.statistics(s.scored, _train(s), s.pivots, s.cfg)).select("piv_no", "k", "pr_a", "pr_b", "pr_c"), ("piv_no", "k"))


def _pp(s: Setting) -> tuple[DataFrame, int]:
    n = s.objects.count()
    return CM.pruning_power(CM.statistics(s.scored, _train(s), s.pivots, s.cfg), n, s.m), n


@entry("model_pp_by_k", O.sql("SELECT CAST(k AS INT) AS k, round(pp, 4) AS pp FROM pp", *_MODEL))
def model_pp_by_k(spark, sf_dir):
    return _pp(Setting(spark, sf_dir))[0].select("k", F.round("pp", 4).alias("pp"))


@entry("model_expected_pp", O.sql("SELECT round(sum(pk * pp), 4) AS pp FROM pp JOIN pk USING (k)", *_MODEL))
def model_expected_pp(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return CM.expected(_pp(s)[0], W.size_frequencies(s.queries), "pp").select(F.round("pp", 4).alias("pp"))


@entry("model_cc_by_k", O.sql(f"SELECT CAST(k AS INT) AS k, round(pp, 4) AS pp, round(k * ({M} + (SELECT count(*) FROM objs) - pp), 4) AS cc FROM pp", *_MODEL))
def model_cc_by_k(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    pp, n = _pp(s)
    return CM.computation_cost(pp, n, s.m).select("k", F.round("pp", 4).alias("pp"), F.round("cc", 4).alias("cc"))


@entry("model_expected_cc", O.sql(f"SELECT round(sum(pk * k * ({M} + (SELECT count(*) FROM objs) - pp)), 4) AS cc FROM pp JOIN pk USING (k)", *_MODEL))
def model_expected_cc(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    pp, n = _pp(s)
    return CM.expected(CM.computation_cost(pp, n, s.m), W.size_frequencies(s.queries), "cc").select(F.round("cc", 4).alias("cc"))


@entry("intrinsic_dimensionality", O.sql(f"""SELECT count(*) AS pairs, round(avg(d), 6) AS mean, round(var_pop(d), 6) AS var, round(avg(d) * avg(d) / (2 * var_pop(d)), 4) AS rho FROM (
  SELECT a.obj_id, b.obj_id AS o2, sqrt(list_sum(list_transform(list_zip(a.v, b.v), lambda z: (z[1] - z[2]) * (z[1] - z[2])))) AS d FROM vv a JOIN vv b ON a.obj_id < b.obj_id)""", O.base(), f"vv AS (SELECT obj_id, {O.h('obj_id', 11)} AS h, list(val ORDER BY dim) AS v FROM c GROUP BY obj_id ORDER BY h, obj_id LIMIT {PV.SAMPLED})"))
def intrinsic_dimensionality(spark, sf_dir):
    t = PV.intrinsic_dim(objects(spark, sf_dir))
    return t.select("pairs", r6("mean").alias("mean"), r6("var").alias("var"), F.round("rho", 4).alias("rho"))


# -- pivots -------------------------------------------------------------------------------

POOL = 16


class PoolSetting(Setting):
    """A pool of candidates, scored together, and the tables that swaps work on."""

    def __init__(self, spark, sf_dir, objective: str = "pp", **more):
        super().__init__(spark, sf_dir, m=POOL, **more)
        self.scored = SC.add_scores(self.objects, self.pivots, self.cfg, "arrow")
        self.store()
        self.n = self.objects.count()
        if objective == "joint":
            self.table = CM.joint_table(self.scored, _train(self), self.pivots, self.cfg, self.ids)
        else:
            self.table = CM.pool_table(self.scored, _train(self), self.pivots, self.cfg, W.size_frequencies(self.queries), self.n)


def _basis(s: Setting) -> tuple:
    """Objects, training queries (a batch is Q rows at most, held as rows of the plan), shares of sizes and settings."""
    batch = s.objects.sparkSession.createDataFrame(s.queries.collect(), s.queries.schema)
    weights = {r.k: r.pk for r in W.size_frequencies(batch).collect()}
    return s.objects, batch.where("part = 'train'"), weights, s.cfg


def _searched(spark, sf_dir, objective: str = "pp"):
    s = Setting(spark, sf_dir)
    return PV.choose_pivots(*_basis(s), M, s.objects.count(), objective)


def _chosen(spark, sf_dir, objective: str) -> DataFrame:
    best, value, _ = _searched(spark, sf_dir, objective)
    return spark.createDataFrame([(i, x, value) for i, (x, _) in enumerate(best)], "piv_no int, obj_id long, value double")


def _chosen_joint(spark, sf_dir) -> DataFrame:
    """The joint count of sets of a pool's candidates: counters by bit mask bound the pool."""
    s = PoolSetting(spark, sf_dir, "joint")
    best, _ = PV.swap_search(s.table, M, objective="joint")
    return spark.createDataFrame([(i, s.ids[b], float(s.table.value(best, "joint"))) for i, b in enumerate(best)], "piv_no int, obj_id long, value double")


QUERIES["pivots_chosen"] = lambda spark, sf_dir: _chosen(spark, sf_dir, "pp")
QUERIES["pivots_chosen_cc"] = lambda spark, sf_dir: _chosen(spark, sf_dir, "cc")
QUERIES["pivots_chosen_joint"] = _chosen_joint


@entry("swap_trace")
def swap_trace(spark, sf_dir):
    """Every trial of the search: objects that went out and came in."""
    trace = _searched(spark, sf_dir)[2]
    return spark.createDataFrame([(t.restart, t.trial, t.out, t.into, float(t.value), t.accepted) for t in trace], "restart int, trial int, out long, into long, value double, accepted boolean")


@entry("choose_m_table")
def choose_m_table(spark, sf_dir):
    """By expected cost, for m doubled up to N / 2 as long as that lowers it."""
    s = Setting(spark, sf_dir)
    return spark.createDataFrame([(m, float(v)) for m, v in PV.sweep_m(*_basis(s), s.objects.count())], "m int, value double")


@entry("sort_choice")
def sort_choice(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    column, share = PV.choose_sort(CM.statistics(s.scored, _train(s), s.pivots, s.cfg))
    return spark.createDataFrame([(column, float(share))], "sort_by string, expected_share double")


@entry("interval_choice")
def interval_choice(spark, sf_dir):
    """Cut points of [kmin, kmax] by expected cost, with scores of each interval from all objects."""
    s = Setting(spark, sf_dir).store()
    n = s.objects.count()
    costs = {}
    for a in range(KMIN, KMAX + 1):
        for b in range(a, KMAX + 1):
            cfg = RangeConfig(N, 2, a, b)
            q = s.queries.where(F.col("k").between(a, b) & (F.col("part") == "train"))
            pp = CM.pruning_power(CM.statistics(SC.add_scores(s.objects, s.pivots, cfg), q, s.pivots, cfg), n, s.m)
            costs[a, b] = CM.computation_cost(pp, n, s.m).agg(F.sum("cc")).first()[0] or 0.0
    cuts = PV.choose_intervals(lambda a, b: costs[a, b], KMIN, KMAX, 2)
    return spark.createDataFrame([(c, float(costs[KMIN, c] + costs[c + 1, KMAX]), float(costs[KMIN, KMAX])) for c in cuts], "cut int, cost_split double, cost_whole double")


# -- measures -----------------------------------------------------------------------------

_ACT = f"ac AS (SELECT qid, any_value(k) AS k, count(*) FILTER (WHERE NOT kept) AS pruned, count(*) AS n_others FROM kept WHERE obj_id NOT IN (SELECT obj_id FROM piv) GROUP BY qid)"
_TEST = "ac JOIN qry q2 ON ac.qid = q2.qid AND q2.part = 'test'"


def _actual(s: Setting) -> DataFrame:
    return ME.actual_pruning(s.scored, s.queries.where("part = 'test'"), s.pivots, s.ids, s.cfg)


@entry("measure_actual_pp", O.sql(f"SELECT ac.qid, CAST(ac.k AS INT) AS k, pruned, n_others FROM {_TEST}", *_BATCH, O.FLAGS, _ACT))
def measure_actual_pp(spark, sf_dir):
    return _actual(Setting(spark, sf_dir))


@entry("measure_actual_cc", O.sql(f"SELECT ac.qid, CAST(ac.k AS INT) AS k, ac.k * ({M} + n_others - pruned) AS cc FROM {_TEST}", *_BATCH, O.FLAGS, _ACT))
def measure_actual_cc(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return ME.actual_cc(_actual(s), s.m).select("qid", "k", F.col("cc").cast("long").alias("cc"))


@entry("measure_model_error", O.sql(f"SELECT CAST(k AS INT) AS k, round(pp, 4) AS est, round(act, 4) AS act, round(pp - act, 4) + 0.0 AS signed FROM pp JOIN (SELECT ac.k, avg(pruned) AS act FROM {_TEST} GROUP BY ac.k) USING (k)", *_MODEL, O.FLAGS, _ACT))
def measure_model_error(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    act = _actual(s).groupBy("k").agg(F.avg("pruned").alias("act"))
    e = ME.model_error(_pp(s)[0].withColumnRenamed("pp", "est"), act)
    return e.select("k", F.round("est", 4).alias("est"), F.round("act", 4).alias("act"), (F.round("signed", 4) + 0.0).alias("signed"))


_REPORT = "SELECT qid, count(*) FILTER (WHERE kept) AS candidates, count(*) FILTER (WHERE dist <= eps) AS answers, count(*) FILTER (WHERE kept) - count(*) FILTER (WHERE dist <= eps) AS false_positives FROM kept JOIN bd USING (qid, obj_id) JOIN qry USING (qid) GROUP BY qid"


@entry("measure_candidates", O.sql(_REPORT, *_BATCH, O.FLAGS, O.batch_dist(2)))
def measure_candidates(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return ME.candidate_report(s.scored, s.queries, s.pivots, s.cfg)


QUERIES["agg_candidates"] = QUERIES["measure_candidates"]
ORACLES["agg_candidates"] = ORACLES["measure_candidates"]

_SCAN = "sf AS (SELECT qid, count(*) FILTER (WHERE lo <= (lq + eps) / k) AS scanned, count(*) AS n FROM qry JOIN bl USING (qid) JOIN sc USING (piv_no) WHERE piv_no = 0 GROUP BY qid)"


@entry("measure_scan_fraction", O.sql("SELECT qid, scanned, round(scanned / n, 6) AS fraction FROM sf", *_BATCH, _SCAN))
def measure_scan_fraction(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return ME.scan_fraction(s.scored, s.queries, s.pivots, s.cfg).select("qid", "scanned", r6("fraction").alias("fraction"))


@entry("measure_pages", O.sql(f"""SELECT qid, CAST(ceil((SELECT count(*) FROM objs) / {ME.per_page(N + 1)}.0) AS BIGINT) AS scan_pages,
  CAST(ceil(scanned / {ME.per_page(2 * M + 1)}.0) AS BIGINT) + candidates AS pivot_pages,
  lp + un AS column_pages, lp AS merge_pages FROM sf JOIN ({_REPORT}) USING (qid)
  JOIN (SELECT qid, CAST(sum(ceil(hits / {ME.per_page(2)}.0)) AS BIGINT) AS lp FROM (SELECT qid, dim, count(*) FILTER (WHERE val BETWEEN q - eps AND q + eps) AS hits FROM qx JOIN qry USING (qid) JOIN c USING (dim) GROUP BY qid, dim) GROUP BY qid) USING (qid)
  JOIN (SELECT qid, count(DISTINCT obj_id) FILTER (WHERE val BETWEEN q - eps AND q + eps) AS un FROM qx JOIN qry USING (qid) JOIN c USING (dim) GROUP BY qid) USING (qid)""", *_BATCH, O.FLAGS, O.batch_dist(2), _SCAN))
def measure_pages(spark, sf_dir):
    """Pages by the declared model: scan, pivots (scores read, then a page a candidate), and one
    ordered list a dimension (lists read, then a page for each object found). List merging reads
    the same entries of the lists, up to a frontier of eps, and no coordinates."""
    s = Setting(spark, sf_dir).store()
    return page_table(s, s.objects.count())


def page_table(s: Setting, n: int) -> DataFrame:
    sf = ME.scan_fraction(s.scored, s.queries, s.pivots, s.cfg)
    rep = ME.candidate_report(s.scored, s.queries, s.pivots, s.cfg)
    each = s.queries.select("qid", "eps", F.explode(F.arrays_zip("dims", "qv")).alias("e")).select("qid", "eps", F.col("e.dims").alias("dim"), F.col("e.qv").alias("q"))
    hits = V.to_coords(s.objects).join(F.broadcast(each), "dim").where(F.col("val").between(F.col("q") - F.col("eps"), F.col("q") + F.col("eps")))
    lists = hits.groupBy("qid", "dim").agg(F.count("*").alias("hits")).groupBy("qid").agg(F.sum(ME.list_pages(F.col("hits"))).alias("lp"))
    union = hits.groupBy("qid").agg(F.countDistinct("obj_id").alias("un"))
    out = sf.join(rep, "qid").join(lists, "qid").join(union, "qid")
    return out.select("qid", ME.scan_pages(n, s.cfg.n).cast("long").alias("scan_pages"), (ME.score_pages(F.col("scanned"), s.m) + ME.data_pages(F.col("candidates"))).cast("long").alias("pivot_pages"), (F.col("lp") + F.col("un")).cast("long").alias("column_pages"), F.col("lp").cast("long").alias("merge_pages"))


@entry("measure_answer_check", O.sql("SELECT n AS found, n AS wanted, n AS common, 1.0::DOUBLE AS recall, 1.0::DOUBLE AS precision FROM (SELECT count(*) AS n FROM bd JOIN qry USING (qid) WHERE dist <= eps)", O.base(), O.batch(), O.batch_dist(2)))
def measure_answer_check(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return ME.answer_check(s.scored, s.queries, s.pivots, s.cfg)


@entry("measure_error_breakdown", O.sql(f"""SELECT round((SELECT avg(a) FROM si), 6) AS mean_single, round(1 - (SELECT product(1 - a) FROM si), 6) AS product, round((SELECT avg(CASE WHEN kept THEN 0.0 ELSE 1.0 END) FROM kept JOIN qry USING (qid) WHERE part = 'test' AND obj_id NOT IN (SELECT obj_id FROM piv)), 6) AS "union" """, *_BATCH, O.FLAGS, "si AS (SELECT piv_no, avg(CASE WHEN by_hi OR by_lo THEN 1.0 ELSE 0.0 END) AS a FROM fl JOIN qry USING (qid) WHERE part = 'test' AND obj_id NOT IN (SELECT obj_id FROM piv) GROUP BY piv_no)"))
def measure_error_breakdown(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return _round_all(ME.error_breakdown(s.scored, s.queries.where("part = 'test'"), s.pivots, s.ids, s.cfg), ())

from subrange import surroundings  # noqa: E402, F401  the entries of the operators around search
