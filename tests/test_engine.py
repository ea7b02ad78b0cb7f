"""Hand values, properties and same-answer tests of the range search engine."""

import math

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from subrange.baselines import methods as B
from subrange.config import RangeConfig, RangeQuery, dim_cols
from subrange.functions import distance as D
from subrange.functions import scores as SC
from subrange.operators import search as S
from subrange.plans import costmodel as CM
from subrange.plans import measures as ME
from subrange.plans import pivots as PV
from subrange.plans.index import SubspaceIndex
from subrange.sources import vectors as V
from subrange.sources import workload as W

OBJECTS = [(1, 0.6, 0.9, 0.3, 0.5), (2, 0.55, 0.45, 0.5, 0.6), (3, 1.0, 0.0, 1.0, 0.1), (4, 0.5, 0.5, 0.5, 0.5)]
PIVOT = [0.5, 0.5, 0.5, 0.5]
QUERY = RangeQuery((0, 2), (0.95, 0.9), 0.2)
INF = math.inf


@pytest.fixture(scope="module")
def four(spark):
    return spark.createDataFrame(OBJECTS, "obj_id long, d000 double, d001 double, d002 double, d003 double")


@pytest.fixture(scope="module")
def cloud(spark):
    rng = np.random.default_rng(1)
    x = np.vstack([rng.random((120, 12)), np.repeat(rng.random((1, 12)), 3, axis=0), np.zeros((1, 12))])
    x[:, 5] = 0.25
    return spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "obj_id long, " + ", ".join(f"{c} double" for c in dim_cols(12))).cache(), x


@pytest.mark.parametrize(
    ("p", "want"),
    [
        (1, {1: (0.05, 0.3), 2: (0.025, 0.075), 3: (0.45, 0.5), 4: (0, 0)}),
        (2, {1: (0.05, 0.223607), 2: (0.023570, 0.055902), 3: (0.270801, 0.353553), 4: (0, 0)}),
        (INF, {1: (0.05, 0.2), 2: (0.016667, 0.05), 3: (0.166667, 0.25), 4: (0, 0)}),
    ],
)
def test_scores_by_hand(four, p, want):
    t = SC.add_scores(four, [PIVOT], RangeConfig(4, p, 2, 3))
    for r in t.collect():
        assert (r.p0_lo, r.p0_hi) == pytest.approx(want[r.obj_id], abs=1e-6)


def test_flat_bounds_by_hand(four):
    t = SC.add_scores(four, [PIVOT], RangeConfig(4, 2, 2, 3, "both"))
    got = {r.obj_id: (r.p0_flat_lo, r.p0_flat_hi) for r in t.collect()}
    assert got[1] == pytest.approx((0.1, 0.458258), abs=1e-6)
    assert got[3] == pytest.approx((0.640312, 0.866025), abs=1e-6)


def test_search_by_hand(four):
    cfg = RangeConfig(4, 2, 2, 3)
    t = SC.add_scores(four, [PIVOT], cfg)
    assert S.pivot_distances(QUERY, [PIVOT], 2)[0] == pytest.approx(0.602080, abs=1e-6)
    assert {r.obj_id for r in S.candidates(t, [PIVOT], QUERY, cfg).collect()} == {1, 3}
    assert [(r.obj_id, round(r.dist, 6)) for r in S.pivot_search(t, [PIVOT], QUERY, cfg).collect()] == [(3, 0.111803)]


def test_divisor_inside_the_root_would_be_unsafe():
    g = np.array([1.0, 1.0])
    assert (g**2).sum() ** 0.5 == pytest.approx(1.414214, abs=1e-6)
    assert 2 * ((g**2).sum() / 2) ** 0.5 > (g**2).sum() ** 0.5


@pytest.mark.parametrize("p", [1, 1.5, 2, 3, 10, INF])
def test_bounds_hold_in_every_subspace(p):
    rng = np.random.default_rng(7)
    for _ in range(60):
        n = int(rng.integers(2, 10))
        kmin = int(rng.integers(1, n + 1))
        kmax = int(rng.integers(kmin, n + 1))
        x, pv = rng.random(n), rng.random(n)
        lo, hi = SC.scores_of_gaps(np.abs(x - pv)[None, :], RangeConfig(n, p, kmin, kmax))
        for _ in range(10):
            k = int(rng.integers(kmin, kmax + 1))
            d = rng.choice(n, k, replace=False)
            dist = D.host_distance(x[d], pv[d], p)
            assert k * lo[0] <= dist + 1e-9
            assert k * hi[0] >= dist - 1e-9


@pytest.mark.parametrize("p", [1, 2, 3, INF])
def test_engines_and_shortcut_agree(spark, cloud, p):
    t, x = cloud
    cfg = RangeConfig(12, p, 2, 5)
    pivots = [list(map(float, x[3])), list(map(float, x[50]))]
    a = {r.obj_id: r for r in SC.add_scores(t, pivots, cfg).collect()}
    for r in SC.add_scores(t, pivots, cfg, "arrow").collect():
        assert (r.p0_lo, r.p1_hi) == pytest.approx((a[r.obj_id].p0_lo, a[r.obj_id].p1_hi), rel=1e-12, abs=1e-15)
    full = t.select("obj_id", SC.pair_scores(F.array(*dim_cols(12)), SC.literal(pivots[0]), cfg, full=True).alias("s"))
    for r in full.collect():
        assert r.s.hi == pytest.approx(a[r.obj_id].p0_hi, rel=1e-12, abs=1e-15)
    assert a[3].p0_lo == a[3].p0_hi == 0


@pytest.mark.parametrize("p", [1, 2, 3, INF])
@pytest.mark.parametrize("eps", [0.0, 0.15, 50.0])
def test_every_method_gives_the_scan(spark, cloud, p, eps):
    t, x = cloud
    cfg = RangeConfig(12, p, 2, 4)
    pivots = [list(map(float, x[i])) for i in (3, 77, 121)]
    q = RangeQuery((7, 1, 5), (x[121][7], x[121][1], x[121][5]), eps)
    want = {r.obj_id for r in S.scan_search(t, q, p).collect()}
    assert want >= {120, 121, 122}
    if eps == 50:
        assert len(want) == len(x)
    ids = lambda df: {r.obj_id for r in df.collect()}
    assert ids(S.pivot_search(SC.add_scores(t, pivots, cfg), pivots, q, cfg)) == want
    assert ids(S.interval_search(t, pivots, q, cfg, (2,))) == want
    assert ids(S.fixed_subspace_search(t, pivots[0], q, p)) == want
    for form in ("both", "per_k"):
        own = RangeConfig(12, p, 2, 4, form)
        assert ids(S.pivot_search(SC.add_scores(t, pivots, own), pivots, q, own)) == want
    if p in (2, INF):
        coords = B.coord_table(t)
        for how in ("union", "intersect"):
            assert ids(B.column_index_search(coords, t, q, p, how)) == want
        assert ids(B.box_index_search(t, q, p)) == want
        for unseen in ("zero", "frontier"):
            assert ids(B.list_merge_search(coords, q, p, 5, unseen)) == want
            cost = B.list_merge_cost(coords, q, p, 5, unseen).first()
            assert len(want) <= cost.met <= cost.entries_read <= 3 * len(x)
            assert cost.met - cost.dropped >= len(want)


def test_query_outside_the_domain_and_limits(cloud):
    t, x = cloud
    cfg = RangeConfig(12, 2, 2, 4)
    pivots = [list(map(float, x[3]))]
    q = RangeQuery((0, 1), (-3.0, 4.0), 0.5)
    assert S.pivot_search(SC.add_scores(t, pivots, cfg), pivots, q, cfg).count() == 0
    with pytest.raises(ValueError, match="outside"):
        S.pivot_search(SC.add_scores(t, pivots, cfg), pivots, RangeQuery(tuple(range(6)), (0.0,) * 6, 1.0), cfg)
    with pytest.raises(ValueError):
        RangeQuery((1, 1), (0.0, 0.0), 1.0)
    with pytest.raises(ValueError):
        B.subspace_index_search(t, [(i, j) for i in range(12) for j in range(i)], q, 2)


def test_empty_tables(cloud):
    t, x = cloud
    none = t.where("false")
    cfg = RangeConfig(12, 2, 2, 4)
    pivots = [list(map(float, x[3]))]
    q = W.make_queries(t, 5, 2, 4, 0.1, 0.01)
    assert S.multipivot_join(SC.add_scores(none, pivots, cfg), pivots, q, cfg).count() == 0
    assert S.multipivot_join(SC.add_scores(t, pivots, cfg), pivots, q.where("false"), cfg).count() == 0
    assert V.normalize(none).count() == 0


def test_batch_equals_single_queries_and_knn(cloud):
    t, x = cloud
    cfg = RangeConfig(12, 2, 2, 4)
    pivots = [list(map(float, x[i])) for i in (3, 77)]
    scored = SC.add_scores(t, pivots, cfg).cache()
    queries = W.make_queries(t, 12, 2, 4, 0.3, 0.05)
    rows = queries.collect()
    got = {(r.qid, r.obj_id) for r in S.multipivot_join(scored, pivots, queries, cfg).collect()}
    want = {(q.qid, r.obj_id) for q in W.to_queries(rows) for r in S.scan_search(t, q, 2).collect()}
    assert got == want
    q = W.to_queries(rows)[0]
    near = S.knn_search(scored, pivots, q, cfg, 5).collect()
    d = sorted((D.host_distance([v[i] for i in q.dims], q.values, 2), i) for i, v in enumerate(x))[:5]
    assert [r.obj_id for r in near] == [i for _, i in d]


def test_index_skips_files_and_pushes_scores(spark, cloud, tmp_path):
    t, x = cloud
    cfg = RangeConfig(12, 2, 2, 4)
    pivots = [[0.0] * 12]
    index = SubspaceIndex.build(t, cfg, pivots, str(tmp_path / "index"), files=6)
    q = RangeQuery((1, 2), (0.0, 0.0), 0.05)
    told = index.explain(q)
    assert told["files_read"] < told["files"]
    assert any("p0_lo" in p and "p0_hi" in p for p in told["pushed"])
    assert {r.obj_id for r in index.search(q, "pivot").collect()} == {r.obj_id for r in index.search(q, "scan").collect()}
    more = index.append(t.withColumn("obj_id", F.col("obj_id") + 1000))
    assert {r.obj_id % 1000 for r in more.search(q, "pivot").collect()} == {r.obj_id for r in S.scan_search(t, q, 2).collect()}
    plan = more.search_batch(W.make_queries(t, 5, 2, 4, 0.1, 0.01))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan
    assert "NestedLoop" not in plan


def test_cost_model_by_hand(spark):
    row = (0, 3, 1.0, 0.04, 0.01, 0.000025, 0.8 / 3, 0.01 / 9, 0.2 / 3, 0.01 / 9)
    names = "piv_no int, k int, mu_q double, var_q double, mu_r double, var_r double, mu_hi double, var_hi double, mu_lo double, var_lo double"
    stat = spark.createDataFrame([row, (1, *row[1:])], names)
    r = CM.unpruned_prob(stat).first()
    assert (r.pr_a, r.pr_b, r.pr_c) == pytest.approx((0.197803, 0.999854, 0.197657), abs=2e-6)
    pp = CM.computation_cost(CM.pruning_power(stat, 100, 2), 100, 2).first()
    assert (pp.pp, pp.cc) == pytest.approx((94.171310, 23.486070), abs=2e-4)
    clamp = spark.createDataFrame([(0, 1, 0.5, 1e-4, 0.01, 1e-6, 0.2, 1e-4, 0.9, 1e-4)], names)
    r = CM.unpruned_prob(clamp).first()
    assert r.pr_c == 0
    assert r.clamped
    still = spark.createDataFrame([(0, 1, 0.5, 0.0, 0.01, 0.0, 0.6, 0.0, 0.4, 0.0)], names)
    assert CM.unpruned_prob(still).first().pr_c == 1


def test_normal_distribution(spark):
    for r in spark.range(-60, 61).select(F.col("id"), D.std_normal_cdf(F.col("id") / 10).alias("phi")).collect():
        assert r.phi == pytest.approx(D.host_normal_cdf(r.id / 10), abs=1e-7)


def test_swaps_rise_and_repeat():
    rng = np.random.default_rng(3)
    table = CM.PoolTable(rng.random((20, 3)), [2, 3, 4], [0.2, 0.5, 0.3], 1000)
    best, trace = PV.swap_search(table, 4)
    assert (best, trace) == PV.swap_search(table, 4)
    for r in {t.restart for t in trace}:
        values = [t.value for t in trace if t.restart == r and t.accepted]
        assert values == sorted(values)
    grid = dict(PV.choose_m(table, [1, 2, 4]))
    assert grid[4] >= grid[1]
    assert PV.choose_intervals(lambda a, b: (b - a) ** 2, 2, 9, 2) in ([5], [6])


def test_pivots_from_all_objects(cloud):
    t, _ = cloud
    cfg = RangeConfig(12, 2, 2, 4)
    n = t.count()
    made = W.make_queries(t, 40, 2, 4, 0.1, 0.02)
    queries = t.sparkSession.createDataFrame(made.collect(), made.schema)
    train = queries.where("part = 'train'")
    weights = {r.k: r.pk for r in W.size_frequencies(queries).collect()}
    best, value, trace = PV.choose_pivots(t, train, weights, cfg, 2, n, restarts=2, max_failures=70)
    for r in (0, 1):
        rose = [x.value for x in trace if x.restart == r and x.accepted]
        assert rose == sorted(rose)
    assert len({x.into for x in trace}) > PV.BLOCK
    pool = [v for _, v in best]
    stat = CM.statistics(SC.add_scores(t, pool, cfg), train, pool, cfg)
    assert CM.expected(CM.pruning_power(stat, n, 2), W.size_frequencies(queries), "pp").first().pp == pytest.approx(value)
    few = t.orderBy("obj_id").limit(2)
    assert [x for x, _ in PV.choose_pivots(few, train, weights, cfg, 5, 2, restarts=1)[0]] == [r.obj_id for r in few.collect()]
    sweep = PV.sweep_m(t, train, weights, cfg, n)
    assert [m for m, _ in sweep] == [2**i for i in range(len(sweep))]
    assert all(a[1] < b[1] for a, b in zip(sweep, sweep[1:-1], strict=False))


def test_measures(cloud):
    t, x = cloud
    cfg = RangeConfig(12, 2, 2, 4)
    pivots = [list(map(float, x[i])) for i in (3, 77)]
    scored = SC.add_scores(t, pivots, cfg).cache()
    q = W.make_queries(t, 8, 2, 4, 0.05, 0.01)
    check = ME.answer_check(scored, q, pivots, cfg).first()
    assert check.recall == check.precision == 1
    report = {r.qid: r for r in ME.candidate_report(scored, q, pivots, cfg).collect()}
    for r in ME.actual_pruning(scored, q, pivots, [], cfg).collect():
        assert r.pruned + report[r.qid].candidates == r.n_others
    assert [ME.per_page(n + 1) for n in (32, 48, 64, 128)] == [38, 26, 19, 9]
    assert [ME.per_page(2 * m + 1) for m in (2, 5, 10)] == [256, 116, 60]


def test_sources(spark, tmp_path):
    (tmp_path / "v.csv").write_text("1,0.5,1\n2,x,1\n3,0.1,0.2\n")
    assert {r.obj_id for r in V.read_vectors(spark, str(tmp_path / "v.csv"), "csv", 2).collect()} == {1, 3}
    (tmp_path / "v.json").write_text('{"obj_id":1,"v":[1,2]}\n{"obj_id":2,"v":[1]}\n{"obj_id":3,"v":[1,null]}\n')
    assert {r.obj_id for r in V.read_vectors(spark, str(tmp_path / "v.json"), "json", 2).collect()} == {1}


def _rows(frame):
    out = []
    for r in frame.itertuples(index=False):
        out.append(tuple(None if pd.isna(v) else round(float(v), 5) if isinstance(v, (int, float, np.number)) else str(v) for v in r))
    return sorted(out, key=repr)


NAMES = ["vec_cust_cum", "vec_user_profile", "scores_l2", "scores_linf", "search_batch", "cand_both", "search_column_index_union", "queries_generated", "model_probabilities", "measure_actual_pp", "measure_pages", "knn_subspace", "fn_math_phi", "asof_event", "stream_tumbling", "stream_query_batch", "udtf_subspaces"]


@pytest.mark.parametrize("name", NAMES)
def test_sql_twins(spark, sf_dir, name):
    from subrange.queries import ORACLES, QUERIES

    con = duckdb.connect()
    for t in ("orders", "customer", "lineitem", "events", "embeddings", "documents", "labels"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    want = con.sql(ORACLES[name]).df()
    got = QUERIES[name](spark, sf_dir).toPandas()
    cols = sorted(want.columns)
    assert sorted(got.columns) == cols
    assert _rows(got[cols]) == _rows(want[cols])


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
