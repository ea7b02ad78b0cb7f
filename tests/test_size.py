"""Entries that failed at 1 GB: whole results by ways that fit, and all tables read by Spark."""

import datetime as dt
import math

import duckdb
import pytest
from pyspark.sql import functions as F

from subrange.queries import ORACLES, QUERIES, Setting, page_table  # isort: skip  the registry goes first
from subrange import experiments as EX
from subrange import oracles as O
from subrange.baselines import methods as B
from subrange.config import RangeConfig, dim_cols
from subrange.plans import costmodel as CM
from subrange.plans import measures as ME
from subrange.plans import tally as TA
from subrange.sources import vectors as V
from subrange.sources import workload as W


def test_dedup_counts_files_in_any_order_of_time(spark, tmp_path):
    day = lambda d: dt.datetime(2024, 1, 1) + dt.timedelta(days=d)
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double"
    for at, ids in ((20, (1, 2)), (0, (3, 4, 1)), (10, (5, 3))):
        spark.createDataFrame([(i, day(at), 1, "view", 1.0) for i in ids], schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "events.parquet"))
    before = {t.name for t in spark.catalog.listTables()}
    assert QUERIES["stream_dedup"](spark, str(tmp_path)).first().n == 5
    assert {t.name for t in spark.catalog.listTables()} == before  # no table in the driver's memory


def test_candidates_are_joined_in_order_without_a_shuffle(spark, sf_dir):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "1k")  # only what must be broadcast is
    try:
        plan = QUERIES["join_refine_smj"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString().splitlines()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert sum("SortMergeJoin" in x for x in plan) == 1
    pairs = next(i for i, x in enumerate(plan) if "BroadcastHashJoin" in x and "qid" in x)  # candidates with their queries
    above = plan[next(i for i, x in enumerate(plan) if "SortMergeJoin" in x) : pairs]
    assert not any("Sort [" in x or "Exchange" in x for x in above)


def test_scored_stream_stays_out_of_the_driver(spark, sf_dir):
    before = {t.name for t in spark.catalog.listTables()}
    got = {(r.obj_id, r.piv_no): (r.lo, r.hi) for r in QUERIES["stream_scored_objects"](spark, sf_dir).collect()}
    assert {t.name for t in spark.catalog.listTables()} == before
    assert got == {(r.obj_id, r.piv_no): (r.lo, r.hi) for r in QUERIES["scores_l2"](spark, sf_dir).collect()}


@pytest.mark.parametrize("p", [1, 2, math.inf])
def test_tally_counts_what_joins_of_all_pairs_count(spark, sf_dir, p):
    s = Setting(spark, sf_dir, p=p, name="level", m=3, kmin=2, kmax=4, mu=0.05, sigma=0.02).store()
    n, test = s.objects.count(), s.queries.where("part = 'test'")
    t = TA.tally(s.objects, s.queries, s.pivots, s.cfg, s.ids, lists=True)
    at = {q: i for i, q in enumerate(t.batch.qid)}
    for r in ME.candidate_report(s.scored, s.queries, s.pivots, s.cfg).collect():
        assert (r.candidates, r.answers) == (t.sums["candidates"][at[r.qid]], t.sums["answers"][at[r.qid]])
    for r in ME.actual_pruning(s.scored, s.queries, s.pivots, s.ids, s.cfg).collect():
        assert (r.pruned, r.n_others) == (t.sums["any"][at[r.qid]], t.others)
    want = ME.error_breakdown(s.scored, test, s.pivots, s.ids, s.cfg).first()
    each, union = t.shares("test")
    assert (union, sum(each) / 3) == pytest.approx((want["union"], want.mean_single))
    pages = page_table(s, n).agg(*[F.avg(c) for c in EX.PAGES]).first()
    assert [x.mean() for x in EX.page_counts(t, n, O.N, 3)] == pytest.approx(list(pages))
    moments = {r.piv_no: r for r in CM.score_moments(s.scored, 3).collect()}
    for i, *x in t.moments:
        assert x == pytest.approx([moments[i].mu_hi, moments[i].var_hi, moments[i].mu_lo, moments[i].var_lo])


def test_experiments_store_no_scores(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(Setting, "store", lambda self: pytest.fail("a setting was stored"))
    got = {r.setting: r for r in EX.sigma(spark, sf_dir).collect()}
    assert list(got) == ["0.005", "0.007", "0.01"]
    assert all(0 <= r.act_share <= 1 and r.answers <= r.candidates for r in got.values())


def _no_pairs(monkeypatch):
    """Fails where a plan pairs rows by a nested loop."""
    from pyspark.sql import DataFrame

    join = DataFrame.join
    monkeypatch.setattr(DataFrame, "join", lambda self, other, on=None, how=None: pytest.fail("rows are paired") if isinstance(on, type(F.lit(1))) else join(self, other, on, how))


def test_violations_are_found_and_all_cases_counted(spark, sf_dir, monkeypatch):
    s = Setting(spark, sf_dir)
    n, q = s.objects.count(), s.queries.count()
    broken = s.scored.withColumn("p1_lo", F.when(F.col("obj_id") % 5 == 0, F.col("p1_hi") * 32).otherwise(F.col("p1_lo"))).cache()
    met = broken.join(s.queries.select("qid", "k", "dims"), F.lit(True))
    d = F.sqrt(F.aggregate("dims", F.lit(0.0), lambda a, x: a + F.pow(F.get(F.array(*[F.col(c) - v for c, v in zip(dim_cols(O.N), s.pivots[1], strict=True)]), x), F.lit(2.0))))
    want = met.where((F.col("k") * F.col("p1_lo") > d + 1e-9) | (F.col("k") * F.col("p1_hi") < d - 1e-9)).count()
    assert want > 0
    assert TA.violations(broken, s.queries, s.pivots, s.cfg) == (want, 3 * n * q)
    _no_pairs(monkeypatch)
    assert tuple(QUERIES["lemma_violations"](spark, sf_dir).first()) == (0, 3 * n * q)


def test_joint_pivots_come_without_pairs_as_rows(spark, sf_dir, monkeypatch):
    _no_pairs(monkeypatch)
    assert len({r.obj_id for r in QUERIES["pivots_chosen_joint"](spark, sf_dir).collect()}) == O.M
    got = {r.setting: r for r in QUERIES["exp_ablation_pivots"](spark, sf_dir).collect()}
    assert got["joint"].joint_share >= got["model"].joint_share


@pytest.mark.parametrize(("name", "table", "size"), [("fn_math_phi", "orders", None), ("subspace_counts", "embeddings", 6), ("udtf_subspaces", "embeddings", 560)])
def test_entries_read_a_given_table(spark, sf_dir, name, table, size):
    got, con = QUERIES[name](spark, sf_dir), duckdb.connect()
    assert [f.rsplit("/", 1)[1] for f in got.inputFiles()] == [f"{table}.parquet"]
    con.sql(f"CREATE VIEW {table} AS SELECT * FROM '{sf_dir}/{table}.parquet'")
    want = con.sql(ORACLES[name]).df()
    assert len(want) == (size or con.sql("SELECT count(*) AS n FROM orders").df().n[0])
    rows = got.toPandas()[list(want.columns)]
    assert sorted(map(tuple, rows.to_numpy().tolist())) == sorted(map(tuple, want.to_numpy().tolist()))


def test_subspaces_of_columns(spark):
    t = spark.createDataFrame([(n, k) for n in (1, 6, 20, 64) for k in range(1, 7)], "n int, k int")
    assert all(r.c == math.comb(r.n, r.k) for r in t.select("n", "k", B.subspaces_of(F.col("n"), F.col("k")).alias("c")).collect())


def test_a_row_has_the_pages_of_the_page_table(spark, sf_dir):
    s = Setting(spark, sf_dir, name="level", m=2, kmin=2, kmax=4, mu=0.01, sigma=0.005)
    got = EX.row(spark, "n", "level", "32", s, True).first()
    want = page_table(s.store(), s.objects.count()).agg(*[F.avg(c).alias(c) for c in EX.PAGES]).first()
    assert [got[c] for c in EX.PAGES] == pytest.approx(list(want), abs=1e-5)
    assert got.n_objects == s.objects.count() and got.scan_io_ms == pytest.approx(10 * got.scan_pages)


def _passes(monkeypatch):
    """Counts passes over the objects by Arrow functions."""
    from pyspark.sql.classic.dataframe import DataFrame

    seen, run = [], DataFrame.mapInArrow
    monkeypatch.setattr(DataFrame, "mapInArrow", lambda self, *a, **b: (seen.append(1), run(self, *a, **b))[1])
    return seen


def _close(got, want):
    assert [r.setting for r in got] == [r.setting for r in want]
    for a, b in zip(got, want, strict=True):
        assert a.asDict() == pytest.approx(b.asDict(), abs=2e-6)


def test_all_numbers_of_pivots_share_a_pass(spark, sf_dir, monkeypatch):
    seen = _passes(monkeypatch)
    got = EX.pivots(spark, sf_dir).collect()
    assert len(seen) == 1
    _close(got, EX.stacked(EX.row(spark, "m", "level", str(m), Setting(spark, sf_dir, name="level", n=64, m=m, kmin=2, kmax=4, mu=0.01, sigma=0.005), True) for m in (2, 4, 6, 8, 10)).collect())


@pytest.mark.parametrize("m", [0, 1, 3])
def test_more_pivots_than_objects(spark, m):
    t = spark.createDataFrame([(i, 0.1 * i, 0.5, 0.3 * i) for i in range(m)], "obj_id long, d000 double, d001 double, d002 double")
    s = Setting.__new__(Setting)
    s.cfg, s.objects, s.ids, s.pivots, s.m = RangeConfig(3, 2, 1, 2), t, list(range(m)), [[0.1 * i, 0.5, 0.3 * i] for i in range(m)], m
    s.queries = W.make_queries(t, 4, 1, 2, 0.1, 0.01)
    got = EX.rows(spark, "m", "few", s, [(str(x), 0, x) for x in (2, 4)], True).collect()
    assert [r.setting for r in got] == ["2", "4"] and all(r.n_objects == m for r in got)
    assert got[1].est_share is None and got[1].act_share is None  # every object is a pivot


def test_vectors_are_made_once_from_narrow_rows(spark, sf_dir, monkeypatch):
    from subrange import queries as QU

    made = []
    monkeypatch.setattr(QU, "_STORED", {})
    monkeypatch.setattr(V, "normalize", lambda t, f=V.normalize: (made.append(t), f(t))[1])
    QU.stored_objects(spark, sf_dir, "level", 48)
    assert "HashAggregate" not in made[0]._jdf.queryExecution().executedPlan().toString()  # what is normalised is stored
    plan = V.customer_cumulative(spark, sf_dir, 48)._jdf.queryExecution().executedPlan().toString().splitlines()
    assert "REPARTITION_BY_COL" in next(x for x in plan if "Exchange" in x)  # customers' rows meet before they become columns


def test_all_means_of_radii_share_a_draw_and_a_pass(spark, sf_dir, monkeypatch):
    seen = _passes(monkeypatch)
    got = EX.mu(spark, sf_dir).collect()
    assert len(seen) == 1
    _close(got, EX.stacked(EX.row(spark, "mu", "level", str(x), Setting(spark, sf_dir, name="level", n=48, m=5, kmin=2, kmax=4, mu=x, sigma=0.0005)) for x in (0.005, 0.008, 0.01, 0.02, 0.05)).collect())
