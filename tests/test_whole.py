"""Registered entries work on whole tables: no fixed cut of queries, objects or candidates."""

import math

import duckdb
import numpy as np
import pytest

from subrange import oracles as O
from subrange.config import RangeConfig, dim_cols
from subrange.functions import scores as SC
from subrange.plans import costmodel as CM
from subrange.queries import _BATCH, ORACLES, QUERIES, Setting
from subrange.sources import vectors as V
from subrange.sources import workload as W


@pytest.fixture(scope="module")
def con(sf_dir):
    c = duckdb.connect()
    for t in ("orders", "customer", "lineitem", "events", "embeddings", "documents", "labels"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return c


def test_a_batch_has_2000_queries_or_all_objects(spark, sf_dir, con):
    n = con.sql("SELECT count(DISTINCT o_custkey) FROM orders").df().iat[0, 0]
    assert n > 40
    parts = {r.part: r.n for r in QUERIES["queries_split"](spark, sf_dir).collect()}
    assert parts == {"train": (min(2000, n) + 1) // 2, "test": min(2000, n) // 2}
    assert con.sql(ORACLES["queries_split"]).df().n.sum() == min(2000, n)
    assert Setting(spark, sf_dir, name="level").queries.count() == min(2000, n)


def test_joint_table_counts_all_objects(spark):
    rng = np.random.default_rng(5)
    x = rng.random((1500, 6))
    t = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "obj_id long, " + ", ".join(f"{c} double" for c in dim_cols(6))).repartition(4).cache()
    cfg, ids = RangeConfig(6, 2, 2, 3), [4, 90, 1200]
    pivots = [list(map(float, x[i])) for i in ids]
    scored = SC.add_scores(t, pivots, cfg).cache()
    train = W.make_queries(t, 700, 2, 3, 0.05, 0.02).cache()
    table = CM.joint_table(scored, train, pivots, cfg, ids)
    assert table.counts.sum() == 1500 * 700
    s, q = scored.toPandas(), train.toPandas()
    for chosen in ([0], [2, 1], [0, 1, 2]):
        others = s[~s.obj_id.isin([ids[i] for i in chosen])]
        k, eps, out = q.k.to_numpy()[:, None], q.eps.to_numpy()[:, None], 0
        for i in chosen:
            lq = np.array([math.dist([pivots[i][d] for d in r.dims], r.qv) for r in q.itertuples()])[:, None]
            out = out | (k * others[f"p{i}_hi"].to_numpy() < lq - eps - 1e-9 * (1 + lq + eps)) | (k * others[f"p{i}_lo"].to_numpy() > lq + eps + 1e-9 * (1 + lq + eps))
        assert table.value(chosen) == pytest.approx(out.sum() / 700)


def test_intervals_and_joint_shares_use_all_objects(spark, sf_dir, con):
    whole = con.sql(ORACLES["model_cc_by_k"]).df().cc.sum()
    assert [r.cost_whole for r in QUERIES["interval_choice"](spark, sf_dir).collect()] == [pytest.approx(whole, rel=1e-5)]
    want = con.sql(O.sql("SELECT k, avg(CASE WHEN kept THEN 0.0 ELSE 1.0 END) AS share FROM kept GROUP BY k", *_BATCH, O.FLAGS)).df()
    got = QUERIES["udaf_joint_pruning"](spark, sf_dir).toPandas()
    assert dict(zip(got.k, got.share, strict=True)) == pytest.approx(dict(zip(want.k, want.share, strict=True)))


def test_lists_and_coordinates_are_whole(spark, sf_dir, con):
    n = con.sql("SELECT count(DISTINCT o_custkey) AS n FROM orders").df().iat[0, 0]
    got = QUERIES["sorted_list"](spark, sf_dir).toPandas()
    want = con.sql(ORACLES["sorted_list"] + " ORDER BY rank").df()
    assert list(got["rank"]) == list(range(1, n + 1)) == list(want["rank"])
    assert list(got.obj_id) == list(want.obj_id)
    wide = QUERIES["coords_pivot"](spark, sf_dir).toPandas()
    assert wide.shape == (n, 1 + O.N)
    both = wide.merge(con.sql(ORACLES["coords_pivot"]).df(), on="obj_id")
    assert len(both) == n
    assert all(both[f"{c}_x"].to_numpy() == pytest.approx(both[f"{c}_y"].to_numpy(), abs=2e-6) for c in dim_cols(O.N))
    long = QUERIES["coords_unpivot"](spark, sf_dir).toPandas()
    assert len(long) == n * O.N
    assert long.val.sum() == pytest.approx(con.sql(ORACLES["coords_unpivot"]).df().val.sum())


def test_a_sixth_kind_of_event_is_refused(spark, tmp_path):
    rows = [(1, f"kind{i}", 1.0, "{}") for i in range(6)]
    spark.createDataFrame(rows, "user_id long, event_type string, value double, props string").write.parquet(str(tmp_path / "events.parquet"))
    with pytest.raises(ValueError, match="kinds"):
        V.user_profile(spark, str(tmp_path))
