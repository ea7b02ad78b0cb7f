"""Registry entries of the operators around search: joins, aggregates, windows, functions, streams."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from subrange import experiments
from subrange import oracles as O
from subrange.config import RangeConfig, dim_col, dim_cols
from subrange.functions import distance as D
from subrange.functions import scores as SC
from subrange.operators import search as S
from subrange.oracles import KMAX, KMIN, QDIMS, QEPS, QVALS, N
from subrange.plans import measures as ME
from subrange.queries import _BATCH, _ONE, FIXED, ORACLES, QUERIES, Setting, _scratch, entry, long_scores, objects, r6, stored_objects
from subrange.sources import vectors as V
from subrange.sources import workload as W
from subrange.streaming import streams as ST

QUERIES.update(experiments.ALL)

# -- joins --------------------------------------------------------------------------------


@entry("join_query_pivot", O.sql("SELECT qid, CAST(piv_no AS INT) AS piv_no, round(lq, 6) AS lq FROM bl", *_BATCH))
def join_query_pivot(spark, sf_dir):
    s = Setting(spark, sf_dir)
    p = W.random_pivots(s.objects, s.m).select("piv_no", F.array(*dim_cols(N)).alias("pv"))
    return s.queries.join(F.broadcast(p), F.lit(True)).select("qid", "piv_no", r6(D.subspace_distance(F.col("pv"), F.col("dims"), F.col("qv"), 2)).alias("lq"))


_BATCH_ANSWER = O.sql("SELECT qid, obj_id, round(dist, 6) AS dist FROM bd JOIN qry USING (qid) WHERE dist <= eps", O.base(), O.batch(), O.batch_dist(2))


@entry("join_refine_smj", _BATCH_ANSWER)
def join_refine_smj(spark, sf_dir):
    """Candidate ids and coordinates in two tables, joined by sorting and merging. Objects are
    dealt and sorted by id before they meet the queries, so that candidates, which may be nearly
    all pairs, come in order where they are made and are neither shuffled nor sorted. It takes a
    window by id to sort them there: the planner would drop a plain sort before a join."""
    s = Setting(spark, sf_dir).store()
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    own = s.scored.select("obj_id", *[f"p{i}_{f}" for i in range(s.m) for f in ("lo", "hi")]).repartition(parts, "obj_id")
    own = own.withColumn("rows", F.count("*").over(Window.partitionBy("obj_id"))).where("rows > 0").drop("rows")
    c = S.multipivot_join(own, s.pivots, s.queries, s.cfg, S.list_bounds(s.scored), refined=False).join(F.broadcast(s.queries), "qid")
    v = s.objects.select("obj_id", F.array(*dim_cols(N)).alias("v")).repartition(parts, "obj_id")
    out = c.hint("merge").join(v, "obj_id").withColumn("dist", D.short_distance(F.col("v"), F.col("dims"), F.col("qv"), 2, KMAX))
    return out.where("dist <= eps").select("qid", "obj_id", r6("dist").alias("dist"))


@entry("join_interval_overlap", O.sql(f"SELECT qid, obj_id FROM sc JOIN bl USING (piv_no) JOIN qry USING (qid) WHERE piv_no = 0 AND lo * k <= lq + eps + {O.SLACK} AND hi * k >= lq - eps - {O.SLACK}", *_BATCH))
def join_interval_overlap(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return S.multipivot_join(s.scored, s.pivots[:1], s.queries, s.cfg, refined=False)


@entry("join_dim_range", O.sql("SELECT qid, c.obj_id, CAST(c.dim AS INT) AS dim FROM qx JOIN qry USING (qid) JOIN c ON c.dim = qx.dim AND c.val BETWEEN q - eps AND q + eps", O.base(), O.batch()))
def join_dim_range(spark, sf_dir):
    """Range look-ups of a batch: equal (dimension, cell of the value), then the range itself."""
    s = Setting(spark, sf_dir)
    cells = 50
    each = s.queries.select("qid", "eps", F.explode(F.arrays_zip("dims", "qv")).alias("e")).select("qid", "eps", F.col("e.dims").alias("dim"), F.col("e.qv").alias("q"))
    each = each.withColumn("cell", F.explode(F.sequence(F.floor((F.col("q") - F.col("eps")) * cells), F.floor((F.col("q") + F.col("eps")) * cells))))
    c = V.to_coords(s.objects).withColumn("cell", F.floor(F.col("val") * cells))
    return c.join(F.broadcast(each), ["dim", "cell"]).where(F.col("val").between(F.col("q") - F.col("eps"), F.col("q") + F.col("eps"))).select("qid", "obj_id", "dim")


@entry("join_self_subspace", O.sql("SELECT x.obj_id AS a, y.obj_id AS b, round(sqrt(sum((x.val - y.val) * (x.val - y.val))), 6) AS dist FROM c x JOIN c y ON x.dim = y.dim AND x.obj_id < y.obj_id WHERE x.dim IN (3, 11, 27) GROUP BY x.obj_id, y.obj_id HAVING sqrt(sum((x.val - y.val) * (x.val - y.val))) <= 0.01", O.base()))
def join_self_subspace(spark, sf_dir):
    return S.subspace_self_join(objects(spark, sf_dir), QDIMS, 0.01, 2).select("a", "b", r6("dist").alias("dist"))


@entry("outer_empty_queries", O.sql("SELECT qry.qid, count(bd.obj_id) AS answers FROM qry LEFT JOIN bd ON bd.qid = qry.qid AND bd.dist <= qry.eps AND bd.obj_id <> qry.qid GROUP BY qry.qid", O.base(), O.batch(), O.batch_dist(2)))
def outer_empty_queries(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    a = S.multipivot_join(s.scored, s.pivots, s.queries, s.cfg).where("obj_id <> qid")
    return s.queries.select("qid").join(a.groupBy("qid").agg(F.count("*").alias("answers")), "qid", "left").na.fill(0)


@entry("topk_answers", O.sql("SELECT qid, obj_id, CAST(rn AS INT) AS rn FROM (SELECT qid, obj_id, row_number() OVER (PARTITION BY qid ORDER BY dist, obj_id) AS rn FROM bd JOIN qry USING (qid) WHERE dist <= eps) WHERE rn <= 3", O.base(), O.batch(), O.batch_dist(2)))
def topk_answers(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    a = S.multipivot_join(s.scored, s.pivots, s.queries, s.cfg)
    return a.withColumn("rn", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "obj_id"))).where("rn <= 3").select("qid", "obj_id", "rn")


@entry("lateral_topk", O.sql("SELECT qid, obj_id FROM (SELECT qid, obj_id, row_number() OVER (PARTITION BY qid ORDER BY dist, obj_id) AS rn FROM bd JOIN qry USING (qid) WHERE dist <= eps) WHERE rn <= 1", O.base(), O.batch(), O.batch_dist(2)))
def lateral_topk(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    S.multipivot_join(s.scored, s.pivots, s.queries, s.cfg).createOrReplaceTempView("lateral_answers")
    s.queries.select("qid").createOrReplaceTempView("lateral_queries")
    return spark.sql("SELECT q.qid, t.obj_id FROM lateral_queries q, LATERAL (SELECT min_by(obj_id, struct(dist, obj_id)) AS obj_id FROM lateral_answers a WHERE a.qid = q.qid) t WHERE t.obj_id IS NOT NULL")


@entry("join_labels", O.sql(f"SELECT d.obj_id, l.quality, l.toxic FROM (SELECT obj_id FROM dist WHERE dist <= {QEPS!r}) d LEFT JOIN labels l ON l.doc_id = d.obj_id", O.base("density", 32), O.one_query()))
def join_labels(spark, sf_dir):
    a = S.scan_search(objects(spark, sf_dir, "density", 32), FIXED, 2).select("obj_id")
    return a.join(V.read_table(spark, sf_dir, "labels").withColumnRenamed("doc_id", "obj_id"), "obj_id", "left").select("obj_id", "quality", "toxic")


@entry("asof_event", "SELECT e.event_id, p.event_id AS last_purchase FROM events e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) p ON e.user_id = p.user_id AND e.ts >= p.ts")
def asof_event(spark, sf_dir):
    """Each event with the user's latest purchase not after it, by one window instead of a join."""
    t = V.read_table(spark, sf_dir, "events")
    bought = F.when(F.col("event_type") == "purchase", F.struct("ts", "event_id"))
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return t.select("event_id", F.max(bought).over(w)["event_id"].alias("last_purchase"))


# -- filters, aggregates, windows ---------------------------------------------------------

_BOX = " AND ".join(f"bool_or(dim = {d} AND val BETWEEN {v!r} - {QEPS!r} AND {v!r} + {QEPS!r})" for d, v in zip(QDIMS, QVALS, strict=True))


@entry("filter_box", O.sql(f"SELECT obj_id FROM c GROUP BY obj_id HAVING {_BOX}", O.base()))
def filter_box(spark, sf_dir):
    return objects(spark, sf_dir).where(S.box_filter(FIXED)).select("obj_id")


@entry("filter_label", O.sql("SELECT obj_id, round(dist, 6) AS dist, label FROM dist JOIN embeddings ON vec_id = obj_id WHERE dist <= 0.3 AND label IN (1, 4, 7)", O.base("emb", 64), O.one_query(2, vals=(0.4, 0.5, 0.5), eps=0.3)))
def filter_label(spark, sf_dir):
    from subrange.config import RangeQuery

    q = RangeQuery(QDIMS, (0.4, 0.5, 0.5), 0.3)
    a = S.scan_search(objects(spark, sf_dir, "emb", 64), q, 2)
    labels = V.read_table(spark, sf_dir, "embeddings").where(F.col("label").isin(1, 4, 7)).select(F.col("vec_id").alias("obj_id"), "label")
    return a.join(labels, "obj_id").select("obj_id", r6("dist").alias("dist"), "label")


@entry("project_dims", O.sql("SELECT obj_id, " + ", ".join(f"round(max(val) FILTER (WHERE dim = {d}), 6) AS {dim_col(d)}" for d in QDIMS) + " FROM c GROUP BY obj_id", O.base()))
def project_dims(spark, sf_dir):
    return objects(spark, sf_dir).select("obj_id", *[r6(dim_col(d)).alias(dim_col(d)) for d in QDIMS])


@entry("sample_hash", f"SELECT DISTINCT o_custkey AS obj_id FROM orders WHERE {O.h('o_custkey', 3)} % 100 < 10")
def sample_hash(spark, sf_dir):
    return W.hash_sample(V.read_table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("obj_id")).distinct(), "obj_id", 10)


@entry("count_distinct_candidates", O.sql(f"SELECT count(DISTINCT obj_id) AS objects, count(*) AS pairs FROM kept WHERE kept", *_BATCH, O.FLAGS))
def count_distinct_candidates(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    return S.multipivot_join(s.scored, s.pivots, s.queries, s.cfg, refined=False).agg(F.countDistinct("obj_id").alias("objects"), F.count("*").alias("pairs"))


@entry("score_histogram", O.sql("SELECT CAST(least(floor(lo * 200), 20) AS BIGINT) AS bin, count(*) AS n FROM sc WHERE piv_no = 0 GROUP BY 1", O.base(), O.pivots(1), O.scores(2)))
def score_histogram(spark, sf_dir):
    s = Setting(spark, sf_dir, m=1)
    return s.scored.groupBy(F.least(F.floor(F.col("p0_lo") * 200), F.lit(20)).alias("bin")).agg(F.count("*").alias("n"))


@entry("score_quantiles", O.sql("SELECT CAST(piv_no AS INT) AS piv_no, round(quantile_cont(lo, 0.5), 6) AS lo_mid, round(quantile_cont(hi, 0.5), 6) AS hi_mid FROM sc GROUP BY piv_no", O.base(), O.pivots(), O.scores(2)))
def score_quantiles(spark, sf_dir):
    s = Setting(spark, sf_dir)
    return long_scores(s.scored, s.m).groupBy("piv_no").agg(r6(F.percentile("lo", 0.5)).alias("lo_mid"), r6(F.percentile("hi", 0.5)).alias("hi_mid"))


_GROUPED = O.sql("SELECT c_mktsegment AS segment, CAST(k AS INT) AS k, count(*) AS n FROM bd JOIN qry USING (qid) JOIN customer ON c_custkey = obj_id WHERE dist <= eps GROUP BY {}", O.base(), O.batch(), O.batch_dist(2))


def _labelled(spark, sf_dir):
    s = Setting(spark, sf_dir).store()
    a = S.multipivot_join(s.scored, s.pivots, s.queries, s.cfg).join(F.broadcast(s.queries.select("qid", "k")), "qid")
    c = V.read_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("obj_id"), F.col("c_mktsegment").alias("segment"))
    return a.join(c, "obj_id")


@entry("answers_rollup", _GROUPED.format("ROLLUP (c_mktsegment, k)"))
def answers_rollup(spark, sf_dir):
    return _labelled(spark, sf_dir).rollup("segment", "k").agg(F.count("*").alias("n"))


@entry("answers_cube", _GROUPED.format("CUBE (c_mktsegment, k)"))
def answers_cube(spark, sf_dir):
    return _labelled(spark, sf_dir).cube("segment", "k").agg(F.count("*").alias("n"))


@entry("answers_grouping_sets", _GROUPED.format("GROUPING SETS ((c_mktsegment), (k))"))
def answers_grouping_sets(spark, sf_dir):
    t = _labelled(spark, sf_dir)
    return t.groupingSets([[F.col("segment")], [F.col("k")]], "segment", "k").agg(F.count("*").alias("n"))


@entry("topk_by_distance", O.sql("SELECT obj_id, round(dist, 6) AS dist FROM dist ORDER BY dist.dist, obj_id LIMIT 10", O.base(), O.one_query()))
def topk_by_distance(spark, sf_dir):
    t = objects(spark, sf_dir).select("obj_id", D.flat_distance(FIXED, 2).alias("dist")).orderBy("dist", "obj_id").limit(10)
    return t.select("obj_id", r6("dist").alias("dist"))


@entry("sorted_list", O.sql("SELECT row_number() OVER (ORDER BY lo, obj_id) AS rank, obj_id, round(lo, 6) AS lo FROM sc WHERE piv_no = 0", O.base(), O.pivots(1), O.scores(2)))
def sorted_list(spark, sf_dir):
    """The whole list with its ranks: parts of the list are ranked each for itself, after the
    counts of the parts before."""
    s = Setting(spark, sf_dir, m=1).store()
    t = s.scored.select("obj_id", "p0_lo", S.list_part(F.col("p0_lo"), S.list_bounds(s.scored)).alias("part_no"))
    counts = t.groupBy("part_no").agg(F.count("*").alias("n"))
    before = counts.select("part_no", F.coalesce(F.sum("n").over(Window.orderBy("part_no").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("r0"))
    own = F.row_number().over(Window.partitionBy("part_no").orderBy("p0_lo", "obj_id"))
    ranked = t.withColumn("own", own).join(F.broadcast(before), "part_no")
    return ranked.select((F.col("r0") + F.col("own")).alias("rank"), "obj_id", r6("p0_lo").alias("lo")).orderBy("rank")


@entry("score_ntile", O.sql("SELECT CAST(piv_no AS INT) AS piv_no, CAST(t AS INT) AS t, count(*) AS n, round(min(lo), 6) AS least FROM (SELECT piv_no, lo, ntile(4) OVER (PARTITION BY piv_no ORDER BY lo, obj_id) AS t FROM sc) GROUP BY piv_no, t", O.base(), O.pivots(), O.scores(2)))
def score_ntile(spark, sf_dir):
    s = Setting(spark, sf_dir)
    t = long_scores(s.scored, s.m).withColumn("t", F.ntile(4).over(Window.partitionBy("piv_no").orderBy("lo", "obj_id")))
    return t.groupBy("piv_no", "t").agg(F.count("*").alias("n"), r6(F.min("lo")).alias("least"))


_WALK = "PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_quantity"


def _walk(spark, sf_dir):
    w = Window.partitionBy("l_suppkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity")
    return V.read_table(spark, sf_dir, "lineitem"), w


@entry("walk_series", f"SELECT l_suppkey, CAST(row_number() OVER w AS INT) AS r, CAST(sum(CAST(2 * l_quantity - 51 AS BIGINT)) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS s FROM lineitem WINDOW w AS ({_WALK})")
def walk_series(spark, sf_dir):
    t, w = _walk(spark, sf_dir)
    return t.select("l_suppkey", F.row_number().over(w).alias("r"), F.sum((2 * F.col("l_quantity") - 51).cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("s"))


@entry("series_windows", f"SELECT l_suppkey, CAST(row_number() OVER w AS INT) AS r, CAST(sum(CAST(l_quantity AS BIGINT)) OVER (w ROWS 7 PRECEDING) AS BIGINT) AS s FROM lineitem WINDOW w AS ({_WALK})")
def series_windows(spark, sf_dir):
    t, w = _walk(spark, sf_dir)
    return t.select("l_suppkey", F.row_number().over(w).alias("r"), F.sum(F.col("l_quantity").cast("long")).over(w.rowsBetween(-7, 0)).alias("s"))


@entry("series_lag", f"SELECT l_suppkey, CAST(row_number() OVER w AS INT) AS r, CAST(l_quantity - lag(l_quantity) OVER w AS BIGINT) AS step, CAST(lead(l_quantity) OVER w AS BIGINT) AS following FROM lineitem WINDOW w AS ({_WALK})")
def series_lag(spark, sf_dir):
    t, w = _walk(spark, sf_dir)
    return t.select("l_suppkey", F.row_number().over(w).alias("r"), (F.col("l_quantity") - F.lag("l_quantity").over(w)).cast("long").alias("step"), F.lead("l_quantity").over(w).cast("long").alias("following"))


@entry("event_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def event_range_frame(spark, sf_dir):
    t = V.read_table(spark, sf_dir, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    return t.select("event_id", F.count("*").over(w).alias("n"))


# -- functions ----------------------------------------------------------------------------


@entry("fn_array", "SELECT vec_id, round(list_max(embedding), 6) AS top, round(list_min(embedding), 6) AS low, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS positive, round(list_sum(list_transform(embedding[1:8], lambda x: CAST(x AS DOUBLE) * x)), 6) AS head FROM embeddings")
def fn_array(spark, sf_dir):
    e = F.col("embedding")
    head = F.aggregate(F.slice(e.cast("array<double>"), 1, 8), F.lit(0.0), lambda s, x: s + x * x)
    return V.read_table(spark, sf_dir, "embeddings").select("vec_id", F.round(F.array_max(e), 6).alias("top"), F.round(F.array_min(e), 6).alias("low"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), r6(head).alias("head"))


@entry("fn_map", O.sql(f"SELECT obj_id, CAST(arg_max(dim, (abs(val - q), dim)) AS INT) AS worst, round(max(abs(val - q)), 6) AS gap, count(*) FILTER (WHERE abs(val - q) <= {QEPS!r}) AS near FROM c JOIN qd USING (dim) GROUP BY obj_id", O.base(), O.one_query()))
def fn_map(spark, sf_dir):
    """Gap by dimension as a map: which dimension is worst, and how many are within eps."""
    m = F.map_from_arrays(F.array(*map(F.lit, QDIMS)), F.array(*[F.abs(F.col(dim_col(d)) - v) for d, v in zip(QDIMS, QVALS, strict=True)]))
    t = objects(spark, sf_dir).select("obj_id", m.alias("g"))
    worst = F.array_max(F.transform(F.map_entries("g"), lambda e: F.struct(e["value"].alias("v"), e["key"].alias("k"))))
    near = F.size(F.map_keys(F.map_filter("g", lambda k, v: v <= QEPS)))
    return t.select("obj_id", worst["k"].alias("worst"), r6(worst["v"]).alias("gap"), near.cast("long").alias("near"))


@entry("fn_math_phi", f"SELECT o_orderkey, round({O.phi('x')}, 6) AS phi FROM (SELECT o_orderkey, (CAST(round(o_totalprice * 100) AS BIGINT) % 8001 - 4000) / 1000.0::DOUBLE AS x FROM orders)")
def fn_math_phi(spark, sf_dir):
    """The normal law at a point from -4 to 4 a row: the price's cents, in thousandths."""
    cents = F.round(F.col("o_totalprice") * 100).cast("long")
    return V.read_table(spark, sf_dir, "orders").select("o_orderkey", r6(D.std_normal_cdf((cents % 8001 - 4000) / 1000.0)).alias("phi"))


@entry("fn_string_density", O.sql("SELECT obj_id, CAST(dim AS INT) AS dim, round(raw, 6) AS share FROM raw WHERE dim IN (0, 4, 26, 27, 31)", O.raw("density", 32)))
def fn_string_density(spark, sf_dir):
    return V.to_coords(V.doc_density(spark, sf_dir)).where(F.col("dim").isin(0, 4, 26, 27, 31)).select("obj_id", "dim", r6("val").alias("share"))


@entry("fn_date_bucket", O.sql("SELECT b AS bucket, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM ob GROUP BY b", O.buckets(16)))
def fn_date_bucket(spark, sf_dir):
    t = V.read_table(spark, sf_dir, "orders").select(F.to_date("o_orderdate").alias("day"), F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    span = t.agg(F.min("day").alias("d0"), F.max("day").alias("d1"))
    b = F.floor(F.datediff("day", "d0") * 16 / (F.datediff("d1", "d0") + 1))
    return t.join(F.broadcast(span), F.lit(True)).groupBy(b.alias("bucket")).agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))


@entry("fn_json_props", "SELECT event_type, count(*) AS n, CAST(sum(TRY_CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY event_type")
def fn_json_props(spark, sf_dir):
    return V.read_table(spark, sf_dir, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k"))


@entry("udf_scores", ORACLES["scores_l2"])
def udf_scores(spark, sf_dir):
    s = Setting(spark, sf_dir)
    t = SC.add_scores(s.objects, s.pivots, s.cfg, "arrow")
    return long_scores(t, s.m).select("obj_id", "piv_no", r6("lo").alias("lo"), r6("hi").alias("hi"))


@entry("sqlfn_distance", ORACLES["search_scan_l2"])
def sqlfn_distance(spark, sf_dir):
    D.register_sql(spark)
    V.to_array(objects(spark, sf_dir)).createOrReplaceTempView("sqlfn_objects")
    dims, vals = ", ".join(map(str, QDIMS)), ", ".join(f"{v}D" for v in QVALS)
    return spark.sql(f"SELECT obj_id, round(dist, 6) AS dist FROM (SELECT obj_id, subspace_distance(v, array({dims}), array({vals}), 2D) AS dist FROM sqlfn_objects) WHERE dist <= {QEPS}D")


@entry("sqlfn_scores", O.sql("SELECT obj_id, round(lo, 6) AS lo, round(hi, 6) AS hi FROM sc WHERE piv_no = 0", O.base(), O.pivots(1), O.scores(2)))
def sqlfn_scores(spark, sf_dir):
    D.register_sql(spark)
    s = Setting(spark, sf_dir, m=1)
    V.to_array(s.objects).select("obj_id", D.gaps(F.col("v"), SC.literal(s.pivots[0])).alias("g")).createOrReplaceTempView("sqlfn_gaps")
    return spark.sql(f"SELECT obj_id, round(min_avg(g, {KMIN}, {KMAX}, 2D), 6) AS lo, round(max_avg(g, {KMIN}, {KMAX}, 2D), 6) AS hi FROM sqlfn_gaps")


@entry("udtf_subspaces", "SELECT label, vectors, CAST(a.i AS INT) AS d0, CAST(b.i AS INT) AS d1, CAST(c.i AS INT) AS d2 FROM (SELECT label, least(8, len(embedding)) AS n, count(*) AS vectors FROM embeddings GROUP BY ALL), range(8) a(i), range(8) b(i), range(8) c(i) WHERE a.i < b.i AND b.i < c.i AND c.i < n")
def udtf_subspaces(spark, sf_dir):
    """Three of the first eight dimensions of the vectors of each label and width."""
    from subrange.functions.tables import Subspaces

    spark.udtf.register("subspaces", Subspaces)
    t = V.read_table(spark, sf_dir, "embeddings").select("label", F.least(F.lit(8), F.size("embedding")).alias("n"))
    t.groupBy("label", "n").agg(F.count("*").alias("vectors")).createOrReplaceTempView("subspace_widths")
    return spark.sql("SELECT label, vectors, dims[0] AS d0, dims[1] AS d1, dims[2] AS d2 FROM subspace_widths w, LATERAL subspaces(w.n, 3, 3)")


#: About so many pairs go to one call of the grouped function below.
PAIRS = 1 << 20


@entry("udaf_joint_pruning")
def udaf_joint_pruning(spark, sf_dir):
    """Share of all (object, query) pairs that any pivot excludes, by a grouped Arrow UDF on
    parts of each group, whose counts add up."""
    s = Setting(spark, sf_dir).store()
    parts = 1 + s.objects.count() * s.queries.count() // PAIRS
    rows = ME.flagged(s.scored, s.queries, s.pivots, s.cfg).withColumn("part", F.pmod(F.xxhash64("obj_id"), F.lit(parts)))

    @F.pandas_udf("long")
    def joint(a: pd.Series, b: pd.Series, c: pd.Series) -> int:
        return int((a | b | c).sum())

    @F.pandas_udf("long")
    def pairs(a: pd.Series) -> int:
        return len(a)

    counts = rows.groupBy("k", "part").agg(joint("x0", "x1", "x2").alias("hit"), pairs("x0").alias("n"))
    return counts.groupBy("k").agg((F.sum("hit") / F.sum("n")).alias("share"))


# -- streams ------------------------------------------------------------------------------


def _events(spark, sf_dir):
    t = ST.replay(spark, f"{sf_dir}/events.parquet")
    return t.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", F.round(F.col("value") * 100).cast("long").alias("cents"))


def _name(kind: str) -> str:
    return f"stream_{kind}_{uuid.uuid4().hex[:8]}"


@entry("stream_tumbling", "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return ST.drain(ST.tumbling(_events(spark, sf_dir)), _name("tumbling")).withColumn("start", F.col("start").cast("timestamp_ntz"))


@entry("stream_sliding", "SELECT CAST(date_trunc('day', ts) - to_days(CAST(b AS INT)) AS TIMESTAMP) AS start, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events, range(2) r(b) GROUP BY 1")
def stream_sliding(spark, sf_dir):
    return ST.drain(ST.sliding(_events(spark, sf_dir)), _name("sliding")).withColumn("start", F.col("start").cast("timestamp_ntz"))


@entry("stream_session", """SELECT user_id, count(*) AS sessions, CAST(sum(n) AS BIGINT) AS events FROM (
  SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (
    SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 12 HOURS THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s) GROUP BY user_id""")
def stream_session(spark, sf_dir):
    t = ST.drain(ST.sessions(_events(spark, sf_dir)), _name("session"))
    return t.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@entry("stream_dedup", "SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup(spark, sf_dir):
    """All ids are kept as state, since files may come in any order of time."""
    e, root = _events(spark, sf_dir).select("event_id"), _scratch(spark, "stream")
    return ST.drain_files(ST.deduplicated(e, late=None), f"{root}/first", f"{root}/state").agg(F.count("*").alias("n"))


@entry("stream_query_batch", _BATCH_ANSWER)
def stream_query_batch(spark, sf_dir):
    s = Setting(spark, sf_dir)
    root = _scratch(spark, "stream")
    s.queries.repartition(2).write.parquet(f"{root}/queries")
    ST.answer_queries(ST.replay(spark, f"{root}/queries"), s.scored, s.pivots, s.cfg, f"{root}/answers", f"{root}/state", S.list_bounds(s.scored)).awaitTermination()
    return spark.read.parquet(f"{root}/answers").select("qid", "obj_id", r6("dist").alias("dist"))


@entry("stream_scored_objects", ORACLES["scores_l2"])
def stream_scored_objects(spark, sf_dir):
    """The stored vectors as a stream of two batches."""
    s = Setting(spark, sf_dir)
    root = _scratch(spark, "stream")
    new = ST.replay(spark, stored_objects(spark, sf_dir), -(-len(s.objects.inputFiles()) // 2))
    scores = [f"p{i}_{f}" for i in range(s.m) for f in ("lo", "hi")]
    t = ST.drain_files(ST.score_objects(new, s.pivots, s.cfg).select("obj_id", *scores), f"{root}/scored", f"{root}/state")
    return long_scores(t, s.m).select("obj_id", "piv_no", r6("lo").alias("lo"), r6("hi").alias("hi"))


__all__ = ["RangeConfig", "_ONE"]
