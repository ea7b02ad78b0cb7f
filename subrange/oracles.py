"""SQL text for checking the queries in another engine, assembled from named parts.

Every part rebuilds what it needs from the given tables; nothing here reads our own results.
"""

from __future__ import annotations

import math

from subrange.functions.distance import ERF, ERF_P

N, M, KMIN, KMAX, SEED = 32, 3, 2, 6, 42
#: At most so many queries a batch, half for statistics and half for test; all objects where there are fewer.
Q, MU, SIGMA = 2000, 0.05, 0.02
QDIMS, QVALS, QEPS = (3, 11, 27), (0.2, 0.3, 0.5), 0.08


def h(a: str, b: str | int, seed: int = SEED) -> str:
    x = f"((({a}) % 65521 + 7 * (({a}) // 65521)) * 8191 + ({b}) * 131 + {seed * 31 + 7}) % 65521"
    for _ in range(2):
        x = f"(({x}) * ({x}) + 12345 * ({x}) + 67) % 65521"
    return f"({x})"


def term(x: str, p: float) -> str:
    return x if p == 1 else f"{x} * {x}" if p == 2 else f"pow({x}, {p}.0)"


def total(x: str, p: float) -> str:
    """Norm of the grouped gaps x."""
    if math.isinf(p):
        return f"max({x})"
    s = f"sum({term(x, p)})"
    return s if p == 1 else f"sqrt({s})" if p == 2 else f"pow({s}, 1.0 / {p})"


def phi(x: str) -> str:
    z = f"(abs({x}) / {math.sqrt(2)!r})"
    t = f"(1 / (1 + {ERF_P} * {z}))"
    poly = repr(ERF[-1])
    for c in reversed(ERF[:-1]):
        poly = f"({poly} * {t} + ({c!r}))"
    half = f"({poly} * {t} * exp(-{z} * {z}) / 2)"
    return f"(CASE WHEN {x} >= 0 THEN 1 - {half} ELSE {half} END)"


def buckets(n: int) -> str:
    return f"""o AS (SELECT o_custkey AS obj_id, CAST(o_orderdate AS DATE) AS day, CAST(round(o_totalprice * 100) AS BIGINT) AS cents FROM orders),
sp AS (SELECT min(day) AS d0, max(day) AS d1 FROM o),
ob AS (SELECT obj_id, CAST(floor(date_diff('day', d0, day) * {n} / (date_diff('day', d0, d1) + 1)) AS BIGINT) AS b, cents FROM o, sp)"""


LETTERS = "abcdefghijklmnopqrstuvwxyz"


def _density() -> str:
    lens = [f"length(t) - length(replace(replace(t, '{c}', ''), '{c.upper()}', ''))" for c in LETTERS]
    lens += ["length(t) - length(regexp_replace(t, '[0-9]', '', 'g'))"] + [f"length(t) - length(replace(t, chr({ord(c)}), ''))" for c in " \n.,"]
    return f"dc AS (SELECT doc_id AS obj_id, length(t) AS n, [{', '.join(lens)}] AS k FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents))"


DENSITY = "SELECT obj_id, dim, CASE WHEN n = 0 THEN 0.0 WHEN dim = 31 THEN (n - list_sum(k)) / n ELSE k[dim + 1] / n END AS raw FROM dc, range(32) r(dim)"


def raw(name: str, n: int = N) -> str:
    """CTEs that end in raw(obj_id, dim, raw)."""
    if name == "emb":
        return f"raw AS (SELECT vec_id AS obj_id, dim, CAST(embedding[dim + 1] AS DOUBLE) AS raw FROM embeddings, range({n}) r(dim))"
    if name == "cust":
        return f"{buckets(n)},\nraw AS (SELECT obj_id, dim, CAST(sum(CASE WHEN b <= dim THEN cents ELSE 0 END) AS DOUBLE) AS raw FROM ob, range({n}) r(dim) GROUP BY obj_id, dim)"
    if name == "level":
        return f"""{buckets(n)},
mean AS (SELECT CAST(trunc(sum(cents) / (count(DISTINCT obj_id) * {n})) AS BIGINT) AS mean FROM ob),
raw AS (SELECT obj_id, dim, CAST(any_value(base) + sum(CASE WHEN b <= dim THEN cents ELSE 0 END) - (dim + 1) * any_value(mean) AS DOUBLE) AS raw
  FROM ob JOIN (SELECT c_custkey, CAST(500 * round(c_acctbal * 100) AS BIGINT) AS base FROM customer) ON obj_id = c_custkey, mean, range({n}) r(dim) GROUP BY obj_id, dim)"""
    if name == "density":
        return f"{_density()},\nraw AS ({DENSITY})"
    if name == "pairs":
        return f"""{_density()},
one AS ({DENSITY}),
rk AS (SELECT obj_id, row_number() OVER (ORDER BY {h('obj_id', 5)}, obj_id) - 1 AS r FROM dc),
raw AS (SELECT a.obj_id, o.dim + 32 * s.s AS dim, o.raw FROM rk a, range(2) s(s) JOIN rk b ON b.r = a.r + s.s JOIN one o ON o.obj_id = b.obj_id
  WHERE a.r % 2 = 0 AND a.r + 1 < (SELECT count(*) FROM rk) AND o.dim + 32 * s.s < {n})"""
    if name == "walk":
        return f"""wk AS (SELECT l_suppkey AS sk, row_number() OVER w AS r, sum(CAST(2 * l_quantity - 51 AS BIGINT)) OVER (w ROWS UNBOUNDED PRECEDING) AS s FROM lineitem
  WINDOW w AS (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_quantity)),
len AS (SELECT sk, max(r) AS len FROM wk GROUP BY sk),
raw AS (SELECT sk * 100000 + st AS obj_id, r - 1 - st AS dim, CAST(s AS DOUBLE) AS raw
  FROM wk JOIN len USING (sk), LATERAL (SELECT unnest(range(0, len - {n} + 1, 8)) AS st) WHERE r - 1 >= st AND r - 1 < st + {n})"""
    if name == "part":
        flags = "".join(f", count(*) FILTER (WHERE f = '{f}'), coalesce(sum(q) FILTER (WHERE f = '{f}'), 0), coalesce(sum(c) FILTER (WHERE f = '{f}'), 0), coalesce(sum(d) FILTER (WHERE f = '{f}'), 0)" for f in "ANR")
        return f"""li AS (SELECT l_partkey AS pk, l_returnflag AS f, CAST(l_quantity AS BIGINT) AS q, CAST(round(l_extendedprice * 100) AS BIGINT) AS c, CAST(round(l_discount * 100) AS BIGINT) AS d, CAST(round(l_tax * 100) AS BIGINT) AS x FROM lineitem),
pm AS (SELECT pk, [count(*), sum(q), min(q), max(q), sum(c), min(c), max(c), sum(d), min(d), max(d), sum(x), max(x){flags}] AS k FROM li GROUP BY pk),
raw AS (SELECT pk AS obj_id, dim, CAST(k[dim + 1] AS DOUBLE) AS raw FROM pm, range(24) r(dim))"""
    if name == "user":
        return """kd AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS e FROM (SELECT DISTINCT event_type FROM events) ORDER BY event_type LIMIT 5),
ev AS (SELECT user_id, e, CAST(round(value * 100) AS BIGINT) AS cents, coalesce(TRY_CAST(json_extract_string(props, '$.k') AS BIGINT), 0) AS k FROM events LEFT JOIN kd USING (event_type)),
raw AS (SELECT user_id AS obj_id, dim, CAST(CASE WHEN dim < 5 THEN count(*) FILTER (WHERE e = dim) WHEN dim < 10 THEN coalesce(sum(cents) FILTER (WHERE e = dim - 5), 0) ELSE sum(k) END AS DOUBLE) AS raw FROM ev, range(11) r(dim) GROUP BY user_id, dim)"""
    raise ValueError(name)


def base(name: str = "cust", n: int = N) -> str:
    """... and c(obj_id, dim, val), normalised."""
    return f"""{raw(name, n)},
rng AS (SELECT dim, min(raw) AS lo, max(raw) AS hi FROM raw GROUP BY dim),
c AS MATERIALIZED (SELECT obj_id, dim, CASE WHEN hi > lo THEN (raw - lo) / (hi - lo) ELSE 0.0 END AS val FROM raw JOIN rng USING (dim)),
objs AS (SELECT DISTINCT obj_id FROM c)"""


def pivots(m: int = M) -> str:
    return f"piv AS (SELECT obj_id, row_number() OVER (ORDER BY hh, obj_id) - 1 AS piv_no FROM (SELECT obj_id, {h('obj_id', 7)} AS hh FROM objs ORDER BY hh, obj_id LIMIT {m})),\npc AS (SELECT piv_no, dim, val FROM piv JOIN c USING (obj_id))"


def scores(p: float = 2, kmin: int = KMIN, kmax: int = KMAX) -> str:
    """rk: ordered gaps with prefix norms; sc(obj_id, piv_no, lo, hi)."""
    if math.isinf(p):
        up, dn, hi = "gap", "max(gap) OVER (PARTITION BY obj_id, piv_no)", "max(dn / r)"
    else:
        run = lambda w: f"sum({term('gap', p)}) OVER ({w} ROWS UNBOUNDED PRECEDING)"
        root = lambda x: x if p == 1 else f"sqrt({x})" if p == 2 else f"pow({x}, 1.0 / {p})"
        up, dn, hi = root(run("u")), root(run("d")), "max(dn / rd)"
    return f"""gp AS (SELECT a.obj_id, b.piv_no, a.dim, abs(a.val - b.val) AS gap FROM c a JOIN pc b USING (dim)),
rk AS (SELECT obj_id, piv_no, dim, gap, row_number() OVER u AS r, row_number() OVER d AS rd, {up} AS up, {dn} AS dn FROM gp
  WINDOW u AS (PARTITION BY obj_id, piv_no ORDER BY gap, dim), d AS (PARTITION BY obj_id, piv_no ORDER BY gap DESC, dim)),
sc AS MATERIALIZED (SELECT obj_id, piv_no, min(up / r) FILTER (WHERE r BETWEEN {kmin} AND {kmax}) AS lo,
  {hi} FILTER (WHERE {'r' if math.isinf(p) else 'rd'} BETWEEN {kmin} AND {kmax}) AS hi FROM rk GROUP BY obj_id, piv_no)"""


def one_query(p: float = 2, dims=QDIMS, vals=QVALS, eps: float = QEPS) -> str:
    """qd(dim, q), lq(piv_no, lq), dist(obj_id, dist) for the fixed query."""
    rows = ", ".join(f"({d}, {v!r})" for d, v in zip(dims, vals, strict=True))
    return f"""qd(dim, q) AS (VALUES {rows}),
dist AS (SELECT obj_id, {total('abs(val - q)', p)} AS dist FROM c JOIN qd USING (dim) GROUP BY obj_id),
qq AS (SELECT {len(dims)} AS k, {eps!r} AS eps)"""


def one_lq(p: float = 2) -> str:
    return f"lq AS (SELECT piv_no, {total('abs(val - q)', p)} AS lq FROM pc JOIN qd USING (dim) GROUP BY piv_no)"


SLACK = "1e-9 * (1 + lq + eps)"


def batch(p: float = 2, n: int = N, count: int = Q, kmin: int = KMIN, kmax: int = KMAX, mu: float = MU, sigma: float = SIGMA) -> str:
    """qry(qid, k, eps, part), qx(qid, dim, q), bl(qid, piv_no, lq)."""
    tot = " + ".join(h("obj_id", 1000 + j) for j in range(12))
    return f"""qt AS (SELECT obj_id, row_number() OVER (ORDER BY hh, obj_id) - 1 AS rank FROM (SELECT obj_id, {h('obj_id', 0)} AS hh FROM objs ORDER BY hh, obj_id LIMIT {count})),
qry AS MATERIALIZED (SELECT obj_id AS qid, {kmin} + {h('obj_id', 1)} % {kmax - kmin + 1} AS k, greatest(0.0, {mu!r} + {sigma!r} * (({tot}) / 65521.0 - 6)) AS eps,
  CASE WHEN rank % 2 = 0 THEN 'train' ELSE 'test' END AS part FROM qt),
qo AS (SELECT qid, k, dim, row_number() OVER (PARTITION BY qid ORDER BY {h('qid', '100 + dim')}, dim) AS r FROM qry, range({n}) d(dim)),
qx AS MATERIALIZED (SELECT qid, qo.dim, c.val AS q FROM qo JOIN c ON c.obj_id = qid AND c.dim = qo.dim WHERE r <= k)"""


def batch_lq(p: float = 2) -> str:
    return f"bl AS MATERIALIZED (SELECT qid, piv_no, {total('abs(val - q)', p)} AS lq FROM pc JOIN qx USING (dim) GROUP BY qid, piv_no)"


def batch_dist(p: float = 2) -> str:
    return f"bd AS MATERIALIZED (SELECT qid, obj_id, {total('abs(val - q)', p)} AS dist FROM c JOIN qx USING (dim) GROUP BY qid, obj_id)"


#: Tests of each (query, object, pivot); x(qid, k, eps, obj_id, by_hi, by_lo).
FLAGS = f"""fl AS MATERIALIZED (SELECT qid, k, obj_id, piv_no, k * hi < lq - eps - {SLACK} AS by_hi, k * lo > lq + eps + {SLACK} AS by_lo
  FROM qry JOIN bl USING (qid) JOIN sc USING (piv_no)),
kept AS (SELECT qid, any_value(k) AS k, obj_id, NOT bool_or(by_hi OR by_lo) AS kept FROM fl GROUP BY qid, obj_id)"""


def sql(final: str, *parts: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n" + final
