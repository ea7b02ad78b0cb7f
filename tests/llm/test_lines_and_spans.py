"""Line dedup, substring dedup, secrets, PII and decontamination against brute force."""

import base64
import hashlib
import re
import time
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from subrange.llm import decontaminate as DC
from subrange.llm import line_dedup as LD
from subrange.llm import pii as PI
from subrange.llm import queries as Q
from subrange.llm import secrets as SE
from subrange.llm import substrings as SS


def sha(x):
    return hashlib.sha256(x if isinstance(x, bytes) else x.encode()).hexdigest()


@pytest.mark.parametrize("name", ["op2_line_dedup", "op6_jaccard_join", "op8_substring_dedup", "op9_decontaminate"])
def test_sql_twins(spark, sf_dir, name):
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    want = con.sql(Q.ORACLES[name])
    got = Q.QUERIES[name](spark, sf_dir).select(want.columns)
    assert sorted(map(tuple, got.collect())) == sorted(want.fetchall())


def dropped_lines(rows, least=20, most=3):
    keys = defaultdict(list)
    for i, t in rows:
        for k in {x.strip().lower() for x in t.encode().split(b"\n")}:
            if len(k.decode()) >= least:
                keys[k].append(i)
    out = []
    for i, t in rows:
        lines = t.encode().split(b"\n")
        kept = [x for x in lines if not (len(keys[x.strip().lower()]) >= most and max(keys[x.strip().lower()]) != i)]
        out.append((i, len(lines), len(lines) - len(kept), b"\n".join(kept).decode()))
    return sorted(out)


@pytest.mark.parametrize("limit", [64 << 20, 0])
def test_lines_by_broadcast_and_by_join(spark, limit):
    common = "This line is common to all of them"
    rows = [(i, f"{common}\nunique text of document number {i}\nshort\n  {common.upper()} ") for i in range(9)] + [(20, "short\nshort"), (21, "")]
    t = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = LD.dedup_lines(t, broadcast_bytes=limit).select("doc_id", "n_lines", "n_dropped", "text")
    assert sorted(map(tuple, got.collect())) == dropped_lines(rows)


def test_lines_edges(edge):
    got = LD.dedup_lines(edge)
    assert got.count() == edge.count()
    assert {(r.n_lines, r.n_dropped, r.text) for r in got.where("doc_id in (1, 2)").collect()} == {(1, 0, "")}
    assert LD.dedup_lines(edge.where("false")).count() == 0


def covered(rows, window):
    seen = Counter(tuple(w[j : j + window]) for _, w in rows for j in range(len(w) - window + 1))
    out = {}
    for i, w in rows:
        gone = set()
        for j in range(len(w) - window + 1):
            if seen[tuple(w[j : j + window])] > 1:
                gone |= set(range(j, j + window))
        out[i] = [x for k, x in enumerate(w) if k not in gone]
    return out


@pytest.mark.parametrize("limit", [48 << 20, 0])
def test_substrings(spark, docs, texts, limit):
    rows = [(i, t.encode().split()) for i, t in texts.items()] + [(9001, b"x y".split() * 60), (9002, b"solo".split() * 35)]
    t = docs.select("doc_id", "text").union(spark.createDataFrame([(9001, "x y " * 60), (9002, "solo " * 35)], "doc_id long, text string")).repartition(5)
    want = covered(rows, 35)
    for r in SS.dedup_substrings(t, broadcast_bytes=limit).collect():
        assert r.text.encode().split() == want[r.doc_id]
        assert r.n_words - r.n_removed == len(want[r.doc_id])


@pytest.mark.parametrize("case", ["crowded", "no filters", "shuffled"])
def test_substrings_other_ways(spark, docs, texts, case, monkeypatch):
    """Anchors dealt by whole windows; automata without any filter before them; all by shuffles."""
    ids = sorted(texts)[:300]
    t = docs.select("doc_id", "text").where(F.col("doc_id").isin(ids)).repartition(3)
    want = covered([(i, texts[i].encode().split()) for i in ids], 35)
    if case == "no filters":
        monkeypatch.setattr(SS.C, "suspected", lambda packed, h: h == h)
    if case == "shuffled":
        monkeypatch.setattr(SS, "BROADCAST_BYTES", -1)
    got = SS.dedup_substrings(t, broadcast_bytes=-1 if case == "shuffled" else 1 << 20, crowded=0 if case == "crowded" else 1000)
    assert {r.doc_id: r.text.encode().split() for r in got.collect()} == want


def test_substrings_edges_and_reference(spark, edge):
    got = {(r.doc_id, r.n_words, r.n_removed) for r in SS.dedup_substrings(edge).collect()}
    assert {(1, 0, 0), (4, 1, 0), (6, 30_000, 30_000), (7, 30_000, 30_000)} <= got
    assert SS.dedup_substrings(edge.where("false")).count() == 0
    ref = spark.createDataFrame([(" ".join(f"r{i}" for i in range(50)),), (None,)], "text string")
    t = spark.createDataFrame([(1, "a b " + " ".join(f"r{i}" for i in range(5, 45)) + " c"), (2, " ".join(f"r{i}" for i in range(34)))], "doc_id long, text string")
    got = {r.doc_id: r.text for r in SS.match_reference(t, ref, shard_bytes=60).collect()}
    assert got[1] == "a b c"
    assert got[2].startswith("r0")


def test_automaton_counts_occurrences():
    a = SS.Automaton([[1, 2, 3, 4], [2, 3, 4, 5], [6, 7, 8, 9]], [1, 1, 2])
    assert a.spans([1, 2, 3, 4], 3, 2) == [(1, 4)]
    assert a.spans([2, 3, 4, 5], 3, 2) == [(0, 3)]
    assert a.spans([6, 7, 8, 9], 3, 2) == [(0, 4)]
    assert SS.Automaton([[1, 1, 1, 1]]).spans([1, 1, 1, 1], 3, 2) == [(0, 4)]


def test_automaton_spans():
    a = SS.Automaton([[1, 2, 3, 4, 5], [7, 8, 9]])
    assert a.spans([9, 1, 2, 3, 4, 0, 7, 8, 9], 3) == [(1, 5), (6, 9)]
    assert a.spans([4, 5, 7, 8], 3) == []


def der(tag, body):
    n = len(body)
    head = bytes([n]) if n < 128 else bytes([0x81, n]) if n < 256 else bytes([0x82, n >> 8, n & 255])
    return bytes([tag]) + head + body


def test_secrets(spark, docs, texts, edge):
    key = der(0x30, der(2, b"\0") + der(2, b"\xab" * 129) + der(2, b"\1\0\1"))
    b64, hexed = base64.b64encode(key).decode(), key.hex().upper()
    enc = lambda x: base64.urlsafe_b64encode(x).decode().rstrip("=")
    jwt = f"{enc(b'{"alg": "HS256"}')}.{enc(b'{"sub": 1}')}.{enc(b's' * 32)}"
    broken = base64.b64encode(key[:-1]).decode()
    ssh = base64.b64encode(b"\0\0\0\x07ssh-rsa\0\0\0\x03\1\0\1\0\0\0\x20" + b"q" * 32).decode()
    pem = "-----BEGIN RSA PRIVATE KEY-----\n" + b64[:64] + "\n" + b64[64:] + "\n-----END RSA PRIVATE KEY-----"
    kinds = lambda t: {x.split(":")[0] for x in SE.listed(sum(SE.scan(t), [])).split(",") if x}
    assert kinds(f"see {b64} here") == {"der"}
    assert kinds(f"ä {hexed}") == {"der"}
    assert kinds(broken) == set()
    assert kinds(jwt) == {"jwt"}
    assert kinds(jwt.replace("eyJ", "eyX")) == set()
    assert kinds(ssh) == {"ssh"}
    assert "pem" in kinds(pem)
    base = [("assign", re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A | re.I), lambda m: len(m[2]) >= 6), ("access", re.compile("AKIA[A-Z0-9]+"), lambda m: len(m[0]) >= 20), ("hex", re.compile("[0-9a-f]+"), lambda m: len(m[0]) >= 24)]
    for r in SE.scan_secrets(docs.select("doc_id", "text")).collect():
        want = sorted((m.start(), i, f"{k}:{m.start()}:{m.end()}") for i, (k, p, ok) in enumerate(base) for m in p.finditer(texts[r.doc_id]) if ok(m))
        assert r.base_sha256 == sha(",".join(x[2] for x in want))
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(x[1] == i for x in want) for i in range(3))
        assert {x[2] for x in want} <= set(r.spans.split(","))
    assert {r.spans for r in SE.scan_secrets(edge).where("doc_id in (1, 2)").collect()} == {""}
    assert SE.scan_secrets(edge.where("false")).count() == 0


def test_pii(spark, docs, texts, edge):
    extra = spark.createDataFrame([(5001, "a.b@c.de.f x@y +49 (30) 123-456789, 4111 1111 1111 1111 and 1.2.3.400 ü 10.0.0.255"), (5002, "call (212) 555-0142 or mail bob (at) site (dot) org, order 212-555-0142"), (5003, "1 " * 4000 + "9" * 6000)], "doc_id long, text string")
    t = docs.select("doc_id", "text").union(extra)
    model = PI.fit_candidates(spark)
    own = dict(texts) | {r.doc_id: r.text for r in extra.collect()}
    email, ip = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
    card, phone = re.compile(r"[0-9]([\x20-]?[0-9])+"), re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

    def luhn(s):
        d = [int(c) for c in s if c.isdigit()][::-1]
        return 12 <= len(d) <= 19 and sum(x if i % 2 == 0 else sum(divmod(2 * x, 10)) for i, x in enumerate(d)) % 10 == 0

    checks = (lambda s: True, lambda s: all(int(p) <= 255 for p in s.split(".")), luhn, lambda s: 9 <= sum(map(str.isdigit, s)) <= 15)
    rows = PI.find_pii(t, model).collect()
    for r in rows:
        want = sorted((m.start(), i, f"{PI.KINDS[i]}:{m.start()}:{m.end()}") for i, p in enumerate((email, ip, card, phone)) for m in p.finditer(own[r.doc_id]) if checks[i](m[0]))
        assert r.base_sha256 == sha(",".join(x[2] for x in want)), r.doc_id
        assert {x[2] for x in want} <= set(r.spans.split(","))
    found = {r.doc_id: r.spans for r in rows}
    assert "phone_local:5:19" in found[5002]
    assert {s for r in rows for s in r.selected.split(",")} <= {s for r in rows for s in r.spans.split(",")}
    assert all(r.n_spans == len([s for s in r.spans.split(",") if s]) for r in rows)
    assert "email_spelled" in found[5002]
    assert found[5002].count("phone_local") == 1
    plan = PI.find_pii(t, model)._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow", plan)
    clean = PI.redact(PI.find_pii(extra.where("doc_id = 5001"), model)).first().text
    assert clean.startswith("[EMAIL] x@y [PHONE], [CARD] and 1.2.3.400 ü [IP]")
    assert {r.spans for r in PI.find_pii(edge, model).where("doc_id in (1, 2)").collect()} == {""}
    assert PI.find_pii(edge.where("false"), model).count() == 0


def test_pii_trees_on_fresh_examples(spark):
    """Precision and recall of every kind on examples that neither trees nor thresholds have seen."""
    trees, least = PI.fit_candidates(spark)
    _, y, x = PI.example_features(spark, PI.examples(777, 100))
    good = PI.odds_of(trees, x) >= np.array(least)[x[:, 0].astype(int)]
    for k, kind in enumerate(PI.KINDS):
        own = x[:, 0] == k
        assert y[own & good].mean() >= 0.85, kind
        assert good[own & (y == 1)].mean() >= 0.8, kind


def test_pii_long_runs_and_many_matches(spark):
    model = PI.fit_candidates(spark)
    long = spark.range(1).select(F.concat(F.lit("1.2.3 a@b.c "), F.repeat(F.lit("7"), 1_000_000), F.lit(" a.b@c.de_f@g.hi 1.2.3.4.5.6.7.8")).alias("text"))
    began = time.perf_counter()
    row = PI.find_pii(long, model).first()
    assert (row.n_email, row.n_ip, row.n_card) == (3, 2, 0)
    assert time.perf_counter() - began < 30
    many = PI.find_pii(spark.range(1).select(F.repeat(F.lit("a@b.cd 1.2.3.4 "), 1000).alias("text")), model).first()
    assert (many.n_email, many.n_ip, many.n_spans) == (1000, 1000, 2000)
    assert many.spans.split(",")[-1] == "ip:14992:14999"


def test_decontamination_by_blocks(spark, docs, sf_dir):
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    names = ["doc_id", "n_words", "n_hit", "item_ids", "contaminated"]
    one = DC.find_benchmark(docs, bench).select(names).collect()
    many = DC.find_benchmark(docs, bench, block_bytes=2000).select(names).collect()
    assert sorted(one) == sorted(many)
    assert any(r.contaminated for r in one)


def test_decontamination_short_items_and_edges(spark, edge):
    items = [("a", "Hello"), ("b", "two words"), ("c", "--"), ("d", None), (None, "one"), ("e", "two  WORDS!")]
    bench = spark.createDataFrame(items, "item_id string, text string")
    t = spark.createDataFrame([(1, "say hello, two-words"), (2, "helloo twowords"), (3, None)], "doc_id long, text string")
    got = {r.doc_id: (r.n_words, r.n_hit, r.item_ids) for r in DC.find_benchmark(t, bench).collect()}
    assert got == {1: (4, 3, ["a", "b", "e"]), 2: (2, 0, []), 3: (0, 0, [])}
    kept = DC.decontaminate(edge, bench)
    assert kept.columns == edge.columns
    assert kept.count() == edge.count()
    assert DC.find_benchmark(edge.where("false"), bench).count() == 0
    assert DC.find_benchmark(t, bench.where("false")).where("contaminated").count() == 0
    assert F is not None
