"""Language ID, SentencePiece, shards, Jaccard join, quality rules and the pipeline."""

import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from subrange.llm import language_id as LI
from subrange.llm import quality as QU
from subrange.llm import queries as Q
from subrange.llm import sentencepiece as SP
from subrange.llm import sharding as SH
from subrange.llm import similar as SI


def test_language_accuracy_and_edges(spark, sf_dir, docs, edge):
    got = Q.op1_language_id(spark, sf_dir).join(docs.select("doc_id", "lang"), "doc_id")
    held = got.where("held_out")
    assert held.where("lang = lang_pred").count() >= 0.95 * held.count() > 0
    assert got.where("score < 0 or score > 1").count() == 0
    model = LI.fit_languages(LI.training_rows(docs).select("doc_id", "text", "lang"))
    rows = LI.identify_languages(edge, model).collect()
    assert len(rows) == edge.count()
    assert {(r.lang_pred, r.score, r.rejected) for r in rows if r.doc_id in (1, 2, 3)} == {("und", 0.0, True)}
    empty = LI.fit_languages(docs.where("false").select("doc_id", "text", "lang"))
    assert {r.lang_pred for r in LI.identify_languages(docs.limit(5), empty).collect()} == {"und"}
    assert LI.identify_languages(edge.where("false"), model).count() == 0


@pytest.fixture(scope="module")
def vocabulary():
    return SP.load_vocabulary()


def test_pieces_against_a_library(vocabulary, texts):
    public, sentencepiece, tokenizers = (pytest.importorskip(x) for x in ("_tokenizer_assets", "sentencepiece", "tokenizers"))
    sp = sentencepiece.SentencePieceProcessor(model_file=public.path("piece_bpe_32k.model"))
    score = dict(zip(vocabulary.ids.tolist(), vocabulary.scores.tolist(), strict=True))
    table = [(sp.id_to_piece(i), score.get(i, -1000.0)) for i in range(sp.get_piece_size())]
    lib = tokenizers.Tokenizer(tokenizers.models.Unigram(table, unk_id=0, byte_fallback=True))
    for t in list(texts.values())[:60] + ["  two  spaces ", "日本語 🎉 ok", "a" * 300, "\n\n\t tab"]:
        if not t or SP.MARKER in t:
            continue
        want = lib.encode(SP.MARKER + t.replace(" ", SP.MARKER), add_special_tokens=False).ids
        raw = np.frombuffer(t.encode(), np.uint8)
        got, _ = SP.encode_chunk(raw, np.array([0, len(raw)]), vocabulary)
        cost = lambda ids: sum(score.get(int(i), 0.0) for i in ids)
        assert len(want) == len(got)
        assert cost(want) == pytest.approx(cost(got), abs=1e-6)


def test_long_and_short_units_agree(vocabulary):
    unit = (" unbelievable日本" * 3)[:48].encode()[:45]
    unit = unit.decode("utf-8", "ignore").replace(" ", "").encode()
    ids, n = SP._many_units(np.frombuffer(unit, np.uint8), np.array([0]), np.array([len(unit)]), vocabulary)
    assert ids.tolist() == SP._one_unit(unit, vocabulary)
    assert n.tolist() == [len(ids)]


def test_round_trip(spark, sf_dir, edge, vocabulary):
    assert Q.op4_sentencepiece(spark, sf_dir).where("not exact").count() == 0
    both = SP.decode(SP.encode(edge, vocabulary), vocabulary).collect()
    assert all(r.decoded == (r.text or "") for r in both)
    assert {len(r.ids) for r in both if r.doc_id in (1, 2)} == {0}
    odd = spark.createDataFrame([(None,), ([-1, 10**6],)], "ids array<int>")
    assert {r.decoded for r in SP.decode(odd, vocabulary).collect()} == {""}
    assert SP.encode(edge.where("false"), vocabulary).count() == 0


@pytest.mark.parametrize("law", ["rows", "bytes"])
def test_shards(docs, edge, law):
    for t in (docs, edge):
        rows = SH.hilbert_shards(t, law=law, rows_each=17).collect()
        assert len(rows) == t.count()
        by = {}
        for r in rows:
            by.setdefault(r.shard, []).append(r)
        for own in by.values():
            assert sorted(r.slot for r in own) == list(range(len(own)))
        counts = [len(by.get(s, [])) for s in range(16)]
        if law == "rows":
            assert max(counts) - min(counts) <= 1
        else:
            sizes = [sum(r.size for r in by.get(s, [])) for s in range(16)]
            assert max(sizes) <= sum(sizes) / 16 + max(r.size for r in rows)
        order = [r.place for r in sorted(rows, key=lambda r: (r.shard, r.slot))]
        assert order == sorted(order)
    assert SH.hilbert_shards(edge.where("false"), law=law).count() == 0


def test_curve_is_one_walk():
    cells = sorted((SH.hilbert_place([x, y, z], 2), (x, y, z)) for x in range(4) for y in range(4) for z in range(4))
    assert [p for p, _ in cells] == list(range(64))
    assert all(sum(abs(a - b) for a, b in zip(c, d, strict=True)) == 1 for (_, c), (_, d) in zip(cells, cells[1:], strict=False))


def test_written_shards(docs, spark, tmp_path):
    told = SH.write_shards(docs, str(tmp_path / "shards")).collect()
    assert sum(r.n for r in told) == docs.count() == spark.read.parquet(str(tmp_path / "shards")).count()


def brute_components(rows, k, percent):
    sets, parent = [], list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set())
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                parent[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        least[find(i)] = min(least.get(find(i), d), d)
    return {d: (len(sets[i]), least[find(i)]) for i, (d, _) in enumerate(rows)}


@pytest.mark.parametrize(("k", "percent"), [(3, 90), (5, 80), (2, 60)])
def test_jaccard_components(spark, k, percent):
    rng = np.random.default_rng(5)
    base = [f"w{x}" for x in rng.integers(0, 400, 120)]
    rows = []
    for i in range(60):
        w = list(base)
        for at in rng.integers(0, 120, rng.integers(0, 5)):
            w[at] = f"x{rng.integers(0, 5)}"
        rows.append((i, " ".join(w)))
    rows += [(100 + i, " ".join(f"v{x}" for x in rng.integers(0, 60, rng.integers(0, 30)))) for i in range(60)]
    rows += [(200, "one"), (201, "One"), (202, ""), (203, None)]
    t = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in SI.jaccard_components(t, k, percent).collect()}
    assert got == brute_components(rows, k, percent)


def test_jaccard_edges(edge):
    got = SI.jaccard_components(edge).collect()
    assert len(got) == edge.count()
    assert {r.component_id for r in got if r.doc_id in (6, 7)} == {6}
    assert {(r.n_shingles, r.component_id) for r in got if r.doc_id == 1} == {(0, 1)}
    kept = SI.one_of_each(edge)
    assert kept.columns == edge.columns
    assert Counter(r.doc_id for r in kept.collect()) == Counter([None, 1, 2, 3, 4, 6, 8, 9])
    assert SI.jaccard_components(edge.where("false")).count() == 0


def test_quality(spark, sf_dir, texts, edge):
    rows = Q.op10_quality_rules(spark, sf_dir).collect()
    for r in rows:
        t = texts[r.doc_id]
        w = [x.decode() for x in t.encode().split()]
        grams = list(zip(w, w[1:], w[2:], strict=False))
        n = Counter(grams)
        again = {j for i, g in enumerate(grams) if n[g] > 1 for j in (i, i + 1, i + 2)}
        lines = [x for x in t.split("\n") if x.encode().strip()]
        want = (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(again))
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (len(w) < 50 or 100 * len(again) > 50 * len(w))
        assert not (r.base_failed and r.kept)
    assert 0.5 * len(rows) < sum(r.kept for r in rows) < len(rows)
    assert not re.search("Python|Pandas|Arrow", Q.op10_quality_rules(spark, sf_dir)._jdf.queryExecution().toString())
    got = QU.judge_quality(edge).collect()
    assert len(got) == edge.count()
    assert QU.judge_quality(edge.where("false")).count() == 0


def test_outliers_are_rejected(spark):
    rng = np.random.default_rng(2)
    rows = [(i, " ".join(f"w{x}" for x in rng.integers(0, 10**6, int(rng.integers(80, 300)))), "en", "s") for i in range(300)]
    rows += [(1000 + i, " ".join(f"$$$w{x}###" for x in rng.integers(0, 10**6, 150)), "en", "s") for i in range(20)]
    t = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    kept = {r.doc_id for r in QU.judge_quality(t).where("kept").collect()}
    assert len(kept & set(range(300))) >= 298
    assert not kept & set(range(1000, 1020))


def test_pipeline(spark, sf_dir, docs):
    import corpus_pipeline as P
    from subrange.llm import common as C

    rows = docs
    for name, stage in P.STAGES[:-1]:
        after = C.stored(stage(spark, rows, sf_dir), name)
        assert after.columns == docs.columns
        assert 0 < after.count() <= rows.count()
        rows = after
    last = P.STAGES[-1][1](spark, rows, sf_dir)
    run = P.run(spark, sf_dir)
    key = lambda t: sorted((r.doc_id, len(r.ids), r.n_chars) for r in t.collect())
    assert key(last) == key(run)
    assert run.where(F.length("text") != F.col("n_chars")).count() == 0
