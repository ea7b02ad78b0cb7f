"""The operators' queries: thin digests of what the operators return."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subrange.llm.common import tables


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.line_dedup import dedup_lines

    docs = tables(spark, sf_dir, "documents").select("doc_id", "text")
    return dedup_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.secrets import scan_secrets

    docs = tables(spark, sf_dir, "documents").select("doc_id", "text")
    return scan_secrets(docs).drop("text")


def op5_hilbert_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.sharding import hilbert_shards

    docs = tables(spark, sf_dir, "documents").select("doc_id", "lang", "source", "text")
    cut = hilbert_shards(docs)
    return cut.select("doc_id", "size", "text_crc32", "law", "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "place")


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.decontaminate import find_benchmark

    docs = tables(spark, sf_dir, "documents").select("doc_id", "text")
    found = find_benchmark(docs, tables(spark, sf_dir, "benchmark"))
    n_items = F.size("item_ids").cast("long").alias("n_items")
    digest = F.sha2(F.array_join("item_ids", ","), 256).alias("items_sha256")
    return found.select("doc_id", "n_words", "n_hit", n_items, digest, "contaminated")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.language_id import fit_languages, identify_languages, training_rows

    docs = tables(spark, sf_dir, "documents")
    model = fit_languages(training_rows(docs).select("doc_id", "text", "lang"))
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    found = identify_languages(docs.select("doc_id", "text"), model)
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "rejected")


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.sentencepiece import decode, encode, load_vocabulary

    vocabulary = load_vocabulary()
    docs = tables(spark, sf_dir, "documents").select("doc_id", "text")
    both = decode(encode(docs, vocabulary), vocabulary)
    exact = F.col("decoded") == F.coalesce("text", F.lit(""))
    return both.select("doc_id", F.size("ids").cast("long").alias("n_pieces"), F.xxhash64("ids").alias("ids_hash"), exact.alias("exact"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.quality import judge_quality

    return judge_quality(tables(spark, sf_dir, "documents"))


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.pii import find_pii

    return find_pii(tables(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")


def op6_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.similar import jaccard_components

    return jaccard_components(tables(spark, sf_dir, "documents").select("doc_id", "text"))


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subrange.llm.substrings import dedup_substrings

    docs = tables(spark, sf_dir, "documents").select("doc_id", "text")
    return dedup_substrings(docs).select("doc_id", "n_words", "n_removed", F.sha2("text", 256).alias("kept_sha256"))


QUERIES = {f.__name__: f for f in (op1_language_id, op2_line_dedup, op3_secrets, op4_sentencepiece, op5_hilbert_shards, op6_jaccard_join, op7_pii, op8_substring_dedup, op9_decontaminate, op10_quality_rules)}

ORACLES = {
    "op2_line_dedup": r"""
WITH lines AS (
  SELECT doc_id, u.i AS i, u.line AS line,
         lower_ascii AS k
  FROM (SELECT doc_id, unnest(list_transform(string_split(coalesce(text, ''), chr(10)),
                 lambda x, i: {'i': i, 'line': x})) AS u FROM documents) t,
  LATERAL (SELECT translate(trim(u.line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                  'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS lower_ascii)),
reps AS (
  SELECT k, max(doc_id) AS keep_id FROM lines WHERE length(k) >= 20
  GROUP BY k HAVING count(DISTINCT doc_id) >= 3),
flagged AS (
  SELECT l.doc_id, l.i, l.line, r.k IS NOT NULL AND l.doc_id <> r.keep_id AS gone
  FROM lines l LEFT JOIN reps r ON l.k = r.k)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM flagged GROUP BY doc_id""",
    "op6_jaccard_join": r"""
WITH RECURSIVE split AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
           '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w FROM documents),
words AS (SELECT doc_id, len(w) AS n, unnest(w) AS word, generate_subscripts(w, 1) AS k FROM split),
runs AS (
  SELECT doc_id, n, k, word, lead(word, 1) OVER d AS second, lead(word, 2) OVER d AS third
  FROM words WINDOW d AS (PARTITION BY doc_id ORDER BY k)),
grams AS MATERIALIZED (
  SELECT DISTINCT doc_id, concat_ws(' ', word, second, third) AS g
  FROM runs WHERE third IS NOT NULL OR (n < 3 AND k = 1)),
sizes AS (SELECT doc_id, count(*) AS n FROM grams GROUP BY doc_id),
common AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
links AS MATERIALIZED (
  SELECT x, y FROM common JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE 100 * c >= 90 * (p.n + q.n - c)),
reach AS (SELECT doc_id AS x, doc_id AS y FROM documents UNION SELECT reach.x, links.y FROM reach JOIN links ON links.x = reach.y),
least AS (SELECT x, min(y) AS component_id FROM reach GROUP BY x)
SELECT split.doc_id, coalesce(n, 0) AS n_shingles, component_id
FROM split LEFT JOIN sizes USING (doc_id) JOIN least ON x = split.doc_id""",
    "op8_substring_dedup": r"""
WITH split AS (
  SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w FROM documents),
words AS MATERIALIZED (SELECT doc_id, len(w) AS n, unnest(w) AS word, generate_subscripts(w, 1) AS k FROM split),
windows AS (
  SELECT doc_id, n, k, string_agg(word, ' ') OVER (PARTITION BY doc_id ORDER BY k ROWS BETWEEN CURRENT ROW AND 34 FOLLOWING) AS run FROM words),
counted AS (SELECT doc_id, k, count(*) OVER (PARTITION BY run) AS c FROM windows WHERE k + 34 <= n),
gone AS (SELECT DISTINCT doc_id, unnest(range(k, k + 35)) AS k FROM counted WHERE c > 1),
judged AS (SELECT words.*, gone.k IS NOT NULL AS gone FROM words LEFT JOIN gone ON gone.doc_id = words.doc_id AND gone.k = words.k),
kept AS (
  SELECT doc_id, count(*) FILTER (WHERE gone) AS n_removed, string_agg(word, ' ' ORDER BY k) FILTER (WHERE NOT gone) AS rest
  FROM judged GROUP BY doc_id)
SELECT split.doc_id, len(w) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(rest, '')) AS kept_sha256
FROM split LEFT JOIN kept ON kept.doc_id = split.doc_id""",
    "op9_decontaminate": r"""
WITH dw AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
           '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda w: w <> '') AS w FROM documents),
bw AS (
  SELECT item_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
           '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda w: w <> '') AS w FROM benchmark),
pats AS (
  SELECT DISTINCT item_id, array_to_string(w[i : i + least(len(w), 13) - 1], ' ') AS pat, least(len(w), 13) AS n
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS i FROM bw WHERE len(w) > 0)),
lens AS (SELECT DISTINCT n FROM pats),
wins AS (
  SELECT doc_id, i, n, array_to_string(w[i : i + n - 1], ' ') AS pat
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM dw, lens WHERE len(w) >= n)),
occ AS (SELECT doc_id, i, wins.n, item_id FROM wins JOIN pats ON wins.pat = pats.pat AND wins.n = pats.n),
hit AS (SELECT doc_id, count(DISTINCT k) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS k FROM occ) GROUP BY doc_id),
items AS (
  SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS ids
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM occ) GROUP BY doc_id)
SELECT dw.doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM dw LEFT JOIN hit ON dw.doc_id = hit.doc_id LEFT JOIN items ON dw.doc_id = items.doc_id""",
}
