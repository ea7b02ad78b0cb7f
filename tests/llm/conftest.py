import pytest

#: Texts with nulls, ends, ties, copies and one very long text.
LONG = " ".join(f"word{i % 977}" for i in range(30_000))
EDGE = [(1, None), (2, ""), (3, "\n\n \t"), (4, "one"), (5, "one"), (5, "one"), (6, LONG), (7, LONG), (None, "no id here at all, none"), (8, "ÄÖ ▁x▁ 日本 🎉\x85 end"), (9, "a\x0bb\x0cc")]


@pytest.fixture(scope="session")
def edge(spark):
    from pyspark.sql import functions as F

    t = spark.createDataFrame(EDGE, "doc_id long, text string").repartition(3)
    clash = {c: F.lit("mine") for c in ("n_words", "spans", "score", "key", "lang_pred", "ids", "n_lines")}
    return t.withColumns({"lang": F.lit(None).cast("string"), "source": F.lit(None).cast("string"), **clash}).cache()


@pytest.fixture(scope="session")
def docs(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet").cache()


@pytest.fixture(scope="session")
def texts(docs):
    return {r.doc_id: r.text or "" for r in docs.select("doc_id", "text").collect()}
