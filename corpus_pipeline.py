"""A corpus pipeline of five stages, each one of the text operators.

STAGES lists (name, function); a function takes (spark, docs, sf_dir) and returns the rows it
keeps. run() writes each stage's rows as Parquet to the shared folder and reads them again
for the next. All stages but the last return the columns of documents, with n_chars kept in
step where a stage changes the text.
"""

from collections.abc import Callable
from itertools import count

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subrange.llm import common
from subrange.llm.decontaminate import decontaminate
from subrange.llm.language_id import fit_languages, identify_languages, training_rows
from subrange.llm.line_dedup import dedup_lines
from subrange.llm.sentencepiece import encode
from subrange.llm.similar import one_of_each


def beside(docs: DataFrame, names: tuple[str, ...], stage: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """What ``stage`` makes of ``docs``, with columns of ``docs`` that have the names of its own
    results carried past it under other names."""
    low = {n.lower() for n in names}
    taken = {c.lower() for c in docs.columns}
    aside = {c: next(n for i in count() if (n := f"_{c}_{i}") not in taken) for c in docs.columns if c.lower() in low}
    out = stage(docs.select([F.col(f"`{c}`").alias(aside.get(c, c)) for c in docs.columns]))
    return out.select([F.col(f"`{aside.get(c, c)}`").alias(c) for c in docs.columns])


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter or far from every language's centroids."""
    model = fit_languages(training_rows(docs).select("doc_id", "text", "lang"))
    return beside(docs, ("lang_pred", "score", "rejected"), lambda d: identify_languages(d, model).where("not rejected"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes repeated lines out of all documents but one; n_chars, if there, follows the text."""

    def stage(rows: DataFrame) -> DataFrame:
        kept = dedup_lines(rows)
        if "n_chars" not in rows.columns:
            return kept
        kind = rows.schema["n_chars"].dataType
        return kept.withColumn("n_chars", F.when(F.col("n_dropped") > 0, F.length("text").cast(kind)).otherwise(F.col("n_chars")))

    return beside(docs, ("n_lines", "n_dropped"), stage)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies (five words, 0.8)."""
    return one_of_each(docs).select(docs.columns)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold benchmark passages."""
    return decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Adds the piece ids of each text."""
    return encode(docs)


STAGES = [("language_id", language_id), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("benchmark", benchmark), ("sentencepiece", pieces)]

#: Language scores and piece ids have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = common.stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
