"""Corpus pipeline: five stages over ``documents``, each one of the training-data operators, each written as Parquet before the next.

language ID -> line dedup -> near-duplicate removal -> benchmark decontamination -> mixing. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from densefield.llm import decontam, langid, lines, mixing, supermin
from densefield.llm.common import private, remove, written


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents whose language can't be told: null texts, texts without a letter, texts that no dictionary fits better than another.

    Each row is judged by its text alone, so repeated rows and null doc_ids stay or go alike. Where no language was learned, all rows go.
    """
    return langid.keep_known(docs, langid.learn(docs))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops frequent lines from all documents but the one with the largest doc_id; n_chars follows the text.

    No row goes. Null texts stay null; rows with a null doc_id keep all their lines and don't count; rows that repeat a doc_id count as one document.
    """
    return lines.without_lines(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies, the one with the least doc_id.

    Rows that repeat doc_id and text are one; rows with a null doc_id, a null text or no words all stay.
    """
    return supermin.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item; null and empty texts hold none. Each row is judged by its text alone."""
    return decontam.remove_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, with ``size``, ``source_size``, ``target`` of the source and ``taken`` words, repeats counted.

    Columns of ``docs`` with these names are replaced. Documents without words, null texts among them, are never taken. A null source is a source of its own. Rows that repeat
    doc_id, text and source stay as many rows, each with the largest number of words that one of them is taken with.
    """
    new = ["size", "source_size", "target", "taken"]
    key, got = private("row"), private("mix")
    named = docs.withColumn(key, F.struct("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("mark"), "source"))
    taken = mixing.mix(named.select(F.col(key).alias("doc_id"), "text", "source")).where("taken > 0")
    taken = taken.groupBy(F.col("doc_id").alias(key)).agg(F.struct(*(F.max(c).alias(c) for c in new)).alias(got))
    same = F.lit(True)
    for c in ("doc_id", "mark", "source"):
        same = same & named[key][c].eqNullSafe(taken[key][c])
    return named.join(taken.hint("merge"), same).select(*(f"`{c}`" for c in docs.columns if c.lower() not in new), *(F.col(got)[c].alias(c) for c in new))


STAGES = [
    ("language ID", language_id),
    ("line dedup", line_dedup),
    ("near dedup", near_dedup),
    ("benchmark decontamination", decontaminate),
    ("mixing", mix_sources),
]

#: SQL has no zstandard: the pipeline is tested against a plain version on a small fixture.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result is written to the shared folder and read again."""
    docs, last = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES:
        docs, path = written(stage(spark, docs, sf_dir), "stage-" + name.replace(" ", "-"))
        if last:
            remove(spark, last)
        last = path
    return docs
