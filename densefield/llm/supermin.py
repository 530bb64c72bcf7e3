"""MinHash near-dedup (operator 9): SuperMinHash signatures, banding, verification on full sets, union-find grouping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import private
from .near import near_groups


def near_duplicates(docs: DataFrame, percent: int = 85, registers: int = 64, rows: int = 4) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> one row per input row: ``doc_id, n_shingles, component_id, kept``.

    Documents are linked if 100 * intersection >= ``percent`` * union of their sets of 5-word shingles (A-Z lower-cased, ASCII white space parts words). At the
    defaults, 16 bands of 4 of 64 registers miss a pair at the limit of 0.85 with probability 8e-6, and likelier pairs less; links are confirmed on full sets.

    Null or wordless text: empty set, linked with nothing, kept. Null doc_id: component null, kept. Rows that repeat a doc_id are documents of their own under
    that id. Ties go to the least doc_id. An empty table gives an empty result; other columns are ignored.
    """
    groups, _ = near_groups(docs.select(F.col("doc_id").alias("k"), "text"), percent, "super_minhash", registers, rows)
    return groups.select(F.col("k").alias("doc_id"), F.col("n").alias("n_shingles"), F.col("component").alias("component_id"), F.coalesce(F.col("k") == F.col("component"), F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, percent: int = 85) -> DataFrame:
    """``docs`` with one document of each group of near copies, the one with the least doc_id; all columns stay.

    Rows that repeat both doc_id and text are one document (any of its rows stays); rows that repeat a doc_id with another text are documents of their own; rows with a null
    doc_id, and rows without words, are linked with nothing and stay.
    """
    mark = private("mark")
    named = docs.where("doc_id is not null").withColumn(mark, F.xxhash64("text"))
    groups, _ = near_groups(named.select(F.struct("doc_id", F.col(mark).alias("mark")).alias("k"), "text"), percent)
    kept = groups.where("k = component").select(F.col("k.doc_id").alias("doc_id"), F.col("k.mark").alias(mark)).distinct()
    out = named.join(kept.hint("merge"), ["doc_id", mark], "left_semi").dropDuplicates(["doc_id", mark]).select(*(f"`{c}`" for c in docs.columns))
    return out.unionByName(docs.where("doc_id is null"))
