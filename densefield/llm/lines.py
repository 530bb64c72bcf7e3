"""Line dedup (operator 7): range-partitioned line hashes with secondary sort, per-document keep bitmaps. DataFrame functions only.

1. Every long enough line gives (128-bit hash of its key, doc_id, text mark, position): no text is shuffled.
2. These rows are range-partitioned by (hash, doc_id) and sorted by hash, doc_id, text mark and position, so a key that holds a third of all rows spreads over many
   partitions; a window that streams over the sorted rows marks the first occurrence of each key in each document.
3. Documents (first occurrences) and the largest doc_id of each key are aggregated, partially in each partition.
4. Rows of frequent keys outside the document that keeps them become dropped positions, packed in a sparse bitmap of 64-bit words for each document. Only these bitmaps travel
   to the texts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import private, spread_join, written

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_SPACE = " \t\n\x0b\f\r"


def line_key(line: Column) -> Column:
    """The line with ASCII white space stripped at both ends and A-Z lower-cased."""
    return F.translate(F.btrim(line, F.lit(_SPACE)), _UPPER, _LOWER)


def _body() -> Column:
    return F.coalesce("text", F.lit(""))


def dropped_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``doc_id, mark, words``: for each document that loses lines, a map from word number to the 64-bit word of its dropped positions.

    mark is ``xxhash64`` of the text: rows that repeat a doc_id count as one document, each with positions of its own. Bit p % 64 of word p / 64 stands for
    line p, counted from 0; absent words keep all of their lines.
    """
    line = F.posexplode(F.split(_body(), "\n", -1)).alias("pos", "line")
    rows = docs.where("doc_id is not null").select("doc_id", F.xxhash64(_body()).alias("mark"), line)
    rows = rows.select("doc_id", "mark", "pos", line_key(F.col("line")).alias("key")).where(F.char_length("key") >= min_chars)
    rows = rows.select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(1), "key").alias("h2"), "doc_id", "mark", "pos")
    dealt = rows.repartitionByRange("h1", "h2", "doc_id").sortWithinPartitions("h1", "h2", "doc_id", "mark", "pos")
    place = Window.partitionBy("h1", "h2", "doc_id").orderBy("mark", "pos")
    runs, _ = written(dealt.withColumn("first", F.row_number().over(place) == 1), "line-runs")
    keys = runs.groupBy("h1", "h2").agg(F.count_if("first").alias("n"), F.count(F.lit(1)).alias("held"), F.max("doc_id").alias("keeper"))
    keys, _ = written(keys.where(F.col("n") >= min_docs).drop("n"), "line-keys")
    lost = spread_join(runs, keys, ["h1", "h2"], "held", runs.count()).where("doc_id < keeper").select("doc_id", "mark", "pos")
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod("pos", F.lit(64)))
    word = lost.groupBy("doc_id", "mark", F.floor(F.col("pos") / 64).cast("int").alias("word")).agg(F.bit_or(bit).alias("bits"))
    return word.groupBy("doc_id", "mark").agg(F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("words"))


def _judged(docs: DataFrame, min_chars: int, min_docs: int) -> tuple[DataFrame, Column, Column, Column]:
    """``docs`` with one private column, and from it the kept text, the number of lines and of dropped lines."""
    own = private("lines")
    lost = dropped_lines(docs, min_chars, min_docs).select(F.struct("doc_id", "mark", "words").alias(own))
    both = docs.join(lost.hint("shuffle_hash"), (F.col("doc_id") == F.col(f"{own}.doc_id")) & (F.xxhash64(_body()) == F.col(f"{own}.mark")), "left")
    words = f"`{own}`.words"
    is_lost = f"(shiftright(coalesce(try_element_at({words}, cast(i div 64 as int)), 0L), cast(i % 64 as int)) & 1L) = 1L"
    kept = F.array_join(F.expr(f"filter(split(coalesce(text, ''), '\n', -1), (x, i) -> not ({is_lost}))"), "\n")
    dropped = F.expr(f"coalesce(aggregate(map_values({words}), 0, (n, w) -> n + bit_count(w)), 0)").cast("long")
    return both, F.when(F.col(own).isNull(), _body()).otherwise(kept), F.size(F.split(_body(), "\n", -1)).cast("long"), dropped


def dedup_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """All columns of ``docs`` with ``kept_text``, ``n_lines`` (before dropping) and ``n_dropped``; one row per input row.

    Keys of at least ``min_chars`` code points found in at least ``min_docs`` documents lose all their lines except in the largest doc_id holding them. Null or
    empty text is one empty line (kept_text: empty). Rows with a null doc_id are not counted and keep every line. Repeated rows count as one document. Columns of ``docs``
    with the new names are replaced.
    """
    both, kept, lines, dropped = _judged(docs, min_chars, min_docs)
    new = {"kept_text": kept, "n_lines": lines, "n_dropped": dropped}
    return both.select(*(f"`{c}`" for c in docs.columns if c.lower() not in new), *(v.alias(c) for c, v in new.items()))


def without_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """``docs`` whose text lacks the lines that ``dedup_lines`` drops, and n_chars, if there is one, counted again where lines went; null texts stay null.

    The columns stay as they are, whatever their names.
    """
    both, kept, _, dropped = _judged(docs, min_chars, min_docs)
    new = {"text": F.when(F.col("text").isNotNull(), kept).alias("text")}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(dropped > 0, F.char_length(kept).cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")).alias("n_chars")
    return both.select(*(new.get(c, F.col(f"`{c}`")) for c in docs.columns))


def line_digests(docs: DataFrame) -> DataFrame:
    """The digest query: ``doc_id, n_lines, n_dropped, kept_sha256``."""
    return dedup_lines(docs.select("doc_id", "text")).select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


ORACLE = r"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos FROM documents
), keyed AS (
  SELECT doc_id, pos, line, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM lines
), frequent AS (
  SELECT key, max(doc_id) AS keeper FROM keyed WHERE length(key) >= 20 GROUP BY key HAVING count(DISTINCT doc_id) >= 3
), judged AS (
  SELECT k.doc_id, k.pos, k.line, f.keeper IS NOT NULL AND k.doc_id <> f.keeper AS lost FROM keyed k LEFT JOIN frequent f ON k.key = f.key
)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE lost) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT lost), '')) AS kept_sha256
FROM judged GROUP BY doc_id
"""
