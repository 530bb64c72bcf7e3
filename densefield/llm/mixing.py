"""Mixing sources to target weights (operator 8): a low-discrepancy schedule of equal-token blocks.

Sources get targets by water-filling; each source's documents are shuffled by a digest and cut in blocks of equal words; golden-ratio points fall into the sources'
cumulative shares of slots; a slot's rank among its source's slots names the block it takes, epoch after epoch. Running sums over a source are taken in two
levels (digest prefixes, then within a prefix), so a source that holds most rows is still spread.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import written

WORD = r"[^\x20\x09-\x0D]+"
_UNIT = 10**15
#: frac(golden ratio) in units of 1 / _UNIT
_GOLDEN = 618033988749895
_BINS = 1024


def _sizes(docs: DataFrame) -> DataFrame:
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    return docs.select("doc_id", "source", size.alias("size"), F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")).alias("ord"))


def source_targets(sizes: DataFrame, most: int = 3, block_words: int = 512, least_blocks: int = 1024) -> DataFrame:
    """``source_id, source, source_size, target, block`` (words of a block) ``, slots`` (share of slots in whole numbers of 1e-15: lo, hi) per source.

    Sources by code point, null last, weigh 1, 2, 3, repeating. A target stops at ``most`` times its source's size; the rest is shared by weight until none is above.
    """
    one = Window.orderBy(F.col("source").asc_nulls_last())
    s = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    s = s.withColumn("source_id", F.row_number().over(one)).withColumn("w", 1 + (F.col("source_id") - 1) % 3).withColumn("cap", most * F.col("source_size"))
    before = Window.orderBy(F.col("cap") / F.col("w"), "source_id").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy()
    s = s.withColumn("level", (F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(before), F.lit(0))) / (F.sum("w").over(whole) - F.coalesce(F.sum("w").over(before), F.lit(0))))
    free = F.when(F.col("cap") > F.col("level") * F.col("w"), F.struct(F.col("cap") / F.col("w"), "source_id", "level"))
    s = s.withColumn("level", F.coalesce(F.min(free).over(whole)["level"], F.lit(0.0)))
    s = s.withColumn("target", F.least(F.col("cap").cast("double"), F.col("level") * F.col("w")))
    s = s.withColumn("block", F.greatest(F.lit(1), F.least(F.lit(block_words), F.expr(f"source_size div {least_blocks}"))).cast("long"))
    s = s.withColumn("want", F.col("target") / F.col("block")).withColumn("slots", F.round(F.sum("want").over(whole)).cast("long"))
    upto = Window.orderBy("source_id").rowsBetween(Window.unboundedPreceding, 0)
    share = F.coalesce(F.floor(F.try_divide("want", F.sum("want").over(whole)) * _UNIT), F.lit(0)).cast("long")
    s = s.withColumn("share", share).withColumn("hi", F.sum("share").over(upto)).withColumn("lo", F.col("hi") - F.col("share"))
    return s.withColumn("hi", F.when(F.col("source_id") == F.max("source_id").over(whole), F.lit(_UNIT).cast("long")).otherwise(F.col("hi"))).select("source_id", "source", "source_size", "target", "block", "slots", "lo", "hi")


def schedule(targets: DataFrame, most: int = 3) -> DataFrame:
    """``slot, source_id, epoch, block_no``: which block of which source each slot takes. Slots past ``most`` epochs of a source are left out."""
    spark = targets.sparkSession
    total = targets.agg(F.max("slots")).first()[0] or 0
    point = (F.col("id").cast("decimal(20,0)") * F.lit(_GOLDEN).cast("decimal(17,0)") + F.lit(_UNIT // 2).cast("decimal(17,0)")) % F.lit(_UNIT).cast("decimal(17,0)")
    slots = spark.range(total).select(F.col("id").alias("slot"), point.cast("long").alias("point"))
    bins = F.explode(F.expr(f"sequence(lo div {_UNIT // _BINS}, (hi - 1) div {_UNIT // _BINS})")).alias("bin")
    spans = targets.where("hi > lo and source_size > 0").select("source_id", "source_size", "block", "lo", "hi", bins)
    hit = slots.withColumn("bin", F.expr(f"point div {_UNIT // _BINS}")).join(spans, "bin").where("point >= lo and point < hi")
    hit = hit.select("slot", "source_id", F.ceil(F.col("source_size") / F.col("block")).alias("blocks"), F.expr("slot div 16384").alias("chunk"))
    counts = hit.groupBy("source_id", "chunk").agg(F.count(F.lit(1)).alias("n"))
    past = Window.partitionBy("source_id").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("source_id", "chunk", F.coalesce(F.sum("n").over(past), F.lit(0)).alias("past"))
    rank = F.row_number().over(Window.partitionBy("source_id", "chunk").orderBy("slot")) - 1
    ranked = hit.withColumn("rank", rank).join(counts, ["source_id", "chunk"]).withColumn("rank", F.col("rank") + F.col("past"))
    return ranked.where(F.col("rank") < most * F.col("blocks")).select("slot", "source_id", F.expr("rank div blocks").alias("epoch"), (F.col("rank") % F.col("blocks")).alias("block_no"))


def placed(sizes: DataFrame, targets: DataFrame) -> DataFrame:
    """Documents in their source's shuffled order: ``doc_id, source, size, off`` (words before it) with its source's columns."""
    rows = sizes.count()
    digits = max(1, math.ceil(math.log(max(rows / 1024, 2), 16)))
    named = sizes.withColumn("part", F.substring("ord", 1, digits))
    parts = named.groupBy("source", "part").agg(F.sum("size").alias("words"))
    before = Window.partitionBy("source").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.select(F.col("source").alias("_s"), F.col("part").alias("_p"), F.coalesce(F.sum("words").over(before), F.lit(0)).alias("base"))
    within = Window.partitionBy("source", "part").orderBy("ord", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    named = named.withColumn("inner", F.coalesce(F.sum("size").over(within), F.lit(0)))
    named = named.join(parts, F.col("source").eqNullSafe(F.col("_s")) & (F.col("part") == F.col("_p")))
    named = named.select("doc_id", "source", "size", (F.col("inner") + F.col("base")).alias("off"))
    t = targets.select(F.col("source").alias("_s"), "source_id", "source_size", "target", "block")
    return named.join(t, F.col("source").eqNullSafe(F.col("_s"))).drop("_s")


def mix(docs: DataFrame, most: int = 3, block_words: int = 512, least_blocks: int = 1024) -> DataFrame:
    """``docs(doc_id, text, source, ...)`` -> one row per input row: ``doc_id, source, size, source_size, target, taken``.

    size is the number of words (null text: 0); taken counts words with their repeats, at most ``most`` times the size. Reruns agree: order comes from a digest of
    doc_id, points from the slot's number. Null sources are a source of their own, null doc_ids sort by the empty text's digest; rows that repeat a doc_id are taken
    one by one. No rows: no rows.
    """
    sizes, _ = written(_sizes(docs), "mix-sizes")
    targets, _ = written(source_targets(sizes, most, block_words, least_blocks), "mix-targets")
    times = schedule(targets, most).groupBy("source_id", "block_no").agg(F.count(F.lit(1)).alias("times"))
    at = placed(sizes, targets)
    last = F.expr("(off + greatest(size, 1L) - 1) div block")
    pieces = at.withColumn("block_no", F.explode(F.sequence(F.expr("off div block"), last)))
    words = F.least(F.col("off") + F.col("size"), (F.col("block_no") + 1) * F.col("block")) - F.greatest("off", F.col("block_no") * F.col("block"))
    both = pieces.withColumn("words", words).join(times, ["source_id", "block_no"], "left")
    taken = F.coalesce(F.sum(F.col("words") * F.coalesce("times", F.lit(0))), F.lit(0)).cast("long")
    # rows of size 0 that repeat a doc_id share their offset: counted and dealt out again
    out = both.groupBy("source_id", "off", "doc_id", "size", "source", "source_size", "target").agg(taken.alias("taken"), F.sum(F.when(F.col("block_no") == F.expr("off div block"), 1).otherwise(0)).alias("rows"))
    return out.withColumn("_", F.explode(F.sequence(F.lit(1).cast("long"), F.col("rows")))).select("doc_id", "source", "size", "source_size", "target", F.expr("taken div rows").alias("taken"))


def mixture(docs: DataFrame) -> DataFrame:
    """The contract's query."""
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


ORACLE = rf"""
WITH sizes AS (
  SELECT doc_id, source, coalesce(length(regexp_replace(regexp_replace(text, '[^\x20\x09-\x0D]+', 'w', 'g'), '[\x20\x09-\x0D]+', '', 'g')), 0) AS size, md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS ord FROM documents
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source ASC NULLS LAST) AS source_id FROM sizes GROUP BY source
), w AS (
  SELECT *, 1 + (source_id - 1) % 3 AS w, 3 * source_size AS cap FROM s
), l AS (
  SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER b, 0)) / CAST(sum(w) OVER () - coalesce(sum(w) OVER b, 0) AS DOUBLE) AS level
  FROM w WINDOW b AS (ORDER BY cap / w, source_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), t AS (
  SELECT source_id, source, source_size, least(CAST(cap AS DOUBLE), w * coalesce((SELECT arg_min(level, (cap / w, source_id)) FROM l WHERE cap > level * w), 0.0)) AS target,
         greatest(1, least(512, source_size // 1024)) AS block FROM l
), shares AS (
  SELECT *, target / block / sum(target / block) OVER (ORDER BY source_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS part, round(sum(target / block) OVER (ORDER BY source_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)) AS slots FROM t
), cuts AS (
  SELECT *, CAST(sum(CAST(floor(part * {_UNIT}) AS BIGINT)) OVER (ORDER BY source_id) AS BIGINT) AS top, CAST(floor(part * {_UNIT}) AS BIGINT) AS share FROM shares
), spans AS (
  SELECT *, top - share AS lo, CASE WHEN source_id = (SELECT max(source_id) FROM cuts) THEN {_UNIT} ELSE top END AS hi FROM cuts
), points AS (
  SELECT i AS slot, CAST((CAST(i AS HUGEINT) * {_GOLDEN} + {_UNIT // 2}) % {_UNIT} AS BIGINT) AS point FROM range(0, (SELECT CAST(max(slots) AS BIGINT) FROM shares)) r(i)
), ranked AS (
  SELECT c.source_id, c.source_size, c.block, row_number() OVER (PARTITION BY c.source_id ORDER BY slot) - 1 AS rank, CAST(ceil(c.source_size / c.block) AS BIGINT) AS blocks
  FROM points p JOIN spans c ON p.point >= c.lo AND p.point < c.hi
), times AS (
  SELECT source_id, rank % blocks AS block_no, count(*) AS times FROM ranked WHERE rank < 3 * blocks GROUP BY ALL
), placed AS (
  SELECT z.doc_id, z.size, t.source_id, t.source_size, t.target, t.block,
         coalesce(sum(z.size) OVER (PARTITION BY z.source ORDER BY z.ord, z.doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS off
  FROM sizes z JOIN t ON z.source IS NOT DISTINCT FROM t.source
), pieces AS (
  SELECT *, unnest(range(CAST(off AS BIGINT) // block, (CAST(off AS BIGINT) + greatest(size, 1) - 1) // block + 1)) AS block_no FROM placed
)
SELECT p.doc_id, CAST(p.size AS BIGINT) AS size, p.source_size, p.target,
       CAST(coalesce(sum((least(off + size, (p.block_no + 1) * block) - greatest(off, p.block_no * block)) * coalesce(m.times, 0)), 0) AS BIGINT) AS taken
FROM pieces p LEFT JOIN times m ON p.source_id = m.source_id AND p.block_no = m.block_no
GROUP BY p.doc_id, p.size, p.source_size, p.target
"""
