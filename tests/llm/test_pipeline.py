"""The pipeline's stages take effect, keep columns, and agree with a plain version on a small table."""

from __future__ import annotations

from collections import Counter

import pytest
from pyspark.sql import functions as F

corpus_pipeline = pytest.importorskip("corpus_pipeline")

from densefield.llm import decontam, langid  # noqa: E402

from ..conftest import DATA  # noqa: E402
from .test_operators import groups_of, plain_set  # noqa: E402


def test_stages_against_a_plain_version(spark):
    table = spark.read.parquet(f"{DATA}/documents.parquet")
    rows = {r.doc_id: r.asDict() for r in table.collect()}
    tool = langid.Classifier(langid.learn(table), 6, langid._PIECE)
    for d in [d for d, r in rows.items() if (got := tool(r["text"]))[0] == "und" or got[2] < 0.002]:
        del rows[d]
    key = lambda x: x.strip(" \t\n\x0b\f\r").translate({c: c + 32 for c in range(65, 91)})
    holders: dict[str, set[int]] = {}
    for d, r in rows.items():
        for x in r["text"].split("\n"):
            holders.setdefault(key(x), set()).add(d)
    for d, r in rows.items():
        kept = [x for x in r["text"].split("\n") if len(key(x)) < 20 or len(holders[key(x)]) < 3 or d == max(holders[key(x)])]
        if len(kept) < len(r["text"].split("\n")):
            r["text"] = "\n".join(kept)
            r["n_chars"] = len(r["text"])
    root = groups_of({d: plain_set(r["text"]) for d, r in rows.items()}, 85)
    rows = {d: r for d, r in rows.items() if root[d] == d}
    items = [(r.item_id, decontam.normalised(r.text)) for r in spark.read.parquet(f"{DATA}/benchmark.parquet").collect()]
    match = decontam.Matcher(items, 0.08)
    rows = {d: r for d, r in rows.items() if not match.search(decontam.normalised(r["text"]))}
    docs = table
    for name, stage in corpus_pipeline.STAGES[:4]:
        docs = stage(spark, docs, DATA)
        assert docs.columns == table.columns, name
    assert {r.doc_id: r.asDict() for r in docs.collect()} == rows
    out = corpus_pipeline.run(spark, DATA)
    got = out.collect()
    assert set(table.columns) < set(out.columns) and {r.doc_id for r in got} <= set(rows)
    assert all(r.text == rows[r.doc_id]["text"] and 0 < r.taken <= 3 * r.size for r in got)
    taken, target = Counter(), {}
    for r in got:
        taken[r.source] += r.taken
        target[r.source] = r.target
    assert all(abs(taken[s] - target[s]) <= 0.02 * target[s] + 5 for s in target)


CLASHING = ["words", "size", "source_size", "target", "taken", "_row", "_source", "_mark", "_doc", "mark", "score", "lang_pred", "rejected", "held_out", "kept_text", "n_lines", "n_dropped", "k", "n", "h1", "h2", "bands", "component", "bucket", "block", "at", "leaf", "row.a"]


def odd_rows(spark):
    """Four sentences that differ, and around them nulls, empty texts and repeats."""
    text = "the house of the man stands in the garden and the road leads to it"
    rows = [(None, None, None, None, None), (1, None, None, None, None), (1, "", "en", "a", 0), (None, text, "en", None, 20), (2, text, "en", None, 20), (2, text, "en", None, 20), (3, text.upper(), "en", "a", 20), (4, "123 456", "en", "a", 7), (5, "der Mann und die Frau gehen durch die Stadt und das Haus", "de", "b", 30)]
    table = spark.read.parquet(f"{DATA}/documents.parquet")
    return table, spark.createDataFrame(rows, table.schema)


def seen(df, columns):
    return Counter(tuple(r[c] for c in columns) for r in df.collect())


def test_odd_tables(spark):
    table, odd = odd_rows(spark)
    cols = table.columns
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, table.limit(0), DATA).count() == 0, name
    stages = dict(corpus_pipeline.STAGES)
    rows = [tuple(r) for r in odd.collect()]
    taught = table.unionByName(odd)
    ids = seen(stages["language ID"](spark, taught, DATA).where("source is null or n_chars in (0, 7, 20, 30)"), cols)
    assert ids == Counter([r for r in rows if r[1] and r[1] != "123 456"])
    assert stages["language ID"](spark, odd.withColumn("lang", F.lit(None).cast("string")), DATA).count() == 0
    assert seen(stages["line dedup"](spark, odd, DATA), cols) == Counter(rows)  # no line in three documents
    near = seen(stages["near dedup"](spark, odd, DATA), cols)
    want = Counter(rows)
    want[rows[4]] = 1  # repeated rows are one
    del want[rows[6]]  # the same words in capitals
    assert near == want
    assert seen(stages["benchmark decontamination"](spark, odd, DATA), cols) == Counter(rows)
    mixed = stages["mixing"](spark, odd, DATA).collect()
    assert {r.doc_id for r in mixed} <= {None, 2, 3, 4, 5} and all(0 < r.taken <= 3 * r.size for r in mixed)
    assert all(r.size == len(r.text.split()) for r in mixed)


def test_clashing_columns(spark):
    """Every internal name as one more column: the same rows, and the columns come through."""
    table, odd = odd_rows(spark)
    small = table.where("doc_id < 60").unionByName(odd)
    extra = small.select("*", *(F.concat(F.lit(c), F.coalesce(F.col("doc_id").cast("string"), F.lit("-"))).alias(c) for c in CLASHING))
    for name, stage in corpus_pipeline.STAGES:
        plain, wide = stage(spark, small, DATA), stage(spark, extra, DATA)
        assert seen(plain, table.columns) == seen(wide, table.columns), name
        own = [c for c in CLASHING if name != "mixing" or c not in ("size", "source_size", "target", "taken")]
        assert set(extra.columns) <= set(wide.columns)
        for r in wide.collect():
            assert all(r[c] == f"{c}{'-' if r.doc_id is None else r.doc_id}" for c in own), name
