"""Language ID (operator 6): compression classification with per-language zstandard raw-content dictionaries.

A text is measured with each language's dictionary, piece by piece, by the bytes that it adds behind a few stretches of that dictionary (alone, zstandard would store a short
text as it is); the language with the fewest bytes wins. The margin to the second says how sure that is. Texts of all lengths go the same way.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_WORD = re.compile(r"[^\W\d_]+")
_LETTER = re.compile(r"[^\W\d_]")
_BEHIND, _STRETCH, _PIECE = 4, 1000, 4000


def normalised(text: str) -> bytes:
    """Lower-cased runs of letters, one space between."""
    return " ".join(_WORD.findall(text.lower())).encode("utf-8", "surrogatepass")


def held_out(doc_id: Column) -> Column:
    """crc32 of doc_id as text, modulo 5, is 0; false for a null doc_id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def learn(docs: DataFrame, dictionary_bytes: int = 16384, sample_docs: int = 200) -> dict[str, bytes]:
    """Raw-content dictionary of each language, from text and non-null lang of documents that are not held out.

    The bounded sample: for each language the ``sample_docs`` documents first in the order of a digest of doc_id, of each at most the first ``dictionary_bytes``
    bytes, and of their normalised texts ``dictionary_bytes`` in all. Null doc_ids, texts or languages teach nothing. The driver gets at most ``sample_docs`` x
    ``dictionary_bytes`` characters per language.
    """
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    order = F.md5(F.col("doc_id").cast("string").cast("binary"))
    first = F.expr(f"row_number() over (partition by lang order by ord, doc_id, h)")
    picked = rows.select("lang", "doc_id", order.alias("ord"), F.xxhash64("text").alias("h"), F.substring("text", 1, dictionary_bytes).alias("text")).withColumn("r", first).where(F.col("r") <= sample_docs)
    out: dict[str, list[bytes]] = {}
    for row in sorted(picked.select("lang", "r", "text").collect(), key=lambda r: (r.lang, r.r)):
        parts = out.setdefault(row.lang, [])
        if sum(map(len, parts)) < dictionary_bytes:
            parts.append(normalised(row.text) + b" ")
    return {lang: b"".join(parts)[:dictionary_bytes] for lang, parts in out.items()}


class Classifier:
    """Compressors of all languages, built once in each Python worker."""

    def __init__(self, dictionaries: dict[str, bytes], level: int, piece: int) -> None:
        self.langs = sorted(dictionaries)
        self.piece = piece
        self.before = [[d[len(d) * i // _BEHIND :][:_STRETCH] + b" " for i in range(_BEHIND)] for d in (dictionaries[x] for x in self.langs)]
        self.tools = [zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(dictionaries[x] or b" ", dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_checksum=False, write_content_size=False, write_dict_id=False) for x in self.langs]
        self.base = [sum(len(t.compress(b)) for b in own) for t, own in zip(self.tools, self.before)]

    def _costs(self, data: bytes) -> list[int]:
        pieces = [data[i : i + self.piece] for i in range(0, len(data), self.piece)]
        return [max(1, sum(len(t.compress(b + p)) for p in pieces for b in own) - len(pieces) * base) for t, own, base in zip(self.tools, self.before, self.base)]

    def __call__(self, text: str | None) -> tuple[str, float, float]:
        """Language, score and margin; ``und`` if there is no letter or no language was learned."""
        if not text or not self.langs or not _LETTER.search(text):
            return "und", 0.0, 0.0
        costs = self._costs(normalised(text))
        best = min(range(len(costs)), key=lambda i: (costs[i], i))
        rest = min((c for i, c in enumerate(costs) if i != best), default=2 * costs[best])
        margin = (rest - costs[best]) / max(rest, 1)
        return self.langs[best], min(1.0, margin / (margin + 0.02)) if margin > 0 else 0.0, margin


def classify(docs: DataFrame, dictionaries: dict[str, bytes], level: int = 6, piece: int = _PIECE, min_margin: float = 0.002) -> DataFrame:
    """All columns of ``docs`` with ``lang_pred``, ``score`` (0 to 1) and ``rejected``.

    Only ``text`` is looked at, whole, in pieces of ``piece`` bytes. Null texts and texts without a letter: ``und``, score 0, rejected. Otherwise rejected says that the
    second language needs less than ``min_margin`` more bytes: nothing in the text tells them apart. Ties go to the first language by name; if none was learned, all are
    ``und``. Columns of ``docs`` with the new names are replaced.
    """
    docs = docs.drop("lang_pred", "score", "rejected")
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = Classifier(dictionaries, level, piece)
        for batch in batches:
            got = [tool(t) for t in batch.column(at).to_pylist()]
            new = [pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64()), pa.array([g[0] == "und" or g[2] < min_margin for g in got], pa.bool_())]
            yield pa.RecordBatch.from_arrays([*batch.columns, *new], [*batch.schema.names, "lang_pred", "score", "rejected"])

    schema = docs.withColumns({"lang_pred": F.lit(""), "score": F.lit(0.0), "rejected": F.lit(True)}).schema
    for field in schema:
        field.nullable = True
    return docs.mapInArrow(run, schema)


def keep_known(docs: DataFrame, dictionaries: dict[str, bytes], level: int = 6, piece: int = _PIECE, min_margin: float = 0.002) -> DataFrame:
    """``docs`` without the rows that ``classify`` rejects; columns stay as they are, whatever their names."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = Classifier(dictionaries, level, piece)
        for batch in batches:
            got = [tool(t) for t in batch.column(at).to_pylist()]
            yield batch.filter(pa.array([g[0] != "und" and g[2] >= min_margin for g in got], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def identify(docs: DataFrame, **options) -> DataFrame:
    """Learns from ``docs`` and classifies every row: ``doc_id, held_out, lang_pred, score, rejected``."""
    rows = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text")
    return classify(rows, learn(docs), **options).drop("text")
