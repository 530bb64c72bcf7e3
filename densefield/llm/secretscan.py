"""Secret scans (operator 4): fixed patterns, and dictionary-primed zstandard novelty.

Beside three patterns, long unbroken strings that stand close behind a sensitive word are measured: the bytes they add to a compressed stretch of surrounding text,
with a dictionary primed: words of common code, and those of which the corpus's own identifiers are made. What does not compress has no structure of its own and is reported.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

KINDS = ("assign", "access", "hex", "novel")
# The patterns of the contract and their least lengths.
_ASSIGN = re.compile(r"""((?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd])|(?:[Pp][Aa][Ss][Ss][Ww][Dd])|(?:[Ss][Ee][Cc][Rr][Ee][Tt])|(?:[Tt][Oo][Kk][Ee][Nn])|(?:[Aa][Pp][Ii]_?[Kk][Ee][Yy]))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]+")
_HEX_LONG = re.compile(r"[0-9a-f]{32,}")
_LEAST = {"assign": 8, "access": 16, "hex": 32}
# Sensitive words, and identifiers and key words of common code for the dictionary.
_SENSITIVE = re.compile(r"password|passwd|passphrase|secret|token|api_?key|access_?key|private_?key|credential|bearer|authorization|client_?id", re.I)
_CODE_WORDS = "password passwd passphrase secret token api_key apikey access_key private_key credential bearer authorization client_id client_secret username hostname localhost example config settings environment default import from return function class const static public private protected string integer boolean null true false none undefined http https www com org net json xml yaml database connection session request response header cookie user admin test sample changeme abcdefghijklmnopqrstuvwxyz ABCDEFGHIJKLMNOPQRSTUVWXYZ 0123456789"
_SHORTEST = 16
_CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{%d,}" % _SHORTEST)
_HINTS = ("passw", "secret", "token", "api", "akia", "passphrase", "access", "private", "credential", "bearer", "authorization", "client")


# identifiers of several words, joined by _ or by capitals, and the words in them
_IDENTIFIER = r"[A-Za-z]{2,}(?:_[A-Za-z]{2,})+|[a-z]{2,}(?:[A-Z][a-z]{2,})+"
_PART = r"[A-Z]?[a-z]{3,}|[A-Z]{4,}"


def learn_words(docs: DataFrame, most: int = 2000, min_docs: int = 3) -> str:
    """The identifier dictionary: the ``most`` words that most documents use in identifiers, of those in at least ``min_docs`` documents; ties by code point, the most frequent last.

    All texts are counted; the driver gets ``most`` words. Words are runs of at least four letters, so the letters of a random string teach nothing, however often it is copied.
    """
    names = docs.where(F.col("text").rlike(_IDENTIFIER)).select(F.xxhash64("text").alias("mark"), F.array_distinct(F.flatten(F.transform(F.regexp_extract_all("text", F.lit(_IDENTIFIER), F.lit(0)), lambda x: F.regexp_extract_all(x, F.lit(_PART), F.lit(0))))).alias("words"))
    words = names.dropDuplicates(["mark"]).select(F.explode("words").alias("word")).select(F.lower("word").alias("word")).where(F.char_length("word") <= 40)
    rows = words.groupBy("word").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_docs).orderBy(F.desc("n"), "word").limit(most).collect()
    return " ".join(r.word for r in reversed(rows))


class Novelty:
    """Marginal compressed bytes of a candidate after its surroundings."""

    def __init__(self, words: str = "", level: int = 6) -> None:
        self.tool = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(f"{words} {_CODE_WORDS}{_CODE_WORDS}".encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_checksum=False, write_content_size=False, write_dict_id=False)

    def __call__(self, around: str, candidate: str) -> float:
        """Added bytes per character of the candidate."""
        a, c = around.encode("utf-8", "surrogatepass"), candidate.encode()
        return (len(self.tool.compress(a + c)) - len(self.tool.compress(a))) / len(c)


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, kind's number, end) of every base match, sorted by start, then kind."""
    low = text.lower()
    out = []
    if "passw" in low or "secret" in low or "token" in low or "api" in low:
        out += [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if len(m.group(2)) >= _LEAST["assign"]]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= _LEAST["access"]]
    # the pattern takes whole runs, so a run of 32 or more is exactly a long enough match
    out += [(m.start(), 2, m.end()) for m in _HEX_LONG.finditer(text)]
    return sorted(out)


def novel_spans(text: str, base: list[tuple[int, int, str]], novelty: Novelty, reach: int = 40, context: int = 200, least: float = 0.7, least_kinds: int = 2) -> list[tuple[int, int, int]]:
    """Candidates close behind a sensitive word that add at least ``least`` bytes per character and lie in no base span."""
    low = text.lower()
    if not any(h in low for h in _HINTS):
        return []
    taken = sorted((a, b) for a, _, b in base)
    out, done = [], -1
    for word in _SENSITIVE.finditer(text):
        for m in _CANDIDATE.finditer(text, word.end(), min(len(text), word.end() + reach + _SHORTEST - 1)):  # what starts within the reach shows its least length here
            m = _CANDIDATE.match(text, m.start())  # the whole string, also past the reach
            if m.start() <= done:
                continue
            done = m.start()
            i = bisect_left(taken, (m.end(), 0))
            if any(b > m.start() for _, b in taken[max(0, i - 3) : i]):
                continue
            s = m.group()
            kinds = any(c.isdigit() for c in s) + any(c.islower() for c in s) + any(c.isupper() for c in s)
            # another copy of the string is no context: it would vouch for itself
            around = (text[max(0, m.start() - context - len(s)) : m.start()].replace(s, " ")[-context:]) + text[m.end() : m.end() + context + len(s)].replace(s, " ")[:context]
            if kinds >= least_kinds and novelty(around, s) >= least:
                out.append((m.start(), 3, m.end()))
    return out


def _joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))


def scan_secrets(docs: DataFrame, words: str | None = None) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``doc_id, n_assign, n_access, n_hex, n_novel, base_sha256, spans``, one row per input row.

    Spans are kind:start:end in code points, end exclusive, sorted by start, then kind. ``words`` is the identifier dictionary, learned from ``docs`` if it isn't given. Whole
    texts are read where they lie; only identifiers' words are shuffled. Null or empty text: zeros, the digest of the empty string, no spans. Null and repeated doc_ids are
    rows like others; other columns are ignored.
    """
    words = learn_words(docs) if words is None else words

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        novelty = Novelty(words)
        for batch in batches:
            counts: list[list[int]] = [[], [], [], []]
            digests, spans = [], []
            for text in batch.column(1).to_pylist():
                text = text or ""
                base = base_spans(text)
                novel = novel_spans(text, base, novelty)
                for k in range(3):
                    counts[k].append(sum(1 for s in base if s[1] == k))
                counts[3].append(len(novel))
                digests.append(hashlib.sha256(_joined(base).encode()).hexdigest())
                spans.append(_joined(base + novel))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in counts), pa.array(digests), pa.array(spans)], ["doc_id", "n_assign", "n_access", "n_hex", "n_novel", "base_sha256", "spans"])

    schema = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), *(T.StructField(c, T.LongType()) for c in ("n_assign", "n_access", "n_hex", "n_novel")), T.StructField("base_sha256", T.StringType()), T.StructField("spans", T.StringType())])
    return docs.select("doc_id", "text").mapInArrow(run, schema)
