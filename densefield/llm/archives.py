"""WARC in ZIP (operator 5): writer of packaged archives, and a reader that parses central and ZIP64 directories and range-reads records without extraction.

A package is a ZIP file of stored members: archives under ``archive/``, one gzip member for each record, and indexes under ``indexes/``, one line for each record with the
offset and length of its gzip member. A reader needs the end of the file, the directory, the index and the record's own bytes, nothing else. Packages of others may hold several
archives and indexes of the usual kinds (CDX with named columns, CDXJ, either one gzipped); an archive that no index names is read from its start, a range at a time.
Files are read and written by URI, so any file system that pyarrow knows will do.
"""

from __future__ import annotations

import base64
import hashlib
import io
import json
import re
import struct
import uuid
import zipfile
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import new_path, open_fs, written

DATA, INDEX = "archive/data.warc.gz", "indexes/index.cdx"
_PACKAGE_BYTES = 256 << 20
_DATE = "2024-01-01T00:00:00Z"
_LEAST_REVISIT = 1000
_RANGE = 1 << 20


def escaped(url: str) -> str:
    """The URL with control characters and blanks percent-encoded: none of them may end a header field."""
    return re.sub(r"[\x00-\x20\x7f\x85\u2028\u2029]", lambda m: "".join(f"%{b:02X}" for b in m.group().encode()), url)


def record(kind: str, url: str, payload: bytes, digest: str, page_id: int | None, refers: int | None, name: str | None = None) -> bytes:
    """One WARC/1.1 record as a gzip member. A revisit keeps the HTTP header, and names the page it refers to. ``name`` makes the id of a record without a page_id."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if kind == "revisit" else head + payload
    own = f"page:{page_id}" if page_id is not None else f"record:{name}"
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, own)}>", f"WARC-Date: {_DATE}", f"WARC-Target-URI: {escaped(url)}", f"WARC-Payload-Digest: sha1:{digest}"]
    if page_id is not None:
        lines.append(f"X-Page-ID: {page_id}")
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{refers}')}>", f"X-Refers-To-Page-ID: {refers}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    tool = zlib.compressobj(1, zlib.DEFLATED, 31)
    return tool.compress(("\r\n".join(lines) + "\r\n\r\n").encode("utf-8", "surrogatepass")) + tool.compress(block) + tool.compress(b"\r\n\r\n") + tool.flush()


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Header fields (lower-case names) and block of one record, a gzip member or plain."""
    data = zlib.decompress(raw, 31) if raw[:2] == b"\x1f\x8b" else raw
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = dict((k.strip().lower(), v.strip()) for k, _, v in (x.partition(":") for x in head.decode("utf-8", "surrogatepass").split("\r\n")[1:]))
    return fields, rest[: int(fields["content-length"])]


def split_http(block: bytes) -> tuple[dict[str, str], bytes]:
    """Header fields (lower-case names) and body of an HTTP message."""
    head, _, body = block.partition(b"\r\n\r\n")
    return dict((k.strip().lower(), v.strip()) for k, _, v in (x.partition(":") for x in head.decode("latin-1").split("\r\n")[1:])), body


def index_line(line: str, columns: list[str]) -> tuple[int, int, str] | None:
    """(offset, length, file name) of an index line: own lines, CDXJ, or CDX whose header named the columns; None for a header or a line without an offset."""
    if "{" in line:
        got = json.loads(line[line.index("{") :])
        return (int(got["offset"]), int(got["length"]), got.get("filename", "")) if "offset" in got and "length" in got else None
    cells = line.split()
    if len(cells) == 3 and not columns:
        return int(cells[1]), int(cells[2]), ""
    named = dict(zip(columns, cells))
    return (int(named["V"]), int(named["S"]), named.get("g", "")) if named.get("V", "-") != "-" and named.get("S", "-") != "-" else None


class PackageWriter:
    """Streams records into one package; the index is kept until the end, about 60 bytes a record."""

    def __init__(self, uri: str) -> None:
        self.fs, self.path = open_fs(uri)
        self.fs.create_dir(self.path.rpartition("/")[0], recursive=True)
        self.temp = f"{self.path}.{uuid.uuid4().hex}.part"
        self.out = self.fs.open_output_stream(self.temp)
        self.zip = zipfile.ZipFile(self.out, "w", zipfile.ZIP_STORED, allowZip64=True)
        self.member = self.zip.open(zipfile.ZipInfo(DATA, (2024, 1, 1, 0, 0, 0)), "w", force_zip64=True)
        self.size, self.index = 0, io.StringIO()

    def add(self, raw: bytes, page_id: int | None) -> None:
        self.member.write(raw)
        self.index.write(f"{'-' if page_id is None else page_id} {self.size} {len(raw)}\n")
        self.size += len(raw)

    def close(self) -> str:
        self.member.close()
        self.zip.writestr(zipfile.ZipInfo(INDEX, (2024, 1, 1, 0, 0, 0)), self.index.getvalue())
        self.zip.close()
        self.out.close()
        self.fs.move(self.temp, self.path)  # a retried task writes the same name: readers see whole packages only
        return self.path


class PackageReader:
    """Range reads from a package: directory, stored members, index lines, records."""

    def __init__(self, uri: str) -> None:
        fs, path = open_fs(uri)
        self.file = fs.open_input_file(path)
        self.members = self._directory(self.file.size())
        self._bases: dict[str, tuple[int, int]] = {}

    def _read(self, offset: int, length: int) -> bytes:
        return self.file.read_at(length, offset)

    def _directory(self, size: int) -> dict[str, tuple[int, int, int]]:
        """Name -> (offset of its local header, length, method), from the central directory, by ZIP64 records where 32 bits don't do."""
        tail_at = max(0, size - 65557)
        tail = self._read(tail_at, size - tail_at)
        end = tail.rfind(b"PK\x05\x06")
        while end >= 0 and (end + 22 > len(tail) or end + 22 + struct.unpack_from("<H", tail, end + 20)[0] != len(tail)):
            end = tail.rfind(b"PK\x05\x06", 0, end)  # the mark inside a comment is not the record
        if end < 0:
            raise ValueError("no end of central directory")
        entries, length, offset = struct.unpack_from("<HII", tail, end + 10)
        if entries == 0xFFFF or length == 0xFFFFFFFF or offset == 0xFFFFFFFF:
            mark, _, at, _ = struct.unpack("<IIQI", self._read(tail_at + end - 20, 20))
            if mark != 0x07064B50:
                raise ValueError("no ZIP64 locator")
            wide = self._read(at, 56)
            if wide[:4] != b"PK\x06\x06":
                raise ValueError("no ZIP64 end of central directory")
            entries, length, offset = struct.unpack_from("<QQQ", wide, 32)
        data, at, out = self._read(offset, length), 0, {}
        for _ in range(entries):
            if data[at : at + 4] != b"PK\x01\x02":
                raise ValueError("bad central directory")
            method, = struct.unpack_from("<H", data, at + 10)
            packed, full, names, extras, comments = struct.unpack_from("<IIHHH", data, at + 20)
            where, = struct.unpack_from("<I", data, at + 42)
            name = data[at + 46 : at + 46 + names].decode()
            extra, i = data[at + 46 + names : at + 46 + names + extras], 0
            while i + 4 <= len(extra):
                kind, n = struct.unpack_from("<HH", extra, i)
                if kind == 1:  # ZIP64: only the fields that overflowed, in this order
                    j = i + 4
                    if full == 0xFFFFFFFF:
                        full, j = struct.unpack_from("<Q", extra, j)[0], j + 8
                    if packed == 0xFFFFFFFF:
                        packed, j = struct.unpack_from("<Q", extra, j)[0], j + 8
                    if where == 0xFFFFFFFF:
                        where = struct.unpack_from("<Q", extra, j)[0]
                i += 4 + n
            out[name] = (where, packed, method)
            at += 46 + names + extras + comments
        return out

    def locate(self, name: str) -> tuple[int, int]:
        """Offset and length of a stored member's bytes."""
        where, length, method = self.members[name]
        if method != 0:
            raise ValueError(f"{name} is not stored")
        head = self._read(where, 30)
        if head[:4] != b"PK\x03\x04":
            raise ValueError("bad local header")
        names, extras = struct.unpack_from("<HH", head, 26)
        return where + 30 + names + extras, length

    def _ranges(self, name: str, at: int = 0) -> Iterator[bytes]:
        """A stored member's bytes from ``at`` on, about a megabyte at a time."""
        base, size = self.locate(name)
        while at < size:
            n = min(size - at, _RANGE)
            yield self._read(base + at, n)
            at += n

    def _lines(self, name: str) -> Iterator[str]:
        tool = zlib.decompressobj(31) if name.endswith(".gz") else None
        rest = b""
        for data in self._ranges(name):
            if tool:
                plain = b""
                while data:  # gzip members follow each other
                    plain, data = plain + tool.decompress(data), b""
                    if tool.eof:
                        tool, data = zlib.decompressobj(31), tool.unused_data
                data = plain
            *lines, rest = (rest + data).split(b"\n")
            yield from (x.decode() for x in lines if x.strip())
        if rest.strip():  # the last line may have no end
            yield rest.decode()

    def archives(self) -> list[str]:
        """Names of the members that hold records."""
        return sorted(n for n in self.members if n.startswith("archive/") and n.endswith((".warc.gz", ".warc")))

    def located(self) -> Iterator[tuple[str, int, int]]:
        """(archive, offset, length) of each record that an index names."""
        archives = self.archives()
        for name in sorted(n for n in self.members if n.startswith("indexes/") and n.endswith((".cdx", ".cdxj", ".cdx.gz", ".cdxj.gz"))):
            columns: list[str] = []
            for line in self._lines(name):
                if line.startswith((" CDX ", "CDX ")):
                    columns = line.split()[1:]
                    continue
                got = index_line(line, columns)
                if got:
                    offset, length, file = got
                    yield (f"archive/{file.rpartition('/')[2]}" if file else archives[0]), offset, length

    def index(self) -> Iterator[tuple[int | None, int, int]]:
        """(page_id, offset, length) of each record of a package of our own."""
        for line in self._lines(INDEX):
            page_id, offset, length = line.split()
            yield None if page_id == "-" else int(page_id), int(offset), int(length)

    def record(self, offset: int, length: int, name: str = DATA) -> tuple[dict[str, str], bytes]:
        """The record at an offset of an archive."""
        if name not in self._bases:
            self._bases[name] = self.locate(name)
        base, size = self._bases[name]
        if offset + length > size:
            raise ValueError("record past its member")
        return parse_record(self._read(base + offset, length))

    def scan(self, name: str) -> Iterator[tuple[dict[str, str], bytes]]:
        """The records of an archive in their order, without an index. A record of a plain archive is held whole, as one of a gzipped archive is."""
        held = b""
        for data in self._ranges(name):
            held += data
            while held:
                if name.endswith(".gz"):
                    tool = zlib.decompressobj(31)
                    plain = tool.decompress(held)
                    if not tool.eof:
                        break
                    held = tool.unused_data
                else:
                    head, mark, _ = held.partition(b"\r\n\r\n")
                    size = re.search(rb"(?i)\r\ncontent-length:\s*(\d+)", head)
                    end = len(head) + 8 + int(size[1]) if mark and size else len(held) + 1
                    if end > len(held):
                        break
                    plain, held = held[:end], held[end:]
                yield parse_record(plain)
        if held.strip(b"\r\n\0"):
            raise ValueError(f"{name} ends inside a record")

    def records(self) -> Iterator[tuple[dict[str, str], bytes]]:
        """All records: those that an index names by range reads, then those of archives that none names."""
        seen = set()
        for name, offset, length in self.located():
            seen.add(name)
            yield self.record(offset, length, name)
        for name in self.archives():
            if name not in seen:
                yield from self.scan(name)

    def close(self) -> None:
        self.file.close()


def write_packages(pages: DataFrame, folder: str) -> DataFrame:
    """Writes ``pages(page_id, url, html)`` as packages under ``folder`` (a URI that all executors reach); one row ``path, records`` per package.

    Of records with equal payloads of at least 1000 bytes, that with the largest page_id is a response, the others revisit it; smaller ones are all responses. Null html
    is an empty payload, null url an empty one. Rows with a null page_id are written as well; equal payloads of such rows only are all responses. Rows that repeat a page_id and
    payload are one record each. Small payloads and those of very frequent digests stay where they are; only the others meet by digest.
    """
    body = F.coalesce("html", F.lit("")).cast("binary")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.coalesce("url", F.lit("")).alias("url"), body.alias("payload"), F.sha1(body).alias("digest"))
    large = F.length("payload") >= _LEAST_REVISIT
    shared = rows.where(large).groupBy("digest").agg(F.max("page_id").alias("last"), F.count(F.lit(1)).alias("copies")).where("copies > 1 and last is not null")
    shared, _ = written(shared, "shared-payloads")
    share = F.lit(4096) * F.col("copies") >= F.lit(pages.count())
    hot, cold = shared.where(share).select("digest", "last"), shared.where(~share).select("digest", "last")  # at most 4096 digests hold 1/4096 of the rows or more
    rows = rows.join(hot.hint("broadcast"), "digest", "left")
    rest = large & F.col("last").isNull()
    rows = rows.where(~rest).unionByName(rows.where(rest).drop("last").join(cold.hint("merge"), "digest", "left"))
    rows = rows.withColumn("refers", F.when(large & ~F.col("last").eqNullSafe(F.col("page_id")), F.col("last")))
    # a revisit needs no payload, but its length
    rows = rows.select("page_id", "url", "digest", "refers", F.when(F.col("refers").isNull(), F.col("payload")).alias("payload"), F.length("payload").cast("long").alias("size"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        writer, done, count, number = None, [], 0, 0
        for batch in batches:
            for row in batch.to_pylist():
                if writer is None:
                    writer = PackageWriter(f"{folder}/part-{part:06d}-{number:04d}.wacz")
                    number, count = number + 1, 0
                kind = "response" if row["refers"] is None else "revisit"
                payload = row["payload"] if kind == "response" else _Sized(row["size"])
                writer.add(record(kind, row["url"], payload, row["digest"], row["page_id"], row["refers"], f"{part}:{number}:{count}"), row["page_id"])
                count += 1
                if writer.size >= _PACKAGE_BYTES:
                    done.append((writer.close(), count))
                    writer = None
        if writer is not None:
            done.append((writer.close(), count))
        yield pa.RecordBatch.from_arrays([pa.array([f"{folder}/{p.rpartition('/')[2]}" for p, _ in done], pa.string()), pa.array([n for _, n in done], pa.int64())], ["path", "records"])

    return rows.mapInArrow(run, "path string, records long")


class _Sized:
    """Stands for a payload of which only the length is needed."""

    def __init__(self, size: int) -> None:
        self.size = size

    def __len__(self) -> int:
        return self.size


def read_packages(paths: DataFrame, payloads: bool = False) -> DataFrame:
    """Reads packages named by ``path`` back: ``page_id, payload_bytes, payload_digest, record_type, refers_to, url`` (and ``payload``) of each response and revisit.

    A response's length and digest are computed from the payload that was read; a digest in its header must agree. A revisit's come from its headers, as its payload lies in the
    record it refers to: the payload digest, and the Content-Length of the HTTP header it keeps (null without one). Packages of others have no page ids: null.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url", *(["payload"] if payloads else [])]
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), *([pa.binary()] if payloads else [])]
        number = lambda fields, name: int(fields[name]) if fields.get(name, "").isdigit() or fields.get(name, "")[:1] == "-" else None
        for batch in batches:
            for path in batch.column(0).to_pylist():
                reader, rows = PackageReader(path), []
                for fields, block in reader.records():
                    kind = fields.get("warc-type")
                    if kind not in ("response", "revisit"):
                        continue
                    http, payload = split_http(block)
                    stated = fields.get("warc-payload-digest", "")
                    if kind == "response":
                        size, digest = len(payload), hashlib.sha1(payload).hexdigest()
                        if stated.startswith("sha1:") and stated[5:] not in (digest, base64.b32encode(bytes.fromhex(digest)).decode()):
                            raise ValueError(f"{path}: payload of {fields['warc-target-uri']} doesn't match its digest")
                    else:
                        payload, size = None, number(http, "content-length")
                        digest = stated.removeprefix("sha1:")
                        digest = base64.b32decode(digest).hex() if len(digest) == 32 else digest
                    rows.append((number(fields, "x-page-id"), size, digest, kind, number(fields, "x-refers-to-page-id"), fields.get("warc-target-uri"), *([payload] if payloads else [])))
                    if len(rows) >= 2000:
                        yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*rows), kinds)], names)
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*rows), kinds)], names)
                reader.close()

    return paths.select("path").mapInArrow(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string" + ", payload binary" * payloads)


def round_trip(pages: DataFrame) -> DataFrame:
    """The contract's query: writes all of ``pages`` into the shared folder, then reads the archives back, a package per task."""
    spark = pages.sparkSession
    listed, _ = written(write_packages(pages, new_path(spark, "packages")), "package-list")
    packages = listed.count()
    return read_packages(listed.repartition(max(1, packages), "path")).drop("url")


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS body, octet_length(encode(coalesce(html, ''))) AS n, sha1(coalesce(html, '')) AS digest FROM pages),
l AS (SELECT *, CASE WHEN n >= 1000 THEN max(page_id) OVER (PARTITION BY digest) ELSE page_id END AS last FROM p)
SELECT page_id, n AS payload_bytes, digest AS payload_digest, CASE WHEN last = page_id THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN last <> page_id THEN last END AS refers_to FROM l
"""
