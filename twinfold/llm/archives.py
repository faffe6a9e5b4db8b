"""Operator 4: WARC records in ZIP packages, read back by ranges without extraction.

A package holds stored (uncompressed) members: archives below ``archive/``, with one gzip member per record
(or none, for ``.warc``), and indexes below ``indexes/``, with a record's archive, offset and length a line. The reader
finds the end-of-central-directory record, follows the ZIP64 locator where the 32-bit fields are saturated, walks the
central directory, resolves a stored member's data offset from its local header, and then reads only the indexes and
the byte ranges of the records it wants. Packages of other writers may hold several archives, gzipped or deflated
indexes, indexes with a field legend, or none at all, in which case the archives are walked once.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import itertools
import json
import re
import struct
import uuid
import zipfile
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from urllib.parse import quote

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twinfold.runtime import Workspace

ARCHIVE, INDEX = "archive/data.warc.gz", "indexes/index.cdx"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")  # the URL namespace of RFC 4122
EPOCH, STAMP = "2000-01-01T00:00:00Z", "20000101000000"  # pages carry no fetch time


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (fs.LocalFileSystem(), uri)


def sha1_base32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_urn(page_id: int) -> str:
    return f"<urn:uuid:{uuid.uuid5(NAMESPACE, f'page:{page_id}')}>"


def warc_record(page_id: int, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One WARC/1.1 record. Line breaks inside a URL are percent-encoded."""
    target = (url or "").replace("\r", "%0D").replace("\n", "%0A")
    body = b"" if refers_to is not None else payload
    lines = ["WARC/1.1", f"WARC-Type: {'revisit' if refers_to is not None else 'response'}", f"WARC-Record-ID: {record_urn(page_id)}", f"WARC-Date: {EPOCH}", f"WARC-Target-URI: {target}", f"WARC-Payload-Digest: sha1:{digest}", f"Page-ID: {page_id}", f"Payload-Length: {len(payload)}"]
    if refers_to is not None:
        lines += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_urn(refers_to)}", f"Refers-To-Page-ID: {refers_to}"]
    lines += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(body)}", "", ""]
    return "\r\n".join(lines).encode() + body + b"\r\n\r\n"


def parse_record(data: bytes) -> tuple[dict[str, str], bytes]:
    """The fields, by lower-case name, and the block of one record."""
    head, _, rest = data.partition(b"\r\n\r\n")
    version, *lines = head.decode("utf-8", "replace").split("\r\n")
    if not version.startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in lines)}
    return fields, rest[: int(fields["content-length"])]


def record_row(data: bytes) -> tuple:
    """The columns of RECORD of one record. The payload of an HTTP message is what follows its head."""
    fields, block = parse_record(data)
    kind, number = fields["warc-type"], lambda name: int(fields[name]) if fields.get(name, "").lstrip("-").isdigit() else None
    said = fields.get("warc-payload-digest", "").partition("sha1:")[2] or None
    body = block.partition(b"\r\n\r\n")[2] if fields.get("content-type", "").startswith("application/http") else block
    revisit = kind == "revisit"
    return (
        number("page-id"), fields.get("warc-target-uri"), kind, number("refers-to-page-id"), said if revisit else sha1_base32(body),
        number("payload-length") if revisit else len(body), fields.get("warc-record-id"), fields.get("warc-refers-to"), None if revisit else body)


@dataclass(frozen=True)
class Member:
    name: str
    method: int
    size: int
    header: int  # offset of the local header


class PackageReader:
    """Members of a ZIP package, by range reads of a seekable file."""

    def __init__(self, source, size: int):
        self.source, self.size = source, size
        self.members = {m.name: m for m in self._directory()}
        self.offsets: dict[str, int] = {}

    def _read(self, at: int, n: int) -> bytes:
        self.source.seek(at)
        data = self.source.read(n)
        if len(data) != n:
            raise EOFError(f"{n} bytes wanted at {at}, {len(data)} there")
        return data

    def _directory(self) -> Iterator[Member]:
        tail_at = max(0, self.size - 22 - 65535)
        tail = self._read(tail_at, self.size - tail_at)
        end = tail.rfind(b"PK\x05\x06")
        while end >= 0 and tail[end + 20 : end + 22] != struct.pack("<H", max(0, len(tail) - end - 22)):
            end = tail.rfind(b"PK\x05\x06", 0, end)  # the signature inside a comment
        if end < 0:
            raise ValueError("no end of central directory")
        count, length, offset = struct.unpack_from("<HII", tail, end + 10)
        if count == 0xFFFF or length == 0xFFFFFFFF or offset == 0xFFFFFFFF:
            signature, _, at, _ = struct.unpack("<4sIQI", self._read(tail_at + end - 20, 20))
            if signature != b"PK\x06\x07":
                raise ValueError("no ZIP64 locator")
            wide = self._read(at, 56)
            if wide[:4] != b"PK\x06\x06":
                raise ValueError("no ZIP64 end of central directory")
            count, length, offset = struct.unpack_from("<QQQ", wide, 32)
        entries, at = self._read(offset, length), 0
        for _ in range(count):
            if entries[at : at + 4] != b"PK\x01\x02":
                raise ValueError("broken central directory")
            method, = struct.unpack_from("<H", entries, at + 10)
            packed, plain, names, extras, comments = struct.unpack_from("<IIHHH", entries, at + 20)
            header, = struct.unpack_from("<I", entries, at + 42)
            name, extra = entries[at + 46 : at + 46 + names], entries[at + 46 + names : at + 46 + names + extras]
            while len(extra) >= 4:
                kind, n = struct.unpack_from("<HH", extra)
                if kind == 1:
                    wide, k = struct.unpack_from(f"<{n // 8}Q", extra, 4), 0
                    if plain == 0xFFFFFFFF:
                        plain, k = wide[k], k + 1
                    if packed == 0xFFFFFFFF:
                        packed, k = wide[k], k + 1
                    if header == 0xFFFFFFFF:
                        header = wide[k]
                extra = extra[4 + n :]
            yield Member(name.decode(), method, packed, header)
            at += 46 + names + extras + comments

    def data_offset(self, name: str, stored: bool = True) -> int:
        member = self.members[name]
        if stored and member.method != 0:
            raise ValueError(f"{name} is compressed as a whole; range reads need stored members")
        if name not in self.offsets:
            local = self._read(member.header, 30)
            if local[:4] != b"PK\x03\x04":
                raise ValueError("no local header")
            names, extras = struct.unpack_from("<HH", local, 26)
            self.offsets[name] = member.header + 30 + names + extras
        return self.offsets[name]

    def whole(self, name: str) -> bytes:
        """All of a member, stored or deflated."""
        data = self._read(self.data_offset(name, stored=False), self.members[name].size)
        if self.members[name].method not in (0, 8):
            raise ValueError(f"{name} has an unknown compression")
        return zlib.decompress(data, -15) if self.members[name].method else data

    def read(self, name: str, offset: int = 0, length: int | None = None) -> bytes:
        return self._read(self.data_offset(name) + offset, self.members[name].size - offset if length is None else length)


def archive_of(name: str, there: dict[str, Member]) -> str:
    """The member that an index line's file name means, which may lack its folder."""
    return name if name in there else f"archive/{name}"


def index_lines(text: str, archives: list[str], there: dict[str, Member]) -> Iterator[tuple]:
    """(member, page_id, offset, length, digest) of the lines of an index.

    A line ends in a JSON object, or has the fields that the legend in the first line names by letter. Lines that
    name no file mean the only archive.
    """
    legend: list[str] = []
    for line in text.split("\n"):
        if line.lstrip().startswith("CDX "):
            legend = line.split()[1:]
            continue
        at = line.find("{")
        if at >= 0:
            found = json.loads(line[at:])
        elif legend and line.strip():
            names = {"S": "length", "V": "offset", "g": "filename", "k": "digest"}
            found = {names[c]: v for c, v in zip(legend, line.split()) if c in names}
        else:
            continue
        name = found.get("filename") or (archives[0] if len(archives) == 1 else None)
        if name is None:
            raise ValueError("an index line names none of several archives")
        digest = str(found.get("digest") or "").rpartition(":")[2] or None
        yield archive_of(name, there), found.get("page-id"), int(found["offset"]), int(found["length"]), digest


def walked(reader: PackageReader, name: str, step: int = 1 << 20) -> Iterator[tuple]:
    """(member, page_id, offset, length, digest) of the records of an archive without an index, a block in memory at a time."""
    start, size = reader.data_offset(name), reader.members[name].size
    at = 0
    if not name.endswith(".gz"):
        while at < size:
            head = reader._read(start + at, min(step, size - at))
            end = head.index(b"\r\n\r\n")
            n = end + 8 + int(re.search(rb"(?im)^content-length:\s*(\d+)", head[:end])[1])
            yield name, None, at, min(n, size - at), None
            at += n
        return
    squeezer, begin, read, rest = zlib.decompressobj(31), 0, 0, b""
    while read < size or rest:
        if not rest:
            rest = reader._read(start + read, min(step, size - read))
            read += len(rest)
        squeezer.decompress(rest)
        rest = b""
        if squeezer.eof:
            rest = squeezer.unused_data
            yield name, None, begin, read - len(rest) - begin, None
            squeezer, begin = zlib.decompressobj(31), read - len(rest)


def package_records(reader: PackageReader) -> Iterator[tuple]:
    """(member, page_id, offset, length, digest) of all records: from the indexes, and by a walk of archives that no index names."""
    archives = sorted(n for n in reader.members if n.startswith("archive/") and n.endswith((".warc", ".warc.gz")))
    indexes = sorted(n for n in reader.members if n.startswith("indexes/") and n.removesuffix(".gz").endswith((".cdx", ".cdxj")))
    named = set()
    for name in indexes:
        data = reader.whole(name)
        data = gzip.decompress(data) if name.endswith(".gz") else data
        for row in index_lines(data.decode(), archives, reader.members):
            named.add(row[0])
            yield row
    for name in archives:
        if name not in named:
            yield from walked(reader, name)


def with_leaders(pages: DataFrame, ws: Workspace, least_bytes: int = 0) -> DataFrame:
    """pages(page_id, url, html) plus ``leader``: the smallest page_id with an equal payload, null for
    rows of that page_id with that payload and for payloads under ``least_bytes``.

    Only digests travel: html never takes part in the aggregation, and a digest that a third of all
    rows share is reduced to one row per task before the shuffle. A row is known by its page_id and digest,
    so rows that repeat an id keep their own payloads.
    """
    body = F.encode(F.coalesce("html", F.lit("")), "UTF-8")
    keyed = pages.select("page_id", "url", "html", F.sha1(body).alias("sha"), F.octet_length(body).alias("n"))
    first = keyed.groupBy("sha").agg(F.min("page_id").alias("leader"), F.count("*").alias("copies")).filter("copies > 1").select("sha", "leader")
    first = ws.keep(first, "leaders")
    ids = keyed.select("page_id", "sha", "n").join(first, "sha").filter(f"page_id > leader and n >= {least_bytes}").select("page_id", "sha", "leader").distinct()
    return keyed.drop("n").join(ws.keep(ids, "revisits"), ["page_id", "sha"], "left").select("page_id", "url", "html", "leader")


def write_packages(pages: DataFrame, path: str, ws: Workspace, least_bytes: int = 0) -> DataFrame:
    """Write one package per task below ``path``; returns the manifest (package, records).

    A package's name is new for every attempt of a task, and the manifest lists those of the attempts
    that ended well, so a lost executor leaves at most files that nothing refers to. Null html is an
    empty payload; rows with a null page_id are not pages and are left out; repeated rows give a record
    each, and those that share the smallest page_id of their payload are responses all; rows of one page_id with
    different payloads keep each its own; an empty table gives no package; other columns are ignored.
    """

    def run(batches):
        target, root = opened(path)
        target.create_dir(root, recursive=True)
        name, lines, data, position, out, package = f"{uuid.uuid4().hex}.zip", [], None, 0, None, None
        for batch in batches:
            cols = [batch.column(c).to_pylist() for c in ("page_id", "url", "html", "leader")]
            for page_id, url, html, leader in zip(*cols):
                if package is None:
                    out = target.open_output_stream(f"{root}/{name}")
                    package = zipfile.ZipFile(out, "w", zipfile.ZIP_STORED, allowZip64=True)
                    data = package.open(ARCHIVE, "w", force_zip64=True)
                payload = (html or "").encode()
                digest = sha1_base32(payload)
                squeezer = zlib.compressobj(1, zlib.DEFLATED, 31)
                blob = squeezer.compress(warc_record(page_id, url, payload, digest, leader)) + squeezer.flush()
                data.write(blob)
                entry = {"url": url or "", "digest": f"sha1:{digest}", "offset": str(position), "length": str(len(blob)), "filename": ARCHIVE.rpartition("/")[2], "page-id": page_id}
                lines.append(f"{quote(url or '', safe='')} {STAMP} {json.dumps(entry)}")
                position += len(blob)
        if package is not None:
            data.close()
            with package.open(INDEX, "w", force_zip64=True) as index:
                index.write("\n".join(lines).encode())
            package.close()
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array([f"{path}/{name}"]), pa.array([len(lines)], pa.int64())], ["package", "records"])

    rows = with_leaders(pages.select(F.col("page_id").cast("long"), "url", "html").filter("page_id is not null"), ws, least_bytes)
    return ws.keep(rows.mapInArrow(run, "package string, records long"), "manifest")


INDEXED = "package string, member string, page_id long, offset long, length long, digest string"


def package_index(spark: SparkSession, manifest: DataFrame) -> DataFrame:
    """(package, member, page_id, offset, length, digest) of every record of manifest(package).

    Read from the index members alone; archives that none names are walked. page_id is null where the writer gave none.
    """

    def run(batches):
        for batch in batches:
            for uri in batch.column("package").to_pylist():
                source, path = opened(uri)
                with source.open_input_file(path) as file:
                    rows = package_records(PackageReader(file, file.size()))
                    while part := list(itertools.islice(rows, 50_000)):
                        kinds = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string()]
                        yield pa.RecordBatch.from_arrays([pa.array([uri] * len(part)), *(pa.array(c, t) for c, t in zip(zip(*part), kinds))], [x.split()[0] for x in INDEXED.split(", ")])

    return manifest.select("package").repartition(max(1, spark.sparkContext.defaultParallelism), "package").mapInArrow(run, INDEXED)


RECORD = "page_id long, url string, record_type string, refers_to long, payload_digest string, payload_bytes long, record_id string, refers_to_id string, payload binary"


def read_records(index: DataFrame, with_payload: bool = True) -> DataFrame:
    """The records at the ranges of ``index``; the payload of a revisit is null.

    For a response, digest and length are computed from the payload read; for a revisit they are the
    record's own statement about the payload it refers to. Records without a page number have a null one; an empty
    index gives no rows.
    """
    schema = RECORD if with_payload else RECORD.rpartition(",")[0]
    kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.binary()]
    width = len(kinds) - (not with_payload)

    def run(batches):
        uri = file = reader = None
        for batch in batches:
            rows = []
            for u, m, at, n in zip(*(batch.column(c).to_pylist() for c in ("package", "member", "offset", "length"))):
                if u != uri:
                    if file is not None:
                        file.close()
                    source, path = opened(u)
                    file = source.open_input_file(path)
                    reader, uri = PackageReader(file, file.size()), u
                data = reader.read(m, at, n)
                rows.append(record_row(zlib.decompress(data, 31) if m.endswith(".gz") else data)[:width])
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], [x.split()[0] for x in schema.split(", ")])
        if file is not None:
            file.close()

    return index.sortWithinPartitions("package", "member", "offset").mapInArrow(run, schema)


def package_bytes(members: dict[str, bytes]) -> bytes:
    """A small stored package in memory, for tests and tools."""
    out = io.BytesIO()
    with zipfile.ZipFile(out, "w", zipfile.ZIP_STORED) as z:
        for name, data in members.items():
            z.writestr(name, data)
    return out.getvalue()
