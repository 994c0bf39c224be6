"""WARC archives: writing with revisit records, and a Spark data source that reads headers first.

Every record is a gzip member of its own whose extra field carries the member's length (two-letter id ``sl``),
so a reader inflates the first bytes for the headers, tests the record-type and header predicates, and goes to
the next member without inflating the payload of a record that it does not want. Archives of other writers are
read as well: gzip members without a length (unpacked to their end, one after the other), plain files, records
without the private payload length, HTTP messages, digests in base 32.

Equal payloads of at least ``min_bytes`` bytes are stored once: the record of the largest page_id is the
response, the others are revisits that carry its digest and length. Nulls and edge cases: null html is an empty
payload; null url gives no target header; a null page_id never becomes the response of a group that has another
(a group of nulls only keeps its payloads); rows repeated with the largest page_id are responses each; an empty
table gives no file and an empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import struct
import urllib.parse
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition

from .common import materialize, open_fs, scratch

SCHEMA = "record_type string, record_id string, target_uri string, refers_to string, payload_bytes long, payload_digest string, headers map<string,string>, payload binary"
_ROLL = 256 << 20
#: Bytes read from the file, and unpacked, at a time until the headers end.
_HEAD, _STEP = 4096, 512


def member(headers: list[tuple[str, str]], payload: bytes, level: int = 3) -> bytes:
    """A record as one gzip member."""
    head = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in headers) + f"Content-Length: {len(payload)}\r\n\r\n"
    plain = head.encode() + payload + b"\r\n\r\n"
    packer = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = packer.compress(plain) + packer.flush()
    size = 24 + len(body) + 8
    return struct.pack("<BBBBIBBH2sHQ", 0x1F, 0x8B, 8, 4, 0, 0, 255, 12, b"sl", 8, size) + body + struct.pack("<II", zlib.crc32(plain), len(plain) & 0xFFFFFFFF)


def _quote(value: str) -> str:
    return urllib.parse.quote(value, safe="!$&'()*+,/:;=?@[]~%#-._")


def plan_records(pages: DataFrame, min_bytes: int = 1000) -> DataFrame:
    """page_id, url, payload, payload_digest, refers_to (null for responses)."""
    rows = pages.select("page_id", "url", F.encode(F.coalesce("html", F.lit("")), "utf-8").alias("payload"))
    rows = rows.withColumn("size", F.octet_length("payload")).withColumn("payload_digest", F.sha1("payload"))
    big = F.col("size") >= min_bytes
    # short payloads have keys of their own, so that no shared key gathers them in one task
    keyed = rows.withColumn("key", F.when(big, F.sha2("payload", 256)).otherwise(F.concat(F.lit("#"), F.monotonically_increasing_id().cast("string"))))
    # only digests that occur twice; partial maxima are taken before the shuffle
    last = keyed.where(big).groupBy("key").agg(F.max("page_id").alias("last"), F.count(F.lit(1)).alias("n")).where("n > 1").select("key", "last")
    joined = keyed.join(last, "key", "left")
    return joined.select("page_id", "url", "payload", "payload_digest", "size", F.when(~F.coalesce(F.col("page_id") == F.col("last"), F.col("last").isNull()), F.col("last")).alias("refers_to"))


def write_archive(records: DataFrame, path: str) -> DataFrame:
    """Write the planned records; returns the stored list of files. Repeated tasks replace their own files."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, roll, out, done, size = TaskContext.get().partitionId(), 0, None, [], 0
        fs, folder = open_fs(path)

        def close() -> None:
            out.close()
            fs.move(temp, name)
            done.append(name)

        for b in batches:
            for x in zip(*(b.column(k) for k in ("page_id", "url", "payload", "payload_digest", "refers_to")), strict=True):
                page, url, payload, digest, other = (v.as_py() for v in x)
                if out is None:
                    fs.create_dir(folder, recursive=True)
                    name, temp = f"{folder}/part-{part:06d}-{roll:04d}.warc.gz", f"{folder}/.{part:06d}-{uuid.uuid4().hex}"
                    out, size, roll = fs.open_output_stream(temp), 0, roll + 1
                headers = [("WARC-Type", "response" if other is None else "revisit"), ("WARC-Date", "1970-01-01T00:00:00Z"), ("WARC-Payload-Digest", f"sha1:{digest}"), ("WARC-Payload-Length", str(len(payload)))]
                headers += [("WARC-Record-ID", f"<urn:page:{'none' if page is None else page}>")]
                headers += [] if url is None else [("WARC-Target-URI", _quote(url))]
                headers += [] if other is None else [("WARC-Refers-To", f"<urn:page:{other}>"), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
                size += out.write(member(headers, payload if other is None else b"")) or 0
                if size > _ROLL:
                    close()
                    out = None
        if out is not None:
            close()
        yield pa.RecordBatch.from_pydict({"file": pa.array(done, pa.string())})

    return materialize(records.mapInArrow(run, "file string"), "warc-files")


def _is_indexed(first: bytes) -> bool:
    """Does a gzip member carry its own length?"""
    return first[:4] == b"\x1f\x8b\x08\x04" and first[12:14] == b"sl"


def _headers(lines: list[bytes]) -> dict[str, str]:
    """Names and values, a folded line being part of the one before."""
    out: dict[str, str] = {}
    name = None
    for line in lines:
        text = line.decode("utf-8", "replace")
        if name is not None and text[:1] in " \t":
            out[name] += " " + text.strip()
        else:
            name, _, value = text.partition(":")
            name = name.strip()
            out[name] = value.strip()
    return out


class Scan:
    """Reads the records of one open file; ``want(headers)`` says 0 skip, 1 headers only, 2 block as well.

    Members that carry their length are opened as far as their headers and passed over otherwise. Any other member,
    and a plain file, is read as a stream. ``inflated`` counts the bytes that were unpacked.
    """

    def __init__(self, f, want):
        self.f, self.want, self.inflated = f, want, 0

    def __iter__(self) -> Iterator[tuple[dict[str, str], bytes | None]]:
        at, end = 0, self.f.size()
        while at < end:
            self.f.seek(at)
            first = self.f.read(min(_HEAD, end - at))
            if not _is_indexed(first):
                yield from self._stream(at, first[:2] == b"\x1f\x8b")
                return
            at, headers, block = self._member(at, first)
            if headers is not None:
                yield headers, block

    def _member(self, at: int, first: bytes) -> tuple[int, dict[str, str] | None, bytes | None]:
        size = struct.unpack_from("<Q", first, 16)[0]
        opener = zlib.decompressobj(-15)
        plain, fed = opener.decompress(first[24:size], _STEP), min(len(first), size)
        while (stop := plain.find(b"\r\n\r\n")) < 0:
            rest = opener.unconsumed_tail
            if not rest:
                self.f.seek(at + fed)
                rest = self.f.read(min(_HEAD, size - fed))
                fed += len(rest)
                if not rest:
                    raise ValueError(f"the record at {at} has no end of headers")
            plain += opener.decompress(rest, _STEP)
        headers = _headers(plain[:stop].split(b"\r\n")[1:])
        wanted, block = self.want(headers), None
        if wanted == 2:
            self.f.seek(at + fed)
            plain += opener.decompress(opener.unconsumed_tail + self.f.read(size - fed))
            block = plain[stop + 4 :][: int(headers["Content-Length"])]
            self.f.seek(at + size - 8)
            if zlib.crc32(plain) != struct.unpack("<I", self.f.read(4))[0]:
                raise ValueError(f"the record at {at} is damaged")
        self.inflated += len(plain)
        return at + size, headers if wanted else None, block

    def _stream(self, at: int, packed: bool) -> Iterator[tuple[dict[str, str], bytes | None]]:
        self.f.seek(at)
        src = gzip.GzipFile(fileobj=self.f) if packed else io.BufferedReader(self.f, 1 << 16)
        while line := src.readline(1 << 16):
            if not line.strip():
                continue
            if not line.startswith(b"WARC/"):
                raise ValueError(f"no record begins with {line[:40]!r}")
            lines = []
            while (line := src.readline(1 << 16)).strip():
                lines.append(line.rstrip(b"\r\n"))
            headers = _headers(lines)
            size = int({k.lower(): v for k, v in headers.items()}["content-length"])
            wanted = self.want(headers)
            if wanted == 2:
                block = src.read(size)
                if len(block) < size:
                    raise ValueError("the last record is cut short")
                yield headers, block
            else:
                src.seek(size, 1)  # within a gzip member this unpacks what it passes
                if wanted:
                    yield headers, None
        self.inflated += src.tell() if packed else 0


def bare_digest(value: str | None) -> str | None:
    """A SHA-1 in lower-case hex, whether written in hex or in base 32; other algorithms keep their name."""
    name, _, text = (value or "").partition(":")
    if name.lower() != "sha1":
        return value
    return base64.b32decode(text.upper()).hex() if len(text) == 32 else text.lower()


class _Files(InputPartition):
    def __init__(self, names: list[str]):
        self.names = names


_TYPES = {"long": pa.int64(), "binary": pa.binary(), "map<string,string>": pa.map_(pa.string(), pa.string()), "string": pa.string()}
_ARROW = pa.schema([(n, _TYPES[t]) for n, t in (x.split(" ", 1) for x in SCHEMA.split(", "))])
_PUSHED = {"record_type": "warc-type", "target_uri": "warc-target-uri"}


class WarcReader(DataSourceReader):
    """Options: path (files named *.warc and *.warc.gz in it and below, or one file); type (record type);
    header.<name> (equal to); payload (false: leave it out); verify (true: read the payload for its length and
    digest and fail where they differ from the headers).

    Filters on equality of record_type, target_uri and payload_digest are taken over from the query. The payload is
    the block, of HTTP messages what follows their headers; revisits have none. payload_bytes is null where no
    header tells it and the block is not read.
    """

    def __init__(self, options):
        given = {k.lower(): v for k, v in options.items()}
        self.path = given["path"]
        self.tests = {k[7:]: v for k, v in given.items() if k.startswith("header.")} | ({"warc-type": given["type"]} if "type" in given else {})
        self.digest = None
        self.payload, self.verify = given.get("payload", "true") == "true", given.get("verify", "false") == "true"
        self.inflated = 0

    def pushed(self, filters):
        """Takes equality on the columns that are plain headers; returns the filters that Spark must still apply."""
        for x in filters:
            name = x.attribute[0] if isinstance(x, EqualTo) and len(x.attribute) == 1 and isinstance(x.value, str) else None
            if name in _PUSHED and self.tests.get(_PUSHED[name], x.value) == x.value:
                self.tests[_PUSHED[name]] = x.value
            elif name == "payload_digest" and self.digest in (None, x.value):
                self.digest = x.value
            else:
                yield x

    def partitions(self):
        from pyarrow import fs as pafs

        fs, folder = open_fs(self.path)
        if fs.get_file_info(folder).type == pafs.FileType.File:
            return [_Files([folder])]
        found = fs.get_file_info(pafs.FileSelector(folder, allow_not_found=True, recursive=True))
        mine = (x for x in found if x.type == pafs.FileType.File and not x.base_name.startswith((".", "_")))
        return [_Files([x.path]) for x in sorted(mine, key=lambda x: x.path) if x.path.endswith((".warc", ".warc.gz"))] or [_Files([])]

    def want(self, headers: dict[str, str]) -> int:
        low = {k.lower(): v for k, v in headers.items()}
        if any(low.get(k) != v for k, v in self.tests.items()):
            return 0
        if self.digest is not None and bare_digest(low.get("warc-payload-digest")) != self.digest:
            return 0
        return 2 if (self.payload or self.verify) and low.get("warc-type") != "revisit" else 1

    def row(self, headers: dict[str, str], block: bytes | None, name: str) -> tuple:
        low = {k.lower(): v for k, v in headers.items()}
        bare = lambda x: x and x.strip("<>").removeprefix("urn:page:")
        http = low.get("content-type", "").startswith("application/http")
        revisit = low.get("warc-type") == "revisit"
        payload = block.partition(b"\r\n\r\n")[2] if block is not None and http else block
        length = int(low["warc-payload-length"]) if "warc-payload-length" in low else None
        digest = bare_digest(low.get("warc-payload-digest"))
        if length is None and not revisit and (payload is not None or not http):
            length = len(payload) if payload is not None else int(low["content-length"])
        if self.verify and payload is not None:
            known = digest is None or ":" in digest or hashlib.sha1(payload).hexdigest() == digest
            if len(payload) != length or not known:
                raise ValueError(f"payload and headers differ in {name}")
        return (low.get("warc-type"), bare(low.get("warc-record-id")), low.get("warc-target-uri"), bare(low.get("warc-refers-to")), length, digest, list(headers.items()), payload if self.payload else None)

    def read(self, partition):
        fs, _ = open_fs(self.path)
        for name in partition.names:
            rows, held = [], 0
            with fs.open_input_file(name) as f:
                scan = Scan(f, self.want)
                for headers, block in scan:
                    rows.append(self.row(headers, block, name))
                    held += len(rows[-1][-1] or b"")
                    if len(rows) >= 2000 or held > 8 << 20:
                        yield _batch(rows)
                        rows, held = [], 0
                self.inflated += scan.inflated
            if rows:
                yield _batch(rows)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows, strict=True), _ARROW, strict=True)], schema=_ARROW)


class PushingWarcReader(WarcReader):
    def pushFilters(self, filters):
        yield from self.pushed(filters)


class WarcDataSource(DataSource):
    @classmethod
    def name(cls):
        return "warc"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return (PushingWarcReader if self.options.get("push", "false") == "true" else WarcReader)(self.options)


def read_archive(spark: SparkSession, path: str, push: bool = True, **options: str) -> DataFrame:
    """The records under ``path``. With ``push``, filters on record type and headers reach the reader; that takes the
    session's switch for Python data sources, which is set here (it can be set at any time)."""
    spark.dataSource.register(WarcDataSource)
    if push:
        spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    return spark.read.format("warc").option("push", str(push).lower()).options(**options).load(path)


def archive_digest(spark: SparkSession, pages: DataFrame, min_bytes: int = 1000) -> DataFrame:
    """Write all pages, read all records: page_id, payload_bytes, payload_digest, record_type, refers_to.

    Responses are read whole and checked against their headers; of revisits only the headers are read, and the
    reader passes over all other records.
    """
    path = scratch(spark, "warc")
    write_archive(plan_records(pages, min_bytes), path)
    responses = read_archive(spark, path, payload="false", verify="true").where("record_type = 'response'")
    revisits = read_archive(spark, path, payload="false").where("record_type = 'revisit'")
    number = lambda c: F.expr(f"try_cast({c} AS BIGINT)")
    columns = (number("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", number("refers_to").alias("refers_to"))
    return responses.select(*columns).union(revisits.select(*columns))
