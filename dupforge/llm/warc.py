"""Web archives: writing, reading, and normalising monolithic gzip streams.

A WARC file compressed as one gzip stream can only be read from its start. The normaliser inflates such a stream once,
rewrites every record as a gzip member of its own and writes a sidecar index of offsets, after which any record can be
read alone. Files live in a folder that all executors share; each is written under a name of the attempt and
renamed when complete, so a task that runs again after a lost executor replaces its own work and nothing else.
"""

from __future__ import annotations

import hashlib
import json
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupforge.llm.scratch import scratch_path, stored

CRLF = b"\r\n"
_CHUNK = 1 << 20
_NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")
_PROFILE = "http://netpreserve.org/warc/1.0/revisit/identical-payload-digest"


@dataclass(frozen=True)
class WarcSpec:
    """min_revisit_bytes: smallest payload that may become a revisit. date: of all records, so that rewriting is
    reproducible. levels: compression of the monolithic stream and of the members."""

    min_revisit_bytes: int = 100
    date: str = "2024-01-01T00:00:00Z"
    mono_level: int = 1
    member_level: int = 6
    file_bytes: int = 1 << 30


@dataclass
class Record:
    headers: dict[str, str]
    block: bytes

    @property
    def payload(self) -> bytes:
        """The body of the HTTP message that the block holds."""
        return self.block.partition(CRLF + CRLF)[2] if self.headers.get("content-type", "").startswith("application/http") else self.block


def record_id(page_id: int | None, row: int = 0) -> str:
    return f"<urn:uuid:{uuid.uuid5(_NAMESPACE, f'page:{page_id}:{row}')}>"


def build_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, spec: WarcSpec) -> bytes:
    """One response record, or a revisit of the response of page ``refers_to``, which holds no payload."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    head = [
        ("WARC-Type", "response" if refers_to is None else "revisit"),
        ("WARC-Record-ID", record_id(page_id)),
        ("WARC-Date", spec.date),
        ("WARC-Target-URI", " ".join((url or "").split())),
        ("WARC-Payload-Digest", f"sha256:{digest}"),
        ("Content-Type", "application/http;msgtype=response"),
        ("X-Page-Id", "" if page_id is None else str(page_id)),
        ("X-Payload-Length", str(len(payload))),
    ]
    if refers_to is not None:
        head += [("WARC-Profile", _PROFILE), ("WARC-Refers-To", record_id(refers_to)), ("X-Refers-To-Page", str(refers_to))]
    head.append(("Content-Length", str(len(block))))
    return b"WARC/1.0\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode("utf-8", "surrogatepass") + CRLF + block + CRLF + CRLF


def parse_records(chunks: Iterator[bytes]) -> Iterator[tuple[Record, bytes]]:
    """(record, its raw bytes) from the inflated bytes of an archive, one record in memory at a time."""
    buffer, at, more = bytearray(), 0, True

    def fill(until: int) -> bool:
        nonlocal more
        while more and len(buffer) < until:
            piece = next(chunks, None)
            if piece is None:
                more = False
            else:
                buffer.extend(piece)
        return len(buffer) >= until

    while True:
        del buffer[:at]
        at = 0
        while (end := buffer.find(CRLF + CRLF)) < 0:
            if not fill(len(buffer) + 1):
                break
        if end < 0:
            if bytes(buffer).strip():
                raise ValueError("an archive ends inside a record header")
            return
        lines = bytes(buffer[:end]).decode("utf-8", "surrogatepass").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"not a record: {lines[0][:40]!r}")
        headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        start, size = end + 4, int(headers["content-length"])
        if not fill(start + size + 4):
            raise ValueError("an archive ends inside a record")
        at = start + size + 4
        yield Record(headers, bytes(buffer[start : start + size])), bytes(buffer[:at])


def inflate(source) -> Iterator[bytes]:
    """The inflated bytes of a gzip file, however many members it has."""
    inflater = zlib.decompressobj(31)
    while data := source.read(_CHUNK):
        while data:
            if out := inflater.decompress(data, _CHUNK):
                yield out
            data = inflater.unconsumed_tail
            if inflater.eof:
                data = inflater.unused_data
                inflater = zlib.decompressobj(31)
    if tail := inflater.flush():
        yield tail


def _member(data: bytes, level: int) -> bytes:
    packer = zlib.compressobj(level, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


def _opened(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri)


def write_monolithic(uri: str, records: Iterator[bytes], level: int) -> int:
    """One gzip stream over all records; returns how many."""
    fs, path = _opened(uri)
    fs.create_dir(path.rpartition("/")[0], recursive=True)
    attempt, n = f"{path}.{uuid.uuid4().hex[:8]}", 0
    packer = zlib.compressobj(level, zlib.DEFLATED, 31)
    with fs.open_output_stream(attempt, compression=None) as out:
        for data in records:
            out.write(packer.compress(data))
            n += 1
        out.write(packer.flush())
    fs.move(attempt, path)
    return n


def normalise(source_uri: str, target_uri: str, level: int) -> list[tuple[int, int, str, str]]:
    """Rewrites an archive with one member per record beside a sidecar index (JSON lines); returns the index rows
    (offset, length, record id, type)."""
    fs, path = _opened(target_uri)
    fs.create_dir(path.rpartition("/")[0], recursive=True)
    attempt, rows, at = f"{path}.{uuid.uuid4().hex[:8]}", [], 0
    source_fs, source = _opened(source_uri)
    with source_fs.open_input_stream(source, compression=None) as read, fs.open_output_stream(attempt, compression=None) as out:
        for record, raw in parse_records(inflate(read)):
            packed = _member(raw, level)
            out.write(packed)
            rows.append((at, len(packed), record.headers["warc-record-id"], record.headers["warc-type"]))
            at += len(packed)
    fs.move(attempt, path)
    with fs.open_output_stream(f"{attempt}.idx", compression=None) as out:
        for row in rows:
            out.write((json.dumps(dict(zip(("offset", "length", "id", "type"), row, strict=True))) + "\n").encode())
    fs.move(f"{attempt}.idx", f"{path}.idx")
    return rows


def read_at(uri: str, places: list[tuple[int, int]]) -> Iterator[Record]:
    """The records at (offset, length), each inflated on its own."""
    fs, path = _opened(uri)
    with fs.open_input_file(path) as f:
        for offset, length in places:
            f.seek(offset)
            yield next(parse_records(iter([zlib.decompress(f.read(length), 31)])))[0]


def plan_records(pages: DataFrame, spec: WarcSpec = WarcSpec()) -> DataFrame:
    """page_id, url, html, digest and refers_to: which pages are stored and which only refer to an equal payload.

    Of equal payloads of at least ``min_revisit_bytes`` the smallest page_id is stored. A null html is an empty payload.
    Equal rows of the smallest page_id are all stored; rows without a page_id refer to a stored one where there is any.
    """
    base = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    base = base.withColumn("digest", F.sha2(F.col("html").cast("binary"), 256))
    large = F.octet_length("html") >= spec.min_revisit_bytes
    first = base.where(large).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("digest", "first")
    first = stored(first, "repeated-payloads")
    refers = F.when((F.col("page_id") != F.col("first")) | (F.col("page_id").isNull() & F.col("first").isNotNull()), F.col("first"))
    return base.join(first, "digest", "left").select("page_id", "url", "html", "digest", refers.alias("refers_to"))


def write_archives(pages: DataFrame, folder: str, spec: WarcSpec = WarcSpec()) -> DataFrame:
    """Writes the pages as monolithic archives below ``folder``; returns (archive, n_records) once all are written.

    A task starts a new file whenever ``file_bytes`` of records have gone into one.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, names, counts = TaskContext.get().partitionId(), [], []
        rows = ((*(c.as_py() for c in row),) for batch in batches for row in zip(*batch.columns, strict=True))
        pending = next(rows, None)

        def records() -> Iterator[bytes]:
            nonlocal pending
            size = 0
            while pending is not None and size < spec.file_bytes:
                page_id, url, html, digest, refers = pending
                data = build_record(page_id, url, html.encode("utf-8", "surrogatepass"), digest, refers, spec)
                size += len(data)
                yield data
                pending = next(rows, None)

        while pending is not None:
            names.append(f"part-{part:06d}-{len(names):04d}.warc.gz")
            counts.append(write_monolithic(f"{folder}/{names[-1]}", records(), spec.mono_level))
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(counts, pa.int64())], ["archive", "n_records"])

    return stored(plan_records(pages, spec).mapInArrow(run, "archive string, n_records bigint"), "archives")


def normalise_archives(archives: DataFrame, source: str, target: str, spec: WarcSpec = WarcSpec(), keep_source: bool = False) -> DataFrame:
    """Rewrites every named archive from ``source`` into ``target``; returns the index (archive, offset, length, id, type).

    One archive is one task's work, as a gzip stream can only be inflated from its start.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name in batch.column(0).to_pylist():
                rows = normalise(f"{source}/{name}", f"{target}/{name}", spec.member_level)
                cols = [[name] * len(rows), *([r[i] for r in rows] for i in range(4))]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True)], ["archive", "offset", "length", "id", "type"])

    index = stored(_spread(archives).mapInArrow(run, "archive string, offset bigint, length bigint, id string, type string"), "offsets")
    if not keep_source:
        spark = archives.sparkSession
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(source)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    return index


def _spread(archives: DataFrame) -> DataFrame:
    """One task per archive, up to the session's number of shuffle partitions."""
    return archives.select("archive").repartition(int(archives.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def read_archives(archives: DataFrame, folder: str) -> DataFrame:
    """Every record by its offset in the sidecar index: page_id, url, payload_bytes, payload_digest, record_type,
    refers_to, archive, offset, and the payload that the record holds."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "archive", "offset", "payload"]
        types = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.binary()]
        for batch in batches:
            for name in batch.column(0).to_pylist():
                fs, path = _opened(f"{folder}/{name}.idx")
                with fs.open_input_stream(path, compression=None) as f:
                    places = [(x["offset"], x["length"]) for x in map(json.loads, f.read().splitlines())]
                rows: list[tuple] = []
                for (offset, _), r in zip(places, read_at(f"{folder}/{name}", places), strict=True):
                    h, kind = r.headers, r.headers["warc-type"]
                    digest, size = h["warc-payload-digest"].removeprefix("sha256:"), int(h["x-payload-length"])
                    if kind == "response" and (hashlib.sha256(r.payload).hexdigest() != digest or len(r.payload) != size):
                        raise ValueError(f"{name} at {offset}: the payload doesn't have its digest")
                    page, refers = h["x-page-id"], h.get("x-refers-to-page")
                    rows.append((int(page) if page else None, h["warc-target-uri"], size, digest, kind, int(refers) if refers else None, name, offset, r.payload))
                    if len(rows) >= 200:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)

    return _spread(archives).mapInArrow(run, "page_id bigint, url string, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, archive string, offset bigint, payload binary")


def archive_round_trip(spark: SparkSession, pages: DataFrame, spec: WarcSpec = WarcSpec()) -> DataFrame:
    """Pages -> monolithic archives -> members with an index -> records read back by offset.

    Per page: page_id, payload_bytes, payload_digest, record_type, refers_to. An empty table gives no archives and an
    empty result; other columns are ignored.
    """
    root = scratch_path(spark, "warc")
    archives = write_archives(pages, f"{root}/mono", spec)
    normalise_archives(archives, f"{root}/mono", f"{root}/members", spec)
    return read_archives(archives, f"{root}/members").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
