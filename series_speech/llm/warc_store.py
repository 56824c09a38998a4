"""WARC archives: written with revisit records, read by boundary chains.

Reading in parallel needs record boundaries inside a file. Each task takes a
range of bytes, treats every place that looks like the start of a record as a
candidate, and works out where the record that would start there ends: that is
its successor. Within the range these edges are followed to the first place
outside it, so a candidate becomes one pointer. Pointer jumping over the ranges
of a file then starts at offset 0, and only what it reaches is a record: a
magic string inside a payload is reached from nowhere. The number of rounds is
the logarithm of the ranges of the largest file.

Files hold each record as a gzip member of its own, or plain records; the
reader tells which by the first bytes. They are written to a folder all
executors share, through Arrow's file systems.

Defined cases: a null payload is empty, a null address is the empty one; of
records with equal payloads of at least `least` bytes that with the smallest
identifier is the response, of repeated identifiers that with the smallest
address, and of repeated rows one of them; all others are revisits; a null
identifier sorts first; an address of any length is written whole; a chain that breaks before the file's end raises
an error that names file and offset; an empty table gives no file and an empty
result; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import io
import posixpath
import re
import uuid
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import keep, new_path

#: Fixed values of the format.
VERSION = b"WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
GZIP_MAGIC = b"\x1f\x8b\x08"
_PLAIN_MAGIC = re.compile(rb"WARC/1\.[01]\r\n")
_GZIP_MAGIC = re.compile(re.escape(GZIP_MAGIC))
RANGE_BYTES = 16 << 20
#: Tasks of one reading at most; beyond, a task takes several ranges.
MAX_TASKS = 50_000
#: Identifiers, digests and addresses of repeated pages that may be broadcast.
BROADCAST_ROWS = 100_000
_NAMESPACE = uuid.UUID("6f2b7d7e-6c1c-4d0c-8c46-0d4b6f0f4f11")


def record_uri(page_id: int | None) -> str:
    return f"urn:uuid:{uuid.uuid5(_NAMESPACE, str(page_id))}"


def _header(fields: list[tuple[str, str]]) -> bytes:
    return b"".join(f"{k}: {v}\r\n".encode() for k, v in fields)


def encode_record(page_id: int | None, url: str, payload: bytes | None, first: int | None, revisit: bool, sha1: str | None = None, length: int | None = None) -> bytes:
    """A response with its payload, or a revisit that has the payload's digest
    and length but not the payload, which need not be given then."""
    raw = hashlib.sha1(payload).digest() if sha1 is None else bytes.fromhex(sha1)
    digest = base64.b32encode(raw).decode()
    length = len(payload) if length is None else length
    http = b"HTTP/1.1 200 OK\r\n" + _header([("Content-Type", "text/html; charset=utf-8"), ("Content-Length", str(length))]) + b"\r\n"
    block = http if revisit else http + payload
    fields = [
        ("WARC-Type", "revisit" if revisit else "response"), ("WARC-Record-ID", f"<{record_uri(page_id)}>"), ("WARC-Date", "2024-01-01T00:00:00Z"),
        ("WARC-Target-URI", re.sub(r"[\r\n]", " ", url)), ("WARC-Page-ID", "" if page_id is None else str(page_id)), ("WARC-Payload-Digest", f"sha1:{digest}"),
        ("Content-Type", "application/http; msgtype=response"),
    ]
    if revisit:
        fields += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", f"<{record_uri(first)}>"), ("WARC-Refers-To-Page-ID", "" if first is None else str(first))]
    fields.append(("Content-Length", str(len(block))))
    return VERSION + b"\r\n" + _header(fields) + b"\r\n" + block + b"\r\n\r\n"


def mark_revisits(pages: DataFrame, least: int = 0) -> DataFrame:
    """(page_id, url, html, first, revisit, sha1, bytes): one row of those with
    equal payloads is the response, the others revisit the identifier `first`
    and carry no html.

    Digests meet without payloads: which rows revisit is found on (digest,
    identifier, address), and only rows of their own identifier are looked up
    with their html, so a page that is found everywhere is no hot key."""
    html = F.coalesce(F.col("html"), F.lit(""))
    rows = pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.coalesce("url", F.lit("")).alias("url"), html.alias("html"), F.sha1(html.cast("binary")).alias("sha1"), F.octet_length(html).cast("bigint").alias("bytes"))
    narrow = keep(rows.where(F.col("bytes") >= least).groupBy("sha1", "page_id", "url").agg(F.count(F.lit(1)).alias("n"), F.first("bytes").alias("bytes")), "warc-digests")
    place = F.struct("page_id", "url")
    first = narrow.groupBy("sha1").agg(F.min(place).alias("_first"), F.sum("n").alias("_all")).where("_all > 1")
    shared = keep(narrow.join(first, "sha1"), "warc-shared")
    own = place.eqNullSafe(F.col("_first"))
    times = F.col("n") - F.when(own, 1).otherwise(0)  # of repeated rows of the first one is the response
    again = shared.where(times > 0).select("page_id", "url", "sha1", "bytes", F.col("_first.page_id").alias("first"), F.explode(F.sequence(F.lit(1).cast("bigint"), times)).alias("_k"))
    # rows to look up: those that are not, or not all, the response
    other = keep(shared.where(~own | (F.col("n") > 1)).select(F.col("page_id").alias("_page"), F.col("sha1").alias("_sha1"), F.col("url").alias("_url"), own.alias("_own")), "warc-others")
    same = rows["page_id"].eqNullSafe(other["_page"]) & (rows["sha1"] == other["_sha1"]) & (rows["url"] == other["_url"])
    few = F.broadcast(other) if other.count() <= BROADCAST_ROWS else other
    said = rows.join(few, same & (F.col("bytes") >= least), "left").where("_own is null or _own").withColumn("_own", F.coalesce("_own", F.lit(False)))
    columns = ["page_id", "url", "html", "sha1", "bytes"]
    if other.where("_own").limit(1).count():
        said = said.where("not _own").select(*columns).unionByName(said.where("_own").select(*columns).dropDuplicates(["page_id", "url", "sha1"]))
    none = F.lit(None)
    out = said.select(*columns, none.cast("bigint").alias("first"), F.lit(False).alias("revisit"))
    return out.unionByName(again.select("page_id", "url", none.cast("string").alias("html"), "sha1", "bytes", "first", F.lit(True).alias("revisit"))).select("page_id", "url", "html", "first", "revisit", "sha1", "bytes")


def write_archives(pages: DataFrame, path: str, least: int = 0, compress: bool = True) -> DataFrame:
    """Writes one archive for each partition; returns (file, bytes, records)."""

    def write(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        rows = (r for b in batches for r in zip(*(c for c in b.columns), strict=True))
        head = next(rows, None)
        if head is None:
            return
        fs, folder = pafs.FileSystem.from_uri(path)
        fs.create_dir(folder, recursive=True)
        name = f"part-{TaskContext.get().partitionId():06d}.warc" + ".gz" * compress
        draft = posixpath.join(folder, f".{name}.{uuid.uuid4().hex}")
        size = n = 0
        with fs.open_output_stream(draft) as raw, io.BufferedWriter(raw, 1 << 20) as out:
            row = head
            while row is not None:
                page_id, url, html, first, revisit, sha1, length = (x.as_py() for x in row)
                data = encode_record(page_id, url, None if revisit else html.encode("utf-8", "replace"), first, revisit, sha1, length)
                if compress:
                    z = zlib.compressobj(6, zlib.DEFLATED, 31)
                    data = z.compress(data) + z.flush()
                out.write(data)
                size, n = size + len(data), n + 1
                row = next(rows, None)
            out.flush()
        fs.move(draft, posixpath.join(folder, name))
        yield pa.RecordBatch.from_pydict({"file": [name], "bytes": [size], "records": [n]})

    marked = mark_revisits(pages, least)
    return keep(marked.mapInArrow(write, "file string, bytes bigint, records bigint"), "warc-files")


class _Bytes:
    """A file read by ranges, with the last read kept."""

    def __init__(self, source, size: int):
        self._in, self.size, self._at, self._data = source, size, 0, b""

    def get(self, at: int, n: int) -> bytes:
        n = min(n, self.size - at)
        if n <= 0:
            return b""
        if not (self._at <= at and at + n <= self._at + len(self._data)):
            self._in.seek(at)
            self._at, self._data = at, self._in.read(max(n, min(1 << 20, self.size - at)))
        return self._data[at - self._at : at - self._at + n]


def _fields(head: bytes) -> dict[str, str]:
    out = {}
    for line in head.split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if not colon:
            raise ValueError("a header line without a colon")
        out[name.decode("latin-1").lower()] = value.strip().decode("utf-8", "replace")
    return out


def _plain_record(data: _Bytes, at: int) -> tuple[dict[str, str], int, int] | None:
    """Fields, start of the block and end of the record; None if none is here.
    A header may be of any length: it is read on as long as its lines are fields."""
    head, step = data.get(at, 1024), 1024
    if not _PLAIN_MAGIC.match(head):
        return None
    while (cut := head.find(b"\r\n\r\n")) < 0:
        if len(head) < step or any(b":" not in line for line in head.split(b"\r\n")[1:-1]):
            return None
        step *= 4
        head = data.get(at, step)
    try:
        fields = _fields(head[:cut])
        length = int(fields.get("content-length", "-1"))
    except ValueError:
        return None
    end = at + cut + 4 + length
    if length < 0 or "warc-type" not in fields or data.get(end, 4) != b"\r\n\r\n":
        return None
    return fields, at + cut + 4, end + 4


def _inflate(data: _Bytes, at: int) -> tuple[bytes, int] | None:
    """The plain bytes of the member at `at` and where it ends."""
    z, out, pos = zlib.decompressobj(31), [], at
    try:
        while not z.eof:
            chunk = data.get(pos, 16 << 10)
            if not chunk:
                return None
            out.append(z.decompress(chunk))
            pos += len(chunk)
            if pos - at <= 16 << 10 and not (b"WARC/1."[: len(out[0])] == out[0][:7]):
                return None
    except zlib.error:
        return None
    return b"".join(out), pos - len(z.unused_data)


def _end(data: _Bytes, at: int, packed: bool) -> int | None:
    """Where the record that starts at `at` ends, if one does."""
    if packed:
        member = _inflate(data, at)
        return member[1] if member and _PLAIN_MAGIC.match(member[0]) else None
    record = _plain_record(data, at)
    return record[2] if record else None


def read_record(data: _Bytes, at: int, packed: bool) -> tuple[dict[str, str], bytes, int] | None:
    """Fields and block of the record at `at`, and its end; None if none is there."""
    if packed:
        member = _inflate(data, at)
        if member is None:
            return None
        plain, end = member
        record = _plain_record(_Bytes(io.BytesIO(plain), len(plain)), 0)
        return record and (record[0], plain[record[1] : record[2] - 4], end)
    record = _plain_record(data, at)
    return record and (record[0], data.get(record[1], record[2] - 4 - record[1]), record[2])


def candidates(data: _Bytes, lo: int, hi: int, packed: bool) -> list[tuple[int, int]]:
    """(offset, successor) of all that looks like a record and starts in [lo, hi)."""
    magic, found, at, step = _GZIP_MAGIC if packed else _PLAIN_MAGIC, [], lo, 1 << 20
    while at < hi:
        chunk = data.get(at, min(step, hi - at) + 16)
        for m in magic.finditer(chunk):
            if at + m.start() < min(hi, at + step):
                found.append(at + m.start())
        at += step
    return [(x, end) for x in found if (end := _end(data, x, packed)) is not None]


def scan_ranges(files: DataFrame, path: str, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """(file, lo, hi, offset, leaves): for each candidate of a range the place
    outside the range, or the first place inside that is no candidate, to which
    its chain leads. A range without candidates gives one row without offset."""

    def scan(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, folder = pafs.FileSystem.from_uri(path)
        for b in batches:
            for r in b.to_pylist():
                with fs.open_input_file(posixpath.join(folder, r["file"])) as f:
                    data = _Bytes(f, r["bytes"])
                    edges = candidates(data, r["lo"], r["hi"], data.get(0, 3) == GZIP_MAGIC)
                leaves: dict[int, int] = {}
                for at, end in reversed(edges):
                    leaves[at] = leaves.get(end, end)
                n = max(1, len(edges))
                yield pa.RecordBatch.from_pydict({
                    "file": [r["file"]] * n, "lo": pa.array([r["lo"]] * n, pa.int64()), "hi": pa.array([r["hi"]] * n, pa.int64()),
                    "offset": pa.array([a for a, _ in edges] or [None], pa.int64()), "leaves": pa.array([leaves[a] for a, _ in edges] or [None], pa.int64()),
                })

    starts = F.sequence(F.lit(0).cast("bigint"), F.greatest(F.col("bytes") - 1, F.lit(0)), F.lit(range_bytes).cast("bigint"))
    ranges = files.where(F.col("bytes") > 0).select("file", "bytes", F.explode(starts).alias("lo"))
    ranges = ranges.withColumn("hi", F.least(F.col("bytes"), F.col("lo") + range_bytes))
    # a row of a few bytes stands for a range: so many tasks, not so many bytes a task
    return _spread(ranges, files, range_bytes, "file", "lo").mapInArrow(scan, "file string, lo bigint, hi bigint, offset bigint, leaves bigint")


def _spread(rows: DataFrame, files: DataFrame, range_bytes: int, *keys: str) -> DataFrame:
    """A task for each range of all files."""
    n = files.agg(F.sum(F.ceil(F.col("bytes") / range_bytes)).alias("n")).first()["n"] or 1
    return rows.repartition(int(min(n, MAX_TASKS)), *keys)


def reached(pointers: DataFrame, files: DataFrame, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """(file, offset): the first record of each range, by pointer jumping.

    After round k what is 2**k ranges from the start is known; pointers then
    double their reach. Rows are candidates, not payloads."""
    largest = files.agg(F.max("bytes").alias("b")).first()["b"] or 0
    ranges = -(-largest // range_bytes)
    jump = pointers.where(F.col("offset").isNotNull()).select("file", "offset", "leaves")
    found = files.where(F.col("bytes") > 0).select("file", F.lit(0).cast("bigint").alias("offset"))
    reach = 1
    while reach < max(ranges, 1) + 1 and ranges > 1:
        step = found.join(jump, ["file", "offset"]).select("file", F.col("leaves").alias("offset"))
        found = keep(found.unionByName(step).distinct(), "warc-reached")
        reach *= 2
        if reach < ranges + 1:
            onward = jump.select("file", F.col("offset").alias("leaves"), F.col("leaves").alias("next"))
            jump = keep(jump.join(onward, ["file", "leaves"], "left").select("file", "offset", F.coalesce("next", "leaves").alias("leaves")), "warc-jumps")
    return found


READ_SCHEMA = "page_id bigint, url string, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, payload binary"


def read_archives(files: DataFrame, path: str, range_bytes: int = RANGE_BYTES, payloads: bool = True) -> DataFrame:
    """All records of the archives. The payload of a response is checked
    against its digest; that of a revisit is null."""
    pointers = keep(scan_ranges(files, path, range_bytes), "warc-pointers")
    entries = reached(pointers, files, range_bytes)

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, folder = pafs.FileSystem.from_uri(path)
        for b in batches:
            for r in b.to_pylist():
                with fs.open_input_file(posixpath.join(folder, r["file"])) as f:
                    data = _Bytes(f, r["bytes"])
                    packed, at, rows, held = data.get(0, 3) == GZIP_MAGIC, r["offset"], [], 0
                    hi = min(r["bytes"], (at // range_bytes + 1) * range_bytes)
                    while at < hi:
                        record = read_record(data, at, packed)
                        if record is None:
                            raise ValueError(f"{r['file']}: no record at {at}, where the one before ends")
                        fields, block, at = record
                        rows.append(_row(fields, block, payloads))
                        held += len(block)
                        if held > 8 << 20 or len(rows) >= 10_000:
                            yield _batch(rows)
                            rows, held = [], 0
                    if rows:
                        yield _batch(rows)

    todo = entries.join(files.select("file", "bytes"), "file").where(F.col("offset") < F.col("bytes"))
    return _spread(todo, files, range_bytes, "file", "offset").mapInArrow(read, READ_SCHEMA)


def _row(fields: dict[str, str], block: bytes, payloads: bool) -> tuple:
    number = lambda s: int(s) if s else None
    http, _, payload = block.partition(b"\r\n\r\n")
    digest = fields["warc-payload-digest"].partition(":")[2]
    kind = fields["warc-type"]
    length = int(_fields(http)["content-length"])
    if kind == "response" and (len(payload) != length or base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest):
        raise ValueError(f"record {fields.get('warc-record-id')} does not match its digest")
    body = payload if payloads and kind == "response" else None
    return number(fields["warc-page-id"]), fields["warc-target-uri"], length, digest, kind, number(fields.get("warc-refers-to-page-id", "")), body


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary())
    names = ("page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload")
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=list(names))


def archive(spark: SparkSession, pages: DataFrame, least: int = 0, compress: bool = True) -> tuple[DataFrame, str]:
    """Writes pages to a new folder of the shared one; its files and the folder."""
    path = new_path(spark, "warc")
    return write_archives(pages, path, least, compress), path


__all__ = ["Column", "archive", "candidates", "encode_record", "mark_revisits", "read_archives", "reached", "scan_ranges", "write_archives"]
