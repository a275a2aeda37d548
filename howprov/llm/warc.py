"""WARC archives: a writer that records equal payloads once, and a splittable reader.

Each task of the writer makes one archive of gzip members, a record each, in the shared folder; names carry the task attempt, and the
returned manifest lists what successful attempts wrote, so a lost or doubled attempt leaves no doubled records. The reader deals out byte
ranges: a task looks for the gzip magic from its range's start on, accepts a candidate whose decoded beginning is a WARC header, and
reads on member by member; a record belongs to the range that its first byte lies in, however far it runs past the end. Members that are damaged or that
the file's end cuts off give a row that names the problem, and reading goes on with the next member that is whole.

Null html is an empty payload. Of records with equal payloads of at least ``min_bytes`` the one with the largest page_id is the
response, the others revisit it; rows that share that page_id and payload are all responses, rows without page_id are responses. Smaller payloads are all responses. Empty tables make no archive and no rows.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded, cut, scratch, table

MAGIC = b"\x1f\x8b\x08"
#: Bytes of a range, and at most so many tasks that read; beyond, a task reads several ranges.
SPLIT_BYTES, READ_TASKS = 8 << 20, 100_000
CHUNK = 1 << 18
#: A fixed date, so that equal input makes equal archives.
DATE = "2024-01-01T00:00:00Z"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _record_id(page: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page}:{digest}')}>"


def _header_value(text: str) -> str:
    return " ".join(text.split())


def record(page: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One record as a gzip member; a revisit has the HTTP header of the whole payload and no body."""
    digest = digest_of(payload)
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: {_record_id(page, digest)}", f"WARC-Date: {DATE}", f"WARC-Target-URI: {_header_value(url or '')}", f"WARC-Payload-Digest: sha1:{digest}"]
    if page is not None:
        head.append(f"X-Page-ID: {page}")
    if refers_to is not None:
        head += [f"WARC-Profile: {REVISIT_PROFILE}", f"WARC-Refers-To: {_record_id(refers_to, digest)}", f"X-Refers-To-Page: {refers_to}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n") + packer.flush()


def _filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def write_archives(pages: DataFrame, folder: str, min_bytes: int = 0) -> DataFrame:
    """pages: page_id, url, html. Writes archives under ``folder`` and returns the manifest: path, bytes, records."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).cast("binary").alias("payload")).withColumn("sha", F.sha1("payload"))
    same = rows.where(F.length("payload") >= min_bytes).groupBy("sha").agg(F.max("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1 and first is not null").select("sha", "first")
    met = rows.join(bounded(cut(same, "repeated-payloads")), "sha", "left")
    refers = F.when((F.length("payload") >= min_bytes) & (F.col("page_id") < F.col("first")), F.col("first"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        context = TaskContext.get()
        where, base = _filesystem(folder)
        stream, path, size, n = None, "", 0, 0
        for batch in batches:
            for page, url, payload, refers_to in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if stream is None:
                    name = f"part-{context.partitionId():06d}-{context.taskAttemptId()}.warc.gz"
                    where.create_dir(base, recursive=True)
                    stream, path = where.open_output_stream(f"{base}/{name}", compression=None), f"{folder}/{name}"
                data = record(page, url, payload, refers_to)
                stream.write(data)
                size, n = size + len(data), n + 1
        if stream is not None:
            stream.close()
            yield pa.RecordBatch.from_arrays([pa.array([path]), pa.array([size], pa.int64()), pa.array([n], pa.int64())], names=["path", "bytes", "records"])

    return cut(met.select("page_id", "url", "payload", refers.alias("refers_to")).mapInArrow(run, "path string, bytes long, records long"), "warc-manifest")


class _Bytes:
    """What has been read of a file and not yet used; ``base`` is its place in the file."""

    def __init__(self, file, at: int):
        self.file = file
        self.seek(at)

    def seek(self, at: int) -> None:
        self.file.seek(at)
        self.base, self.data = at, b""

    def more(self) -> bool:
        chunk = self.file.read(CHUNK)
        self.data = self.data + chunk if self.data else chunk
        return bool(chunk)

    def skip(self, n: int) -> None:
        self.data, self.base = self.data[n:], self.base + n


def _is_record(window: _Bytes) -> bool:
    """Whether a gzip member that decodes to a WARC header starts here."""
    unpack, head, used = zlib.decompressobj(31), b"", 0
    try:
        while len(head) < 12:
            if used >= len(window.data) and not window.more():
                break
            head += unpack.decompress(window.data[used : used + 512], 4096)
            used += 512
        return head.startswith(b"WARC/1.") and b"\r\n" in head
    except zlib.error:
        return False


def _find_member(window: _Bytes, end: int) -> bool:
    """Moves on to the next member that begins before ``end``."""
    while window.base < end:
        at = window.data.find(MAGIC)
        if at < 0:
            window.skip(max(0, len(window.data) - 2))
            if not window.more():
                return False
            continue
        window.skip(at)
        if window.base < end and _is_record(window):
            return True
        window.skip(1)
    return False


def records_in(file, start: int, end: int) -> Iterator[tuple[int, bytes | None, str | None]]:
    """(offset, decoded record, problem) of all records whose first byte lies in [start, end); a record with a problem has no bytes.

    A member is unpacked chunk by chunk and used bytes are let go at once, so a record takes time in proportion to its size.
    """
    window = _Bytes(file, start)
    while _find_member(window, end):
        while window.base < end:
            begin, unpack, parts, problem = window.base, zlib.decompressobj(31), [], None
            try:
                while not unpack.eof:
                    if not window.data and not window.more():
                        problem = "cut off"
                        break
                    parts.append(unpack.decompress(window.data))
                    window.skip(len(window.data) - len(unpack.unused_data))
            except zlib.error:
                problem = "damaged"
            if problem:
                yield begin, None, problem
                window.seek(begin + 1)
                break
            yield begin, b"".join(parts), None
            while len(window.data) < 3 and window.more():
                pass
            if not window.data:
                return
            if not window.data.startswith(MAGIC):
                break


def parse_record(data: bytes) -> tuple[dict[str, str], bytes, bytes]:
    """Header fields (names in lower case), HTTP header, payload."""
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in head.decode("utf-8", "replace").split("\r\n")[1:])}
    block = rest[: int(fields.get("content-length", len(rest)))]
    if not fields.get("content-type", "").startswith("application/http"):
        return fields, b"", block
    http, _, payload = block.partition(b"\r\n\r\n")
    return fields, http, payload


def read_archives(manifest: DataFrame, split_bytes: int = SPLIT_BYTES, payloads: bool = True, tasks: int = READ_TASKS) -> DataFrame:
    """manifest: path, bytes. Returns path, offset, problem, fields (map), payload_bytes, payload_digest and, unless left out, payload; one row per record.

    ``problem`` is null for whole records and ``damaged`` or ``cut off`` for others, which have nothing but path and offset. Ranges are dealt out in turn to ``tasks`` tasks at most.

    A revisit's size and digest are those of the payload that it stands for, from its headers; a response's are computed.
    """
    ranges = manifest.select("path", F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.col("bytes") - 1, F.lit(0)), F.lit(split_bytes).cast("long"))).alias("start"))
    n = ranges.count()
    ranges = ranges.repartition(max(1, min(n, tasks)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                where, name = _filesystem(path)
                rows: list[tuple] = []
                held = 0
                with where.open_input_file(name) as file:
                    for offset, data, problem in records_in(file, start, start + split_bytes):
                        if problem:
                            rows.append((path, offset, problem, None, None, None, None))
                            continue
                        fields, http, payload = parse_record(data)
                        if fields.get("warc-type") == "revisit":
                            lengths = [x.split(b":")[1] for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:")]
                            size, digest = int(lengths[0]) if lengths else None, fields.get("warc-payload-digest", "").removeprefix("sha1:")
                        else:
                            size, digest = len(payload), digest_of(payload)
                        rows.append((path, offset, None, list(fields.items()), size, digest, payload if payloads else None))
                        held += len(payload) if payloads else 200
                        if held > 4 << 20:
                            yield _batch(rows)
                            rows, held = [], 0
                if rows:
                    yield _batch(rows)

    schema = "path string, offset long, problem string, fields map<string,string>, payload_bytes long, payload_digest string, payload binary"
    out = ranges.mapInArrow(run, schema)
    return out if payloads else out.drop("payload")


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.string(), pa.int64(), pa.string(), pa.map_(pa.string(), pa.string()), pa.int64(), pa.string(), pa.binary()]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["path", "offset", "problem", "fields", "payload_bytes", "payload_digest", "payload"])


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = write_archives(table(spark, sf_dir, "pages"), scratch(spark, "warc"))
    read = read_archives(manifest, payloads=False).where("problem is null")
    return read.select(F.col("fields")["x-page-id"].cast("long").alias("page_id"), "payload_bytes", "payload_digest", F.col("fields")["warc-type"].alias("record_type"), F.col("fields")["x-refers-to-page"].cast("long").alias("refers_to"))
