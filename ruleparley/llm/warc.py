"""WARC archives: one gzip member a record, and a reader that splits archives at any byte."""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.llm.common import lookup_join, materialize, table, work_path

#: Payloads of at least so many bytes are written once; later equal ones revisit the record.
MIN_BYTES = 0
#: Bytes of an archive that one reading task owns, and tasks at most; beyond, a task reads several ranges.
RANGE_BYTES = 32 << 20
READ_TASKS = 100_000
READ_BYTES = 1 << 20
MAGIC = b"\x1f\x8b\x08"
RECORD = "page_id bigint, url string, record_type string, payload binary, payload_bytes bigint, payload_digest string, refers_to bigint"


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def header(lines: dict[str, object]) -> bytes:
    return "".join(f"{k}: {v}\r\n" for k, v in lines.items()).encode()


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, revisit: bool) -> bytes:
    """One record as a gzip member. A revisit keeps the digest and length of its payload, not the payload."""
    http = b"HTTP/1.1 200 OK\r\n" + header({"Content-Type": "text/html; charset=utf-8", "Content-Length": len(payload)}) + b"\r\n"
    block = http if revisit else http + payload
    name = {} if page_id is None else {"WARC-Record-ID": f"<urn:page:{page_id}>"}
    target = {} if url is None else {"WARC-Target-URI": "".join(url.splitlines())}
    extra = {"WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "WARC-Refers-To": f"<urn:page:{refers_to}>"} if revisit else {}
    head = {
        "WARC-Type": "revisit" if revisit else "response", **name, "WARC-Date": "1970-01-01T00:00:00Z", **target, **extra,
        "WARC-Payload-Digest": f"sha1:{digest(payload)}", "Content-Type": "application/http; msgtype=response", "Content-Length": len(block),
    }
    zipper = zlib.compressobj(6, zlib.DEFLATED, 31)
    return zipper.compress(b"WARC/1.1\r\n" + header(head) + b"\r\n" + block + b"\r\n\r\n") + zipper.flush()


def with_digests(pages: DataFrame, html_col: str = "html", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """_id, _url, _payload (UTF-8; null is empty) and _digest (SHA-1 and length, so that equal keys are equal payloads)."""
    payload = F.coalesce(F.col(html_col).cast("binary"), F.lit(b""))
    digest = F.concat_ws(":", F.sha1("_payload"), F.octet_length("_payload"))
    rows = pages.select(F.col(id_col).cast("long").alias("_id"), F.col(url_col).cast("string").alias("_url"), payload.alias("_payload"))
    return rows.withColumn("_digest", digest)


def written(pages: DataFrame, folder: str, min_bytes: int = MIN_BYTES) -> DataFrame:
    """Write a record per page and return the manifest (path, bytes) of complete archives, one a task.

    Of equal payloads of at least ``min_bytes`` bytes the row with the largest id is the
    response, and so is every row that repeats that id; null ids are smallest, and a group
    that has no other is all responses. A null url is left out, a null html is empty, and
    an empty table writes nothing. An archive gets its name only when it is whole, under the task attempt that
    wrote it; the manifest names just the attempts that Spark committed.
    """
    rows = with_digests(pages)
    groups = rows.where(F.octet_length("_payload") >= min_bytes).groupBy("_digest").agg(F.max("_id").alias("_keeper"), F.count("*").alias("_copies"))
    repeated = materialize(groups.where("_copies > 1"), "repeated_payloads")
    decided = lookup_join(rows, repeated, "_digest", "_copies").select("_id", "_url", "_payload", "_keeper")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        place, base = fs.FileSystem.from_uri(folder)
        place.create_dir(base, recursive=True)
        task = TaskContext.get()
        name = f"part-{task.partitionId():06d}-{task.taskAttemptId()}.warc.gz"
        size, out = 0, None
        for batch in batches:
            for page_id, url, payload, keeper in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                out = out or place.open_output_stream(f"{base}/.{name}", compression=None)
                data = record(page_id, url, payload, keeper, keeper is not None and page_id != keeper)
                size += len(data)
                out.write(data)
        if out:
            out.close()
            place.move(f"{base}/.{name}", f"{base}/{name}")
            yield pa.RecordBatch.from_arrays([pa.array([f"{folder}/{name}"]), pa.array([size], pa.int64())], ["path", "bytes"])

    return materialize(decided.mapInArrow(kernel, "path string, bytes bigint"), "manifest")


class Source:
    """Byte window over a seekable file, read ahead in blocks."""

    def __init__(self, file, start: int, size: int):
        self.file, self.size, self.at, self.data = file, size, start, b""

    def fill(self, least: int) -> bool:
        while len(self.data) < least:
            self.file.seek(self.at + len(self.data))
            more = self.file.read(min(READ_BYTES, self.size - self.at - len(self.data)))
            if not more:
                return False
            self.data += more
        return True

    def skip(self, n: int) -> None:
        self.data = self.data[n:]
        self.at += n


def member(source: Source) -> tuple[bytes, int] | None:
    """The gzip member that starts here, decoded, and its bytes; None if what starts here is no record.

    A candidate must decode to a WARC version line before the rest is looked at.
    """
    unzip, out, used, checked = zlib.decompressobj(31), [], 0, False
    try:
        while not unzip.eof:
            if not source.fill(used + 1):
                return None
            chunk = source.data[used : used + READ_BYTES]
            used += len(chunk)
            out.append(unzip.decompress(chunk))
            if not checked and sum(map(len, out)) >= 5:
                if not b"".join(out).startswith(b"WARC/"):
                    return None
                checked = True
    except zlib.error:
        return None
    return (b"".join(out), used - len(unzip.unused_data)) if checked else None


def owned(file, size: int, start: int, stop: int) -> Iterator[bytes]:
    """The records whose members start in [start, stop): a scan for gzip magic finds the first, each end is the next start."""
    source = Source(file, start, size)
    while source.at < stop:
        if not source.fill(3):
            return
        found = member(source) if source.data.startswith(MAGIC) else None
        if found:
            yield found[0]
            source.skip(found[1])
            continue
        at = source.data.find(MAGIC, 1)
        source.skip(at if at > 0 else max(1, len(source.data) - 2))


def parsed(data: bytes) -> tuple | None:
    """(page_id, url, record_type, payload, payload_bytes, payload_digest, refers_to) of a response or revisit; None for other types."""
    head, _, block = data.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:] if ": " in line)
    kind = fields.get("WARC-Type")
    if kind not in ("response", "revisit"):
        return None
    http, _, body = block[: int(fields["Content-Length"])].partition(b"\r\n\r\n")
    number = lambda name: int(fields[name][len("<urn:page:") : -1]) if name in fields else None
    if kind == "response":
        return number("WARC-Record-ID"), fields.get("WARC-Target-URI"), kind, body, len(body), digest(body), None
    length = next(int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:"))
    return number("WARC-Record-ID"), fields.get("WARC-Target-URI"), kind, None, length, fields["WARC-Payload-Digest"].removeprefix("sha1:"), number("WARC-Refers-To")


def read(manifest: DataFrame, range_bytes: int = RANGE_BYTES, payloads: bool = True) -> DataFrame:
    """RECORD rows of the archives in manifest (path, bytes), each read by byte ranges in as many tasks as there are ranges."""
    n = manifest.agg(F.coalesce(F.sum(F.ceil(F.col("bytes") / F.lit(range_bytes))), F.lit(0)).cast("long")).first()[0]
    starts = F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.col("bytes") - 1, F.lit(0)), F.lit(range_bytes).cast("long")))
    ranges = manifest.where("bytes > 0").select("path", "bytes", starts.alias("start")).repartition(max(1, min(n, READ_TASKS)), "path", "start")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []

        def out():
            cols = zip(*rows, strict=True)
            kinds = [pa.int64(), pa.string(), pa.string(), pa.binary(), pa.int64(), pa.string(), pa.int64()]
            batch = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)
            rows.clear()
            return batch

        for batch in batches:
            for path, size, start in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                place, name = fs.FileSystem.from_uri(path)
                with place.open_input_file(name) as file:
                    held = 0
                    for data in owned(file, size, start, min(size, start + range_bytes)):
                        row = parsed(data)
                        if row:
                            row = row if payloads else (*row[:3], None, *row[4:])
                            rows.append(row)
                            held += len(row[3] or b"")
                        if len(rows) >= 2000 or held > 16 << 20:
                            yield out()
                            held = 0
        if rows:
            yield out()

    names = [c.split()[0] for c in RECORD.split(", ")]
    return ranges.mapInArrow(kernel, RECORD)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = work_path(spark, "archives")
    found = read(written(table(spark, sf_dir, "pages"), folder), payloads=False)
    return found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


SQL = """
WITH payloads AS (SELECT page_id, encode(coalesce(html, '')) AS p, upper(sha1(coalesce(html, ''))) AS h FROM pages),
keyed AS (SELECT page_id, octet_length(p)::BIGINT AS payload_bytes, h, max(page_id) OVER (PARTITION BY h, octet_length(p)) AS keeper FROM payloads),
-- base32 of the 160 bits: 32 groups of five
digits AS (
  SELECT h, string_agg(substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
    (((('0x' || substr(h || '00', (5 * i) // 4 + 1, 3))::BIGINT) >> (12 - 5 - (5 * i) % 4)) & 31)::INT + 1, 1), '' ORDER BY i) AS payload_digest
  FROM (SELECT DISTINCT h FROM keyed), (SELECT unnest(range(32)) AS i) GROUP BY h)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN page_id = keeper THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> keeper THEN keeper END AS refers_to
FROM keyed JOIN digits USING (h)
"""
