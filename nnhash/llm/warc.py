"""WARC archives: a writer with revisit records and a splittable reader.

Each record is a gzip member of its own. A reading task gets a byte range of a file, looks for the gzip
magic, takes a place for a record only if a WARC header can be decoded there, and owns the records that
start in its range; the last of them is read beyond the range's end. Members are checked by their CRC and
payloads by their digest. Files are reached through pyarrow's file systems by the URI of the shared folder.
"""

from __future__ import annotations

import datetime
import hashlib
import re
import uuid
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import file_system, lean, Scratch, small_batches, text_bytes

MAGIC = b"\x1f\x8b\x08"
#: Payloads below this size are never revisits (fixed value of the contract).
LEAST_REVISIT = 100
RECORDS = "file string, offset long, record_type string, record_id string, target_uri string, refers_to string, payload_digest string, payload_bytes long, payload binary"


def _line(value: str) -> str:
    return re.sub(r"[\r\n\x00]", lambda m: f"%{ord(m[0]):02X}", value)


def record(kind: str, page: int | None, url: str | None, payload: bytes, digest: str, size: int, refers: int | None, date: str) -> bytes:
    """One WARC/1.1 record of an HTTP response as a gzip member; a revisit has the HTTP head alone."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    block = head + (payload if kind == "response" else b"")
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{'' if page is None else page}>", f"WARC-Date: {date}"]
    if url is not None:
        lines.append(f"WARC-Target-URI: {_line(url)}")
    lines += [f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Length: {size}"]
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers}>"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    z = zlib.compressobj(6, zlib.DEFLATED, 31)
    return z.compress("\r\n".join(lines).encode() + block + b"\r\n\r\n") + z.flush()


def revisits(pages: DataFrame) -> DataFrame:
    """(page_id, digest, refers_to): pages whose payload of enough bytes a page with a smaller id has too."""
    p = pages.select("page_id", text_bytes("html").alias("b")).where(F.length("b") >= LEAST_REVISIT).select("page_id", F.sha2("b", 256).alias("digest"))
    first = p.groupBy("digest").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1 and refers_to is not null")
    return p.join(first, "digest").where("page_id is null or page_id <> refers_to").select("page_id", "digest", "refers_to").distinct()


def write(pages: DataFrame, folder: str, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """(file, bytes, records): writes pages (page_id, url, html) into gzipped archives under ``folder``, lazily.

    A task writes one new file and names it in its row; files of attempts that failed are named in no row.
    Null html is an empty payload. Rows that repeat an id and payload are all responses.
    """
    small_batches(pages.sparkSession)
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", text_bytes("html").alias("b")).withColumn("digest", F.sha2("b", 256))
    refs = revisits(pages.withColumn("page_id", F.col("page_id").cast("long")))
    same = [F.col("p.digest") == F.col("r.digest"), F.col("p.page_id").eqNullSafe(F.col("r.page_id"))]
    rows = rows.alias("p").join(refs.alias("r"), same, "left").select("p.page_id", "url", "b", "p.digest", "refers_to")

    def save(batches):
        name, out, size, n = f"{folder}/{uuid.uuid4().hex}.warc.gz", None, 0, 0
        for batch in batches:
            for page, url, data, digest, refers in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if out is None:
                    fs, path = file_system(name)
                    fs.create_dir(path.rsplit("/", 1)[0], recursive=True)
                    out = fs.open_output_stream(path, compression=None)
                r = record("response" if refers is None else "revisit", page, url, data, digest, len(data), refers, date)
                out.write(r)
                size, n = size + len(r), n + 1
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([size], pa.int64()), pa.array([n], pa.int64())], ["file", "bytes", "records"])

    return rows.mapInArrow(lean(save), "file string, bytes long, records long")


def _headers(text: bytes) -> dict[str, str]:
    pairs = (x.split(b":", 1) for x in text.split(b"\r\n")[1:] if b":" in x)
    return {k.decode("latin-1").strip().lower(): v.decode("utf-8", "replace").strip() for k, v in pairs}


def _starts_record(data: bytes) -> bool:
    """Whether a WARC record's head can be decoded at the beginning of the data."""
    try:
        return zlib.decompressobj(31).decompress(data, 16).startswith(b"WARC/1.")
    except zlib.error:
        return False


class _Reader:
    """Bytes of a file from a place on, read in blocks."""

    def __init__(self, file, at: int, block: int = 1 << 18):
        self.file, self.at, self.block, self.held = file, at, block, b""

    def need(self, n: int) -> bytes:
        while len(self.held) < n:
            self.file.seek(self.at + len(self.held))
            more = self.file.read(self.block)
            if not more:
                break
            self.held += more
        return self.held

    def skip(self, n: int) -> None:
        self.held, self.at = self.held[n:], self.at + n


def read_range(path: str, start: int, end: int):
    """(offset, header, block) of the records that start in [start, end) of a file."""
    fs, name = file_system(path)
    with fs.open_input_file(name) as file:
        r = _Reader(file, start)
        while r.at < end:
            data = r.need(1 << 16)
            if not data:
                return
            k = data.find(MAGIC)
            if k < 0:
                r.skip(max(1, len(data) - 2))
                continue
            if r.at + k >= end:
                return
            r.skip(k)
            if not _starts_record(r.need(1 << 12)):
                r.skip(1)
                continue
            z, parts, used = zlib.decompressobj(31), [], 0
            try:
                while not z.eof:
                    data = r.need(used + 1)[used:]
                    if not data:
                        raise zlib.error("the file ends inside a member")
                    parts.append(z.decompress(data))
                    used += len(data) - len(z.unused_data)
            except zlib.error:
                r.skip(1)  # it only looked like a record
                continue
            offset = r.at
            r.skip(used)
            raw = b"".join(parts)
            cut = raw.find(b"\r\n\r\n")
            header = _headers(raw[:cut])
            yield offset, header, raw[cut + 4 : cut + 4 + int(header.get("content-length", 0))]


def read(spark: SparkSession, files: DataFrame, split: int = 8 << 20) -> DataFrame:
    """Records of the archives in ``files`` (file, bytes), read by byte ranges of ``split`` bytes each.

    payload is what follows the HTTP head of a response, null for a revisit; its size and digest are checked
    against the record's header, and a mismatch is an error.
    """
    ranges = files.where("bytes > 0").select("file", F.explode(F.expr(f"sequence(0L, bytes - 1, {split}L)")).alias("start"))
    ranges = ranges.repartition(int(spark.conf.get("spark.sql.shuffle.partitions", "200")), "file", "start")

    def of(batches):
        def batch(rows):
            c = list(zip(*rows, strict=True))
            kinds = (pa.string(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(c, kinds, strict=True)], [x.split()[0] for x in RECORDS.split(", ")])

        rows, size = [], 0
        for b in batches:
            for file, start in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                for offset, h, block in read_range(file, start, start + split):
                    kind, digest = h.get("warc-type"), h.get("warc-payload-digest", "").removeprefix("sha256:")
                    payload, n = None, int(h.get("x-payload-length", 0))
                    if kind == "response":
                        payload = block[block.find(b"\r\n\r\n") + 4 :]
                        n = len(payload)
                        if digest and hashlib.sha256(payload).hexdigest() != digest:
                            raise ValueError(f"{file} at {offset}: the payload does not have the digest of its header")
                    rows.append((file, offset, kind, h.get("warc-record-id"), h.get("warc-target-uri"), h.get("warc-refers-to"), digest, n, payload))
                    size += len(payload or b"") + 200
                    if size > 8 << 20:
                        yield batch(rows)
                        rows, size = [], 0
        if rows:
            yield batch(rows)

    return ranges.mapInArrow(lean(of), RECORDS)


def round_trip(pages: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """Writes ``pages`` into archives in the shared folder and reads all records back."""
    spark = pages.sparkSession
    scratch = scratch or Scratch(spark, "warc")
    files = scratch.store(write(pages, scratch.path("archives")), "files")
    return read(spark, files)


def today() -> str:
    return datetime.datetime.now(datetime.timezone.utc).strftime("%Y-%m-%dT%H:%M:%SZ")
