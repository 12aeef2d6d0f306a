"""WARC archives, and their chunked record table.

Writing: executors write gzip-membered WARC/1.1 files to a shared folder and return a manifest of
the files they finished; a file that a lost or repeated task left is in no manifest and is never read.
A payload equal to that of a record with a smaller id becomes a revisit that refers to it.

Reading: archives stream by in pieces. Each record gives rows (record, chunk number) of at most
``chunk_bytes`` of payload, with the digest and length of the payload up to there, so no record is
ever held whole and the last chunk has the record's digest.

Defined results: null payloads are empty; an empty payload is one chunk of 0 bytes; of equal payloads
the smallest id is the response (rows that share that id are all responses, as are rows whose id is
null); payloads shorter than ``least_revisit`` are all responses; an empty table writes no file; a url of
any length is a header line, with white space and control characters as %XX.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import materialise, new_path, ship, table

MANIFEST = "path string, bytes long, records long"
CHUNKS = "page_id long, record_type string, refers_to long, url string, chunk_no int, bytes_so_far long, digest_so_far string, is_last boolean, header_digest string, payload_bytes long"
#: Fixed values of the format.
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "1970-01-01T00:00:00Z"
BREAK = b"\r\n\r\n"


def _base32(sha1: bytes) -> str:
    return base64.b32encode(sha1).decode()


def _urn(page: int | None) -> str:
    return f"<urn:x-page:{'' if page is None else page}>"


def _head(page: int | None, url: str | None, size: int, digest: str, first: int | None) -> bytes:
    """WARC header and the HTTP header that begins the block."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    target = re.sub(r"[\x00-\x20]", lambda m: f"%{ord(m[0]):02X}", url or "")
    lines = ["WARC/1.1", f"WARC-Type: {'response' if first is None else 'revisit'}", f"WARC-Record-ID: {_urn(page)}", f"WARC-Date: {DATE}", f"WARC-Target-URI: {target}",
             f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response"]
    if first is not None:
        lines += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {_urn(first)}"]
    lines.append(f"Content-Length: {len(http) + (size if first is None else 0)}")
    return "\r\n".join(lines).encode() + BREAK + http


def revisits(pages: DataFrame, id_col: str, payload_col: str, least_revisit: int) -> DataFrame:
    """(r_id, r_first): rows whose payload a row with a smaller id has."""
    body = F.coalesce(F.col(payload_col).cast("binary"), F.lit(b""))
    thin = materialise(pages.select(F.col(id_col).alias("r_id"), F.unhex(F.sha1(body)).alias("sha"), F.octet_length(body).alias("size")), "warc-thin")
    same = materialise(thin.filter(F.col("size") >= least_revisit).groupBy("sha", "size").agg(F.min("r_id").alias("r_first"), F.count(F.lit(1)).alias("n")).filter("n > 1").select(F.col("sha").alias("s"), F.col("size").alias("z"), "r_first"), "warc-same")
    return materialise(thin.join(same, (thin.sha == same.s) & (thin["size"] == same.z)).filter("r_id > r_first").select("r_id", "r_first").distinct(), "warc-revisits")


def write_archives(pages: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", least_revisit: int = 0, file_bytes: int = 1 << 30, chunk_bytes: int = 1 << 20, broadcast_rows: int = 1 << 20) -> DataFrame:
    """Writes the archives and returns their manifest, stored."""
    ship(pages.sparkSession)
    again = revisits(pages, id_col, payload_col, least_revisit)
    side = F.broadcast(again) if again.count() <= broadcast_rows else again
    body = F.coalesce(F.col(payload_col).cast("binary"), F.lit(b""))
    joined = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).cast("string").alias("url"), body.alias("body")).join(side, F.col("id") == F.col("r_id"), "left")
    rows = joined.select("id", "url", F.when(F.col("r_first").isNull(), F.col("body")).alias("body"), F.octet_length("body").cast("long").alias("size"), F.unhex(F.sha1("body")).alias("sha"), F.col("r_first").alias("first"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where, base = fs.FileSystem.from_uri(folder)
        where.create_dir(base, recursive=True)
        out, path, size, n = None, "", 0, 0

        def finish():
            out.close()
            where.move(f"{path}.open", path)
            return pa.RecordBatch.from_arrays([pa.array([path.rsplit("/", 1)[1]]), pa.array([size], pa.int64()), pa.array([n], pa.int64())], names=["path", "bytes", "records"])

        for batch in batches:
            columns = [batch.column(c) for c in range(6)]
            for j in range(batch.num_rows):
                page, url, length, sha, first = (columns[c][j].as_py() for c in (0, 1, 3, 4, 5))
                if out is None:
                    path = f"{base}/pages-{uuid.uuid4().hex}.warc.gz"
                    out, size, n = where.open_output_stream(f"{path}.open"), 0, 0
                pack = zlib.compressobj(1, zlib.DEFLATED, 31)
                size += out.write(pack.compress(_head(page, url, length, _base32(sha), first)))
                if first is None:
                    payload = columns[2][j].as_buffer()
                    for at in range(0, length, chunk_bytes):
                        size += out.write(pack.compress(payload.slice(at, min(chunk_bytes, length - at))))
                size += out.write(pack.compress(BREAK) + pack.flush())
                n += 1
                if size >= file_bytes:
                    yield finish()
                    out = None
        if out is not None:
            yield finish()

    return materialise(rows.mapInArrow(write, MANIFEST), "warc-manifest")


class _Stream:
    """Bytes of a gzip file of many members, in bounded pieces."""

    def __init__(self, raw, piece: int):
        self.raw, self.piece, self.buf, self.unzip, self.rest = raw, piece, b"", zlib.decompressobj(31), b""

    def _more(self) -> bool:
        while True:
            data = self.rest or self.raw.read(self.piece)
            self.rest = b""
            if not data:
                return False
            got = self.unzip.decompress(data, self.piece)
            if self.unzip.eof:
                self.rest, self.unzip = self.unzip.unused_data, zlib.decompressobj(31)
            else:
                self.rest = self.unzip.unconsumed_tail
            if got:
                self.buf += got
                return True

    def until(self, mark: bytes) -> bytes | None:
        """Up to and with the mark; None at the end of the file. A header is as long as its url, and is held whole."""
        held, tail = [], self.buf
        while (at := tail.find(mark)) < 0:
            keep = max(0, len(tail) - len(mark) + 1)  # the mark may begin here
            held.append(tail[:keep])
            self.buf = tail[keep:]
            if not self._more():
                if tail or any(held):
                    raise ValueError("the archive is cut short")
                return None
            tail = self.buf
        self.buf = tail[at + len(mark) :]
        return b"".join([*held, tail[: at + len(mark)]])

    def take(self, n: int) -> Iterator[bytes]:
        while n:
            if not self.buf and not self._more():
                raise ValueError("the archive is cut short")
            out, self.buf = self.buf[:n], self.buf[n:]
            n -= len(out)
            yield out


def _page(urn: str | None) -> int | None:
    found = re.fullmatch(r"<urn:x-page:(-?\d+)>", urn or "")
    return int(found[1]) if found else None


def _chunks(stream: _Stream, chunk_bytes: int, data: bool) -> Iterator[tuple]:
    """Rows of CHUNKS, and the chunk's bytes at the end where wanted."""
    while (head := stream.until(BREAK)) is not None:
        lines = head.decode().split("\r\n")
        fields = dict(x.split(": ", 1) for x in lines[1:] if ": " in x)
        http = stream.until(BREAK)
        left = int(fields["Content-Length"]) - len(http)
        kind, declared = fields["WARC-Type"], int(re.search(rb"Content-Length: (\d+)", http)[1])
        name = (_page(fields["WARC-Record-ID"]), kind, _page(fields.get("WARC-Refers-To")), fields.get("WARC-Target-URI"))
        told = fields.get("WARC-Payload-Digest", "").removeprefix("sha1:")
        digest, done, number, held = hashlib.sha1(), 0, 0, []
        size = 0

        def row(last: bool):
            out = (*name, number, done, _base32(digest.digest()), last, told, declared)
            return (*out, b"".join(held)) if data else out

        for piece in stream.take(left):
            while piece:
                part, piece = piece[: chunk_bytes - size], piece[chunk_bytes - size :]
                digest.update(part)
                done += len(part)
                size += len(part)
                if data:
                    held.append(part)
                if size == chunk_bytes and done < left:
                    yield row(False)
                    number, held, size = number + 1, [], 0
        yield row(True)
        if b"".join(stream.take(4)) != BREAK:
            raise ValueError("a record does not end where its length says")


def read_archives(manifest: DataFrame, folder: str, chunk_bytes: int = 1 << 20, data: bool = True) -> DataFrame:
    """The chunked record table of the manifest's files."""
    ship(manifest.sparkSession)
    names = [x.split()[0] for x in CHUNKS.split(", ")] + ["chunk"] * data
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.string(), pa.bool_(), pa.string(), pa.int64()] + [pa.binary()] * data

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where, base = fs.FileSystem.from_uri(folder)

        def batch_of(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)

        for batch in batches:
            for path in batch.column(0).to_pylist():
                rows, size = [], 0
                with where.open_input_stream(f"{base}/{path}", compression=None) as raw:
                    for r in _chunks(_Stream(raw, 1 << 18), chunk_bytes, data):
                        rows.append(r)
                        size += len(r[-1]) if data else 0
                        if len(rows) >= 2000 or size >= 8 << 20:
                            yield batch_of(rows)
                            rows, size = [], 0
                if rows:
                    yield batch_of(rows)

    files = max(1, manifest.count())
    return manifest.select("path").repartition(min(files, 10_000)).mapInArrow(read, CHUNKS + ", chunk binary" * data)


def records(chunks: DataFrame) -> DataFrame:
    """One row per record: its last chunk, with the digest of the whole payload; a revisit has its header's."""
    whole = chunks.filter("is_last")
    revisit = F.col("record_type") == "revisit"
    return whole.select(
        "page_id", "payload_bytes", F.when(revisit, F.col("header_digest")).otherwise(F.col("digest_so_far")).alias("payload_digest"), "record_type", "refers_to",
        (revisit | ((F.col("digest_so_far") == F.col("header_digest")) & (F.col("bytes_so_far") == F.col("payload_bytes")))).alias("intact"))


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = new_path(spark, "warc")
    manifest = write_archives(table(spark, sf_dir, "pages"), folder)
    return records(read_archives(manifest, folder, data=False))
