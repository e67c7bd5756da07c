"""WARC 1.1 archives: one gzip member per record, written by the tasks that hold the rows, read back in sequence.

Writing. Payload digests come first, over narrow rows; an aggregation with map-side partial sums finds for each
payload that occurs more than once (and has ``min_revisit`` bytes) the largest id, which becomes the response;
the others become revisits without a payload. Each task then streams its records into archives of about
``archive_bytes``, under names of its attempt's own that are moved into place when whole: a task that is lost or
run twice leaves at most an archive that no manifest row names. The manifest (path, records, bytes) is a Parquet
table, so its commit decides which archives count.

Reading. An archive is read front to back: bytes are inflated as they come, a record's header block is split
off, its block is framed by Content-Length, the gzip member has to end with the record, and SHA-1 digests of
block and payload are computed and compared with the header. A broken archive raises WarcError with its offset.
A task reads one archive at a time and holds one record.

Edge cases: a null payload is written as an empty one, a null url as ``urn:absent``; a null id is written without a
number and comes back as null (such a row is a response; it never is what others refer to); rows that repeat the
largest id of their payload are all responses; an empty table gives no records; further columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import new_file, new_folder, open_stream, save_table
from .textkit import frugal

MANIFEST = "path string, records bigint, bytes bigint"
RECORD = "page_id bigint, url string, record_type string, payload_bytes bigint, payload_digest string, refers_to bigint, payload binary"
DATE = b"2024-01-01T00:00:00Z"
READ_AT_ONCE = 1 << 18


class WarcError(ValueError):
    pass


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _urn(page_id: int | None) -> bytes:
    return b"<urn:page:%s>" % (b"" if page_id is None else str(page_id).encode())


def _page(urn: bytes) -> int | None:
    number = urn.removeprefix(b"<urn:page:").removesuffix(b">")
    return int(number) if number else None


def encode_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One record, not yet compressed; a revisit if refers_to is given."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    uri = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url if url is not None else "urn:absent").encode("utf-8", "surrogatepass")
    head = [
        b"WARC/1.1",
        b"WARC-Type: " + (b"revisit" if refers_to is not None else b"response"),
        b"WARC-Record-ID: " + _urn(page_id),
        b"WARC-Date: " + DATE,
        b"WARC-Target-URI: " + uri,
        b"WARC-Block-Digest: sha1:" + digest(block).encode(),
        b"WARC-Payload-Digest: sha1:" + digest(payload).encode(),
        b"Content-Type: application/http; msgtype=response",
        b"Content-Length: %d" % len(block),
    ]
    if refers_to is not None:
        head[5:5] = [b"WARC-Refers-To: " + _urn(refers_to), b"WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    return b"\r\n".join(head) + b"\r\n\r\n" + block + b"\r\n\r\n"


def gzip_member(data: bytes, level: int = 6) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


class _Inflater:
    """The bytes of one gzip member after another, as far as they are asked for."""

    def __init__(self, stream):
        self.stream, self.raw, self.at = stream, b"", 0
        self.z = None

    def open_member(self) -> bool:
        if not self.raw:
            self._fill()
        if not self.raw:
            return False
        self.z, self.text = zlib.decompressobj(31), bytearray()
        return True

    def _fill(self) -> None:
        self.raw = bytes(self.stream.read(READ_AT_ONCE))
        self.at += len(self.raw)

    def _more(self) -> bool:
        """Inflates a little more of the member; False at its end."""
        if self.z.eof:
            return False
        if not self.raw:
            self._fill()
            if not self.raw:
                raise WarcError(f"the archive ends inside a member, at byte {self.at}")
        self.text += self.z.decompress(self.raw, READ_AT_ONCE)
        self.raw = self.z.unused_data if self.z.eof else self.z.unconsumed_tail
        return True

    def until(self, mark: bytes) -> bytes:
        seen = 0
        while (i := self.text.find(mark, max(0, seen - len(mark)))) < 0:
            seen = len(self.text)
            if not self._more():
                raise WarcError(f"a record without an end of its header, near byte {self.at}")
        out = bytes(self.text[:i])
        del self.text[: i + len(mark)]
        return out

    def exactly(self, n: int) -> bytes:
        while len(self.text) < n:
            if not self._more():
                raise WarcError(f"a record shorter than its Content-Length, near byte {self.at}")
        out = bytes(self.text[:n])
        del self.text[:n]
        return out

    def close_member(self) -> None:
        while self._more():
            pass
        if self.text:
            raise WarcError(f"{len(self.text)} bytes after a record in its member, near byte {self.at}")


def _fields(head: bytes) -> tuple[bytes, dict[bytes, bytes]]:
    first, *lines = head.split(b"\r\n")
    return first, {k.strip().lower(): v.strip() for k, _, v in (x.partition(b":") for x in lines)}


def read_archive(stream) -> Iterator[dict]:
    """The records of one archive in order, checked."""
    members = _Inflater(stream)
    while members.open_member():
        version, head = _fields(members.until(b"\r\n\r\n"))
        if not version.startswith(b"WARC/"):
            raise WarcError(f"no WARC record near byte {members.at}")
        try:
            block = members.exactly(int(head[b"content-length"]))
            kind = head[b"warc-type"].decode()
            said = head[b"warc-payload-digest"].decode().removeprefix("sha1:")
            _, http = _fields(block.partition(b"\r\n\r\n")[0])
            payload = block.partition(b"\r\n\r\n")[2]
            size = int(http[b"content-length"])
        except (KeyError, ValueError) as e:
            raise WarcError(f"a record's header lacks or garbles {e}, near byte {members.at}") from e
        if members.exactly(4) != b"\r\n\r\n":
            raise WarcError(f"a record isn't closed by two line ends, near byte {members.at}")
        members.close_member()
        if "sha1:" + digest(block) != head[b"warc-block-digest"].decode():
            raise WarcError(f"a block differs from its digest, near byte {members.at}")
        if kind == "response" and (digest(payload) != said or len(payload) != size):
            raise WarcError(f"a payload differs from its digest or length, near byte {members.at}")
        refers = head.get(b"warc-refers-to")
        yield {
            "page_id": _page(head[b"warc-record-id"]), "url": head[b"warc-target-uri"].decode("utf-8", "replace"), "record_type": kind, "payload_bytes": size,
            "payload_digest": said, "refers_to": None if refers is None else _page(refers), "payload": payload if kind == "response" else None,
        }


def _writer(folder: str, archive_bytes: int, level: int):
    @frugal
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        def rows():
            for batch in batches:
                ids, urls, texts, refers = (batch.column(i) for i in range(4))
                for i in range(batch.num_rows):
                    yield ids[i].as_py(), urls[i].as_py(), texts[i].as_py() or b"", refers[i].as_py()

        source, done = rows(), []
        row = next(source, None)
        while row is not None:
            path, n, size = f"{folder}/part-{uuid.uuid4().hex}.warc.gz", 0, 0
            with new_file(path) as out:
                while row is not None and size < archive_bytes:
                    out.write(member := gzip_member(encode_record(*row), level))
                    size += len(member)
                    n += 1
                    row = next(source, None)
            done.append((path, n, size))
        yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in done], pa.string()), *(pa.array([x[i] for x in done], pa.int64()) for i in (1, 2))], ["path", "records", "bytes"])

    return write


def write_warc(pages: DataFrame, folder: str | None = None, *, key: str = "page_id", url: str = "url", payload: str = "html", min_revisit: int = 0, archive_bytes: int = 64 << 20, level: int = 6) -> DataFrame:
    """Writes pages as archives below folder (default: a new one in the shared folder); returns the manifest."""
    spark = pages.sparkSession
    folder = folder or new_folder(spark, "warc")
    body = F.coalesce(F.col(payload).cast("binary"), F.lit(b""))
    rows = pages.select(F.col(key).cast("bigint").alias("id"), F.col(url).alias("url"), body.alias("body"))
    keyed = rows.withColumn("sha", F.unhex(F.sha1("body")))
    shared = (
        keyed.where(F.col("id").isNotNull() & (F.length("body") >= min_revisit))
        .groupBy("sha").agg(F.max("id").alias("first"), F.count("*").alias("n"))
        .where(F.col("n") > 1).select("sha", "first")
    )
    linked = keyed.join(shared, "sha", "left")
    refers = F.when((F.length("body") >= min_revisit) & (F.col("id") != F.col("first")), F.col("first"))
    return save_table(linked.select("id", "url", "body", refers.alias("refers")).mapInArrow(_writer(folder, archive_bytes, level), MANIFEST), "warc-manifest")


def read_warc(spark: SparkSession, manifest: DataFrame, with_payload: bool = True) -> DataFrame:
    """Every record of the manifest's archives. An archive is one task's work and of bounded size."""
    columns = [x.split()[0] for x in RECORD.split(", ")]

    @frugal
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("record_type", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])
        for batch in batches:
            for path in batch.column(0).to_pylist():
                with open_stream(path) as stream:
                    kept, size = [], 0
                    for r in read_archive(stream):
                        if not with_payload:
                            r["payload"] = None
                        kept.append(r)
                        size += len(r["payload"] or b"") + 200
                        if size > 4 << 20:
                            yield pa.RecordBatch.from_pylist(kept, schema)
                            kept, size = [], 0
                    yield pa.RecordBatch.from_pylist(kept, schema)

    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return manifest.select("path").repartition(parts, "path").mapInArrow(read, RECORD).select(*columns)
