"""WARC archives: written with segments and revisits, read back by reassembly.

Each task writes one file of gzip members, a record each. A page's payload is the html in UTF-8, sent with
chunked framing inside an HTTP message; a record longer than a segment is cut into a first record and
continuation records, the last of which states the total length. Pages whose payload another page has already
(equal SHA-1) become revisits of the page with the smallest id; they carry HTTP headers only, with the
payload's length.

Reading lists the files, parses each as a stream, groups segments by their origin's id in Spark, orders
them by number, checks that they are complete and add up to the stated length, and undoes the
chunked framing. Files count once the writing job has returned their names, so tasks run again leave no double records.

Null html is the empty payload. Payloads under `least` bytes are never revisits. A null page id is
written as an empty field and comes back null. Rows that repeat a page id are records of their own.
Payloads of any length are written segment by segment. Other columns of the pages, whatever their names, are not read.
"""

from __future__ import annotations

import base64
import hashlib
import io
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import filesystem

_RECORD = "record_id string, record_type string, page_id long, refers_to long, payload_digest string, origin string, segment int, total long, block binary"
_DATE = "2024-01-01T00:00:00Z"
SALTS = 16  # parts that the copies of one payload are dealt to


def chunked(payload: bytes, size: int = 8192) -> bytes:
    """The payload in chunked transfer framing."""
    parts = [payload[i : i + size] for i in range(0, len(payload), size)]
    return b"".join(b"%x\r\n%s\r\n" % (len(p), p) for p in parts) + b"0\r\n\r\n"


def unchunked(body: bytes) -> bytes:
    """Undoes chunked framing; chunk extensions and trailers are passed over."""
    out, at = [], 0
    while True:
        end = body.index(b"\r\n", at)
        size = int(body[at:end].split(b";")[0], 16)
        if not size:
            return b"".join(out)
        start = end + 2
        if body[start + size : start + size + 2] != b"\r\n":
            raise ValueError("a chunk doesn't end where its size says")
        out.append(body[start : start + size])
        at = start + size + 2


def http_parts(block: bytes) -> tuple[dict[str, str], bytes]:
    """Headers (names in lower case) and body of an HTTP message."""
    head, _, body = block.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "replace").split("\r\n")[1:]
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines)}, body


def _one_line(url: str | None) -> str:
    return "".join((url or "").split())


def _member(fields: list[tuple[str, object]], block: bytes) -> bytes:
    head = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields) + f"Content-Length: {len(block)}\r\n\r\n"
    packer = zlib.compressobj(4, zlib.DEFLATED, 31)
    return packer.compress(head.encode() + block + b"\r\n\r\n") + packer.flush()


def write_archives(pages: DataFrame, out: str, segment: int = 32_768, least: int = 0) -> list[str]:
    """Writes pages (page_id, url, html) to `out`; returns the files' names, one for each task."""
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    rows = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), payload.alias("payload"), F.sha1(payload).alias("sha1"))
    # Payloads meet only the few digests that come more than once, and these are copied SALTS times, so that no task gets all copies of a page.
    firsts = rows.where((F.octet_length("payload") >= least) & F.col("page_id").isNotNull()).groupBy("sha1").agg(
        F.min_by(F.struct("page_id", "url"), F.struct("page_id", "url")).alias("first"),
        F.count("*").alias("n"),
    ).where("n > 1").drop("n")
    firsts = firsts.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salted = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int"))
    other = F.col("first.page_id") != F.col("page_id")
    joined = salted.join(firsts, ["sha1", "salt"], "left").select(
        "page_id",
        "url",
        "payload",
        "sha1",
        F.when(other, F.col("first.page_id")).alias("first"),
        F.when(other, F.col("first.url")).alias("first_url"),
    )

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, folder = filesystem(out)
        name, stream, count = f"part-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex[:12]}.warc.gz", None, 0
        for batch in batches:
            if stream is None and batch.num_rows:
                store.create_dir(folder, recursive=True)
                stream = store.open_output_stream(f"{folder}/{name}", compression=None)
            for page, url, body, sha1, first, first_url in zip(*(batch.column(i) for i in range(6)), strict=True):
                page, first, body = page.as_py(), first.as_py(), body.as_py()
                target = ("WARC-Target-URI", _one_line(url.as_py()))
                digest = base64.b32encode(bytes.fromhex(sha1.as_py())).decode()
                count += 1
                record = f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, f'{name}/{count}')}>"
                shared = [("WARC-Date", _DATE), target, ("WARC-Payload-Digest", f"sha1:{digest}"), ("Page-Id", "" if page is None else page)]
                http = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
                if first is not None:
                    block = f"{http}Content-Length: {len(body)}\r\n\r\n".encode()
                    profile = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
                    stream.write(
                        _member(
                            [
                                ("WARC-Type", "revisit"),
                                ("WARC-Record-ID", record),
                                *shared,
                                ("WARC-Profile", profile),
                                ("WARC-Refers-To-Target-URI", _one_line(first_url.as_py())),
                                ("WARC-Refers-To-Date", _DATE),
                                ("Refers-To-Page-Id", first),
                            ],
                            block,
                        ),
                    )
                    continue
                block = f"{http}Transfer-Encoding: chunked\r\n\r\n".encode() + chunked(body)
                parts = [block[i : i + segment] for i in range(0, len(block), segment)]
                numbered = [("WARC-Segment-Number", 1)] if len(parts) > 1 else []
                stream.write(
                    _member(
                        [("WARC-Type", "response"), ("WARC-Record-ID", record), *shared, ("Content-Type", "application/http; msgtype=response"), *numbered],
                        parts[0],
                    ),
                )
                for k, part in enumerate(parts[1:], 2):
                    own = f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, f'{name}/{count}/{k}')}>"
                    total = [("WARC-Segment-Total-Length", len(block))] if k == len(parts) else []
                    stream.write(
                        _member(
                            [
                                ("WARC-Type", "continuation"),
                                ("WARC-Record-ID", own),
                                ("WARC-Date", _DATE),
                                target,
                                ("WARC-Segment-Origin-ID", record),
                                ("WARC-Segment-Number", k),
                                *total,
                            ],
                            part,
                        ),
                    )
        if stream is not None:
            stream.close()
            yield pa.RecordBatch.from_pydict({"name": [name]})

    return sorted(r.name for r in joined.mapInArrow(write, "name string").collect())


class _Members(io.RawIOBase):
    """The content of a file of gzip members, inflated as it is read."""

    def __init__(self, stream):
        self.stream, self.inflate, self.rest = stream, None, b""

    def readable(self) -> bool:
        return True

    def readinto(self, into) -> int:
        while True:
            self.rest = self.rest or self.stream.read(1 << 18)
            if not self.rest:
                return 0
            self.inflate = self.inflate or zlib.decompressobj(31)
            data = self.inflate.decompress(self.rest, len(into))
            self.rest = self.inflate.unconsumed_tail or self.inflate.unused_data
            if self.inflate.eof:
                self.inflate = None
            if data:
                into[: len(data)] = data
                return len(data)


def parse(stream) -> Iterator[tuple[dict[str, str], bytes]]:
    """Records of one archive: fields (names in lower case) and block."""
    reader = io.BufferedReader(_Members(stream), 1 << 18)
    while line := reader.readline():
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no record begins with {line[:40]!r}")
        fields = {}
        while (line := reader.readline()).strip():
            k, _, v = line.decode("utf-8", "replace").partition(":")
            fields[k.strip().lower()] = v.strip()
        size = int(fields["content-length"])
        block = reader.read(size)
        if len(block) != size:
            raise ValueError("the archive ends inside a record")
        yield fields, block


def read_records(spark: SparkSession, out: str, names: list[str]) -> DataFrame:
    """A row for each record as it stands in the files."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([
            ("record_id", pa.string()),
            ("record_type", pa.string()),
            ("page_id", pa.int64()),
            ("refers_to", pa.int64()),
            ("payload_digest", pa.string()),
            ("origin", pa.string()),
            ("segment", pa.int32()),
            ("total", pa.int64()),
            ("block", pa.binary()),
        ])
        store, folder = filesystem(out)
        number = lambda f, k: int(f[k]) if f.get(k) else None
        for batch in batches:
            for name in batch.column(0).to_pylist():
                rows, size = [], 0
                with store.open_input_stream(f"{folder}/{name}", compression=None) as stream:
                    for f, block in parse(stream):
                        segment = number(f, "warc-segment-number")
                        origin = f.get("warc-segment-origin-id") or (f["warc-record-id"] if segment else None)
                        rows.append((
                            f["warc-record-id"],
                            f["warc-type"],
                            number(f, "page-id"),
                            number(f, "refers-to-page-id"),
                            f.get("warc-payload-digest", "").removeprefix("sha1:") or None,
                            origin,
                            segment,
                            number(f, "warc-segment-total-length"),
                            block,
                        ))
                        size += len(block)
                        if size > 4_000_000:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)
                            rows, size = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)

    files = spark.createDataFrame([(n,) for n in names], "name string")
    return files.repartition(max(1, len(names))).mapInArrow(read, _RECORD)


def reassemble(records: DataFrame) -> DataFrame:
    """Whole records: segments of one origin joined in order. Missing or doubled segments, or a wrong total length, are an error."""
    fields = ("record_type", "page_id", "refers_to", "payload_digest")
    whole = records.where("segment is null").select(*fields, "block")
    parts = records.where("segment is not null").groupBy("origin").agg(
        *[F.max(F.when(F.col("segment") == 1, F.col(c))).alias(c) for c in fields], F.max("total").alias("total"), F.sort_array(F.collect_list(F.struct("segment", "block"))).alias("parts")
    )

    def join(blocks: pa.Array) -> pa.Array:
        return pa.array((b"".join(x.as_py()) for x in blocks), pa.binary())

    complete = F.transform("parts", lambda x: x["segment"]) == F.sequence(F.lit(1), F.size("parts"))
    joined = parts.withColumn("block", F.arrow_udf(join, "binary")(F.transform("parts", lambda x: x["block"]))).withColumn(
        "block",
        F.when(complete & (F.octet_length("block") == F.col("total")), F.col("block")).otherwise(
            F.raise_error(F.concat(F.lit("incomplete segments of "), "origin")).cast("binary"),
        ),
    )
    return whole.unionByName(joined.select(*fields, "block"))


def payloads(records: DataFrame, with_payload: bool = False) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type and refers_to; a response's digest is checked against its payload."""

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, bodies = [], []
            for kind, digest, block in zip(*(batch.column(c) for c in ("record_type", "payload_digest", "block")), strict=True):
                headers, body = http_parts(block.as_py())
                if kind.as_py() == "revisit":
                    sizes.append(int(headers["content-length"]))
                    bodies.append(None)
                    continue
                if headers.get("transfer-encoding", "").lower() == "chunked":
                    body = unchunked(body)
                if base64.b32encode(hashlib.sha1(body).digest()).decode() != digest.as_py():
                    raise ValueError("a payload doesn't have the digest that its record states")
                sizes.append(len(body))
                bodies.append(body if with_payload else None)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("page_id"),
                    pa.array(sizes, pa.int64()),
                    batch.column("payload_digest"),
                    batch.column("record_type"),
                    batch.column("refers_to"),
                    pa.array(bodies, pa.binary()),
                ],
                names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"],
            )

    rows = records.mapInArrow(decode, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")
    return rows if with_payload else rows.drop("payload")


def read_archives(spark: SparkSession, out: str, names: list[str], with_payload: bool = False) -> DataFrame:
    return payloads(reassemble(read_records(spark, out, names)), with_payload)
