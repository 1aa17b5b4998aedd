"""WARC archives written and read with Spark, with segmented records put together again.

Writing: a page's response record holds its HTTP message in chunked transfer
framing; a message above ``SEGMENT_BYTES`` becomes a first segment and
continuation records. Pages with a payload already archived under a smaller
id become revisit records without payload. Each record is a gzip member of its
own. Spark's text writer commits the files: a member ends with its length in
four bytes, the highest of which is zero below 16 MB, and that zero byte is
what the writer puts between rows.

Reading: members are inflated one after another and parsed by their declared
lengths. Segments meet by the id of their first record, are ordered by segment
number and checked against the total length; then chunk framing is removed.
Only segments are shuffled.
"""

from __future__ import annotations

import datetime
import io
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spillway.llm.native_spans import let
from spillway.llm.shared import bounded_batches, passes, sieve, stored

#: Bytes of a message in a record, and of a payload in a chunk. A page of the given tables has three records in the middle.
SEGMENT_BYTES, CHUNK_BYTES = 1 << 10, 512
#: Bounds a file before compression: it holds so many records of a segment and its headers.
FILE_BYTES, HEADER_BYTES = 64 << 20, 1 << 10
#: A member must be below 16 MB for its last byte to be zero.
MOST_SEGMENT_BYTES = 8 << 20
#: Bytes that are inflated at once, and parts into which the pages of one payload are dealt where they are joined.
INFLATE_BYTES, SALTS = 64 << 10, 16
BATCH_BYTES = 8 << 20
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"

PARSED = "record_id string, page_id string, url string, record_type string, refers_to string, declared_digest string, segment int, origin string, total_length long, block binary"


def base32_sha1(payload: Column) -> Column:
    """The bare upper-case base32 SHA-1 digest: 40 hex digits as 32 characters of 5 bits."""

    def text_of(digits: Column) -> Column:
        def group_text(g: Column) -> Column:  # 5 hex digits, 20 bits, 4 characters
            bits = F.conv(F.substring(digits, g * 5 + 1, F.lit(5)), 16, 10).cast("int")
            return let(bits, lambda b: F.concat(*(F.substring(F.lit(ALPHABET), F.shiftright(b, k).bitwiseAND(31) + 1, F.lit(1)) for k in (15, 10, 5, 0))))

        return F.array_join(F.transform(F.sequence(F.lit(0), F.lit(7)), group_text), "")

    return let(F.sha1(payload), text_of)


def with_roles(pages: DataFrame, *, page_id: str, url: str, html: str, least_bytes: int) -> DataFrame:
    """(page_id, url, payload, digest, first): ``first`` is the smallest id with the payload, or the page's own.

    The smallest ids are found on digests alone and brought back by page, so
    neither a payload that thousands of pages share nor its group meets in a
    task. Only digests that stand for several pages are joined, in salted
    parts, and only pages that may refer to another are shuffled with their payloads.
    """
    base = pages.select(F.col(page_id).alias("page_id"), F.coalesce(F.col(url), F.lit("")).alias("url"), F.encode(F.coalesce(F.col(html), F.lit("")), "utf-8").alias("payload"))
    base = base.withColumn("digest", base32_sha1(F.col("payload")))
    ids = base.where(F.octet_length("payload") >= least_bytes).select("page_id", "digest").distinct()
    firsts = ids.groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("digest", "first")
    roles = dealt_join(ids, firsts, ["digest"], F.xxhash64("page_id")).where(~F.col("page_id").eqNullSafe(F.col("first"))).select(F.col("page_id").alias("p"), F.col("digest").alias("d"), "first")
    roles = stored(roles, "roles")
    may_refer = passes("page_id", sieve(roles.select(F.col("p").alias("page_id")), "page_id"))
    joined = base.where(may_refer).join(roles, F.col("page_id").eqNullSafe(F.col("p")) & (F.col("digest") == F.col("d")), "left")
    referring = joined.select("page_id", "url", "payload", "digest", F.coalesce("first", "page_id").alias("first"), F.col("first").isNotNull().alias("again"))
    return base.where(~may_refer).select("page_id", "url", "payload", "digest", F.col("page_id").alias("first"), F.lit(False).alias("again")).unionByName(referring)


def dealt_join(many: DataFrame, few: DataFrame, on: list[str], by: Column, how: str = "inner") -> DataFrame:
    """``many`` joined to ``few`` (one row for each key): the rows of a key are dealt into ``SALTS`` parts by the hash ``by``, the few are repeated for each."""
    left = many.withColumn("salt", F.pmod(by, F.lit(SALTS)).cast("int"))
    right = few.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return left.join(right, [*on, "salt"], how).drop("salt")


def record_name(page_id: object, digest: str) -> str:
    """Rows that repeat an id with another payload have other names."""
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{digest}')}>"


def chunked(payload: bytes) -> bytes:
    out = []
    for i in range(0, len(payload), CHUNK_BYTES):
        part = payload[i : i + CHUNK_BYTES]
        out += [b"%x\r\n" % len(part), part, b"\r\n"]
    return b"".join([*out, b"0\r\n\r\n"])


def unchunked(body: bytes) -> bytes:
    out, at = [], 0
    while True:
        end = body.index(b"\r\n", at)
        n = int(body[at:end].split(b";")[0], 16)
        if not n:
            return b"".join(out)
        out.append(body[end + 2 : end + 2 + n])
        if len(out[-1]) != n or body[end + 2 + n : end + 4 + n] != b"\r\n":
            raise ValueError("a chunk is shorter than it says")
        at = end + 4 + n


def payload_of(message: bytes) -> bytes:
    """The payload of an HTTP message, without headers and chunk framing."""
    head, _, body = message.partition(b"\r\n\r\n")
    return unchunked(body) if b"transfer-encoding: chunked" in head.lower() else body


def records_of(page_id, url: str, payload: bytes, digest: str, first, again: bool, segment_bytes: int, date: str) -> Iterator[bytes]:
    """The WARC records of a page."""
    name, clean = record_name(page_id, digest), url.replace("\r", "%0D").replace("\n", "%0A")
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n" + (b"\r\n" if again else b"Transfer-Encoding: chunked\r\n\r\n" + chunked(payload))
    blocks = [http[i : i + segment_bytes] for i in range(0, len(http), segment_bytes)]
    for k, block in enumerate(blocks, 1):
        head = [("WARC-Type", "continuation" if k > 1 else "revisit" if again else "response"), ("WARC-Record-ID", name if k == 1 else f"{name[:-1]}-{k}>"), ("WARC-Date", date), ("WARC-Target-URI", clean), ("X-Page-ID", "" if page_id is None else str(page_id))]
        if k == 1:
            head += [("Content-Type", "application/http;msgtype=response"), ("WARC-Payload-Digest", f"sha1:{digest}")]
            if again:
                head += [("WARC-Refers-To", record_name(first, digest)), ("X-Refers-To-Page-ID", str(first)), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
        if len(blocks) > 1:
            head.append(("WARC-Segment-Number", str(k)))
            if k > 1:
                head.append(("WARC-Segment-Origin-ID", name))
            if k == len(blocks):
                head.append(("WARC-Segment-Total-Length", str(len(http))))
        head.append(("Content-Length", str(len(block))))
        yield b"WARC/1.1\r\n" + "".join(f"{a}: {b}\r\n" for a, b in head).encode() + b"\r\n" + block + b"\r\n\r\n"


def member(record: bytes) -> bytes:
    """``record`` as a gzip member without its last byte, a zero."""
    code = zlib.compressobj(1, zlib.DEFLATED, 31)
    out = code.compress(record) + code.flush()
    if out[-1]:
        raise ValueError("a record is too long for a member of its own")
    return out[:-1]


def write_archive(pages: DataFrame, path: str, *, page_id: str = "page_id", url: str = "url", html: str = "html", least_bytes: int = 0, segment_bytes: int = SEGMENT_BYTES, date: datetime.datetime | None = None) -> None:
    """One record per row of ``pages`` (null html: empty payload; null url: empty) as WARC files under ``path``, a gzip member each.

    A payload of ``least_bytes`` or more is stored once, with its smallest
    page id; rows repeated under that id are all responses. ``date`` (now, in
    UTC) is the records' date. An empty table gives an archive without records.
    """
    if not 0 < segment_bytes <= MOST_SEGMENT_BYTES:
        raise ValueError(f"segments must have 1 to {MOST_SEGMENT_BYTES} bytes")
    stamp = (date or datetime.datetime.now(datetime.UTC)).strftime("%Y-%m-%dT%H:%M:%SZ")

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("value", pa.binary())])
        for batch in batches:
            rows, size = [], 0
            for i in range(batch.num_rows):
                for record in records_of(*(c[i].as_py() for c in batch.columns), segment_bytes, stamp):
                    rows.append(member(record))
                    size += len(rows[-1])
                    if size > BATCH_BYTES:
                        yield pa.RecordBatch.from_arrays([pa.array(rows, pa.binary())], schema=schema)
                        rows, size = [], 0
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.binary())], schema=schema)

    bounded_batches(pages.sparkSession)
    rows = with_roles(pages, page_id=page_id, url=url, html=html, least_bytes=least_bytes).mapInArrow(build, "value binary")
    most = max(1, FILE_BYTES // (segment_bytes + HEADER_BYTES))
    rows.select(F.col("value").cast("string")).write.options(lineSep="\u0000", maxRecordsPerFile=most).mode("overwrite").text(path)


class Inflated(io.RawIOBase):
    """The bytes of an archive as a stream: its gzip members one after another, or itself if it isn't compressed."""

    def __init__(self, data: memoryview):
        self.data, self.at, self.code = data.cast("B"), 0, None
        self.zipped = bytes(self.data[:2]) == b"\x1f\x8b"

    def readable(self) -> bool:
        return True

    def readinto(self, into) -> int:
        while self.at < len(self.data) or self.code:
            if not self.zipped:
                part = self.data[self.at : self.at + len(into)]
                self.at += len(part)
            else:
                self.code = self.code or zlib.decompressobj(31)
                source = self.code.unconsumed_tail
                if not source:
                    source = self.data[self.at : self.at + INFLATE_BYTES]
                    self.at += len(source)
                part = self.code.decompress(source, len(into))
                if self.code.eof:
                    self.at -= len(self.code.unused_data)
                    self.code = None
                elif not part and not len(source):
                    raise ValueError("an archive ends inside a member")
            if part:
                into[: len(part)] = part
                return len(part)
        return 0


def parsed(stream) -> Iterator[tuple]:
    """The records of one archive, by their declared lengths."""
    while line := stream.readline():
        if line in (b"\r\n", b"\n"):
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"not a WARC record: {line[:40]!r}")
        head: dict[str, str] = {}
        while (line := stream.readline()) not in (b"\r\n", b"\n", b""):
            k, _, v = line.decode().partition(":")
            head[k.strip().lower()] = v.strip()
        n = int(head["content-length"])
        block = stream.read(n)
        if len(block) != n:
            raise ValueError("a record is shorter than it says")
        number, total = head.get("warc-segment-number"), head.get("warc-segment-total-length")
        name = head.get("warc-record-id", "")
        yield (
            name, head.get("x-page-id") or None, head.get("warc-target-uri"), head.get("warc-type"), head.get("x-refers-to-page-id") or head.get("warc-refers-to"), head.get("warc-payload-digest", "").removeprefix("sha1:") or None,
            int(number) if number else None, head.get("warc-segment-origin-id") or (name if number else None), int(total) if total else None, block,
        )


def read_records(spark: SparkSession, path: str) -> DataFrame:
    """All records below ``path`` as they stand (``PARSED``), gzipped or plain."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["record_id", "page_id", "url", "record_type", "refers_to", "declared_digest", "segment", "origin", "total_length", "block"]
        schema = pa.schema(list(zip(names, [pa.string()] * 6 + [pa.int32(), pa.string(), pa.int64(), pa.binary()], strict=True)))

        def batch_of(rows: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

        for batch in batches:
            for content in batch.column(0):
                stream = io.BufferedReader(Inflated(memoryview(content.as_buffer())), INFLATE_BYTES)
                rows, size = [], 0
                for r in parsed(stream):
                    rows.append(r)
                    size += len(r[-1])
                    if size > BATCH_BYTES:
                        yield batch_of(rows)
                        rows, size = [], 0
                if rows:
                    yield batch_of(rows)

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(parse, PARSED)


@F.arrow_udf(T.BinaryType())
def http_payload(message: pa.Array) -> pa.Array:
    """Payloads of HTTP messages; null stays null."""
    return pa.array([None if m is None else payload_of(m) for m in message.to_pylist()], pa.binary())


def reassembled(records: DataFrame) -> DataFrame:
    """Records with whole blocks: ``record_id, page_id, url, record_type, refers_to, declared_digest, block, complete``.

    Records without a segment number pass through. Segments of one origin are
    ordered by number; ``complete`` says that the numbers run from 1 without
    gaps and the lengths add up to the stated total, else ``block`` is null.
    Repeated segments count once; if the first segment stands n times, so does
    the record. Of different segments with one number none is chosen: the
    record is not complete.
    """
    kept = ["record_id", "page_id", "url", "record_type", "refers_to", "declared_digest"]
    own = [c for c in kept if c != "url"]
    single = records.where(F.col("segment").isNull()).select(*kept, "block", F.lit(True).alias("complete"))
    parts = records.where(F.col("segment").isNotNull())
    whole = parts.groupBy("origin", "url").agg(
        F.array_sort(F.collect_set(F.struct("segment", "block"))).alias("s"),
        F.max("total_length").alias("total"),
        F.count_if(F.col("segment") == 1).alias("copies"),
        *(F.max_by(c, F.when(F.col("segment") == 1, 1)).alias(c) for c in own),
    )
    block = F.aggregate("s", F.lit(b""), lambda b, x: F.concat(b, x["block"]))
    in_line = F.aggregate("s", F.lit(0), lambda n, x: F.when(x["segment"] == n + 1, n + 1).otherwise(-1_000_000))
    whole = whole.select(*kept, block.alias("block"), ((in_line > 0) & (F.octet_length(block) == F.col("total"))).alias("complete"), F.explode(F.sequence(F.lit(1), F.greatest(F.col("copies"), F.lit(1)).cast("int"))).alias("_n"))
    return single.unionByName(whole.select(*kept, F.when(F.col("complete"), F.col("block")).alias("block"), F.coalesce("complete", F.lit(False)).alias("complete")))


def read_archive(spark: SparkSession, path: str) -> DataFrame:
    """Response and revisit records with decoded payloads (revisits: null) and the digest computed from them.

    Columns: record_id, page_id, url, record_type, refers_to, declared_digest, complete, payload, digest.
    """
    bounded_batches(spark)
    whole = reassembled(read_records(spark, path)).where(F.col("record_type").isin("response", "revisit"))
    whole = whole.withColumn("payload", http_payload(F.when(F.col("record_type") == "response", F.col("block")))).drop("block")
    return whole.withColumn("digest", base32_sha1(F.col("payload")))
