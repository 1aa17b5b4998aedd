"""Exact document fingerprints: canonical text, wide xxhash, byte comparison inside equal buckets.

A canonical text is NFKC-normalised, case-folded, with runs of white space as
one space and none at the ends. Its fingerprint is the 128-bit xxhash in hex.
Canonical texts travel as zstandard frames made with fixed settings, which are
equal exactly if the texts are; within a bucket of equal hashes the least and
greatest frame are compared, and a bucket that holds different texts (a hash
collision) gets its texts told apart by a suffix from SHA-256.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spillway.llm.shared import bitmap_of, bounded_batches, free_names, in_bitmap, stored

FRAME_LEVEL = 3


def canonical(text: str) -> str:
    if not text.isascii():
        text = unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", text).casefold())
    return " ".join(text.casefold().split())


def digest(canon: bytes) -> str:
    return xxhash.xxh3_128_hexdigest(canon)


def hasher():
    """An Arrow UDF text (null: empty) -> digest and SHA-256 of the canonical text."""

    bounded_batches()

    @F.arrow_udf("struct<digest:string,sha:string>")
    def hashed(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for batch in batches:
            one, two = [], []
            for t in batch:
                canon = canonical(t.as_py() or "").encode()
                one.append(digest(canon))
                two.append(hashlib.sha256(canon).hexdigest())
            yield pa.StructArray.from_arrays([pa.array(one, pa.string()), pa.array(two, pa.string())], ["digest", "sha"])

    return hashed


def collided(texts: DataFrame) -> DataFrame:
    """The digests of ``texts`` (text) under which different canonical texts stand, byte for byte: ``clash``.

    Only texts whose digest repeats (by a bitmap of fixed size, which errs on
    the side of comparing) send their frames, and of those a map task sends
    the least and greatest per digest, so copies don't meet in one task.
    """
    digests = texts.select(hasher()(F.col("text"))["digest"].alias("digest"))
    repeated = digests.groupBy("digest").agg(F.count("*").alias("n")).where(F.col("n") > 1)
    bitmap = stored(bitmap_of(repeated, "digest"), "bitmap")
    rows = in_bitmap(texts.select("text", hasher()(F.col("text"))["digest"].alias("digest")), "digest", bitmap)
    frames = rows.select("digest", packer()(F.col("text"), F.lit(True)).alias("frame"))
    return frames.groupBy("digest").agg(F.min("frame").alias("a"), F.max("frame").alias("z")).where(F.col("a") != F.col("z")).select(F.col("digest").alias("clash"))


def all_clashes(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """The digests (``clash``) under which different canonical texts stand among ``texts`` and the edited texts of ``pairs``.

    Texts are compared byte for byte; edited texts, which stand nowhere, by SHA-256.
    """
    edited = pairs.select(F.col("edited_digest").alias("clash"), F.col("edited_sha").alias("sha"))
    both = pairs.select(F.col("digest").alias("clash"), "sha").unionByName(edited).groupBy("clash").agg(F.min("sha").alias("a"), F.max("sha").alias("z"))
    return both.where("a <> z").select("clash").unionByName(collided(texts)).distinct()


def packer():
    """An Arrow UDF (text, whether to make it canonical first) -> zstandard frame."""

    bounded_batches()

    @F.arrow_udf("binary")
    def pack(text: pa.Array, canon: pa.Array) -> pa.Array:
        code = zstandard.ZstdCompressor(level=FRAME_LEVEL).compress
        return pa.array([code((canonical(t.as_py() or "") if c.as_py() else t.as_py() or "").encode()) for t, c in zip(text, canon, strict=True)], pa.binary())

    return pack


def named(fp: Column, sha: Column, clash: Column) -> Column:
    return F.when(clash.isNotNull(), F.concat(fp, F.lit("-"), sha)).otherwise(fp)


def fingerprints(docs: DataFrame, *, text: str = "text") -> DataFrame:
    """``docs`` with a column ``fingerprint`` (one of that name is replaced); equal exactly for equal canonical texts.

    Null reads as empty. All other columns and rows stay, whatever their names.
    """
    h, clash = free_names(docs, "h", "clash")
    clashes = collided(docs.select(F.col(text).alias("text"))).withColumnRenamed("clash", clash)
    out = docs.drop("fingerprint").withColumn(h, hasher()(F.col(text)))
    out = out.join(clashes, F.col(h)["digest"] == F.col(clash), "left")
    return out.withColumn("fingerprint", named(F.col(h)["digest"], F.col(h)["sha"], F.col(clash))).drop(h, clash)


def copy_groups(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``fingerprint, first_id, n``: the groups of documents with equal canonical texts."""
    return fingerprints(docs.select(F.col(doc_id).alias("_id"), F.col(text).alias("_t")), text="_t").groupBy("fingerprint").agg(F.min("_id").alias("first_id"), F.count("*").alias("n"))


def range_cuts(ids: DataFrame, column: str, n: int) -> list:
    """At most ``n - 1`` ascending cut points that deal ``column`` into about equal ranges; a value with a large share stands several times."""
    cuts = ids.agg(F.percentile_approx(column, [i / n for i in range(1, n)], 10 * n).alias("q")).first()["q"] if n > 1 else None
    return sorted(cuts or [])


def range_of(key: np.ndarray, null: np.ndarray, h: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """Each row's range, ascending by key, then by hash where a key stands at several cuts: its rows are dealt into as many ranges. Nulls: 0."""
    low = np.searchsorted(cuts, key, "left")
    times = np.searchsorted(cuts, key, "right") - low
    part = ((h.astype(np.int64).view(np.uint64) ^ np.uint64(1 << 63)) >> np.uint64(32)) * times.astype(np.uint64) >> np.uint64(32)
    return np.where(null, 0, np.where(times > 0, low + 2 + part.astype(np.int64), low + 1))


def with_neighbour(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", partitions: int | None = None) -> DataFrame:
    """Each document compared with its edited text and with the next document in descending id order (after the last: the first).

    Texts are shuffled once, packed: documents are dealt into id ranges, the
    greatest of each range also goes to the next range up and the greatest of
    all to the first, so that each sorted range is read as a stream. The
    driver sees one cut and one greatest id per range.

    Columns: doc_id, n_chars, edited_sha256, digest, sha, edited_digest,
    edited_sha, same_edited, same_next (equality of canonical bytes). Null text
    is empty; null ids come first in the order; rows with equal ids follow
    each other by text hash.
    """
    spark = docs.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    cuts = np.array(range_cuts(rows.select("doc_id"), "doc_id", n), np.int64)
    hot = len(np.unique(cuts)) < len(cuts)
    by = F.xxhash64("text") if hot else F.lit(0).cast("bigint")  # only an id with a large share is dealt by its texts' hashes

    def ranges(key: pa.Array, h: pa.Array) -> np.ndarray:
        known, null = key.fill_null(0).to_numpy(zero_copy_only=False), key.is_null().to_numpy(zero_copy_only=False)
        return range_of(known, null, h.to_numpy(zero_copy_only=False), cuts)

    @F.arrow_udf("int")
    def in_range(key: pa.Array, h: pa.Array) -> pa.Array:
        return pa.array(ranges(key, h), pa.int32())

    greatest = F.max(F.struct("doc_id", "by")).alias("top")
    tops = {r["p"]: tuple(r["top"]) for r in rows.select("doc_id", by.alias("by")).select("doc_id", "by", in_range("doc_id", "by").alias("p")).groupBy("p").agg(greatest).collect()}
    filled = sorted(tops)
    after = {p: filled[(k + 1) % len(filled)] for k, p in enumerate(filled)}

    @F.arrow_udf("array<struct<p:int,carried:boolean>>")
    def deal(key: pa.Array, h: pa.Array) -> pa.Array:
        out = []
        for v, x, p in zip(key.to_pylist(), h.to_pylist(), ranges(key, h).tolist(), strict=True):
            out.append([{"p": p, "carried": False}, *([{"p": after[p], "carried": True}] if (v, x) == tops[p] else [])])
        return pa.array(out, pa.list_(pa.struct([("p", pa.int32()), ("carried", pa.bool_())])))

    placed = rows.select("doc_id", F.xxhash64("text").alias("h"), packer()(F.col("text"), F.lit(False)).alias("frame"), F.explode(deal("doc_id", by)).alias("to"))
    placed = placed.select("doc_id", "h", "frame", "to.p", "to.carried").repartitionById(len(cuts) + 2, "p")
    placed = placed.sortWithinPartitions("p", F.desc("carried"), F.asc_nulls_first("doc_id"), "h")

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "n_chars", "edited_sha256", "digest", "sha", "edited_digest", "edited_sha", "same_edited", "same_next"]
        schema = pa.schema(list(zip(names, [pa.int64(), pa.int64(), *[pa.string()] * 5, pa.bool_(), pa.bool_()], strict=True)))
        unpack = zstandard.ZstdDecompressor().decompress
        before = before_canon = None
        for batch in batches:
            rows = []
            for key, frame, carried in zip(batch.column("doc_id"), batch.column("frame"), batch.column("carried"), strict=True):
                t = unpack(frame.as_py()).decode()
                canon = canonical(t).encode()
                if not carried.as_py():
                    k = len(t) // 3
                    edited = t[: len(t) - k] + before[:k]
                    new = canonical(edited).encode()
                    rows.append((key.as_py(), len(t), hashlib.sha256(edited.encode()).hexdigest(), digest(canon), hashlib.sha256(canon).hexdigest(), digest(new), hashlib.sha256(new).hexdigest(), new == canon, canon == before_canon))
                before, before_canon = t, canon
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return placed.select("doc_id", "frame", "carried").mapInArrow(stream, "doc_id bigint, n_chars bigint, edited_sha256 string, digest string, sha string, edited_digest string, edited_sha string, same_edited boolean, same_next boolean")
