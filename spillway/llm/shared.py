"""What the training-data operators share: checkpoint folder, Arrow text access, word hashing."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spillway.sources.store import fresh as fresh_path
from spillway.sources.store import root as checkpoint_root

#: Bytes of text that a Python worker handles at once; a longer text is a slice of its own.
SLICE_BYTES = 1 << 19
#: Bits of a bitmap that stands for a set of values, 2 MB: its one broadcast has this bound whatever the input.
BITMAP_BITS = 1 << 24
#: Bits in a row that Spark's bitmap functions make.
BUCKET_BITS = 1 << 15
#: A key of so many rows is hot: its rows are dealt into so many parts where they are joined.
HOT_ROWS, SALTS = 2_000, 32


def cut(df: DataFrame) -> DataFrame:
    """``df`` computed once and stored in the shared checkpoint folder."""
    checkpoint_root(df.sparkSession)
    return df.checkpoint()


def plain(text: pa.Array) -> pa.Array:
    """A string array without nulls (null reads as empty)."""
    if isinstance(text, pa.ChunkedArray):
        text = text.combine_chunks()
    text = text.cast(pa.string()) if text.type != pa.string() else text
    return pc.fill_null(text, "") if text.null_count else text


def raw(text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a null-free string array, and the offset of each text (one more than texts)."""
    n = len(text)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = text.buffers()
    at = np.frombuffer(offsets, np.int32, n + 1, text.offset * 4).astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data[at[0] : at[-1]], at - at[0]


def in_slices(text: pa.Array, limit: int = SLICE_BYTES):
    """``text`` cut into runs of whole texts of about ``limit`` bytes, so that temporaries stay bounded."""
    at = raw(text)[1]
    begin = 0
    while begin < len(text):
        end = max(begin + 1, int(np.searchsorted(at, at[begin] + limit, "right")) - 1)
        yield text.slice(begin, end - begin)
        begin = end


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        x = (x ^ (x >> np.uint64(29))) * np.uint64(0xA0761D6478BD642F)
        return x ^ (x >> np.uint64(32))


class WordHasher:
    """Words of many texts at once, as 64-bit hashes of their bytes with A-Z lower-cased.

    A word is a maximal run of bytes for which ``is_word`` (256 booleans) holds.
    Prefix sums of a polynomial modulo 2**64 give each word's hash in constant time.
    """

    BASE = 0x9E3779B97F4A7C15

    def __init__(self, is_word: np.ndarray):
        self.is_word = is_word
        lower = np.arange(256, dtype=np.uint64)
        lower[65:91] += 32
        self.value = lower + np.uint64(1)
        self.up = self.down = np.ones(1, np.uint64)

    def _powers(self, n: int) -> None:
        if len(self.up) < n:
            with np.errstate(over="ignore"):
                for name, base in (("up", self.BASE), ("down", pow(self.BASE, -1, 1 << 64))):
                    p = np.full(n, base, np.uint64)
                    p[0] = 1
                    setattr(self, name, np.multiply.accumulate(p))

    def __call__(self, text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The hashes of all words in order, and the index of each text's first word (one more than texts)."""
        data, at = raw(text)
        n = len(data)
        self._powers(n + 1)
        word = self.is_word[data]
        first, last = word.copy(), word.copy()
        first[1:] &= ~word[:-1]
        last[:-1] &= ~word[1:]
        edge = at[1:-1]
        edge = edge[(edge > 0) & (edge < n)]
        first[edge] = word[edge]
        last[edge - 1] = word[edge - 1]
        start, end = np.flatnonzero(first), np.flatnonzero(last)
        with np.errstate(over="ignore"):
            total = np.cumsum(self.value[data] * self.up[:n])
            before = np.where(start > 0, total[start - 1], np.uint64(0)) if n else np.zeros(0, np.uint64)
            h = (total[end] - before) * self.down[start] + (end - start).astype(np.uint64)
        return mixed(h), np.searchsorted(start, at, "left")


def byte_class(*excluded: tuple[int, int]) -> np.ndarray:
    """Which bytes belong to words: all but the given closed ranges."""
    out = np.ones(256, bool)
    for a, b in excluded:
        out[a : b + 1] = False
    return out


#: Words are runs of anything but ASCII white space; or runs of letters, digits and non-ASCII.
SPACE_WORDS = byte_class((0x20, 0x20), (0x09, 0x0D))
ALNUM_WORDS = byte_class((0x00, 0x2F), (0x3A, 0x60), (0x7B, 0x7F))
ALNUM_WORDS[0x41:0x5B] = True  # A-Z count as the lower-case letters they become


#: Texts that reach a Python worker at once.
TEXT_ROWS = 1_000
BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def stored(df: DataFrame, what: str, batch_rows: int | None = None) -> DataFrame:
    """``df`` written as Parquet in the shared checkpoint folder and read back.

    ``batch_rows`` bounds the rows that reach Python workers at once while it
    is computed, for rows that are wide; the session's own value comes back after.

    The read plan knows its true size, so the planner broadcasts it in later
    joins exactly if it is below ``spark.sql.autoBroadcastJoinThreshold``.
    """
    spark = df.sparkSession
    path = fresh_path(spark, what)
    before = spark.conf.get(BATCH_ROWS)
    try:
        if batch_rows:
            spark.conf.set(BATCH_ROWS, str(batch_rows))
        df.write.parquet(path)
    finally:
        spark.conf.set(BATCH_ROWS, before)
    return spark.read.schema(df.schema).parquet(path)


def bounded_batches(spark: SparkSession | None = None, rows: int = TEXT_ROWS) -> None:
    """Lowers the session's Arrow batches to ``rows`` rows where they are larger.

    Lazy plans read this runtime setting when they are executed, so it stays;
    rows here are whole texts, and the default of 10,000 of them is tens of
    megabytes in the JVM and again in the worker.
    """
    spark = spark or SparkSession.active()
    if not 0 < int(spark.conf.get(BATCH_ROWS)) <= rows:
        spark.conf.set(BATCH_ROWS, str(rows))


def bitmap_of(df: DataFrame, column: str) -> DataFrame:
    """(bucket, bits): a bitmap of ``BITMAP_BITS`` in rows of 4 KB, with a bit for each value of ``column``."""
    bit = F.pmod(F.xxhash64(column), F.lit(BITMAP_BITS))
    return df.groupBy(F.bitmap_bucket_number(bit).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(bit)).alias("bits"))


def in_bitmap(df: DataFrame, column: str, bitmap: DataFrame) -> DataFrame:
    """The rows of ``df`` whose ``column`` may be in the bitmap: all that are, and few others while it is sparse.

    The bitmap has a fixed greatest size, which is what allows its broadcast.
    """
    bit = F.pmod(F.xxhash64(column), F.lit(BITMAP_BITS))
    place = F.bitmap_bit_position(bit)
    small = F.broadcast(bitmap.select(F.col("bucket").alias("_bucket"), F.col("bits").alias("_bits")))
    byte = F.conv(F.hex(F.substring("_bits", (F.floor(place / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    joined = df.withColumn("_place", place).join(small, F.bitmap_bucket_number(bit) == F.col("_bucket"))
    found = joined.where(F.call_function("shiftright", byte, (F.col("_place") % 8).cast("int")).bitwiseAND(1) == 1)
    return found.select(*df.columns)


def sieve(names: DataFrame, column: str) -> Column:
    """The bitmap of ``column`` as one constant of at most 2 MB: an array of its buckets, whatever the number of names."""
    held = F.map_from_entries(F.collect_list(F.struct("bucket", "bits")))
    buckets = F.sequence(F.lit(1), F.lit(BITMAP_BITS // BUCKET_BITS))
    return bitmap_of(names, column).agg(F.transform(buckets, lambda b: F.try_element_at(held, b.cast("bigint")))).scalar()


def passes(column: str, through: Column) -> Column:
    """Whether a value may be among the sieve's names: true for all that are."""
    bit = F.pmod(F.xxhash64(column), F.lit(BITMAP_BITS))
    place = F.bitmap_bit_position(bit)
    bits = F.get(through, (F.bitmap_bucket_number(bit) - 1).cast("int"))
    byte = F.conv(F.hex(F.substring(bits, (F.floor(place / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    return F.coalesce(F.call_function("shiftright", byte, (place % 8).cast("int")).bitwiseAND(1) == 1, F.lit(False))


def dealt_join(many: DataFrame, few: DataFrame, on: list[str], by: Column, hot: DataFrame, how: str = "inner") -> DataFrame:
    """``many.join(few, on, how)`` for an inner or left join, where some keys may hold a large share of ``many``.

    ``hot`` has the hot keys' values of the first column in ``on``. Their rows
    are dealt into ``SALTS`` parts by the hash ``by``, and the rows of ``few``
    under them are repeated for each part; with ``HOT_ROWS`` rows to a hot key
    those copies are a small share of ``many``. A bitmap of fixed size says
    which keys are hot, the same on both sides; a key taken for hot by mistake only costs copies.
    """
    is_hot = passes(on[0], sieve(hot.select(on[0]), on[0]))
    left = many.withColumn("_part", F.when(is_hot, F.pmod(by, F.lit(SALTS)).cast("int")).otherwise(F.lit(0)))
    right = few.withColumn("_part", F.explode(F.when(is_hot, F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))))
    return left.join(right, [*on, "_part"], how).drop("_part")


def free_names(df: DataFrame, *names: str) -> list[str]:
    """``names``, each made longer until ``df`` has no such column in either case."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out
