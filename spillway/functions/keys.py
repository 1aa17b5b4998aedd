"""Sort keys, prefixes, buckets and destinations, as column expressions.

A key is 80 bits, kept as 20 lower-case hex digits whose string order is the
bits' order. ``p56`` is its top 56 bits as a non-negative BIGINT. With P = 2**p
destinations and B = 2**b buckets the top p bits name the destination, the next
b the bucket, and the 32 after those are the partial key that kernels sort by.
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

CACHE_BYTES, ENTRY_BYTES = 512 * 1024, 8


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def uniform_key(*columns: Column | str) -> Column:
    """A uniform 80-bit key from a row's identifying columns."""
    return F.substring(F.md5(F.concat_ws("-", *(col(c).cast("string") for c in columns))), 1, 20)


def hex_number(digits: Column) -> Column:
    return F.conv(digits, 16, 10).cast("bigint")


def p56(key: Column | str) -> Column:
    return hex_number(F.substring(col(key), 1, 14))


def key_prefix(prefix: Column | str, skip_bits: int = 0, width: int = 32) -> Column:
    """``width`` bits of a 56-bit prefix after the first ``skip_bits``."""
    if skip_bits + width > 56:
        raise ValueError("a 56-bit prefix has no such bits")
    return F.shiftright(col(prefix), 56 - skip_bits - width).bitwiseAND((1 << width) - 1)


def bit_bucket(prefix: Column | str, b: int, skip_bits: int = 0) -> Column:
    return F.shiftright(col(prefix), 56 - skip_bits - b).bitwiseAND((1 << b) - 1).cast("int") if b else F.lit(0)


def bit_destination(prefix: Column | str, p_count: int) -> Column:
    """The destination that owns a prefix: its top bits, or for other counts an exact integer scaling."""
    if p_count & (p_count - 1) == 0:
        bits = p_count.bit_length() - 1
        return F.shiftright(col(prefix), 56 - bits).cast("int") if bits else F.lit(0)
    # floor(prefix * P / 2**56) with the product split at 28 bits, so nothing overflows for P below 2**34
    high, low = F.shiftright(col(prefix), 28), col(prefix).bitwiseAND((1 << 28) - 1)
    return F.shiftright(high * p_count + F.shiftright(low * p_count, 28), 28).cast("int")


def two_level_address(prefix: Column | str, p_count: int, b: int) -> tuple[Column, Column, Column]:
    """(destination, bucket, 32-bit partial key) of a prefix; ``p_count`` is a power of two."""
    p = p_count.bit_length() - 1
    return bit_destination(prefix, p_count), bit_bucket(prefix, b, p), key_prefix(prefix, p + b)


def choose_bucket_bits(n: int, cache: int = CACHE_BYTES, entry: int = ENTRY_BYTES, copies: int = 1, max_buckets: int | None = None) -> int:
    """Bits so that a bucket's ``copies`` arrays of entries fit the cache: 64K keys each for one copy, 32K for two."""
    need = n * entry * copies / cache
    bits = max(0, math.ceil(math.log2(need))) if need > 0 else 0
    return bits if max_buckets is None else min(bits, int(math.log2(max_buckets)))


def from_long(c: Column | str, low: int = 0) -> Column:
    """Order-preserving non-negative prefix of integers at or above ``low``."""
    return col(c) - F.lit(low).cast("bigint")


def from_timestamp(c: Column | str) -> Column:
    """Microseconds, moved up so that all of Spark's timestamps after year 1 are positive."""
    return F.unix_micros(col(c).cast("timestamp")) + F.lit(62_135_596_800_000_000)


def from_string(c: Column | str) -> Column:
    """The first 7 bytes of the UTF-8 form as a BIGINT; ties need the whole string."""
    return hex_number(F.rpad(F.hex(F.substring(F.encode(col(c), "utf-8"), 1, 7)), 14, "0"))


@F.arrow_udf(T.LongType())
def from_double(v: pa.Array) -> pa.Array:
    """An order-preserving signed BIGINT of a double: -0.0 equals 0.0, NaN is greatest, nulls stay null."""
    import numpy as np

    x = v.fill_null(0.0).to_numpy(zero_copy_only=False)
    bits = np.where(np.isnan(x), np.float64("nan"), x + 0.0).view(np.int64)
    bits = np.where(np.isnan(x), np.int64(0x7FF8000000000000), bits)
    return pa.array(np.where(bits < 0, np.int64(-(2**63)) - bits, bits), mask=v.is_null().to_numpy(zero_copy_only=False))


def packed_record(key: Column | str, *payload: Column | str) -> Column:
    """A 100-byte record: 10 key bytes and 90 of payload (ASCII columns, cut or padded)."""
    return F.concat(F.unhex(col(key)), F.encode(F.rpad(F.concat_ws("~", *(col(c).cast("string") for c in payload)), 90, " "), "utf-8"))
