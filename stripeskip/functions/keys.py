"""Canonical keys and their hashes.

A key is compared by its canonical text, one for each value of a type family, so that an INT probe meets a BIGINT column and -0.0 meets 0.0.
Three 64-bit hashes of it, with seeds of their own, give the fingerprint and the two buckets.
"""

from __future__ import annotations

import hashlib
import struct

import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import layout

#: Hash families: Spark's 64-bit hash, a portable one of 60 bits that other engines can compute, and one of 6 bits that collides, for tests.
FAMILIES = ("xx64", "md5_60", "tiny_6")
BITS = {"xx64": 64, "md5_60": 60, "tiny_6": 6}


def canonical(col: Column, kind: T.DataType) -> Column:
    """Text of a value of type ``kind``; null stays null, as it equals nothing.

    Integers of any width: the number. Floats: the shortest text of the double, with one zero and one NaN. Decimals: at the column's scale. Booleans: 0 or 1. Dates: days,
    timestamps: microseconds since the epoch. Day-time intervals: microseconds, year-month intervals: months. Strings and binaries: their bytes.
    Arrays, maps and structs have no key of their own: explode or extract first.
    """
    if isinstance(kind, T.IntegralType):
        return col.cast("bigint").cast("string")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        d = col.cast("double")
        return F.when(F.isnan(d), F.lit("NaN")).when(d == 0, F.lit("0.0")).otherwise(d.cast("string"))
    if isinstance(kind, T.DecimalType):
        return col.cast(kind).cast("string")
    if isinstance(kind, T.BooleanType):
        return col.cast("int").cast("string")
    if isinstance(kind, T.DateType):
        return F.unix_date(col).cast("string")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(col).cast("string")
    if isinstance(kind, T.TimestampNTZType):
        return F.unix_micros(F.to_utc_timestamp(col.cast("timestamp"), "UTC")).cast("string")
    if isinstance(kind, T.DayTimeIntervalType):
        return F.unix_micros(F.timestamp_seconds(F.lit(0)) + col).cast("string")
    if isinstance(kind, T.YearMonthIntervalType):
        return F.months_between(F.date_add(F.lit("2000-01-01").cast("date"), 0) + col, F.lit("2000-01-01").cast("date")).cast("bigint").cast("string")
    if isinstance(kind, T.StringType):
        return col
    if isinstance(kind, T.BinaryType):
        return F.base64(col)
    raise TypeError(f"{kind.simpleString()} has no key; explode or extract a scalar first")


def hash_of(key: Column, seed: int | Column, use: int, family: str = "xx64") -> Column:
    """64-bit hash of a canonical key; ``use`` keeps the fingerprint (0) and the two buckets (1, 2) apart."""
    seed = seed if isinstance(seed, Column) else F.lit(seed)
    if family == "xx64":
        return F.xxhash64(F.lit(use), seed.cast("bigint"), key)
    wide = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(use), seed.cast("string"), key).cast("binary")), 1, 15), 16, 10).cast("bigint")
    if family == "md5_60":
        return wide
    if family == "tiny_6":
        return F.pmod(wide, F.lit(64))
    raise ValueError(f"no hash family {family}")


def hash_text(key: str, seed: int, use: int, family: str = "xx64") -> int:
    """The same in Python, as a signed number; for the few keys that have to be hashed anew where they are."""
    if family == "xx64":
        h = 42
        for part in (struct.pack("<i", use), struct.pack("<q", seed), key.encode()):
            h = xxhash.xxh64_intdigest(part, h)
        return h - (1 << 64) if h >> 63 else h
    wide = int(hashlib.md5(f"{use}:{seed}:{key}".encode()).hexdigest()[:15], 16)
    return wide % 64 if family == "tiny_6" else wide


def hashes(df: DataFrame, key: str = "key_repr", seed: int | Column = 0, family: str = "xx64") -> DataFrame:
    """``df`` with h_fp, h_1 and h_2."""
    return df.withColumns({name: hash_of(F.col(key), seed, use, family) for use, name in enumerate(("h_fp", "h_1", "h_2"))})


def hashed_sets(df: DataFrame, keys: str = "keys", seed: int = 0) -> DataFrame:
    """``df`` with h_fp, h_1 and h_2, arrays of the hashes of an array of canonical keys."""

    def by(use: int):
        return lambda x: hash_of(x, seed, use)

    return df.withColumns({name: F.transform(keys, by(use)) for use, name in enumerate(("h_fp", "h_1", "h_2"))})


#: Use of the hash that deals keys out to the parts of an index; always of the first family with seed 0, so that it is known before an index is.
PART_USE = 3


def part_of(key: Column, parts: Column) -> Column:
    """The part of its segment's index that a key belongs to."""
    return F.pmod(hash_of(key, 0, PART_USE), parts.cast("bigint")).cast("int")


def bucket(h: Column, buckets: Column) -> Column:
    return F.pmod(h, buckets.cast("bigint")).cast("int")


def low_bits(h: Column, bits: Column) -> Column:
    """The ``bits`` lowest bits of a hash, 0 to 64 of them."""
    mask = F.when(bits >= 64, F.lit(-1).cast("bigint")).otherwise(F.call_function("shiftleft", F.lit(1).cast("bigint"), bits.cast("int")) - 1)
    return h.bitwiseAND(mask)


def dictionary_encode(df: DataFrame, column: str, as_name: str) -> DataFrame:
    """``df`` with dense codes from 0 in the order of the values, as ``as_name``; null stays null.

    Distinct values are sorted by ranges and numbered within them; a range's first code is the sum of the sizes of those before it. No task sees all values.
    """
    values = df.select(F.col(column).alias("_v")).where("_v is not null").distinct().repartitionByRange("_v").sortWithinPartitions("_v")
    # written first: numbering, counting and joining have to see the same ranges
    placed = layout.saved(values.select("_v", F.spark_partition_id().alias("_part"), F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("_at")), "dictionary")
    sizes = {r["_part"]: r["n"] for r in placed.groupBy("_part").agg(F.count("*").alias("n")).collect()}  # one row for each range
    before, total = [], 0
    for part in sorted(sizes):
        before.append((part, total))
        total += sizes[part]
    offsets = df.sparkSession.createDataFrame(before or [(0, 0)], "_part int, _before long")
    codes = placed.join(F.broadcast(offsets), "_part").select("_v", (F.col("_before") + F.col("_at")).alias(as_name))
    return df.join(codes, df[column] == codes["_v"], "left").drop("_v")
