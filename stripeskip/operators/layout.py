"""Segments and stripes.

A segment is a file, or a fixed range of rows of one; a stripe is a run of at most ``stripe_rows`` rows of a segment, read whole or not at all. Written by
``write_striped``, a stripe is one row group of a Parquet file.
"""

from __future__ import annotations

import os
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass
from functools import reduce

import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

STRIPE_ROWS = 8192
_LOW33 = (1 << 33) - 1
#: Mark on segment_id: how a segment follows from the names of a table's files, by a pattern for their paths or as the hash of the file's name.
SEGMENT_OF, BY_NAME = "stripeskip.segment_of", "file_name"


@dataclass(frozen=True)
class AsIs:
    """Rows in the order of the files."""


@dataclass(frozen=True)
class Shuffled:
    """Rows in a random order that follows from the seed and their content."""

    seed: int = 0


@dataclass(frozen=True)
class SortedBy:
    columns: tuple[str, ...]


def file_rows(df: DataFrame) -> DataFrame:
    """``df``, which reads files, with _file and _row: the file and the row's number in it."""
    return df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))


def with_stripes(df: DataFrame, stripe_rows: int = STRIPE_ROWS, segment_rows: int | None = None, row: str | None = None) -> DataFrame:
    """``df`` with segment_id and stripe_id, without a shuffle.

    ``df`` reads files, or has the row's number in column ``row``. Segments are the files, or with ``segment_rows`` ranges of so many rows of them.
    The last stripe of a segment may be short; no row is left out.
    """
    if row is not None:
        segment = F.floor(F.col(row) / segment_rows).cast("bigint") if segment_rows else F.lit(0).cast("bigint")
        within = F.col(row) - segment * (segment_rows or 0)
        return df.withColumns({"segment_id": segment, "stripe_id": F.floor(within / stripe_rows).cast("int")})
    placed = file_rows(df)
    part = F.floor(F.col("_row") / segment_rows) if segment_rows else F.lit(0)
    # a file's id is a hash of its path, so that no task has to see all paths; ranges of a file follow each other
    segment = F.when(F.lit(single_file(df)), part).otherwise(F.xxhash64("_file", part)).cast("bigint")
    within = F.col("_row") - part * (segment_rows or 0)
    return placed.withColumns({"segment_id": segment, "stripe_id": F.floor(within / stripe_rows).cast("int")}).drop("_file", "_row")


def single_file(df: DataFrame) -> bool:
    return len(df.inputFiles()) <= 1


def ranked(df: DataFrame, columns: list, name: str = "_row", then: Callable[[DataFrame], DataFrame] | None = None, slices: int = 1) -> DataFrame:
    """``df`` in the order of ``columns`` with the row's rank from 0, computed by ranges: no task sorts all rows.

    Ranges are sorted; a row's rank is its place in its range and the rows of the ranges before. Ties are ranked in any order. ``then``: what is done to the rows once they are dealt out to
    ranges and before they are sorted and counted, where they are, such as joins with broadcast tables; so its columns aren't shuffled. It keeps ``columns``.
    ``slices``: about so many shares of the rows, cut by values of the first column, a number, date or time, are shuffled one after the other, and a share's shuffle files go before the next one's.
    """
    spark, path, first = df.sparkSession, scratch(df.sparkSession, "ranked"), F.col(columns[0]) if isinstance(columns[0], str) else columns[0]
    cuts = [F.lit(x) for x in sorted(set(df.agg(F.percentile_approx(first, [i / slices for i in range(1, slices)])).first()[0] or ()))] if slices > 1 else []
    # nulls come first, as they are sorted
    shares = [F.coalesce(lo < first, F.lit(False)) & (first <= hi) for lo, hi in zip(cuts, cuts[1:])]
    shares = [F.coalesce(first <= cuts[0], F.lit(True)), *shares, first > cuts[-1]] if cuts else [F.lit(True)]
    for i, share in enumerate(shares):
        placed = df.where(share).repartitionByRange(*columns)
        placed = (placed if then is None else then(placed)).sortWithinPartitions(*columns)
        placed = placed.select("*", (F.spark_partition_id() + (i << 20)).alias("_part"), F.monotonically_increasing_id().bitwiseAND(F.lit(_LOW33)).alias("_at"))
        with shuffles_dropped(spark):
            placed.write.mode("append").option("compression", "zstd").parquet(path)  # so that counting and reading see the same ranges
    placed = spark.read.parquet(path)
    sizes = {r["_part"]: r["n"] for r in placed.groupBy("_part").agg(F.count("*").alias("n")).collect()}  # one row for each range
    before, total = {}, 0
    for p in sorted(sizes):
        before[p], total = total, total + sizes[p]
    if not before:
        return placed.drop("_part", "_at").withColumn(name, F.lit(0).cast("bigint"))
    offset = F.create_map(*[F.lit(x) for p, b in before.items() for x in (p, b)])
    return placed.withColumn(name, (F.col("_at") + offset[F.col("_part")]).cast("bigint")).drop("_part", "_at")


def in_order(df: DataFrame, order: AsIs | Shuffled | SortedBy, stripe_rows: int = STRIPE_ROWS, segment_rows: int | None = None) -> DataFrame:
    """``with_stripes`` after bringing the rows into an order."""
    if isinstance(order, AsIs):
        return with_stripes(df, stripe_rows, segment_rows)
    if isinstance(order, Shuffled):
        placed = file_rows(df)
        by = [F.md5(F.concat_ws(":", F.lit(order.seed), F.col("_row").cast("string")).cast("binary")), F.col("_file"), F.col("_row")]
        return with_stripes(ranked(placed, by, "_rank").drop("_file", "_row"), stripe_rows, segment_rows, "_rank").drop("_rank")
    return with_stripes(ranked(df, [F.col(c) for c in order.columns], "_rank"), stripe_rows, segment_rows, "_rank").drop("_rank")


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the folder that driver and executors share: the one that the session names, or else the warehouse, which all of them reach, too."""
    base = spark.conf.get("spark.checkpoint.dir", None) or f"{spark.conf.get('spark.sql.warehouse.dir')}/scratch"
    return f"{base}/tables/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


@contextmanager
def shuffles_dropped(spark: SparkSession) -> Iterator[None]:
    """What is written within is in the shared folder then, so its shuffles' files go when a write ends, not when the driver happens to collect its garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def saved(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to the shared folder and read back, so that it is computed once, however often it is used, and outlives lost executors.

    Rows with binaries, of indexes and filters, may take megabytes each; few of them make a row group, which is held whole when it is written and when it is read.
    """
    path = scratch(df.sparkSession, name)
    large = "global_bitmap" in df.columns
    (df.write.option("parquet.block.row.count.limit", 8) if large else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@contextmanager
def passing(shares: list[DataFrame], name: str) -> Iterator[DataFrame]:
    """The rows of ``shares`` together, ``saved`` for what is large and read within only: the shuffles' files of each share go once it is written, and its own files at the end."""
    df, spark = shares[0], shares[0].sparkSession
    path = scratch(spark, name)
    with shuffles_dropped(spark):
        for share in shares:
            share.write.mode("append").option("compression", "zstd").parquet(path)
    try:
        yield spark.read.schema(df.schema).parquet(path)
    finally:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def write_striped(df: DataFrame, path: str, stripe_rows: int = STRIPE_ROWS, segment_rows: int = 1 << 20, compression: str = "zstd") -> DataFrame:
    """Writes ``df``, in the order that its partitions have it, so that each stripe is a row group, and returns the table read back.

    Files hold ``segment_rows`` rows at most, a multiple of ``stripe_rows``. The row's place in its task gives stripe_id; no exchange may come in between, and none does.
    """
    if segment_rows % stripe_rows:
        raise ValueError("segment_rows has to be a multiple of stripe_rows")
    place = F.monotonically_increasing_id().bitwiseAND(F.lit(_LOW33))
    stripe = F.floor((place % segment_rows) / stripe_rows).cast("int")
    df.drop("stripe_id", "segment_id").withColumn("stripe_id", stripe).write.option("maxRecordsPerFile", segment_rows).option("parquet.block.row.count.limit", stripe_rows).option("parquet.page.row.count.limit", min(stripe_rows, 20_000)).option("compression", compression).parquet(path)
    return read_striped(df.sparkSession, path)


def write_in_order(df: DataFrame, columns: list, path: str, stripe_rows: int = STRIPE_ROWS, segment_rows: int = 1 << 20) -> None:
    """Writes ``df`` in the order of ``columns`` as ``write_striped`` does, each file a segment of ``segment_rows`` rows but the last; ``part`` is the segment's number."""
    rows = ranked(df, columns, "_rank").withColumn("part", F.floor(F.col("_rank") / segment_rows).cast("bigint"))
    # whole segments fall to a task, one after the other, so a row's place in its task gives its place in its segment
    write_striped(rows.repartitionByRange("part").sortWithinPartitions("_rank").drop("_rank"), path, stripe_rows, segment_rows)


def read_in_order(spark: SparkSession, path: str, stripes: list[int], stripe_rows: int = STRIPE_ROWS, segment_rows: int = 1 << 20) -> DataFrame:
    """The rows of some stripes of a table of ``write_in_order``, counted over all its segments; the scan skips the other row groups. ``stripe_id`` counts so, too."""
    each = segment_rows // stripe_rows
    pairs = [(F.col("part") == s // each) & (F.col("stripe_id") == s % each) for s in sorted(stripes)]
    hit = reduce(lambda a, b: a | b, pairs, F.lit(False))
    rows = spark.read.parquet(path).where(F.col("part").isin(sorted({s // each for s in stripes}))).where(F.col("stripe_id").isin(sorted({s % each for s in stripes}))).where(hit)
    return rows.withColumn("stripe_id", F.col("part") * each + F.col("stripe_id"))


def read_striped(spark: SparkSession, path: str) -> DataFrame:
    """A table of ``write_striped`` with segment_id, a hash of the file's name; a filter on it prunes files."""
    return spark.read.parquet(path).select("*", F.xxhash64(F.col("_metadata.file_name")).alias("segment_id", metadata={SEGMENT_OF: BY_NAME}))


def segment_of_name(path: str) -> int:
    """The segment of a file of ``write_striped``."""
    h = xxhash.xxh64_intdigest(os.path.basename(path).encode(), 42)
    return h - (1 << 64) if h >> 63 else h


def read_stripes(spark: SparkSession, path: str, stripes: list[int]) -> DataFrame:
    """The rows of some stripes; the scan skips the other row groups."""
    return spark.read.parquet(path).where(F.col("stripe_id").isin(sorted(stripes)))


def stripe_table(striped: DataFrame) -> DataFrame:
    """(segment_id, stripe_id, num_rows)."""
    return striped.groupBy("segment_id", "stripe_id").agg(F.count("*").alias("num_rows"))
