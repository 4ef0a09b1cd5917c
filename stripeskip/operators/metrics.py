"""Cost and accuracy measures."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def scan_rate(hits: Column, truly: Column, stripes: Column) -> Column:
    """False positive stripes by stripes that lack the key; 0 if all hold it. Counts of stripes."""
    return F.when(stripes == truly, F.lit(0.0)).otherwise((hits - truly) / (stripes - truly))


def compared(probes: DataFrame, result: DataFrame, truth: DataFrame, sizes: DataFrame) -> DataFrame:
    """(probe_id, segment_id, extra columns of probes, hits, truly, num_stripes, scan_rate, false_negatives) for each probe and segment.

    ``result``: (probe_id, segment_id, stripes); ``truth``: (segment_id, key_repr, stripes), and column_name if the probes have one; ``sizes``: (segment_id, num_stripes), a row for each segment.
    """
    none = F.array().cast("array<int>")
    # every probe against every segment: the measure is defined for each; both are small sets of an experiment
    every = probes.crossJoin(sizes.select("segment_id", "num_stripes"))
    got = result.select("probe_id", "segment_id", F.col("stripes").alias("_got"))
    named = [c for c in ("column_name",) if c in probes.columns]
    want = truth.select("segment_id", "key_repr", *named, F.col("stripes").alias("_want"))
    both = every.join(got, ["probe_id", "segment_id"], "left").join(want, ["segment_id", "key_repr", *named], "left").withColumns({"_got": F.coalesce("_got", none), "_want": F.coalesce("_want", none)})
    both = both.withColumns({"hits": F.size("_got"), "truly": F.size("_want"), "false_negatives": F.size(F.array_except("_want", "_got"))})
    return both.withColumn("scan_rate", scan_rate(F.col("hits"), F.col("truly"), F.col("num_stripes"))).drop("_got", "_want")


def workload_scan_rate(compared_: DataFrame, *by: str) -> DataFrame:
    return compared_.groupBy(*by).agg(F.avg("scan_rate").alias("scan_rate"), F.sum("false_negatives").alias("false_negatives"), F.count("*").alias("lookups"))


def local_scan_rate(bits: Column, density: Column) -> Column:
    return F.pow(F.lit(2.0), -bits) * density


def expected_scan_rate(bits: float, densities: list[float], table_density: float, aggregate: str = "sum") -> float:
    total = sum(2.0**-bits * d for d in densities)
    return (total / len(densities) if aggregate == "mean" else total) * table_density * 2


def bitmap_density(stripes: Column, num_stripes: Column) -> Column:
    return F.size(stripes) / num_stripes


def redundancy(key_stripes: DataFrame) -> DataFrame:
    """For each segment and column: keys, entries that per-stripe filters hold, and stripes of a key on average."""
    return key_stripes.groupBy("segment_id", "column_name").agg(F.count("*").alias("num_keys"), F.sum(F.size("stripes")).alias("stripe_entries"), F.avg(F.size("stripes")).alias("stripes_per_key"))


def column_profile(df: DataFrame, columns: list[str]) -> DataFrame:
    """(column_name, num_rows, cardinality, unique_ratio), exact."""
    total = df.agg(F.count("*").alias("n"), *[F.count_distinct(c).alias(f"k_{i}") for i, c in enumerate(columns)])
    rows = F.explode(F.array(*[F.struct(F.lit(c).alias("column_name"), F.col("n").alias("num_rows"), F.col(f"k_{i}").alias("cardinality"), F.when(F.col("n") > 0, F.col(f"k_{i}") / F.col("n")).alias("unique_ratio")) for i, c in enumerate(columns)])).alias("r")
    return total.select(rows).select("r.*")


def stripe_counts(rows: int, stripe_rows: int) -> tuple[int, int]:
    """(all stripes, full stripes)."""
    return math.ceil(rows / stripe_rows), rows // stripe_rows


def size_model(num_keys: Column, stripe_entries: Column, num_stripes: Column, bits: int = 10) -> tuple[Column, Column]:
    """Bits of per-stripe filters and of one index with plain bitmaps, at ``bits`` for a key."""
    return stripe_entries * bits, num_keys * bits + num_keys * num_stripes


def total_size(catalog: DataFrame) -> DataFrame:
    return catalog.groupBy("collisions", "target_scan_rate").agg((F.sum("size_bits.total") / 8).alias("bytes"), F.sum("zstd_bytes").alias("zstd_bytes"))


def size_breakdown(catalog: DataFrame) -> DataFrame:
    """(column_name, part, bits) summed over segments."""
    parts = ("blocks", "block_bitmaps", "ranks", "bitmap", "skips", "overflow")
    rows = F.explode(F.array(*[F.struct(F.lit(p).alias("part"), F.col(f"size_bits.{p}").alias("bits")) for p in parts])).alias("p")
    return catalog.select("column_name", rows).groupBy("column_name", "p.part").agg(F.sum("p.bits").alias("bits"))


def build_profile(catalog: DataFrame, collect_ns: int = 0) -> DataFrame:
    """(column_name, step, share) of the build's time: collecting keys and stripes, which took ``collect_ns`` over all columns, and the steps of the group functions.

    Steps of parallel groups are added up, so the collection has to be measured in as many threads as its time is multiplied by.
    """
    steps = ("assign_ns", "bits_ns", "pack_ns", "bitmap_ns", "zstd_ns")
    columns = max(1, catalog.select("column_name").distinct().count())
    parts = [F.struct(F.lit(s).alias("step"), F.col(f"profile.{s}").cast("double").alias("ns")) for s in steps]
    each = catalog.select("column_name", F.explode(F.array(*parts)).alias("p")).groupBy("column_name", "p.step").agg(F.sum("p.ns").alias("ns"))
    if collect_ns:
        each = each.unionAll(catalog.select("column_name").distinct().select("column_name", F.lit("collect_ns"), F.lit(collect_ns / columns)))
    total = each.groupBy("column_name").agg(F.sum("ns").alias("all_ns"))
    return each.join(total, "column_name").select("column_name", "step", (F.col("ns") / F.col("all_ns")).alias("share"))


def scan_rows(df: DataFrame) -> int:
    """Rows that the file scans of a finished query have read; row groups that were skipped don't count. Run the query on this very frame first."""
    rows = 0

    def walk(node) -> None:
        nonlocal rows
        name = node.nodeName()
        if name == "AdaptiveSparkPlan":
            return walk(node.executedPlan())
        if name in ("ShuffleQueryStage", "BroadcastQueryStage", "ResultQueryStage"):
            return walk(node.plan())
        if name.startswith(("Scan", "BatchScan")):
            rows += node.metrics().apply("numOutputRows").value()
        kids = node.children()
        for i in range(kids.size()):
            walk(kids.apply(i))

    walk(df._jdf.queryExecution().executedPlan())
    return rows


def pareto(points: DataFrame, x: str = "size_bits", y: str = "scan_rate") -> DataFrame:
    """The points that no other beats in one measure without losing in the other. ``points`` are the few configurations of an experiment."""
    a, b = points.alias("a"), points.alias("b")
    beaten = (F.col(f"b.{x}") <= F.col(f"a.{x}")) & (F.col(f"b.{y}") <= F.col(f"a.{y}")) & ((F.col(f"b.{x}") < F.col(f"a.{x}")) | (F.col(f"b.{y}") < F.col(f"a.{y}")))
    return a.join(b, beaten, "left_anti")


def column_bytes(paths: list[str]) -> dict[str, int]:
    """Compressed bytes of each column of Parquet files that the driver can open."""
    import pyarrow.parquet as pq

    out: dict[str, int] = {}
    for p in paths:
        meta = pq.ParquetFile(p.removeprefix("file://").removeprefix("file:")).metadata
        for g in range(meta.num_row_groups):
            for i in range(meta.num_columns):
                col = meta.row_group(g).column(i)
                out[col.path_in_schema] = out.get(col.path_in_schema, 0) + col.total_compressed_size
    return out
