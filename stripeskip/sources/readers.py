"""Tables from other formats, laid out in stripes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ..operators import layout

FORMATS = ("parquet", "orc", "csv", "json", "text")


def read(spark: SparkSession, path: str, kind: str, schema: T.StructType | str | None = None, **options) -> DataFrame:
    """A table with a stated schema; only self-describing formats do without."""
    if kind not in FORMATS:
        raise ValueError(f"no format {kind}")
    if schema is None and kind in ("csv", "json"):
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema is not None and kind != "text" else reader).load(path)


def striped(spark: SparkSession, path: str, kind: str, out: str, schema: T.StructType | str | None = None, stripe_rows: int = layout.STRIPE_ROWS, segment_rows: int = 1 << 20, **options) -> DataFrame:
    """Written as striped Parquet under ``out`` and read back. Parquet needs no copy where its row order may stay: see ``layout.with_stripes``."""
    return layout.write_striped(read(spark, path, kind, schema, **options), out, stripe_rows, segment_rows)


def write_with_bloom(df: DataFrame, path: str, columns: list[str], distinct: int = 1_000_000) -> None:
    """Parquet with the format's own Bloom filters, by row group: what Spark offers without an index of stripes."""
    writer = df.write
    for c in columns:
        writer = writer.option(f"parquet.bloom.filter.enabled#{c}", "true").option(f"parquet.bloom.filter.expected.ndv#{c}", distinct)
    writer.parquet(path)
