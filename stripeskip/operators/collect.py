"""Distinct keys of columns with the stripes that hold them: what indexes are built from, and the exact answer to every lookup."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.keys import canonical


def key_occurrences(striped: DataFrame, columns: list[str]) -> DataFrame:
    """(segment_id, column_name, key_repr, stripe_id), once each. Nulls have key_repr null. Several columns are unpivoted, so the table is read once."""
    kinds = {c: striped.schema[c].dataType for c in columns}
    pairs = F.array(*[F.struct(F.lit(c).alias("column_name"), canonical(F.col(c), kinds[c]).cast("string").alias("key_repr")) for c in columns])
    rows = striped.select("segment_id", "stripe_id", F.explode(pairs).alias("p")) if len(columns) > 1 else striped.select("segment_id", "stripe_id", F.struct(F.lit(columns[0]).alias("column_name"), canonical(F.col(columns[0]), kinds[columns[0]]).cast("string").alias("key_repr")).alias("p"))
    # distinct is summed up before the shuffle: a frequent key goes out once for each task and stripe
    return rows.select("segment_id", "p.column_name", "p.key_repr", "stripe_id").distinct()


def key_stripes(striped: DataFrame, columns: list[str]) -> DataFrame:
    """(segment_id, column_name, key_repr, stripes): the sorted stripes of each key. Nulls are left out."""
    found = key_occurrences(striped, columns).where("key_repr is not null")
    return found.groupBy("segment_id", "column_name", "key_repr").agg(F.sort_array(F.collect_list("stripe_id")).alias("stripes"))


def stripe_keys(striped: DataFrame, columns: list[str]) -> DataFrame:
    """(segment_id, stripe_id, column_name, keys): the distinct keys of each stripe, in any order. Nulls are left out, and so are stripes that have nothing else.

    A stripe's rows are mostly read by one task, so its values are shuffled as one row. What comes out is dealt out by segment and stripe.
    """
    kinds = {c: striped.schema[c].dataType for c in columns}

    def keys(i: int, c: str) -> Column:
        found = F.transform(F.array_distinct(f"_values_{i}"), lambda x: canonical(x, kinds[c]).cast("string"))
        return found if isinstance(kinds[c], (T.IntegralType, T.DateType, T.TimestampType, T.StringType)) else F.array_distinct(found)

    # a constant segment would be taken out of the grouping, and how the rows are dealt out would not be known any more
    segment = (F.col("segment_id") + F.col("stripe_id") * 0).alias("segment_id")
    values = striped.groupBy(segment, "stripe_id").agg(*[F.collect_list(c).alias(f"_values_{i}") for i, c in enumerate(columns)])
    each = [F.struct(F.lit(c).alias("column_name"), keys(i, c).alias("keys")) for i, c in enumerate(columns)]
    return values.select("segment_id", "stripe_id", F.explode(F.array(*each)).alias("p")).select("segment_id", "stripe_id", "p.column_name", "p.keys").where(F.size("keys") > 0)


def null_stripes(striped: DataFrame, columns: list[str]) -> DataFrame:
    """(segment_id, column_name, stripes) of the nulls."""
    found = key_occurrences(striped, columns).where("key_repr is null")
    return found.groupBy("segment_id", "column_name").agg(F.sort_array(F.collect_list("stripe_id")).alias("stripes"))


def segment_sizes(striped: DataFrame) -> DataFrame:
    """(segment_id, num_rows, num_stripes)."""
    return striped.groupBy("segment_id").agg(F.count("*").alias("num_rows"), (F.max("stripe_id") + 1).alias("num_stripes"))


def elements(df: DataFrame, column: str, as_name: str) -> DataFrame:
    """One row for each distinct element of an array column, so that elements can be indexed."""
    return df.withColumn(as_name, F.explode(F.array_distinct(F.col(column))))
