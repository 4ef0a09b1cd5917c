"""As-of lookups: the version of something that held at a row's time, such as the index that a query at that time would have used."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(rows: DataFrame, versions: DataFrame, time: str, by: list[str], value: str) -> DataFrame:
    """``rows`` with ``value`` of the latest version whose ``time`` isn't later, for equal ``by``; null where there is none.

    One shuffle on ``by`` of both sides laid into one table; versions come before rows of the same time. A key with very many rows is one sorted run,
    which spills but isn't split: put a coarse time into ``by`` if a key holds a large share of the rows.
    """
    columns = rows.columns
    left = rows.select("*", F.lit(None).cast(versions.schema[value].dataType).alias("_value"), F.lit(1).alias("_order"))
    right = versions.select(*by, time, F.col(value).alias("_value"), F.lit(0).alias("_order"))
    both = left.unionByName(right, allowMissingColumns=True)
    window = Window.partitionBy(*by).orderBy(time, "_order").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_value", ignorenulls=True).over(window)).where("_order = 1").select(*columns, value)
