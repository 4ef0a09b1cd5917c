"""The index from SQL: a function that tells whether an index may hold a key, and a table function that gives candidate stripes."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.index import Packed
from .keys import PART_USE, hash_text


def _probe(rows: list[dict], keys: list[str | None]) -> list[list[int]]:
    """Stripes of each key, by the part of the index that it belongs to."""
    out: list[list[int]] = [[] for _ in keys]
    for row in rows:
        n, part = row.get("parts") or 1, row.get("part") or 0
        own = [i for i, k in enumerate(keys) if k is not None and (n == 1 or hash_text(k, 0, PART_USE) % n == part)]
        for i, s in zip(own, _probe_part(row, [keys[i] for i in own]), strict=True):
            out[i] = s
    return out


def _probe_part(row: dict, keys: list[str | None]) -> list[list[int]]:
    import numpy as np

    known = [k for k in keys if k is not None]
    h = [np.array([hash_text(k, row["seed"], use, row["family"]) for k in known], np.int64) for use in range(3)]
    found = iter(Packed(row).lookup(known, *h)) if known else iter(())
    return [next(found) if k is not None else [] for k in keys]


def register(spark: SparkSession, catalog: DataFrame, name: str = "fsi_catalog", max_rows: int = 10_000, max_bytes: int = 256 << 20) -> None:
    """Registers the view ``name`` and, for a catalogue of ``max_rows`` indexes and ``max_bytes`` bytes at most, which goes to the executors whole:

    fsi_stripes(segment_id, column_name, key) and fsi_may_contain(segment_id, column_name, key), keys being canonical texts; and the table function
    stripe_candidates(column_name, key) with rows (segment_id, stripe_id). Larger catalogues are looked up with ``index.lookup``.
    """
    catalog.createOrReplaceTempView(name)
    n, size = catalog.agg(F.count("*"), F.coalesce(F.sum("size_bits.total"), F.lit(0)) / 8).first()
    if n > max_rows or size > max_bytes:
        raise ValueError(f"{n} indexes of {size:.0f} bytes; {max_rows} and {max_bytes} are allowed")
    rows = catalog.toArrow().to_pylist()
    parts: dict[tuple, list[dict]] = {}
    for r in rows:
        parts.setdefault((r["segment_id"], r["column_name"]), []).append(r)
    sent = spark.sparkContext.broadcast(parts)

    def stripes(segment: pd.Series, column: pd.Series, key: pd.Series) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in range(len(key))]
        groups: dict[tuple, list[int]] = {}
        for i, at in enumerate(zip(segment.tolist(), column.tolist(), strict=True)):
            groups.setdefault(at, []).append(i)
        for at, own in groups.items():
            if at in sent.value:
                for i, s in zip(own, _probe(sent.value[at], [key.iloc[i] for i in own]), strict=True):
                    out[i] = list(s)
        return out

    @F.pandas_udf("array<int>")
    def fsi_stripes(segment: pd.Series, column: pd.Series, key: pd.Series) -> pd.Series:
        return pd.Series(stripes(segment, column, key))

    @F.pandas_udf("boolean")
    def fsi_may_contain(segment: pd.Series, column: pd.Series, key: pd.Series) -> pd.Series:
        return pd.Series([len(s) > 0 for s in stripes(segment, column, key)])

    class StripeCandidates:
        def eval(self, column_name: str, key: str) -> Iterator[tuple]:
            for (segment, column), own in sent.value.items():
                if column == column_name:
                    for s in _probe(own, [key])[0]:
                        yield segment, int(s)

    spark.udf.register("fsi_stripes", fsi_stripes)
    spark.udf.register("fsi_may_contain", fsi_may_contain)
    spark.udtf.register("stripe_candidates", F.udtf(StripeCandidates, returnType="segment_id long, stripe_id int"))


