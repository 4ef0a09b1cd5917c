"""Groups of rows that share a key, split into bounded blocks; and connected components of links."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, remove, tidy


def in_blocks(rows: DataFrame, keys: list[str], member: str, size: int) -> DataFrame:
    """Rows of groups of two rows at least, once for each pair of blocks that the row takes part in.

    A group is cut into blocks of about ``size`` rows by a hash of ``member``. Every two rows of a group meet under one (keys, block_a, block_b);
    ``block`` is the row's own. A group of one block meets once.
    """
    counts = rows.groupBy(*keys).agg(F.count("*").alias("n_group")).where("n_group > 1")
    cut = rows.join(counts, keys).withColumn("n_blocks", F.ceil(F.col("n_group") / size).cast("int"))
    cut = cut.withColumn("block", F.pmod(F.xxhash64(member), F.col("n_blocks")).cast("int"))
    cut = cut.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1)))
    return cut.withColumns({"block_a": F.least("block", "other"), "block_b": F.greatest("block", "other")}).drop("other", "n_blocks", "n_group")


def block_sides(group: pa.Table) -> tuple[bool, np.ndarray, np.ndarray]:
    """Whether the group is one block, and the positions of its two blocks."""
    block, a = np.array(group.column("block").to_pylist()), group.column("block_a")[0].as_py()
    one = a == group.column("block_b")[0].as_py()
    every = np.arange(len(block))
    return (True, every, every) if one else (False, np.flatnonzero(block == a), np.flatnonzero(block != a))


def map_groups(rows: DataFrame, keys: list[str], fn: Callable[[pa.Table], pa.Table | None], schema: str) -> DataFrame:
    """``fn`` gets the rows of each group. Groups are small and many, so a task walks through its sorted rows instead of starting anew for each."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    arrow = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def done(t: pa.Table) -> Iterator[pa.RecordBatch]:
            if t.num_rows > 1 and (out := fn(t)) is not None and out.num_rows:
                yield from out.cast(arrow).combine_chunks().to_batches()

        held: list[pa.Table] = []
        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            t = pa.Table.from_batches([batch])
            ids = list(zip(*(t.column(k).to_pylist() for k in keys), strict=True))
            start = 0
            for i, k in enumerate(ids):
                if k != last:
                    if i > start or held:
                        if i > start:
                            held.append(t.slice(start, i - start))
                        yield from done(pa.concat_tables(held))
                        held = []
                    start, last = i, k
            held.append(t.slice(start))
        if held:
            yield from done(pa.concat_tables(held))
        held.clear()
        tidy()

    return rows.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, schema)


def components(links: DataFrame, a: str = "a", b: str = "b", most: int = 60) -> DataFrame:
    """(a, component): the smallest vertex that ``a`` can reach, for every vertex of a link. Links join two different vertices.

    Small-star and large-star steps by turns, on tables in the shared folder; the links are a forest of stars when a turn changes nothing.
    """
    edge = lambda x, y: links.select(F.greatest(x, y).alias("a"), F.least(x, y).alias("b"))
    now = materialise(edge(a, b).where("a <> b").distinct(), "links")
    seen = None
    for _ in range(most):
        found = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if found[0] == 0 or tuple(found) == seen:
            break
        seen = tuple(found)
        low = now.groupBy("a").agg(F.min("b").alias("m"))
        small = now.join(low, "a").select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b")).distinct()
        both = small.unionAll(small.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        before, now = now, materialise(large, "links")
        remove(before)
    else:
        raise RuntimeError(f"components not found in {most} turns")
    roots = now.select(F.col("b").alias("a")).distinct().select("a", F.col("a").alias("component"))
    return now.select("a", F.col("b").alias("component")).unionAll(roots)
