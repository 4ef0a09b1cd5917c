"""The experiments, each giving a small table of measures; every row is one configuration."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import keys as K
from .operators import assign, baselines, bitmaps, collect, index, layout, metrics
from .operators.index import Config
from .plans import prune

STRIPE = 1024


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def striped(spark: SparkSession, sf_dir: str, name: str, stripe_rows: int = STRIPE, segment_rows: int | None = None) -> DataFrame:
    return layout.with_stripes(table(spark, sf_dir, name), stripe_rows, segment_rows)


def uniform(spark: SparkSession, sf_dir: str, keys: int, stripe_rows: int = STRIPE, quarters: int = 4) -> DataFrame:
    """All lines, or some quarters of them, in stripes, with a uniform key of so many values: a hash of the line's order, part and price and of its place."""
    rows = layout.file_rows(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_extendedprice"))
    key = F.pmod(F.xxhash64("l_orderkey", "l_partkey", "l_extendedprice", "_row"), F.lit(keys)).alias("key")
    # of four rows that follow each other the first ``quarters``, numbered anew
    place = (F.floor(F.col("_row") / 4) * quarters + F.col("_row") % 4).cast("bigint").alias("row")
    placed = rows.where(F.col("_row") % 4 < quarters).select(place, "_file", key)
    segment = F.lit(0) if layout.single_file(rows) else F.xxhash64("_file")
    return placed.select("row", "key", segment.cast("bigint").alias("segment_id"), F.floor(F.col("row") / stripe_rows).cast("int").alias("stripe_id"))


def positive_probes(key_stripes: DataFrame, n: int | None = None, seed: int = 0) -> DataFrame:
    """(probe_id, key_repr, is_positive): distinct keys, all of them or the ``n`` that a hash puts first."""
    drawn = key_stripes.select("key_repr").distinct()
    drawn = drawn if n is None else drawn.orderBy(F.xxhash64(F.lit(seed), "key_repr"), "key_repr").limit(n)
    return drawn.select(F.xxhash64("key_repr").alias("probe_id"), "key_repr", F.lit(True).alias("is_positive"))


def negative_probes(key_stripes: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """Keys that don't occur: made up, and those that do occur taken out."""
    made = key_stripes.sparkSession.range(n + 64).select(F.concat(F.lit(f"absent-{seed}-"), F.col("id").cast("string")).alias("key_repr"))
    kept = made.join(key_stripes.select("key_repr").distinct(), "key_repr", "left_anti").orderBy("key_repr").limit(n)
    return kept.select(F.xxhash64("key_repr").alias("probe_id"), "key_repr", F.lit(False).alias("is_positive"))


def mixed_probes(key_stripes: DataFrame, hit_rate: float, n: int | None, seed: int = 0) -> DataFrame:
    """``n`` probes; or all distinct keys and as many absent ones as make up the rest, at a hit rate of 0 as many as there are keys."""
    if n is None:
        keys = key_stripes.select("key_repr").distinct().count()
        absent = round(keys * (1 - hit_rate) / hit_rate) if hit_rate else keys
        made = negative_probes(key_stripes, absent, seed)
        return positive_probes(key_stripes).unionAll(made) if hit_rate else made
    hits = round(hit_rate * n)
    return positive_probes(key_stripes, hits, seed).unionAll(negative_probes(key_stripes, n - hits, seed))


def evaluate(df: DataFrame, column: str, probes: DataFrame, results: dict[str, DataFrame], truth: DataFrame | None = None) -> DataFrame:
    """(index, is_positive, scan_rate, false_negatives, lookups) of the answers of several indexes. ``truth``: the column's ``collect.key_stripes``, if they are there already."""
    truth = collect.key_stripes(df, [column]) if truth is None else truth
    sizes = collect.segment_sizes(df)
    each = [metrics.workload_scan_rate(metrics.compared(probes, r, truth, sizes), "is_positive").withColumn("index", F.lit(name)) for name, r in results.items()]
    return reduce(DataFrame.unionByName, each)


def in_blocks(probes: DataFrame, built: DataFrame, look: Callable[[DataFrame, DataFrame], DataFrame], most: int = index.MAX_PROBES) -> DataFrame:
    """The answers to all probes of a lookup that takes ``most`` at once: parts by the keys' hash, three quarters of that on average."""
    parts = max(1, math.ceil(probes.count() / (0.75 * most)))
    if parts == 1:
        return look(built, probes)
    part = F.pmod(F.xxhash64(F.lit(parts), "key_repr"), F.lit(parts))
    return reduce(DataFrame.unionByName, [look(built, probes.where(part == i)) for i in range(parts)])


def answers(df: DataFrame, column: str | list[str], probes: DataFrame, kinds: tuple[str, ...] = ("fsi", "bloom", "xor"), target: float = 0.01) -> dict[str, DataFrame]:
    """The answers of several indexes of a column; or of several columns, where probes say which is theirs. Probes of ``collect.stripe_keys`` are for filters and meet those of their own stripes only, a row for each hit."""
    out, columns = {}, [column] if isinstance(column, str) else list(column)
    for kind in kinds:
        if kind == "fsi":
            out[kind] = index.lookup_all(layout.saved(index.build(df, columns, Config(target_scan_rate=target)), "fsi"), probes)
        elif "stripe_id" in probes.columns:
            out[kind] = baselines.filter_hits(layout.saved(baselines.stripe_filters(df, columns, kind), kind), probes)
        else:
            out[kind] = in_blocks(probes, layout.saved(baselines.stripe_filters(df, columns, kind), kind), baselines.filter_lookup)
    return out


def every_key(df: DataFrame, columns: list[str], kind: str) -> DataFrame:
    """(column_name, scan_rate, false_negatives, lookups) of an index over all keys that occur, all columns built and looked up in one pass. Filters: ``every_stripe``."""
    truth = layout.saved(collect.key_stripes(df, columns), "truth")
    probes = truth.select("column_name", "key_repr").distinct().select(F.xxhash64("column_name", "key_repr").alias("probe_id"), "column_name", "key_repr")
    found = answers(df, columns, probes, (kind,))[kind]
    return metrics.workload_scan_rate(metrics.compared(probes, found, truth, collect.segment_sizes(df)), "column_name")


def every_stripe(df: DataFrame, columns: list[str], kind: str) -> DataFrame:
    """(column_name, false_negatives, lookups) of filters over all keys of all stripes, each tested by its stripe's filter: only a stripe that holds a key can be missed."""
    asked = collect.stripe_keys(df, columns)
    hits = answers(df, columns, asked, (kind,))[kind].groupBy("column_name").agg(F.count("*").alias("hits"))
    lookups = asked.groupBy("column_name").agg(F.sum(F.size("keys")).alias("lookups"))
    return lookups.join(hits, "column_name", "left").select("column_name", (F.col("lookups") - F.coalesce("hits", F.lit(0))).alias("false_negatives"), "lookups")


# assignment


def assignment(spark: SparkSession, keys: int = 20_000, methods: tuple[str, ...] = ("kicking", "biased", "optimal")) -> DataFrame:
    """(method, slots, primary_ratio, ns_per_key, kicks_per_key, upper_bound) over hashed keys, a task for each configuration; times are those of one thread among several."""
    h = K.hashes(spark.range(keys).select(F.col("id").cast("string").alias("key_repr"))).select("h_1", "h_2").toArrow()  # 16 bytes for each of the keys asked for
    sent = spark.sparkContext.broadcast((h.column("h_1").to_numpy(), h.column("h_2").to_numpy()))
    cases = [(m, slots, load) for m in sorted(methods, key="optimal".__ne__) for slots, load in assign.LOAD_FACTORS.items()]  # the slowest first
    schema = "method string, slots int, primary_ratio double, ns_per_key double, kicks_per_key double, upper_bound double"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        h1, h2 = sent.value
        for at in (int(i) for batch in batches for i in batch["id"]):
            m, slots, load = cases[at]
            began = time.perf_counter_ns()
            a = assign.with_retry(m, h1, h2, slots, load, 1)
            took = (time.perf_counter_ns() - began) / keys
            yield pd.DataFrame([(m, slots, a.primary_ratio, took, a.kicks / keys, assign.primary_bound(np.mod(h1, a.buckets), a.buckets, slots))], columns=[f.split()[0] for f in schema.split(", ")])

    return layout.saved(spark.range(0, len(cases), 1, len(cases)).mapInPandas(run, schema), "assignment")


def assignment_of(keys: DataFrame, methods: tuple[str, ...] = ("kicking", "biased", "optimal"), most: int = 20_000) -> DataFrame:
    """(method, slots, primary_ratio, upper_bound) over all keys (one column, key_repr), which are dealt out by a hash to tables of about ``most`` keys, as the optimal assignment takes more than time in proportion."""
    keys = layout.saved(keys.where("key_repr is not null").distinct(), "keys")
    tables = max(1, math.ceil(keys.count() / most))
    cases = F.explode(F.array(*[F.struct(F.lit(m).alias("method"), F.lit(slots).alias("slots"), F.lit(load).alias("load")) for m in methods for slots, load in assign.LOAD_FACTORS.items()])).alias("c")
    dealt = K.hashes(keys.withColumn("part", K.part_of(F.col("key_repr"), F.lit(tables)))).select("part", "h_1", "h_2", cases).select("part", "h_1", "h_2", "c.*")

    def run(p: pd.DataFrame) -> pd.DataFrame:
        p = p.sort_values(["h_1", "h_2"])
        h1, h2, m, slots = p["h_1"].to_numpy(), p["h_2"].to_numpy(), p["method"].iloc[0], int(p["slots"].iloc[0])
        a = assign.with_retry(m, h1, h2, slots, float(p["load"].iloc[0]), 1)
        return pd.DataFrame({"method": [m], "slots": [slots], "keys": [len(h1)], "primary": [a.primary_ratio * len(h1)], "bound": [assign.primary_bound(np.mod(h1, a.buckets), a.buckets, slots) * len(h1)]})

    each = dealt.groupBy("part", "method", "slots").applyInPandas(run, "method string, slots int, keys long, primary double, bound double")
    return each.groupBy("method", "slots").agg((F.sum("primary") / F.sum("keys")).alias("primary_ratio"), (F.sum("bound") / F.sum("keys")).alias("upper_bound"))


# sizes


#: Values that are shuffled at once for the sizes of indexes, some 10 to 40 bytes each over all shuffles, and for those of filters, some 4.
MAX_INDEXED, MAX_FILTERED = 1 << 26, 1 << 28


def sizes(df: DataFrame, columns: list[str], stripe_rows: int) -> DataFrame:
    """(column_name, stripe_rows, index, size_bits, zstd_bytes), segments added up. One pass for the indexes of both targets, and one for both kinds of filters.

    Where all columns have too many values, a pass takes some columns, as many as ``MAX_INDEXED`` or ``MAX_FILTERED`` values have, or one; its shuffles' files go before the next one begins.
    """
    added = [F.sum(c).alias(c) for c in ("size_bits", "zstd_bytes")]
    targets = {"fsi_0.1": 0.001, "fsi_1": 0.01}
    name = F.coalesce(*[F.when(F.col("target_scan_rate") == x, F.lit(n)) for n, x in targets.items()])

    def own(some: list[str]) -> DataFrame:
        return index.target_sizes(df, some, tuple(targets.values())).groupBy("column_name", name.alias("index")).agg(*added)

    def filters(some: list[str]) -> DataFrame:
        return baselines.stripe_filters(df, some, ("bloom", "xor"), keep_payload=False).groupBy("column_name", F.col("kind").alias("index")).agg(*added)

    rows, parts = max(1, df.count()), []
    for of, most in ((own, MAX_INDEXED), (filters, MAX_FILTERED)):
        each = max(1, most // rows)
        with layout.shuffles_dropped(df.sparkSession):
            parts += [layout.saved(of(columns[i : i + each]), "sizes") for i in range(0, len(columns), each)]
    return reduce(DataFrame.unionByName, parts).select("column_name", F.lit(stripe_rows).alias("stripe_rows"), "index", "size_bits", "zstd_bytes")


#: Rows of a table that goes to all executors to be joined there, some 100 bytes each; and values of joined rows that are shuffled at once, some 4 bytes each.
MAX_JOINED, MAX_MOVED = 250_000, 1 << 28


def joined_sides(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, Callable[[DataFrame], DataFrame]]:
    """The lines and the orders, each with what it refers to and is too large to be broadcast, and a function that joins the rest to their join without moving its rows."""
    tables = {n: table(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "nation", "region", "part", "supplier")}
    keys = {"customer": ("o_custkey", "c_custkey"), "nation": ("c_nationkey", "n_nationkey"), "region": ("n_regionkey", "r_regionkey"), "part": ("l_partkey", "p_partkey"), "supplier": ("l_suppkey", "s_suppkey")}
    columns = [c for t in tables.values() for c in t.columns]
    early: set[str] = set()
    for n in keys:
        if tables[n].count() > MAX_JOINED:
            # and what leads to it
            early |= {n, *{"nation": ["customer"], "region": ["customer", "nation"]}.get(n, [])}
    sides = []
    for one, refers in (("lineitem", ("part", "supplier")), ("orders", ("customer", "nation", "region"))):
        side = tables[one]
        for n in refers:
            if n in early:
                side = side.join(tables[n], F.col(keys[n][0]) == F.col(keys[n][1]))
        sides.append(side)

    def rest(rows: DataFrame) -> DataFrame:
        for n, (of, key) in keys.items():
            if n not in early:
                rows = rows.join(F.broadcast(tables[n]), F.col(of) == F.col(key))
        return rows.select(*columns, *(c for c in rows.columns if c not in columns))

    return *sides, rest


def denormalised(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All columns of the lines and of all that they refer to; customer's nation and region."""
    lines, orders, rest = joined_sides(spark, sf_dir)
    return rest(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")))


def total_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(data, index, size_bits, zstd_bytes) over all columns of the events and of the joined tables, rows ordered by their order's date.

    Lines and orders are joined, and then sorted, by shares of about ``MAX_MOVED`` values; all of them are joined and sorted.
    """
    wide = denormalised(spark, sf_dir)
    lines, orders, rest = joined_sides(spark, sf_dir)
    n = math.ceil(max(1, table(spark, sf_dir, "lineitem").count() * len(lines.columns + orders.columns)) / MAX_MOVED)
    share = lambda rows, key, i: rows.where(F.pmod(F.xxhash64(key), F.lit(n)) == i) if n > 1 else rows
    joined = [share(lines, "l_orderkey", i).join(share(orders, "o_orderkey", i), F.col("l_orderkey") == F.col("o_orderkey")) for i in range(n)]
    with layout.passing(joined, "lines") as placed:
        ranked = layout.ranked(placed, ["o_orderdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice"], then=rest, slices=n)
    parts = []
    for name, df, cols in (("events", striped(spark, sf_dir, "events"), table(spark, sf_dir, "events").columns), ("joined", layout.with_stripes(ranked, STRIPE, None, "_row"), wide.columns)):
        parts.append(sizes(df, cols, STRIPE).groupBy("index").agg(F.sum("size_bits").alias("size_bits"), F.sum("zstd_bytes").alias("zstd_bytes")).withColumn("data", F.lit(name)))
    return reduce(DataFrame.unionByName, parts)


# accuracy


def mixed(df: DataFrame, column: str, hit_rates: tuple[float, ...] = (0.0, 0.25, 0.5, 0.75, 1.0), n: int | None = 1000) -> DataFrame:
    """(column_name, hit_rate, index, scan_rate, false_negatives) over ``n`` keys that occur and as many absent ones; without ``n`` over all distinct keys and as many absent.

    Each index is built once and each key looked up once. A workload's scan rate is the mean over its lookups, so at a hit rate h it is h times the mean of the keys that
    occur and 1 - h times that of the absent ones. False negatives are those of the keys that occur, where a workload has any.
    """
    truth = layout.saved(collect.key_stripes(df, [column]), "truth")
    probes = layout.saved(mixed_probes(truth, 0.5, n if n is None else 2 * n), "probes")
    every = layout.saved(evaluate(df, column, probes, answers(df, column, probes)), "every")
    share = F.when(F.col("is_positive"), F.col("hit_rate")).otherwise(1 - F.col("hit_rate"))
    at_rates = every.withColumn("hit_rate", F.explode(F.array(*[F.lit(float(r)) for r in hit_rates])))
    missed = F.sum(F.when(share > 0, F.col("false_negatives")).otherwise(0)).alias("false_negatives")
    return at_rates.groupBy("index", "hit_rate").agg(F.sum(share * F.col("scan_rate")).alias("scan_rate"), missed).withColumn("column_name", F.lit(column))


def ordered(spark: SparkSession, sf_dir: str, order: str, column: str) -> DataFrame:
    base = table(spark, sf_dir, "lineitem").select(column)  # nothing else of the lines is asked for
    return layout.in_order(base, {"original": layout.AsIs(), "shuffled": layout.Shuffled(1), "sorted": layout.SortedBy((column,))}[order], STRIPE)


def sort_orders(spark: SparkSession, sf_dir: str, column: str = "l_partkey", n: int | None = 500) -> DataFrame:
    """(row_order, index, zstd_bytes, scan_rate) of positive lookups; zone maps, too. Each index is built once, for its size and its lookups."""
    parts = []
    for order in ("original", "shuffled", "sorted"):
        df = layout.saved(ordered(spark, sf_dir, order, column).select("segment_id", "stripe_id", column), "ordered")
        truth = layout.saved(collect.key_stripes(df, [column]), "truth")
        probes = layout.saved(positive_probes(truth, n), "probes")
        built = {"fsi": layout.saved(index.build(df, [column]), "fsi")} | {k: layout.saved(baselines.stripe_filters(df, [column], k), k) for k in ("bloom", "xor")}
        found = {k: index.lookup_all(b, probes) if k == "fsi" else in_blocks(probes, b, baselines.filter_lookup) for k, b in built.items()}
        values = df.select(K.canonical(F.col(column), df.schema[column].dataType).alias("key_repr"), F.col(column).alias("key")).dropDuplicates(["key_repr"])
        typed = probes.join(values, "key_repr").select("probe_id", "key")
        found["zone_map"] = baselines.zone_lookup(baselines.zone_map(df, [column]), column, typed)
        size = reduce(DataFrame.unionByName, [b.agg(F.sum("zstd_bytes").alias("zstd_bytes")).withColumn("index", F.lit(k)) for k, b in built.items()])
        rate = evaluate(df, column, probes, found).select("index", "scan_rate", "false_negatives")
        parts.append(rate.join(F.broadcast(size), "index", "left").withColumn("row_order", F.lit(order)))
    return reduce(DataFrame.unionByName, parts)


def estimate_vs_actual(df: DataFrame, columns: list[str], targets: tuple[float, ...] = (0.001, 0.01, 0.1), n: int = 2000, slots: int = 1, aggregate: str = "sum") -> DataFrame:
    """(column_name, target, scan_rate) of negative lookups, ``n`` for each column; all columns are built and looked up in one pass for each target."""
    truth = layout.saved(collect.key_stripes(df, columns), "truth")
    absent = [negative_probes(truth.where(F.col("column_name") == c), n).select(F.xxhash64(F.lit(c), "key_repr").alias("probe_id"), F.lit(c).alias("column_name"), "key_repr") for c in columns]
    probes = layout.saved(reduce(DataFrame.unionByName, absent), "probes")
    parts = []
    for target in targets:
        got = index.lookup(layout.saved(index.build(df, columns, Config(target_scan_rate=target, slots=slots, aggregate=aggregate)), "estimate"), probes)
        rates = metrics.workload_scan_rate(metrics.compared(probes, got, truth, collect.segment_sizes(df)), "column_name")
        parts.append(rates.select("column_name", F.lit(target).alias("target"), "scan_rate"))
    return reduce(DataFrame.unionByName, parts)


def collision_ablation(df: DataFrame, column: str, fp_bits: int = 8, n: int = 1000) -> DataFrame:
    """(collisions, size_bits, is_positive, scan_rate, false_negatives)."""
    truth = layout.saved(collect.key_stripes(df, [column]), "truth")
    probes = layout.saved(positive_probes(truth).unionAll(negative_probes(truth, n)), "probes")
    parts = []
    for kind in ("variable", "union", "overflow_keys", "overflow_hashes"):
        built = layout.saved(index.build(df, [column], Config(collisions=kind, fp_bits=fp_bits), truth), "ablation")
        size = built.agg(F.sum("size_bits.total").alias("size_bits"))
        parts.append(evaluate(df, column, probes, {kind: index.lookup_all(built, probes)}, truth).crossJoin(F.broadcast(size)).withColumnRenamed("index", "collisions"))
    return reduce(DataFrame.unionByName, parts)


def uniform_cardinality(spark: SparkSession, sf_dir: str, shares: tuple[float, ...] = (0.001, 0.01, 0.1, 1.0), stripe_rows: int = STRIPE) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").count()
    of = lambda s: max(1, round(rows * s))
    return reduce(DataFrame.unionByName, [sizes(uniform(spark, sf_dir, of(s), stripe_rows), ["key"], stripe_rows).withColumns({"num_rows": F.lit(rows), "cardinality": F.lit(of(s))}) for s in shares])


def uniform_rows(spark: SparkSession, sf_dir: str, keys: int = 2000, quarters: tuple[int, ...] = (1, 2, 4), stripe_rows: int = STRIPE) -> DataFrame:
    """The sizes for one number of keys in a quarter, in half and in all of the lines."""
    parts = []
    for q in quarters:
        df = uniform(spark, sf_dir, keys, stripe_rows, q)
        parts.append(sizes(df, ["key"], stripe_rows).withColumns({"num_rows": F.lit(df.count()), "cardinality": F.lit(keys)}))
    return reduce(DataFrame.unionByName, parts)


CODECS = ("dense", "sparse", "auto", "raw", "dedup", "containers", "aligned8", "aligned32")


def bitmap_codecs(df: DataFrame, columns: list[str], probes: int = 200) -> DataFrame:
    """(column_name, codec, bits, ns): size of the global bitmaps of a column's indexes, and mean time to take out one key's bitmap, over ``probes`` keys of an index, dealt out to its parts.

    Bitmaps are recoded where they are built, one index at a time.
    """
    schema = pa.schema([("column_name", pa.string()), ("codec", pa.string()), ("bits", pa.int64()), ("ns", pa.int64()), ("drawn", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                p = index.Packed(batch.slice(i, 1).to_pylist()[0])
                positions = bitmaps.positions_dense(p.bitmap)
                used = np.unique(positions // p.stripes)
                drawn = np.random.default_rng(3).choice(used, min(math.ceil(probes / p.parts), len(used)), replace=False)
                rows = []
                for codec in CODECS:
                    e = bitmaps.encode(positions, p.bitmap.nbits, codec, p.stripes)
                    began = time.perf_counter_ns()
                    for s in drawn.tolist():
                        bitmaps.slice_bits(e, s * p.stripes, p.stripes)
                    took = time.perf_counter_ns() - began
                    # a directory entry of the containers takes eight bytes in their published format
                    bits = 8 * len(e.payload) + 64 * (len(e.tokens) // 16) if codec == "containers" else e.size_bits() + e.skip_bits()
                    rows.append((p.column, codec, bits, took, len(drawn)))
                yield pa.RecordBatch.from_arrays([pa.array(list(x), f.type) for x, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    built = index.build(df, columns, Config(bitmaps="dense", compress=False)).select(*index.NEEDED)
    each = built.mapInArrow(run, "column_name string, codec string, bits long, ns long, drawn long")
    return each.groupBy("column_name", "codec").agg(F.sum("bits").alias("bits"), (F.sum("ns") / F.sum("drawn")).alias("ns"))


def lookup_times(df: DataFrame, column: str, n: int = 300) -> DataFrame:
    """(index, is_positive, ns, probe_share, extract_share): mean time of a lookup in one thread, over ``n`` keys hashed before.

    For the index also the shares of its time in the table's probes and in taking out bitmaps.
    """
    truth = layout.saved(collect.key_stripes(df, [column]), "truth")
    # written by all threads, then fetched: a local iterator runs one task after the other
    built = layout.saved(index.build(df, [column], Config(), truth).select(*index.NEEDED), "timed")
    packed = [index.Packed(r.asDict(True)) for r in built.toLocalIterator()]
    filters = layout.saved(baselines.stripe_filters(df, [column], ("bloom", "xor")).select("kind", "payload", "slots", "probes", "seed"), "filters")
    kinds: dict[str, list] = {"bloom": [], "xor": []}
    for r in filters.toLocalIterator():
        kinds[r.kind].append(r)
    rows = []
    for positive in (True, False):
        h = K.hashes((positive_probes if positive else negative_probes)(truth, n)).withColumn("h_part", K.hash_of(F.col("key_repr"), 0, K.PART_USE)).toArrow()
        a = {c: h.column(c).to_numpy() for c in ("h_fp", "h_1", "h_2", "h_part")}
        own = [(x, {c: v[np.mod(a["h_part"], x.parts) == x.part] for c, v in a.items()}) for x in packed]
        count = max(1, h.num_rows)

        def timed(fn, count=count) -> float:
            began = time.perf_counter_ns()
            fn()
            return (time.perf_counter_ns() - began) / count

        slots: list[tuple[index.Packed, int]] = []
        probe = timed(lambda: slots.extend((x, s) for x, v in own for s in x.slot_of(v["h_fp"], v["h_1"], v["h_2"]).tolist()))
        extract = timed(lambda: [x.stripes_at(s) for x, s in slots if s >= 0])
        rows.append(("fsi", positive, probe + extract, probe / (probe + extract), extract / (probe + extract)))
        rows.append(("bloom", positive, timed(lambda: [baselines.bloom_test(r.payload, a["h_1"], a["h_2"], r.slots, r.probes) for r in kinds["bloom"]]), None, None))
        rows.append(("xor", positive, timed(lambda: [baselines.xor_test(r.payload, a["h_fp"], r.slots, 8, r.seed) for r in kinds["xor"]]), None, None))
    return df.sparkSession.createDataFrame(rows, "index string, is_positive boolean, ns double, probe_share double, extract_share double")


def build_times(df: DataFrame, column: str) -> DataFrame:
    """(index, ms): time to build and write nowhere."""
    rows = []
    for name, build in (("fsi", lambda: index.build(df, [column], Config())), ("bloom", lambda: baselines.stripe_filters(df, [column], "bloom")), ("xor", lambda: baselines.stripe_filters(df, [column], "xor"))):
        began = time.perf_counter()
        build().write.format("noop").mode("overwrite").save()
        rows.append((name, (time.perf_counter() - began) * 1000))
    return df.sparkSession.createDataFrame(rows, "index string, ms double")


def by_cardinality(spark: SparkSession, sf_dir: str, measure: Callable[[DataFrame, str], DataFrame], keys: tuple[int, ...] = (1_000, 10_000, 1_000_000), stripe_rows: int = 8192) -> DataFrame:
    """A measure over all lines with uniform keys of several numbers of values, with a column ``cardinality``."""
    return reduce(DataFrame.unionByName, [measure(uniform(spark, sf_dir, k, stripe_rows), "key").withColumn("cardinality", F.lit(k)) for k in keys])


def build_profile(df: DataFrame, columns: list[str]) -> DataFrame:
    """(column_name, step, share) of an index's build, the collection of keys and stripes among the steps.

    The collection runs in all threads of the session and the group functions in one each, so its wall time counts once for each thread.
    """
    began = time.perf_counter_ns()
    keys = layout.saved(collect.key_stripes(df, columns), "collected")
    spent = (time.perf_counter_ns() - began) * df.sparkSession.sparkContext.defaultParallelism
    return metrics.build_profile(layout.saved(index.build(df, columns, keys=keys), "profiled"), spent)


def pareto(df: DataFrame, column: str, n: int | None = 1000) -> DataFrame:
    """(index, size_bits, scan_rate) of the configurations that no other beats, on half positive and half negative lookups."""
    truth = collect.key_stripes(df, [column])
    probes = mixed_probes(truth, 0.5, n).persist()
    points = []
    for name, target in (("fsi_0.1", 0.001), ("fsi_1", 0.01), ("fsi_10", 0.1)):
        built = layout.saved(index.build(df, [column], Config(target_scan_rate=target)), "pareto")
        points.append((name, index.lookup_all(built, probes), built.agg(F.sum("size_bits.total").alias("size_bits"))))
    for kind in ("bloom", "xor"):
        built = layout.saved(baselines.stripe_filters(df, [column], kind), "pareto")
        points.append((kind, in_blocks(probes, built, baselines.filter_lookup), built.agg(F.sum("size_bits").alias("size_bits"))))
    rows = [evaluate(df, column, probes, {name: got}).agg(F.avg("scan_rate").alias("scan_rate")).crossJoin(size).withColumn("index", F.lit(name)) for name, got, size in points]
    return metrics.pareto(reduce(DataFrame.unionByName, rows).persist())


# queries


def revenue(df: DataFrame) -> DataFrame:
    return df.agg(F.round(F.coalesce(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), F.lit(0.0)), 2).alias("revenue"))


def by_order_date(spark: SparkSession, sf_dir: str, stripe_rows: int = STRIPE) -> tuple[DataFrame, DataFrame]:
    """Lines and orders laid out by the order's date."""
    o = table(spark, sf_dir, "orders")
    dated = table(spark, sf_dir, "lineitem").join(o.select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey")).drop("o_orderkey")
    lines = layout.with_stripes(layout.ranked(dated, ["o_orderdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]), stripe_rows, None, "_row")
    orders = layout.with_stripes(layout.ranked(o, ["o_orderdate", "o_orderkey"]), stripe_rows, None, "_row")
    return lines.drop("_row"), orders.drop("_row")


METHODS = ("full", "zone", "bloom", "xor", "ordered", "hashed", "fsi")
KEYS = {"orders": ["o_custkey"], "lineitem": ["l_orderkey", "l_partkey", "l_suppkey"]}


class Laid:
    """Lines and orders in files whose row groups are stripes, by order date; and the structures that queries probe, each built once when it is first asked for.

    All of it is in the shared folder. What a session has laid out is used again by its later queries, as a table's indexes are.
    """

    known: dict[tuple, Laid] = {}

    def __init__(self, spark: SparkSession, sf_dir: str, stripe_rows: int, segment_rows: int):
        o = table(spark, sf_dir, "orders")
        dated = table(spark, sf_dir, "lineitem").join(o.select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey")).drop("o_orderkey")
        self.spark, self.tables, self.built = spark, {}, {}
        for name, df, by in (("orders", o, ["o_orderdate", "o_orderkey"]), ("lineitem", dated, ["o_orderdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"])):
            segments = max(1, math.ceil(table(spark, sf_dir, name).count() / segment_rows))
            placed = df.repartitionByRange(segments, *by).sortWithinPartitions(*by)
            self.tables[name] = layout.write_striped(placed, layout.scratch(spark, name), stripe_rows, segment_rows)

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str, stripe_rows: int = STRIPE, segment_rows: int = 1 << 20) -> Laid:
        key = (spark.sparkContext.applicationId, sf_dir, stripe_rows, segment_rows)
        if key not in cls.known:
            cls.known[key] = cls(spark, sf_dir, stripe_rows, segment_rows)
        return cls.known[key]

    def structure(self, kind: str, name: str, column: str | None = None) -> DataFrame:
        at = (kind, name, column)
        if at not in self.built:
            df = self.tables[name]
            if kind == "fsi":
                made = index.save(index.build(df, KEYS[name]), layout.scratch(self.spark, "fsi"))
            elif kind == "zone":
                made = layout.saved(baselines.zone_map(df, KEYS[name]), "zones")
            elif kind == "sizes":
                made = layout.saved(collect.segment_sizes(df), "sizes")
            elif kind == "bloom":  # as large as the index
                size = {r[0]: r[1] * 8.0 for r in self.structure("fsi", name).groupBy("column_name").agg(F.sum("zstd_bytes")).collect()}
                made = layout.saved(baselines.stripe_filters(df, KEYS[name], "bloom", bits_total=size), "bloom")
            elif kind == "xor":
                made = layout.saved(baselines.stripe_filters(df, KEYS[name], "xor"), "xor")
            else:
                placed = df.select("*", F.col("_metadata.row_index").alias("row"))
                made = baselines.row_index(placed, column, layout.scratch(self.spark, kind), ["segment_id", "stripe_id", "row"], kind)
            self.built[at] = made
        return self.built[at]

    def prepare(self, methods: tuple[str, ...] = METHODS) -> None:
        """Builds all that the methods probe."""
        for name, columns in KEYS.items():
            self.structure("sizes", name)
            for m in methods:
                if m in ("ordered", "hashed"):
                    for c in columns:
                        self.structure(m, name, c)
                elif m != "full":
                    self.structure(m, name)

    def pruned(self, name: str, column: str, values: DataFrame, method: str) -> DataFrame:
        """The rows in the stripes where a method says that ``column`` may have one of the ``values`` (one column, v; few rows, ``index.MAX_PROBES`` at most)."""
        df = self.tables[name]
        if method == "full":
            return df
        if method == "fsi":
            return prune.skipping_join(df, self.structure("fsi", name), column, values, "v")
        sizes_ = self.structure("sizes", name)
        if method in ("ordered", "hashed"):
            keys = [r[0] for r in values.where("v is not null").distinct().limit(index.MAX_PROBES + 1).collect()]
            if len(keys) > index.MAX_PROBES:
                return df
            hits = baselines.row_index_lookup(self.structure(method, name, column), keys, method).groupBy("segment_id").agg(F.collect_set("stripe_id").alias("stripes"))
            return prune.prune(df, prune.filter_candidates(hits, sizes_))
        if method == "zone":
            ids = values.select(F.xxhash64("v").alias("probe_id"), F.col("v").alias("key"))
            return prune.prune(df, prune.filter_candidates(baselines.zone_lookup(self.structure("zone", name), column, ids), sizes_))
        kind = df.schema[column].dataType
        probes = values.select(K.canonical(F.col("v").cast(kind), kind).cast("string").alias("key_repr")).distinct().select(F.xxhash64("key_repr").alias("probe_id"), "key_repr")
        hits = baselines.filter_lookup(self.structure(method, name).where(F.col("column_name") == column), probes)
        return prune.prune(df, prune.filter_candidates(hits, sizes_))


def one_value(spark: SparkSession, value: int) -> DataFrame:
    return spark.range(1).select(F.lit(value).cast("long").alias("v"))


def customer_returns(spark: SparkSession, sf_dir: str, method: str, customer: int = 36, stripe_rows: int = STRIPE) -> DataFrame:
    """Revenue of the returned lines of one customer: a lookup of the customer's orders, then one of their lines."""
    laid = Laid.of(spark, sf_dir, stripe_rows)
    own = laid.pruned("orders", "o_custkey", one_value(spark, customer), method).where(F.col("o_custkey") == customer).select("o_orderkey")
    hit = laid.pruned("lineitem", "l_orderkey", own.select(F.col("o_orderkey").alias("v")), method).where("l_returnflag = 'R'")
    return revenue(hit.join(own, F.col("l_orderkey") == F.col("o_orderkey")))


def column_revenue(spark: SparkSession, sf_dir: str, column: str, value: int, method: str, stripe_rows: int = STRIPE) -> DataFrame:
    """Revenue of the lines of one part or one supplier."""
    return revenue(Laid.of(spark, sf_dir, stripe_rows).pruned("lineitem", column, one_value(spark, value), method).where(F.col(column) == value))


EXPERIMENT: dict[str, Callable[[SparkSession, str, str, int], DataFrame]] = {
    "customer_returns": lambda spark, sf, method, stripe: customer_returns(spark, sf, method, stripe_rows=stripe),
    "part_revenue": lambda spark, sf, method, stripe: column_revenue(spark, sf, "l_partkey", 155, method, stripe),
    "supplier_revenue": lambda spark, sf, method, stripe: column_revenue(spark, sf, "l_suppkey", 7, method, stripe),
}


def query_profile(spark: SparkSession, sf_dir: str, stripe_sizes: tuple[int, ...] = (1024, 8192, 65536), methods: tuple[str, ...] = METHODS) -> DataFrame:
    """(query, stripe_rows, method, rows_read, row_groups, ms) of the three queries: rows and, at least, row groups that the final scan of tables and row pointers reads, and the time of probing and reading.

    Structures are built before. The Bloom filters are as large as the index. Stripes as large as the table are left out, as nothing can be skipped there.
    """
    rows, lines = [], table(spark, sf_dir, "lineitem").count()
    for stripe in (s for s in stripe_sizes if s < lines):
        Laid.of(spark, sf_dir, stripe).prepare(methods)
        for name, run in EXPERIMENT.items():
            for method in methods:
                began = time.perf_counter()
                df = run(spark, sf_dir, method, stripe)
                df.collect()
                took = (time.perf_counter() - began) * 1000
                read = metrics.scan_rows(df)
                rows.append((name, stripe, method, read, math.ceil(read / stripe), took))
    return spark.createDataFrame(rows, "query string, stripe_rows int, method string, rows_read long, row_groups long, ms double")


def relative_sizes(spark: SparkSession, sf_dir: str, name: str, columns: list[str]) -> DataFrame:
    """(column_name, index, share): compressed size by the compressed size of the column in the table's own files, as the driver finds them."""
    df = striped(spark, sf_dir, name)
    own = metrics.column_bytes(table(spark, sf_dir, name).inputFiles())
    bytes_ = spark.createDataFrame([(c, own[c]) for c in columns], "column_name string, column_bytes long")
    return sizes(df, columns, STRIPE).join(bytes_, "column_name").select("column_name", "index", (F.col("zstd_bytes") / F.col("column_bytes")).alias("share"))


def row_index_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(column_name, index, bytes): bytes of the files of written row pointers, ordered and hashed, and of the saved indexes of stripes."""
    laid = Laid.of(spark, sf_dir)
    rows = []
    for name, columns in KEYS.items():
        zipped = {r[0]: r[1] for r in laid.structure("fsi", name).groupBy("column_name").agg(F.sum("zstd_bytes")).collect()}
        for c in columns:
            rows.append((c, "fsi_1", zipped[c]))
            rows.append((c, "fsi_1_files", baselines.stored_bytes(laid.structure("fsi", name), f"column_name={c}/")))
            rows += [(c, kind, baselines.stored_bytes(laid.structure(kind, name, c))) for kind in ("ordered", "hashed")]
    return spark.createDataFrame(rows, "column_name string, index string, bytes long")
