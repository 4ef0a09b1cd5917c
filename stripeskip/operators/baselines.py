"""What the index is compared with: zone maps, a membership filter for each stripe, row indexes, a filter of single locations, and the full scan."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import keys as K
from . import assign, bitmaps, collect, layout

FILTERS = "segment_id long, column_name string, stripe_id int, kind string, num_keys long, size_bits long, zstd_bytes long, slots long, probes int, seed long, payload binary"


# zone maps


def zone_map(striped: DataFrame, columns: list[str]) -> DataFrame:
    """(segment_id, stripe_id, then lo_<column>, hi_<column> and nulls_<column>)."""
    return striped.groupBy("segment_id", "stripe_id").agg(*[f.alias(f"{n}_{c}") for c in columns for n, f in (("lo", F.min(c)), ("hi", F.max(c)), ("nulls", F.count_if(F.col(c).isNull())))])


def zone_lookup(zones: DataFrame, column: str, probes: DataFrame, key: str = "key") -> DataFrame:
    """(probe_id, segment_id, stripes): the stripes whose range holds the key. The zones of a column are the small side where probes are few; a range join else."""
    z = zones.select("segment_id", "stripe_id", F.col(f"lo_{column}").alias("_lo"), F.col(f"hi_{column}").alias("_hi"))
    met = probes.join(z, F.col(key).between(F.col("_lo"), F.col("_hi")))
    return met.groupBy("probe_id", "segment_id").agg(F.sort_array(F.collect_list("stripe_id")).alias("stripes"))


#: Zones that go to all executors, some 30 bytes each; a segment of a billion rows has so many of 1,024 rows.
MAX_ZONES = 1_000_000
#: Stripes of several probes' sets that are laid out at once.
MAX_PAIRS = 1 << 20


def _bounds(zones: DataFrame, column: str) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] | None:
    """(stripe_id, lo, hi) of each segment's zones in the order of the stripes, or None if there are more than ``MAX_ZONES``. Zones of nulls only are left out, as they hold no key."""
    rows = zones.where(F.col(f"lo_{column}").isNotNull()).select("segment_id", "stripe_id", f"lo_{column}", f"hi_{column}").limit(MAX_ZONES + 1).toArrow()
    if rows.num_rows > MAX_ZONES:
        return None
    segment, stripe, lo, hi = (x.to_numpy() for x in rows.columns)
    order = np.lexsort((stripe, segment))
    names, at = np.unique(segment[order], return_index=True)
    return {int(s): (stripe[own], lo[own], hi[own]) for s, own in zip(names, np.split(order, at[1:]), strict=True)} if len(names) else {}


def zone_sets(zones: DataFrame, column: str, probes: DataFrame, key: str = "key") -> DataFrame:
    """``zone_lookup`` for many probes, whose ids differ: they are dealt out by their id and meet the zones where they are, and a probe's set is made as one row. So pairs of probe and stripe are
    neither shuffled nor summed up on disk; ``MAX_PAIRS`` of them are in memory, or a probe's.

    More than ``MAX_ZONES`` zones, or keys of another type than the column's, are joined as there.
    """
    zones = layout.saved(zones, "zones")
    kinds = zones.schema
    bounds = _bounds(zones, column) if probes.schema[key].dataType == kinds[f"lo_{column}"].dataType else None
    if bounds is None:
        return zone_lookup(zones, column, probes, key)
    sent = zones.sparkSession.sparkContext.broadcast(bounds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sorted_bounds = {s: (np.sort(lo), np.sort(hi)) for s, (_, lo, hi) in sent.value.items()}
        for batch in batches:
            value = batch.column(1).to_numpy(zero_copy_only=False)
            order = np.argsort(value, kind="stable")
            value = value[order]
            for s, (stripe, lo, hi) in sent.value.items():
                hits = _hits(*sorted_bounds[s], value)
                some = np.flatnonzero(hits)
                block = (np.cumsum(hits[some]) - 1) // MAX_PAIRS
                for own in np.split(some, np.flatnonzero(np.diff(block)) + 1) if len(some) else ():
                    # a zone holds a stretch of the sorted keys; its pairs are put in the order of the keys, and a key's in the order of the stripes
                    first, end = np.searchsorted(value[own], lo, "left"), np.searchsorted(value[own], hi, "right")
                    pairs = np.argsort(bitmaps.spans(first, end - first), kind="stable")
                    sets = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(hits[own])]), pa.int32()), pa.array(np.repeat(stripe, end - first)[pairs]))
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(order[own])), pa.array(np.full(len(own), s), pa.int64()), sets], ["probe_id", "segment_id", "stripes"])

    schema = T.StructType([T.StructField("probe_id", probes.schema["probe_id"].dataType), T.StructField("segment_id", T.LongType()), T.StructField("stripes", T.ArrayType(kinds["stripe_id"].dataType))])
    return probes.where(F.col(key).isNotNull()).select("probe_id", key).repartition("probe_id").mapInArrow(run, schema)


def _hits(low: np.ndarray, high: np.ndarray, value: np.ndarray) -> np.ndarray:
    """How many ranges hold each value, from their sorted bounds: a range holds it unless it begins after it or ends before it."""
    return np.searchsorted(low, value, "right") - np.searchsorted(high, value, "left")


def zone_hits(zones: DataFrame, column: str, probes: DataFrame, key: str = "key") -> DataFrame:
    """(probe_id, segment_id, hits): how many stripes ``zone_lookup`` has, by two counts in sorted bounds."""
    bounds = _bounds(zones, column)
    if bounds is None:
        return zone_lookup(zones, column, probes, key).select("probe_id", "segment_id", F.size("stripes").alias("hits"))
    sent = zones.sparkSession.sparkContext.broadcast({s: (np.sort(lo), np.sort(hi)) for s, (_, lo, hi) in bounds.items()})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            value = batch.column(1).to_numpy(zero_copy_only=False)
            for s, (low, high) in sent.value.items():
                hits = _hits(low, high, value)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(len(hits), s), pa.int64()), pa.array(hits, pa.int64())], ["probe_id", "segment_id", "hits"])

    return probes.where(F.col(key).isNotNull()).select("probe_id", key).mapInArrow(run, "probe_id long, segment_id long, hits long")


# filters for each stripe


def bloom_probes(bits_per_key: float) -> int:
    return max(1, min(30, round(bits_per_key * math.log(2))))


def bloom_payload(h1: np.ndarray, h2: np.ndarray, bits: int, probes: int) -> bytes:
    """Each key sets ``probes`` bits, whose places are h1 + i * h2."""
    out = np.zeros(bits, bool)
    a, b = h1.view(np.uint64), h2.view(np.uint64) | np.uint64(1)
    with np.errstate(over="ignore"):
        for i in range(probes):
            out[((a + np.uint64(i) * b) % np.uint64(bits)).astype(np.int64)] = True
    return np.packbits(out, bitorder="little").tobytes()


def bloom_test(payload: bytes, h1: np.ndarray, h2: np.ndarray, bits: int, probes: int) -> np.ndarray:
    raw = np.frombuffer(payload, np.uint8)
    hit = np.ones(len(h1), bool)
    a, b = h1.view(np.uint64), h2.view(np.uint64) | np.uint64(1)
    with np.errstate(over="ignore"):
        for i in range(probes):
            at = ((a + np.uint64(i) * b) % np.uint64(bits)).astype(np.int64)
            hit &= (raw[at >> 3] >> (at & 7).astype(np.uint8)) & 1 > 0
    return hit


def _mixed(h: np.ndarray, seed: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = h.view(np.uint64) + np.uint64(seed) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def xor_places(h: np.ndarray, third: int, fp_bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Three cells of each key, one in each third, and its fingerprint."""
    r = lambda k: (((h >> np.uint64(21 * k)) & np.uint64((1 << 21) - 1)) * np.uint64(third) >> np.uint64(21)).astype(np.int64) + k * third
    return np.stack([r(0), r(1), r(2)], 1), _mixed(h.view(np.int64), 77) & np.uint64((1 << fp_bits) - 1)


def xor_payload(h_fp: np.ndarray, fp_bits: int, seed: int = 0) -> tuple[bytes, int, int]:
    """Cells whose three-way exclusive or gives a key's fingerprint; (cells, cells of a third, seed that worked).

    Keys are peeled in rounds: those that have a cell for themselves go, which frees cells of others; then cells are filled in reverse.
    """
    third = max(1, math.ceil((1.23 * len(h_fp) + 32) / 3))
    for s in range(seed, seed + 100):
        cells, fp = xor_places(_mixed(h_fp, s), third, fp_bits)
        left, rounds = np.arange(len(h_fp)), []
        while len(left):
            count = np.bincount(cells[left].ravel(), minlength=3 * third)
            alone = count[cells[left]] == 1
            has = alone.any(1)
            if not has.any():
                break
            rounds.append((left[has], cells[left[has], alone[has].argmax(1)]))
            left = left[~has]
        if not len(left):
            out = np.zeros(3 * third, np.uint64)
            for keys, own in reversed(rounds):
                other = out[cells[keys, 0]] ^ out[cells[keys, 1]] ^ out[cells[keys, 2]] ^ out[own]
                out[own] = fp[keys] ^ other
            kind = np.uint8 if fp_bits <= 8 else "<u2" if fp_bits <= 16 else "<u4"
            return out.astype(kind).tobytes(), third, s
    raise ValueError("no seed lets the keys be peeled")


def xor_test(payload: bytes, h_fp: np.ndarray, third: int, fp_bits: int, seed: int) -> np.ndarray:
    kind = np.uint8 if fp_bits <= 8 else "<u2" if fp_bits <= 16 else "<u4"
    table = np.frombuffer(payload, kind).astype(np.uint64)
    cells, fp = xor_places(_mixed(h_fp, seed), third, fp_bits)
    return (table[cells[:, 0]] ^ table[cells[:, 1]] ^ table[cells[:, 2]]) == fp


def two_choice_payload(h_fp: np.ndarray, h1: np.ndarray, fp_bits: int, slots: int) -> tuple[bytes, int]:
    """A membership filter of fixed fingerprints whose other bucket follows from fingerprint and bucket; (cells, buckets). Zero marks an empty cell."""
    buckets = 1 << max(0, math.ceil(math.log2(assign.num_buckets(len(h_fp), slots, assign.LOAD_FACTORS.get(slots, 0.95)))))
    fp = (h_fp.view(np.uint64) % np.uint64((1 << fp_bits) - 1)).astype(np.int64) + 1
    for attempt in range(20):
        first = np.mod(h1, buckets)
        second = assign.partial_key_bucket(fp, first, buckets)
        # keys with one fingerprint and one pair of buckets are one entry
        _, lead = np.unique(np.stack([np.minimum(first, second), fp]), axis=1, return_index=True)
        try:
            a = assign.kicking(first[lead], second[lead], buckets, slots, np.random.default_rng(attempt))
            break
        except assign.TableFull:
            buckets *= 2
    else:
        raise assign.TableFull
    table = np.zeros((buckets, slots), np.uint8 if fp_bits <= 8 else np.uint16)
    table[a.bucket, a.slot()] = fp[lead]
    return table.tobytes(), buckets


def two_choice_test(payload: bytes, h_fp: np.ndarray, h1: np.ndarray, fp_bits: int, slots: int, buckets: int) -> np.ndarray:
    table = np.frombuffer(payload, np.uint8 if fp_bits <= 8 else np.uint16).reshape(buckets, slots)
    fp = (h_fp.view(np.uint64) % np.uint64((1 << fp_bits) - 1)).astype(np.int64) + 1
    first = np.mod(h1, buckets)
    second = assign.partial_key_bucket(fp, first, buckets)
    return ((table[first] == fp[:, None]) | (table[second] == fp[:, None])).any(1)


STRIPE_OF = ["segment_id", "column_name", "stripe_id"]


def stripe_filters(striped: DataFrame, columns: list[str], kind: str | tuple[str, ...] = "bloom", bits_per_key: float = 10, fp_bits: int = 8, slots: int = 4, seed: int = 0, keep_payload: bool = True, bits_total: dict[str, float] | None = None) -> DataFrame:
    """One filter for each stripe and column: ``bloom``, ``xor`` or ``two_choice``; of several kinds, one of each. Their answers are never short of a stripe.

    A group is one stripe's distinct keys, 65,536 at most of a column, which are one row. ``bits_total``: bits that all Bloom filters of a column may take together, such as the size of
    another index; each gets its share by its keys.
    """
    kinds = (kind,) if isinstance(kind, str) else tuple(kind)
    found = collect.stripe_keys(striped, columns)
    share: dict[str, float] = {}
    if bits_total:
        if kinds != ("bloom",):
            raise ValueError("only Bloom filters can be given a size")
        found = layout.saved(found, "stripe_keys")
        share = {r["column_name"]: bits_total[r["column_name"]] / r["n"] for r in found.groupBy("column_name").agg(F.sum(F.size("keys")).alias("n")).collect()}
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    schema = to_arrow_schema(_parse_datatype_string(FILTERS))

    def one(about: dict, h_fp: np.ndarray, h1: np.ndarray, h2: np.ndarray, kind: str) -> dict:
        n, probes, used = len(h_fp), 0, seed
        if kind == "bloom":
            each = share.get(about["column_name"], bits_per_key)
            cells, probes = max(8, round(each * n)) if share else max(64, round(each * n)), bloom_probes(each)
            payload, size = bloom_payload(h1, h2, cells, probes), cells
        elif kind == "xor":
            payload, cells, used = xor_payload(h_fp, fp_bits)
            size = 3 * cells * fp_bits
        else:
            payload, cells = two_choice_payload(h_fp, h1, fp_bits, slots)
            size = cells * slots * fp_bits
        return about | {"kind": kind, "num_keys": n, "size_bits": size, "zstd_bytes": len(zstandard.ZstdCompressor(level=1).compress(payload)), "slots": cells, "probes": probes, "seed": used, "payload": payload if keep_payload else b""}

    def run(t: pa.Table) -> pa.Table:
        rows = t.select(STRIPE_OF).to_pylist()
        return pa.Table.from_pylist([one(r, *(_values(t, n, i) for n in ("h_fp", "h_1", "h_2")), k) for i, r in enumerate(rows) for k in kinds], schema=schema)

    # all columns of a stripe are one group, as the keys are dealt out like that already
    return K.hashed_sets(found, seed=seed).drop("keys").groupBy("segment_id", "stripe_id").applyInArrow(run, FILTERS)


def _values(t: pa.Table, column: str, row: int) -> np.ndarray:
    """The values of a list column's row."""
    return t.column(column)[row].values.to_numpy()


def filter_test(r: dict, h_fp: np.ndarray, h1: np.ndarray, h2: np.ndarray, fp_bits: int = 8, slots: int = 4) -> np.ndarray:
    """Which keys a stripe's filter may hold."""
    if r["kind"] == "bloom":
        return bloom_test(r["payload"], h1, h2, r["slots"], r["probes"])
    if r["kind"] == "xor":
        return xor_test(r["payload"], h_fp, r["slots"], fp_bits, r["seed"])
    return two_choice_test(r["payload"], h_fp, h1, fp_bits, slots, r["slots"])


def filter_hits(filters: DataFrame, asked: DataFrame, fp_bits: int = 8, slots: int = 4, seed: int = 0) -> DataFrame:
    """(probe_id, segment_id, column_name, stripe_id): those of the keys of ``collect.stripe_keys`` that their own stripe's filter, one for each stripe and column, may hold.

    ``filter_lookup`` tests each key with every stripe; for what a filter misses, its own stripes are enough, as no other one can be missed.
    """
    hits = "probe_id long, segment_id long, column_name string, stripe_id int"
    schema = pa.schema([("probe_id", pa.int64()), ("segment_id", pa.int64()), ("column_name", pa.string()), ("stripe_id", pa.int32())])
    ids = F.transform("keys", lambda k: F.xxhash64("column_name", k)).alias("probe_id")
    sent = K.hashed_sets(asked, seed=seed).select(*STRIPE_OF, ids, "h_fp", "h_1", "h_2")

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out, of = [schema.empty_table()], {r["column_name"]: r for r in left.to_pylist()}
        for i, name in enumerate(right.column("column_name").to_pylist()):
            if name in of:
                r = of[name]
                got = _values(right, "probe_id", i)[filter_test(r, *(_values(right, n, i) for n in ("h_fp", "h_1", "h_2")), fp_bits, slots)]
                out.append(pa.Table.from_arrays([pa.array(got, pa.int64()), *(pa.repeat(pa.scalar(r[f.name], f.type), len(got)) for f in list(schema)[1:])], schema=schema))
        return pa.concat_tables(out)

    # all columns of a stripe meet in one group, as the keys are dealt out like that already
    by = ["segment_id", "stripe_id"]
    return filters.groupBy(*by).cogroup(sent.groupBy(*by)).applyInArrow(run, hits)


def filter_lookup(filters: DataFrame, probes: DataFrame, fp_bits: int = 8, slots: int = 4, seed: int = 0, max_probes: int = 200_000) -> DataFrame:
    """(probe_id, segment_id, column_name, stripes) of (probe_id, key_repr): every stripe's filter is tested with every probe; with a column_name, that column's filters."""
    named = [c for c in ("column_name",) if c in probes.columns]
    asked = probes.where("key_repr is not null").select("probe_id", "key_repr", *named)
    rows = asked.limit(max_probes + 1).collect()
    if len(rows) > max_probes:
        raise ValueError(f"more than {max_probes} probes")
    spark = filters.sparkSession
    got = K.hashes(spark.createDataFrame(rows, asked.schema), "key_repr", seed).toArrow() if rows else None
    by_column: dict[str | None, dict] = {}
    column = np.array(got.column("column_name").to_pylist()) if got is not None and named else None
    for c in [] if got is None else sorted(set(column.tolist())) if named else [None]:
        own = got if c is None else got.take(pa.array(np.flatnonzero(column == c)))
        by_column[c] = {n: own.column(n).to_numpy() for n in ("probe_id", "h_fp", "h_1", "h_2")}
    sent, keyed = spark.sparkContext.broadcast(by_column), bool(named)
    schema = pa.schema([("probe_id", pa.int64()), ("segment_id", pa.int64()), ("column_name", pa.string()), ("stripe_id", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                p = sent.value.get(r["column_name"] if keyed else None)
                if p is None:
                    continue
                hit = filter_test(r, p["h_fp"], p["h_1"], p["h_2"], fp_bits, slots)
                ids = p["probe_id"][hit]
                if len(ids):
                    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array([r["segment_id"]] * len(ids), pa.int64()), pa.array([r["column_name"]] * len(ids)), pa.array([r["stripe_id"]] * len(ids), pa.int32())], schema=schema)

    hits = filters.mapInArrow(run, "probe_id long, segment_id long, column_name string, stripe_id int")
    return hits.groupBy("probe_id", "segment_id", "column_name").agg(F.sort_array(F.collect_list("stripe_id")).alias("stripes"))


# others


def single_location_filter(striped: DataFrame, column: str, fp_bits: int = 8, seed: int = 0, family: str = "xx64") -> DataFrame:
    """(key_repr, newest, in_overflow): each key's one newest stripe; what a filter of single locations can tell. Keys whose short fingerprint isn't theirs alone are kept whole in an overflow.

    Right only where keys occur in one stripe each.
    """
    newest = K.hashes(collect.key_occurrences(striped, [column]).where("key_repr is not null").groupBy("key_repr").agg(F.max(F.struct("segment_id", "stripe_id")).alias("newest")), "key_repr", seed, family)
    fp = K.low_bits(F.col("h_fp"), F.lit(fp_bits))
    shared = newest.groupBy(fp.alias("fp")).agg(F.count("*").alias("n"))
    return newest.withColumn("fp", fp).join(shared, "fp").select("key_repr", "newest", (F.col("n") > 1).alias("in_overflow"))


def row_index(df: DataFrame, column: str, path: str, row: str | list[str] = "_row", kind: str = "ordered", buckets: int = 16) -> DataFrame:
    """Exact pointers to rows: (key, row), written sorted by key, or in hashed buckets. The sorted one is read by the row groups' ranges, the hashed one by its bucket.

    ``row``: the column, or columns, that say where a row is; they keep their names but for a single one, which is called row.
    """
    where = [F.col(row).alias("row")] if isinstance(row, str) else [F.col(c) for c in row]
    pairs = df.select(F.col(column).alias("key"), *where).where("key is not null")
    if kind == "ordered":
        pairs.repartitionByRange("key").sortWithinPartitions("key").write.option("compression", "zstd").option("parquet.block.row.count.limit", 8192).parquet(path)
    else:
        pairs = pairs.withColumn("bucket", F.pmod(F.xxhash64("key"), F.lit(buckets)).cast("int"))
        pairs.repartition("bucket").sortWithinPartitions("bucket", "key").write.option("compression", "zstd").partitionBy("bucket").parquet(path)
    return df.sparkSession.read.parquet(path)


def row_index_lookup(index: DataFrame, keys: list, kind: str = "ordered", buckets: int = 16) -> DataFrame:
    """(key, row) of some keys, given as literals so that the scan skips the rest."""
    hit = F.col("key").isin(keys)
    if kind == "hashed":
        of = index.sparkSession.createDataFrame([(k,) for k in keys], index.select("key").schema).select(F.pmod(F.xxhash64("key"), F.lit(buckets)).cast("int")).distinct()
        hit = hit & F.col("bucket").isin([r[0] for r in of.collect()])
    return index.where(hit).drop("bucket")


def stored_bytes(df: DataFrame, part: str = "") -> int:
    """Bytes of the files that ``df`` reads, of those with ``part`` in their path, as their file system tells."""
    jvm, conf = df.sparkSession._jvm, df.sparkSession._jsc.hadoopConfiguration()
    paths = (jvm.org.apache.hadoop.fs.Path(f) for f in df.inputFiles() if part in f)
    return sum(p.getFileSystem(conf).getFileStatus(p).getLen() for p in paths)


def full_scan(df: DataFrame, predicate: Column) -> DataFrame:
    return df.where(predicate)
