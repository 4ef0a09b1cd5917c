"""The fingerprint-stripe index: a two-choice table of short key fingerprints, each tied to a bitmap of the stripes that hold the key.

One index for each segment and column; where that would get too large (``MAX_BITS`` and so on), its keys are dealt out to parts, each an index over all stripes of the
segment. A key is looked up in its own part only, so the answers are the same. ``build`` gives the relational form (a row for each entry) or the packed form (a row for each index);
lookups of both give the same stripes: exactly those of a key that occurs, and for other keys a share of the stripes that stays under the target.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import keys as K
from ..functions.bits import low_mask
from . import assign, bitmaps, collect, fingerprint, layout, packing

ENTRIES = "segment_id long, column_name string, bucket int, slot int, is_primary boolean, fp_bits int, fingerprint long, stripes array<int>, overflow_key string, overflow_hash long, density double, num_buckets int, seed long, family string, num_stripes int, part int, parts int"
CATALOG = (
    "segment_id long, column_name string, num_stripes int, num_keys long, num_buckets long, slots_per_bucket int, load_factor double, target_scan_rate double, seed long, family string, collisions string, primary_ratio double, table_density double, attempts int, kicks long, avg_fp_bits double, "
    "blocks array<struct<width:int,count:int,active:boolean,payload:binary>>, block_bitmaps array<struct<nbits:int,bits:binary,ranks:array<int>>>, "
    "global_bitmap struct<scheme:string,nbits:long,run_lengths:binary,payload:binary,count:long,stream_bits:long,skips:array<struct<covered:int,consumed:int>>>, "
    "overflow array<struct<key:string,hash:long,stripes:array<int>>>, "
    "size_bits struct<blocks:long,block_bitmaps:long,ranks:long,bitmap:long,skips:long,overflow:long,total:long>, zstd_bytes long, "
    "profile struct<assign_ns:long,bits_ns:long,pack_ns:long,bitmap_ns:long,zstd_ns:long>, part int, parts int"
)
#: What an index belongs to, and what its keys are grouped by.
INDEX = ["segment_id", "column_name", "part"]
#: What a part of an index has at most, about: bits of its bitmap, keys, and stripes of all keys together.
MAX_BITS, MAX_KEYS, MAX_STRIPES = 1 << 26, 1 << 17, 1 << 22


@dataclass(frozen=True)
class Config:
    target_scan_rate: float = 0.01
    slots: int = 1
    load_factor: float | None = None
    assignment: str = "biased"
    collisions: str = "variable"  # variable, union, overflow_keys or overflow_hashes
    fp_bits: int = 8  # of all fingerprints where their length doesn't vary
    bitmaps: str = "auto"
    aggregate: str = "sum"  # or mean: how a bucket's scan rate follows from its entries'
    scope: str = "union"  # or primary_only: which keys a bucket tells apart
    family: str = "xx64"
    seed: int = 0
    compress: bool = True

    def load(self) -> float:
        return self.load_factor or assign.LOAD_FACTORS.get(self.slots, 0.95)


@dataclass
class Table:
    """Everything of one index before packing; arrays over the keys."""

    a: assign.Assignment
    slot: np.ndarray
    bits: np.ndarray  # of each key's bucket
    fp: np.ndarray
    table_density: float
    assign_ns: int = 0
    bits_ns: int = 0


def make_table(h_fp: np.ndarray, h1: np.ndarray, h2: np.ndarray, density: np.ndarray, c: Config, seed: int, a: assign.Assignment | None = None) -> Table:
    """Assigns keys, in the given order, and sizes their fingerprints. Hashes are signed 64-bit numbers. ``a``: the assignment, if it is there already."""
    began = time.perf_counter_ns()
    a = assign.with_retry(c.assignment, h1, h2, c.slots, c.load(), seed) if a is None else a
    assigned = time.perf_counter_ns()
    n = a.buckets
    first = np.mod(h1, n)
    table_density = len(np.unique(a.bucket)) / n
    if c.collisions == "variable":
        bits = fingerprint.collision_free_bits(h_fp, first, a.bucket, n, c.scope)
        summed = np.bincount(a.bucket, density, n)
        count = np.bincount(a.bucket, minlength=n)
        if c.aggregate == "mean":
            summed = summed / np.maximum(count, 1)
        bits = fingerprint.bits_for_scan_rate(bits, summed, table_density, c.target_scan_rate)
        bits = np.where(count > 0, np.minimum(bits, K.BITS[c.family]), 0)
    else:
        bits = np.full(n, c.fp_bits, np.int64)
    own = bits[a.bucket]
    out = Table(a, a.slot(), own, h_fp.view(np.uint64) & low_mask(own), table_density, assigned - began)
    out.bits_ns = time.perf_counter_ns() - assigned
    return out


def union_homes(first: np.ndarray, bucket: np.ndarray, place: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, place) of the entry that each key shares when equal fingerprints are united.

    A lookup stops at the primary bucket's match, so a secondary resident whose fingerprint stands in its primary bucket is united with that entry; and so on until none is left.
    """
    home, fps = bucket.copy(), fp.tolist()
    while True:
        there = set(zip(home.tolist(), fps, strict=True))
        move = [i for i in np.flatnonzero(home != first).tolist() if (int(first[i]), fps[i]) in there]
        if not move:
            break
        home[move] = first[move]
    lead: dict[tuple[int, int], int] = {}
    for b, f, p in zip(bucket.tolist(), fps, place.tolist(), strict=True):
        lead[b, f] = min(lead.get((b, f), p), p)
    return home, np.array([lead[k] for k in zip(home.tolist(), fps, strict=True)], np.int64)


def reseeded(keys: list[str], h: list[np.ndarray], c: Config, max_reseeds: int = 40) -> tuple[int, list[np.ndarray]]:
    """The seed, and the three hashes of each key under it. Where two keys have one fingerprint hash, which hardly ever happens, other seeds are tried."""
    seed = c.seed
    while c.collisions != "union" and len(np.unique(h[0])) < len(keys):
        seed += 1
        if seed > c.seed + max_reseeds:
            raise ValueError(f"keys with one hash under {max_reseeds} seeds")
        h = [np.fromiter((K.hash_text(k, seed, use, c.family) for k in keys), np.int64, len(keys)) for use in range(3)]
    return seed, h


def parted(striped: DataFrame, columns: list[str], c: Config) -> DataFrame:
    """(segment_id, column_name, num_rows, num_stripes, parts): a row for each segment and column. The number of parts follows from an estimate of the column's distinct keys."""
    kinds = [striped.schema[n].dataType for n in columns]
    keys = [F.approx_count_distinct(K.canonical(F.col(n), k).cast("string")).alias(f"_keys_{i}") for i, (n, k) in enumerate(zip(columns, kinds, strict=True))]
    sizes = striped.groupBy("segment_id").agg(F.count("*").alias("num_rows"), (F.max("stripe_id") + 1).alias("num_stripes"), *keys)
    each = F.explode(F.array(*[F.struct(F.lit(n).alias("column_name"), F.col(f"_keys_{i}").alias("keys")) for i, n in enumerate(columns)])).alias("c")
    rows = sizes.select("segment_id", "num_rows", "num_stripes", each)
    spans = F.col("c.keys").cast("double") * F.col("num_stripes")
    most = MAX_BITS // 8 if c.bitmaps in ("raw", "dedup") else MAX_BITS  # these keep the bits as they are
    parts = F.greatest(F.lit(1), *[F.ceil(x).cast("int") for x in (spans / c.load() / most, F.col("c.keys") / MAX_KEYS, F.least(spans, F.col("num_rows")) / MAX_STRIPES)])
    return rows.select("segment_id", "c.column_name", "num_rows", "num_stripes", parts.alias("parts"))


def prepared(striped: DataFrame, columns: list[str], c: Config, keys: DataFrame | None = None) -> DataFrame:
    """Input of the build: a row for each key of each segment and column. ``keys``: the columns' ``collect.key_stripes``, if they are there already."""
    sizes = parted(striped, columns, c)
    # a row for each segment and column, some 50 bytes
    found = (collect.key_stripes(striped, columns) if keys is None else keys).join(F.broadcast(sizes.select("segment_id", "column_name", "parts")), ["segment_id", "column_name"])
    found = K.hashes(found.withColumn("part", K.part_of(F.col("key_repr"), F.col("parts"))).drop("parts"), "key_repr", c.seed, c.family)
    # a segment whose column is null throughout gets an index, too, an empty one; a missing index would mean that nothing is known of the segment
    every = sizes.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    # a group here is a part of a segment's index, bounded whatever the size of the table and of its files
    return every.join(found, INDEX, "left")


def _columns(t: pa.Table) -> dict:
    stripes = t.column("stripes").combine_chunks()
    offsets = stripes.offsets.to_numpy() if len(stripes) else np.zeros(1, np.int64)
    return {
        "h_fp": t.column("h_fp").to_numpy(),
        "h_1": t.column("h_1").to_numpy(),
        "h_2": t.column("h_2").to_numpy(),
        "key": t.column("key_repr").to_pylist(),
        "stripes": stripes.values.to_numpy()[offsets[0] : offsets[-1]] if len(stripes) else np.empty(0, np.int64),
        "counts": np.diff(offsets),
        "offsets": offsets - offsets[0],
    }


def _entries(t: pa.Table, c: Config) -> tuple[dict, Table, np.ndarray, dict]:
    """The keys in a fixed order, the table, which keys go to the overflow, and timings."""
    about = {"num_stripes": t.column("num_stripes")[0].as_py(), "num_rows": t.column("num_rows")[0].as_py(), "segment": t.column("segment_id")[0].as_py(), "column": t.column("column_name")[0].as_py(), "part": t.column("part")[0].as_py(), "parts": t.column("parts")[0].as_py()}
    t = t.filter(pc.is_valid(t.column("key_repr")))
    seed, h = reseeded(t.column("key_repr").to_pylist(), [t.column(n).to_numpy() for n in ("h_fp", "h_1", "h_2")], c)
    for n, x in zip(("h_fp", "h_1", "h_2"), h, strict=True):
        t = t.set_column(t.schema.get_field_index(n), n, pa.array(x))
    # whatever order the shuffle brings, the table is the same
    order = np.lexsort((t.column("key_repr").to_numpy(zero_copy_only=False).astype(str), h[1], h[0]))
    t = t.take(pa.array(order))
    k = _columns(t)
    stripes = about["num_stripes"]
    table = make_table(k["h_fp"], k["h_1"], k["h_2"], k["counts"] / stripes, c, seed)
    spent = {"assign_ns": table.assign_ns, "bits_ns": table.bits_ns}
    over = np.zeros(len(table.fp), bool)
    if c.collisions.startswith("overflow"):
        # a key goes to the overflow if a lookup of it could meet another key's equal fingerprint in one of its buckets
        n = table.a.buckets
        first, second = np.mod(k["h_1"], n), np.mod(k["h_2"], n)
        held: dict[tuple[int, int], list[int]] = {}
        for i, (b, f) in enumerate(zip(table.a.bucket.tolist(), table.fp.tolist(), strict=True)):
            held.setdefault((b, f), []).append(i)
        for i, (b1, b2, at, f) in enumerate(zip(first.tolist(), second.tolist(), table.a.bucket.tolist(), table.fp.tolist(), strict=True)):
            rivals = [x for x in held.get((b1, f), ()) if x != i] + ([x for x in held.get((b2, f), ()) if x != i] if at == b2 else [])
            over[i] = bool(rivals)
    return k | about | {"seed": seed}, table, over, spent


def build_entries(striped: DataFrame, columns: list[str], c: Config = Config()) -> DataFrame:
    """The relational form: a row for each entry of each index.

    With ``collisions="union"`` equal fingerprints of a bucket share the union of their bitmaps. With an overflow, entries whose lookups could meet another's fingerprint
    are told by key or by hash (bucket -1).
    """
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    schema = to_arrow_schema(_parse_datatype_string(ENTRIES))

    def run(t: pa.Table) -> pa.Table:
        k, table, over, _ = _entries(t, c)
        sets = [k["stripes"][a:b] for a, b in zip(k["offsets"][:-1], k["offsets"][1:], strict=True)]
        n = len(sets)
        hashed = c.collisions == "overflow_hashes"
        bucket, slot = table.a.bucket, table.slot
        if c.collisions == "union":
            bucket, place = union_homes(np.mod(k["h_1"], table.a.buckets), bucket, bucket * c.slots + slot, table.fp)
            slot = place % c.slots
        out = {
            "segment_id": [k["segment"]] * n,
            "column_name": [k["column"]] * n,
            "bucket": np.where(over, -1, bucket),
            "slot": slot,
            "is_primary": table.a.primary,
            "fp_bits": table.bits,
            "fingerprint": table.fp.view(np.int64),
            "stripes": sets,
            "overflow_key": [x if o and not hashed else None for x, o in zip(k["key"], over, strict=True)],
            "overflow_hash": [int(x) if o and hashed else None for x, o in zip(k["h_fp"], over, strict=True)],
            "density": k["counts"] / k["num_stripes"],
            "num_buckets": [table.a.buckets] * n,
            "seed": [k["seed"]] * n,
            "family": [c.family] * n,
            "num_stripes": [k["num_stripes"]] * n,
            "part": [k["part"]] * n,
            "parts": [k["parts"]] * n,
        }
        return pa.table([pa.array(out[f.name], type=f.type) for f in schema], schema=schema)

    rows = prepared(striped, columns, c)
    entries = rows.groupBy(*INDEX).applyInArrow(run, ENTRIES)
    if c.collisions == "union":
        shared = ["segment_id", "column_name", "bucket", "fp_bits", "fingerprint", "num_buckets", "seed", "family", "num_stripes", "part", "parts"]
        entries = entries.groupBy(*shared).agg(F.min("slot").alias("slot"), F.max("is_primary").alias("is_primary"), F.sort_array(F.array_distinct(F.flatten(F.collect_list("stripes")))).alias("stripes"))
        entries = entries.withColumns({"overflow_key": F.lit(None).cast("string"), "overflow_hash": F.lit(None).cast("long"), "density": F.lit(None).cast("double")}).select(*schema.names)
    return entries


def build(striped: DataFrame, columns: list[str], c: Config = Config(), keys: DataFrame | None = None) -> DataFrame:
    """The packed form: the catalogue, a row for each index, with its size, the share of each part, and how long each step took. ``keys`` as in ``prepared``."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    schema = to_arrow_schema(_parse_datatype_string(CATALOG))

    def run(t: pa.Table) -> pa.Table:
        return pa.Table.from_pylist([pack_index(t, c)], schema=schema)

    return prepared(striped, columns, c, keys).groupBy(*INDEX).applyInArrow(run, CATALOG)


SIZES = "segment_id long, column_name string, part int, target_scan_rate double, size_bits long, zstd_bytes long"


def target_sizes(striped: DataFrame, columns: list[str], targets: tuple[float, ...], keys: DataFrame | None = None) -> DataFrame:
    """``SIZES`` of the indexes that ``build`` makes for each target. Keys are collected, dealt out and assigned to buckets once, as only fingerprints' lengths depend on the target."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    schema = to_arrow_schema(_parse_datatype_string(SIZES))

    def run(t: pa.Table) -> pa.Table:
        k, table, over, spent = _entries(t, Config())
        rows = []
        for x in targets:
            c = Config(target_scan_rate=x)
            own = make_table(k["h_fp"], k["h_1"], k["h_2"], k["counts"] / k["num_stripes"], c, k["seed"], table.a)
            row = _packed(k, own, over, dict(spent), c)
            rows.append({n: row[n] for n in ("segment_id", "column_name", "part", "zstd_bytes")} | {"target_scan_rate": x, "size_bits": row["size_bits"]["total"]})
        return pa.Table.from_pylist(rows, schema=schema)

    return prepared(striped, columns, Config(), keys).groupBy(*INDEX).applyInArrow(run, SIZES)


SIZE_BITS = "size_bits struct<blocks:long,block_bitmaps:long,ranks:long,bitmap:long,skips:long,overflow:long,total:long>"
DESCRIBED = f"segment_id long, column_name string, part int, num_keys long, num_buckets long, slots_per_bucket int, load_factor double, primary_ratio double, table_density double, {SIZE_BITS}, buckets array<int>, is_primary array<boolean>"


def described(striped: DataFrame, columns: list[str], c: Config = Config(compress=False)) -> DataFrame:
    """What ``build`` states of each index, without what lookups need, and of its entries the bucket and whether it is the key's primary one; in one build, so keys are collected and assigned once.

    An index here is a part, so its entries are bounded, about ``MAX_KEYS``.
    """
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    schema = to_arrow_schema(_parse_datatype_string(DESCRIBED))

    def run(t: pa.Table) -> pa.Table:
        k, table, over, spent = _entries(t, c)
        row = _packed(k, table, over, spent, c) | {"buckets": np.where(over, -1, table.a.bucket), "is_primary": table.a.primary}
        return pa.Table.from_pylist([{n: row[n] for n in schema.names}], schema=schema)

    return prepared(striped, columns, c).groupBy(*INDEX).applyInArrow(run, DESCRIBED)


def pack_index(t: pa.Table, c: Config) -> dict:
    return _packed(*_entries(t, c), c)


def _packed(k: dict, table: Table, over: np.ndarray, spent: dict, c: Config) -> dict:
    began = time.perf_counter_ns()
    stripes, slots = k["num_stripes"], c.slots
    place = table.a.bucket * slots + table.slot
    if c.collisions == "union":
        _, place = union_homes(np.mod(k["h_1"], table.a.buckets), table.a.bucket, place, table.fp)
    total = table.a.buckets * slots
    width, fp = np.full(total, packing.EMPTY, np.int64), np.zeros(total, np.uint64)
    kept = ~over
    width[place[kept]], fp[place[kept]] = table.bits[kept], table.fp[kept]
    blocks, block_maps = packing.pack_blocks(width, fp)
    spent["pack_ns"] = time.perf_counter_ns() - began
    began = time.perf_counter_ns()
    owner = np.repeat(np.arange(len(place)), k["counts"])
    in_table = kept[owner]
    positions = np.unique(place[owner[in_table]] * stripes + k["stripes"][in_table])
    encoded = bitmaps.encode(positions, total * stripes, c.bitmaps, stripes)
    spent["bitmap_ns"] = time.perf_counter_ns() - began
    overflow = [{"key": k["key"][i] if c.collisions == "overflow_keys" else None, "hash": int(k["h_fp"][i]) if c.collisions == "overflow_hashes" else None, "stripes": k["stripes"][k["offsets"][i] : k["offsets"][i + 1]].tolist()} for i in np.flatnonzero(over)]
    size = packing.size_bits(blocks, block_maps) | {"bitmap": encoded.size_bits(), "skips": encoded.skip_bits(), "overflow": sum((8 * len(o["key"].encode()) if o["key"] is not None else 64) + stripes for o in overflow)}
    size["total"] = sum(size.values())
    began = time.perf_counter_ns()
    parts = b"".join([*(b.payload for b in blocks), *(m.bits for m in block_maps), *(m.ranks.tobytes() for m in block_maps), encoded.tokens, encoded.payload, encoded.covered.astype("<u4").tobytes(), encoded.consumed.astype("<u4").tobytes(), *(repr(o).encode() for o in overflow)])
    zipped = len(zstandard.ZstdCompressor(level=1).compress(parts)) + 8 * len(blocks) if c.compress else 0
    spent["zstd_ns"] = time.perf_counter_ns() - began
    return {
        "segment_id": k["segment"], "column_name": k["column"], "num_stripes": stripes, "num_keys": len(place), "num_buckets": table.a.buckets, "slots_per_bucket": slots,
        "load_factor": len(place) / total, "target_scan_rate": c.target_scan_rate, "seed": k["seed"], "family": c.family, "collisions": c.collisions, "primary_ratio": table.a.primary_ratio, "table_density": table.table_density,
        "attempts": table.a.attempts, "kicks": table.a.kicks, "avg_fp_bits": float(table.bits.mean()) if len(table.bits) else 0.0,
        "blocks": [{"width": max(0, b.width), "count": b.count, "active": b.active, "payload": b.payload} for b in blocks],
        "block_bitmaps": [{"nbits": m.nbits, "bits": m.bits, "ranks": m.ranks.astype(np.int32).tolist()} for m in block_maps],
        "global_bitmap": {"scheme": encoded.scheme, "nbits": encoded.nbits, "run_lengths": encoded.tokens, "payload": encoded.payload, "count": encoded.count, "stream_bits": encoded.stream_bits, "skips": [{"covered": int(a), "consumed": int(b)} for a, b in zip(encoded.covered, encoded.consumed, strict=True)]},
        "overflow": overflow, "size_bits": size, "zstd_bytes": zipped, "profile": spent, "part": k["part"], "parts": k["parts"],
    }


class Packed:
    """A catalogue row, ready for lookups."""

    def __init__(self, row: dict):
        self.segment, self.column, self.stripes, self.buckets, self.slots = row["segment_id"], row["column_name"], row["num_stripes"], row["num_buckets"], row["slots_per_bucket"]
        self.seed, self.family = row["seed"], row.get("family", "xx64")
        self.part, self.parts = row.get("part") or 0, row.get("parts") or 1
        self.blocks = [packing.Block(b["width"], b["count"], b["active"], b["payload"]) for b in row["blocks"]]
        self.maps = [packing.BlockBitmap(m["nbits"], m["bits"], np.array(m["ranks"], np.uint32)) for m in row["block_bitmaps"]]
        g = row["global_bitmap"]
        self.bitmap = bitmaps.Encoded(g["scheme"], g["nbits"], g["run_lengths"], g["payload"], np.array([s["covered"] for s in g["skips"]], np.int64), np.array([s["consumed"] for s in g["skips"]], np.int64), g["count"], g["stream_bits"])
        self.positions: np.ndarray | None = None
        self.over = {o["key"] if o["key"] is not None else o["hash"]: o["stripes"] for o in row["overflow"] or ()}
        self.over_by_key = row["collisions"] == "overflow_keys"

    def slot_of(self, h_fp: np.ndarray, h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
        """The slot of the first match of each key, primary bucket first, or -1. Secondary buckets are looked at for the rest only."""
        found = np.full(len(h_fp), -1, np.int64)
        for h in (h1, h2):
            open_ = np.flatnonzero(found < 0)
            base = np.mod(h[open_], self.buckets) * self.slots
            for s in range(self.slots):
                left = np.flatnonzero(found[open_] < 0)
                at = base[left] + s
                width, fp = packing.fingerprint_at(self.blocks, self.maps, at)
                hit = (width >= 0) & ((h_fp[open_[left]].view(np.uint64) & low_mask(np.maximum(width, 0))) == fp)
                found[open_[left[hit]]] = at[hit]
        return found

    def stripes_at(self, slot: int) -> np.ndarray:
        return np.flatnonzero(bitmaps.slice_bits(self.bitmap, int(slot) * self.stripes, self.stripes))

    def stripes_of(self, keys: list[str]) -> set[int]:
        """Candidate stripes of any of the keys, hashed here; of those that belong to this part."""
        keys = [k for k in keys if self.parts == 1 or K.hash_text(k, 0, K.PART_USE) % self.parts == self.part]
        h = [np.fromiter((K.hash_text(k, self.seed, use, self.family) for k in keys), np.int64, len(keys)) for use in range(3)]
        return {int(s) for found in self.lookup(keys, *h) for s in found} if keys else set()

    def sets_at(self, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(stripes of all slots one after the other, how many each has); slot -1 has none. Where many are asked for, the bitmap is decoded once instead of slice by slice."""
        if len(slots) * 16 < self.buckets * self.slots:
            each = [self.stripes_at(s) if s >= 0 else np.empty(0, np.int64) for s in slots.tolist()]
            return np.concatenate([np.empty(0, np.int64), *each]), np.array([len(x) for x in each], np.int64)
        if self.positions is None:
            self.positions = bitmaps.positions_of(self.bitmap)
        begin, end = np.searchsorted(self.positions, [slots * self.stripes, (slots + 1) * self.stripes])
        count = np.where(slots >= 0, end - begin, 0)
        return self.positions[bitmaps.spans(begin, count)] - np.repeat(slots * self.stripes, count), count

    def lookup(self, keys: list[str | None], h_fp: np.ndarray, h1: np.ndarray, h2: np.ndarray) -> list[list[int]]:
        """A list of stripes for each key."""
        stripes, count = self.lookup_sets(keys, h_fp, h1, h2)
        return [x.tolist() for x in np.split(stripes, np.cumsum(count)[:-1])] if len(count) else []

    def lookup_sets(self, keys: list[str | None], h_fp: np.ndarray, h1: np.ndarray, h2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(stripes of all keys one after the other, how many each has). Keys of the overflow have theirs from there."""
        slots = self.slot_of(h_fp, h1, h2)
        if not self.over:
            return self.sets_at(slots)
        told = [self.over.get(name) for name in (keys if self.over_by_key else h_fp.tolist())]
        stripes, count = self.sets_at(np.where([x is None for x in told], slots, -1))
        each = [own if x is None else np.array(x, np.int64) for x, own in zip(told, np.split(stripes, np.cumsum(count)[:-1]), strict=True)] if told else []
        return np.concatenate([stripes[:0], *each]), np.array([len(x) for x in each], np.int64)


def canonical_probes(probes: DataFrame, key: Column, kind, extra: tuple[str, ...] = ("probe_id",)) -> DataFrame:
    """(extra..., key_repr) of probes whose key is cast to the column's type; keys that the type can't hold become null and match nothing."""
    return probes.select(*extra, K.canonical(key.try_cast(kind) if hasattr(key, "try_cast") else key.cast(kind), kind).cast("string").alias("key_repr"))


#: Probes that a packed lookup sends to all executors at most, about 60 bytes each; larger sets take the relational way.
MAX_PROBES = 200_000


def lookup(catalog: DataFrame, probes: DataFrame, max_probes: int = MAX_PROBES) -> DataFrame:
    """(probe_id, segment_id, column_name, stripes) of (probe_id, key_repr) against every index of the packed catalogue; with a column_name, against that column's.

    Rows without stripes are left out; null keys match nothing. The probes are counted first, and more than ``max_probes`` are refused: use ``lookup_entries``.
    Indexes of one catalogue may differ in seed and hash family.
    """
    named = [c for c in ("column_name",) if c in probes.columns]
    asked = probes.where("key_repr is not null").select("probe_id", "key_repr", *named)
    rows = asked.limit(max_probes + 1).collect()
    if len(rows) > max_probes:
        raise ValueError(f"more than {max_probes} probes; look them up in the relational form")
    spark = catalog.sparkSession
    kinds = [(r["seed"], r["family"]) for r in catalog.select("seed", "family").distinct().collect()]
    small = spark.createDataFrame(rows, asked.schema) if rows else None
    hashed: dict[tuple, dict] = {}
    for seed, family in kinds if rows else ():
        got = K.hashes(small, "key_repr", seed, family).withColumn("h_part", K.hash_of(F.col("key_repr"), 0, K.PART_USE)).toArrow()
        column = np.array(got.column("column_name").to_pylist()) if named else None
        for c in sorted(set(column.tolist())) if named else [None]:
            own = got if c is None else got.take(pa.array(np.flatnonzero(column == c)))
            hashed[seed, family, c] = {"probe": own.column("probe_id").to_numpy(), "key": own.column("key_repr").to_numpy(zero_copy_only=False)} | {n: own.column(n).to_numpy() for n in ("h_fp", "h_1", "h_2", "h_part")}
    sent = spark.sparkContext.broadcast(hashed)
    by_column = bool(named)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):  # one index at a time: some are large
                row = batch.slice(i, 1).to_pylist()[0]
                p = sent.value.get((row["seed"], row["family"], row["column_name"] if by_column else None))
                if p is None:
                    continue
                index = Packed(row)
                if index.parts > 1:
                    own = np.flatnonzero(np.mod(p["h_part"], index.parts) == index.part)
                    p = {n: x[own] for n, x in p.items()}
                yield from _answers(index, p["probe"], p["key"], p["h_fp"], p["h_1"], p["h_2"])

    return catalog.select(*NEEDED).mapInArrow(run, ANSWERS)


#: Columns of the catalogue that lookups need, and what they return.
NEEDED = ["segment_id", "column_name", "num_stripes", "num_buckets", "slots_per_bucket", "seed", "family", "collisions", "blocks", "block_bitmaps", "global_bitmap", "overflow", "part", "parts"]
ANSWERS = "probe_id long, segment_id long, column_name string, stripes array<int>"


def _answers(index: Packed, probe: np.ndarray, key: np.ndarray, *h: np.ndarray, most: int = 10_000) -> Iterator[pa.RecordBatch]:
    """The probes that match stripes, ``most`` probes at a time."""
    schema = pa.schema([("probe_id", pa.int64()), ("segment_id", pa.int64()), ("column_name", pa.string()), ("stripes", pa.list_(pa.int32()))])
    for at in range(0, len(probe), most):
        stripes, count = index.lookup_sets(key[at : at + most], *(x[at : at + most] for x in h))
        hit = np.flatnonzero(count)
        if len(hit):
            sets = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(count[hit])]), pa.int32()), pa.array(stripes, pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(probe[at : at + most][hit]), pa.array(np.full(len(hit), index.segment), pa.int64()), pa.array([index.column] * len(hit)), sets.cast(schema[3].type)], schema=schema)


def lookup_all(catalog: DataFrame, probes: DataFrame) -> DataFrame:
    """``lookup`` for probe sets of any size: they are dealt out to the parts of the indexes that hold their keys. A catalogue row and its probes meet in one group.

    As each segment has an index of its own, a probe is multiplied by the segments.
    """
    named = [c for c in ("column_name",) if c in probes.columns]
    asked = probes.where("key_repr is not null").select("probe_id", "key_repr", *named)
    sizes = F.broadcast(catalog.select(*(F.col(n).alias(n) for n in ("segment_id", "column_name", "parts"))).distinct())  # a row for each segment and column
    sent = (asked.join(sizes, "column_name") if named else asked.crossJoin(sizes)).withColumn("part", K.part_of(F.col("key_repr"), F.col("parts"))).drop("parts")

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        if left.num_rows and right.num_rows:
            index = Packed(left.slice(0, 1).to_pylist()[0])
            keys = right.column("key_repr").to_pylist()
            h = [right.column(n).to_numpy() for n in ("h_fp", "h_1", "h_2")]
            if (index.seed, index.family) != (0, "xx64"):  # other hashes than those that came along
                h = [np.fromiter((K.hash_text(k, index.seed, use, index.family) for k in keys), np.int64, len(keys)) for use in range(3)]
            out = list(_answers(index, right.column("probe_id").to_numpy(), np.array(keys, object), *h))
        schema = pa.schema([("probe_id", pa.int64()), ("segment_id", pa.int64()), ("column_name", pa.string()), ("stripes", pa.list_(pa.int32()))])
        return pa.Table.from_batches(out, schema)

    return catalog.select(*NEEDED).groupBy(*INDEX).cogroup(K.hashes(sent).groupBy(*INDEX)).applyInArrow(run, ANSWERS)


#: Indexes whose sizes go to all executors in a relational lookup, some 60 bytes each; more are joined by a shuffle.
MAX_TABLES = 100_000


def lookup_entries(entries: DataFrame, tables: DataFrame, probes: DataFrame) -> DataFrame:
    """The same against the relational form, by joins on the bucket; for probe sets of any size.

    ``tables``: (segment_id, column_name, part, parts, num_buckets, seed, family) of the indexes, see ``tables_of``. First match wins: overflow, then primary bucket, then secondary, each in the order of slots.
    A probe is multiplied by the segments, as each has buckets of its own; give probes a column_name to keep them from other columns' indexes. The few rows of
    ``tables`` are broadcast up to ``MAX_TABLES`` of them, so that the probes are dealt out by bucket only.
    """
    named = [c for c in ("column_name",) if c in probes.columns]
    asked = probes.where("key_repr is not null").select("probe_id", "key_repr", *named)
    kinds = tables.groupBy("seed", "family").agg(F.count("*").alias("n")).collect()
    out = None
    for seed, family, n in kinds:
        own = tables.where((F.col("seed") == seed) & (F.col("family") == family)).select(*INDEX, "parts", "num_buckets")
        dealt = own.select("segment_id", "column_name", "parts").distinct()
        own = own.drop("parts")
        own, dealt = (F.broadcast(own), F.broadcast(dealt)) if n <= MAX_TABLES else (own, dealt)
        hashed = K.hashes(asked, "key_repr", seed, family)  # one seed: each key is hashed once
        per_index = (hashed.join(dealt, "column_name") if named else hashed.crossJoin(dealt)).withColumn("part", K.part_of(F.col("key_repr"), F.col("parts"))).join(own, INDEX)
        choices = F.array(F.struct(F.lit(0).alias("choice"), F.lit(-1).alias("bucket")), *[F.struct(F.lit(i).alias("choice"), K.bucket(F.col(h), F.col("num_buckets")).alias("bucket")) for i, h in ((1, "h_1"), (2, "h_2"))])
        two = per_index.select("probe_id", "key_repr", "h_fp", *INDEX, F.explode(choices).alias("s")).select("*", "s.choice", "s.bucket").drop("s")
        met = two.join(entries.select(*INDEX, "bucket", "slot", "fp_bits", "fingerprint", "stripes", "overflow_key", "overflow_hash"), [*INDEX, "bucket"])
        same = F.when(F.col("choice") > 0, K.low_bits(F.col("h_fp"), F.col("fp_bits")) == F.col("fingerprint")).otherwise((F.col("overflow_key") == F.col("key_repr")) | (F.col("overflow_hash") == F.col("h_fp")))
        best = met.where(F.coalesce(same, F.lit(False))).groupBy("probe_id", "segment_id", "column_name").agg(F.min(F.struct("choice", "slot", "stripes")).alias("m"))
        part = best.select("probe_id", "segment_id", "column_name", "m.stripes")
        out = part if out is None else out.unionAll(part)
    if out is None:
        return probes.sparkSession.createDataFrame([], "probe_id long, segment_id long, column_name string, stripes array<int>")
    return out


def tables_of(built: DataFrame) -> DataFrame:
    """The sizes of the indexes, from the packed form or from entries."""
    return built.select(*INDEX, "parts", "num_buckets", "seed", "family", "num_stripes").distinct()


def relational(striped: DataFrame, columns: list[str], c: Config = Config()) -> tuple[DataFrame, DataFrame]:
    """Entries, built once and saved, and the tables that ``lookup_entries`` needs."""
    entries = layout.saved(build_entries(striped, columns, c), "entries")
    return entries, tables_of(entries)


def save(catalog: DataFrame, path: str) -> DataFrame:
    """Writes a catalogue, a folder for each column, compressed; and reads it back."""
    catalog.write.partitionBy("column_name").option("compression", "zstd").parquet(path)
    return load(catalog.sparkSession, path)


def load(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def entry_scan_rates(entries: DataFrame, tables: DataFrame) -> DataFrame:
    """Expected local scan rate of each entry and of each bucket, with the table's density counted in; a bucket is one of a segment's, a column's and a part's."""
    used = entries.where("bucket >= 0").select(*INDEX, "bucket").distinct().groupBy(*INDEX).agg(F.count("*").alias("used"))
    density = tables.join(used, INDEX).select(*INDEX, (F.col("used") / F.col("num_buckets")).alias("table_density"))
    local = entries.where("bucket >= 0").withColumn("local_scan_rate", F.pow(F.lit(2.0), -F.col("fp_bits")) * F.col("density"))
    return local.join(density, INDEX).groupBy(*INDEX, "bucket").agg((F.sum("local_scan_rate") * F.first("table_density") * 2).alias("expected_scan_rate"))
