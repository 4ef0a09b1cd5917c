"""N-gram Jaccard join of documents: MinHash bands, then exact Jaccard similarity of the sets of five-word shingles.

Documents with equal shingle sets are one class; the class is searched for once and counts as many rows as it has. Bands and rows follow from
the wanted recall at the threshold. Classes that share a band hash meet in the group of that hash; large groups are worked through in pairs
of blocks. A pair belongs to the first band that both share, so it is verified once. The first pass over the groups carries the
bands alone and finds which classes are needed where; texts travel only there. Tasks give out sums and local components, never pairs.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows, materialise, shingles
from .embeddings import local_components
from .groups import block_sides, components, in_blocks, map_groups

BLOCK = 512
BAND_ROWS = 6


def bands_for(threshold: float, recall: float, rows: int = BAND_ROWS) -> int:
    """Bands of ``rows`` hashes so that a pair at the threshold shares one with chance ``recall``."""
    return max(1, math.ceil(math.log1p(-recall) / math.log1p(-(threshold**rows))))


class Signer:
    def __init__(self, bands: int, rows: int, seed: int = 41):
        rng = np.random.default_rng(seed)
        self.bands, self.rows = bands, rows
        self.times = rng.integers(1, 1 << 63, bands * rows, dtype=np.uint64) | np.uint64(1)
        self.plus = rng.integers(0, 1 << 63, bands * rows, dtype=np.uint64)

    def sign(self, hashes: np.ndarray) -> np.ndarray:
        """One 64-bit hash for each band."""
        low = np.full(self.bands * self.rows, np.iinfo(np.uint64).max, np.uint64)
        with np.errstate(over="ignore"):
            for s in range(0, len(hashes), 256):
                h = hashes[None, s : s + 256] * self.times[:, None]
                h += self.plus[:, None]
                h ^= h >> np.uint64(31)
                np.minimum(low, h.min(1), out=low)
            low = low.reshape(self.bands, self.rows)
            out = np.arange(self.bands, dtype=np.uint64) + np.uint64(1)
            for i in range(self.rows):
                out = (out ^ low[:, i]) * np.uint64(0x9E3779B97F4A7C15)
                out ^= out >> np.uint64(29)
        return out.view(np.int64)


def digest(hashes: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(hashes.tobytes())


def first_shared(group: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of positions whose first shared band is the group's own."""
    band = group.column("band")[0].as_py()
    one, left, right = block_sides(group)
    signs = np.frombuffer(b"".join(group.column("signs").to_pylist()), np.int64).reshape(group.num_rows, -1)
    ok = np.ones((len(left), len(right)), bool)
    for b in range(band):
        ok &= signs[left, b, None] != signs[None, right, b]
    a, b = np.nonzero(ok)
    a, b = left[a], right[b]
    return (a[a < b], b[a < b]) if one else (a, b)


def needed(group: pa.Table) -> pa.Table:
    """The rows of a group that have a pair to verify here."""
    if group.num_rows == 2:
        band = group.column("band")[0].as_py()
        x, y = (np.frombuffer(s, np.int64, band) for s in group.column("signs").to_pylist())
        return group.slice(0, 0 if (x == y).any() else 2)
    a, b = first_shared(group)
    return group.take(pa.array(np.union1d(a, b)))


def shared_counts(sets: list[np.ndarray], a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of pairs of sets. Many pairs of few sets: by products of incidence matrices, in slices of bounded width."""
    n = len(sets)
    if len(a) <= 4 * n:
        out = np.empty(len(a), np.int64)
        for k, (i, j) in enumerate(zip(a.tolist(), b.tolist(), strict=True)):
            x, y = (sets[i], sets[j]) if len(sets[i]) <= len(sets[j]) else (sets[j], sets[i])
            at = np.searchsorted(y, x)
            out[k] = (y[np.minimum(at, len(y) - 1)] == x).sum()
        return out
    every = np.concatenate(sets)
    owner = np.repeat(np.arange(n), [len(s) for s in sets])
    _, column, count = np.unique(every, return_inverse=True, return_counts=True)
    keep = count[column] > 1
    owner, column = owner[keep], column[keep]
    _, column = np.unique(column, return_inverse=True)
    width = int(column.max()) + 1 if len(column) else 0
    total = np.zeros((n, n), np.float32)
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    for s in range(0, width, 4096):
        low, high = np.searchsorted(column, [s, s + 4096])
        x = np.zeros((n, min(4096, width - s)), np.float32)
        x[owner[low:high], column[low:high] - s] = 1
        total += x @ x.T
    return total[a, b].astype(np.int64)


def verify(group: pa.Table, threshold: float, words: int) -> pa.Table | None:
    """Links of a group: for each linked class the rows that it is linked to, and the least class that it reaches here."""
    order = np.argsort(np.array(group.column("class").to_pylist(), object), kind="stable")
    group = group.take(pa.array(order))
    sets = [shingles(t, words) for t in group.column("text").to_pylist()]
    true = [digest(s) == c for s, c in zip(sets, group.column("class").to_pylist(), strict=True)]
    a, b = first_shared(group)
    if not len(a):
        return None
    size = np.array([len(s) for s in sets])
    like = np.minimum(size[a], size[b]) >= threshold * np.maximum(size[a], size[b])
    true = np.array(true)
    like &= true[a] & true[b]
    a, b = a[like], b[like]
    both = shared_counts(sets, a, b)
    close = both >= threshold * (size[a] + size[b] - both)
    a, b = a[close], b[close]
    if not len(a):
        return None
    weight = np.array(group.column("size").to_pylist(), np.int64)
    links = np.bincount(a, weight[b], len(sets)) + np.bincount(b, weight[a], len(sets))
    low = local_components(len(sets), np.stack([a, b], 1))
    hit = np.flatnonzero(links)
    ids = group.column("class").combine_chunks()
    return pa.table({"class": ids.take(pa.array(hit)), "links": links[hit].astype(np.int64), "root": ids.take(pa.array(low[hit]))})


def near_duplicates(docs: DataFrame, threshold: float = 0.8, words: int = 5, recall: float = 0.999, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each row of ``docs``: key, class_id, n_links and kept.

    n_links: other rows whose shingle sets have this Jaccard similarity at least. class_id: least key reachable by links, itself included. kept: whether
    the row is its class's least. Null and blank texts have no shingles and link with nothing; so do rows with a null key (class_id null, kept). A text
    of fewer words than a shingle is one shingle of all its words. Of rows that repeat a key and a text each counts; all with the
    least key are kept. Texts of any length are read whole. Extra columns are ignored.
    """
    signer = Signer(bands_for(threshold, recall), BAND_ROWS)
    kind = docs.schema[key].dataType.simpleString()
    source = docs.select(docs[key].alias("key"), docs[text].alias("text"))

    def sign(cols: dict[str, list]) -> dict[str, list]:
        sets = [shingles(t, words) for t in cols["text"]]
        known = [k is not None and len(s) > 0 for k, s in zip(cols["key"], sets, strict=True)]
        return {"key": cols["key"], "class": [digest(s) if ok else None for s, ok in zip(sets, known, strict=True)], "signs": [signer.sign(s).tobytes() if ok else None for s, ok in zip(sets, known, strict=True)]}

    signed = materialise(map_rows(source, sign, f"key {kind}, class binary, signs binary"), "signed")
    classes = materialise(signed.where("class is not null").groupBy("class").agg(F.min(F.struct("key", "signs")).alias("s"), F.count("*").alias("size")).select("class", "s.key", "s.signs", "size"), "classes")
    # eight bytes of each band of the signature
    band = lambda i: F.conv(F.hex(F.substring("signs", 1 + 8 * i, 8)), 16, -10).cast("long")
    bands = classes.select("class", F.posexplode(F.array(*[band(i) for i in range(signer.bands)])).alias("band", "hash"))
    full = bands.groupBy("band", "hash").agg(F.count("*").alias("n")).where("n > 1").select("band", "hash")
    met = in_blocks(bands.join(full, ["band", "hash"]).join(classes.select("class", "signs"), "class"), ["band", "hash"], "class", BLOCK)
    group = ["band", "hash", "block_a", "block_b"]
    wanted = materialise(map_groups(met.select(*group, "block", "class", "signs"), group, lambda t: needed(t).select([*group, "block", "class"]), "band int, hash long, block_a int, block_b int, block int, class binary"), "needed")
    owners = wanted.select("class").distinct().join(classes, "class")
    texts = source.join(owners, "key").select("class", "signs", "size", "text").dropDuplicates(["class", "text"])
    carried = wanted.join(texts, "class").select(*group, "block", "class", "signs", "size", "text")
    found = materialise(map_groups(carried, group, lambda t: verify(t, threshold, words), "class binary, links long, root binary"), "links")
    links = found.groupBy("class").agg(F.sum("links").alias("links"))
    reach = components(found.where("class <> root"), "class", "root").withColumnRenamed("a", "class").join(classes.select("class", "key"), "class")
    least = reach.groupBy("component").agg(F.min("key").alias("class_id"))
    reach = reach.join(least, "component").select("class", "class_id")
    by_class = classes.join(links, "class", "left").join(reach, "class", "left").select("class", (F.col("size") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("class_id", "key").alias("class_id"))
    out = signed.select("key", "class").join(by_class, "class", "left").select("key", F.coalesce("class_id", "key").alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))
    return out.withColumn("kept", F.coalesce(F.col("key") == F.col("class_id"), F.lit(True))).withColumnRenamed("key", key)


def keep_one(docs: DataFrame, key: str = "doc_id", **options) -> DataFrame:
    """The rows of ``docs`` that are kept: of each class of near duplicates the rows with the least key, with all their columns.

    Rows with a null key, or a null or blank text, are kept. Of rows that repeat a key all stay or all go. An empty table gives an empty one.
    """
    gone = near_duplicates(docs, key=key, **options).where("not kept").select(key).distinct()
    return docs.join(gone, key, "left_anti").select(docs.columns)
