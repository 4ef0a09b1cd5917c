"""Near-duplicate vectors by counting collisions of one-dimensional projections.

Random directions give each vector many one-dimensional projections. A projection's values are sorted, and two vectors collide in it if one lies in the window that is
centred at the other. Close vectors collide in many projections, others in few; pairs with as many collisions as close pairs have with the wanted recall are verified by their
cosine in double precision.

The middle of a sorted projection is crowded: a window there holds a fixed share of all rows, and counting would cost the square of the rows. So only the two ends of each
projection are kept as lists: a vector stands in the lists of those ``tails`` projections that put it furthest out. Close vectors share most of these, others hardly any. With more rows
there are more projections, and beyond that lists of two projections at once, so that a list keeps its length. How many tails are needed, and the least count, follow
from drawn pairs right at the threshold.

Only ids and sketches (the lists of a row with its places in them, four bytes each) are dealt out to the lists. A pair is counted in the first list that both share; vectors
travel only for rows that have a pair to verify. Lists of any length are worked through in pairs of blocks; a task gives out sums and local components, never pairs.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialise, tidy
from .groups import block_sides, components, in_blocks, map_groups

#: Rows of a list that plans aim at, and up to which lists may grow before two projections make a list.
LIST_ROWS, LONG_LIST = 256, 2048
MOST_PROJECTIONS = 4096
BLOCK = 1536
#: Half a window, in units of how far a pair at the threshold is apart in a projection.
WINDOW = 3.5


@dataclass(frozen=True)
class Plan:
    dim: int
    projections: int
    tails: int
    depth: int
    least: int
    window: float
    threshold: float

    def directions(self) -> np.ndarray:
        return np.random.default_rng((20_011, self.dim)).normal(size=(self.projections, self.dim)).astype(np.float32)


def furthest(seen: np.ndarray, tails: int) -> tuple[np.ndarray, np.ndarray]:
    """The lists that rows of projected values stand in, in order, and how far out each is there. A projection's upper end is list 2 j, its lower end 2 j + 1."""
    size = np.abs(seen)
    at = np.sort(np.argpartition(size, seen.shape[1] - tails, axis=1)[:, -tails:], axis=1)
    value = np.take_along_axis(seen, at, 1)
    return (2 * at + (value < 0)).astype(np.uint16), np.abs(value).astype(np.float16)


def drawn_counts(projections: int, tails: int, window: float, threshold: float, pairs: int = 3000) -> np.ndarray:
    """Collisions of drawn pairs whose cosine is the threshold. Projections of two vectors on a normal direction are normal numbers with that correlation, whatever the vectors."""
    rng = np.random.default_rng((977, projections, tails))
    out = []
    for _ in range(0, pairs, 500):
        x = rng.normal(size=(500, projections)).astype(np.float32)
        y = np.float32(threshold) * x + np.float32(math.sqrt(max(0.0, 1 - threshold**2))) * rng.normal(size=x.shape).astype(np.float32)
        (a, u), (b, v) = furthest(x, tails), furthest(y, tails)
        out.append(((a[:, :, None] == b[:, None, :]) & (np.abs(u[:, :, None] - v[:, None, :]) <= window)).sum((1, 2)))
    return np.concatenate(out)


def by_chance(mean: float, least: int) -> float:
    """Chance that a Poisson number of this mean is ``least`` or more: collisions of two unrelated rows."""
    return max(0.0, 1 - sum(math.exp(-mean) * mean**k / math.factorial(k) for k in range(least)))


def plan(rows: int, dim: int, threshold: float, recall: float) -> Plan:
    """The fewest tails whose least count, as the recall asks for, hardly any unrelated rows reach: one for each row at most."""
    window = WINDOW * math.sqrt(max(1e-6, 2 - 2 * threshold))
    for tails in range(6, 33):
        projections = int(min(MOST_PROJECTIONS, max(64, math.ceil(rows * tails / (2 * LIST_ROWS)))))
        depth = 1 if rows * tails / (2 * projections) <= LONG_LIST else 2
        least = int(np.quantile(drawn_counts(projections, tails, window, threshold), 1 - recall, method="lower"))
        if least >= max(2, depth) and rows * by_chance(tails**2 / (2 * projections), least) <= 1:
            break
    return Plan(dim, projections, tails, depth, max(depth, least), window, threshold)


def unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(1, keepdims=True)  # very large and very small components don't overflow
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def arrays(column: pa.ChunkedArray | pa.Array) -> list[np.ndarray]:
    """Each list of a column as doubles."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat, offsets = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64), np.concatenate([[0], np.cumsum(column.value_lengths().to_numpy())])
    return [flat[a:b] for a, b in zip(offsets[:-1], offsets[1:], strict=True)]


def digest(v: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest((v + 0.0).tobytes())


def local_components(n: int, pairs: np.ndarray) -> np.ndarray:
    """Smallest position that each can reach."""
    low = np.arange(n)
    while len(pairs):
        before = low.copy()
        np.minimum.at(low, pairs[:, 0], low[pairs[:, 1]])
        np.minimum.at(low, pairs[:, 1], low[pairs[:, 0]])
        low = low[low]
        if (before == low).all():
            break
    return low


def counted(group: pa.Table, p: Plan) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of positions that collide often enough, and for the first time in this list."""
    n = group.num_rows
    raw = np.frombuffer(b"".join(group.column("sketch").to_pylist()), np.uint16).reshape(n, 2 * p.tails)
    lists, value = raw[:, : p.tails], np.ascontiguousarray(raw[:, p.tails :]).view(np.float16).astype(np.float32)
    key = group.column("list")[0].as_py()
    key = [key] if p.depth == 1 else [key >> 16, key & 0xFFFF]
    window = np.float32(p.window)
    near = np.ones((n, n), bool)
    for k in key:
        own = value[lists == k]
        near &= np.abs(own[:, None] - own[None]) <= window
    row, column = np.nonzero(~np.isin(lists, key))
    other, seen = lists[row, column], value[row, column]
    order = np.lexsort((row, other))
    row, other, seen = row[order], other[order], seen[order]
    start = np.flatnonzero(np.concatenate([[True], other[1:] != other[:-1]])) if len(other) else np.empty(0, int)
    size = np.diff(np.append(start, len(other)))
    count, before = np.zeros((n, n), np.uint8), np.zeros((n, n), bool)
    for a, m in zip(start[size > 16].tolist(), size[size > 16].tolist(), strict=True):  # lists that many rows of this one share, too
        own = row[a : a + m]
        hit = np.abs(seen[a : a + m, None] - seen[None, a : a + m]) <= window
        count[np.ix_(own, own)] += hit
        if other[a] < key[-1]:
            before[np.ix_(own, own)] |= hit
    few = np.repeat((size <= 16) & (size > 1), size)
    row, other, seen = row[few], other[few], seen[few]
    for step in range(1, 16):
        same = np.flatnonzero((other[step:] == other[:-step]) & (np.abs(seen[step:] - seen[:-step]) <= window)) if len(other) > step else np.empty(0, int)
        if not len(same):
            break
        a, b = row[same], row[same + step]
        np.add.at(count, (a, b), 1)
        early = other[same] < key[-1]
        before[a[early], b[early]] = True
    upper = np.triu(np.maximum(count, count.T), 1)
    accepted = near & (upper + len(key) >= p.least) & ~(before | before.T) & np.triu(np.ones((n, n), bool), 1)
    one, left, right = block_sides(group)
    if not one:
        side = np.zeros(n, bool)
        side[left] = True
        accepted &= side[:, None] != side[None]
    return np.nonzero(accepted)


def needed(group: pa.Table, plans: dict[int, Plan]) -> pa.Table | None:
    """The rows of a list that have a pair to verify here."""
    a, b = counted(group, plans[group.column("dim")[0].as_py()])
    return group.take(pa.array(np.union1d(a, b))) if len(a) else None


def link(group: pa.Table, plans: dict[int, Plan]) -> pa.Table | None:
    """Links within a pair of blocks: for each linked row the weight of what it is linked to, and the least row that it reaches here."""
    p = plans[group.column("dim")[0].as_py()]
    group = group.take(pa.array(np.argsort(np.array(group.column("class").to_pylist(), object), kind="stable")))
    vectors = arrays(group.column("v"))
    own = np.array([digest(v) == c for v, c in zip(vectors, group.column("class").to_pylist(), strict=True)])
    group, vectors = group.filter(pa.array(own)), [v for v, ok in zip(vectors, own, strict=True) if ok]
    if len(vectors) < 2:
        return None
    x = unit(np.stack(vectors))
    a, b = counted(group, p)
    pairs = [np.empty((0, 2), int)]
    for at in range(0, len(a), 200_000):
        u, v = a[at : at + 200_000], b[at : at + 200_000]
        close = (x[u] * x[v]).sum(1) >= p.threshold
        pairs.append(np.stack([u[close], v[close]], 1))
    pairs = np.concatenate(pairs)
    if not len(pairs):
        return None
    weight = np.array(group.column("size").to_pylist(), np.int64)
    links = np.bincount(pairs[:, 0], weight[pairs[:, 1]], len(x)) + np.bincount(pairs[:, 1], weight[pairs[:, 0]], len(x))
    low = local_components(len(x), pairs)
    hit = np.flatnonzero(links)
    ids = group.column("class").combine_chunks()
    return pa.table({"class": ids.take(pa.array(hit)), "links": links[hit].astype(np.int64), "root": ids.take(pa.array(low[hit]))})


def near_duplicates(vectors: DataFrame, threshold: float = 0.95, recall: float = 0.999, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """One row for each row of ``vectors``: key, n_links, component_id and kept.

    ``recall``: share of pairs right at the threshold that are found; closer pairs are found more surely. n_links counts the pairs found. Vectors that are null, empty,
    zero, or hold null or non-finite components link with nothing; nor do vectors of different length, nor rows with a null key. Equal vectors are linked without
    being compared. Rows that repeat a key are links of each other if their vectors are close. Extra columns are ignored.
    """
    kind = vectors.schema[key].dataType.simpleString()
    element = vectors.schema[vector].dataType.elementType
    v = vectors[vector] if isinstance(element, T.FloatType) else vectors[vector].cast(T.ArrayType(T.DoubleType()))
    rows = vectors.select(vectors[key].alias("key"), v.alias("v"))
    good = F.col("key").isNotNull() & F.col("v").isNotNull() & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))) & F.exists("v", lambda x: x != 0)
    usable = rows.where(good)
    plans = {r["dim"]: plan(r["count"], r["dim"], threshold, recall) for r in usable.groupBy(F.size("v").alias("dim")).count().collect()}

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[int, np.ndarray] = {}
        for batch in batches:
            found = arrays(batch.column(1))
            dims = np.array([len(x) for x in found])
            ids, out = [None] * len(found), [None] * len(found)
            for d in np.unique(dims).tolist():
                p, at = plans[d], np.flatnonzero(dims == d)
                if d not in known:
                    known[d] = p.directions().T
                for part in np.array_split(at, max(1, len(at) * p.projections // 2_000_000)):
                    lists, value = furthest(unit(np.stack([found[i] for i in part])).astype(np.float32) @ known[d], p.tails)
                    both = np.concatenate([lists, value.view(np.uint16)], 1)
                    for k, i in enumerate(part.tolist()):
                        ids[i], out[i] = lists[k].astype(np.int64), both[k].tobytes()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(dims, pa.int32()), pa.array([digest(x) for x in found], pa.binary()), pa.array(out, pa.binary()), pa.array(ids, pa.list_(pa.int64()))], names=["key", "dim", "class", "sketch", "lists"])
        tidy()

    # a copy is known by its digest; the least key stands for its copies
    signed = materialise(usable.select("key", "v").mapInArrow(sketch, f"key {kind}, dim int, class binary, sketch binary, lists array<long>"), "vector_sketches")
    classes = materialise(signed.groupBy("dim", "class").agg(F.min("key").alias("key"), F.first("sketch").alias("sketch"), F.first("lists").alias("lists"), F.count("*").alias("size")), "vector_classes")
    two = F.flatten(F.transform("lists", lambda a: F.transform(F.filter("lists", lambda b: b > a), lambda b: a * 65536 + b)))
    deep = [d for d, p in plans.items() if p.depth == 2]
    own = F.when(F.col("dim").isin(deep), two).otherwise(F.col("lists")) if deep else F.col("lists")
    placed = classes.select("dim", "class", "sketch", F.explode(own).alias("list"))
    group = ["dim", "list", "block_a", "block_b"]
    met = in_blocks(placed, ["dim", "list"], "class", BLOCK)
    wanted = materialise(map_groups(met.select(*group, "block", "class", "sketch"), group, lambda t: needed(t, plans), "dim int, list long, block_a int, block_b int, block int, class binary, sketch binary"), "vector_pairs")
    owners = wanted.select("class").distinct().join(classes.select("class", "key", "size"), "class")
    carried = wanted.join(usable.join(owners, "key").select("class", "size", "v").dropDuplicates(["class", "v"]), "class").select(*group, "block", "class", "sketch", "size", "v")
    found = materialise(map_groups(carried, group, lambda t: link(t, plans), "class binary, links long, root binary"), "vector_links")
    links = found.groupBy("class").agg(F.sum("links").alias("links"))
    reach = components(found.where("class <> root"), "class", "root").withColumnRenamed("a", "class").join(classes.select("class", "key"), "class")
    least = reach.groupBy("component").agg(F.min("key").alias("component_id"))
    reach = reach.join(least, "component").select("class", "component_id")
    by_class = classes.select("class", "key", "size").join(links, "class", "left").join(reach, "class", "left")
    by_class = by_class.select("class", (F.col("size") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("component_id", "key").alias("component_id"))
    result = signed.select("key", "class").join(by_class, "class").select("key", "n_links", "component_id")
    rest = rows.where(~F.coalesce(good, F.lit(False))).select("key", F.lit(0).cast("long").alias("n_links"), F.col("key").alias("component_id"))
    out = result.unionAll(rest).withColumn("kept", F.coalesce(F.col("key") == F.col("component_id"), F.lit(True)))
    return out.withColumnRenamed("key", key)


#: The same by comparing all pairs.
ORACLE = """
WITH RECURSIVE v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e) WHERE list_cosine_similarity(a.e, b.e) >= 0.95),
r(x, y) AS (SELECT x, y FROM l UNION SELECT r.x, l.y FROM r JOIN l ON r.y = l.x)
SELECT vec_id, coalesce(n, 0) AS n_links, least(vec_id, coalesce(m, vec_id)) AS component_id, vec_id <= coalesce(m, vec_id) AS kept
FROM embeddings LEFT JOIN (SELECT x AS vec_id, count(*) AS n FROM l GROUP BY x) USING (vec_id) LEFT JOIN (SELECT x AS vec_id, min(y) AS m FROM r GROUP BY x) USING (vec_id)
"""
