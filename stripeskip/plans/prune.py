"""Pruned queries: from a predicate to candidate stripes, and from these to a scan of no other stripes.

The predicate itself always stays in the query, as candidates may be too many. What an index can't tell (negations, and ranges without a zone map) has all stripes as candidates.

A catalogue may be partial. Where a segment has no index of a column, all its stripes are candidates of a predicate on it; and the rows of segments that the
catalogue doesn't know at all always stay.
"""

from __future__ import annotations

import re
from collections.abc import Collection, Iterable
from dataclasses import dataclass
from functools import reduce
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import keys as K
from ..operators import index, layout


@dataclass(frozen=True)
class Eq:
    column: str
    value: Any


@dataclass(frozen=True)
class In:
    column: str
    values: tuple


@dataclass(frozen=True)
class IsNull:
    column: str


@dataclass(frozen=True)
class Between:
    """Both ends included; None is no bound."""

    column: str
    low: Any
    high: Any


@dataclass(frozen=True)
class And:
    parts: tuple


@dataclass(frozen=True)
class Or:
    parts: tuple


@dataclass(frozen=True)
class Not:
    part: Any


@dataclass(frozen=True)
class Other:
    """Anything else, as a Spark column."""

    condition: Column


Predicate = Eq | In | IsNull | Between | And | Or | Not | Other


def condition(p: Predicate) -> Column:
    if isinstance(p, Eq):
        return F.col(p.column) == F.lit(p.value)
    if isinstance(p, In):
        return F.col(p.column).isin(list(p.values))
    if isinstance(p, IsNull):
        return F.col(p.column).isNull()
    if isinstance(p, Between):
        sides = [F.col(p.column) >= F.lit(p.low)] * (p.low is not None) + [F.col(p.column) <= F.lit(p.high)] * (p.high is not None)
        return reduce(lambda a, b: a & b, sides, F.col(p.column).isNotNull())
    if isinstance(p, Not):
        return ~condition(p.part)
    if isinstance(p, Other):
        return p.condition
    out = None
    for q in p.parts:
        c = condition(q)
        out = c if out is None else (out & c if isinstance(p, And) else out | c)
    return F.lit(isinstance(p, And)) if out is None else out


def leaves(p: Predicate) -> list[Eq | In | IsNull | Between]:
    """What stripes can be told for, from left to right."""
    if isinstance(p, (And, Or)):
        return [x for q in p.parts for x in leaves(q)]
    return [] if isinstance(p, (Other, Not)) else [p]


def asked_of(found: list) -> list[tuple[int, str, Any]]:
    """(leaf, column, value) of all values that are looked up."""
    return [(n, x.column, v) for n, x in enumerate(found) if isinstance(x, (Eq, In)) for v in ([x.value] if isinstance(x, Eq) else x.values)]


def literal_probes(spark, asked: list[tuple[int, str, Any]], schema: T.StructType) -> DataFrame:
    """(probe_id, column_name, key_repr) of literals, each as its column's type has it; a probe's id is its place in the list."""
    text = lambda c, v: K.canonical(F.lit(v).cast(schema[c].dataType), schema[c].dataType).cast("string")
    rows = [F.struct(F.lit(i).cast("long").alias("probe_id"), F.lit(c).alias("column_name"), text(c, v).alias("key_repr")) for i, (_, c, v) in enumerate(asked)]
    return spark.range(1).select(F.explode(F.array(*rows)).alias("p")).select("p.*")


def candidates(catalog: DataFrame, p: Predicate, schema: T.StructType, nulls: DataFrame | None = None, zones: DataFrame | None = None) -> DataFrame:
    """(segment_id, stripes, num_stripes) for every segment of the catalogue.

    ``nulls``: (segment_id, column_name, stripes) of null values, as complete as the indexes of these columns; without it IS NULL has all stripes.
    ``zones``: the zone map, for ranges. A segment without an index of the column, or without zones, has all stripes.
    """
    spark = catalog.sparkSession
    found = leaves(p)
    asked = asked_of(found)
    none = F.array().cast("array<int>")
    sets = catalog.groupBy("segment_id").agg(F.max("num_stripes").alias("num_stripes"), F.collect_set("column_name").alias("indexed"))
    if asked:
        hits = index.lookup(catalog.where(F.col("column_name").isin(sorted({c for _, c, _ in asked}))), literal_probes(spark, asked, schema))
        owner = F.element_at(F.array(*[F.lit(n) for n, _, _ in asked]), (F.col("probe_id") + 1).cast("int"))
        own = sorted({n for n, _, _ in asked})
        wide = hits.withColumn("leaf", owner).groupBy("segment_id").agg(*[F.array_distinct(F.flatten(F.collect_list(F.when(F.col("leaf") == n, F.col("stripes"))))).alias(f"s_{n}") for n in own])
        sets = sets.join(wide, "segment_id", "left")
    for n, x in enumerate(found):
        if isinstance(x, IsNull) and nulls is not None:
            sets = sets.join(nulls.where(F.col("column_name") == x.column).select("segment_id", F.col("stripes").alias(f"s_{n}")), "segment_id", "left")
        if isinstance(x, Between) and zones is not None and f"lo_{x.column}" in zones.columns:
            sets = sets.join(zone_candidates(zones, x.column, x.low, x.high).select("segment_id", F.col("stripes").alias(f"s_{n}")), "segment_id", "left")
    everything = F.sequence(F.lit(0), F.col("num_stripes") - 1)
    place = iter(range(len(found)))

    def combine(q: Predicate) -> Column:
        if isinstance(q, (And, Or)):
            out = None
            for x in q.parts:
                s = combine(x)
                out = s if out is None else (F.array_intersect(out, s) if isinstance(q, And) else F.array_union(out, s))
            return everything if out is None else out
        if isinstance(q, (Other, Not)):
            return everything
        n = next(place)
        if isinstance(q, In) and not q.values:
            return none
        if f"s_{n}" not in sets.columns:
            return everything
        if isinstance(q, Between):
            return F.coalesce(F.col(f"s_{n}"), everything)
        return F.when(F.array_contains("indexed", q.column), F.coalesce(F.col(f"s_{n}"), none)).otherwise(everything)

    return sets.select("segment_id", F.sort_array(combine(p)).alias("stripes"), "num_stripes")


#: Indexes that the driver looks up by itself, without a job on the executors; a column of a table of so many segments. Both ways give the same candidates.
MAX_LOCAL = 64
#: Segments that get a scan of their own, so that no row group is read for another segment's sake.
MAX_SCANS = 32


def local_candidates(catalog: DataFrame, p: Predicate, schema: T.StructType, nulls: DataFrame | None = None, most: int = MAX_LOCAL) -> list[tuple[int, set[int], int]] | None:
    """``candidates`` as (segment_id, stripes, num_stripes) on the driver, for point queries on few segments; None if there are more than ``most`` indexes to look up.

    Segments that have no index of any column in question are left out: nothing is known of them. Takes two small jobs, one for the indexes and one for
    the texts of the literals. Ranges have all stripes here.
    """
    spark = catalog.sparkSession
    found = leaves(p)
    named = sorted({x.column for x in found})
    rows = catalog.where(F.col("column_name").isin(named)).limit(most + 1).collect()
    if len(rows) > most or not rows:
        return None
    asked = asked_of(found)
    texts: dict[int, list[str]] = {n: [] for n in range(len(found))}
    if asked:
        for r in literal_probes(spark, asked, schema).collect():
            if r["key_repr"] is not None:
                texts[asked[r["probe_id"]][0]].append(r["key_repr"])
    empty: dict[tuple[int, str], set[int]] = {}
    if nulls is not None:
        empty = {(r["segment_id"], r["column_name"]): set(r["stripes"]) for r in nulls.where(F.col("column_name").isin(named)).collect()}
    by_segment: dict[int, dict[str, list[index.Packed]]] = {}
    for r in rows:
        by_segment.setdefault(r["segment_id"], {}).setdefault(r["column_name"], []).append(index.Packed(r.asDict(True)))
    out = []
    for segment, own in sorted(by_segment.items()):
        stripes = max(x.stripes for parts in own.values() for x in parts)
        every = set(range(stripes))
        place = iter(range(len(found)))

        def of(q: Predicate, own=own, every=every, segment=segment, place=place) -> set[int]:
            if isinstance(q, (And, Or)):
                sets = [of(x) for x in q.parts]
                if not sets:
                    return every
                return set.intersection(*sets) if isinstance(q, And) else set.union(*sets)
            if isinstance(q, (Other, Not)):
                return every
            n = next(place)
            if isinstance(q, In) and not q.values:
                return set()
            if isinstance(q, Between) or q.column not in own:
                return every
            if isinstance(q, IsNull):
                return every if nulls is None else empty.get((segment, q.column), set())
            return set().union(*(x.stripes_of(texts[n]) for x in own[q.column]))

        out.append((segment, of(p), stripes))
    return out


def other_segments(striped: DataFrame, known: Collection[int]) -> list[int] | None:
    """Segments of the table that aren't among the ``known``, by the names of its files; None if that can't be told without reading it."""
    rule = striped.schema["segment_id"].metadata.get(layout.SEGMENT_OF)
    if rule is None:
        return None
    names = striped.inputFiles()
    if rule == layout.BY_NAME:
        found = {layout.segment_of_name(f) for f in names}
    else:
        found = {int(m[1]) for f in names if (m := re.search(rule, f))}
    return sorted(found - set(known))


def by_literals(striped: DataFrame, chosen: dict[int, Iterable[int]]) -> DataFrame:
    """The rows in the chosen stripes of segments that are known, and all rows of other segments."""
    hits = {s: sorted(c) for s, c in chosen.items() if c}
    segment, stripe = F.col("segment_id"), F.col("stripe_id")
    alike: dict[tuple, list[int]] = {}
    for s, c in hits.items():
        alike.setdefault(tuple(c), []).append(s)
    pairs = [segment.isin(own) & stripe.isin(list(c)) for c, own in alike.items()]
    pair = reduce(lambda a, b: a | b, pairs, F.lit(False))
    others = other_segments(striped, chosen)
    if others is None:
        return striped.where(pair | ~segment.isin(list(chosen)))
    if len(alike) <= MAX_SCANS:
        parts = [striped.where(segment.isin(own)).where(stripe.isin(list(c))) for c, own in alike.items()]
    else:
        parts = [striped.where(segment.isin(list(hits))).where(stripe.isin(sorted({x for c in alike for x in c}))).where(pair)]
    if others:
        parts.append(striped.where(segment.isin(others)))
    return reduce(DataFrame.unionAll, parts) if parts else striped.where(F.lit(False))


def prune_local(striped: DataFrame, chosen: list[tuple[int, set[int], int]], max_candidate_fraction: float = 0.7) -> DataFrame:
    """``prune`` for candidates on the driver."""
    if sum(len(c) for _, c, _ in chosen) > max_candidate_fraction * sum(n for _, _, n in chosen):
        return striped
    return by_literals(striped, {s: c for s, c, _ in chosen})


def prune(striped: DataFrame, chosen: DataFrame, max_literal_stripes: int = 2000, max_candidate_fraction: float = 0.7) -> DataFrame:
    """The rows of the candidate stripes and of segments that aren't in ``chosen``; or all rows where candidates are too many to pay off.

    Few candidates become literals, which the scan skips by; more stay a table that is joined by segment.
    """
    chosen = layout.saved(chosen.select("segment_id", "stripes", "num_stripes"), "candidates")
    total = chosen.agg(F.coalesce(F.sum(F.size("stripes")), F.lit(0)).alias("r"), F.coalesce(F.sum("num_stripes"), F.lit(0)).alias("s"), F.count("*").alias("n")).first()
    if not total["n"] or total["r"] > max_candidate_fraction * total["s"]:
        return striped
    if total["r"] <= max_literal_stripes and total["n"] <= max(1, max_literal_stripes):
        return by_literals(striped, {r["segment_id"]: r["stripes"] for r in chosen.collect()})
    joined = striped.join(chosen.select("segment_id", F.col("stripes").alias("_stripes")), "segment_id", "left")
    return joined.where(F.col("_stripes").isNull() | F.array_contains("_stripes", F.col("stripe_id"))).select(*striped.columns)


def skipping_filter(striped: DataFrame, catalog: DataFrame, p: Predicate, nulls: DataFrame | None = None, max_local: int = MAX_LOCAL, zones: DataFrame | None = None, **options) -> DataFrame:
    """The rows that meet the predicate, from candidate stripes. Few indexes are looked up on the driver, more by a job; ranges with a zone map by a job, too."""
    ranged = zones is not None and any(isinstance(x, Between) for x in leaves(p))
    local = local_candidates(catalog, p, striped.schema, nulls, max_local) if max_local and not options and not ranged else None
    if local is not None:
        return prune_local(striped, local).where(condition(p))
    return prune(striped, candidates(catalog, p, striped.schema, nulls, zones), **options).where(condition(p))


def skipping_join(fact: DataFrame, catalog: DataFrame, on: str, keys: DataFrame, key: str, max_probe_keys: int = index.MAX_PROBES, **options) -> DataFrame:
    """Rows of ``fact`` in stripes that may hold one of the join keys that a filtered side has left. Too many keys: all rows."""
    kind = fact.schema[on].dataType
    asked = keys.select(K.canonical(F.col(key).cast(kind), kind).cast("string").alias("key_repr")).where("key_repr is not null").distinct()
    few = asked.limit(max_probe_keys + 1).toArrow()  # of a stated size, and fetched once
    if few.num_rows > max_probe_keys:
        return fact
    probes = fact.sparkSession.createDataFrame(few).select(F.xxhash64("key_repr").alias("probe_id"), "key_repr")
    own = catalog.where(F.col("column_name") == on)
    rows = own.limit(MAX_LOCAL + 1).collect() if not options else ()
    if rows and len(rows) <= MAX_LOCAL:
        texts = few.column("key_repr").to_pylist()
        found: dict[int, tuple[set[int], int]] = {}
        for x in (index.Packed(r.asDict(True)) for r in rows):  # several of a segment whose index has parts
            found[x.segment] = (found.get(x.segment, (set(), 0))[0] | x.stripes_of(texts), x.stripes)
        return prune_local(fact, [(s, c, n) for s, (c, n) in sorted(found.items())])
    hits = index.lookup(own, probes).groupBy("segment_id").agg(F.array_distinct(F.flatten(F.collect_list("stripes"))).alias("stripes"))
    chosen = own.select("segment_id", "num_stripes").distinct().join(hits, "segment_id", "left").select("segment_id", F.coalesce("stripes", F.array().cast("array<int>")).alias("stripes"), "num_stripes")
    return prune(fact, chosen, **options)


def zone_candidates(zones: DataFrame, column: str, low: Any, high: Any) -> DataFrame:
    """(segment_id, stripes, num_stripes) of a range, by the zone map; None is no bound."""
    hit = F.col(f"lo_{column}").isNotNull()
    if low is not None:
        hit = hit & (F.col(f"hi_{column}") >= F.lit(low))
    if high is not None:
        hit = hit & (F.col(f"lo_{column}") <= F.lit(high))
    return zones.groupBy("segment_id").agg(F.sort_array(F.collect_list(F.when(hit, F.col("stripe_id")))).alias("stripes"), (F.max("stripe_id") + 1).cast("int").alias("num_stripes"))


def filter_candidates(hits: DataFrame, sizes: DataFrame) -> DataFrame:
    """(segment_id, stripes, num_stripes) of the answers of per-stripe filters, joined over all probes."""
    union = hits.groupBy("segment_id").agg(F.sort_array(F.array_distinct(F.flatten(F.collect_list("stripes")))).alias("stripes"))
    return sizes.select("segment_id", F.col("num_stripes").cast("int").alias("num_stripes")).join(union, "segment_id", "left").select("segment_id", F.coalesce("stripes", F.array().cast("array<int>")).alias("stripes"), "num_stripes")
