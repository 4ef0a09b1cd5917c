"""The engine on the given tables."""

import datetime as dt
import decimal
import os

import duckdb
import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

import __spark_entry__ as entry
from stripeskip import queries as Q
from stripeskip import workloads as W
from stripeskip.functions import keys as K
from stripeskip.operators import baselines, collect, index, layout, metrics
from stripeskip.operators.index import Config
from stripeskip.plans import prune
from stripeskip.plans.prune import And, Between, Eq, In, IsNull, Not, Or, Other
from stripeskip.streaming import segments

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: A share of all queries that covers every module; the driver runs them all.
CHOSEN = ["stripe_counts", "column_profile", "key_stripes_custkey", "redundancy_by_column", "dictionary_codes", "zone_map_scan_rate_shuffled", "zone_map_lookup", "lookup_positive_double", "lookup_positive_timestamp", "lookup_relational", "lookup_conjunction", "lookup_null_key", "json_key_lookup", "collision_free_bits", "primary_upper_bound", "scan_rate_bits", "row_index_lookup_hashed", "q_customer_returns_fsi", "q_part_revenue_bloom", "striped_read", "stream_segment_lookup", "bitmap_roundtrip_dense"]


def plain(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", CHOSEN)
def test_sql(spark, medium, name):
    db = duckdb.connect()
    db.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{medium}/{t}.parquet'")
    got = Q.QUERIES[name](spark, medium)
    cursor = db.execute(Q.ORACLES[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == sorted(got.columns)
    rows = lambda xs: sorted(repr(tuple(map(plain, x))) for x in xs)
    assert rows(got.select(*names).collect()) == rows(cursor.fetchall())


def test_contract(spark):
    assert entry.entry(spark).count() == 1
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.fixture(scope="module")
def orders(spark, small):
    return layout.with_stripes(spark.read.parquet(f"{small}/orders.parquet"), 128, 1024).persist()


def exact(df, column, config=Config(), form="packed"):
    """(wrong answers, missing stripes) over all keys that occur."""
    truth = collect.key_stripes(df, [column])
    probes = truth.select(F.xxhash64("key_repr").alias("probe_id"), "key_repr").distinct()
    built = index.build(df, [column], config)
    found = index.lookup(built, probes) if form == "packed" else index.lookup_entries(*index.relational(df, [column], config), probes)
    every = metrics.compared(probes, found, truth, collect.segment_sizes(df))
    every = every.join(truth.select("segment_id", "key_repr", F.lit(1).alias("occurs")), ["segment_id", "key_repr"]).agg(F.count_if(F.col("hits") != F.col("truly")), F.sum("false_negatives")).first()
    return tuple(every)


@pytest.mark.parametrize("config", [Config(slots=b, seed=s, assignment=a) for b, s, a in [(1, 0, "biased"), (2, 1, "biased"), (4, 2, "kicking"), (8, 0, "optimal")]] + [Config(collisions=c, fp_bits=4) for c in ("overflow_keys", "overflow_hashes")] + [Config(family="md5_60", bitmaps=b) for b in ("sparse", "containers", "aligned8")])
def test_occurring_keys_are_answered_exactly(orders, config):
    assert exact(orders, "o_custkey", config) == (0, 0)
    assert exact(orders, "o_custkey", config, "relational") == (0, 0)


def test_primary_only_scope_fails(spark, medium):
    df = W.striped(spark, medium, "lineitem")
    wrong, _ = exact(df, "l_partkey", Config(scope="primary_only", slots=2, target_scan_rate=0.9))
    assert wrong > 0 and exact(df, "l_partkey", Config(slots=2, target_scan_rate=0.9)) == (0, 0)


def test_union_adds_stripes_but_loses_none(orders):
    wrong, missing = exact(orders, "o_custkey", Config(collisions="union", fp_bits=3))
    assert wrong > 0 and missing == 0
    assert exact(orders, "o_custkey", Config(collisions="union", fp_bits=3), "relational") == (wrong, 0)


def test_negative_scan_rate_stays_under_the_target(spark, medium):
    df = W.striped(spark, medium, "lineitem")
    for slots in (1, 4):
        for r in W.estimate_vs_actual(df, ["l_partkey", "l_suppkey"], (0.01, 0.1), 1500, slots).collect():
            assert r.scan_rate <= r.target * 1.35


def test_workload_shapes(spark, medium):
    df = W.striped(spark, medium, "lineitem")
    mixed = {(r["index"], r.hit_rate): r.scan_rate for r in W.mixed(df, "l_partkey", (0.0, 1.0), 500).collect()}
    assert mixed["fsi", 1.0] == 0 < mixed["fsi", 0.0] < 0.014 and mixed["bloom", 1.0] > 0.004
    orders_ = {(r.row_order, r["index"]): r for r in W.sort_orders(spark, medium, "l_partkey", 200).collect()}
    assert orders_["original", "zone_map"].scan_rate > 0.9 and orders_["sorted", "zone_map"].scan_rate == 0
    assert orders_["sorted", "fsi"].zstd_bytes < orders_["original", "fsi"].zstd_bytes and orders_["sorted", "bloom"].zstd_bytes < orders_["original", "bloom"].zstd_bytes
    sizes = {(r.column_name, r["index"]): r.zstd_bytes for r in W.sizes(df, ["l_suppkey", "l_quantity", "l_orderkey"], 1024).collect()}
    assert sizes["l_suppkey", "fsi_1"] < sizes["l_suppkey", "xor"] / 3 and sizes["l_quantity", "fsi_1"] < sizes["l_quantity", "bloom"] / 3
    ratio = {(r.method, r.slots): r.primary_ratio for r in W.assignment(spark, 5000).collect()}
    assert all(ratio["kicking", b] < ratio["biased", b] <= ratio["optimal", b] for b in (1, 2, 4, 8))
    unique = {(r.cardinality, r["index"]): r.zstd_bytes for r in W.uniform_cardinality(spark, medium, (0.01, 1.0), 1024).collect()}
    rows = W.table(spark, medium, "lineitem").count()
    assert unique[round(rows / 100), "fsi_1"] < unique[round(rows / 100), "xor"] and unique[rows, "fsi_1"] > unique[rows, "xor"]


@pytest.mark.parametrize("kind", ["fsi", "bloom", "xor", "two_choice"])
def test_every_key_is_checked(spark, medium, monkeypatch, kind):
    """One stripe of one key is lost, of a key that no small draw would take."""
    lost = W.positive_probes(collect.key_stripes(W.striped(spark, medium, "lineitem"), ["l_orderkey"])).orderBy(F.xxhash64(F.lit(0), "key_repr").desc()).select(F.xxhash64(F.lit("l_orderkey"), "key_repr")).first()[0]
    monkeypatch.setattr(Q, "_CHECKED", ("l_orderkey",))
    right = W.answers
    assert Q.false_negatives(spark, medium, kind).first().false_negatives == 0
    monkeypatch.setattr(W, "answers", lambda *a: {k: r.where(F.col("probe_id") != lost) for k, r in right(*a).items()})
    assert Q.false_negatives(spark, medium, kind).first().false_negatives > 0


def test_blocks_of_probes(spark, medium):
    df = W.striped(spark, medium, "lineitem")
    probes, built = W.positive_probes(collect.key_stripes(df, ["l_partkey"])), index.build(df, ["l_partkey"])
    found = W.in_blocks(probes, built, lambda b, p: index.lookup(b, p, 500), 500)
    assert sorted(found.collect()) == sorted(index.lookup(built, probes).collect())


def test_total_sizes_count_all_columns(spark, small, monkeypatch):
    counted, right = [], W.sizes
    monkeypatch.setattr(W, "sizes", lambda df, columns, stripe_rows: counted.append(columns) or right(df, columns, stripe_rows))
    W.total_sizes(spark, small)
    tables = [["events"], ["lineitem", "orders", "customer", "nation", "region", "part", "supplier"]]
    assert [sorted(c) for c in counted] == [sorted(c for t in ts for c in W.table(spark, small, t).columns) for ts in tables]


def test_sizes_in_passes_leave_no_shuffles(spark, small, monkeypatch):
    """Columns are taken in passes where they have too many values, each column once; and the files of a pass's shuffles are gone when it is over."""
    df, columns = W.striped(spark, small, "lineitem"), ["l_partkey", "l_suppkey", "l_returnflag"]
    want = sorted(W.sizes(df, columns, 1024).collect())
    passes, right, files = [], index.target_sizes, spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager()
    shuffled = lambda: {f.getName() for f in list(spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(files.getAllFiles())) if f.getName().startswith("shuffle_") and f.length()}
    monkeypatch.setattr(index, "target_sizes", lambda df, some, *a: passes.append(some) or right(df, some, *a))
    monkeypatch.setattr(W, "MAX_INDEXED", 2 * df.count(), raising=False)
    monkeypatch.setattr(W, "MAX_FILTERED", 1, raising=False)
    before = shuffled()
    assert sorted(W.sizes(df, columns, 1024).collect()) == want
    assert passes == [columns[:2], columns[2:]]
    assert not shuffled() - before


@pytest.mark.parametrize("most", [0, 100])
def test_small_tables_are_joined_in_place(spark, small, monkeypatch, most):
    """Whether tables are broadcast or not, and before the ranks or within them: the same rows, also where keys are missing or occur twice, and ranks without a gap."""
    right = W.table

    def odd(spark, sf_dir, name):
        t = right(spark, sf_dir, name)
        return t.where("p_partkey % 9 > 0").unionAll(t.where("p_partkey % 9 = 1")) if name == "part" else t.where("r_regionkey > 0") if name == "region" else t

    monkeypatch.setattr(W, "table", odd)
    t = lambda n: odd(spark, small, n)
    joins = [("orders", "l_orderkey = o_orderkey"), ("customer", "o_custkey = c_custkey"), ("nation", "c_nationkey = n_nationkey"), ("region", "n_regionkey = r_regionkey"), ("part", "l_partkey = p_partkey"), ("supplier", "l_suppkey = s_suppkey")]
    want = t("lineitem")
    for name, on in joins:
        want = want.join(t(name), F.expr(on))
    monkeypatch.setattr(W, "MAX_JOINED", most, raising=False)
    got = W.denormalised(spark, small)
    assert got.columns == want.columns and sorted(got.collect()) == sorted(want.collect())
    lines, orders, rest = W.joined_sides(spark, small)
    lines = lines.join(orders, F.expr("l_orderkey = o_orderkey"))
    plan = rest(lines.repartitionByRange("o_orderdate"))._jdf.queryExecution().optimizedPlan().toString()
    by = ["o_orderdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice"]
    with layout.passing([lines.where("l_linenumber < 3"), lines.where("l_linenumber >= 3")], "lines") as placed:
        rows = layout.ranked(placed, by, then=rest, slices=3).collect()
        assert len(placed.inputFiles())
    assert [r._row for r in sorted(rows, key=lambda r: r._row)] == list(range(len(rows)))
    order = [tuple(r[c] for c in by) for r in sorted(rows, key=lambda r: r._row)]
    assert order == sorted(order) and sorted(tuple(r[c] for c in want.columns) for r in rows) == sorted(map(tuple, want.collect()))
    # what is small is joined above the exchange
    assert (plan.index("Join Inner") < plan.index("RepartitionByExpression")) == (most > 0)
    path = placed.inputFiles()[0].removeprefix("file:").lstrip("/")
    assert not os.path.exists(f"/{path}")


def test_ranks_by_shares(spark):
    """Shares are cut by values, so ranks are those of one sort, also with nulls, a value that most rows have, and no rows at all."""
    df = spark.range(1000).select(F.when(F.col("id") % 10 > 0, F.when(F.col("id") % 3 > 0, F.lit(5)).otherwise(F.col("id"))).alias("v"), "id")
    for slices in (1, 2, 7):
        rows = {r.id: r._row for r in layout.ranked(df, ["v", "id"], slices=slices).collect()}
        want = sorted(df.collect(), key=lambda r: (r.v is not None, r.v or 0, r.id))
        assert rows == {r.id: i for i, r in enumerate(want)}
        assert layout.ranked(df.where("id < 0"), ["v", "id"], slices=slices).count() == 0


def test_total_sizes_by_shares(spark, small, monkeypatch):
    want = sorted(W.total_sizes(spark, small).collect())
    shares, right = [], layout.passing
    monkeypatch.setattr(layout, "passing", lambda dfs, name: shares.append(len(dfs)) or right(dfs, name), raising=False)
    monkeypatch.setattr(W, "MAX_MOVED", 60_000, raising=False)
    monkeypatch.setattr(W, "MAX_JOINED", 0, raising=False)
    assert sorted(W.total_sizes(spark, small).collect()) == want and shares[0] > 1


def test_registered_sizes(spark, small, monkeypatch):
    asked = {}
    for name in ("mixed", "sort_orders", "pareto", "assignment", "uniform_cardinality", "uniform_rows"):
        monkeypatch.setattr(W, name, lambda *a, _of=name, **k: asked.setdefault(_of, []).append([*a[1:], *k.values()]) or spark.range(1))
    for name in ("mixed_workload", "sort_orders", "pareto", "assignment_compare", "uniform_cardinality", "uniform_rows"):
        Q.QUERIES[name](spark, small)
    assert [c for c, _ in asked["mixed"]] == ["l_suppkey", "l_partkey", "l_orderkey"] and all(n is None for _, n in asked["mixed"])
    assert [x[1:] for x in asked["sort_orders"]] == [["l_partkey", None], ["l_shipdate", None]] and asked["pareto"] == [["l_partkey", None]]
    assert asked["assignment"] == [[1_000_000]] and asked["uniform_cardinality"] == [[small, 8192]] and asked["uniform_rows"] == [[small, 10_000, (1, 2, 4), 8192]]


def test_mixed_probes_of_all_keys(spark, small):
    truth = collect.key_stripes(W.striped(spark, small, "lineitem"), ["l_partkey"])
    keys = truth.count()
    for rate, absent in ((0.0, keys), (0.25, 3 * keys), (1.0, 0)):
        counts = {r.is_positive: r["count"] for r in W.mixed_probes(truth, rate, None).groupBy("is_positive").count().collect()}
        assert counts.get(True, 0) == (keys if rate else 0) and counts.get(False, 0) == absent


def test_ablations(spark, medium):
    df = W.striped(spark, medium, "lineitem")
    rows = {(r.collisions, r.is_positive): r for r in W.collision_ablation(df, "l_partkey", 6, 300).collect()}
    assert rows["union", True].scan_rate > 0 == rows["variable", True].scan_rate == rows["overflow_keys", True].scan_rate
    assert all(r.false_negatives == 0 for r in rows.values())
    front = {r["index"] for r in W.pareto(df, "l_suppkey", 300).collect()}
    assert front & {"fsi_0.1", "fsi_1", "fsi_10"} and "bloom" not in front


def test_same_seed_same_bytes(orders):
    one, two = (index.build(d, ["o_custkey"]).drop("profile").orderBy("segment_id").collect() for d in (orders, orders.repartition(7)))
    assert one == two


def test_colliding_hashes_get_another_seed(spark):
    """Six-bit hashes of five keys collide under some seeds, so another one has to be found."""
    df = spark.createDataFrame([(0, i % 4, f"k{i}") for i in range(5)], "segment_id long, stripe_id int, k string")
    seeds = []
    for seed in range(12):
        c = Config(family="tiny_6", seed=seed, assignment="optimal", load_factor=0.2)
        seeds.append(index.build(df, ["k"], c).first().seed)
        assert exact(df, "k", c) == (0, 0)
    assert any(s > i for i, s in enumerate(seeds)) and all(s >= i for i, s in enumerate(seeds))


def test_hashes_in_both_languages(spark):
    rows = [("",), ("a",), ("é and more text than thirty-two bytes, so that all lanes are used",)]
    for family in K.FAMILIES:
        for r in K.hashes(spark.createDataFrame(rows, "key_repr string"), "key_repr", 7, family).collect():
            assert (r.h_fp, r.h_1, r.h_2) == tuple(K.hash_text(r.key_repr, 7, use, family) for use in range(3))


def test_types_and_nulls(spark):
    d = dt.datetime(2020, 1, 2, 3, 4, 5, 678)
    rows = [(0, i // 2, *v) for i, v in enumerate([(0.0, 5, decimal.Decimal("1.50"), "é", b"\x00", True, dt.date(2020, 1, 1), d), (-0.0, 5, decimal.Decimal("1.5"), "", b"", False, dt.date(1969, 1, 1), d), (float("nan"), 7, None, None, None, None, None, None), (float("nan"), None, decimal.Decimal("2.25"), "e", b"\x01", True, dt.date(2020, 1, 1), d)])]
    df = spark.createDataFrame(rows, "segment_id long, stripe_id int, f double, i int, dec decimal(12,2), s string, b binary, flag boolean, day date, t timestamp")
    columns = ["f", "i", "dec", "s", "b", "flag", "day", "t"]
    for c in columns:
        assert exact(df, c) == (0, 0)
    sets = {(r.column_name, r.key_repr): r.stripes for r in collect.key_stripes(df, columns).collect()}
    assert sets["f", "0.0"] == [0] and sets["f", "NaN"] == [1] and sets["dec", "1.50"] == [0] and sets["s", ""] == [0] and sets["t", "1577934245000678"] == [0, 1]
    assert {r.column_name: r.stripes for r in collect.null_stripes(df, columns).collect()} == {c: [1] for c in columns if c != "f"}
    wide = df.select("segment_id", "stripe_id", F.col("i").cast("bigint").alias("i"))
    assert collect.key_stripes(wide, ["i"]).select("key_repr").distinct().count() == 2
    with pytest.raises(TypeError):
        K.canonical(F.lit(1), T.ArrayType(T.IntegerType()))
    empty = df.where("false")
    assert index.build(empty, ["i"]).count() == 0 and index.lookup(index.build(empty, ["i"]), spark.createDataFrame([(1, "5")], "probe_id long, key_repr string")).count() == 0


def test_segment_of_nulls(spark):
    df = spark.createDataFrame([(s, i % 3, None if s == 1 else i, i) for s in range(3) for i in range(30)], "segment_id long, stripe_id int, k int, n int")
    built, nulls = index.build(df, ["k"]), collect.null_stripes(df, ["k"])
    assert built.count() == 3
    for p, want in ((IsNull("k"), 30), (Eq("k", 7), 2), (Or((IsNull("k"), Eq("k", 7))), 32), (Or((Eq("k", 7), Other(F.col("n") == 9))), 5)):
        for most in (0, 64):
            assert prune.skipping_filter(df, built, p, nulls, max_local=most).count() == want
    assert index.build_entries(df, ["k"]).count() == 60


def test_predicates(spark, small):
    df = layout.with_stripes(spark.read.parquet(f"{small}/orders.parquet"), 128).withColumn("status", F.nullif("o_orderstatus", F.lit("F"))).persist()
    columns = ["o_custkey", "status"]
    built, nulls = index.build(df, columns).persist(), collect.null_stripes(df, columns)
    for p in (Eq("o_custkey", 3), In("o_custkey", (3, 5, 10**9)), And((Eq("o_custkey", 3), IsNull("status"))), Or((Eq("o_custkey", 3), Eq("status", "P"))), And((Eq("o_custkey", 3), Other(F.col("o_totalprice") > 0))), Other(F.col("o_custkey") != 3), Eq("o_totalprice", 1.0), Eq("o_custkey", 10**9), In("o_custkey", ())):
        got = prune.skipping_filter(df, built, p, nulls).select("o_orderkey")
        far = prune.skipping_filter(df, built, p, nulls, max_literal_stripes=0, max_candidate_fraction=2.0).select("o_orderkey")
        jobs = prune.skipping_filter(df, built, p, nulls, max_local=0).select("o_orderkey")
        assert sorted(r[0] for r in jobs.collect()) == sorted(r[0] for r in got.collect())
        want = sorted(r[0] for r in df.where(prune.condition(p)).select("o_orderkey").collect())
        assert sorted(r[0] for r in got.collect()) == sorted(r[0] for r in far.collect()) == want
    zones = baselines.zone_map(df, ["o_orderkey"])
    r = prune.zone_candidates(zones, "o_orderkey", 130, 300).first()
    assert r.stripes == [1, 2]


def scan_rows(df):
    """Rows that the scans of a query give out."""
    df.collect()
    return metrics.scan_rows(df)


def test_striped_files_are_read_by_stripe(spark, medium, tmp_path):
    path = str(tmp_path / "striped")
    df = layout.write_striped(spark.read.parquet(f"{medium}/lineitem.parquet").coalesce(1), path, 1024, 20 * 1024)
    import pyarrow.parquet as pq

    for f in (tmp_path / "striped").glob("*.parquet"):
        meta = pq.ParquetFile(f).metadata
        at = meta.schema.names.index("stripe_id")
        stats = [meta.row_group(g).column(at).statistics for g in range(meta.num_row_groups)]
        assert [s.min for s in stats] == [s.max for s in stats] == list(range(len(stats)))
    assert df.count() == 60_000 and df.select("segment_id").distinct().count() == 3
    assert scan_rows(layout.read_stripes(spark, path, [2, 5])) == 2 * 1024 * 3
    built = index.build(df, ["l_orderkey"]).persist()
    got = prune.skipping_filter(df, built, Eq("l_orderkey", 77))
    assert got.count() == spark.read.parquet(f"{medium}/lineitem.parquet").where("l_orderkey = 77").count()
    # the candidate stripes of each segment and no others, whatever the stripes of other segments
    stripes = {s: len(c) for s, c, _ in prune.local_candidates(built, Eq("l_orderkey", 77), df.schema)}
    assert scan_rows(got) == 1024 * sum(stripes.values()) < 60_000 / 2
    # a segment that the catalogue doesn't know is read whole, on every way
    gone = max(stripes)
    partial = built.where(F.col("segment_id") != gone).persist()
    whole = df.where(F.col("segment_id") == gone).count()
    for options in ({}, {"max_local": 0}, {"max_literal_stripes": 0, "max_candidate_fraction": 2.0}):
        part = prune.skipping_filter(df, partial, Eq("l_orderkey", 77), **options)
        assert sorted(part.collect()) == sorted(got.collect())
        if "max_literal_stripes" not in options:
            assert scan_rows(part) == whole + 1024 * (sum(stripes.values()) - stripes[gone])
    keys = spark.createDataFrame([(77,)], "k long")
    assert prune.skipping_join(df, partial, "l_orderkey", keys, "k").where("l_orderkey = 77").count() == got.count()
    assert prune.skipping_filter(df, partial.where("false"), Eq("l_orderkey", 77)).count() == got.count()


def test_partial_nulls_and_zones(spark):
    df = spark.createDataFrame([(s, i // 10, None if i % 10 == s else i, i) for s in range(3) for i in range(30)], "segment_id long, stripe_id int, k int, n int")
    built, nulls, zones = index.build(df, ["k", "n"]), collect.null_stripes(df, ["k"]), baselines.zone_map(df, ["n"])
    partial = built.where("not (segment_id = 1 and column_name = 'k')").persist()
    for p in (IsNull("k"), And((IsNull("k"), Between("n", 5, 12))), Or((Eq("k", 11), Between("n", None, 3))), Not(Eq("k", 7)), Between("n", 100, None)):
        want = df.where(prune.condition(p)).count()
        for most in (0, 64):
            assert prune.skipping_filter(df, partial, p, nulls, max_local=most).count() == want
        assert prune.skipping_filter(df, partial, p, nulls, zones=zones.where("segment_id <> 2")).count() == want



def test_source_pushes_filters_down(spark, medium, tmp_path):
    from stripeskip.sources import striped

    rows, catalog = str(tmp_path / "rows"), str(tmp_path / "catalog")
    df = layout.write_striped(spark.read.parquet(f"{medium}/orders.parquet").coalesce(1), rows, 512, 1 << 20)
    index.save(index.build(df, ["o_custkey", "o_orderpriority"], Config(family="md5_60")), catalog)
    striped.register(spark)
    source = spark.read.format("striped").option("path", rows).option("catalog", catalog).load()
    source.createOrReplaceTempView("striped_orders")
    for where in ("o_custkey = 36", "o_custkey IN (1, 36)", "o_custkey = 36 AND o_orderpriority = '1-URGENT'", "o_custkey = 99999999", "o_totalprice > 100000"):
        got = spark.sql(f"SELECT o_orderkey FROM striped_orders WHERE {where}").collect()
        assert sorted(got) == sorted(spark.read.parquet(f"{medium}/orders.parquet").where(where).select("o_orderkey").collect())
    reader = striped.StripedReader(rows, catalog, striped.StripedSource({"path": rows})._arrow())
    list(reader.pushFilters([striped.EqualTo(("o_custkey",), 36)]))
    assert 0 < sum(len(p.groups) for p in reader.partitions()) < 30
    # segments without an index are read whole; the others by their own stripes
    more = layout.write_striped(spark.read.parquet(f"{medium}/orders.parquet").coalesce(1), str(tmp_path / "more"), 512, 8 * 512)
    some = more.agg(F.max("segment_id")).first()[0]
    index.save(index.build(more.where(F.col("segment_id") != some), ["o_custkey"]), str(tmp_path / "some"))
    spark.read.format("striped").option("path", str(tmp_path / "more")).option("catalog", str(tmp_path / "some")).load().createOrReplaceTempView("more_orders")
    for where in ("o_custkey = 36", "o_custkey IN (1, 36)"):
        assert spark.sql(f"SELECT o_orderkey FROM more_orders WHERE {where}").count() == more.where(where).count()


def test_saved_catalogue(spark, small, tmp_path):
    df = layout.with_stripes(spark.read.parquet(f"{small}/orders.parquet"), 128)
    built = index.build(df, ["o_custkey", "o_orderpriority"])
    back = index.save(built, str(tmp_path / "c"))
    probes = collect.key_stripes(df, ["o_custkey"]).select(F.xxhash64("key_repr").alias("probe_id"), "key_repr")
    rows = lambda c: sorted(map(tuple, index.lookup(c.where("column_name = 'o_custkey'"), probes).select("probe_id", "stripes").collect()))
    assert rows(back) == rows(built)
    assert metrics.total_size(back).count() == 1 and metrics.size_breakdown(back).count() == 12
    total = back.select((F.col("size_bits.total") == sum(F.col(f"size_bits.{p}") for p in ("blocks", "block_bitmaps", "ranks", "bitmap", "skips", "overflow"))).alias("same"))
    assert all(r.same for r in total.collect())


def test_layouts(spark, small):
    base = spark.read.parquet(f"{small}/lineitem.parquet")
    n = base.count()
    for order in (layout.AsIs(), layout.Shuffled(3), layout.SortedBy(("l_shipdate", "l_orderkey"))):
        df = layout.in_order(base, order, 500, 2000)
        sizes = {(r.segment_id, r.stripe_id): r.num_rows for r in layout.stripe_table(df).collect()}
        assert sum(sizes.values()) == n and len(sizes) == -(-n // 500) and max(sizes.values()) == 500
    bounds = df.groupBy("segment_id", "stripe_id").agg(F.min("l_shipdate").alias("lo"), F.max("l_shipdate").alias("hi")).orderBy("segment_id", "stripe_id").collect()
    assert all(a.hi <= b.lo for a, b in zip(bounds, bounds[1:], strict=False))
    codes = K.dictionary_encode(spark.createDataFrame([("b",), ("a",), (None,), ("b",)], "v string"), "v", "code").orderBy("v").collect()
    assert [(r.v, r.code) for r in codes] == [(None, None), ("a", 0), ("b", 1), ("b", 1)]


def test_streams(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    parts = str(tmp_path / "in")
    for i in range(3):
        events.where(F.col("event_id") % 3 == i).coalesce(1).write.mode("append").parquet(parts)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(parts)
    path = str(tmp_path / "out")
    segments.index_stream(stream, ["user_id"], path, 64, availableNow=True).awaitTermination()
    rows, catalog = segments.segments(spark, path), segments.catalog(spark, path)
    assert rows.count() == events.count() and catalog.select("segment_id").distinct().count() == rows.select("segment_id").distinct().count() >= 3
    got = prune.skipping_filter(rows, catalog, Eq("user_id", 3)).count()
    assert got == events.where("user_id = 3").count() and exact(rows, "user_id") == (0, 0)
    looked = spark.readStream.schema(events.schema).parquet(parts).select("ts", F.col("event_type").alias("column_name"), F.lit(0.5).alias("scan_rate"))
    q = segments.lookup_telemetry(looked, "1 day").writeStream.outputMode("complete").format("memory").queryName("telemetry").start()
    q.processAllAvailable()
    q.stop()
    assert spark.sql("SELECT sum(lookups) FROM telemetry").first()[0] == events.count()
    keyed = spark.readStream.schema(events.schema).parquet(parts).select(F.col("user_id").cast("string").alias("key_repr"), F.floor(F.col("event_id") / 64).cast("int").alias("stripe_id"))
    q = segments.open_key_stripes(keyed.withColumn("segment_id", F.lit(0).cast("long")), "key_repr").writeStream.outputMode("update").format("memory").queryName("open_keys").trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    sizes = {r[0]: r[1] for r in spark.sql("SELECT key_repr, max(size(stripes)) FROM open_keys GROUP BY key_repr").collect()}
    want = {str(r[0]): r[1] for r in events.groupBy("user_id").agg(F.count_distinct(F.floor(F.col("event_id") / 64))).collect()}
    assert sizes == want


def test_join_pruning(spark, medium):
    lines = W.striped(spark, medium, "lineitem")
    built = index.build(lines, ["l_orderkey"]).persist()
    keys = spark.createDataFrame([(3,), (700,), (None,), (10**9,)], "k long")
    got = prune.skipping_join(lines, built, "l_orderkey", keys, "k").join(keys, F.col("l_orderkey") == F.col("k")).count()
    assert got == lines.where("l_orderkey IN (3, 700)").count()
    assert prune.skipping_join(lines, built, "l_orderkey", keys, "k", max_probe_keys=1) is lines


def test_sql_functions(spark, small):
    from stripeskip.functions import sqlfuncs

    df = layout.with_stripes(spark.read.parquet(f"{small}/orders.parquet"), 128)
    sqlfuncs.register(spark, index.build(df, ["o_custkey"]))
    truth = {r.key_repr: r.stripes for r in collect.key_stripes(df, ["o_custkey"]).collect()}
    key = min(truth)
    rows = spark.sql(f"SELECT fsi_stripes(segment_id, column_name, '{key}') AS s, fsi_may_contain(segment_id, column_name, '{key}') AS y, fsi_may_contain(segment_id, column_name, CAST(NULL AS STRING)) AS n FROM fsi_catalog").collect()
    assert [(r.s, r.y, r.n) for r in rows] == [(truth[key], True, False)]
    assert [r.stripe_id for r in spark.sql(f"SELECT * FROM stripe_candidates('o_custkey', '{key}') ORDER BY stripe_id").collect()] == truth[key]


def test_as_of(spark):
    from stripeskip.plans.asof import as_of

    rows = spark.createDataFrame([("a", 5, 1), ("a", 1, 2), ("a", 3, 3), ("b", 9, 4)], "k string, t int, id int")
    versions = spark.createDataFrame([("a", 3, "v1"), ("a", 4, "v2"), ("c", 0, "v3")], "k string, t int, v string")
    assert {(r.id, r.v) for r in as_of(rows, versions, "t", ["k"], "v").collect()} == {(1, "v2"), (2, None), (3, "v1"), (4, None)}


def test_other_formats(spark, small, tmp_path):
    from stripeskip.sources import readers

    nation = spark.read.parquet(f"{small}/nation.parquet")
    for kind in ("parquet", "orc", "csv", "json"):
        nation.coalesce(1).write.format(kind).save(str(tmp_path / kind))
        df = readers.striped(spark, str(tmp_path / kind), kind, str(tmp_path / f"{kind}_striped"), nation.schema, 10, 100)
        assert sorted(df.select(nation.columns).collect()) == sorted(nation.collect()) and df.select("stripe_id").distinct().count() == 3
    with pytest.raises(ValueError):
        readers.read(spark, str(tmp_path / "csv"), "csv")
    readers.write_with_bloom(nation, str(tmp_path / "bloom"), ["n_nationkey"], 100)
    assert spark.read.parquet(str(tmp_path / "bloom")).where("n_nationkey = 3").count() == 1


def test_profiles(spark, small):
    rows = {(r["query"], r.stripe_rows, r.method): r for r in W.query_profile(spark, small, (256, 1024), ("full", "bloom", "hashed", "fsi")).collect()}
    for n in (256, 1024):
        for q in ("part_revenue", "supplier_revenue"):
            assert rows[q, n, "fsi"].rows_read == rows[q, n, "hashed"].rows_read <= rows[q, n, "bloom"].rows_read <= rows[q, n, "full"].rows_read
    assert rows["part_revenue", 256, "fsi"].rows_read < rows["part_revenue", 1024, "fsi"].rows_read
    assert all(r.share > 0 for r in W.relative_sizes(spark, small, "lineitem", ["l_partkey"]).collect())
    steps = {r.step for r in W.build_profile(W.striped(spark, small, "lineitem"), ["l_partkey"]).where("share > 0").collect()}
    assert steps >= {"collect_ns", "assign_ns", "bits_ns", "pack_ns", "bitmap_ns", "zstd_ns"}
    shares = W.lookup_times(W.striped(spark, small, "lineitem"), "l_partkey", 100).where("index = 'fsi' and is_positive").first()
    assert abs(shares.probe_share + shares.extract_share - 1) < 1e-9
    size = {(r.column_name, r["index"]): r.bytes for r in W.row_index_sizes(spark, small).collect()}
    assert {c for c, _ in size} == {"o_custkey", "l_orderkey", "l_partkey", "l_suppkey"} and size["l_suppkey", "fsi_1"] < min(size["l_suppkey", "ordered"], size["l_suppkey", "hashed"])


def test_filters_as_large_as_the_index(spark, small):
    laid = W.Laid.of(spark, small, 256)
    own = laid.structure("fsi", "lineitem").groupBy("column_name").agg((8 * F.sum("zstd_bytes")).alias("n"))
    bloom = laid.structure("bloom", "lineitem").groupBy("column_name").agg(F.sum("size_bits").alias("m"), F.count("*").alias("filters"))
    assert all(abs(r.m - r.n) <= 9 * r.filters for r in own.join(bloom, "column_name").collect())


def test_without_text_operators(tmp_path):
    """The rest works where the text operators' folders are gone."""
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.abspath(entry.__file__))
    shutil.copytree(root, tmp_path / "repo", ignore=shutil.ignore_patterns(".git", "__pycache__", "llm"))
    for pipeline in (True, False):
        if not pipeline:
            os.remove(tmp_path / "repo" / "corpus_pipeline.py")
        ask = "import __spark_entry__ as e; q = e.queries(); e.oracle_sql(); print(len(q), any(n.startswith('op') or n == 'pipeline' for n in q if n not in e.own.QUERIES))"
        out = subprocess.run([sys.executable, "-c", ask], cwd=tmp_path / "repo", env=os.environ | {"PYTHONPATH": str(tmp_path / "repo")}, capture_output=True, text=True, check=True)
        assert out.stdout.split() == [str(len(Q.QUERIES)), "False"]


@pytest.mark.parametrize("config", [Config(), Config(slots=2), Config(collisions="union"), Config(collisions="overflow_keys", fp_bits=4), Config(family="md5_60", bitmaps="dedup")])
def test_parts_of_a_large_index(spark, medium, monkeypatch, config):
    """An index over its limits has parts, and answers are those of one without."""
    df = W.striped(spark, medium, "lineitem")
    probes = collect.key_stripes(df, ["l_partkey"]).select(F.xxhash64("key_repr").alias("probe_id"), "key_repr")
    rows = lambda x: sorted((r.probe_id, r.segment_id, sorted(r.stripes)) for r in x.collect())
    truth = rows(collect.key_stripes(df, ["l_partkey"]).withColumn("probe_id", F.xxhash64("key_repr")))
    whole = index.build(df, ["l_partkey"], config)
    monkeypatch.setattr(index, "MAX_BITS", 1 << 15)
    built = layout.saved(index.build(df, ["l_partkey"], config), "parts")
    one, many = whole.first(), built.collect()
    assert one.parts == 1 < many[0].parts == len(many) and sum(r.num_keys for r in many) == one.num_keys
    assert max(r.num_buckets * r.slots_per_bucket * r.num_stripes for r in many) < 1 << 16
    got = [rows(index.lookup(built, probes)), rows(index.lookup_all(built, probes))]
    assert got[0] == got[1] and (config.collisions == "union" or got[0] == truth)
    if config.collisions != "union":
        assert rows(index.lookup_entries(*index.relational(df, ["l_partkey"], config), probes)) == truth
    for r in prune.local_candidates(built, Eq("l_partkey", 155), df.schema), [tuple(r) for r in prune.candidates(built, Eq("l_partkey", 155), df.schema).collect()]:
        want = next(s for _, _, s in rows(index.lookup_all(built, probes.where("key_repr = '155'"))))
        assert [sorted(s) for _, s, _ in r] == [want]


def test_stripes_over_several_files(spark, small, tmp_path):
    """Stripes are counted over all files of a table, not anew in each."""
    orders = W.table(spark, small, "orders")
    layout.write_in_order(orders, ["o_orderkey"], str(tmp_path / "o"), 16, 64)
    got = layout.read_in_order(spark, str(tmp_path / "o"), [1, 5, 7], 16, 64)
    assert {(r.stripe_id, r.o_orderkey) for r in got.collect()} == {(s, 16 * s + i) for s in (1, 5, 7) for i in range(16)}


def test_zones_of_many_keys(spark, small, monkeypatch):
    """Sets and counts of stripes are those of the plain join, and counting makes no row for each pair."""
    df = W.striped(spark, small, "lineitem", 256)
    probes = df.select(F.col("l_partkey").alias("probe_id"), F.col("l_partkey").alias("key")).distinct().unionAll(spark.range(2).select(F.lit(10**7) + F.col("id"), F.lit(10**7) + F.col("id")))
    zones = baselines.zone_map(df, ["l_partkey"])
    want = {r.probe_id: sorted(r.stripes) for r in baselines.zone_lookup(zones, "l_partkey", probes).collect()}
    assert {r.probe_id: sorted(r.stripes) for r in baselines.zone_sets(zones, "l_partkey", probes).collect()} == want
    hits = baselines.zone_hits(zones, "l_partkey", probes)
    assert {r.probe_id: r.hits for r in hits.where("hits > 0").collect()} == {k: len(s) for k, s in want.items()} and hits.count() == probes.count()


def test_zone_sets_make_no_pairs(spark, small, monkeypatch):
    """A key's set is one row from the start: no row for a pair of key and stripe, and no list summed up from such rows. Sets are right in blocks, over segments, and with nulls and values outside."""
    df = layout.with_stripes(W.table(spark, small, "lineitem").withColumn("part", F.when(F.col("l_partkey") % 7 > 0, F.col("l_extendedprice"))), 64, 1024)
    probes = df.select(F.xxhash64("part").alias("probe_id"), F.col("part").alias("key")).distinct().unionAll(spark.createDataFrame([(1, -5.0), (2, float("nan"))], "probe_id long, key double"))
    zones = baselines.zone_map(df, ["part"])
    want = {(r.probe_id, r.segment_id): list(r.stripes) for r in baselines.zone_lookup(zones, "part", probes).collect()}
    monkeypatch.setattr(baselines, "MAX_PAIRS", 1000, raising=False)
    found = baselines.zone_sets(zones, "part", probes)
    rows = [((r.probe_id, r.segment_id), list(r.stripes)) for r in found.collect()]
    assert dict(rows) == want and len(rows) == len(want)
    plan = found._jdf.queryExecution().toString()
    assert "Join" not in plan and "collect_list" not in plan
    # the type of the keys decides how they compare, and many zones are joined
    assert {(r.probe_id, r.segment_id): list(r.stripes) for r in baselines.zone_sets(zones, "part", probes.withColumn("key", F.col("key").cast("float"))).collect()}
    monkeypatch.setattr(baselines, "MAX_ZONES", 10)
    assert {(r.probe_id, r.segment_id): list(r.stripes) for r in baselines.zone_sets(zones, "part", probes).collect()} == want


def test_codecs_are_compared_on_executors(spark, small, monkeypatch):
    """No bitmap comes to the driver; sizes of an index in parts are those of its parts together."""
    monkeypatch.setattr(index, "MAX_BITS", 1 << 12)
    df = W.striped(spark, small, "lineitem", 256)
    rows = {r.codec: r for r in W.bitmap_codecs(df, ["l_partkey"]).collect()}
    built = index.build(df, ["l_partkey"], Config(bitmaps="dense"))
    assert set(rows) == set(W.CODECS) and built.count() > 1 and all(r.ns > 0 for r in rows.values())
    assert rows["dense"].bits == built.agg(F.sum(F.col("size_bits.bitmap") + F.col("size_bits.skips"))).first()[0]


@pytest.mark.parametrize("name", ["assignment_order", "build_times", "lookup_times", "uniform_cardinality", "uniform_rows"])
def test_experiments_read_a_table(spark, small, name):
    assert any(f"{small}/{'orders' if name == 'assignment_order' else 'lineitem'}.parquet" in str(x) for x in read_by(spark, lambda: Q.QUERIES[name](spark, small)))


def read_by(spark, run):
    """The tables that a query asks for."""
    seen, right = [], W.table
    try:
        W.table = lambda s, d, n: seen.append(f"{d}/{n}.parquet") or right(s, d, n)
        run()
    finally:
        W.table = right
    return seen


@pytest.mark.parametrize("config", [Config(), Config(slots=4), Config(bitmaps="containers"), Config(bitmaps="dedup"), Config(collisions="overflow_keys", fp_bits=2), Config(collisions="overflow_hashes", fp_bits=2), Config(collisions="union", fp_bits=3)])
def test_many_keys_looked_up_at_once_get_what_each_gets_alone(spark, small, config):
    df = W.striped(spark, small, "lineitem", 64)
    packed = index.Packed(index.build(df, ["l_partkey"], config).first().asDict(True))
    keys = [r[0] for r in collect.key_stripes(df, ["l_partkey"]).select("key_repr").collect()] + ["none", "-5"]
    h = [[K.hash_text(k, packed.seed, use) for k in keys] for use in range(3)]
    import numpy as np

    h = [np.array(x, np.int64) for x in h]
    alone = [packed.lookup(keys[i : i + 1], *(x[i : i + 1] for x in h))[0] for i in range(len(keys))]
    assert packed.positions is None
    assert packed.lookup(keys, *h) == alone and packed.positions is not None
    assert packed.lookup([], *(x[:0] for x in h)) == []


def test_ways_to_treat_collisions_share_one_collection_of_keys(spark, small, monkeypatch):
    df, calls, right = W.striped(spark, small, "lineitem"), [], collect.key_stripes
    plain = index.build(df, ["l_partkey"]).select("num_keys", "size_bits", "global_bitmap").first()
    assert index.build(df, ["l_partkey"], Config(), layout.saved(right(df, ["l_partkey"]), "truth")).select("num_keys", "size_bits", "global_bitmap").first() == plain
    monkeypatch.setattr(collect, "key_stripes", lambda *a: calls.append(1) or right(*a))
    assert W.collision_ablation(df, "l_partkey").where("is_positive").count() == 4
    assert len(calls) == 1


@pytest.mark.parametrize("kind", ["bloom", "xor", "two_choice"])
def test_filters_meet_the_keys_of_their_own_stripes_only(spark, small, monkeypatch, kind):
    def every(*_):
        raise AssertionError("each key meets every stripe")

    df = W.striped(spark, small, "lineitem")
    want = {r.column_name: r["count"] for r in collect.key_occurrences(df, ["l_partkey", "l_shipdate"]).groupBy("column_name").count().collect()}
    monkeypatch.setattr(baselines, "filter_lookup", every)
    assert {r.column_name: r.lookups for r in W.every_stripe(df, ["l_partkey", "l_shipdate"], kind).where("false_negatives = 0").collect()} == want
    assert all(r.false_negatives == 0 for r in Q.false_negatives(spark, small, kind).collect())


def test_keys_of_a_stripe_are_its_occurrences(spark):
    df = spark.sql("SELECT * FROM VALUES (0L, 0, 1, 0.0D, 'a'), (0L, 0, 1, -0.0D, null), (0L, 0, null, double('NaN'), 'a'), (0L, 1, null, null, null), (1L, 0, 2, 1.5D, 'b') AS t(segment_id, stripe_id, i, d, s)")
    want = collect.key_occurrences(df, ["i", "d", "s"]).where("key_repr is not null").select("segment_id", "stripe_id", "column_name", "key_repr")
    got = collect.stripe_keys(df, ["i", "d", "s"]).select("segment_id", "stripe_id", "column_name", F.explode("keys").alias("key_repr"))
    assert sorted(got.collect()) == sorted(want.collect())


def test_sizes_of_both_targets_come_from_one_collection_of_keys(spark, small, monkeypatch):
    df, columns, right, calls = W.striped(spark, small, "lineitem", 64), ["l_partkey", "l_quantity"], collect.key_stripes, []
    want = {}
    for name, target in (("fsi_0.1", 0.001), ("fsi_1", 0.01)):
        want |= {(r.column_name, name): (r.size_bits.total, r.zstd_bytes) for r in index.build(df, columns, Config(target_scan_rate=target)).collect()}
    for kind in ("bloom", "xor"):
        found = baselines.stripe_filters(df, columns, kind).groupBy("column_name").agg(F.sum("size_bits").alias("bits"), F.sum(F.length("payload")).alias("bytes"))
        want |= {(r.column_name, kind): r.bits for r in found.collect()}
    monkeypatch.setattr(collect, "key_stripes", lambda *a: calls.append(1) or right(*a))
    rows = W.sizes(df, columns, 64).collect()
    assert {(r.column_name, r["index"]): (r.size_bits, r.zstd_bytes) if r["index"].startswith("fsi") else r.size_bits for r in rows} == want and len(calls) == 1


def test_build_profile_collects_keys_once(spark, small, monkeypatch):
    right, calls = collect.key_stripes, []
    monkeypatch.setattr(collect, "key_stripes", lambda *a: calls.append(1) or right(*a))
    assert W.build_profile(W.striped(spark, small, "lineitem"), ["l_partkey", "l_suppkey"]).count() == 12 and len(calls) == 1


def test_a_column_of_nulls_adds_up_too(spark, small, monkeypatch):
    right = W.table
    monkeypatch.setattr(W, "table", lambda *a: right(*a).withColumn("l_suppkey", F.lit(None).cast("bigint")))
    rows = {r.column_name: tuple(r)[1:] for r in Q.QUERIES["catalogue_adds_up"](spark, small).collect()}
    assert rows.pop("l_suppkey") == (0, True, True, True)
    assert len(rows) == 4 and all(r[0] > 0 and r[1:] == (True, True, True) for r in rows.values())


def test_described_is_what_both_forms_state(spark, small, monkeypatch):
    monkeypatch.setattr(index, "MAX_KEYS", 100)
    df = W.striped(spark, small, "lineitem")
    got = {tuple(r[n] for n in index.INDEX): r for r in index.described(df, ["l_partkey", "l_quantity"]).collect()}
    built = index.build(df, ["l_partkey", "l_quantity"]).collect()
    assert len(got) == len(built) > 2
    for r in built:
        own = got[tuple(r[n] for n in index.INDEX)]
        assert all(own[n] == r[n] for n in ("num_keys", "num_buckets", "slots_per_bucket", "load_factor", "primary_ratio", "table_density", "size_bits"))
    entries = index.build_entries(df, ["l_partkey", "l_quantity"]).groupBy(*index.INDEX).agg(F.sort_array(F.collect_list("bucket")).alias("b"), F.count_if("is_primary").alias("p")).collect()
    assert {tuple(r[n] for n in index.INDEX): (r.b, r.p) for r in entries} == {k: (sorted(r.buckets), sum(r.is_primary)) for k, r in got.items()}


def test_sizes_are_summed_up_over_the_parts(spark, small, monkeypatch):
    monkeypatch.setattr(index, "MAX_KEYS", 100)
    built = index.build(W.striped(spark, small, "lineitem"), list(Q._LINE_COLUMNS))
    want = {r.column_name: (r.n, r.parts > 1) for r in built.groupBy("column_name").agg(F.sum("size_bits.total").alias("n"), F.count("*").alias("parts")).collect()}
    got = {r.column_name: r.n for r in Q.QUERIES["size_breakdown"](spark, small).groupBy("column_name").agg(F.sum("bits").alias("n")).collect()}
    assert got == {c: n for c, (n, _) in want.items()} and want["l_orderkey"][1]


def test_lookup_times_collect_keys_once(spark, small, monkeypatch):
    df, calls, right = W.striped(spark, small, "lineitem"), [], collect.key_stripes
    monkeypatch.setattr(collect, "key_stripes", lambda *a: calls.append(1) or right(*a))
    rows = W.lookup_times(df, "l_partkey", 50).collect()
    assert {(r["index"], r.is_positive) for r in rows} == {(k, p) for k in ("fsi", "bloom", "xor") for p in (True, False)} and all(r.ns > 0 for r in rows)
    assert len(calls) == 1
