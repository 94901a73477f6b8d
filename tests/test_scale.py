"""Queries on tables where nothing is found, or with more streams than the given ones."""

import math
import random
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from comove.config import ClusterParams
from comove.functions import sets
from comove.operators import classes, copies, growth, incremental, matrix, pairs, windows
from comove.operators.kernel import Store, maximal, members
from comove.plans import workloads
from tests.test_engines import cells_of
from tests.test_wide import kernel_clusters

QUIET = ["pruning_delta_nation", "pruning_nr_nation", "pruning_nr_supplier"]


@pytest.fixture(scope="module")
def few(spark, tmp_path_factory):
    """Orders of two nations and lines of two suppliers: fewer streams than any setting asks for."""
    d = str(tmp_path_factory.mktemp("few"))
    own = spark.range(8).select((F.col("id") % 2).alias("c_custkey"), F.expr("make_date(1995, cast(id div 2 + 1 as int), 1)").alias("day"), (F.col("id") * 10.0).alias("price"))
    spark.range(2).select(F.col("id").alias("c_custkey"), F.col("id").alias("c_nationkey")).write.parquet(f"{d}/customer.parquet")
    own.toDF("o_custkey", "o_orderdate", "o_totalprice").write.parquet(f"{d}/orders.parquet")
    own.toDF("l_suppkey", "l_shipdate", "l_quantity").write.parquet(f"{d}/lineitem.parquet")
    return d


@pytest.mark.parametrize("name", QUIET)
def test_pruning_where_nothing_is_generated_has_no_efficiency(spark, few, name):
    import duckdb

    got = sorted(map(tuple, workloads.queries()[name](spark, few).collect()))
    con = duckdb.connect()
    for t in ("orders", "customer", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{few}/{t}.parquet/*.parquet')")
    want = sorted(map(tuple, con.sql(workloads.oracles()[name]).fetchall()))
    assert [g[:4] for g in got] == [w[:4] for w in want] and all(g[1] == 0 for g in got)
    assert all(math.isnan(g[4]) and math.isnan(w[4]) for g, w in zip(got, want, strict=True))


def check_where_only_small_sets_are_found(spark, d, name):
    """Nine months of five streams that move alike: settings that ask for more generate nothing."""
    import duckdb

    own = spark.range(45).select((F.col("id") % 5).alias("c_custkey"), F.expr("make_date(1995, cast(id div 5 + 1 as int), 1)").alias("day"), F.lit(1.0).alias("price"))
    spark.range(5).select(F.col("id").alias("c_custkey"), F.col("id").alias("c_nationkey")).write.parquet(f"{d}/customer.parquet")
    own.toDF("o_custkey", "o_orderdate", "o_totalprice").write.parquet(f"{d}/orders.parquet")
    own.toDF("l_suppkey", "l_shipdate", "l_quantity").write.parquet(f"{d}/lineitem.parquet")
    con = duckdb.connect()
    for t in ("orders", "customer", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{d}/{t}.parquet/*.parquet')")
    got = sorted(map(tuple, workloads.queries()[name](spark, d).collect()))
    want = sorted(map(tuple, con.sql(workloads.oracles()[name]).fetchall()))
    assert [g[:4] for g in got] == [w[:4] for w in want]
    assert {g[0] for g in got if g[1]} == {v for v, *_ in got if v <= 5} and any(g[3] for g in got)
    assert all(math.isnan(g[4]) and math.isnan(w[4]) if not g[1] else g[4] == pytest.approx(w[4]) for g, w in zip(got, want, strict=True))


def test_pruning_nr_nation_where_large_sets_are_not_generated(spark, tmp_path):
    check_where_only_small_sets_are_found(spark, str(tmp_path), "pruning_nr_nation")


def test_pruning_nr_supplier_where_large_sets_are_not_generated(spark, tmp_path):
    check_where_only_small_sets_are_found(spark, str(tmp_path), "pruning_nr_supplier")


def test_worked_example_reads_orders(spark, tmp_path):
    d = str(tmp_path)
    rows = [(f"{p}-P", 1995 + y, 1000.0 * p + (20_000.0 * y if p < 4 else -15_000.0 * y * (y % 2))) for p in range(5) for y in range(7)]
    orders = spark.createDataFrame(rows, "o_orderpriority string, y int, o_totalprice double").withColumn("o_orderdate", F.make_date("y", F.lit(6), F.lit(1)))
    orders.drop("y").write.parquet(f"{d}/orders.parquet")
    got = {tuple(r)[1:] for r in workloads.worked_example(spark, d).collect()}
    assert (1998, "1995,1996,1997,1998", "0,1,2,3") in got and (2001, "1996,1997,1998,1999,2000,2001", "0,1,2,3") in got
    assert {end for end, *_ in got} == set(range(1996, 2002)) and not any(t.startswith("1995") for end, t, _ in got if end == 2001)


def test_more_streams_than_a_set_of_words_holds(spark):
    m, p = 62 * 64 + 30, ClusterParams(4, 2, 0, 5, 3)
    rng = random.Random(4)
    columns = [(t, [50 * t + s % 3 if s % 570 == 7 else rng.randint(-(10**7), 10**7) for s in range(m)]) for t in range(5)]
    found = windows.clusters(windows.significant(growth.mine(cells_of(spark, {"a": columns}), p), p))
    want = kernel_clusters(columns, p, "a")
    assert sorted(map(tuple, found.collect())) == want and any("3997" in w[2] for w in want)


def test_groups_are_dealt_to_several_tasks(spark):
    columns = [(t, [t, t + 1, 2 * t]) for t in range(4)]
    made = incremental.replay(matrix.to_columns(cells_of(spark, {str(g): columns for g in range(12)})), ClusterParams(3, 5, 0, 2, 2))
    assert len({r["part"] for r in made.select(F.spark_partition_id().alias("part")).collect()}) > 1


def test_maximal_sets_and_members_of_wide_masks():
    rng = random.Random(1)
    for _ in range(500):
        found = {rng.getrandbits(rng.choice([4, 8, 200])) & rng.getrandbits(200) for _ in range(rng.choice([0, 1, 5, 25, 300]))}
        assert maximal(found) == sorted(x for x in found if not any(x != y and x & y == x for y in found))
        assert all(members(x) == [i for i in range(200) if x >> i & 1] for x in found)


@pytest.mark.parametrize("constraints", [{"direction", "difference"}, {"difference"}, {"direction"}])
def test_interval_lists_are_the_pair_groups(spark, constraints):
    rng = random.Random(6)
    cells = cells_of(spark, {g: [(t, [None if rng.random() < 0.1 else rng.randint(0, 12) for _ in range(80)]) for t in range(5)] for g in (None, "a")})
    p = ClusterParams(3, 2, 1, 4, 2, constraints=frozenset(constraints))
    offsets = pairs.pair_offsets(cells, p)
    masks = pairs.pair_groups(offsets, p).select("grp", "t1", "t2", sets.members("mask", True).alias("streams"))
    got, want = (sorted(map(repr, df.collect())) for df in (pairs.intervals(offsets, p), masks))
    assert got == want and got


@pytest.mark.parametrize("constraints", [{"direction", "difference"}, {"difference"}, {"direction"}])
def test_interval_texts_of_columns_are_the_interval_lists(spark, monkeypatch, constraints):
    monkeypatch.setattr(pairs, "TEXT", 60)
    rng = random.Random(8)
    cells = cells_of(spark, {g: [(t, [None if rng.random() < 0.1 else rng.randint(0, 12) for _ in range(40)] * 2) for t in range(6) if t != 2] for g in (None, "a")})
    p = ClusterParams(3, 2, 1, 4, 2, constraints=frozenset(constraints))
    want = pairs.intervals(pairs.pair_offsets(cells, p), p).select("grp", "t1", "t2", F.array_join("streams", ",").alias("streams"))
    got = pairs.interval_texts(matrix.to_columns(cells), p)
    assert sorted(map(repr, got.collect())) == sorted(map(repr, want.collect())) and got.schema.names == want.schema.names and not got.isEmpty()


def test_pair_groups_of_more_streams_than_words_hold(spark, tmp_path):
    n = 62 * 64 + 5
    own = spark.range(2 * n).select((F.col("id") % n).alias("l_suppkey"), F.expr(f"make_date(1995, cast(id div {n} + 1 as int), 1)").alias("l_shipdate"), F.expr(f"case when id < {n} then 0.0 else (id % {n}) * 1000000.0 + 1.0 end").alias("l_extendedprice"))
    own.unionByName(own.where("l_suppkey < 12").withColumn("l_extendedprice", F.lit(0.0))).write.parquet(f"{tmp_path}/lineitem.parquet")
    got = workloads.queries()["pair_groups_each_supplier_month"](spark, str(tmp_path)).collect()
    assert got == []
    own.withColumn("l_extendedprice", F.when(F.col("l_suppkey") >= n - 12, F.month("l_shipdate") * 100.0).otherwise(F.col("l_extendedprice"))).write.parquet(f"{tmp_path}/b/lineitem.parquet")
    got = workloads.queries()["pair_groups_each_supplier_month"](spark, f"{tmp_path}/b").collect()
    assert [tuple(r) for r in got] == [("all", 1995 * 12 + 1, 1995 * 12 + 2, ",".join(map(str, [0, *range(n - 12, n)])))]


@pytest.mark.parametrize("n", [600, 62 * 64 + 2])
def test_clusters_of_many_conversations(spark, tmp_path, n):
    own = spark.range(3 * n).select((F.col("id") % n).alias("conv_id"), F.floor(F.col("id") / n).cast("int").alias("turn"))
    own.withColumn("text", F.expr("repeat('x', case when conv_id % 2 = 0 then 100 + 10 * turn else 200 - 10 * turn end)")).write.parquet(f"{tmp_path}/conversations.parquet")
    got = sorted(map(tuple, workloads.queries()["clusters_each_conversation_turn"](spark, str(tmp_path)).collect()))
    assert got == [("all", "0,1,2", ",".join(map(str, range(i, n, 2))), 3, n // 2) for i in (0, 1)]


def noisy_columns(rng):
    """Columns of noise with gaps, some of the streams more than once."""
    m, t, out = rng.choice([1, 4, 12, 30]), rng.randint(-5, 5), []
    again, reach, gaps = [rng.randrange(m) for _ in range(rng.choice([0, 0, m]))], rng.choice([2, 6, 40]), rng.choice([0, 0.1, 0.3])
    for _ in range(rng.randint(1, 8)):
        own = [None if rng.random() < gaps else rng.randint(-reach, reach) for _ in range(m)]
        out.append((t, own + [own[s] for s in again]))
        t += rng.choice([1, 1, 1, 2])
    return out


def noisy_params(rng):
    w, constraints = rng.randint(2, 6), rng.choice([{"direction", "difference"}, {"difference"}, {"direction"}])
    return ClusterParams(w, rng.choice([0, 1, 3, 8, 30]), rng.choice([0, 1, 3]), rng.randint(1, 5), rng.randint(2, w), rng.choice(["raw", "flattened"]), frozenset(constraints))


def test_kernel_of_members_finds_what_the_kernel_finds():
    """Equal streams are one member: its sets are no wider than the streams that differ."""
    rng, n = random.Random(12), 0
    for _ in range(200):
        columns, p, got = noisy_columns(rng), noisy_params(rng), []
        known = np.array([[x is not None for x in v] for _, v in columns])
        m = copies.collapse(np.array([[x or 0 for x in v] for _, v in columns]), known, known.sum(0) > 1)
        store = Store(p, size=m.size())
        for i, (t, _) in enumerate(columns):
            for key, family in store.step(t, [v if k else None for v, k in zip(m.values[i].tolist(), m.known[i].tolist(), strict=True)]):
                assert all(x.bit_length() <= len({v for v in zip(*(v for _, v in columns), strict=True)}) for x in family)
                for x in family if len(key) >= p.nc else ():
                    of = m.streams(np.zeros(x.bit_count(), np.int64), np.array(members(x)))[1].tolist()
                    got.append(("a", ",".join(map(str, key)), ",".join(map(str, of)), len(key), len(of)))
                    assert m.size()(x) == len(of)
        assert sorted(got) == kernel_clusters(columns, p, "a")
        n += len(got)
    assert n > 500


def test_replay_of_copies_gives_rows_in_parts(spark, monkeypatch):
    monkeypatch.setattr(incremental, "BATCH", 40)
    rng, p = random.Random(5), ClusterParams(4, 4, 0, 7, 3)
    columns = [(t, [rng.randint(0, 9) for _ in range(12)] * 5) for t in range(7)]
    found = incremental.replay(matrix.to_columns(cells_of(spark, {"a": columns})), p, 3, least=p.nc)
    want = kernel_clusters(columns, p, "a")
    assert sorted(map(tuple, windows.clusters(found).collect())) == want and want
    rows = [([1, 2, 3], np.array([20]), np.arange(20))] * 9
    assert [b.num_rows for b in incremental.batches("a", iter(rows))] == [2, 2, 2, 2, 1]


def test_classes_find_what_the_kernel_finds():
    rng, n = random.Random(11), 0
    for _ in range(300):
        columns, p, got = noisy_columns(rng), noisy_params(rng), []
        for t0, _ in columns:
            own = [(t, v) for t, v in columns if t0 <= t < t0 + p.w]
            known = np.array([[x is not None for x in v] for _, v in own])
            for key, sizes, streams in classes.found([t for t, _ in own], np.array([[x or 0 for x in v] for _, v in own]), known, p):
                sets_of_key = np.split(streams, np.cumsum(sizes)[:-1]) if len(sizes) else []
                got += [("a", ",".join(map(str, key)), ",".join(map(str, s)), len(key), len(s)) for s in sets_of_key]
        assert sorted(got) == kernel_clusters(columns, p, "a")
        n += len(got)
    assert n > 1000


@pytest.mark.parametrize("block", [1, 12, 100])
def test_classes_in_blocks_find_what_the_kernel_finds(monkeypatch, block):
    monkeypatch.setattr(classes, "BLOCK", block)
    test_classes_find_what_the_kernel_finds()


def test_members_with_too_few_near_them_are_not_searched(monkeypatch):
    searched, search = [], classes.cliques
    monkeypatch.setattr(classes, "cliques", lambda near, *more: searched.append(len(near)) or search(near, *more))
    steps = np.array([*(1000 * s for s in range(1, 40)), 5, 6, 7])
    values = np.outer(np.arange(4), steps)
    got = list(classes.found([0, 1, 2, 3], values, np.ones(values.shape, bool), ClusterParams(4, 6, 0, 3, 4)))
    assert [(key, sizes.tolist(), streams.tolist()) for key, sizes, streams in got] == [([0, 1, 2, 3], [3], [39, 40, 41])]
    assert searched == [3]


def test_cells_of_many_users_are_computed_once(spark, tmp_path):
    n = 600
    own = spark.range(3 * n).select((F.col("id") % n).alias("user_id"), F.expr(f"timestamp_ntz'2024-01-01 00:00:00' + make_interval(0, 0, 0, cast(id div {n} as int))").alias("ts"), F.lit("view").alias("event_type"), F.lit(1.0).alias("value"))
    own.write.parquet(f"{tmp_path}/events.parquet")
    found = workloads.queries()["clusters_each_user_day"](spark, str(tmp_path))
    assert [r["n_streams"] for r in found.collect()] == [n]
    assert found.inputFiles() and not any("events.parquet" in f for f in found.inputFiles())


def test_classes_of_several_groups(spark):
    rng, p = random.Random(2), ClusterParams(4, 12, 1, 3, 3)
    groups = {g: [(t, [None if rng.random() < 0.1 else rng.randint(0, 20) for _ in range(25)]) for t in range(9) if t != 6] for g in (None, "a")}
    found = classes.significant(matrix.to_columns(cells_of(spark, groups)), p)
    want = sorted([r for g, c in groups.items() for r in kernel_clusters(c, p, g)], key=repr)
    assert sorted(map(tuple, windows.clusters(found).collect()), key=repr) == want and want
    assert found.where((F.col("first") != F.col("tkey")[0]) | (F.col("second") != F.col("tkey")[1]) | (F.col("last") != F.element_at("tkey", -1)) | (F.col("k") != F.size("tkey"))).isEmpty()


def test_clusters_of_many_suppliers_keep_no_shorter_keys(spark, tmp_path):
    """Half of 600 suppliers on one path, the rest noise: 163 of the 247 keys are asked for, 99 of one first month."""
    n = 600
    own = spark.range(8 * n).select((F.col("id") % n).alias("l_suppkey"), F.expr(f"make_date(1995, cast(id div {n} + 1 as int), 1)").alias("l_shipdate"), F.expr(f"case when id % 2 = 0 then 1000.0 * (id div {n}) else pmod(hash(id), 1000000) * 1.0 end").alias("l_extendedprice"))
    own.write.parquet(f"{tmp_path}/lineitem.parquet")
    p = workloads.PARAMS["each_supplier_month"].with_(max_entries=100)
    got = sorted(tuple(r) for r in workloads.clusters(spark, str(tmp_path), "each_supplier_month", p).collect())
    keys = [key for k in range(4, 9) for key in combinations(range(1995 * 12 + 1, 1995 * 12 + 9), k)]
    assert got == sorted(("all", ",".join(map(str, key)), ",".join(map(str, range(0, n, 2))), len(key), n // 2) for key in keys)
