"""More than 62 streams, null groups, repeated cells, empty tables, lookups and planted
violations."""

import random

import pytest
from pyspark.sql import functions as F

from comove.config import ClusterParams
from comove.functions import sets
from comove.operators import baselines, check, growth, incremental, matrix, windows
from comove.operators.kernel import Store, members
from comove.sources import store, tables
from tests.test_engines import cells_of, rows

P = ClusterParams(5, 3, 0, 8, 3)


def wide_columns(m, seed=3, n=9):
    """Every third stream follows one path, by nearly the same steps; the rest is noise."""
    rng = random.Random(seed)
    path = [rng.randint(0, 60) for _ in range(n)]
    return [(t, [None if rng.random() < 0.03 else path[t] + 5 * s + rng.randint(0, 2) if s % 3 == 0 else rng.randint(0, 60) for s in range(m)]) for t in range(n)]


def kernel_clusters(columns, p, grp):
    own, out = Store(p), []
    for t, values in columns:
        for key, family in own.step(t, values):
            if len(key) >= p.nc:
                out += [(grp, ",".join(map(str, key)), ",".join(map(str, members(m))), len(key), m.bit_count()) for m in family if m.bit_count() >= p.nr]
    return sorted(out, key=repr)


@pytest.mark.parametrize("m", [40, 70, 130])
def test_relational_and_incremental_agree_at_any_width(spark, m):
    columns = wide_columns(m)
    p = P.with_(nr=m // 8 + 3)
    cells = cells_of(spark, {"a": columns})
    assert sets.words_for(cells) == -(-m // 62)
    found = windows.significant(growth.mine(cells, p), p)
    want = kernel_clusters(columns, p, "a")
    assert rows(windows.clusters(found)) == want and want
    assert rows(windows.clusters(windows.significant(incremental.replay(matrix.to_columns(cells), p, 5), p))) == want
    assert any(int(s) >= 62 for r in want for s in r[2].split(",")) or m < 62
    maximal = {(r[1], frozenset(r[2].split(","))) for r in rows(windows.clusters(windows.report(found, "maximal")))}
    everything = {(r[1], frozenset(r[2].split(","))) for r in want}
    inside = lambda a, b: a != b and set(a[0].split(",")) <= set(b[0].split(",")) and a[1] <= b[1]
    assert maximal == {a for a in everything if not any(inside(a, b) for b in everything)}
    wide = sets.is_wide(found)
    pair = found.limit(1).select(sets.intersect_families(F.array("mask"), F.array("mask"), p.nr, wide).alias("f"), F.array("mask").alias("g")).first()
    assert pair["f"] == pair["g"]


def test_too_many_streams_raise(spark):
    cells = spark.createDataFrame([("a", 62 * 64, 1, 1)], "grp string, sid int, tpos int, v long")
    with pytest.raises(ValueError):
        sets.words_for(cells)
    with pytest.raises(ValueError):
        matrix.width(cells.withColumn("sid", F.lit(-1)))
    with pytest.raises(Exception, match="stream ordinal"):
        matrix.to_columns(cells.withColumn("sid", F.lit(7)), 5).collect()
    many = incremental.replay(matrix.to_columns(cells_of(spark, {"a": [(t, [t] * 63) for t in range(3)]})), ClusterParams(3, 1, 0, 63, 3))
    with pytest.raises(Exception, match="does not fit"):
        incremental.as_masks(many).collect()


def test_null_groups_repeated_cells_and_empty_tables(spark):
    columns = wide_columns(6, 5, 8)
    p = ClusterParams(5, 4, 0, 2, 3)
    both = cells_of(spark, {None: columns, "a": columns})
    want = kernel_clusters(columns, p, "a")
    for found in (growth.mine(both, p), incremental.replay(matrix.to_columns(both), p)):
        got = windows.clusters(windows.significant(found, p)).collect()
        for g in (None, "a"):
            assert sorted(tuple(r)[1:] for r in got if r["grp"] == g) == [w[1:] for w in want]
    found = windows.significant(growth.mine(both, p), p)
    assert windows.assign(found, both, p).where("grp is null").count() == windows.assign(found, both, p).where("grp = 'a'").count() > 0
    assert sorted(map(repr, windows.clusters(baselines.recluster(both, p), "window_end").collect())) == sorted(map(repr, windows.clusters(windows.assign(found, both, p), "window_end").collect()))
    repeated = both.union(both.withColumn("v", F.col("v") - 1))
    assert sorted(map(repr, matrix.to_columns(repeated).collect())) == sorted(map(repr, matrix.to_columns(both).collect()))  # the largest counts
    none = both.where("sid < 0")
    for df in (matrix.to_columns(none), growth.mine(none, p), incremental.replay(matrix.to_columns(none), p), windows.ends(none, p), baselines.recluster(none, p), baselines.moving_correlation(none, p), baselines.kmeans_windows(none, p, 2)):
        assert df.count() == 0
    readings = spark.createDataFrame([(None, None, 1, 2.0), (None, "x", 1, 3.0), ("g", "x", 1, None), ("g", "x", 1, 1.0), ("g", "x", 1, 1.0)], "grp string, stream string, t int, value double")
    named = matrix.stream_ids(matrix.align(readings, F.col("t"), 1))
    assert sorted(map(tuple, named.collect()), key=repr) == sorted([(None, 0, 1, 2), (None, 1, 1, 3), ("g", 0, 1, 1)], key=repr)


def test_pattern_table_lookups(spark, tmp_path):
    columns = wide_columns(70)
    p = P.with_(nr=12)
    found = growth.mine(cells_of(spark, {"a": columns}), p)
    path = str(tmp_path / "patterns")
    store.write(found, path)
    own = Store(p.with_(pruning=frozenset({"size", "dead_path", "edge"})))
    for t, values in columns[: p.w]:
        own.step(t, values)
    for first in range(p.w):
        within = lambda df: {(tuple(r["tkey"]), r["streams"]) for r in df.where(F.col("last") < p.w).select("tkey", sets.members_text(F.col("mask"), True).alias("streams")).collect()}
        budget = lambda got: {(k, ",".join(map(str, members(m)))) for k, f in got.items() for m in f if k[-1] - k[0] + 1 - len(k) <= p.budget}
        assert within(store.by_first(spark, path, "a", first)) == budget(own.lookup(first))
        for second in range(first + 1, p.w):
            assert within(store.by_first_pair(spark, path, "a", first, second)) == budget(own.lookup(first, second))
    plan = store.by_first_pair(spark, path, "a", 1, 2)._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(first,1)" in plan and "EqualTo(second,2)" in plan
    out = str(tmp_path / "clusters")
    tables.write_clusters(windows.clusters(windows.significant(found, p)), out)
    assert spark.read.parquet(out).count() == windows.significant(found, p).count()


def test_planted_violations_are_counted(spark):
    cells = cells_of(spark, {"g": [(0, [0, 0, 0, None]), (1, [5, 6, -5, 1]), (2, [9, 30, -9, 2])]})
    named = spark.createDataFrame([("g", "0,1,2", "0,1"), ("g", "0,1,2", "0,2"), ("g", "0,1", "0,3"), ("g", "0,1", "0,1")], "grp string, times string, streams string")
    got = {(r["times"], r["streams"]): tuple(r)[3:] for r in check.check_clusters(named, cells, ClusterParams(3, 4, 0, 2, 2)).collect()}
    assert got == {("0,1,2", "0,1"): (3, 0, 0, 2), ("0,1,2", "0,2"): (3, 0, 3, 3), ("0,1", "0,3"): (1, 1, 0, 0), ("0,1", "0,1"): (1, 0, 0, 0)}
    flags = {(r["times"], r["streams"]): tuple(r)[3:] for r in baselines.implied_models(named, check.check_clusters(named, cells, ClusterParams(3, 4, 0, 2, 2))).collect()}
    assert flags["0,1,2", "0,2"] == (False, False) and flags["0,1,2", "0,1"] == (False, True) and flags["0,1", "0,1"] == (True, True)
