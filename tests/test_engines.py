"""Engines, variants and measures against each other on small collections."""

import random

import pytest
from pyspark.sql import functions as F

from comove.config import ClusterParams
from comove.functions import sets, sql
from comove.operators import baselines, check, growth, incremental, matrix, measures, pairs, windows
from comove.operators.kernel import members
from tests.test_kernel import COLUMNS, F1, P


def cells_of(spark, groups):
    rows = [(g, s, t, v) for g, columns in groups.items() for t, values in columns for s, v in enumerate(values) if v is not None]
    return spark.createDataFrame(rows, "grp string, sid int, tpos int, v long")


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_levels_windows_and_incremental_agree_on_the_worked_example(spark):
    cells = cells_of(spark, {"a": COLUMNS})
    found = growth.mine(cells, P)
    named = {("".join(f"t{t}" for t in r["tkey"]), "".join(str(s + 1) for s in members(r["mask"]))) for r in found.collect()}
    assert {n for n in named if n[0] in ("t1t3", "t3t4", "t2t3t4", "t1t2t3t4")} == {("t1t3", "1345"), ("t3t4", "134"), ("t3t4", "345"), ("t2t3t4", "134"), ("t1t2t3t4", "134")}
    literal = rows(incremental.stores(matrix.to_columns(cells, 5), P).select("window_end", F.array_join("tkey", ",").alias("t"), F.array_join("streams", ",").alias("s")))
    by_filter = rows(windows.store(found, cells, P).select("window_end", F.array_join("tkey", ",").alias("t"), sets.members_text(F.col("mask")).alias("s")))
    assert literal == by_filter
    edges = {(r["late"], r["early"]) for r in windows.growth_graph(windows.store(found, cells, P)).where("window_end = 7").collect()}
    assert edges == {(5, 4), (6, 4), (6, 5), (7, 4), (7, 5), (7, 6)}
    inc = incremental.as_masks(incremental.replay(matrix.to_columns(cells, 5), P, 5))
    assert rows(windows.clusters(inc)) == rows(windows.clusters(found))


def test_baselines_and_reports(spark):
    rng = random.Random(8)
    groups = {g: [(t, [None if rng.random() < 0.1 else rng.randint(0, 9) for _ in range(5)]) for t in range(9)] for g in "ab"}
    cells, p = cells_of(spark, groups), ClusterParams(5, 4, 1, 2, 3)
    own = windows.significant(growth.mine(cells, p), p)
    base = rows(windows.clusters(own))
    truth = sorted((g, ",".join(map(str, k)), ",".join(map(str, members(m)))) for g, c in groups.items() for k, m in baselines.exhaustive(c, p))
    assert [r[:3] for r in base] == truth and truth
    assert rows(windows.clusters(baselines.unpruned(cells, p))) == base
    assigned = windows.assign(own, cells, p)
    assert rows(windows.clusters(baselines.recluster(cells, p), "window_end")) == rows(windows.clusters(assigned, "window_end"))
    bad = check.check_clusters(windows.clusters(own), cells, p).where("n_missing + n_bad_direction + n_bad_difference > 0")
    assert bad.isEmpty()
    assert check.differences(windows.clusters(own), windows.clusters(own)).isEmpty()
    for chunk in (4, 6, 64):
        assert rows(windows.clusters(windows.significant(incremental.as_masks(incremental.replay(matrix.to_columns(cells, 5), p, chunk)), p))) == base
    closed, maximal = windows.report(own, "closed").count(), windows.report(own, "maximal").count()
    assert 0 < maximal <= closed <= own.count()
    # single-constraint models cover every cluster
    for model in (baselines.difference_only, baselines.direction_only):
        wide = model(cells, p)
        lost = own.alias("o").join(wide.alias("w"), (F.col("o.grp") == F.col("w.grp")) & (F.col("o.tkey") == F.col("w.tkey")) & (F.col("o.mask").bitwiseAND(F.col("w.mask")) == F.col("o.mask")), "left_anti")
        assert lost.isEmpty()
    plus = windows.changes(assigned)
    assert plus.where("change = '+'").count() == rows(assigned.select("grp", "tkey", "mask").distinct()).__len__()
    agg = pairs.pair_offsets(cells, p).groupBy("grp", "t1", "t2", "sgn").agg(sql.maximal_groups(p)("sid", "off").alias("m")).select("grp", "t1", "t2", F.explode("m").alias("mask"))
    assert rows(agg) == rows(pairs.pair_groups(pairs.pair_offsets(cells, p), p))
    sql.register(spark)
    cells.createOrReplaceTempView("test_cells")
    via = spark.sql("SELECT * FROM mine_comoves(TABLE(test_cells) PARTITION BY (grp) ORDER BY (tpos), 5, 4, 1, 2, 3)")
    assert rows(via) == base


def test_planted_block_is_recovered(spark):
    rng = random.Random(9)
    step = [rng.randint(-50, 50) or 7 for _ in range(12)]
    columns = []
    level = 0
    for t in range(12):
        level += step[t]
        columns.append((t, [level + 500 * s + rng.randint(0, 1) if s < 4 else rng.randint(0, 100_000) for s in range(9)]))
    p = ClusterParams(8, 3, 0, 4, 6)
    found = windows.clusters(windows.report(windows.significant(growth.mine(cells_of(spark, {"x": columns}), p), p), "maximal"))
    truth = spark.createDataFrame([("x", ",".join(map(str, range(12))), "0,1,2,3")], "grp string, times string, streams string")
    got = check.precision_recall(found, truth).first()
    assert got["precision"] == got["recall"] == 1.0


def test_missing_policies_and_scales(spark):
    cells = spark.createDataFrame([("g", 0, 1, 10), ("g", 0, 4, 40), ("g", 1, 2, 5)], "grp string, sid int, tpos int, v long")
    value = lambda policy, **kw: {(r["sid"], r["tpos"]): r["v"] for r in matrix.fill(cells, policy, **kw).collect()}
    assert len(value("exclude")) == 3
    assert value("carry") == {(0, 1): 10, (0, 2): 10, (0, 3): 10, (0, 4): 40, (1, 2): 5, (1, 3): 5, (1, 4): 5}
    assert (0, 3) not in value("carry", max_gap=1)
    assert value("linear")[(0, 2)] == 20 and (1, 1) not in value("linear")
    assert value("const")[(1, 1)] == 0
    assert rows(matrix.rescale(cells, "difference").select("v")) == [(30,)]
    wide = matrix.to_columns(cells, 2)
    assert rows(matrix.unpivot(wide)) == rows(cells)
    assert matrix.pivot(cells, 2).columns == ["grp", "tpos", "s0", "s1"]


def test_measures(spark):
    cells = cells_of(spark, {"a": COLUMNS})
    found = growth.mine(cells, P)
    free = growth.mine(cells, P.with_(pruning=frozenset({"size", "dead_path", "edge"})))
    strict = P.with_(nc=6)
    report = measures.pruning_report(growth.mine(cells, strict), free).collect()
    assert all(0 <= r["efficiency"] < 1 for r in report) and any(r["efficiency"] > 0 for r in report)
    size = {r["window_end"]: (r["n_entries"], r["n_edges"], r["n_nodes"]) for r in measures.store_size(found, cells, P).collect()}
    assert size[6] == (7, 6, 6)
    full = incremental.work(matrix.to_columns(cells, 5), P).first()
    none = incremental.work(matrix.to_columns(cells, 5), P.with_(pruning=baselines.PRESETS["none"])).first()
    assert full["intersections"] < none["intersections"] and full["visited"] < none["visited"]
    times = spark.createDataFrame([("x", 1.0, "all", 1.0), ("x", 1.0, "none", 3.0), ("x", 2.0, "all", 2.0), ("x", 2.0, "none", 6.0)], "workload string, value double, preset string, seconds double")
    assert {r["speedup"] for r in measures.speedup(times).where("preset = 'none'").collect()} == {3.0}
    assert all(abs(r["slope"] - 1) < 1e-9 for r in measures.slope(times).collect())
    assert measures.trends(times.where("preset = 'all'"), "seconds").first()["rises"]


@pytest.mark.parametrize("change", [{"nr": 4}, {"nc": 5}, {"delta": 2}])
def test_stricter_parameters_shrink_the_result(spark, change):
    cells, q = cells_of(spark, {"a": COLUMNS}), P.with_(nr=2)
    loose = windows.significant(growth.mine(cells, q), q)
    p = q.with_(**change)
    tight = windows.significant(growth.mine(cells, p), p)
    lost = tight.alias("t").join(loose.alias("l"), (F.col("t.tkey") == F.col("l.tkey")) & (F.col("t.mask").bitwiseAND(F.col("l.mask")) == F.col("t.mask")), "left_anti")
    assert lost.isEmpty() and len(F1) == 5
