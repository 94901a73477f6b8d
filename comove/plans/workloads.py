"""Every method, variant, baseline, measure and experiment as a query over the given tables."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import ClusterParams
from ..functions import sets, sql
from ..operators import baselines, check, growth, incremental, matrix, measures, pairs, windows
from ..operators.lineage import materialise, shared_folder
from ..sources import store, views
from . import oracle

Query = Callable[[SparkSession, str], DataFrame]

#: Parameters per collection; units are those of the view.
PARAMS = {
    "nation_month": ClusterParams(10, 11_502_000, 287_550, 4, 5),
    "supplier_month": ClusterParams(10, 1_000_000, 10_000, 4, 5),
    "user_day": ClusterParams(10, 7_000, 80, 4, 5),
    "brand_week": ClusterParams(8, 2_000_000, 20_000, 4, 5),
    "segment_priority_month": ClusterParams(10, 6, 0, 4, 4),
    "embedding_dims": ClusterParams(8, 1_400, 60, 5, 4),
    "conversation_turns": ClusterParams(8, 900, 3, 5, 4),
    "doc_source_lang": ClusterParams(8, 4_000, 50, 4, 4),
    "page_sizes": ClusterParams(8, 4_000, 50, 4, 4),
    "benchmark_words": ClusterParams(8, 4, 0, 5, 4),
    "each_supplier_month": ClusterParams(8, 2_500_000, 10_000, 10, 4),
    "each_user_day": ClusterParams(8, 8_000, 80, 5, 3),
    "each_vector_dim": ClusterParams(8, 1_400, 60, 6, 4),
    "each_conversation_turn": ClusterParams(8, 400, 3, 8, 3),
    "nation_month_cum": ClusterParams(15, 1_500_000, 90_000, 5, 7),
    "supplier_month_cum": ClusterParams(15, 270, 9, 5, 7),
    "user_day_cum": ClusterParams(15, 17_000, 2_679, 5, 7),
}

#: Bits of a set in the SQL of collections with more than 62 streams a group.
WIDE = {"each_supplier_month": 512, "each_user_day": 512, "each_vector_dim": 512, "each_conversation_turn": 512}

SWEEPS = {
    "nc": {"supplier": (5, 6, 7, 8, 9, 10), "nation": (5, 6, 7, 8, 9, 10)},
    "nr": {"supplier": (4, 5, 6, 7, 8, 9), "nation": (3, 4, 5, 6, 7, 8)},
    "delta": {"supplier": (0.5, 0.75, 1.0, 1.25), "nation": (0.5, 0.75, 1.0, 1.25)},
    "gamma": {"supplier": (0.0, 4.0, 8.0, 16.0), "nation": (0.0, 4.0, 8.0, 16.0)},
    "w": {"supplier": (10, 12, 15, 18, 20), "nation": (10, 12, 14, 16, 18)},
    "m": {"supplier": (10, 20, 30, 40, 50), "nation": (10, 15, 20, 25, 30)},
}
SWEEP_BASE = {"supplier": ("supplier_month_cum", 15), "nation": ("nation_month_cum", 14)}
#: With the size filter off every subset of positions holds something, 2^(w-1) keys a column,
#: so the comparison with all criteria off runs on shorter windows.
SHORT = {"w": 7, "nc": 4}
SHORT_SWEEPS = {
    "nc": (3, 4, 5, 6, 7),
    "nr": (4, 5, 6, 7, 8),
    "delta": (0.5, 0.75, 1.0, 1.25),
    "w": (4, 5, 6, 7, 8),
    "m": (10, 15, 20, 25, 30),
}


def cells(spark: SparkSession, d: str, view: str) -> DataFrame:
    return views.VIEWS[view](spark, d)


def _patterns(spark: SparkSession, d: str, view: str, p: ClusterParams) -> DataFrame:
    return growth.mine(cells(spark, d, view), p)


def clusters(spark: SparkSession, d: str, view: str, p: ClusterParams | None = None) -> DataFrame:
    p = p or PARAMS[view]
    return windows.clusters(growth.significant(cells(spark, d, view), p))


def pair_groups_text(spark: SparkSession, d: str, view: str) -> DataFrame:
    """Pair groups of a collection of any number of streams, streams as text."""
    p, own = PARAMS[view], materialise(cells(spark, d, view), "cells")
    streams = matrix.width(own)
    if streams > growth.RELATIONAL:
        return pairs.interval_texts(matrix.to_columns(own, streams), p)
    return pairs.intervals(pairs.pair_offsets(own, p), p).select("grp", "t1", "t2", F.array_join("streams", ",").alias("streams"))


def readings(spark: SparkSession, d: str, view: str) -> DataFrame:
    return cells(spark, d, view)


def pair_offsets(spark: SparkSession, d: str, view: str) -> DataFrame:
    return pairs.pair_offsets(cells(spark, d, view), PARAMS[view])


def pair_groups(spark: SparkSession, d: str, view: str, p: ClusterParams | None = None) -> DataFrame:
    p, own = p or PARAMS[view], cells(spark, d, view)
    return pairs.pair_groups(pairs.pair_offsets(own, p), p, sets.words_for(own))


def all_patterns(spark: SparkSession, d: str, view: str) -> DataFrame:
    return windows.clusters(_patterns(spark, d, view, PARAMS[view]))


def window_clusters(spark: SparkSession, d: str, view: str) -> DataFrame:
    p, own = PARAMS[view], cells(spark, d, view)
    return windows.clusters(windows.assign(windows.significant(growth.mine(own, p), p), own, p), "window_end")


def recluster(spark: SparkSession, d: str, view: str) -> DataFrame:
    return windows.clusters(baselines.recluster(cells(spark, d, view), PARAMS[view]), "window_end")


def changes(spark: SparkSession, d: str, view: str) -> DataFrame:
    p, own = PARAMS[view], cells(spark, d, view)
    made = windows.changes(windows.assign(windows.significant(growth.mine(own, p), p), own, p))
    return made.select("grp", "window_end", F.array_join("tkey", ",").alias("times"), sets.members_text(F.col("mask")).alias("streams"), "change")


def store_sizes(spark: SparkSession, d: str, view: str) -> DataFrame:
    p, own = PARAMS[view], cells(spark, d, view)
    return measures.store_size(growth.mine(own, p), own, p)


def growth_graph(spark: SparkSession, d: str, view: str) -> DataFrame:
    p, own = PARAMS[view], cells(spark, d, view)
    return windows.growth_graph(windows.store(growth.mine(own, p), own, p))


def incremental_clusters(spark: SparkSession, d: str, view: str, p: ClusterParams | None = None) -> DataFrame:
    """The same clusters by expire, admit and prune, column by column."""
    p = p or PARAMS[view]
    columns = matrix.to_columns(cells(spark, d, view))
    return windows.clusters(windows.significant(incremental.replay(columns, p, least=p.nc), p))


def statuses(spark: SparkSession, d: str, view: str) -> DataFrame:
    """Every pattern as significant, potential or dead, column by column."""
    p, own = PARAMS[view], cells(spark, d, view)
    return windows.clusters(windows.statuses(growth.mine(own, p), own, p), "window_end", "status")


def stored(spark: SparkSession, d: str, view: str) -> DataFrame:
    """The pattern store as maintained, after every column from the first on."""
    p = PARAMS[view]
    made = incremental.stores(matrix.to_columns(cells(spark, d, view)), p)
    return made.select("grp", "window_end", F.array_join("tkey", ",").alias("times"), F.array_join("streams", ",").alias("streams"))


#: Parameters of the worked example: five streams of seven positions, in units of the view.
EXAMPLE_PARAMS = ClusterParams(6, 12_000, 500, 3, 4)


def worked_example(spark: SparkSession, d: str) -> DataFrame:
    """The store after every column of a small example, the mean order of each of the five
    priorities by year: initialisation for six columns, then one incremental slide."""
    made = incremental.stores(matrix.to_columns(views.priority_year(spark, d)), EXAMPLE_PARAMS)
    return made.select("grp", "window_end", F.array_join("tkey", ",").alias("times"), F.array_join("streams", ",").alias("streams"))


def indexed(spark: SparkSession, d: str, view: str) -> DataFrame:
    """Lookups in the persisted pattern table: all entries of the earliest first position, and
    of each first pair among them how many there are."""
    import uuid

    path = f"{shared_folder(spark)}/{spark.sparkContext.applicationId}/patterns-{uuid.uuid4().hex}"
    store.write(_patterns(spark, d, view, PARAMS[view]), path)
    first = store.read(spark, path).agg(F.min("first")).first()[0]
    own = store.by_first(spark, path, "all", first)
    seconds = [r[0] for r in own.select("second").distinct().collect()]  # fewer than w
    out = None
    for second in sorted(seconds):
        part = store.by_first_pair(spark, path, "all", first, second)
        out = part if out is None else out.unionByName(part)
    return windows.clusters(out, "first", "second")


def unpruned(spark: SparkSession, d: str, view: str, preset: str = "none") -> DataFrame:
    p = PARAMS[view]
    return windows.clusters(baselines.unpruned(cells(spark, d, view), p, preset))


def reported(spark: SparkSession, d: str, view: str, mode: str) -> DataFrame:
    p = PARAMS[view]
    return windows.clusters(windows.report(windows.significant(_patterns(spark, d, view, p), p), mode))


def top(spark: SparkSession, d: str, view: str, k: int = 5) -> DataFrame:
    p = PARAMS[view]
    return windows.clusters(windows.top_clusters(windows.significant(_patterns(spark, d, view, p), p), k), "area", "place")


def _with_bad(clusters_: DataFrame) -> DataFrame:
    """Clusters, and each of them again with the least stream that it does not have."""
    spare = F.array_min(F.array_except(F.sequence(F.lit(0), F.lit(99)), F.transform(F.split("streams", ","), lambda x: x.cast("int"))))
    keys = clusters_.select("grp", "times", "streams")
    return keys.unionByName(keys.withColumn("streams", F.concat_ws(",", "streams", spare.cast("string"))))


def checked(spark: SparkSession, d: str, view: str) -> DataFrame:
    """Violations of the clusters found and of spoilt copies of them."""
    return check.check_clusters(_with_bad(clusters(spark, d, view)), cells(spark, d, view), PARAMS[view])


def shape(spark: SparkSession, d: str, view: str) -> DataFrame:
    p = PARAMS[view]
    return measures.shape(windows.significant(_patterns(spark, d, view, p), p))


def pattern_counts(spark: SparkSession, d: str, view: str) -> DataFrame:
    p, own = PARAMS[view], cells(spark, d, view)
    return measures.pattern_counts(windows.assign(windows.significant(growth.mine(own, p), p), own, p))


def pruning_report(spark: SparkSession, d: str, view: str) -> DataFrame:
    p, own = PARAMS[view], cells(spark, d, view)
    free = p.with_(pruning=frozenset({"size", "dead_path", "edge"}))
    return measures.pruning_report(growth.mine(own, p), growth.mine(own, free))


def work(spark: SparkSession, d: str, view: str) -> DataFrame:
    """Work counters of the incremental engine for every pruning preset that ends in time."""
    columns = matrix.to_columns(cells(spark, d, view))
    out = None
    for preset in ("all", "no_dead_path", "no_skip_budget", "no_edge", "size_only"):
        own = incremental.work(columns, PARAMS[view].with_(pruning=baselines.PRESETS[preset])).withColumn("preset", F.lit(preset))
        out = own if out is None else out.unionByName(own)
    return out


def implied(spark: SparkSession, d: str, view: str) -> DataFrame:
    """Which of the two single-constraint models each cluster, and each spoilt copy, is one of."""
    own = _with_bad(clusters(spark, d, view))
    return baselines.implied_models(own, check.check_clusters(own, cells(spark, d, view), PARAMS[view]))


def kmeans(spark: SparkSession, d: str, view: str, centred: bool = False) -> DataFrame:
    """Every window clustered by distance over all its positions."""
    return baselines.kmeans_windows(matrix.fill(cells(spark, d, view), "carry"), PARAMS[view], 4, centred=centred)


def correlations(spark: SparkSession, d: str, view: str) -> DataFrame:
    """Whole-window correlation of all pairs of streams, in millionths, every fifth window."""
    made = baselines.moving_correlation(cells(spark, d, view), PARAMS[view], 5)
    return made.select("grp", "window_end", "s1", "s2", "n", F.floor(F.col("r") * 1000 + 0.5).cast("long").alias("r_thousandths"))


def static(spark: SparkSession, d: str, view: str) -> DataFrame:
    own = cells(spark, d, view)
    return windows.clusters(baselines.static_window(own, own.agg(F.max("tpos")).first()[0], PARAMS[view]))


def table_function(spark: SparkSession, d: str, view: str) -> DataFrame:
    p = PARAMS[view]
    sql.register(spark)
    sql.publish(spark, comove_cells=cells(spark, d, view))
    return spark.sql(f"SELECT * FROM mine_comoves(TABLE(comove_cells) PARTITION BY (grp) ORDER BY (tpos), {p.w}, {p.delta}, {p.gamma}, {p.nr}, {p.nc})")


def aggregate_groups(spark: SparkSession, d: str, view: str) -> DataFrame:
    """Pair groups by the aggregate function, for comparison with the range frame."""
    p = PARAMS[view]
    made = pairs.pair_offsets(cells(spark, d, view), p).groupBy("grp", "t1", "t2", "sgn").agg(sql.maximal_groups(p)("sid", "off").alias("masks"))
    return made.select("grp", "t1", "t2", F.explode("masks").alias("mask"))


def live(spark: SparkSession, d: str) -> DataFrame:
    """``events`` as a stream of daily buckets, mined to its end. Two closing rows of a kind
    of their own, days after the last event, let the watermark pass the last bucket."""
    import uuid

    from ..sources.tables import stream_events
    from ..streaming import mine as streaming

    base = f"{shared_folder(spark)}/{spark.sparkContext.applicationId}/live-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{d}/events.parquet")
    low, high = events.agg(F.min("ts"), F.max("ts")).first()
    cuts = [low + (high - low) * i / 3 for i in (1, 2)]
    part = F.when(F.col("ts") < cuts[0], 0).when(F.col("ts") < cuts[1], 1).otherwise(2)
    for i in range(4):  # files arrive in order of time; each run goes on from the checkpoint
        if i < 3:
            events.where(part == i).write.mode("append").parquet(f"{base}/in")
        else:
            streaming.write_closing(events, f"{base}/in")
        made = streaming.mine(streaming.readings(stream_events(spark, f"{base}/in", 1000 if i < 3 else 1), "1 hour"), PARAMS["user_day"], 86_400)
        streaming.run_to_end(made, f"{base}/out", f"{base}/state")
    return spark.read.schema(made.schema).option("recursiveFileLookup", True).parquet(f"{base}/out")


Setting = tuple[float, int | None, ClusterParams]


def _settings(kind: str, data: str, values: tuple[float, ...], base: ClusterParams) -> list[Setting]:
    """(value, stream buckets, parameters) of one sweep; one parameter at a time."""
    out: list[Setting] = []
    for v in values:
        if kind in ("nc", "nr", "w"):
            out.append((float(v), None, base.with_(**{kind: int(v)})))
        elif kind == "delta":
            out.append((float(v), None, base.with_(delta=int(base.delta * v))))
        elif kind == "gamma":
            out.append((float(v), None, base.with_(gamma=int(base.gamma * v))))
        else:  # more buckets of fewer suppliers or customers move in smaller steps
            out.append((float(v), int(v), base.with_(delta=base.delta * 2 // 3)))
    return out


def sweep_values(kind: str, data: str) -> list[Setting]:
    view, w = SWEEP_BASE[data]
    return _settings(kind, data, SWEEPS[kind][data], PARAMS[view].with_(w=w))


def short_values(kind: str, data: str) -> list[tuple[float, int | None, str, ClusterParams]]:
    """(value, stream buckets, preset, parameters) of the pruning comparison."""
    view = SWEEP_BASE[data][0]
    made = _settings(kind, data, SHORT_SWEEPS[kind], PARAMS[view].with_(**SHORT))
    return [(v, m, preset, p.with_(pruning=on)) for v, m, p in made for preset, on in baselines.PRESETS.items()]


def _swept(spark: SparkSession, d: str, data: str, settings: list[tuple[int | None, ClusterParams]], chunk: int | None) -> DataFrame:
    """All settings in one job: columns are computed once for each number of streams."""
    view = SWEEP_BASE[data][0]
    widths = sorted({m for m, _ in settings}, key=lambda m: m or 0)
    inputs = None
    for m in widths:
        own = cells(spark, d, view) if m is None else views.VIEWS[view](spark, d, m)
        part = matrix.to_columns(own).withColumn("m", F.lit(m).cast("int"))
        inputs = part if inputs is None else inputs.unionByName(part)
    of = F.element_at(F.array(*[F.lit(m).cast("int") for m, _ in settings]), F.col("i") + 1)
    return incremental.sweep(inputs, [p for _, p in settings], None if len(widths) == 1 else F.col("m").eqNullSafe(of), chunk)


def sweep(spark: SparkSession, d: str, kind: str, data: str) -> DataFrame:
    """(value, n_keys, n_clusters, longest) of significant clusters per parameter value."""
    plan = sweep_values(kind, data)
    value = F.element_at(F.array(*[F.lit(v) for v, *_ in plan]), F.col("i") + 1)
    return _swept(spark, d, data, [(m, p) for _, m, p in plan], None).select(value.alias("value"), "n_keys", "n_clusters", "longest")


def speedup(spark: SparkSession, d: str, kind: str, data: str, seconds: bool = False) -> DataFrame:
    """The work of the incremental engine with all pruning criteria, with none, and with each
    one off, per value of one parameter: sets found, nodes visited, intersections, keys
    generated and stored, and the kernel's seconds if asked for."""
    plan = short_values(kind, data)
    pick = lambda xs: F.element_at(F.array(*[F.lit(x) for x in xs]), F.col("i") + 1)
    made = _swept(spark, d, data, [(m, p) for _, m, _, p in plan], incremental.ALL)
    return made.select(pick([x[0] for x in plan]).alias("value"), pick([x[2] for x in plan]).alias("preset"), "n_keys", "n_clusters", *incremental.COUNTERS, *["seconds"] * seconds)


def pruning(spark: SparkSession, d: str, kind: str, data: str) -> DataFrame:
    """What the two criteria that shrink the store save, per parameter value: stored keys with
    and without the skip budget, and the efficiency 1 - kept / generated."""
    plan = sweep_values(kind, data)
    free = [(m, p.with_(pruning=frozenset({"size", "dead_path", "edge"}))) for _, m, p in plan]
    made = _swept(spark, d, data, [(m, p) for _, m, p in plan] + free, incremental.ALL).select("i", "stored", "n_clusters")
    value = F.element_at(F.array(*[F.lit(v) for v, *_ in plan]), F.pmod("i", F.lit(len(plan))) + 1)
    both = made.groupBy(value.alias("value")).agg(F.min(F.when(F.col("i") < len(plan), F.col("stored"))).alias("kept"), F.min(F.when(F.col("i") >= len(plan), F.col("stored"))).alias("generated"), F.max("n_clusters").alias("n_clusters"))
    return both.select("value", "generated", "kept", "n_clusters", measures.efficiency("kept", "generated").alias("efficiency"))


def trend(spark: SparkSession, d: str, kind: str, data: str) -> DataFrame:
    """Whether clusters and pruning efficiency rise or fall along a sweep."""
    own = pruning(spark, d, kind, data).withColumn("workload", F.lit(f"{kind}_{data}"))
    parts = [measures.trends(own, c).withColumn("measure", F.lit(c)) for c in ("n_clusters", "efficiency")]
    return parts[0].unionByName(parts[1])


def _swept_sql(data: str, m: int | None) -> str:
    return views.view_sql(SWEEP_BASE[data][0], m)


def _sweep_sql(kind: str, data: str) -> str:
    parts = []
    for value, m, p in sweep_values(kind, data):
        parts.append(f"SELECT * FROM ({oracle.common_tables(_swept_sql(data, m), p)} SELECT CAST({value} AS DOUBLE) AS value, count(DISTINCT (grp, tkey)) AS n_keys, count(*) AS n_clusters, CAST(coalesce(max(k), 0) AS BIGINT) AS longest FROM sig)")
    return " UNION ALL ".join(parts)


def _pruning_sql(kind: str, data: str) -> str:
    parts = []
    for value, m, p in sweep_values(kind, data):
        free = p.with_(pruning=frozenset({"size", "dead_path", "edge"}))
        parts.append(f"SELECT CAST({value} AS DOUBLE) AS value, (SELECT count(DISTINCT (grp, tkey)) FROM ({oracle.common_tables(_swept_sql(data, m), free)} SELECT grp, tkey FROM patterns)) AS generated, a.* FROM ({oracle.common_tables(_swept_sql(data, m), p)} SELECT count(DISTINCT (grp, tkey)) AS kept, count(*) FILTER (k >= {p.nc}) AS n_clusters FROM patterns) a")
    return "SELECT value, generated, kept, n_clusters, 1 - CAST(kept AS DOUBLE) / CAST(generated AS DOUBLE) AS efficiency FROM (" + " UNION ALL ".join(parts) + ")"


def _trend_sql(kind: str, data: str) -> str:
    one = lambda c: f"SELECT '{kind}_{data}' AS workload, coalesce(min(step) >= 0, true) AS rises, coalesce(max(step) <= 0, true) AS falls, '{c}' AS measure FROM (SELECT {c} - lag({c}) OVER (ORDER BY value) AS step FROM made)"
    return f"WITH made AS MATERIALIZED ({_pruning_sql(kind, data)}) {one('n_clusters')} UNION ALL {one('efficiency')}"


def queries() -> dict[str, Query]:
    made: dict[str, Query] = {f"readings_{v}": partial(readings, view=v) for v in views.VIEWS}
    raw = ["nation_month", "supplier_month", "user_day", "embedding_dims"]
    for v in raw:
        made[f"pair_offsets_{v}"] = partial(pair_offsets, view=v)
        made[f"pair_groups_{v}"] = partial(pair_groups, view=v)
    made["pair_groups_each_supplier_month"] = partial(pair_groups_text, view="each_supplier_month")
    made["pair_groups_nation_month_flattened"] = partial(pair_groups, view="nation_month", p=PARAMS["nation_month"].with_(direction_basis="flattened"))
    made["pair_groups_nation_month_aggregate"] = partial(aggregate_groups, view="nation_month")
    for v in PARAMS:
        if not v.endswith("_cum"):
            made[f"clusters_{v}"] = partial(clusters, view=v)
        made[f"incremental_{v}"] = partial(incremental_clusters, view=v)
    for name, (view, p) in _variants().items():
        made[f"clusters_{view}_{name}"] = partial(clusters, view=view, p=p)
    made |= {f"{f.__name__}_nation_month": partial(f, view="nation_month") for f in (all_patterns, window_clusters, recluster, changes, store_sizes, growth_graph, unpruned, checked, shape, pattern_counts, pruning_report, work, implied, kmeans, table_function, statuses, stored, indexed, correlations)}
    made["kmeans_centred_nation_month"] = partial(kmeans, view="nation_month", centred=True)
    made["static_nation_month_cum"] = partial(static, view="nation_month_cum")
    made["worked_example"] = worked_example
    for preset in ("no_size", "no_skip_budget"):
        made[f"unpruned_nation_month_{preset}"] = partial(unpruned, view="nation_month", preset=preset)
    for mode in ("closed", "maximal"):
        made[f"{mode}_nation_month"] = partial(reported, view="nation_month", mode=mode)
        made[f"{mode}_embedding_dims"] = partial(reported, view="embedding_dims", mode=mode)
    made["top_clusters_embedding_dims"] = partial(top, view="embedding_dims")
    made["checked_embedding_dims"] = partial(checked, view="embedding_dims")
    made["stream_events_clusters"] = live
    for kind in SWEEPS:
        for data in SWEEP_BASE:
            made[f"sweep_{kind}_{data}"] = partial(sweep, kind=kind, data=data)
    for data in SWEEP_BASE:
        for kind in SHORT_SWEEPS:
            made[f"speedup_{kind}_{data}"] = partial(speedup, kind=kind, data=data)
        for kind in ("nc", "nr", "delta"):
            made[f"pruning_{kind}_{data}"] = partial(pruning, kind=kind, data=data)
        made[f"trend_nc_{data}"] = partial(trend, kind="nc", data=data)
    return made


def _variants() -> dict[str, tuple[str, ClusterParams]]:
    n, c = PARAMS["nation_month"], PARAMS["nation_month_cum"]
    return {
        "flattened": ("nation_month", n.with_(direction_basis="flattened")),
        "difference_only": ("nation_month", n.with_(constraints=frozenset({"difference"}), delta=n.delta // 2)),
        "direction_only": ("nation_month", n.with_(constraints=frozenset({"direction"}))),
        "keep_dominated": ("nation_month", n.with_(keep_dominated=True, delta=n.delta // 2, nc=4)),
        "full_window": ("nation_month_cum", c.with_(w=5, nc=5)),
        "no_noise_floor": ("nation_month_cum", c.with_(w=10, gamma=0)),
        "high_noise_floor": ("nation_month_cum", c.with_(w=10, gamma=c.gamma * 8)),
    }


def oracles() -> dict[str, str]:
    body = views.view_sql
    made = {f"readings_{v}": body(v) for v in views.VIEWS}
    for v in ("nation_month", "supplier_month", "user_day", "embedding_dims"):
        made[f"pair_offsets_{v}"] = oracle.common_tables(body(v), PARAMS[v], False) + "SELECT * FROM offs"
        made[f"pair_groups_{v}"] = oracle.common_tables(body(v), PARAMS[v], False) + "SELECT * FROM pg"
    n = PARAMS["nation_month"]
    nation = body("nation_month")
    made["pair_groups_nation_month_flattened"] = oracle.common_tables(nation, n.with_(direction_basis="flattened"), False) + "SELECT * FROM pg"
    made["pair_groups_nation_month_aggregate"] = made["pair_groups_nation_month"]
    wide = "each_supplier_month"
    made["pair_groups_each_supplier_month"] = oracle.common_tables(body(wide), PARAMS[wide], False, WIDE[wide]) + f"SELECT grp, t1, t2, {oracle.streams_text(WIDE[wide])} FROM pg"
    for v, p in PARAMS.items():
        made[f"incremental_{v}"] = oracle.clusters_sql(body(v), p, WIDE.get(v, 0))
        if not v.endswith("_cum"):
            made[f"clusters_{v}"] = made[f"incremental_{v}"]
    for name, (view, p) in _variants().items():
        made[f"clusters_{view}_{name}"] = oracle.clusters_sql(body(view), p)
    made["statuses_nation_month"] = oracle.statuses_sql(nation, n)
    contents = f"SELECT grp, window_end, {oracle.TIMES}, {oracle.STREAMS} FROM stored"
    made["stored_nation_month"] = oracle.store_sql(nation, n, contents)
    made["worked_example"] = oracle.store_sql(body("priority_year"), EXAMPLE_PARAMS, contents)
    made["indexed_nation_month"] = oracle.common_tables(nation, n) + f"SELECT first, second, {oracle.CLUSTER} FROM patterns WHERE first = (SELECT min(first) FROM patterns)"
    cum, c = body("nation_month_cum"), PARAMS["nation_month_cum"]
    made["static_nation_month_cum"] = oracle.clusters_sql(f"WITH whole AS ({cum}) SELECT * FROM whole WHERE tpos > (SELECT max(tpos) FROM whole) - {c.w}", c)
    u = PARAMS["user_day"]
    made["stream_events_clusters"] = oracle.common_tables(body("user_day"), u) + f"SELECT {oracle.CLUSTER}, CAST(last AS BIGINT) AS window_end FROM sig"
    e = PARAMS["embedding_dims"]
    area = f"CAST(len(tkey) * bit_count(mask) AS BIGINT)"
    made["top_clusters_embedding_dims"] = oracle.common_tables(body("embedding_dims"), e) + f"SELECT * FROM (SELECT {oracle.CLUSTER}, {area} AS area, CAST(row_number() OVER (PARTITION BY grp ORDER BY {area} DESC, array_to_string(tkey, ','), mask) AS INTEGER) AS place FROM sig) WHERE place <= 5"
    free = n.with_(pruning=frozenset({"size", "dead_path", "edge"}))
    made["pruning_report_nation_month"] = f"SELECT f.level, f.n AS generated, coalesce(a.n, 0) AS kept, 1 - CAST(coalesce(a.n, 0) AS DOUBLE) / CAST(f.n AS DOUBLE) AS efficiency FROM ({oracle.levels_sql(nation, free)}) f LEFT JOIN ({oracle.levels_sql(nation, n)}) a ON a.level = f.level"
    ends = f"SELECT c.grp, c.sid, c.tpos, c.v, CAST(unnest(range(greatest(c.tpos, s.a + {n.w - 1}), least(c.tpos + {n.w - 1}, s.z) + 1)) AS INTEGER) AS window_end, s.a FROM c JOIN (SELECT grp, min(tpos) AS a, max(tpos) AS z FROM c GROUP BY 1) s ON c.grp = s.grp"
    moments = "count(*) AS n, CAST(sum(CAST(x.v AS HUGEINT)) AS DOUBLE) AS sx, CAST(sum(CAST(y.v AS HUGEINT)) AS DOUBLE) AS sy, CAST(sum(CAST(x.v AS HUGEINT) * x.v) AS DOUBLE) AS sxx, CAST(sum(CAST(y.v AS HUGEINT) * y.v) AS DOUBLE) AS syy, CAST(sum(CAST(x.v AS HUGEINT) * y.v) AS DOUBLE) AS sxy"
    r = "(n * sxy - sx * sy) / sqrt((n * sxx - sx * sx) * (n * syy - sy * sy))"
    made["correlations_nation_month"] = f"WITH c AS ({nation}), e AS MATERIALIZED (SELECT * FROM ({ends}) WHERE (window_end - a - {n.w - 1}) % 5 = 0) SELECT grp, window_end, s1, s2, n, CASE WHEN n * sxx - sx * sx > 0 AND n * syy - sy * sy > 0 THEN CAST(floor(round({r}, 6) * 1000 + 0.5) AS BIGINT) END AS r_thousandths FROM (SELECT x.grp, x.window_end, x.sid AS s1, y.sid AS s2, {moments} FROM e x JOIN e y ON x.grp = y.grp AND x.window_end = y.window_end AND x.tpos = y.tpos AND x.sid < y.sid GROUP BY 1, 2, 3, 4)"
    made["all_patterns_nation_month"] = oracle.patterns_sql(nation, n)
    made["window_clusters_nation_month"] = made["recluster_nation_month"] = oracle.assigned_sql(nation, n)
    made["table_function_nation_month"] = made["clusters_nation_month"]
    for preset in ("unpruned_nation_month", "unpruned_nation_month_no_size", "unpruned_nation_month_no_skip_budget"):
        made[preset] = oracle.clusters_sql(nation, n)
    sizes = "count(DISTINCT tkey) AS n_entries, count(*) AS n_sets, count(DISTINCT (second, first)) AS n_edges"
    nodes = f"(SELECT count(DISTINCT tpos) FROM cells WHERE cells.grp = stored.grp AND cells.tpos BETWEEN window_end - {n.w - 1} AND window_end)"
    made["store_sizes_nation_month"] = oracle.store_sql(nation, n, f"SELECT grp, window_end, {sizes}, {nodes} AS n_nodes FROM stored GROUP BY 1, 2")
    made["growth_graph_nation_month"] = oracle.store_sql(nation, n, "SELECT grp, window_end, second AS late, first AS early, count(DISTINCT tkey) AS n_patterns FROM stored GROUP BY 1, 2, 3, 4")
    made["pattern_counts_nation_month"] = f"SELECT grp, window_end, count(*) AS n_patterns, count(DISTINCT times) AS n_keys FROM ({oracle.assigned_sql(nation, n)}) GROUP BY 1, 2"
    bounds = f"greatest(s.last, span.a + {n.w - 1}) AS f, least(s.first + {n.w - 1}, span.z) AS t"
    ends = f"(SELECT s.*, {bounds}, max(least(s.first + {n.w - 1}, span.z)) OVER (PARTITION BY s.grp) AS final FROM sig s JOIN span ON s.grp = span.grp)"
    made["changes_nation_month"] = oracle.common_tables(nation, n) + f"SELECT grp, CAST(f AS INTEGER) AS window_end, {oracle.TIMES}, {oracle.STREAMS}, '+' AS change FROM {ends} UNION ALL SELECT grp, CAST(t + 1 AS INTEGER), {oracle.TIMES}, {oracle.STREAMS}, '-' FROM {ends} WHERE t < final"
    made["shape_nation_month"] = oracle.common_tables(nation, n) + "SELECT n_streams, n_times, count(*) AS n_clusters, max(n_streams * n_times) AS largest_area FROM (SELECT CAST(bit_count(mask) AS BIGINT) AS n_streams, CAST(k AS BIGINT) AS n_times FROM sig) GROUP BY CUBE (n_streams, n_times)"
    inside = "o.grp = s.grp AND list_has_all(o.tkey, s.tkey)"
    for v in ("nation_month", "embedding_dims"):
        tables = oracle.common_tables(body(v), PARAMS[v])
        made[f"closed_{v}"] = tables + f"SELECT {oracle.CLUSTER} FROM sig s WHERE NOT EXISTS (SELECT 1 FROM sig o WHERE {inside} AND o.mask = s.mask AND o.k > s.k)"
        made[f"maximal_{v}"] = tables + f"SELECT {oracle.CLUSTER} FROM sig s WHERE NOT EXISTS (SELECT 1 FROM sig o WHERE {inside} AND (o.mask & s.mask) = s.mask AND (o.k > s.k OR o.mask <> s.mask))"
        spare = "list_min(list_filter(range(0, 100), lambda i: NOT list_contains(string_split(streams, ','), CAST(i AS VARCHAR))))"
        found = oracle.clusters_sql(body(v), PARAMS[v])
        both = f"WITH f AS MATERIALIZED ({found}) SELECT grp, times, streams FROM f UNION ALL SELECT grp, times, streams || ',' || {spare} FROM f"
        made[f"checked_{v}"] = oracle.checked_sql(both, body(v), PARAMS[v])
    made["implied_nation_month"] = f"SELECT grp, times, streams, n_bad_difference = 0 AS is_difference, n_bad_direction = 0 AS is_direction FROM ({made['checked_nation_month']})"
    for kind in SWEEPS:
        for data in SWEEP_BASE:
            made[f"sweep_{kind}_{data}"] = _sweep_sql(kind, data)
    for data in SWEEP_BASE:
        for kind in ("nc", "nr", "delta"):
            made[f"pruning_{kind}_{data}"] = _pruning_sql(kind, data)
        made[f"trend_nc_{data}"] = _trend_sql("nc", data)
    return made
