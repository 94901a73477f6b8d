"""Operators around the methods, each as a query on the given tables with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources import views
from ..sources.tables import load
from ..streaming import events

Query = Callable[[SparkSession, str], DataFrame]
CELLS = views.view_sql("nation_month")


def _cents(c: str) -> F.Column:
    return F.floor(F.col(c) * 100 + 0.5).cast("long")


def _sql_cents(c: str) -> str:
    return f"CAST(floor({c} * 100 + 0.5) AS BIGINT)"


def select_filter(s: SparkSession, d: str) -> DataFrame:
    """Time range and stream subset, pushed to the scan."""
    li = load(s, d, "lineitem")
    return li.where(F.col("l_shipdate").between("1997-01-01", "1997-12-31") & F.col("l_quantity").isNotNull()).select("l_orderkey", "l_suppkey", _cents("l_extendedprice").alias("cents"))


def broadcast_join(s: SparkSession, d: str) -> DataFrame:
    """Streams to regions: nation and region have a fixed size (25 and 5 rows)."""
    n, r = load(s, d, "nation"), load(s, d, "region")
    c = load(s, d, "customer").join(F.broadcast(n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"])), F.col("c_nationkey") == F.col("n_nationkey"))
    return c.groupBy("r_name", "n_name").agg(F.count("*").alias("n_customers"))


def sort_merge_join(s: SparkSession, d: str) -> DataFrame:
    li, o = load(s, d, "lineitem"), load(s, d, "orders")
    both = li.join(o.hint("merge"), li["l_orderkey"] == o["o_orderkey"])
    return both.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(_cents("l_extendedprice")).alias("cents"))


def shuffle_hash_join(s: SparkSession, d: str) -> DataFrame:
    li, p = load(s, d, "lineitem"), load(s, d, "part")
    return li.join(p.hint("shuffle_hash"), li["l_partkey"] == p["p_partkey"]).groupBy("p_brand").agg(F.count("*").alias("n"))


def range_join(s: SparkSession, d: str, reach: int = 3) -> DataFrame:
    """Pairs of positions at most ``reach`` apart, by block and both neighbours."""
    a = views.nation_month(s, d)
    b = a.withColumn("block", F.explode(F.array(F.floor(F.col("tpos") / reach), F.floor(F.col("tpos") / reach) - 1)))
    left = a.select("sid", F.col("tpos").alias("t1"), F.floor(F.col("tpos") / reach).alias("block"))
    right = b.select("sid", F.col("tpos").alias("t2"), "block")
    return left.join(right, ["sid", "block"]).where((F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + reach)).select("sid", "t1", "t2")


def as_of_join(s: SparkSession, d: str) -> DataFrame:
    """Each purchase with the user's last earlier view, by one ordered window over both."""
    e = load(s, d, "events").where(F.col("event_type").isin("purchase", "view"))
    seen = F.when(F.col("event_type") == "view", F.struct(F.col("ts"), F.col("event_id")))
    back = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    return e.withColumn("last", F.last(seen, True).over(back)).where("event_type = 'purchase'").select("event_id", F.col("last.event_id").alias("view_id"))


def semi_join(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "documents").join(load(s, d, "labels").where("quality = 1"), "doc_id", "left_semi").groupBy("lang").agg(F.count("*").alias("n"))


def anti_join(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "documents").join(load(s, d, "labels"), "doc_id", "left_anti").groupBy("lang").agg(F.count("*").alias("n"))


def full_outer_join(s: SparkSession, d: str) -> DataFrame:
    a = load(s, d, "events").where("event_type = 'click'").groupBy("user_id").agg(F.count("*").alias("clicks"))
    b = load(s, d, "events").where("event_type = 'purchase'").groupBy("user_id").agg(F.count("*").alias("purchases"))
    return a.join(b, "user_id", "fullouter").select("user_id", "clicks", "purchases")


def hash_aggregate(s: SparkSession, d: str) -> DataFrame:
    c = _cents("value")
    return load(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.sum(c).alias("total"), F.min(c).alias("low"), F.max(c).alias("high"), F.count_distinct("user_id").alias("users"))


def bit_aggregate(s: SparkSession, d: str) -> DataFrame:
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("sid"))
    return views.nation_month(s, d).groupBy("tpos").agg(F.bit_or(bit).alias("present"), F.bit_count(F.bit_or(bit)).cast("long").alias("n"))


def cube(s: SparkSession, d: str) -> DataFrame:
    own = load(s, d, "events").select("event_type", (F.col("user_id") % 3).cast("int").alias("user_group"))
    return own.cube("event_type", "user_group").agg(F.count("*").alias("n"))


def rollup(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "orders").select("o_orderpriority", F.year("o_orderdate").alias("year")).rollup("o_orderpriority", "year").agg(F.count("*").alias("n"))


def window_functions(s: SparkSession, d: str) -> DataFrame:
    own = W.partitionBy("sid").orderBy("tpos")
    ranked = W.partitionBy("tpos").orderBy("v", "sid")
    return views.nation_month(s, d).select("sid", "tpos", F.lag("v").over(own).alias("before"), F.lead("v").over(own).alias("after"), F.row_number().over(ranked).alias("place"), F.dense_rank().over(W.partitionBy("tpos").orderBy("v")).alias("level"), F.ntile(4).over(ranked).alias("quarter"), F.first("v").over(own).alias("opening"))


def moving_sums(s: SparkSession, d: str) -> DataFrame:
    frame = W.partitionBy("sid").orderBy("tpos").rangeBetween(-9, 0)
    return views.nation_month(s, d).select("sid", "tpos", F.sum("v").over(frame).alias("total"), F.count("v").over(frame).alias("n"), F.max("v").over(frame).alias("high"))


def top_k(s: SparkSession, d: str) -> DataFrame:
    """The five largest readings of each stream."""
    place = F.row_number().over(W.partitionBy("sid").orderBy(F.col("v").desc(), "tpos"))
    return views.nation_month(s, d).withColumn("place", place).where("place <= 5").select("sid", "tpos", "v", "place")


def set_operations(s: SparkSession, d: str) -> DataFrame:
    users = lambda kind: load(s, d, "events").where(F.col("event_type") == kind).select("user_id")
    both = users("click").intersect(users("purchase")).withColumn("kind", F.lit("both"))
    only = users("click").distinct().exceptAll(users("purchase").distinct()).withColumn("kind", F.lit("click only"))
    return both.unionByName(only)


def text_functions(s: SparkSession, d: str) -> DataFrame:
    host = F.regexp_extract("url", r"^https?://([^/:?#]+)", 1)
    return load(s, d, "pages").select(host.alias("host"), F.length("url").alias("n")).groupBy("host").agg(F.count("*").alias("pages"), F.max("n").cast("long").alias("longest"))


def date_functions(s: SparkSession, d: str) -> DataFrame:
    o = load(s, d, "orders")
    return o.groupBy(F.year("o_orderdate").alias("year"), F.quarter("o_orderdate").alias("quarter")).agg(F.count("*").alias("n"), F.max(F.datediff(F.to_date("o_orderdate"), F.to_date(F.date_trunc("month", "o_orderdate")))).alias("last_day"))


def array_functions(s: SparkSession, d: str) -> DataFrame:
    units = F.transform("embedding", lambda x: F.floor(x.cast("double") * 10000 + 0.5).cast("long"))
    e = load(s, d, "embeddings").select("vec_id", units.alias("u"))
    return e.select("vec_id", F.aggregate("u", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.filter("u", lambda x: x > 0)).cast("long").alias("positive"), F.array_max("u").alias("high"))


def json_functions(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "events").select(F.from_json("props", "k int")["k"].alias("k")).groupBy("k").agg(F.count("*").alias("n"))


def pivoted(s: SparkSession, d: str) -> DataFrame:
    kinds = ["click", "purchase", "view"]
    return load(s, d, "events").groupBy((F.col("user_id") % 10).alias("g")).pivot("event_type", kinds).agg(F.count(F.lit(1))).select("g", *(F.coalesce(k, F.lit(0)).alias(k) for k in kinds))


def unpivoted(s: SparkSession, d: str) -> DataFrame:
    li = load(s, d, "lineitem").agg(F.sum(F.col("l_quantity").cast("long")).alias("quantity"), F.sum(_cents("l_extendedprice")).alias("price"))
    return li.unpivot([], ["quantity", "price"], "measure", "total")


def differences(s: SparkSession, d: str) -> DataFrame:
    from ..operators import matrix

    return matrix.rescale(views.nation_month(s, d), "difference")


def carried(s: SparkSession, d: str) -> DataFrame:
    from ..operators import matrix

    return matrix.fill(views.nation_month(s, d), "carry")


def approximate_scale(s: SparkSession, d: str) -> DataFrame:
    """Quantiles of absolute steps, a start for choosing delta and gamma."""
    own = W.partitionBy("sid").orderBy("tpos")
    steps = views.nation_month(s, d).select(F.abs(F.col("v") - F.lag("v").over(own)).alias("step")).where("step is not null")
    return steps.agg(F.percentile_approx("step", [0.05, 0.5, 0.95], 10_000).alias("q"), F.approx_count_distinct("step").alias("n")).select(F.col("q")[0].alias("q05"), F.col("q")[1].alias("q50"), F.col("q")[2].alias("q95"), "n")


BANDS = ((0, 2_000), (2_000, 4_000), (4_000, 8_000), (8_000, 100_000))


def band_join(s: SparkSession, d: str) -> DataFrame:
    """Values to bands by an inequality: a nested loop against the four rows of a constant."""
    bands = F.broadcast(s.createDataFrame([(i, a, b) for i, (a, b) in enumerate(BANDS)], "band int, low long, high long"))
    own = load(s, d, "events").select("event_type", _cents("value").alias("cents"))
    return own.join(bands, (F.col("cents") >= F.col("low")) & (F.col("cents") < F.col("high"))).groupBy("event_type", "band").agg(F.count("*").alias("n"))


def math_functions(s: SparkSession, d: str) -> DataFrame:
    q = F.col("l_quantity").cast("long")
    return load(s, d, "lineitem").select("l_orderkey", q.alias("q"), F.sqrt((q * q).cast("double")).cast("long").alias("root"), F.pmod(q, F.lit(7)).alias("rest"), F.bit_count(q).alias("bits"), F.greatest(q, F.lit(25).cast("long")).alias("high"), F.hex(q).alias("hex"), F.sign(q - 25).cast("int").alias("side"))


def _micros(df: DataFrame) -> DataFrame:
    """Times as microseconds since 1970, which do not depend on a time zone."""
    return df.select(*(F.unix_micros(c).alias(c) if c in ("start", "end") else c for c in df.columns))


def stream_tumbling(s: SparkSession, d: str) -> DataFrame:
    """Daily counts of a stream in update mode, folded to each window's last state."""
    made, base = events.replayed(s, d)
    return events.run(events.counts(made, "1 day"), base, "update", ["start", "end", "event_type"]).transform(_micros)


def stream_sliding(s: SparkSession, d: str) -> DataFrame:
    made, base = events.replayed(s, d)
    return events.run(events.counts(made, "2 days", "1 day"), base, "update", ["start", "end", "event_type"]).transform(_micros)


def stream_sessions(s: SparkSession, d: str) -> DataFrame:
    """Sessions of a stream in append mode; the closing rows end the last ones."""
    made, base = events.replayed(s, d)
    events.run(events.sessions(made, "12 hours"), base, "append")
    return events.run(events.sessions(events.close(s, d, base), "12 hours"), base, "append").where("user_id >= 0").transform(_micros)


def stream_static_join(s: SparkSession, d: str) -> DataFrame:
    made, base = events.replayed(s, d)
    return events.run(events.with_static(made, load(s, d, "customer")), base, "append")


def stream_stream_join(s: SparkSession, d: str) -> DataFrame:
    made, base = events.replayed(s, d)
    return events.run(events.followed(made, "view", "purchase", "6 hours"), base, "append")


def stream_state(s: SparkSession, d: str) -> DataFrame:
    """What the daily counts keep after the run: windows that the watermark has not closed."""
    made, base = events.replayed(s, d)
    grouped = made.withWatermark("ts", events.LATE).groupBy(F.window("ts", "1 day").alias("window"), "event_type").agg(F.count("*").alias("n"))
    events.run(grouped.select("event_type", "n", F.col("window.start").alias("start")), base, "update", ["event_type", "start"])
    return events.state(s, base).select(F.col("key.event_type").alias("event_type"), F.col("key.window.start").alias("start"), F.col("value.count").alias("n")).transform(_micros)


MADE = (band_join, math_functions, stream_tumbling, stream_sliding, stream_sessions, stream_static_join, stream_stream_join, stream_state, select_filter, broadcast_join, sort_merge_join, shuffle_hash_join, range_join, as_of_join, semi_join, anti_join, full_outer_join, hash_aggregate, bit_aggregate, cube, rollup, window_functions, moving_sums, top_k, set_operations, text_functions, date_functions, array_functions, json_functions, pivoted, unpivoted, differences, carried, approximate_scale)


def queries() -> dict[str, Query]:
    return {f"rel_{f.__name__}": f for f in MADE}


def oracles() -> dict[str, str]:
    cells = f"(WITH c AS ({CELLS}) SELECT * FROM c)"
    day = "CAST(date_trunc('day', ts) AS TIMESTAMP)"
    stamp = lambda x: f"epoch_us({x})"
    bands = ", ".join(f"({i}, {a}, {b})" for i, (a, b) in enumerate(BANDS))
    made = {
        "band_join": f"SELECT event_type, band, count(*) AS n FROM (SELECT event_type, {_sql_cents('value')} AS cents FROM events) JOIN (VALUES {bands}) AS b(band, low, high) ON cents >= low AND cents < high GROUP BY 1, 2",
        "math_functions": "SELECT l_orderkey, CAST(floor(l_quantity) AS BIGINT) AS q, CAST(floor(l_quantity) AS BIGINT) AS root, CAST(floor(l_quantity) AS BIGINT) % 7 AS rest, CAST(bit_count(CAST(floor(l_quantity) AS BIGINT)) AS INTEGER) AS bits, greatest(CAST(floor(l_quantity) AS BIGINT), 25) AS high, hex(CAST(floor(l_quantity) AS BIGINT)) AS hex, CAST(sign(CAST(floor(l_quantity) AS BIGINT) - 25) AS INTEGER) AS side FROM lineitem",
        "stream_static_join": "SELECT event_id, user_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey",
        "stream_stream_join": "SELECT a.user_id, a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 6 HOUR",
        "stream_state": f"SELECT event_type, {stamp(day)} AS start, count(*) AS n FROM events WHERE {day} + INTERVAL 1 DAY > (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2",
        "stream_tumbling": f"SELECT {stamp(day)} AS start, {stamp(day + ' + INTERVAL 1 DAY')} AS \"end\", event_type, count(*) AS n FROM events GROUP BY 1, 2, 3",
        "stream_sliding": f"SELECT {stamp('d')} AS start, {stamp('d + INTERVAL 2 DAY')} AS \"end\", event_type, count(*) AS n FROM (SELECT event_type, {day} - to_days(unnest([0, 1])) AS d FROM events) GROUP BY 1, 2, 3",
        "stream_sessions": f"SELECT user_id, {stamp('min(ts)')} AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS run FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, run",
        "select_filter": f"SELECT l_orderkey, l_suppkey, {_sql_cents('l_extendedprice')} AS cents FROM lineitem WHERE l_shipdate BETWEEN '1997-01-01' AND '1997-12-31' AND l_quantity IS NOT NULL",
        "broadcast_join": "SELECT r_name, n_name, count(*) AS n_customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2",
        "sort_merge_join": f"SELECT o_orderpriority, count(*) AS n, CAST(sum({_sql_cents('l_extendedprice')}) AS BIGINT) AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
        "shuffle_hash_join": "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1",
        "range_join": f"SELECT a.sid, a.tpos AS t1, b.tpos AS t2 FROM {cells} a JOIN {cells} b ON a.sid = b.sid AND b.tpos BETWEEN a.tpos + 1 AND a.tpos + 3",
        "as_of_join": "SELECT p.event_id, (SELECT arg_max(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND (v.ts, v.event_id) < (p.ts, p.event_id)) AS view_id FROM events p WHERE p.event_type = 'purchase'",
        "semi_join": "SELECT lang, count(*) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) GROUP BY 1",
        "anti_join": "SELECT lang, count(*) AS n FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels) GROUP BY 1",
        "full_outer_join": "SELECT user_id, nullif(count(*) FILTER (event_type = 'click'), 0) AS clicks, nullif(count(*) FILTER (event_type = 'purchase'), 0) AS purchases FROM events WHERE event_type IN ('click', 'purchase') GROUP BY 1",
        "hash_aggregate": f"SELECT event_type, count(*) AS n, CAST(sum({_sql_cents('value')}) AS BIGINT) AS total, min({_sql_cents('value')}) AS low, max({_sql_cents('value')}) AS high, count(DISTINCT user_id) AS users FROM events GROUP BY 1",
        "bit_aggregate": f"SELECT tpos, bit_or(1::BIGINT << sid) AS present, CAST(bit_count(bit_or(1::BIGINT << sid)) AS BIGINT) AS n FROM {cells} GROUP BY 1",
        "cube": "SELECT event_type, user_group, count(*) AS n FROM (SELECT event_type, CAST(user_id % 3 AS INTEGER) AS user_group FROM events) GROUP BY CUBE (event_type, user_group)",
        "rollup": "SELECT o_orderpriority, year, count(*) AS n FROM (SELECT o_orderpriority, CAST(year(o_orderdate) AS INTEGER) AS year FROM orders) GROUP BY ROLLUP (o_orderpriority, year)",
        "window_functions": f"SELECT sid, tpos, lag(v) OVER o AS before, lead(v) OVER o AS after, CAST(row_number() OVER r AS INTEGER) AS place, CAST(dense_rank() OVER (PARTITION BY tpos ORDER BY v) AS INTEGER) AS level, CAST(ntile(4) OVER r AS INTEGER) AS quarter, first_value(v) OVER o AS opening FROM {cells} WINDOW o AS (PARTITION BY sid ORDER BY tpos), r AS (PARTITION BY tpos ORDER BY v, sid)",
        "moving_sums": f"SELECT sid, tpos, CAST(sum(v) OVER f AS BIGINT) AS total, count(v) OVER f AS n, max(v) OVER f AS high FROM {cells} WINDOW f AS (PARTITION BY sid ORDER BY tpos RANGE BETWEEN 9 PRECEDING AND CURRENT ROW)",
        "top_k": f"SELECT sid, tpos, v, place FROM (SELECT *, CAST(row_number() OVER (PARTITION BY sid ORDER BY v DESC, tpos) AS INTEGER) AS place FROM {cells}) WHERE place <= 5",
        "set_operations": "SELECT user_id, CASE WHEN bool_or(event_type = 'purchase') THEN 'both' ELSE 'click only' END AS kind FROM events WHERE event_type IN ('click', 'purchase') GROUP BY 1 HAVING bool_or(event_type = 'click')",
        "text_functions": "SELECT regexp_extract(url, '^https?://([^/:?#]+)', 1) AS host, count(*) AS pages, max(length(url)) AS longest FROM pages GROUP BY 1",
        "date_functions": "SELECT CAST(year(o_orderdate) AS INTEGER) AS year, CAST(quarter(o_orderdate) AS INTEGER) AS quarter, count(*) AS n, CAST(max(day(o_orderdate) - 1) AS INTEGER) AS last_day FROM orders GROUP BY 1, 2",
        "array_functions": "SELECT vec_id, CAST(list_sum(u) AS BIGINT) AS total, CAST(len(list_filter(u, lambda x: x > 0)) AS BIGINT) AS positive, list_max(u) AS high FROM (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 10000 + 0.5) AS BIGINT)) AS u FROM embeddings)",
        "json_functions": "SELECT CAST(json_extract(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1",
        "pivoted": "SELECT user_id % 10 AS g, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1",
        "unpivoted": f"SELECT 'quantity' AS measure, CAST(sum(CAST(floor(l_quantity) AS BIGINT)) AS BIGINT) AS total FROM lineitem UNION ALL SELECT 'price', CAST(sum({_sql_cents('l_extendedprice')}) AS BIGINT) FROM lineitem",
        "differences": f"SELECT grp, sid, tpos, v FROM (SELECT grp, sid, tpos, v - lag(v) OVER (PARTITION BY grp, sid ORDER BY tpos) AS v FROM {cells}) WHERE v IS NOT NULL",
        "carried": f"WITH c AS ({CELLS}), span AS (SELECT grp, min(tpos) AS a, max(tpos) AS z FROM c GROUP BY 1), g AS (SELECT x.grp, x.sid, CAST(unnest(range(a, z + 1)) AS INTEGER) AS tpos FROM (SELECT DISTINCT grp, sid FROM c) x JOIN span ON x.grp = span.grp) SELECT grp, sid, tpos, v FROM (SELECT g.grp, g.sid, g.tpos, last_value(c.v IGNORE NULLS) OVER (PARTITION BY g.grp, g.sid ORDER BY g.tpos ROWS UNBOUNDED PRECEDING) AS v FROM g LEFT JOIN c ON g.grp = c.grp AND g.sid = c.sid AND g.tpos = c.tpos) WHERE v IS NOT NULL",
    }
    return {f"rel_{k}": v for k, v in made.items()}
