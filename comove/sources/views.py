"""Stream collections of the given tables, each with the SQL that defines it.

A view gives cells (grp, sid, tpos, v): group, stream ordinal, integer position, integer
reading. Every view reads its whole tables. Views named ``each_...`` have every supplier,
user, vector or conversation as a stream of its own; the others deal streams to buckets by
their key, and a bucket's reading is the mean (or running total) of its streams.
Means are floor(sum / count) of fixed-point integers, so engines agree exactly.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import matrix
from .tables import load


def month() -> Column:
    return F.year("ts") * 12 + F.month("ts")


def day() -> Column:
    return F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date"))


def _numbered(aligned: DataFrame) -> DataFrame:
    return aligned.select("grp", F.col("stream").cast("int").alias("sid"), "tpos", "v")


def nation_month(spark: SparkSession, d: str) -> DataFrame:
    o, c = load(spark, d, "orders"), load(spark, d, "customer")
    own = o.join(c, o["o_custkey"] == c["c_custkey"]).select(F.lit("all").alias("grp"), F.col("c_nationkey").alias("stream"), F.col("o_orderdate").alias("ts"), F.col("o_totalprice").alias("value"))
    return _numbered(matrix.align(own, month(), 100))


def nation_month_cum(spark: SparkSession, d: str, m: int | None = None) -> DataFrame:
    """Nations as streams, or with ``m`` as many cities as asked for, customers dealt to them."""
    o, c = load(spark, d, "orders"), load(spark, d, "customer")
    stream = F.col("c_nationkey") if m is None else F.col("c_custkey") % m
    own = o.join(c, o["o_custkey"] == c["c_custkey"]).select(F.lit("all").alias("grp"), stream.alias("stream"), F.col("o_orderdate").alias("ts"), F.col("o_totalprice").alias("value"))
    return matrix.cumulate(_numbered(matrix.align(own, month(), 1, "sum")))


def supplier_month(spark: SparkSession, d: str, m: int = 30) -> DataFrame:
    own = load(spark, d, "lineitem").select(F.lit("all").alias("grp"), (F.col("l_suppkey") % m).alias("stream"), F.col("l_shipdate").alias("ts"), F.col("l_extendedprice").alias("value"))
    return _numbered(matrix.align(own, month(), 100))


def supplier_month_cum(spark: SparkSession, d: str, m: int = 30) -> DataFrame:
    own = load(spark, d, "lineitem").select(F.lit("all").alias("grp"), (F.col("l_suppkey") % m).alias("stream"), F.col("l_shipdate").alias("ts"), F.col("l_quantity").alias("value"))
    return matrix.cumulate(_numbered(matrix.align(own, month(), 1, "sum")))


def _user_day(spark: SparkSession, d: str, m: int, how: str) -> DataFrame:
    own = load(spark, d, "events").select(F.col("event_type").alias("grp"), (F.col("user_id") % m).alias("stream"), "ts", "value")
    return _numbered(matrix.align(own, day(), 100, how))


def user_day(spark: SparkSession, d: str, m: int = 30) -> DataFrame:
    return _user_day(spark, d, m, "mean")


def user_day_cum(spark: SparkSession, d: str, m: int = 30) -> DataFrame:
    return matrix.cumulate(_user_day(spark, d, m, "sum"))


def brand_week(spark: SparkSession, d: str) -> DataFrame:
    li, pt = load(spark, d, "lineitem"), load(spark, d, "part")
    own = li.join(pt, li["l_partkey"] == pt["p_partkey"]).select(F.lit("all").alias("grp"), F.col("p_brand").alias("stream"), F.col("l_shipdate").alias("ts"), F.col("l_extendedprice").alias("value"))
    return matrix.stream_ids(matrix.align(own, F.floor(day() / 7), 100))


def segment_priority_month(spark: SparkSession, d: str) -> DataFrame:
    o, c, n, r = (load(spark, d, t) for t in ("orders", "customer", "nation", "region"))
    own = o.join(c, o["o_custkey"] == c["c_custkey"]).join(n, c["c_nationkey"] == n["n_nationkey"]).join(r, n["n_regionkey"] == r["r_regionkey"])
    own = own.select(F.col("r_name").alias("grp"), F.concat_ws("/", "c_mktsegment", "o_orderpriority").alias("stream"), F.col("o_orderdate").alias("ts"), F.lit(1.0).alias("value"))
    return matrix.stream_ids(matrix.align(own, month(), 1, "count"))


def priority_year(spark: SparkSession, d: str) -> DataFrame:
    """Orders by priority, one column a year: the small collection of the worked example."""
    own = load(spark, d, "orders").select(F.lit("all").alias("grp"), F.col("o_orderpriority").alias("stream"), F.col("o_orderdate").alias("ts"), F.col("o_totalprice").alias("value"))
    return matrix.stream_ids(matrix.align(own, F.year("ts"), 1))


def embedding_dims(spark: SparkSession, d: str, m: int = 40) -> DataFrame:
    own = load(spark, d, "embeddings").select(F.col("label").cast("string").alias("grp"), (F.col("vec_id") % m).alias("stream"), F.posexplode("embedding").alias("at", "x"))
    own = own.select("grp", "stream", "at", F.col("x").cast("double").alias("value"))
    scaled = own.select("grp", "stream", F.col("at").cast("int").alias("tpos"), F.floor(F.col("value") * 10000 + 0.5).cast("long").alias("x"))
    return _numbered(scaled.groupBy("grp", "stream", "tpos").agg(F.expr("cast(floor(sum(x) / cast(count(x) as double)) as bigint)").alias("v")))


def conversation_turns(spark: SparkSession, d: str, m: int = 40) -> DataFrame:
    own = load(spark, d, "conversations").select(F.lit("all").alias("grp"), (F.col("conv_id") % m).alias("stream"), F.col("turn"), F.length("text").cast("double").alias("value"))
    return _numbered(matrix.align(own, F.col("turn"), 1))


def doc_source_lang(spark: SparkSession, d: str) -> DataFrame:
    own = load(spark, d, "documents").select(F.col("lang").alias("grp"), F.col("source").alias("stream"), F.expr("doc_id div 50").alias("at"), F.col("n_chars").cast("double").alias("value"))
    return matrix.stream_ids(matrix.align(own, F.col("at"), 1))


def page_sizes(spark: SparkSession, d: str, m: int = 20) -> DataFrame:
    own = load(spark, d, "pages").select(F.lit("all").alias("grp"), (F.col("page_id") % m).alias("stream"), F.expr(f"page_id div {m}").alias("at"), F.length("html").cast("double").alias("value"))
    return _numbered(matrix.align(own, F.col("at"), 1))


def benchmark_words(spark: SparkSession, d: str, m: int = 40) -> DataFrame:
    own = load(spark, d, "benchmark").select((F.col("item_id") % m).alias("stream"), F.posexplode(F.split("text", " ")).alias("at", "word"))
    return _numbered(matrix.align(own.select(F.lit("all").alias("grp"), "stream", "at", F.length("word").cast("double").alias("value")), F.col("at"), 1))


def each_supplier_month(spark: SparkSession, d: str) -> DataFrame:
    own = load(spark, d, "lineitem").select(F.lit("all").alias("grp"), F.col("l_suppkey").alias("stream"), F.col("l_shipdate").alias("ts"), F.col("l_extendedprice").alias("value"))
    return matrix.stream_ids(matrix.align(own, month(), 100))


def each_user_day(spark: SparkSession, d: str) -> DataFrame:
    own = load(spark, d, "events").select(F.col("event_type").alias("grp"), F.col("user_id").alias("stream"), "ts", "value")
    return matrix.stream_ids(matrix.align(own, day(), 100))


def each_vector_dim(spark: SparkSession, d: str) -> DataFrame:
    own = load(spark, d, "embeddings").select(F.col("label").cast("string").alias("grp"), F.col("vec_id").alias("stream"), F.posexplode("embedding").alias("at", "x"))
    return matrix.stream_ids(matrix.align(own.withColumn("value", F.col("x").cast("double")), F.col("at"), 10000))


def each_conversation_turn(spark: SparkSession, d: str) -> DataFrame:
    own = load(spark, d, "conversations").select(F.lit("all").alias("grp"), F.col("conv_id").alias("stream"), F.col("turn"), F.length("text").cast("double").alias("value"))
    return matrix.stream_ids(matrix.align(own, F.col("turn"), 1))


VIEWS: dict[str, Callable[..., DataFrame]] = {f.__name__: f for f in (each_supplier_month, each_user_day, each_vector_dim, each_conversation_turn, nation_month, nation_month_cum, supplier_month, supplier_month_cum, user_day, user_day_cum, brand_week, segment_priority_month, embedding_dims, conversation_turns, doc_source_lang, page_sizes, benchmark_words)}

_MONTH, _DAY = "year({0}) * 12 + month({0})", "date_diff('day', DATE '1970-01-01', CAST({0} AS DATE))"


def _mean(source: str, grp: str, sid: str, tpos: str, value: str, unit: int = 1, how: str = "mean") -> str:
    scaled = f"CAST(floor({value} * {unit} + 0.5) AS BIGINT)"
    made = {"mean": f"CAST(sum({scaled}) AS BIGINT) // count(*)", "sum": f"sum({scaled})", "count": "count(*)"}[how]
    return f"SELECT {grp} AS grp, CAST({sid} AS INTEGER) AS sid, CAST({tpos} AS INTEGER) AS tpos, CAST({made} AS BIGINT) AS v FROM {source} WHERE {value} IS NOT NULL GROUP BY 1, 2, 3"


def _cum(body: str) -> str:
    return f"SELECT grp, sid, tpos, CAST(sum(v) OVER (PARTITION BY grp, sid ORDER BY tpos) AS BIGINT) AS v FROM ({body})"


def _ranked(source: str, grp: str, stream: str, tpos: str, value: str, unit: int = 1, how: str = "mean") -> str:
    inner = f"(SELECT *, dense_rank() OVER (PARTITION BY {grp} ORDER BY {stream}) - 1 AS place FROM {source})"
    return _mean(inner, grp, "place", tpos, value, unit, how)


def view_sql(name: str, m: int | None = None) -> str:
    """DuckDB SQL of a view."""
    orders = "orders JOIN customer ON o_custkey = c_custkey"
    month_o, month_l = _MONTH.format("o_orderdate"), _MONTH.format("l_shipdate")
    b = m or {"embedding_dims": 40, "conversation_turns": 40, "page_sizes": 20, "benchmark_words": 40}.get(name, 30)
    return {
        "nation_month": lambda: _mean(orders, "'all'", "c_nationkey", month_o, "o_totalprice", 100),
        "nation_month_cum": lambda: _cum(_mean(orders, "'all'", f"c_custkey % {m}" if m else "c_nationkey", month_o, "o_totalprice", 1, "sum")),
        "each_supplier_month": lambda: _ranked("lineitem", "'all'", "l_suppkey", month_l, "l_extendedprice", 100),
        "each_user_day": lambda: _ranked("events", "event_type", "user_id", _DAY.format("ts"), "value", 100),
        "each_vector_dim": lambda: (_ranked("(SELECT CAST(label AS VARCHAR) AS label, vec_id, CAST(unnest(embedding) AS DOUBLE) AS x, unnest(range(len(embedding))) AS dim FROM embeddings)", "label", "vec_id", "dim", "x", 10000)),
        "each_conversation_turn": lambda: _ranked("conversations", "'all'", "conv_id", "turn", "length(text)"),
        "supplier_month": lambda: _mean("lineitem", "'all'", f"l_suppkey % {b}", month_l, "l_extendedprice", 100),
        "supplier_month_cum": lambda: _cum(_mean("lineitem", "'all'", f"l_suppkey % {b}", month_l, "l_quantity", 1, "sum")),
        "user_day": lambda: _mean("events", "event_type", f"user_id % {b}", _DAY.format("ts"), "value", 100),
        "user_day_cum": lambda: _cum(_mean("events", "event_type", f"user_id % {b}", _DAY.format("ts"), "value", 100, "sum")),
        "brand_week": lambda: _ranked("lineitem JOIN part ON l_partkey = p_partkey", "'all'", "p_brand", _DAY.format("l_shipdate") + " // 7", "l_extendedprice", 100),
        "segment_priority_month": lambda: _ranked(orders + " JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", "r_name", "c_mktsegment || '/' || o_orderpriority", month_o, "1", 1, "count"),
        "priority_year": lambda: _ranked("orders", "'all'", "o_orderpriority", "year(o_orderdate)", "o_totalprice"),
        "embedding_dims": lambda: f"SELECT CAST(label AS VARCHAR) AS grp, CAST(vec_id % {b} AS INTEGER) AS sid, CAST(place AS INTEGER) AS tpos, CAST(floor(sum(CAST(floor(CAST(x AS DOUBLE) * 10000 + 0.5) AS BIGINT)) / CAST(count(*) AS DOUBLE)) AS BIGINT) AS v FROM (SELECT label, vec_id, unnest(embedding) AS x, unnest(range(len(embedding))) AS place FROM embeddings) GROUP BY 1, 2, 3",
        "conversation_turns": lambda: _mean("conversations", "'all'", f"conv_id % {b}", "turn", "length(text)"),
        "doc_source_lang": lambda: _ranked("documents", "lang", "source", "doc_id // 50", "n_chars"),
        "page_sizes": lambda: _mean("pages", "'all'", f"page_id % {b}", f"page_id // {b}", "length(html)"),
        "benchmark_words": lambda: _mean("(SELECT item_id, unnest(string_split(text, ' ')) AS word, unnest(range(len(string_split(text, ' ')))) AS place FROM benchmark)", "'all'", f"item_id % {b}", "place", "length(word)"),
    }[name]()
