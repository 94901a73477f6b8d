"""The mixture: rows without ids, repeated ids, shards by size, and the splitting draws."""

import random
from collections import Counter
from math import comb

from pyspark.sql import functions as F

from comove.llm import mixing

SCHEMA = "doc_id long, text string, source string, extra string"


def text(n, seed):
    return " ".join(random.Random(seed).choices("abcdefghij", k=n))


def test_null_and_repeated_ids_are_mixed_as_planned(spark):
    rows = [(None, text(13, 1), "a", "x"), (None, text(13, 1), "a", "x"), (None, text(7, 2), "b", "y"), (None, None, "b", "z")]
    rows += [(1, text(20, 3), "a", "p"), (1, text(31, 4), "a", "q"), (1, text(5, 5), None, "r"), (2, text(400, 6), "b", "s"), (2, text(400, 6), "b", "s")]
    docs = spark.createDataFrame(rows, SCHEMA)
    plan = mixing.plan(docs).collect()
    assert len(plan) == len(rows) and all(0 <= r["taken"] <= 2 * r["size"] for r in plan)
    mixed = mixing.mix(docs).collect()
    planned, got = Counter(), Counter()
    for r in plan:
        planned[r["doc_id"], r["size"]] += r["taken"]
    size = {(d, t): len((t or "").split()) for d, t, *_ in rows}
    extra = {x: (d, size[d, t]) for d, t, _, x in rows}
    for r in mixed:
        assert len(r["text"].split()) == r["words"]
        got[extra[r["extra"]]] += r["words"]
    assert got == Counter({k: v for k, v in planned.items() if v})
    assert [f for f in mixing.mix(docs).columns] == ["doc_id", "text", "source", "extra", "copy", "words", "shard"]


def test_clashing_columns_and_empty_table(spark):
    docs = spark.createDataFrame([(1, "a b c", "s", 4, 5, "k")], "doc_id long, text string, source string, shard int, row int, skey string")
    out = mixing.mix(docs)
    assert out.columns == ["doc_id", "text", "source", "row", "skey", "copy", "words", "shard"]
    assert {(r["row"], r["skey"]) for r in out.collect()} == {(5, "k")}
    assert mixing.mix(docs.where("doc_id > 1")).count() == 0 and mixing.plan(docs.where("doc_id > 1")).count() == 0
    none = spark.createDataFrame([(1, None, None), (2, "", None)], "doc_id long, text string, source string")
    assert [(r["size"], r["taken"], r["target"]) for r in mixing.plan(none).collect()] == [(0, 0, 0.0)] * 2


def test_every_shard_is_one_partition_and_alike(spark):
    docs = spark.range(6000).select(F.col("id").alias("doc_id"), F.expr("repeat('w ', cast(1 + id % 40 as int))").alias("text"), F.expr("if(id % 3 = 0, 'hot', concat('s', id % 5))").alias("source"))
    out = mixing.mix(docs, shards=32).withColumn("part", F.spark_partition_id()).cache()
    assert out.select("shard").distinct().count() <= 32 and out.groupBy("shard").agg(F.count_distinct("part").alias("n")).where("n > 1").count() == 0
    assert out.agg(F.max("shard")).first()[0] < 32 and out.where("shard is null").count() == 0
    assert out.groupBy("doc_id", "copy").count().where("count > 1").count() == 0


def test_draws_follow_the_distribution(spark):
    """Counts of many draws against the exact hypergeometric masses."""
    good, bad, draws = 9, 14, 8
    n = 40_000
    drawn = spark.range(n).select(F.expr(mixing._hypergeometric(f"{good}L", f"{bad}L", f"{draws}L", f"((id + 0.5D) / {n})")).alias("k")).groupBy("k").count().collect()
    for r in drawn:
        want = comb(good, r["k"]) * comb(bad, draws - r["k"]) / comb(good + bad, draws)
        assert abs(r["count"] / n - want) < 2 / n * 2
    big = spark.range(400).select(F.expr(mixing._hypergeometric("500000L", "700000L", "600000L", "((id + 0.5D) / 400)")).alias("k")).agg(F.avg("k"), F.stddev("k")).first()
    assert abs(big[0] - 250_000) < 30 and 240 < big[1] < 300  # exact deviation: 270
