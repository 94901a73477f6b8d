"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

Native: DataFrame and SQL functions only. A permutation hash deals the documents of each
source to blocks. The words a source must give become whole passes over all its blocks and
one partial pass over a prefix of them, so each block has an exact number of copies. A
binary tree deals those block copies to output shards: at every node the left child takes
half of the node's slots, and its share of each source is a hypergeometric draw given what
earlier sources left, by inversion with a fixed seed. A shard's share of a source is the
next run of permuted block copies, so shards are disjoint and together exact.

Blocks and shards are as many as the data asks for. A node of the tree is one row, split
without a shuffle; documents meet their block by an equi-join on (source, block), so no task
holds a source, and nothing is broadcast by hint. The list of sources is one row's array,
and one task ranks the blocks of one source (a few thousandths of its documents).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .stage import materialise

WEIGHTS = (5.0, 2.0, 1.0)
SHARE, CAP = 1.5, 2.0
DOCS_PER_BLOCK = 1024
SHARD_WORDS, LEAST_SHARDS, SEED = 8_000_000, 16, 20_240_601
SPREAD_DEPTH = 10  # tree levels after which the nodes are dealt out to many tasks
WORD = r"[^\x20\x09-\x0D]+"


def targets(sizes: DataFrame, share: float = SHARE, cap: float = CAP, weights: tuple[float, ...] = WEIGHTS) -> DataFrame:
    """(source, source_size, n_docs, target) by weighted sharing under caps.

    Sources in code-point order, null last, weigh ``weights`` in turn. The excess over
    ``cap`` times a source's size is shared again by weight until none is above: sources
    sorted by cap over weight are capped up to the first one whose share fits.
    """
    stats = sizes.groupBy("source").agg(F.sum("size").cast("long").alias("source_size"), F.count("*").alias("n_docs"))
    turn = (F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1) % len(weights)
    stats = stats.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (turn + 1).cast("int")))
    stats = stats.withColumn("cap", F.col("source_size") * F.lit(float(cap))).withColumn("ratio", F.col("cap") / F.col("weight"))
    order = W.orderBy("ratio", F.col("source").asc_nulls_last())
    before, everything = order.rowsBetween(W.unboundedPreceding, -1), W.partitionBy(F.lit(1))
    total = F.sum("source_size").over(everything) * F.lit(float(share))
    zero = F.lit(0.0)
    stats = stats.withColumn(
        "level",
        (total - F.coalesce(F.sum("cap").over(before), zero)) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), zero)),
    )
    level = F.min(F.when(F.col("ratio") > F.col("level"), F.struct("ratio", "level"))).over(everything)
    return stats.withColumn("target", F.least("cap", F.coalesce(level["level"] * F.col("weight"), F.col("cap")))).select("source", "source_size", "n_docs", "target")


def _let(name: str, value: str, use: str) -> str:
    """SQL of ``use`` with ``name`` bound to ``value``, which is computed once."""
    return f"element_at(transform(array({value}), {name} -> {use}), 1)"


def _hypergeometric(good: str, bad: str, draws: str, u: str) -> str:
    """SQL of the good items among ``draws`` without replacement, by inversion outwards from
    the mode.

    Masses are relative to the mode's and follow from their neighbour by recurrence. Beyond
    twelve deviations they vanish in double precision and are not visited."""
    n, none = "(v.good + v.bad + 0D)", "cast(array() as array<bigint>)"
    low, high = "greatest(0L, v.draws - v.bad)", "least(v.draws, v.good)"
    mode = f"greatest({low}, least({high}, cast(floor((v.draws + 1D) * (v.good + 1D) / ({n} + 2D)) as bigint)))"
    reach = f"cast(ceil(12 * sqrt(v.draws * 1D * v.good * v.bad * ({n} - v.draws) / greatest(1D, {n} * {n} * ({n} - 1D)))) as bigint) + 30"
    placed = f"named_struct('good', v.good, 'rest', v.bad - v.draws, 'draws', v.draws, 'u', v.u, 'low', {low}, 'high', {high}, 'mode', {mode}, 'reach', {reach})"
    rising = f"if(m.mode < m.high, sequence(m.mode + 1, least(m.high, m.mode + m.reach)), {none})"
    falling = f"if(m.mode > m.low, sequence(m.mode - 1, greatest(m.low, m.mode - m.reach)), {none})"
    up = "a.p * (m.good - k + 1D) * (m.draws - k + 1D) / (k * 1D * (m.rest + k))"
    down = "if(k = m.mode - 1, 1D, a.p) * (k + 1D) * (m.rest + k + 1D) / ((m.good - k) * 1D * (m.draws - k))"
    mass = f"if(k > m.mode, {up}, {down})"
    total = "aggregate(o, named_struct('p', 1D, 'sum', 1D), (a, k) -> " + _let("p", mass, "named_struct('p', p, 'sum', a.sum + p)") + ").sum"
    step = "named_struct('p', p, 'sum', a.sum + p, 'k', if(a.k is null and a.sum + p > goal, k, a.k))"
    search = "coalesce(aggregate(o, named_struct('p', 1D, 'sum', 1D, 'k', if(goal < 1D, m.mode, null)), (a, k) -> " + _let("p", mass, step) + ").k, m.mode)"
    drawn = _let("o", f"concat({rising}, {falling})", _let("goal", f"m.u * {total}", search))
    own = f"named_struct('good', {good}, 'bad', {bad}, 'draws', {draws}, 'u', {u})"
    return _let("m", _let("v", own, placed), f"if(m.high <= m.low, m.low, {drawn})")


def shard_ends(copies: DataFrame, shards: int, seed: int = SEED) -> DataFrame:
    """(source, shard, end): running ends of each shard's run of a source's block copies.

    ``copies`` has (source, n_copies) without null sources. A row is a node of the tree with
    its copies of every source; each level turns it into its two children.
    """
    if shards & (shards - 1):
        raise ValueError("shards must be a power of two")
    row = copies.agg(F.array_sort(F.collect_list(F.struct("source", F.col("n_copies").cast("long").alias("n")))).alias("list"))
    row = row.select(F.lit(0).cast("long").alias("node"), F.transform("list", lambda x: x["source"]).alias("names"), F.transform("list", lambda x: x["n"]).alias("counts"))

    def left_share(depth: int) -> Column:
        u = f"(pmod(xxhash64({seed}, {depth}, node, size(acc.got)), {1 << 30}) + 0.5D) / {1 << 30}"
        after = "named_struct('rest', acc.rest - x, 'draws', acc.draws - got, 'got', array_append(acc.got, got))"
        take = _let("got", _hypergeometric("x", "acc.rest - x", "acc.draws", u), after)
        total = "aggregate(counts, 0L, (s, x) -> s + x)"
        return F.expr(f"aggregate(counts, named_struct('rest', {total}, 'draws', ({total} + 1) div 2, 'got', cast(array() as array<bigint>)), (acc, x) -> {take}).got")

    for depth in range(shards.bit_length() - 1):
        if depth == SPREAD_DEPTH:
            row = row.repartition("node")
        row = row.withColumn("left", left_share(depth))
        right = F.zip_with("counts", "left", lambda a, b: a - b)
        children = F.array(F.struct((F.col("node") * 2).alias("node"), F.col("left").alias("counts")), F.struct((F.col("node") * 2 + 1).alias("node"), right.alias("counts")))
        row = row.select("names", F.inline(children))
    flat = row.select(F.col("node").cast("int").alias("shard"), F.inline(F.arrays_zip(F.col("names").alias("source"), F.col("counts").alias("n"))))
    return flat.select("source", "shard", F.sum("n").over(W.partitionBy("source").orderBy("shard")).alias("end"))


def shard_quotas(copies: DataFrame, shards: int = LEAST_SHARDS, seed: int = SEED) -> DataFrame:
    """(source, ends): the ends of ``shard_ends`` as one list a source; null is a source."""
    own = copies.select(_source_key(F.col("source")).alias("source"), "n_copies")
    ends = shard_ends(own, shards, seed).groupBy("source").agg(F.array_sort(F.collect_list("end")).alias("ends"))
    return ends.select(F.when(F.col("source") != "", F.substr("source", F.lit(2))).alias("source"), "ends")


def _source_key(source: Column) -> Column:
    """Sources as non-null text, so that joins on them need no null-safe comparison."""
    return F.coalesce(F.concat(F.lit("="), source.cast("string")), F.lit(""))


def _rows(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int) -> DataFrame:
    """(doc_id, source, size, key, row): every row of ``docs``, whole, as ``row``."""
    text = F.col(text_col).cast("string")
    doc_id = F.col(id_col).cast("long")
    own = docs.select(
        doc_id.alias("doc_id"),
        F.col(source_col).cast("string").alias("source"),
        F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long").alias("size"),
        F.when(doc_id.isNotNull(), F.xxhash64(F.lit(seed), doc_id)).otherwise(F.xxhash64(F.lit(seed), text)).alias("key"),
        F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"),
    )
    return own.withColumn("skey", _source_key(F.col("source")))


def _blocks(sizes: DataFrame, n_blocks: int, goals: DataFrame, shards: int, seed: int) -> DataFrame:
    """(skey, block, source_size, target, whole, left, shards): per block the words that the
    partial pass takes of it and the shard of each of its copies."""
    goals = goals.withColumn("whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long"))
    goals = goals.withColumn("part", F.when(F.col("source_size") > 0, F.round("target") - F.col("whole") * F.col("source_size")).otherwise(0).cast("long"))
    goals = goals.select(_source_key(F.col("source")).alias("skey"), "source_size", "target", "whole", "part")
    blocks = sizes.groupBy("skey", F.pmod(F.shiftright("key", 16), F.lit(n_blocks)).alias("block")).agg(F.sum("size").alias("n_words"))
    blocks = blocks.join(goals, "skey")
    ahead = F.coalesce(F.sum("n_words").over(W.partitionBy("skey").orderBy("block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    blocks = materialise(blocks.withColumn("left", F.greatest(F.lit(0).cast("long"), F.least("n_words", F.col("part") - ahead))).drop("n_words", "part"), "blocks")
    copies = blocks.select("skey", "block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("whole") - F.when(F.col("left") > 0, 0).otherwise(1))).alias("copy")).where("copy >= 0")
    rank = F.row_number().over(W.partitionBy("skey").orderBy("copy", "block")) - 1
    copies = copies.select("skey", "block", "copy", rank.cast("long").alias("at"), F.lit(1).alias("late"))
    ends = shard_ends(copies.groupBy(F.col("skey").alias("source")).agg(F.count("*").alias("n_copies")), shards, seed)
    marks = ends.select(F.col("source").alias("skey"), F.lit(None).cast("long").alias("block"), F.lit(None).cast("long").alias("copy"), F.col("end").alias("at"), F.lit(0).alias("late"))
    passed = F.count(F.when(F.col("late") == 0, 1)).over(W.partitionBy("skey").orderBy("at", "late").rowsBetween(W.unboundedPreceding, 0))
    dealt = copies.unionByName(marks).withColumn("shard", passed.cast("int")).where("late = 1")
    shard_of = dealt.groupBy("skey", "block").agg(F.transform(F.array_sort(F.collect_list(F.struct("copy", "shard"))), lambda x: x["shard"]).alias("shards"))
    return materialise(blocks.join(shard_of, ["skey", "block"], "left"), "dealt-blocks")


def _planned(docs: DataFrame, whole_rows: bool, id_col: str, text_col: str, source_col: str, share: float, cap: float, weights: tuple[float, ...], shards: int | None, seed: int) -> tuple[DataFrame, int]:
    """The rows of ``docs`` with doc_id, source, size, source_size, target, taken and pieces,
    and the number of shards; with ``whole_rows`` also the row itself as ``row``."""
    rows = _rows(docs, id_col, text_col, source_col, seed)
    thin = materialise(rows.drop("row"), "sizes")
    n_docs, words = thin.agg(F.count("*"), F.sum("size")).first()
    n_blocks = max(1, -(-n_docs // DOCS_PER_BLOCK))
    if shards is None:
        shards = max(LEAST_SHARDS, 1 << max(0, int((words or 0) * share / SHARD_WORDS)).bit_length())
    blocks = _blocks(thin, n_blocks, targets(thin, share, cap, weights), shards, seed)
    own = (rows if whole_rows else thin).withColumn("block", F.pmod(F.shiftright("key", 16), F.lit(n_blocks)))
    dealt = own.join(blocks, ["skey", "block"])
    before = W.partitionBy("skey", "block").orderBy("key", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    dealt = dealt.withColumn("last", F.greatest(F.lit(0).cast("long"), F.least("size", F.col("left") - F.coalesce(F.sum("size").over(before), F.lit(0)))))
    pieces = F.transform(
        F.sequence(F.lit(0).cast("long"), F.col("whole")),
        lambda copy: F.struct(
            copy.cast("int").alias("copy"),
            F.when(copy < F.col("whole"), F.col("size")).otherwise(F.col("last")).alias("words"),
            F.get("shards", copy.cast("int")).alias("shard"),
            F.xxhash64(F.lit(seed + 1), "key", copy).alias("place"),
        ),
    )
    dealt = dealt.withColumn("pieces", F.filter(pieces, lambda p: p["words"] > 0))
    return dealt.withColumn("taken", F.col("whole") * F.col("size") + F.col("last")), shards


def plan(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    share: float = SHARE,
    cap: float = CAP,
    weights: tuple[float, ...] = WEIGHTS,
    shards: int | None = None,
    seed: int = SEED,
) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, taken, pieces.

    ``pieces`` lists (copy, words, shard, place): the copies of the document that the mix
    holds, how many leading words of each, its shard and its place in the shard's local
    shuffle. Taken words of a source differ from its target by less than one. ``shards`` is
    a power of two; by default the least one of shards of at most ``SHARD_WORDS`` words
    (``LEAST_SHARDS`` at least).

    Defined cases: null text has size 0 and is taken 0 times; null sources are one source,
    ordered last; an empty table gives an empty result; rows that repeat a doc_id and rows
    without one are planned each on its own (without an id the text orders them); equal rows
    are dealt alike in total; reruns agree as only hashes of doc_id, text and seed decide.
    """
    made, _ = _planned(docs, False, id_col, text_col, source_col, share, cap, weights, shards, seed)
    return made.select("doc_id", "source", "size", "source_size", "target", "taken", "pieces")


def mix(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    share: float = SHARE,
    cap: float = CAP,
    weights: tuple[float, ...] = WEIGHTS,
    shards: int | None = None,
    seed: int = SEED,
) -> DataFrame:
    """The mixture itself: the rows of ``docs``, once per copy, with copy, words and shard,
    each shard's rows together in its local shuffle order, one partition a shard.

    A partial copy's text is cut to its leading words. Every row carries its own plan, so
    null and repeated ids get what ``plan`` says. Columns of ``docs`` named copy, words or
    shard are replaced; a null text is in no copy; an empty table gives an empty result.
    """
    made, shards = _planned(docs, True, id_col, text_col, source_col, share, cap, weights, shards, seed)
    out = made.select("row", "size", F.inline("pieces"))
    text = F.col(f"row.`{text_col}`").cast("string")
    cut = F.array_join(F.slice(F.regexp_extract_all(text, F.lit(f"({WORD})"), 1), 1, F.col("words").cast("int")), " ")
    columns = [F.when(F.col("words") < F.col("size"), cut).otherwise(text).alias(c) if c == text_col else F.col(f"row.`{c}`").alias(c) for c in docs.columns if c not in ("copy", "words", "shard")]
    out = out.repartitionById(shards, F.col("shard")).sortWithinPartitions("shard", "place")
    return out.select(*columns, "copy", "words", "shard")
