"""Near-duplicate groups by an inverted join of signature coordinates.

Every text gets a set of word shingles and a MinHash signature. Equal sets collapse to
their smallest document. The rest are posted under each (coordinate, value) pair of their
signature, for the first ``POSTED`` of its ``COORDINATES``. A pair of documents can only
reach ``matches`` equal posted coordinates (see ``bounds``) if it shares one of the
``POSTED - matches + 1`` rarest values of either, so values are counted, values that occur once are skipped, and each document keeps
only that prefix of rarest values; a document with too few shared values is skipped as a
whole. Each posting list is merged once, in order: a document joins the first leader that
its full signature matches well, or becomes a leader itself, and visits earlier leaders
that it matches less well (of two linked documents of different leaders, the one of the
later leader visits the earlier). Memory grows with leaders and no list is turned into
pairs.

A leader's family is confirmed on full shingle sets. Against the family's common
shingles (those of more than half of it) a document is its missing and its extra
shingles, and the Jaccard bound on a pair becomes a bound on the sum of one figure of each
less what their deviations share. Hence one star around the least figure settles all pairs
that share no deviation, and only documents that share deviating shingles are compared
further. Confirmed links go to connected components by minimum labels.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textkernel as tk
from .stage import materialise, row_key

SHINGLE, PERCENT = 5, 85
COORDINATES, POSTED, JOIN_LEADER = 64, 32, 48
MISS_POSTING, MISS_VISIT = 6e-7, 0.05  # chances, for a pair just at the threshold, that one bound passes it over
_RNG = np.random.default_rng(20_240_602)
_A = _RNG.integers(1, 1 << 63, COORDINATES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_B = _RNG.integers(0, 1 << 63, COORDINATES, dtype=np.uint64)


def bounds(percent: int) -> tuple[int, int]:
    """(matches, visit): equal posted coordinates that a pair at the threshold has but for
    ``MISS_POSTING``, and equal coordinates with a leader from which a document visits it. A
    document that joined the leader differs from it in ``COORDINATES - JOIN_LEADER`` at most,
    and one linked to that document in ``visit`` fewer but for ``MISS_VISIT`` a posting list."""

    def under(n: int, p: float, m: int) -> float:
        return sum(comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(m))

    p = percent / 100
    matches = max([m for m in range(1, POSTED + 1) if under(POSTED, p, m) <= MISS_POSTING], default=1)
    visit = max([v for v in range(1, JOIN_LEADER + 1) if under(COORDINATES, p, COORDINATES - JOIN_LEADER + v) <= MISS_VISIT], default=1)
    return matches, visit


def _shingles(part: tk.Slice, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingle hashes of a slice grouped by row, their rows, and the groups' starts
    (one more at the end)."""
    n_words = part.n_words
    rows = part.hi - part.lo
    sums = tk.gram_sums(part.hash)
    long = np.flatnonzero(n_words >= k)
    many = n_words[long] - k + 1
    row = np.repeat(long, many)
    at = part.first[row] + np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)
    short = np.flatnonzero((n_words > 0) & (n_words < k))
    h = np.concatenate([sums.of(at, at + k), sums.of(part.first[short], part.first[short + 1])])
    row = np.concatenate([row, short])
    order = np.argsort((row.astype(tk.U64) << tk.U64(42)) | (h >> tk.U64(22)))
    h, row = h[order], row[order]
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    h, row = h[fresh], row[fresh]
    return h, row, np.searchsorted(row, np.arange(rows + 1))


def _sign(k: int):
    """Per document: number of shingles, digest of the set, signature (null for no words)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch.column(1), lower=True, max_bytes=1 << 20):
                h, row, start = _shingles(part, k)
                rows = part.hi - part.lo
                size = np.diff(start)
                full = np.flatnonzero(size)
                d1, d2 = np.zeros(rows, np.int64), np.zeros(rows, np.int64)
                signature = np.zeros((len(full), COORDINATES), np.uint32)
                if len(full):
                    d1[full] = tk.signed(np.add.reduceat(tk.mix(h + tk.U64(1)), start[full]))
                    d2[full] = tk.signed(np.add.reduceat(tk.mix(h ^ tk.U64(0x6A09E667F3BCC909)), start[full]))
                    for i in range(COORDINATES):
                        signature[:, i] = np.minimum.reduceat(h * _A[i] + _B[i], start[full]) >> tk.U64(32)
                packed: list[bytes | None] = [None] * rows
                for i, r in enumerate(full.tolist()):
                    packed[r] = signature[i].tobytes()
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(part.lo, rows), batch.column(2).slice(part.lo, rows), pa.array(size.astype(np.int64)), pa.array(d1), pa.array(d2), pa.array(packed, pa.binary())],
                    names=["doc_id", "row", "n_shingles", "d1", "d2", "signature"],
                )

    return run


def _post(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One posting per coordinate: a hash of (coordinate, value)."""
    salt = tk.mix(np.arange(1, POSTED + 1, dtype=np.uint64)) << np.uint64(32)
    for batch in batches:
        for at in range(0, batch.num_rows, 4096):
            part = batch.slice(at, 4096)
            n = part.num_rows
            values = np.frombuffer(b"".join(part.column(1).to_pylist()), np.uint32).reshape(n, COORDINATES)[:, :POSTED].astype(np.uint64)
            keys = tk.mix(values ^ salt[None, :])
            yield pa.RecordBatch.from_arrays([pa.array(tk.signed(keys.ravel())), pa.array(np.repeat(part.column(0).to_numpy(), POSTED))], names=["key", "doc_id"])


class _Leaders:
    """Leaders of one posting list, met in order."""

    def __init__(self, visit: int) -> None:
        self.visit = visit
        self.ids: list[int] = []
        self.signatures = np.zeros((8, COORDINATES), np.uint32)

    def meet(self, doc: int, signature: np.ndarray) -> list[int]:
        n = len(self.ids)
        match = (self.signatures[:n] == signature).sum(1)
        good = np.flatnonzero(match >= JOIN_LEADER)
        own = int(good[0]) if len(good) else n
        if own == n:
            if n == len(self.signatures):
                self.signatures = np.concatenate([self.signatures, np.zeros_like(self.signatures)])
            self.signatures[n] = signature
            self.ids.append(doc)
        return [self.ids[i] for i in np.flatnonzero(match[:own] >= self.visit)] + [self.ids[own]]


def _merge(visit: int):
    """(doc_id, leaders) of postings; rows come sorted by key and doc_id. At most one row a
    posting, with the leaders that this task has not yet named for the document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, leaders, seen = None, _Leaders(visit), set()
        for batch in batches:
            docs, lists = [], []
            signatures = np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint32).reshape(batch.num_rows, COORDINATES)
            for i, (k, doc) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                if k != key:
                    key, leaders = k, _Leaders(visit)
                fresh = [x for x in leaders.meet(doc, signatures[i]) if (x, doc) not in seen]
                if fresh:
                    seen.update((x, doc) for x in fresh)
                    docs.append(doc)
                    lists.append(fresh)
            if len(seen) > 1 << 18:  # only spares repeats, which the documents' lists drop later
                seen.clear()
            yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(lists, pa.list_(pa.int64()))], names=["doc_id", "leaders"])

    return run


def _ship(k: int):
    """(leader, doc_id, set) for each family that a document belongs to."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, families = batch.column(0).to_pylist(), batch.column(2).to_pylist()
            for part in tk.slices(batch.column(1), lower=True, max_bytes=1 << 20):
                h, _, start = _shingles(part, k)
                leader, doc, packed = [], [], []
                for r in range(part.hi - part.lo):
                    own = np.sort(h[start[r] : start[r + 1]]).tobytes()
                    for f in families[part.lo + r]:
                        leader.append(f)
                        doc.append(ids[part.lo + r])
                        packed.append(own)
                yield pa.RecordBatch.from_arrays([pa.array(leader, pa.int64()), pa.array(doc, pa.int64()), pa.array(packed, pa.binary())], names=["leader", "doc_id", "shingles"])

    return run


class _Sets:
    """Union-find over the members of one family."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def find(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def union(self, x: int, y: int) -> None:
        a, b = self.find(x), self.find(y)
        self.up[max(a, b)] = min(a, b)


def family_links(sets: list[np.ndarray], percent: int = PERCENT) -> list[tuple[int, int]]:
    """A spanning forest of the pairs with 100 * intersection >= percent * union.

    Over the shingles of more than half of the members (``common``), member x misses m_x
    and has e_x others. A pair that shares s deviations has an intersection of
    |common| - m_x - m_y + s and a union of |common| + e_x + e_y - s, so it is linked if
    f_x + f_y - (100 + percent) * s <= (100 - percent) * |common| with
    f = 100 * missing + percent * extra.
    """
    n = len(sets)
    forest = _Sets(n)
    if n == 2:
        both = len(np.intersect1d(sets[0], sets[1], assume_unique=True))
        return [(0, 1)] if 100 * both >= percent * (len(sets[0]) + len(sets[1]) - both) else []
    sizes = np.array([len(s) for s in sets])
    owner = np.repeat(np.arange(n), sizes)
    values, index = np.unique(np.concatenate(sets), return_inverse=True)
    often = np.bincount(index)
    common = often * 2 > n
    n_common = int(common.sum())
    in_common = common[index]
    present = np.bincount(owner[in_common], minlength=n)
    missing, extra = n_common - present, sizes - present
    f = 100 * missing + percent * extra
    room = (100 - percent) * n_common
    heart = int(np.argmin(f))
    for y in np.flatnonzero(f + f[heart] <= room).tolist():
        if y != heart:
            forest.union(heart, y)
    # shared deviations: extra shingles of two members or more, and missing common ones
    extras = ~in_common & (often[index] > 1)
    place = np.cumsum(common) - 1
    dev_doc, dev_key = [owner[extras]], [index[extras]]
    for lo in range(0, n, 2048):
        hi = min(n, lo + 2048)
        grid = np.ones((hi - lo, n_common), bool)
        own = in_common & (owner >= lo) & (owner < hi)
        grid[owner[own] - lo, place[index[own]]] = False
        d, c = np.nonzero(grid)
        dev_doc.append(d + lo)
        dev_key.append(c + len(values))
    doc, key = np.concatenate(dev_doc), np.concatenate(dev_key)
    order = np.argsort(key, kind="stable")
    list_doc, list_key = doc[order], key[order]
    by_doc = np.argsort(doc, kind="stable")
    doc_start = np.searchsorted(doc[by_doc], np.arange(n + 1))
    least, step = int(f.min()), 100 + percent
    begin_of, end_of = np.searchsorted(list_key, key, "left"), np.searchsorted(list_key, key, "right")
    for x in np.argsort(f, kind="stable").tolist():
        mine = by_doc[doc_start[x] : doc_start[x + 1]]
        if f[x] + least - step * len(mine) > room:  # not even all of its deviations shared would do
            continue
        lists = [list_doc[a:b] for a, b in zip(begin_of[mine].tolist(), end_of[mine].tolist(), strict=True) if b - a > 1]
        if not lists:
            continue
        together = np.concatenate(lists)
        if len(together) > n:
            tally = np.bincount(together, minlength=n)
            met = np.flatnonzero(tally)
            shared = tally[met]
        else:
            met, shared = np.unique(together, return_counts=True)
        for y in met[f[x] + f[met] - step * shared <= room].tolist():
            if y != x:
                forest.union(x, y)
    return [(i, forest.find(i)) for i in range(n) if forest.find(i) != i]


def _confirm(percent: int):
    """(a, b) links, a > b; rows come sorted by leader."""

    def links(docs: list[int], sets: list[np.ndarray]) -> list[tuple[int, int]]:
        order = sorted(range(len(docs)), key=docs.__getitem__)
        docs, sets = [docs[i] for i in order], [sets[i] for i in order]
        return [(docs[a], docs[b]) for a, b in family_links(sets, percent)] if len(docs) > 1 else []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        leader, docs, sets = None, [], []
        for batch in batches:
            out: list[tuple[int, int]] = []
            for f, d, s in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                if f != leader:
                    out += links(docs, sets)
                    leader, docs, sets = f, [], []
                docs.append(d)
                sets.append(np.frombuffer(s, np.uint64))
            yield _links_batch(out)
        yield _links_batch(links(docs, sets))

    return run


def _links_batch(out: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([a for a, _ in out], pa.int64()), pa.array([b for _, b in out], pa.int64())], names=["a", "b"])


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, label): the least node of each connected component, by repeated minimum over
    neighbours and labels of labels; every round is written to the shared folder."""
    edges = materialise(links.select("a", "b").union(links.select("b", "a")).distinct(), "edges")
    labels = materialise(edges.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.col("a")).alias("label")), "labels")
    for _ in range(rounds):
        near = edges.join(labels, edges["b"] == labels["node"]).groupBy("a").agg(F.min("label").alias("near"))
        step = labels.join(near, labels["node"] == near["a"]).select("node", "label", F.least("label", "near").alias("low"))
        jump = labels.select(F.col("node").alias("low"), F.col("label").alias("lower"))
        moved = materialise(step.join(jump, "low").select("node", F.least("low", "lower").alias("now"), "label"), "labels")
        labels = moved.select("node", F.col("now").alias("label"))
        if moved.where("now < label").isEmpty():
            return labels
    raise RuntimeError("labels did not settle")


def _groups(docs: DataFrame, id_col: str, text_col: str, k: int, percent: int) -> DataFrame:
    """(doc_id, row, n_shingles, node, component_id) of every row: its key of id and text,
    the node of its group, and the least id there. Texts of equal sets are one class, and a
    class is known by its least id, or by a hash where it has none or another class has the
    same (documents without an id, or different texts under one)."""
    matches, visit = bounds(percent)
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), row_key(F.col(id_col), F.col(text_col)).alias("row"), F.col(text_col).cast("string").alias("text"))
    signed = texts.select("doc_id", "text", "row").mapInArrow(_sign(k), "doc_id long, row long, n_shingles long, d1 long, d2 long, signature binary")
    signed = materialise(signed, "signatures")
    full = signed.where("n_shingles > 0")
    keys = ["d1", "d2", "n_shingles"]
    classes = full.groupBy(*keys).agg(F.min("doc_id").alias("least"), F.min("row").alias("least_row"))
    place = F.row_number().over(W.partitionBy("least").orderBy(*keys))
    odd = F.col("least").isNull() | (place > 1)
    classes = materialise(classes.withColumn("class_id", F.when(odd, F.xxhash64(*keys)).otherwise(F.col("least"))), "classes")
    heads = full.join(classes.select(*keys, "class_id", "least_row"), keys).where("row = least_row").select("class_id", "row", "signature")
    heads = heads.dropDuplicates(["class_id"]).select(F.col("class_id").alias("doc_id"), "row", "signature")
    heads = materialise(heads, "heads")
    posted = heads.select("doc_id", "signature").mapInArrow(_post, "key long, doc_id long")
    met = posted.groupBy("key").count().where("count > 1")
    shared = posted.join(met, "key").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("count", "key"))).alias("keys"))
    spare = F.size("keys") - (matches - 1)  # values that occur once fill the front of the prefix
    prefix = shared.where(spare > 0).select("doc_id", F.explode(F.slice("keys", 1, spare)).alias("x")).select("doc_id", "x.key")
    lists = prefix.join(heads.drop("row"), "doc_id").select("key", "doc_id", "signature").repartition("key").sortWithinPartitions("key", "doc_id")
    families = lists.mapInArrow(_merge(visit), "doc_id long, leaders array<long>")
    families = families.groupBy("doc_id").agg(F.array_distinct(F.flatten(F.collect_list("leaders"))).alias("leaders"))
    families = materialise(families.join(heads.select("doc_id", "row"), "doc_id"), "families")
    sets = texts.select("row", "text").hint("merge").join(families, "row").select("doc_id", "text", "leaders").mapInArrow(_ship(k), "leader long, doc_id long, shingles binary")
    links = sets.repartition("leader").sortWithinPartitions("leader", "doc_id").mapInArrow(_confirm(percent), "a long, b long")
    labels = components(links.where("a <> b"))
    known = classes.join(labels, classes["class_id"] == labels["node"]).select(*keys, "label", "least")
    lowest = known.groupBy("label").agg(F.min("least").alias("component"))
    out = signed.select("doc_id", "row", *keys).join(classes.select(*keys, "class_id", "least"), keys, "left")
    out = out.join(known.select(*keys, "label"), keys, "left").join(lowest, "label", "left")
    node = F.coalesce("label", "class_id", "row")
    component = F.when(F.col("label").isNotNull(), F.col("component")).otherwise(F.coalesce("least", "doc_id"))
    return out.select("doc_id", "row", "n_shingles", node.alias("node"), component.alias("component_id"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept.

    Defined cases: null, empty and blank texts have no shingles, link with nothing and are
    their own components; a text of fewer than ``k`` words is one shingle; rows that repeat
    a doc_id give one row each, grouped by their own texts; rows without a doc_id take part,
    and their component_id is the least id of the group, null if it has none; an empty table
    gives an empty result; other columns are ignored, whatever their names.
    """
    out = _groups(docs, id_col, text_col, k, percent)
    return out.select("doc_id", "n_shingles", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = PERCENT) -> DataFrame:
    """One row of each group of near duplicates, with all its columns: the one of least id
    (rows without an id come last; of equal ids a hash of the text decides, and of rows with
    equal id and text the order of their other columns).

    Texts without words are their own groups, so each different id keeps its row; an empty
    table gives an empty result.
    """
    groups = _groups(docs, id_col, text_col, SHINGLE, percent)
    first = groups.groupBy(F.when(F.col("n_shingles") > 0, F.col("node")).alias("node"), F.when(F.col("n_shingles") == 0, F.col("row")).alias("lone"))
    kept = first.agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "row"))["row"].alias("__row"))
    key = row_key(F.col(id_col), F.col(text_col))
    own = docs.withColumn("__row", key).join(kept, "__row", "left_semi")
    others = [F.col(f.name) for f in docs.schema.fields if f.name != text_col and not isinstance(f.dataType, (T.MapType, T.VariantType))]
    place = F.row_number().over(W.partitionBy("__row").orderBy(*others))
    return own.withColumn("__place", place).where("__place = 1").select(*(F.col(f"`{c}`") for c in docs.columns))
