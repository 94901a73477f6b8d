"""Baselines: what the incremental method is compared with."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..config import ClusterParams
from . import growth, windows
from .joins import join
from .kernel import pair_masks

#: Pruning criteria left on; 'size_only' keeps the one that the cluster definition implies.
PRESETS = {
    "all": frozenset({"size", "dead_path", "skip_budget", "edge"}),
    "none": frozenset(),
    "size_only": frozenset({"size"}),
    "no_size": frozenset({"dead_path", "skip_budget", "edge"}),
    "no_dead_path": frozenset({"size", "skip_budget", "edge"}),
    "no_skip_budget": frozenset({"size", "dead_path", "edge"}),
    "no_edge": frozenset({"size", "dead_path", "skip_budget"}),
}


def unpruned(cells: DataFrame, p: ClusterParams, preset: str = "none") -> DataFrame:
    """Significant patterns by the same growth with pruning criteria off."""
    return windows.significant(growth.mine(cells, p.with_(pruning=PRESETS[preset])), p)


def in_windows(cells: DataFrame, p: ClusterParams, step: int = 1) -> DataFrame:
    """Each cell once for every full window that holds it, as window_end: at most ``w`` rows
    a cell, without a join of cells and windows."""
    span = cells.groupBy("grp").agg(F.min("tpos").alias("a"), F.max("tpos").alias("z"))
    own = join(cells, span, ["grp"])
    low, high = F.greatest("tpos", F.col("a") + p.w - 1), F.least(F.col("tpos") + p.w - 1, F.col("z"))
    low = low + F.pmod(F.col("a") + p.w - 1 - low, F.lit(step))
    return own.where(low <= high).withColumn("window_end", F.explode(F.sequence(low, high, F.lit(step)))).drop("a", "z")


def recluster(cells: DataFrame, p: ClusterParams, step: int = 1) -> DataFrame:
    """Each window mined on its own, nothing shared: patterns with window_end."""
    apart = in_windows(cells, p, step).select(F.to_json(F.struct("grp", "window_end")).alias("grp"), "sid", "tpos", "v")
    found = windows.significant(growth.mine(apart, p), p)
    name = F.from_json("grp", "grp string, window_end int")
    return found.withColumn("__name", name).withColumn("window_end", F.col("__name.window_end")).withColumn("grp", F.col("__name.grp")).drop("__name")


def static_window(cells: DataFrame, end: int, p: ClusterParams) -> DataFrame:
    """One window only."""
    return windows.significant(growth.mine(cells.where(F.col("tpos").between(end - p.w + 1, end)), p), p)


def difference_only(cells: DataFrame, p: ClusterParams) -> DataFrame:
    """The bounded-difference model without the direction constraint."""
    own = p.with_(constraints=frozenset({"difference"}))
    return windows.significant(growth.mine(cells, own), own)


def direction_only(cells: DataFrame, p: ClusterParams) -> DataFrame:
    """The order-preserving model: the direction constraint alone."""
    own = p.with_(constraints=frozenset({"direction"}))
    return windows.significant(growth.mine(cells, own), own)


def full_window(cells: DataFrame, p: ClusterParams) -> DataFrame:
    """Similarity over whole windows only: every position must be in the cluster."""
    own = p.with_(nc=p.w)
    return windows.significant(growth.mine(cells, own), own)


def implied_models(clusters: DataFrame, checked: DataFrame) -> DataFrame:
    """Whether each cluster is one of either single-constraint model (``checked`` from
    ``check.check_clusters``)."""
    keys = ["grp", "times", "streams"]
    return clusters.join(checked, keys).select(*keys, (F.col("n_bad_difference") == 0).alias("is_difference"), (F.col("n_bad_direction") == 0).alias("is_direction"))


def window_vectors(cells: DataFrame, p: ClusterParams, step: int = 1, centred: bool = False) -> DataFrame:
    """(grp, window_end, sid, features): the readings of streams complete in a window, as
    differences to the window's first reading if ``centred``."""
    rows = in_windows(cells, p, step).groupBy("grp", "window_end", "sid").agg(F.array_sort(F.collect_list(F.struct("tpos", "v"))).alias("x")).where(F.size("x") == p.w)
    base = F.col("x")[0]["v"] if centred else F.lit(0)
    return rows.select("grp", "window_end", "sid", F.transform("x", lambda e: (e["v"] - base).cast("double")).alias("features"))


def kmeans_window(cells: DataFrame, p: ClusterParams, end: int, clusters: int, seed: int = 7, centred: bool = False) -> DataFrame:
    """Distance-based clustering over all positions of the window that ends at ``end``, into
    no more clusters than there are distinct vectors."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = window_vectors(cells.where(F.col("tpos") <= end), p, 1, centred).where(F.col("window_end") == end)
    clusters = min(clusters, rows.select("features").distinct().count())
    if clusters < 2:
        return rows.select("grp", "window_end", "sid", F.lit(0).alias("label"))
    rows = rows.select("grp", "window_end", "sid", array_to_vector("features").alias("features"))
    model = KMeans(k=clusters, seed=seed, maxIter=20).fit(rows)
    return model.transform(rows).select("grp", "window_end", "sid", F.col("prediction").cast("int").alias("label"))


def kmeans_windows(cells: DataFrame, p: ClusterParams, clusters: int, rounds: int = 10, centred: bool = False) -> DataFrame:
    """The same for every full window of every group, in one job: (grp, window_end, sid,
    label). Seeds are the streams of the first ordinals; a window is one task's work."""
    import numpy as np
    import pandas as pd

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("sid")
        x = np.stack(rows["features"].to_list())
        centres = np.unique(x, axis=0)[:clusters] if len(np.unique(x, axis=0)) <= clusters else x[:clusters].copy()
        label = np.zeros(len(x), int)
        for _ in range(rounds):
            label = ((x[:, None, :] - centres[None]) ** 2).sum(2).argmin(1)
            centres = np.stack([x[label == c].mean(0) if (label == c).any() else centres[c] for c in range(len(centres))])
        return pd.DataFrame({"grp": key[0], "window_end": key[1], "sid": rows["sid"], "label": label})

    return window_vectors(cells, p, 1, centred).groupBy("grp", "window_end").applyInPandas(run, "grp string, window_end int, sid int, label int")


def exhaustive(columns: list[tuple[int, list]], p: ClusterParams) -> set[tuple[tuple[int, ...], int]]:
    """All maximal (time key, mask) of at least nc positions and nr streams that span less
    than w, by trying every key and every stream set. For small inputs."""
    out = set()
    by_t = dict(columns)
    m = len(next(iter(by_t.values()))) if by_t else 0
    allowed = {(a, b): pair_masks(by_t[a], by_t[b], p.with_(nr=1)) for a, b in combinations(sorted(by_t), 2)}
    for k in range(p.nc, p.w + 1):
        for key in combinations(sorted(by_t), k):
            if key[-1] - key[0] >= p.w:
                continue
            good = [s for s in range(1, 1 << m) if s.bit_count() >= p.nr and all(any(s & g == s for g in allowed[pair]) for pair in combinations(key, 2))]
            out |= {(key, s) for s in good if not any(s != o and s & o == s for o in good)}
    return out


def moving_correlation(cells: DataFrame, p: ClusterParams, step: int = 1) -> DataFrame:
    """(grp, window_end, s1, s2, n, r): correlation of each pair of streams over all positions
    of a window that both have, what a grouping by whole-window similarity looks at. From
    integer sums, so the order of rows does not matter; null where a stream is constant."""
    own = in_windows(cells, p, step)
    first = own.select("grp", "window_end", "tpos", F.col("sid").alias("s1"), F.col("v").cast("decimal(19,0)").alias("x"))
    second = own.select("grp", "window_end", "tpos", F.col("sid").alias("s2"), F.col("v").cast("decimal(19,0)").alias("y"))
    both = join(first, second, ["grp", "window_end", "tpos"]).where("s1 < s2")
    sums = both.groupBy("grp", "window_end", "s1", "s2").agg(F.count("*").alias("n"), *(F.sum(e).cast("double").alias(c) for c, e in {"sx": F.col("x"), "sy": F.col("y"), "sxx": F.col("x") * F.col("x"), "syy": F.col("y") * F.col("y"), "sxy": F.col("x") * F.col("y")}.items()))
    n, vx, vy = F.col("n"), F.col("n") * F.col("sxx") - F.col("sx") * F.col("sx"), F.col("n") * F.col("syy") - F.col("sy") * F.col("sy")
    r = (n * F.col("sxy") - F.col("sx") * F.col("sy")) / F.sqrt(vx * vy)
    return sums.select("grp", "window_end", "s1", "s2", "n", F.when((vx > 0) & (vy > 0), F.round(r, 6)).alias("r"))
