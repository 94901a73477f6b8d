"""SQL surface: a table function, an aggregate, and temporary views."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import ClusterParams
from ..operators.kernel import Store, members, pair_masks
from .sets import WORD


class MineComoves:
    """Table function over cells (grp, sid, tpos, v) partitioned by grp and ordered by tpos."""

    def __init__(self) -> None:
        self.store, self.grp, self.t, self.column, self.found = None, None, None, {}, []

    def _close(self) -> None:
        if self.t is None:
            return
        for key, family in self.store.step(self.t, [self.column.get(s) for s in range(max(self.column) + 1)]):
            if len(key) >= self.store.p.nc:
                self.found += [(key, m) for m in family]

    def eval(self, row, w: int, delta: int, gamma: int, nr: int, nc: int) -> Iterator[tuple]:
        if self.store is None:
            self.store, self.grp = Store(ClusterParams(w, delta, gamma, nr, nc)), row["grp"]
        if row["tpos"] != self.t:
            self._close()
            self.t, self.column = row["tpos"], {}
        self.column[row["sid"]] = row["v"]
        return iter(())

    def terminate(self) -> Iterator[tuple]:
        self._close()
        for key, m in self.found:
            yield self.grp, ",".join(map(str, key)), ",".join(map(str, members(m))), len(key), m.bit_count()


def register(spark: SparkSession) -> None:
    """``mine_comoves(TABLE(cells) PARTITION BY (grp) ORDER BY (tpos), w, delta, gamma, nr, nc)``."""
    from pyspark.sql.functions import udtf

    spark.udtf.register("mine_comoves", udtf(MineComoves, returnType="grp string, times string, streams string, n_times bigint, n_streams bigint"))


def maximal_groups(p: ClusterParams):
    """Aggregate over (sid, off) of one pair and direction class: maximal sets as masks of
    one word (62 streams at most; more raise an error)."""

    @F.pandas_udf("array<long>")
    def run(sid: pd.Series, off: pd.Series) -> list[int]:
        own = p.with_(constraints=frozenset({"difference"}), gamma=0)
        width = int(sid.max()) + 1
        if width > WORD:
            raise ValueError(f"stream ordinal {width - 1} does not fit a mask of {WORD} bits")
        late: list = [None] * width
        for s, o in zip(sid.tolist(), off.tolist(), strict=True):
            late[s] = int(o)
        return sorted(pair_masks([0] * width, late, own))

    return run


def publish(spark: SparkSession, **tables: DataFrame) -> None:
    """Temporary views readings, cells, pair_groups, patterns, clusters, growth_edges..."""
    for name, df in tables.items():
        df.createOrReplaceTempView(name)
