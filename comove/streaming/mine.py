"""Live maintenance: a stateful operator keeps one store per group.

Readings of a bucket add up until the watermark passes its end; then the column is final
and goes through expire, admit and prune like any other. Buckets without readings close as
missing columns. State and offsets live in the query's checkpoint, so a restart goes on
where it stopped; other parameters than the stored ones are refused.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..config import ClusterParams
from ..operators.kernel import Store, members

OUTPUT = "grp string, window_end long, times string, streams string, n_times long, n_streams long"


def readings(events: DataFrame, lateness: str, streams: int = 30, unit: int = 100) -> DataFrame:
    """(grp, sid, ts, x) of events, repeated event_ids within the watermark dropped."""
    own = events.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])
    return own.where(F.col("value").isNotNull()).select(F.col("event_type").alias("grp"), (F.col("user_id") % streams).cast("int").alias("sid"), "ts", F.floor(F.col("value") * unit + 0.5).cast("long").alias("x"))


def write_closing(events: DataFrame, folder: str, days: int = 2) -> None:
    """Two rows of a kind of their own in files of their own, ``days`` and ``days + 1`` after
    the last event: once they are read the watermark has passed every bucket before them."""
    last = events.agg(F.max("ts").alias("ts"))
    for i in (0, 1):
        row = last.select(F.lit(-1 - i).cast("long").alias("event_id"), (F.col("ts") + F.make_dt_interval(F.lit(days + i))).alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("closing").alias("event_type"), F.lit(0.0).alias("value"), F.lit(None).cast("string").alias("props"))
        row.coalesce(1).write.mode("append").parquet(folder)


def mine(rows: DataFrame, p: ClusterParams, bucket_seconds: int, streams: int | None = None) -> DataFrame:
    """New significant clusters (``OUTPUT``, append mode) as columns close; window_end is the
    closing bucket's number. The last buckets stay open until something later is read (see
    ``write_closing``). ``streams`` is how many there are at most, any number by default; a
    stream beyond raises an error."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        kept = pickle.loads(state.get[0]) if state.exists else {"p": p, "store": Store(p), "open": {}, "next": None}
        if kept["p"] != p:
            raise ValueError("the checkpoint was made with other parameters")
        for part in parts:
            buckets = part["ts"].to_numpy().astype("datetime64[s]").astype("int64") // bucket_seconds
            for b, sid, x in zip(buckets.tolist(), part["sid"].tolist(), part["x"].tolist(), strict=True):
                if kept["next"] is not None and b < kept["next"]:
                    continue  # a closed column is final
                if streams is not None and sid >= streams:
                    raise ValueError(f"stream {sid} of {streams}")
                cell = kept["open"].setdefault(b, {}).setdefault(sid, [0, 0])
                cell[0] += x
                cell[1] += 1
        mark = state.getCurrentWatermarkMs() // 1000
        out = []
        while kept["open"]:
            first = min(kept["open"])
            at = first if kept["next"] is None else kept["next"]
            if (at + 1) * bucket_seconds > mark:
                break
            cells = kept["open"].pop(at, {})
            column = [_mean(cells[s]) if s in cells else None for s in range(max(cells, default=-1) + 1)]
            for tkey, family in kept["store"].step(at, column):
                if len(tkey) >= p.nc:
                    out += [(key[0], at, ",".join(map(str, tkey)), ",".join(map(str, members(m))), len(tkey), m.bit_count()) for m in family if m.bit_count() >= p.nr]
            kept["next"] = at + 1
        state.update((pickle.dumps(kept),))
        if kept["open"]:
            due = (max(min(kept["open"]), kept["next"] or 0) + 1) * bucket_seconds * 1000
            state.setTimeoutTimestamp(max(due, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["grp", "window_end", "times", "streams", "n_times", "n_streams"])

    return rows.groupBy("grp").applyInPandasWithState(step, OUTPUT, "kept binary", "append", GroupStateTimeout.EventTimeTimeout)


def _mean(cell: list[int]) -> int:
    """Sum over count, rounded towards zero as in the batch."""
    total, n = cell
    return total // n if total >= 0 else -(-total // n)


def run_to_end(clusters: DataFrame, sink: str, checkpoint: str) -> None:
    """Process all files that are there, each batch to its own folder, then stop."""
    from ..sources.tables import idempotent_sink

    query = clusters.writeStream.outputMode("append").foreachBatch(idempotent_sink(sink)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
