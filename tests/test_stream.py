"""The live operator against the batch kernel; late rows, repeats and a restart."""

import datetime as dt
import random
import shutil

from comove.config import ClusterParams
from comove.operators.kernel import Store, members
from comove.sources.tables import EVENTS, stream_events
from comove.streaming import mine

T0 = dt.datetime(2024, 1, 1)
P = ClusterParams(5, 200, 0, 2, 3)


def make_events(seed=1, days=8, users=4):
    rng, out, n = random.Random(seed), [], 0
    for day in range(days):
        for user in range(users):
            for _ in range(2):
                out.append((n, T0 + dt.timedelta(days=day, hours=rng.randint(0, 23)), user, "click", float(day % 3 + user + rng.randint(0, 1)), '{"k": 1}'))
                n += 1
    return out


def batch_result(events, last_day):
    store, out = Store(P), set()
    first = int(T0.replace(tzinfo=dt.timezone.utc).timestamp()) // 86_400
    for day in range(last_day + 1):
        cells = {}
        for _, ts, user, _, value, _ in events:
            if (ts - T0).days == day:
                cells.setdefault(user, []).append(int(value * 100 + 0.5))
        column = [sum(cells[u]) // len(cells[u]) if u in cells else None for u in range(30)]
        for key, family in store.step(first + day, column):
            if len(key) >= P.nc:
                out |= {(key[-1], ",".join(map(str, key)), ",".join(map(str, members(m)))) for m in family}
    return out


def test_stream_equals_batch_with_late_and_repeated_rows_and_restart(spark, tmp_path):
    events = make_events()
    half = [e for e in events if (e[1] - T0).days < 4]
    rest = [e for e in events if (e[1] - T0).days >= 4]
    late = [(10_000, T0 + dt.timedelta(hours=3), 0, "click", 999.0, None)]
    folder, sink, state = (str(tmp_path / x) for x in ("in", "out", "state"))

    def put(rows, name):
        spark.createDataFrame(rows, EVENTS).coalesce(1).write.parquet(str(tmp_path / name))
        for f in (tmp_path / name).glob("*.parquet"):
            (tmp_path / "in").mkdir(exist_ok=True)
            shutil.move(str(f), f"{folder}/{name}.parquet")

    def go():
        mine.run_to_end(mine.mine(mine.readings(stream_events(spark, folder), "1 hour"), P, 86_400, 30), sink, state)

    put(half + half[:5], "a")
    go()
    put(late + rest, "b")
    go()
    got = {(r["window_end"], r["times"], r["streams"]) for r in spark.read.option("recursiveFileLookup", True).parquet(sink).collect()}
    assert got == batch_result(events, 6) and got
