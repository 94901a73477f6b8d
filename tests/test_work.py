"""Work counters and pruning presets against a plain recount."""

import random
from itertools import combinations

from hypothesis import given, settings
from hypothesis import strategies as st

from comove.config import ClusterParams
from comove.operators import incremental, matrix, measures
from comove.operators.baselines import PRESETS
from comove.operators.kernel import Store, pair_masks
from tests.test_engines import cells_of


def recount(columns, p):
    """Generated and stored keys, visits, dead branches and intersections by plain search: the
    store is a dictionary, edges are read off its keys, paths are walked by recursion."""
    by_t, entries = {}, {}
    n = dict.fromkeys(("pair_groups", "generated", "visited", "dead", "intersections", "pruned_budget", "pruned_later", "stored"), 0)

    def meet(a, b):
        got = {x & y for x in a for y in b if (x & y).bit_count() >= p.least}
        return {x for x in got if not any(x != y and x & y == x for y in got)}

    for t, values in columns:
        for s in [s for s in by_t if s <= t - p.w]:
            del by_t[s]
            entries = {k: f for k, f in entries.items() if k[0] != s}
        pairs = {s: set(pair_masks(c, values, p)) for s, c in by_t.items()}
        n["pair_groups"] += sum(map(len, pairs.values()))
        pairs = {s: f for s, f in pairs.items() if f}
        fresh = {}

        def walk(key, family, pairs=pairs, fresh=fresh, t=t):
            if "edge" in p.pruning:
                earlier = {k[0] for k in entries if k[1] == key[0]}
            else:
                earlier = {s for s in by_t if s < key[0]}
            for s in earlier:
                n["visited"] += 1
                wider = (s, *key)
                if t - s + 1 - len(wider) > p.budget:
                    n["pruned_budget"] += 1
                    continue
                grown = set()
                if pairs.get(s) and entries.get(wider[:-1]) and family:
                    n["intersections"] += len(family) * len(pairs[s]) + len(entries[wider[:-1]])
                    grown = meet(meet(family, pairs[s]), entries[wider[:-1]])
                if grown:
                    n["generated"] += 1
                    fresh[wider] = grown
                    walk(wider, grown)
                else:
                    n["dead"] += 1
                    if "dead_path" not in p.pruning:
                        walk(wider, set())

        for s, family in pairs.items():
            n["generated"] += 1
            if t - s - 1 > p.budget:
                n["pruned_budget"] += 1
                continue
            fresh[s, t] = family
            walk((s, t), family)
        entries |= fresh
        n["stored"] += len(fresh)
        by_t[t] = values
        if "skip_budget" in p.pruning:
            gone = [k for k in entries if len(k) + k[0] + p.w - 1 - t < p.nc]
            n["pruned_later"] += len(gone)
            for k in gone:
                del entries[k]
    return n


@settings(max_examples=25, deadline=None)
@given(st.integers(0, 10**6))
def test_counters_equal_a_plain_recount(seed):
    rng = random.Random(seed)
    m = rng.randint(2, 6)
    columns = [(t, [None if rng.random() < 0.1 else rng.randint(0, 9) for _ in range(m)]) for t in range(8)]
    p = ClusterParams(rng.randint(3, 5), rng.randint(0, 5), rng.randint(0, 2), rng.randint(1, 3), 3)
    for on in PRESETS.values():
        own = Store(p.with_(pruning=on))
        for t, values in columns:
            own.step(t, values)
        want = recount(columns, p.with_(pruning=on))
        assert {k: getattr(own.work, k) for k in want} == want


def test_sweep_equals_single_runs_and_pruning_only_saves(spark):
    rng = random.Random(11)
    groups = {g: [(t, [rng.randint(0, 9) for _ in range(6)]) for t in range(14)] for g in "ab"}
    p = ClusterParams(6, 4, 0, 2, 4)
    runs = [p.with_(pruning=on) for on in PRESETS.values()] + [p.with_(nc=3), p.with_(delta=2), p.with_(w=4)]
    columns = matrix.to_columns(cells_of(spark, groups))
    got = {r["i"]: r for r in incremental.sweep(columns, runs, chunk=incremental.ALL).collect()}
    cut = {r["i"]: r for r in incremental.sweep(columns, runs, chunk=6).collect()}
    for i, own in enumerate(runs):
        keys, clusters = set(), 0
        for g, c in groups.items():
            s = Store(own)
            for t, values in c:
                for k, f in s.step(t, values):
                    good = [m for m in f if m.bit_count() >= own.nr]
                    if len(k) >= own.nc and good:
                        keys.add((g, k))
                        clusters += len(good)
        assert (got[i]["n_keys"], got[i]["n_clusters"]) == (cut[i]["n_keys"], cut[i]["n_clusters"]) == (len(keys), clusters)
    names = list(PRESETS)
    one = {name: got[i] for i, name in enumerate(names)}
    assert len({one[x]["n_clusters"] for x in names}) == 1 and one["all"]["n_clusters"] > 0
    for name in names:
        assert one["all"]["stored"] <= one[name]["stored"] and one["all"]["visited"] <= one[name]["visited"]
    assert one["none"]["visited"] == max(one[x]["visited"] for x in names)


def test_timing_measures(spark):
    cells = cells_of(spark, {"a": [(t, [1, 2, t]) for t in range(6)]})
    assert measures.timed(lambda: cells.groupBy("sid").count(), 2) > 0
    cost = measures.spark_cost(spark, lambda: cells.groupBy("sid").count())
    assert cost["seconds"] > 0 and cost["shuffle_bytes"] > 0 and cost["stages"] >= 1


def test_every_pair_is_counted_once():
    columns = [(t, [t, t + 1]) for t in range(5)]
    own = Store(ClusterParams(5, 9, 0, 2, 2))
    for t, values in columns:
        own.step(t, values)
    assert {k for k in own.entries if len(k) == 2} == set(combinations(range(5), 2))
