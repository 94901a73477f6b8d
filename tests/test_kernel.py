"""The incremental kernel against the worked example and exhaustive search."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from comove.config import ClusterParams
from comove.operators.baselines import PRESETS, exhaustive
from comove.operators.kernel import Store, members, pair_masks

F1 = [[16, 8, 17, 23, 6, 8, 16], [6, 12, 14, 4, 11, 19, 25], [9, 2, 12, 15, 21, 28, 32], [16, 10, 17, 21, 31, 39, 43], [9, 19, 11, 13, 19, 27, 32]]
COLUMNS = [(t + 1, [row[t] for row in F1]) for t in range(7)]
P = ClusterParams(6, 4, 2, 3, 4)


def digits(store):
    return {"".join(f"t{t}" for t in k): {"".join(str(s + 1) for s in members(m)) for m in f} for k, f in store.entries.items()}


def run(columns, p):
    store, found = Store(p), set()
    for t, values in columns:
        found |= {(k, m) for k, f in store.step(t, values) if len(k) >= p.nc for m in f if m.bit_count() >= p.nr}
    return found


def test_worked_example_store_after_each_column():
    store, seen = Store(P), {}
    for t, values in COLUMNS:
        store.step(t, values)
        seen[t] = digits(store), set(store.growth_graph())
    assert seen[2][0] == {"t1t2": {"134"}}
    assert seen[3][0] == {"t1t2": {"134"}, "t1t2t3": {"134"}, "t1t3": {"1345"}, "t2t3": {"134"}}
    assert seen[5][0]["t4t5"] == {"2345"} and "t1t4" not in seen[5][0]
    assert seen[5][1] == {(2, 1), (3, 1), (3, 2), (4, 2), (4, 3), (5, 4)}
    assert seen[6][0] == {"t1t2t3t4": {"134"}, "t2t3t4": {"134"}, "t3t4": {"134", "345"}, "t4t5": {"2345"}, "t4t5t6": {"235", "245"}, "t4t6": {"235", "245"}, "t5t6": {"2345"}}
    assert seen[6][1] == {(2, 1), (3, 2), (4, 3), (5, 4), (6, 4), (6, 5)}
    assert seen[7][0]["t4t5t6t7"] == {"235", "245"} and seen[7][0]["t5t7"] == {"12345"}
    assert seen[7][1] == {(5, 4), (6, 4), (6, 5), (7, 4), (7, 5), (7, 6)}
    assert all(not k.startswith("t1") for k in seen[7][0])


def test_flattened_basis_changes_the_first_window_only():
    p = P.with_(direction_basis="flattened")
    assert {k for k, _ in run(COLUMNS[:6], p)} == set()
    assert {(k, tuple(s + 1 for s in members(m))) for k, m in run(COLUMNS[1:], p)} == {((4, 5, 6, 7), (2, 3, 5)), ((4, 5, 6, 7), (2, 4, 5))}


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from(["raw", "flattened"]))
def test_pruned_unpruned_and_exhaustive_agree(seed, basis):
    rng = random.Random(seed)
    m, n = rng.randint(2, 6), rng.randint(4, 8)
    columns = [(t, [None if rng.random() < 0.05 else rng.randint(0, 12) for _ in range(m)]) for t in range(n)]
    p = ClusterParams(rng.randint(3, 6), rng.randint(0, 6), rng.randint(0, 3), rng.randint(1, 3), 3, basis)
    truth = exhaustive(columns, p)
    for preset in PRESETS.values():
        got = run(columns, p.with_(pruning=preset))
        top = {(k, s) for k, s in got if not any(k == o and s != r and s & r == s for o, r in got)}
        assert top == truth


def test_bounds():
    p = ClusterParams(2, 3, 2, 1, 2)
    assert pair_masks([0, 0], [2, 5], p.with_(direction_basis="flattened")) == [1, 2]  # 2 is flattened to 0
    assert pair_masks([0, 0], [4, 7], p) == [3]  # a difference of delta is allowed
    assert sorted(pair_masks([0, 0], [4, 8], p)) == [1, 2]
    assert pair_masks([0, 0, 0], [5, 5, 5], p) == [7]
    with pytest.raises(ValueError):
        ClusterParams(3, 1, 1, 1, 4)


@pytest.mark.parametrize("m", [62, 63, 200])
def test_many_streams(m):
    columns = [(t, [t * 5 + (i % 2) for i in range(m)]) for t in range(4)]
    got = run(columns, ClusterParams(4, 1, 0, m, 4))
    assert got == {((0, 1, 2, 3), (1 << m) - 1)}


def test_shift_and_permutation_change_nothing():
    base = run(COLUMNS, P)
    assert run([(t, [v + 7 * i for i, v in enumerate(c)]) for t, c in COLUMNS], P) == base
    turned = run([(t, c[::-1]) for t, c in COLUMNS], P)
    assert {(k, tuple(sorted(4 - s for s in members(m)))) for k, m in turned} == {(k, tuple(members(m))) for k, m in base}
