"""The model: worked numbers, lemmas as properties, the decision rule."""

import math
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from gridjoin.functions.mapping import GridMapping, best_mapping, clamp_ratio, competitive_bound, decompose_joiners, input_load, is_balanced, least_load, mappings, migration_cost, migration_path, neighbour_mappings, replicated_volume, square_mapping
from gridjoin.operators.controller import ControllerState, amortised_ledger, decision_timeline, must_expand, ratio_points
from gridjoin.operators.grid_join import forwarding_blocks, group_bounds
from gridjoin.operators.migration import rounds_of_migration

POWERS = [2, 4, 16, 64]


def test_worked_numbers():
    assert input_load(1, 64, GridMapping(8, 8)) == 8.125 and replicated_volume(1, 64, GridMapping(8, 8)) == 520
    assert input_load(1, 64, GridMapping(1, 64)) == 2 and replicated_volume(1, 64, GridMapping(1, 64)) == 128
    assert input_load(0.68, 30, GridMapping(1, 32)) == pytest.approx(1.6175) and input_load(1.36, 60, GridMapping(1, 64)) == pytest.approx(2.2975)
    assert best_mapping(1, 64, 64) == GridMapping(1, 64)
    assert migration_cost(80, 80, GridMapping(8, 2), GridMapping(4, 4)) == 20
    assert decompose_joiners(20) == [16, 4] and square_mapping(32) == GridMapping(4, 8)
    assert len(migration_path(GridMapping(8, 8), GridMapping(1, 64))) == 3


@given(st.sampled_from(POWERS), st.integers(1, 10**6), st.integers(1, 10**6))
def test_optimum_is_balanced_within_the_ratio(j, r, s):
    if r <= j * s and s <= j * r:
        assert is_balanced(r, s, best_mapping(r, s, j))


@given(st.sampled_from(POWERS), st.integers(1, 10**5), st.integers(1, 10**5), st.floats(0, 1), st.floats(0, 1))
def test_one_step_suffices_after_growth(j, r, s, a, b):
    if not (r <= j * s and s <= j * r):
        return
    old, r2, s2 = best_mapping(r, s, j), r * (1 + a), s * (1 + b)
    assert input_load(r2, s2, old) <= 1.25 * least_load(r2, s2, j) + 1e-9
    near = best_mapping(*clamp_ratio(r2, s2, j), j, among=neighbour_mappings(old))
    assert input_load(r2, s2, near) <= least_load(r2, s2, j) * (1 + 1e-9) or not (r2 <= j * s2 and s2 <= j * r2)


@given(st.integers(1, 500))
def test_groups_cover_all_joiners(j):
    sizes = decompose_joiners(j)
    assert sum(sizes) == j and len(sizes) == bin(j).count("1")
    bounds = group_bounds(j)
    assert bounds[0][2] == 0 and bounds[-1][3] == (1 << 32) - 1
    assert all(a[3] + 1 == b[2] for a, b in zip(bounds, bounds[1:], strict=False))
    assert len(forwarding_blocks(j)) == j


def replay(sides, j, eps, warmup):
    """Decisions row by row and by lookups, and the largest ratio after the warm-up."""
    state, worst, r, s = ControllerState(j, square_mapping(j), eps, warmup), 0.0, 0, 0
    for t, x in enumerate(sides):
        r, s = r + (x == "R"), s + (x == "S")
        state.step(x == "R", x == "S")
        if t >= warmup:
            worst = max(worst, input_load(r, s, state.mapping) / least_load(*clamp_ratio(r, s, j), j))
    places = {x: [k for k, y in enumerate(sides) if y == x] for x in "RS"}
    counts = []
    a = b = 0
    for x in sides:
        a, b = a + (x == "R"), b + (x == "S")
        counts.append((a, b))
    seq_of = lambda x, k: places[x][k - 1] if k <= len(places[x]) else None
    return state, worst, decision_timeline(seq_of, lambda q: counts[q], len(sides), j, eps, warmup), counts


@settings(max_examples=15, deadline=None)
@given(st.sampled_from([4, 16, 64]), st.sampled_from([1.0, 0.5, 0.25]), st.integers(0, 10**6), st.sampled_from(["mixed", "turns"]))
def test_ratio_stays_below_the_bound(j, eps, seed, kind):
    rng = random.Random(seed)
    if kind == "mixed":
        p = rng.uniform(0.1, 0.9)
        sides = ["R" if rng.random() < p else "S" for _ in range(3000)]
    else:
        sides, n, k, who = ["R", "S"] * 20, {"R": 20, "S": 20}, rng.choice([2, 4]), "R"
        while len(sides) < 3000:
            other = "S" if who == "R" else "R"
            add = k * n[other] - n[who]
            sides += [who] * add
            n[who] += add
            who = other
    state, worst, timeline, counts = replay(sides, j, eps, 40)
    # A count is a whole number of rows: a decision is late by one row at most, which is 1 of at least 40 / sqrt(j) rows of load.
    assert worst <= competitive_bound(eps) * (1 + math.sqrt(j) / 40)
    assert [e.mapping for e in timeline if e.migrated] == [d.mapping for d in state.log if d.migrated]
    assert all(balance >= -1e-9 for _, _, _, balance in amortised_ledger(timeline))
    points = ratio_points(timeline, [(q, *counts[q]) for q in range(100, len(sides), 97)], j)
    assert max(x for q, x in points if clamp_ratio(*counts[q], j) == counts[q]) <= competitive_bound(eps) * (1 + math.sqrt(j) / 40)


def test_policies_and_acks():
    never = ControllerState(16, square_mapping(16), policy="never")
    assert not any(never.step(0, 100).migrated for _ in range(9))
    waiting = ControllerState(16, square_mapping(16), awaiting_acks=True)
    assert waiting.step(1, 1000).blocked
    assert must_expand(100, 100, GridMapping(1, 1), 300) and not must_expand(10, 10, GridMapping(1, 1), 300)


def test_migration_ends_before_the_state_doubles():
    rounds, arrived = rounds_of_migration(1000, 50)
    assert arrived <= 1000 / 2 + 50 and rounds == 10


def test_rejects_bad_shapes():
    with pytest.raises(ValueError):
        GridMapping(3, 4)
    with pytest.raises(ValueError):
        mappings(12)
