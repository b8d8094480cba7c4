"""Kernels against enumeration; schedules and generators against stated properties."""

import itertools
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from factor_engine.graph.generate import chain_length, grow_tree
from factor_engine.infer.kernels import InconsistentEvidence, chain_posteriors, kernel_messages, solve_tree
from factor_engine.plans.chooser import GraphStats, choose_plan
from factor_engine.schedule.simulate import POLICIES, simulate, span

TOY = {1: ([1], np.array([1.0, 3])), 2: ([2], np.array([2.0, 1])), 3: ([1, 2, 3], np.array([3.0, 6, 3, 6, 2, 5, 6, 9]).reshape(2, 2, 2))}
CARDS = {1: 2, 2: 2, 3: 2}


def enumerate_graph(cards, factors, evidence):
    names = sorted(cards)
    p = {v: np.zeros(cards[v]) for v in names}
    total = 0.0
    for states in itertools.product(*(range(cards[v]) for v in names)):
        at = dict(zip(names, states, strict=True))
        if any(at[v] != s for v, s in evidence.items()):
            continue
        w = np.prod([t[tuple(at[v] for v in scope)] for scope, t in factors.values()])
        total += w
        for v in names:
            p[v][at[v]] += w
    return total, p


def random_tree(seed):
    rng = random.Random(seed)
    cards, factors = {0: rng.randint(2, 3)}, {}
    for f in range(rng.randint(1, 5)):
        scope = [rng.choice(sorted(cards))]
        for _ in range(rng.randint(0, 2)):
            v = len(cards)
            cards[v] = rng.randint(2, 3)
            scope.append(v)
        rng.shuffle(scope)
        factors[f] = (scope, np.array([rng.randint(0, 9) for _ in range(int(np.prod([cards[v] for v in scope])))], float).reshape([cards[v] for v in scope]))
    evidence = {v: rng.randrange(c) for v, c in cards.items() if rng.random() < 0.2}
    return cards, factors, evidence


def test_worked_example():
    out = solve_tree(CARDS, TOY)
    assert np.isclose(np.exp(out["logz"]), 114)
    for v, want in {1: (27, 87), 2: (60, 54), 3: (39, 75)}.items():
        assert np.allclose(out["p"][v] * 114, want)
    for v, want in {1: (27, 29), 2: (30, 54), 3: (39, 75)}.items():
        m = out["messages"][3, v, "FV"]
        assert np.allclose(m / m.sum(), np.array(want) / sum(want))
    seen = solve_tree(CARDS, TOY, {3: 1})
    assert np.isclose(np.exp(seen["logz"]), 75) and np.allclose(seen["p"][1] * 75, (18, 57)) and np.allclose(seen["p"][2] * 75, (42, 33))
    assert len(out["messages"]) == 2 * 5


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6))
def test_random_trees_match_enumeration(seed):
    cards, factors, evidence = random_tree(seed)
    total, want = enumerate_graph(cards, factors, evidence)
    if total == 0:
        with pytest.raises(InconsistentEvidence):
            solve_tree(cards, factors, evidence)
        return
    out = solve_tree(cards, factors, evidence)
    assert np.isclose(out["logz"], np.log(total))
    for v in cards:
        assert np.allclose(out["p"][v], want[v] / total)
    for f, (scope, _) in factors.items():  # calibration: factor marginals agree with variable marginals
        for k, v in enumerate(scope):
            assert np.allclose(out["table"][f].sum(axis=tuple(a for a in range(len(scope)) if a != k)), out["p"][v])


def test_cycle_is_refused():
    factors = {k: ([k % 4, (k + 1) % 4], np.array([[3.0, 1], [1, 2]])) for k in range(4)}
    with pytest.raises(ValueError, match="cycle"):
        solve_tree({v: 2 for v in range(4)}, factors)


def test_kernel_messages_leave_the_target_out():
    t = TOY[3][1]
    inbox = [np.array([1.0, 3]), np.array([2.0, 1]), np.ones(2)]
    assert np.allclose(kernel_messages(t, inbox, [2])[2], (39, 75))
    assert np.allclose(kernel_messages(t, inbox, [0])[0], (27, 29))


def test_chain_equals_tree():
    rng = np.random.default_rng(2)
    emission, transition = rng.random((6, 2)) + 0.1, np.array([[8.0, 2], [3, 7]])
    factors = {k: ([k - 1, k], transition) for k in range(1, 6)} | {100 + k: ([k], emission[k]) for k in range(6)}
    tree = solve_tree({k: 2 for k in range(6)}, factors)
    _, smooth, total = chain_posteriors(np.ones(2), transition, emission)
    assert np.isclose(total, tree["logz"])
    assert np.allclose(smooth, [tree["p"][k] for k in range(6)])


def balanced_tasks(n, c, d=14, r=2):
    ids, weight, degree, after = [], [], {}, {}
    depth = [0] * n
    for i in range(n):
        depth[i] = depth[(i - 1) // c] + 1 if i else 0
        f = depth[i] % 2 == 0
        if i:
            ids.append(2 * i)
            weight.append(d * r**d if f else d * r * d)
        ids.append(2 * i + 1)
        weight.append(d * d * r**d if f else d * d * r * d)
    after, degree = {t: [] for t in ids}, {t: 0 for t in ids}

    def link(a, b):
        after[a].append(b)
        degree[b] += 1

    for i in range(1, n):
        p = (i - 1) // c
        link(2 * i, 2 * p if p else 1)
        link(2 * p + 1, 2 * i + 1)
    return ids, [float(w) for w in weight], [degree[t] for t in ids], [after[t] for t in ids]


@pytest.mark.parametrize(("c", "workers", "want"), [(2, 40, 36.61), (4, 40, 36.38), (6, 40, 38.17), (4, 10, 9.87)])
def test_simulated_speedups_are_near_the_known_ones(c, workers, want):
    tasks = balanced_tasks(2000, c)
    made = max(x[4] for x in simulate(*tasks, workers))
    assert abs(sum(tasks[1]) / made - want) / want < 0.01


@pytest.mark.parametrize("policy", POLICIES)
def test_schedules_are_sound(policy):
    tasks = balanced_tasks(60, 3, 5, 2)
    rows = simulate(*tasks, 4, policy)
    done = {t: f for t, _, _, _, f in rows}
    begun = {t: s for t, _, _, s, _ in rows}
    assert len(rows) == len(tasks[0])
    for t, after in zip(tasks[0], tasks[3], strict=True):
        assert all(begun[s] >= done[t] for s in after)
    work, longest, _ = span(*tasks)
    assert max(work / 4, longest) <= max(done.values()) + 1e-6 <= work + 1e-5
    for w in range(4):
        own = sorted((s, f) for _, x, _, s, f in rows if x == w)
        assert all(a[1] <= b[0] for a, b in zip(own, own[1:], strict=False))
    assert np.isclose(max(f for *_, f in simulate(*tasks, 1, policy)), work)


def test_work_and_span_of_the_reference_set():
    work, longest, _ = span(*balanced_tasks(2000, 4))
    assert (work, longest) == (3130292704, 13550824)


def test_shapes():
    assert [chain_length(2047, b) for b in (16, 32, 64, 128)] == [126, 62, 30, 14]
    rows = grow_tree(200, 8, 6, 1)
    assert len(rows) == 200 and max(d for *_, d in rows) <= 7


def test_chooser():
    assert choose_plan(GraphStats(1, 10, 4, acyclic=False)).plan == "loopy"
    assert choose_plan(GraphStats(10**6, 100, 16)).plan == "grouped"
    assert choose_plan(GraphStats(1, 10**9, 16, height=1000, mean_children=1.0)).plan == "contract"
    assert choose_plan(GraphStats(1, 10**9, 1 << 20)).plan == "hybrid"
    assert choose_plan(GraphStats(1, 10**9, 16)).plan == "wavefront"
