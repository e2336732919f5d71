import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from trimatch.operators import kernel as K
from trimatch.operators.kernel import Spec
from trimatch.sources.synth import synth_map, violations


def chain():
    """d(1,2)=10, d(2,3)=3, d(3,4)=2 as places 0 to 3."""
    lb, ub = K.seed_dense(4, np.array([1, 2, 3]), np.array([0, 1, 2]), np.array([10.0, 3, 2]))
    K.close_dense(lb, ub)
    return lb, ub


def test_worked_example():
    lb, ub = chain()
    assert (lb[0, 2], ub[0, 2]) == (7, 13) and (lb[1, 3], ub[1, 3]) == (1, 5) and (lb[0, 3], ub[0, 3]) == (5, 15)
    paid = {0: 4.0, 1: 9.0, 2: 7.0, 3: 6.0}
    run = K.run_query(lambda at: np.array([paid[a] for a in at]), lb, ub, np.arange(1, 5), Spec("within", eps=3.0), rule="LUB")
    first = K.run_query(lambda at: np.array([4.0] * len(at)), lb, ub, np.arange(1, 5), Spec("k_closest", k=1))
    assert first.order[0] == 0
    assert run.answers == []
    assert K.run_query(lambda at: np.array([paid[a] for a in at]), lb, ub, np.arange(1, 5), Spec("beyond", eps=8.5), rule="GUB").answers == [(2, 9.0)]


def paths_bounds(n, edges):
    """Best bounds over every simple path."""
    w = {frozenset(e): d for *e, d in edges}
    lb, ub = np.zeros((n, n)), np.full((n, n), np.inf)
    np.fill_diagonal(ub, 0)
    for i, j in itertools.permutations(range(n), 2):
        rest = [x for x in range(n) if x not in (i, j)]
        for k in range(len(rest) + 1):
            for mid in itertools.permutations(rest, k):
                path = (i, *mid, j)
                try:
                    ws = [w[frozenset(p)] for p in itertools.pairwise(path)]
                except KeyError:
                    continue
                lb[i, j] = max(lb[i, j], 2 * max(ws) - sum(ws))
                ub[i, j] = min(ub[i, j], sum(ws))
    return lb, ub


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10_000), st.integers(2, 6), st.floats(0.1, 1))
def test_closure_is_the_best_over_all_paths(seed, n, density):
    d, _ = synth_map(n - 1, seed=seed)
    rng = np.random.default_rng(seed)
    edges = [(i, j, d[i, j]) for i in range(n) for j in range(i) if rng.random() < density]
    lb, ub = K.seed_dense(n, np.array([e[0] for e in edges], int), np.array([e[1] for e in edges], int), np.array([e[2] for e in edges]))
    K.close_dense(lb, ub)
    want = paths_bounds(n, edges)
    assert np.allclose(lb, want[0], atol=1e-6) and np.allclose(ub, want[1])
    assert (lb <= d + 1e-6).all() and (d <= ub + 1e-6).all()
    one, two = K.seed_dense(n, np.array([], int), np.array([], int), np.array([]))
    for i, j, x in edges:  # edge by edge gives the same map
        K.refresh_all(one, two, i, j, x)
    assert np.allclose(one, want[0], atol=1e-6) and np.allclose(two, want[1])


def test_generated_maps_break_no_triangle_and_are_stable():
    d, t = synth_map(60, seed=4)
    again, t2 = synth_map(60, seed=4)
    assert violations(d) == 0 and (d == again).all() and t == t2 and d.max() <= 10_000 and (d == d.T).all()


SPECS = [Spec("k_closest", k=3), Spec("closest"), Spec("within", eps=2500.0), Spec("k_farthest", k=3), Spec("farthest"), Spec("beyond", eps=6000.0)]


@pytest.mark.parametrize("density", [0.05, 0.3, 1.0])
@pytest.mark.parametrize("prepare", [True, False])
def test_all_rules_and_scopes_answer_like_brute_force(density, prepare):
    d, t = synth_map(40, seed=11)
    rest = np.array([x for x in range(41) if x != t])
    sub, row = d[np.ix_(rest, rest)], d[t, rest]
    i, j = np.tril_indices(40, -1)
    keep = np.random.default_rng(1).random(len(i)) < density
    lb, ub = K.seed_dense(40, i[keep], j[keep], sub[i[keep], j[keep]])
    if prepare:
        K.close_dense(lb, ub)
    for spec in SPECS:
        if spec.ranked:
            best = np.argsort(row if spec.near else -row)[: spec.k]
            want = [(int(rest[b]), float(row[b])) for b in best]
        else:
            want = sorted((int(rest[b]), float(row[b])) for b in np.flatnonzero(spec.is_answer(row)))
        for rule in ("LLB", "GLB", "LUB", "GUB", "random", "middle"):
            orders = []
            for scope in ("all", "target", "live"):
                for width, delay in ((1, 0), (7, 0), (7, 3)):
                    run = K.run_query(lambda at: row[at], lb, ub, rest, spec, rule=rule, scope=scope, width=width, delay=delay)
                    assert run.answers == want
                    assert len(set(run.order)) == len(run.order) <= 40
                    live = [x[2] for x in run.trace]
                    assert all(a >= b for a, b in itertools.pairwise(live))
                    xi = [x[3] for x in run.trace]
                    assert all(a >= b for a, b in itertools.pairwise(xi)) if spec.near else all(a <= b for a, b in itertools.pairwise(xi))
                    if width == 1:
                        orders.append(run.order)
                        assert run.work_slots == len(run.trace) - 1
            assert orders[0] == orders[1] == orders[2]  # one target: the scopes pick alike


def test_ties_boundaries_and_odd_sizes():
    row = np.array([2.0, 1.0, 1.0, 2.0, 3.0])
    lb, ub = K.seed_dense(5, np.array([], int), np.array([], int), np.array([]))
    ids = np.array([50, 40, 30, 20, 10])
    ask = lambda spec: K.run_query(lambda at: row[at], lb, ub, ids, spec).answers
    assert ask(Spec("k_closest", k=3)) == [(30, 1.0), (40, 1.0), (20, 2.0)]
    assert ask(Spec("k_closest", k=3, ties="all")) == [(30, 1.0), (40, 1.0), (20, 2.0), (50, 2.0)]
    assert sorted(d for _, d in ask(Spec("k_closest", k=3, ties="any"))) == [1.0, 1.0, 2.0]
    assert ask(Spec("k_farthest", k=9)) == [(10, 3.0), (20, 2.0), (50, 2.0), (30, 1.0), (40, 1.0)]
    assert ask(Spec("within", eps=2.0)) == [(30, 1.0), (40, 1.0)]
    assert len(ask(Spec("within", eps=2.0, inclusive=True))) == 4
    assert ask(Spec("beyond", eps=2.0)) == [(10, 3.0)]
    empty = K.run_query(lambda at: row[at], lb[:0, :0], ub[:0, :0], ids[:0], Spec("closest"))
    assert empty.answers == [] and empty.paid == 0
    for bad in ({"kind": "near"}, {"kind": "k_closest", "k": 0}, {"kind": "within"}, {"kind": "within", "eps": -1.0}, {"kind": "closest", "k": 2}, {"kind": "k_closest", "k": 2, "eps": 1.0}):
        with pytest.raises(ValueError):
            Spec(**bad)


def test_accept_by_bound_pays_less_for_the_same_members():
    d, t = synth_map(60, seed=2)
    rest = np.array([x for x in range(61) if x != t])
    sub, row = d[np.ix_(rest, rest)], d[t, rest]
    for kind, eps in (("within", 9000.0), ("beyond", 500.0)):
        plain = K.run_query(lambda at: row[at], sub, sub, rest, Spec(kind, eps=eps))
        quick = K.run_query(lambda at: row[at], sub, sub, rest, Spec(kind, eps=eps, accept_by_bound=True))
        assert [a for a, _ in plain.answers] == [a for a, _ in quick.answers] and quick.paid < plain.paid


def test_join_scopes_and_brute_force():
    d, _ = synth_map(59, seed=8)
    n = 20
    lb, ub = np.zeros((60, 60)), np.full((60, 60), np.inf)
    for s in (slice(0, n), slice(n, 60)):
        lb[s, s] = ub[s, s] = d[s, s]
    cross = d[:n, n:]
    pay = lambda t, at: cross[t, at]
    calls = {}
    for scope in ("all", "target"):
        for rule in ("LLB", "LUB", "random"):
            (t, j, w), = K.run_join(pay, lb, ub, n, rule=rule, scope=scope)[0]
            assert w == cross.min() and cross[t, j] == w
            (t, j, w), = K.run_join(pay, lb, ub, n, near=False, rule="GUB", scope=scope)[0]
            assert w == cross.max()
        calls[scope] = K.run_join(pay, lb, ub, n, rule="LLB", scope=scope)[1]
        found, _ = K.run_join(pay, lb, ub, n, eps=2000.0, scope=scope)
        assert {(t, j) for t, j, _ in found} == set(zip(*(x.tolist() for x in np.nonzero(cross < 2000)), strict=True))
        top, _ = K.run_join(pay, lb, ub, n, k=5, scope=scope)
        assert np.allclose([w for *_, w in top], np.sort(cross.ravel())[:5])
    assert calls["all"] <= calls["target"] < cross.size
