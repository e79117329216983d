"""Path kernels against path sums by length, admission rules and the algebra table."""

import random

import pytest

from reachwork.functions import algebra as A
from reachwork.operators import kernels as K
from reachwork.operators import path_kernels as P
from reachwork.sources.fixtures import MINI_CHAIN


def by_length(g, a, most):
    total = [dict(x) for x in g.labels]
    now = [dict(x) for x in g.labels]
    for _ in range(most):
        nxt = [{} for _ in range(g.n)]
        for i in range(g.n):
            for j, x in now[i].items():
                for k, w in g.labels[j].items():
                    v = a.con(x, w)
                    nxt[i][k] = v if k not in nxt[i] else a.agg(nxt[i][k], v)
        for i in range(g.n):
            for k, v in nxt[i].items():
                total[i][k] = v if k not in total[i] else a.agg(total[i][k], v)
        now = nxt
    return total


@pytest.mark.parametrize("a", [A.SHORTEST, A.WIDEST, A.LONGEST, A.ROLLUP, A.GCD], ids=lambda a: a.name)
@pytest.mark.parametrize("dag", [True, False])
def test_labels(a, dag):
    if not dag and not a.absorptive:
        return
    rng = random.Random(7)
    for t in range(60):
        n = rng.randint(2, 8)
        arcs = {}
        for _ in range(rng.randint(1, 3 * n)):
            s, d = rng.randrange(n), rng.randrange(n)
            if s != d:
                arcs[(min(s, d), max(s, d)) if dag else (s, d)] = rng.randint(1, 6)
        if not arcs:
            continue
        g = K.LocalGraph.build([(s, d, w) for (s, d), w in arcs.items()], seed=t if t % 2 else None)
        want = P.single_source_all(g, a) if a is A.GCD and not dag else by_length(g, a, n)
        if a.idempotent:
            assert P.path_two_pass(g, a, choice=False) == want
            if dag:
                assert P.eager_dag_path(g, a) == want
                assert P.deferred_dag_path(g, a) == want
        if a.choice:
            assert P.path_two_pass(g, a) == want
            assert P.path_two_pass(g, a, order="none") == want
        if dag:
            assert P.rollup(g, a) == want


def test_rollup_counts_each_path_once():
    lab = P.rollup(K.LocalGraph.build(MINI_CHAIN), A.ROLLUP)
    assert lab[0] == {1: 2, 2: 6, 3: 30}


def test_choice_expands_less():
    from reachwork.plans.experiments import Cell, run_cell

    for cyclic in (False, True):
        one, two = (run_cell(Cell(m, 3, cyclic, n=200)) for m in ("choice", "unmark"))
        assert one["expansions"] * 2 < two["expansions"]


def test_conditions():
    failing = {a.name: {c for c, ok, _ in A.check(a) if not ok} for a in A.ALGEBRAS.values()}
    assert failing == {
        "reachability": set(), "shortest": set(), "widest": set(), "reliable": set(), "longest": {"absorptive"}, "longest_path": {"absorptive"},
        "rollup": {"absorptive", "idempotent", "choice"}, "gcd": {"choice"},
    }
    for a in A.ALGEBRAS.values():
        assert A.implied(a)["idempotent"] == a.idempotent


@pytest.mark.parametrize(
    ("a", "acyclic", "method", "fine"),
    [
        (A.LONGEST, False, "choice", False), (A.LONGEST, True, "choice", True), (A.ROLLUP, False, "rollup", False), (A.ROLLUP, True, "rollup", True), (A.ROLLUP, True, "unmark", False),
        (A.GCD, False, "choice", False), (A.GCD, False, "unmark", True), (A.SHORTEST, False, "eager", False), (A.SHORTEST, True, "deferred", True), (A.SHORTEST, False, "choice", True),
    ],
)
def test_admission(a, acyclic, method, fine):
    if fine:
        assert A.admit(a, acyclic, method) == method
    else:
        with pytest.raises(A.Refused):
            A.admit(a, acyclic, method)


def test_custom_algebra_is_tested():
    a = A.custom("least_jump", max, min, 0, A.INF, (0, 1, 2, A.INF))
    assert a.choice and a.absorptive and a.idempotent


def test_search_ends_early_only_when_sound():
    g = K.LocalGraph.build([(1, 2, 9), (1, 3, 1), (3, 2, 1), (2, 4, 1)])
    c = K.Counters()
    assert P.single_source(g, A.SHORTEST, 0, target=1, settle=True, c=c)[1] == 2
    full = K.Counters()
    P.single_source(g, A.SHORTEST, 0, c=full)
    assert c.expansions < full.expansions
    with pytest.raises(A.Refused):
        P.single_source(g, A.GCD, 0, target=1, settle=True)
    cyc = K.LocalGraph.build([(1, 2, 1), (2, 1, 1)])
    for f in (P.eager_dag_path, P.deferred_dag_path, P.rollup):
        with pytest.raises(A.Refused):
            f(cyc, A.SHORTEST)
