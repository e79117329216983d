"""Every workload runs over all five seeds; the comparison holds every listed baseline."""

import pytest

from reachwork import registry
from reachwork.plans import experiments as E


class Seen(Exception):
    pass


@pytest.mark.parametrize("name", E.WORKLOADS)
def test_registered_workloads_use_all_seeds(monkeypatch, name):
    def stop(_, cells):
        raise Seen({c.seed for c in cells})

    monkeypatch.setattr(registry.X, "table", lambda s, d, t: type("T", (), {"count": lambda self: 60})())
    monkeypatch.setattr(E, "run_cells", stop)
    with pytest.raises(Seen) as e:
        registry.queries()[f"cost_{name}"](None, "")
    assert e.value.args[0] == set(E.SEEDS)


def test_comparison(spark):
    rows = E.graph_against_others(spark, 12, (42,)).collect()
    assert {r.method for r in rows} == {"two_pass", "warshall", "warren", "blocked_hybrid", "semi_naive", "doubling"}
    assert all((r.cpu_s is None) != (r.elapsed_s is None) for r in rows)
    for cyclic in (False, True):
        assert len({r.closure for r in rows if r.cyclic == cyclic}) == 1
