"""Sets of shared rows cost what they span, and are cut by demands without turning relations."""

import numpy as np
import pytest

from ruleflow.operators import sharedrows
from ruleflow.operators.onetask import TaskEvaluation
from ruleflow.operators.sharedrows import Sets, SharedRows, passengers
from ruleflow.operators.solve import prepare
from ruleflow.plans.lang import Atom, Var, without_dead
from ruleflow.sources import workloads as W

Y = Var("Y")


def test_sets_cost_what_they_span():
    """Sets of 100 neighbours among a million values, wherever they lie, and 100 values far apart."""
    pool = Sets(1_000_000)
    for at in range(0, 1_000_000, 10_000):
        pool.add(np.arange(at, at + 100))
    pool.add(np.arange(0, 1_000_000, 10_000))
    assert pool.total < 50_000


def test_operations_on_sets_of_any_place_and_form():
    rng = np.random.default_rng(3)
    count = 60_000
    values = [np.zeros(0, np.int64)]
    for _ in range(40):
        low, span = int(rng.integers(0, count - 20_000)), int(rng.choice([40, 300, 5000, 20_000]))
        values.append(np.unique(rng.integers(low, low + span, int(rng.choice([3, 70, 400])))))
    pool = Sets(count)
    ids = np.array([pool.add(v) for v in values])
    of = lambda i: set(pool.members[int(i)].tolist())
    assert [of(i) for i in ids] == [set(v.tolist()) for v in values]
    a, b = np.repeat(ids, len(ids)), np.tile(ids, len(ids))
    for x, y, less, both in zip(a, b, pool.minus(a, b), pool.both(a, b), strict=True):
        assert (of(less), of(both), of(pool.union((int(x), int(y))))) == (of(x) - of(y), of(x) & of(y), of(x) | of(y))
        assert pool.union((int(x), int(y))) == pool.add(np.array(sorted(of(x) | of(y)), np.int64))
    mask = rng.random(count) < 0.4
    assert [of(i) for i in pool.inside(ids, mask)] == [{v for v in of(i) if mask[v]} for i in ids]
    probe = rng.integers(0, count, len(a))
    assert pool.has(a, probe).tolist() == [int(v) in of(i) for i, v in zip(a, probe, strict=True)]


@pytest.mark.parametrize("order", ["any", "demand_first"])
def test_demands_cut_sets_and_turn_no_relation(order, monkeypatch):
    monkeypatch.setattr(sharedrows._Wide, "turned", lambda self: pytest.fail("turned"))
    monkeypatch.setattr(sharedrows, "ALIGN", 64)
    monkeypatch.setattr(sharedrows, "_LOWEST", (1 << 64) - 1)
    monkeypatch.setattr(sharedrows, "BITS", 8)
    edges = np.unique(np.random.default_rng(2).integers(0, 400, (420, 2)), axis=0).T.astype(np.int64)
    program = without_dead(prepare(W.KIN, Atom("kin", (int(edges[0][0]), Y)), "demand_focus")[0])
    ready = program, {"fam": list(edges)}, {i: i for i in range(400)} | {"#": range(400)}
    plain = TaskEvaluation(*ready, order).run()
    shared = SharedRows(*ready, order, "seminaive", passengers(program, True)).run()
    assert {p: r.rows for p, r in shared.relations.items()} == {p: r.rows for p, r in plain.relations.items()}
    assert (shared.firings, shared.joined, shared.waves) == (plain.firings, plain.joined, plain.waves)
