"""Counts of evaluations don't depend on the way that the size of the input chooses."""

import random

import numpy as np
import pytest

from ruleflow import queries
from ruleflow.operators import solve as solver
from ruleflow.operators.onetask import TaskEvaluation
from ruleflow.operators.sharedrows import SharedRows, passengers
from ruleflow.operators.solve import prepare
from ruleflow.plans.lang import Atom, Var, without_dead
from ruleflow.sources import workloads as W

X, Y = Var("X"), Var("Y")


def test_metrics_of_large_input_are_those_of_small(spark, tmp_path, monkeypatch):
    """Waves count returns too, those before a hypothesis without facts included."""
    rng = random.Random(4)
    orders = [(key, rng.randint(1, 9), "1-URGENT") for key in range(0, 160) if key % 20 < 2]
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, o_orderpriority string").write.parquet(str(tmp_path / "orders.parquet"))
    monkeypatch.setattr(queries, "METHODS", ("naive", "tabled_focus"))
    found = []
    for small in (True, False):
        monkeypatch.setattr(solver.onetask, "reads_little", lambda base, small=small: small)
        found.append([tuple(r) for r in queries.QUERIES["metrics_all_methods_bound"](spark, str(tmp_path)).collect()])
    assert found[0] == found[1] and all(returns > 0 for _, _, returns, *_ in found[1])


@pytest.mark.parametrize("first", [3, X])
def test_naive_counts_of_shared_rows_are_those_of_plain_relations(first):
    edges = np.unique(np.random.default_rng(7).integers(0, 40, (60, 2)), axis=0)
    program = without_dead(prepare(W.KIN, Atom("kin", (first, Y)), "naive")[0])
    code, base = {i: i for i in range(40)} | {"#": range(40)}, {"fam": [edges[:, 0].astype(np.int64), edges[:, 1].astype(np.int64)]}
    plain = TaskEvaluation(program, base, code, "demand_first", "naive").run()
    shared = SharedRows(program, base, code, "demand_first", "naive", passengers(program, True)).run()
    assert (shared.firings, shared.joined, shared.waves) == (plain.firings, plain.joined, plain.waves)
    assert {p: r.rows for p, r in shared.relations.items()} == {p: r.rows for p, r in plain.relations.items()}
