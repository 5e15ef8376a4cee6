"""Evaluation with shared rows: counts as without them, and products of demands that plain relations can't hold."""

import numpy as np
import pytest

from ruleflow.operators.onetask import TaskEvaluation, reads_little
from ruleflow.operators.sharedrows import SharedRows, passengers
from ruleflow.operators.solve import METHODS, prepare, solve
from ruleflow.plans.lang import Atom, Var, without_dead
from ruleflow.sources import workloads as W

X, Y = Var("X"), Var("Y")


def _counts(done):
    return {p: r.rows for p, r in done.relations.items()}, done.waves, done.joined, done.products, done.firings


@pytest.mark.parametrize("method", [m for m in METHODS if m != "naive"])
@pytest.mark.parametrize("first", [3, X])
@pytest.mark.parametrize("split", [False, True])
def test_counts_are_those_of_plain_relations(method, first, split):
    edges = np.unique(np.random.default_rng(7).integers(0, 40, (60, 2)), axis=0)
    program, _ = prepare(W.KIN, Atom("kin", (first, Y)), method, split=split)
    program, code = without_dead(program), {i: i for i in range(40)} | {"#": range(40)}
    base = {"fam": [edges[:, 0].astype(np.int64), edges[:, 1].astype(np.int64)]}
    plain = TaskEvaluation(program, base, code, "demand_first").run()
    for everything in (False, True):
        places = passengers(program, everything)
        shared = SharedRows(program, base, code, "demand_first", "seminaive", places).run()
        assert _counts(shared) == _counts(plain)
        for p, place in places.items():
            facts = shared.relations[p].everything
            opened = {tuple(k[:place]) + (int(m),) + tuple(k[place:]) for k, i in zip(zip(*[c.tolist() for c in facts.cols]), facts.ids.tolist()) for m in shared.pool.members[i]}
            assert opened == {f for r in plain.relations[p].known() for f in zip(*[c.tolist() for c in r.cols])}


@pytest.mark.parametrize("method", ["demand_variant", "demand_subsuming", "magic", "magic_supplementary", "tabled_subsuming"])
def test_products_of_demands_fit_one_task(spark, method):
    """4,000 separate edges: demands are 4,000 times as many values, more than a task stores one by one."""
    n = 4000
    fam = spark.range(n).selectExpr("id AS c0", f"id + {n} AS c1")
    done = solve(spark, W.KIN, Atom("kin", (0, Y)), {"fam": fam}, method, engine="task")
    full = solve(spark, W.KIN, Atom("kin", (0, Y)), {"fam": fam}, "fixpoint")
    assert {r[1] for r in done.answers.collect()} == {r[1] for r in full.answers.collect()}
    assert done.metrics.demands > 6_000_000


def test_dense_results_are_opened_when_read(spark):
    """A complete result of 1,000 values has 10^9 matches of the second rule in a wave."""
    n = 1000
    fam = spark.range(4 * n).selectExpr(f"id % {n} AS c0", f"(id * 7 + id div {n} * 31) % {n} AS c1").distinct()
    done = solve(spark, W.KIN, Atom("kin", (X, Y)), {"fam": fam}, "demand_subsuming", engine="task")
    assert done.answers.count() == done.metrics.inferred["kin"] == n * n
    assert done.answers.distinct().count() == n * n


def test_a_file_read_several_times_counts_once(spark, tmp_path):
    path = str(tmp_path / "t")
    spark.range(100_000).write.parquet(path)
    size = sum(f.stat().st_size for f in (tmp_path / "t").glob("*.parquet"))
    both = {k: spark.read.parquet(path) for k in ("a", "b", "c")}
    assert reads_little(both, 2 * size) and not reads_little(both, size // 2)
