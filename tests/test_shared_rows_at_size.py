"""Shared rows on larger data: the order of joins, sets as bits, negations, and evaluations side by side."""

import threading

import numpy as np
import pytest

from ruleflow import queries
from ruleflow.operators.onetask import TaskEvaluation
from ruleflow.operators import sharedrows
from ruleflow.operators.sharedrows import SharedRows, passengers
from ruleflow.operators.solve import METHODS, prepare, solve
from ruleflow.plans.lang import Atom, Var, without_dead
from ruleflow.sources import workloads as W

X, Y = Var("X"), Var("Y")


def _ready(program, query, method, n, sizes, seed, **how):
    rng = np.random.default_rng(seed)
    base = {p: list(np.unique(rng.integers(0, n, (size, 2)), axis=0).T.astype(np.int64)) for p, size in sizes.items()}
    ready, _ = prepare(program, query, method, **how)
    return without_dead(ready), base, {i: i for i in range(n)} | {"#": range(n)}


def _shared(program, base, code, everything=False, **how):
    return SharedRows(program, base, code, "demand_first", "seminaive", passengers(program, everything), **how).run()


@pytest.mark.parametrize("method", ["demand_subsuming", "demand_variant"])
def test_demands_wait_for_other_hypotheses_where_returns_are_not_counted(method):
    ready = _ready(W.POINTS_TO, Atom("pt", (3, Y)), method, 3000, {"address_of": 600, "copy": 600, "load": 600, "store": 600}, 5)
    counted, free = _shared(*ready), _shared(*ready, counted=False)
    assert {p: r.rows for p, r in free.relations.items()} == {p: r.rows for p, r in counted.relations.items()}
    assert (free.firings, free.waves) == (counted.firings, counted.waves)
    assert free.steps < counted.steps


@pytest.mark.parametrize("seed", range(4))
@pytest.mark.parametrize("counted", [True, False])
@pytest.mark.parametrize("first", [3, X])
def test_negations_shrink_sets(seed, counted, first):
    ready = _ready(W.KIN, Atom("kin", (first, Y)), "tabled_subsuming", 40, {"fam": 60}, seed, early_completion=True)
    plain, shared = TaskEvaluation(*ready, "demand_first").run(), _shared(*ready, counted=counted)
    assert {p: r.rows for p, r in shared.relations.items()} == {p: r.rows for p, r in plain.relations.items()}
    assert (shared.firings, shared.waves, shared.products) == (plain.firings, plain.waves, plain.products)
    assert shared.joined == plain.joined or not counted


def test_negations_do_not_open_products():
    """Calls of 2,000 times 2,000 values, of which those answered ask no more: rows are never opened."""
    ready = _ready(W.KIN, Atom("kin", (3, Y)), "tabled_subsuming", 20_000, {"fam": 10_000}, 1, early_completion=True)
    done = _shared(*ready, counted=False)
    assert done.steps < 10_000_000 < done.relations["call_kin_bb"].rows


def test_demands_are_written_when_they_are_read(spark):
    n = 4000
    fam = spark.range(n).selectExpr("id AS c0", f"id + {n} AS c1")
    done = solve(spark, W.KIN, Atom("kin", (0, Y)), {"fam": fam}, "demand_variant", engine="task")
    assert done.relations.df.where("tag LIKE '%d_kin_bb'").isEmpty()
    assert done.relations["d_kin_bb"].count() == done.metrics.inferred["d_kin_bb"]


def test_methods_are_counted_side_by_side(spark, monkeypatch):
    active, most, lock = 0, 0, threading.Lock()

    def watched(*args, **how):
        nonlocal active, most
        with lock:
            active += 1
            most = max(most, active)
        try:
            return solve(*args, **how)
        finally:
            with lock:
                active -= 1

    monkeypatch.setattr(queries, "solve", watched)
    folder = "/root/testdata/sf0.001"
    rows = {r[0]: tuple(r)[1:] for r in queries.QUERIES["metrics_all_methods_bound"](spark, folder).collect()}
    assert most > 1 and tuple(rows) == METHODS
    base = W.fam(spark, folder, 20)
    for method in ("demand_variant", "tabled_subsuming"):
        m = solve(spark, W.KIN, Atom("kin", (W.busiest(base, "fam"), Y)), base, method, count_firings=True).metrics
        assert rows[method] == (m.all_firings, m.returns, m.inserts, m.demands, m.space, m.waves)


@pytest.mark.parametrize("how", [{"method": "demand_focus", "first": 3}, {"method": "demand_subsuming", "first": X}, {"method": "demand_subsuming", "first": X, "split": True}])
def test_dense_results_with_swept_sets_and_known_boxes(how, monkeypatch):
    """Every wave forgets what no relation holds, and boxes of any size are remembered."""
    monkeypatch.setattr(sharedrows, "SWEEP", 10**9)
    monkeypatch.setattr(sharedrows, "BOX", 4)
    ready = _ready(W.KIN, Atom("kin", (how["first"], Y)), how["method"], 150, {"fam": 170}, 2, split=how.get("split", False))
    plain, shared = TaskEvaluation(*ready, "demand_first").run(), _shared(*ready, everything=True)
    assert {p: r.rows for p, r in shared.relations.items()} == {p: r.rows for p, r in plain.relations.items()}
    assert (shared.firings, shared.waves, shared.joined) == (plain.firings, plain.waves, plain.joined)
    assert all(r.rows == int(shared.pool.size(r.everything.ids).sum()) for p, r in shared.relations.items() if p in shared.places)


@pytest.mark.parametrize("method", ["demand_subsuming", "tabled_subsuming"])
def test_stored_prefixes_are_keyed_by_what_joins_look_up(method):
    """A prefix (V, X) is looked up by V, so its sets hold X: they then go into results whole, as without split rules, instead of one by one."""
    ready = _ready(W.KIN, Atom("kin", (X, Y)), method, 400, {"fam": 400}, 3, split=True)
    prefix = next(r.head.pred for r in ready[0].rules if r.head.pred in ready[0].split and r.body[-1].pred in ready[0].derived)
    assert passengers(ready[0], True)[prefix] == 1
    plain, shared = TaskEvaluation(*ready, "demand_first").run(), _shared(*ready, everything=True)
    assert {p: r.rows for p, r in shared.relations.items()} == {p: r.rows for p, r in plain.relations.items()}
    whole = _shared(*_ready(W.KIN, Atom("kin", (X, Y)), method, 400, {"fam": 400}, 3), everything=True)
    assert shared.steps < 1.5 * whole.steps


def test_stored_prefixes_are_written_when_they_are_read(spark):
    n = 600
    fam = spark.range(4 * n).selectExpr(f"id % {n} AS c0", f"(id * 7 + id div {n} * 31) % {n} AS c1").distinct()
    done = solve(spark, W.KIN, Atom("kin", (X, Y)), {"fam": fam}, "demand_subsuming", split=True, engine="task")
    assert done.answers.count() == n * n
    assert done.relations.places.keys() >= {"part1", "part2"} and done.relations.df.where("tag LIKE '%part%'").isEmpty()
    assert done.relations["part2"].distinct().count() == done.metrics.inferred["part2"] == n * n


def test_joined_sets_are_those_of_each_key():
    """Whether a key and a number of a set fit one number, or not, or there are none."""
    rng = np.random.default_rng(0)
    pool = sharedrows.Sets(500)
    ids = np.array([pool.add(np.unique(rng.integers(0, 500, n))) for n in rng.integers(1, 200, 40)])
    few, sets = rng.integers(0, 30, 300), rng.choice(ids, 300)
    for keys in (few, few + (1 << 61), few[:0]):
        got, united = pool.joined(keys, sets[: len(keys)])
        want = {}
        for k, i in zip(keys.tolist(), sets.tolist()):
            want.setdefault(k, set()).update(pool.members[i].tolist())
        assert {k: set(pool.members[i].tolist()) for k, i in zip(got.tolist(), united.tolist())} == want
        assert got.tolist() == sorted(want)
