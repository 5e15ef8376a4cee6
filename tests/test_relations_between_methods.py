"""What the methods promise of each other, on random and growing data, with exact counts."""

import math
import random

from hypothesis import given, settings
from hypothesis import strategies as st
from ruleflow.functions import reference as R
from ruleflow.plans.lang import Atom, Var, parse
from ruleflow.plans.normal import split_binary
from ruleflow.plans.rewrite import choose_focus, demand_rewrite, focus_rewrite, magic_rewrite, tabled_rewrite
from ruleflow.sources.workloads import CLOSURE, KIN, POINTS_TO

X, Y = Var("X"), Var("Y")
PROGRAMS = [(KIN, "kin", ["fam"]), (POINTS_TO, "pt", ["address_of", "copy", "load", "store"]), (CLOSURE, "reach", ["edge"])]
edges = st.sets(st.tuples(st.integers(1, 5), st.integers(1, 5)), max_size=7)


@settings(max_examples=60, deadline=None)
@given(st.sampled_from(PROGRAMS), st.lists(edges, min_size=4, max_size=4), st.sampled_from(["bf", "ff", "fb", "bb"]), st.integers(1, 5))
def test_every_method_gives_the_exact_answers(case, tables, string, constant):
    program, pred, names = case
    base = dict(zip(names, tables))
    query = Atom(pred, tuple(constant if c == "b" else v for c, v in zip(string, (X, Y))))
    want = R.matching(R.fixpoint(program, base)[pred], query)
    variant, v = R.fifo(demand_rewrite(program, query, "variant"), base)
    subsuming, s = R.fifo(demand_rewrite(program, query), base)
    assert R.matching(variant[pred], query) == R.matching(subsuming[pred], query) == want
    assert subsuming[pred] <= variant[pred]
    assert s.calls <= v.calls
    for order in ("any", "demand_first"):
        assert R.matching(R.fifo(split_binary(demand_rewrite(program, query)), base, order)[0][pred], query) == want
    for ready, asked in (magic_rewrite(program, query), magic_rewrite(program, query, True), tabled_rewrite(program, query, "variant"), tabled_rewrite(program, query), tabled_rewrite(program, query, early_completion=True)):
        assert R.matching(R.fifo(ready, base)[0][asked.pred], asked) == want
    tabled_v, tabled_s = R.tabled(program, base, query, "variant"), R.tabled(program, base, query)
    assert tabled_v[0] == tabled_s[0] == want
    assert tabled_s[1].calls <= tabled_v[1].calls and tabled_s[1].space <= tabled_v[1].space


@settings(max_examples=40, deadline=None)
@given(st.sampled_from(PROGRAMS[:2]), st.lists(edges, min_size=4, max_size=4), st.integers(1, 5))
def test_focus_keeps_answers_and_asks_nothing_of_its_targets(case, tables, constant):
    program, pred, names = case
    base, query = dict(zip(names, tables)), Atom(pred, (constant, Y))
    targets = choose_focus(program, query)
    focused = focus_rewrite(program, query, targets)
    facts, counts = R.fifo(demand_rewrite(focused, query), base)
    assert R.matching(facts[pred], query) == R.matching(R.fixpoint(program, base)[pred], query)
    assert all(not facts.get(f"d_{p}_{s}") for p, s in targets)
    assert R.tabled(focused, base, query)[0] == R.matching(facts[pred], query)


def random_pairs(n, seed=3):
    rng = random.Random(seed)
    return {(rng.randrange(n), rng.randrange(n)) for _ in range(n)}


def layers(n, fan):
    """Complete bipartite layers: relations as dense as the fan-out allows."""
    return {(g * fan + i, (g + 1) * fan + j) for g in range(n // fan) for i in range(fan) for j in range(fan)}


def slope(xs, ys):
    lx, ly = [math.log(x) for x in xs], [math.log(max(y, 1)) for y in ys]
    mx, my = sum(lx) / len(lx), sum(ly) / len(ly)
    return sum((a - mx) * (b - my) for a, b in zip(lx, ly)) / sum((a - mx) ** 2 for a in lx)


def test_subsuming_grows_slower_when_both_arguments_are_free():
    query, sizes = Atom("kin", (X, Y)), (12, 18, 24, 36)
    work = {k: [] for k in ("v_down", "s_down", "v_up", "s_up")}
    space = {k: [] for k in work}
    for n in sizes:
        base = {"fam": {(i, i + n) for i in range(n)} | {(i, i + 1) for i in range(0, n, 3)}}
        for k, mode in (("v", "variant"), ("s", "subsuming")):
            counts = R.tabled(KIN, base, query, mode)[1]
            work[f"{k}_down"].append(counts.returns)
            space[f"{k}_down"].append(counts.space)
            counts = R.fifo(split_binary(demand_rewrite(KIN, query, mode)), base)[1]
            work[f"{k}_up"].append(counts.firings)
            space[f"{k}_up"].append(counts.space)
    assert slope(sizes, work["s_down"]) < slope(sizes, work["v_down"]) - 0.5
    assert slope(sizes, work["s_up"]) < slope(sizes, work["v_up"]) - 0.5
    for k in ("v", "s"):
        assert all(a <= b for a, b in zip(space[f"{k}_down"], space[f"{k}_up"]))
    assert all(a < b for a, b in zip(space["s_up"], space["v_up"]))


def test_splitting_helps_rules_of_three_hypotheses():
    query, ratios = Atom("kin", (X, Y)), []
    for n, fan in ((8, 2), (12, 4), (18, 6), (24, 8)):
        base = {"fam": layers(n, fan)}
        down = R.tabled(KIN, base, query)[1].returns
        up = R.fifo(split_binary(demand_rewrite(KIN, query)), base)[1].firings
        ratios.append(down / up)
    assert ratios[-1] > ratios[0]


def test_minimal_rules_cost_alike_in_both_directions():
    query, sizes = Atom("reach", (0, Y)), (10, 20, 40, 80)
    down, up = [], []
    for n in sizes:
        base = {"edge": {(i, i + 1) for i in range(n)} | {(i, i + 2) for i in range(n)}}
        down.append(R.tabled(CLOSURE, base, query)[1].returns)
        up.append(R.fifo(demand_rewrite(CLOSURE, query), base)[1].firings)
    assert abs(slope(sizes, down) - slope(sizes, up)) < 0.15


def test_focus_improves_points_to_as_programs_grow():
    query, before, after = Atom("pt", (0, Y)), [], []
    sizes = (12, 24, 48)
    for n in sizes:
        base = {"address_of": {(i, i + 1) for i in range(n)}, "copy": {(i, (i * 7 + 3) % n) for i in range(0, n, 2)}, "load": {(i, i + 1) for i in range(0, n, 5)}, "store": {(i, (i * 5 + 1) % n) for i in range(0, n, 3)}}
        before.append(R.fifo(demand_rewrite(POINTS_TO, query), base)[1])
        focused = focus_rewrite(POINTS_TO, query, choose_focus(POINTS_TO, query))
        after.append(R.fifo(demand_rewrite(focused, query), base)[1])
    assert all(a.space < b.space and a.firings < b.firings for a, b in zip(after[1:], before[1:]))
    assert slope(sizes, [a.firings for a in after]) < slope(sizes, [b.firings for b in before])


def test_facts_equal_firings_when_the_head_keeps_all_variables():
    program, _ = parse("p(X, Y, Z) <- a(X, Y), b(Y, Z).")
    base = {"a": random_pairs(9), "b": random_pairs(9, 4)}
    facts, counts = R.fifo(program, base)
    assert counts.firings == len(facts["p"])
