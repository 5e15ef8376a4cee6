"""Language, normal form, patterns, rewrites and costs: golds and traps."""

import pytest
from ruleflow.functions import reference as R
from ruleflow.plans import cost
from ruleflow.plans.cost import Factor
from ruleflow.plans.lang import Atom, Program, Rule, RuleError, Var, components, is_variant, merge_queries, parse, subsumes
from ruleflow.plans.normal import is_minimal, minimal_form, split_binary
from ruleflow.plans.patterns import generalisations, more_general, subsuming_patterns, variant_patterns
from ruleflow.plans.rewrite import choose_focus, demand_rewrite, focus_rewrite, magic_rewrite
from ruleflow.sources.workloads import CLOSURE, KIN, POINTS_TO, unary_rules

X, Y, Z = Var("X"), Var("Y"), Var("Z")
DOUBLE, _ = parse("reach(X, Y) <- edge(X, Y). reach(X, Y) <- reach(X, Z), reach(Z, Y).")


def asked(pred, string, constant=1):
    return Atom(pred, tuple(constant if c == "b" else v for c, v in zip(string, (X, Y))))


def strings(patterns):
    return {s for _, s in patterns}


def test_parse_and_validate():
    program, queries = parse("p(X, 'a') <- q(X, _), not r(X). q(1, 2). % said\n? p(1, Y).")
    assert program.rules[0].negated == (Atom("r", (X,)),) and program.facts == (Atom("q", (1, 2)),) and queries == [Atom("p", (1, Y))]
    for bad in ("p(X) <- q(Y).", "p(X).", "p(X) <- q(X), not r(Y).", "p(X) <- q(X). p(X, Y) <- q(X), q(Y).", "p(x) <- q(x).", "p(X) <- not q(X).", "p(X) <- q(X"):
        with pytest.raises(RuleError):
            parse(bad)


def test_substitution_and_components():
    assert subsumes(Atom("p", (X, Y)), Atom("p", (1, Z))) and not subsumes(Atom("p", (X, X)), Atom("p", (1, 2)))
    assert is_variant(Atom("p", (X, Y)), Atom("p", (Z, X))) and not is_variant(Atom("p", (X, X)), Atom("p", (X, Y)))
    program, _ = parse("a(X) <- b(X). b(X) <- a(X), e(X). c(X) <- a(X).")
    assert components(program) == [frozenset({"a", "b"}), frozenset({"c"})]
    merged, query = merge_queries(KIN, [Atom("kin", (1, X)), Atom("kin", (X, Y))])
    assert merged.rules[-1].head == query == Atom("asked", (X, Y))


def test_proper_generality_uses_every_place():
    assert more_general("bf", "bb") and more_general("fb", "bb") and not more_general("bb", "bf") and not more_general("bf", "bf") and not more_general("bf", "fb")
    every = [a + b + c for a in "bf" for b in "bf" for c in "bf"]
    assert all(not (more_general(a, b) and more_general(b, a)) for a in every for b in every)
    assert all(more_general(a, c) for a in every for b in every for c in every if more_general(a, b) and more_general(b, c))
    assert len(generalisations("bbf")) == 4


GOLD = [
    (KIN, "kin", {"bf": "bb bf|bb bf", "ff": "bb bf ff|ff", "fb": "bb bf fb|bb bf fb", "bb": "bb|bb"}),
    (POINTS_TO, "pt", {"bf": "bb bf|bb bf", "ff": "bb bf ff|ff", "fb": "bb bf fb|bb bf fb", "bb": "bb bf|bb bf"}),
    (CLOSURE, "reach", {"bf": "bf|bf", "ff": "ff|ff", "fb": "fb ff|fb ff", "bb": "bb bf|bb bf"}),
    (DOUBLE, "reach", {"bf": "bf|bf", "ff": "bf ff|ff", "fb": "bb bf fb ff|fb ff", "bb": "bb bf|bb bf"}),
]


@pytest.mark.parametrize("program, pred, golds", GOLD)
def test_pattern_golds(program, pred, golds):
    for string, gold in golds.items():
        variant, subsuming = (set(g.split()) for g in gold.split("|"))
        assert strings(variant_patterns(program, asked(pred, string))) == variant
        assert strings(subsuming_patterns(program, asked(pred, string))) == subsuming


def test_schedules():
    for schedule in ("depth_first", "local", "batched"):
        assert ("kin", "ff") in subsuming_patterns(KIN, asked("kin", "ff"), schedule=schedule)
    with pytest.raises(ValueError):
        subsuming_patterns(KIN, asked("kin", "ff"), schedule="none")


@pytest.mark.parametrize("program, pred", [(KIN, "kin"), (POINTS_TO, "pt")])
def test_focus_leaves_one_pattern(program, pred):
    targets = choose_focus(program, asked(pred, "bf"))
    assert targets == {(pred, "bb"): "bf"}
    focused = focus_rewrite(program, asked(pred, "bf"), targets)
    assert set(subsuming_patterns(focused, asked(pred, "bf"))) == {(pred, "bf"), ("guard1", "b")}
    assert len(focused.rules) == len(program.rules) + 1


def test_literal_criterion_loses_answers():
    base = {"fam": {(1, 3), (4, 3), (4, 7), (5, 2), (5, 4), (7, 3)}}
    query = asked("kin", "bf", 2)
    want = R.matching(R.fixpoint(KIN, base)["kin"], query)
    assert {(2, 3), (2, 7)} <= want
    sound = R.fifo(demand_rewrite(KIN, query), base)[0]["kin"]
    literal = R.fifo(demand_rewrite(KIN, query, criterion="literal"), base)[0]["kin"]
    assert R.matching(sound, query) == want and R.matching(literal, query) < want


def test_demand_takes_the_hypothesis_own_arguments():
    base = {"fam": {(2, 1), (2, 5), (4, 1), (4, 6), (5, 2), (6, 3)}}
    query = asked("kin", "bf", 3)
    want = R.matching(R.fixpoint(KIN, base)["kin"], query)
    right = demand_rewrite(KIN, query)
    assert {(3, 1), (3, 5)} <= want and R.matching(R.fifo(right, base)[0]["kin"], query) == want
    third = next(r for r in right.rules if r.head.pred == "d_kin_bb" and len(r.body) == 3)
    wrong_head = Rule(Atom("d_kin_bb", (Var("U"), Var("X"))), third.body, (Atom("d_kin_bf", (Var("U"),)),), third.origin)
    wrong = right.but(rules=tuple(wrong_head if r is third else r for r in right.rules))
    assert R.matching(R.fifo(wrong, base)[0]["kin"], query) < want


def test_pruning_leaves_no_undefined_blockers():
    for program, pred in ((KIN, "kin"), (POINTS_TO, "pt"), (DOUBLE, "reach")):
        for string in ("bf", "ff", "fb", "bb"):
            ready = demand_rewrite(program, asked(pred, string))
            known = ready.derived | {f.pred for f in ready.facts}
            assert all(n.pred in known for r in ready.rules for n in r.negated)
            assert all(r.head not in r.body for r in ready.rules)


def test_minimal_form_and_split():
    ready = minimal_form(KIN)
    assert is_minimal(ready) and not is_minimal(KIN)
    base = {"fam": {(1, 2), (2, 3), (3, 4), (1, 3), (4, 2)}}
    assert len(R.fixpoint(KIN, base)["kin"]) == 11
    assert R.fixpoint(ready, base)["kin"] == R.fixpoint(KIN, base)["kin"] == R.fixpoint(split_binary(KIN), base)["kin"]
    single, _ = parse("p(X) <- q(X, Y), r(X, Z).")
    facts = {"q": {(1, 2), (3, 4)}, "r": {(1, 5)}}
    assert is_minimal(minimal_form(single)) and R.fixpoint(minimal_form(single), facts)["p"] == {(1,)}


def test_rewrite_sizes():
    variant, subsuming = demand_rewrite(KIN, asked("kin", "bf"), "variant"), demand_rewrite(KIN, asked("kin", "bf"))
    assert len(variant.rules) == len(subsuming.rules) == 8
    magic, query = magic_rewrite(KIN, asked("kin", "bf"))
    assert query.pred == "kin_bf" and len(magic.arity) > len(variant.arity)


def test_cost_golds():
    fam, fan, kin, universe = Factor("size", "fam"), Factor("fan", "kin", (2,), (1,)), Factor("size", "kin"), Factor("universe")
    free = asked("kin", "ff")
    assert cost.program_time(KIN, free) == {(fam,), tuple(sorted((fam, fan, fan)))}
    assert cost.program_space(KIN, free) == {(kin,)}
    assert tuple(sorted((fam, universe, universe))) in cost.program_time(KIN, free, "variant")
    assert cost.provably_lower(cost.program_time(KIN, free), cost.program_time(KIN, free, "variant"))
    store, points = Factor("size", "store"), Factor("fan", "pt", (2,), (1,))
    before = cost.program_time(POINTS_TO, asked("pt", "bf"))
    after = cost.program_time(focus_rewrite(POINTS_TO, asked("pt", "bf"), {("pt", "bb"): "bf"}), asked("pt", "bf"))
    assert tuple(sorted((store, universe, universe))) in before and tuple(sorted((store, universe, universe))) not in after
    assert tuple(sorted((store, points, universe))) in after and cost.provably_lower(after, before)
    assert cost.evaluate(after, {store: 10, points: 2, universe: 100}) < cost.evaluate(before, {store: 10, points: 2, universe: 100})
    assert cost.beats_variant(KIN, free) and not cost.beats_variant(CLOSURE, asked("reach", "bf"))


def test_unary_rules():
    program = unary_rules([("a", "b"), ("b", "c")])
    assert len(program.rules) == 2 and isinstance(program, Program)


def test_components_of_long_chains_and_rings():
    from ruleflow.plans.lang import components, parse, ranks

    text = " ".join(f"p{i}(X) <- p{i + 1}(X)." for i in range(3000)) + " p3000(X) <- e(X). p10(X) <- p0(X). q(X) <- p0(X), q(X)."
    found = components(parse(text)[0])
    assert len(found) == 2992 and frozenset(f"p{i}" for i in range(11)) in found
    rank = ranks(parse(text)[0])
    assert rank["p3000"] < rank["p11"] < rank["p0"] == rank["p10"] < rank["q"]
