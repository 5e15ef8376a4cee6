"""Rules with at most two hypotheses and no singleton variables."""

from __future__ import annotations

from collections import Counter

from .lang import Atom, Program, Rule, Var, components, dependencies, substitute


def drop_singletons(rule: Rule, name) -> list[Rule]:
    """The rule with hypotheses projected to the variables used elsewhere; a projection for each, named by name()."""
    uses = Counter(v for a in (rule.head, *rule.body, *rule.negated) for v in a.vars)
    out, body = [], []
    for atom in rule.body:
        kept = tuple(v for v in atom.vars if uses[v] > 1)
        if len(kept) == len(atom.vars):
            body.append(atom)
        else:
            projected = Atom(name(), kept or (0,))
            out.append(Rule(projected, (atom,), (), f"{rule.origin}:project"))
            body.append(projected)
    return [*out, Rule(rule.head, tuple(body), rule.negated, rule.origin)] if out else [rule]


def split_binary(program: Program, share_prefixes: bool = True) -> Program:
    """Every rule split from left to right into rules of two hypotheses; negations stay with the last piece.

    Intermediate predicates keep only the variables needed to the right or in the head. With share_prefixes, rules with equal
    prefixes (a rule and the demand rules made from it) share them, provided that they need the same variables.
    """
    out: list[Rule] = []
    names: dict[tuple, Atom] = {}
    made: set[str] = set()
    taken = {a.pred for a in program.atoms()}

    def fresh() -> str:
        n = len(made) + 1
        while f"part{n}" in taken:
            n += 1
        made.add(f"part{n}")
        taken.add(f"part{n}")
        return f"part{n}"

    for rule in program.rules:
        body = list(rule.body)
        while len(body) > 2:
            first, second = body[0], body[1]
            later = {v for a in (rule.head, *body[2:], *rule.negated) for v in a.vars}
            kept = tuple(v for v in dict.fromkeys((*first.vars, *second.vars)) if v in later)
            key = (first, second, kept)
            if key not in names or not share_prefixes:
                names[key] = Atom(fresh(), kept or (0,))
                out.append(Rule(names[key], (first, second), (), f"{rule.origin}:prefix"))
            body[:2] = [names[key]]
        out.append(Rule(rule.head, tuple(body), rule.negated, rule.origin))
    return program.but(rules=tuple(out), split=program.split | made)


def minimal_form(program: Program) -> Program:
    """Two hypotheses at most, no singleton variables; the answers of the given predicates stay the same."""
    taken = {a.pred for a in program.atoms()}
    made: list[str] = []

    def fresh() -> str:
        n = len(made) + 1
        while f"proj{n}" in taken:
            n += 1
        taken.add(f"proj{n}")
        made.append(f"proj{n}")
        return made[-1]

    rules = tuple(r for rule in program.rules for r in drop_singletons(rule, fresh))
    return split_binary(program.but(rules=rules, split=program.split | set(made)))


def inline(program: Program, kept: set[str]) -> Program:
    """Derived predicates without recursion, other than those kept, replaced by their rules' bodies wherever a rule uses them."""
    while True:
        uses = dependencies(program)
        loose = [p for group in components(program) for p in group if len(group) == 1 and p not in uses[p] and p not in kept and not any(f.pred == p for f in program.facts)]
        loose = [p for p in loose if not any(r.negated for _, r in program.rules_of(p)) and not any(n.pred == p for r in program.rules for n in r.negated)]
        pred = next((p for p in loose if any(a.pred == p for r in program.rules for a in r.body)), None)
        if pred is None:
            return program.but(rules=tuple(r for r in program.rules if r.head.pred not in loose))
        made = [r for _, r in program.rules_of(pred)]
        rules = []
        for rule in program.rules:
            if rule.head.pred == pred:
                continue
            todo = [rule]
            while place := next(((r, i) for r in todo for i, a in enumerate(r.body) if a.pred == pred), None):
                r, i = place
                todo.remove(r)
                todo += [x for x in (_unfolded(r, i, m) for m in made) if x is not None]
            rules += todo
        program = program.but(rules=tuple(rules))


def _unfolded(rule: Rule, place: int, other: Rule) -> Rule | None:
    """The rule with the hypothesis at a place replaced by the body of another rule for it; None if their constants differ."""
    names = {v.name for a in (rule.head, *rule.body, *rule.negated) for v in a.vars}
    fresh: dict[Var, Var] = {}
    for v in dict.fromkeys(v for a in (other.head, *other.body) for v in a.vars):
        name = v.name
        while name in names:
            name += "_"
        names.add(name)
        fresh[v] = Var(name)
    head = substitute(other.head, fresh)
    theta: dict = {}

    def value(t):
        while isinstance(t, Var) and t in theta:
            t = theta[t]
        return t

    for a, b in zip(head.args, rule.body[place].args, strict=True):
        a, b = value(a), value(b)
        if a == b:
            continue
        if isinstance(a, Var):
            theta[a] = b
        elif isinstance(b, Var):
            theta[b] = a
        else:
            return None
    done = lambda atom: Atom(atom.pred, tuple(value(t) for t in atom.args))
    body = [*rule.body[:place], *(substitute(a, fresh) for a in other.body), *rule.body[place + 1 :]]
    return Rule(done(rule.head), tuple(done(a) for a in body), tuple(done(a) for a in rule.negated), rule.origin)


def is_minimal(program: Program) -> bool:
    projections = {r.head.pred for r in program.rules if r.origin.endswith(":project")}
    for rule in program.rules:
        uses = Counter(v for a in (rule.head, *rule.body, *rule.negated) for v in a.vars)
        if len(rule.body) > 2 or rule.head.pred not in projections and any(n == 1 and isinstance(v, Var) for v, n in uses.items()):
            return False
    return True
