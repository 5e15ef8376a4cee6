"""Programs with many rules of one shape, as data: predicates become values of a first argument.

Rules that differ in predicate names only become rows of a table that names their predicates, and one
general rule for each shape joins that table with the facts of all predicates. A wave then costs one
join for each shape, whether the program has ten rules or ten thousand.
"""

from __future__ import annotations

from dataclasses import dataclass

from .lang import Atom, Program, Rule, RuleError, Var


@dataclass(frozen=True)
class Shaped:
    """The general program, the rule tables (rows of predicate names), and the predicate that holds facts of each arity."""

    program: Program
    tables: dict[str, list[tuple[str, ...]]]
    holds: dict[int, str]

    def atom(self, a: Atom) -> Atom:
        return Atom(self.holds[len(a.args)], (a.pred, *a.args))


def as_data(program: Program) -> Shaped:
    """Every predicate of the program as a value; given facts of base predicates enter as rows (predicate, arguments) of `given<arity>`."""
    if any(r.negated for r in program.rules) or program.demand:
        raise RuleError("only positive rules, before any rewrite, can be stated as data")
    arities = sorted({len(a.args) for a in program.atoms()})
    holds = {k: f"holds{k}" for k in arities}
    tables: dict[str, list[tuple[str, ...]]] = {}
    names: dict[tuple, str] = {}
    rules = []
    for k in arities:
        args = tuple(Var(f"A{i}") for i in range(k + 1))
        rules.append(Rule(Atom(holds[k], args), (Atom(f"given{k}", args),), (), f"given{k}"))
    for rule in program.rules:
        numbered: dict[Var, Var] = {}
        for v in (v for a in (*rule.body, rule.head) for v in a.vars):
            numbered.setdefault(v, Var(f"V{len(numbered)}"))
        shape = tuple(tuple(numbered.get(t, t) if isinstance(t, Var) else t for t in a.args) for a in (rule.head, *rule.body))
        preds = tuple(Var(f"P{i}") for i in range(len(shape)))
        if shape not in names:
            names[shape] = f"shape{len(names) + 1}"
            atoms = [Atom(holds[len(args)], (p, *args)) for p, args in zip(preds, shape, strict=True)]
            rules.append(Rule(atoms[0], (Atom(names[shape], preds), *atoms[1:]), (), names[shape]))
        row = (rule.head.pred, *(a.pred for a in rule.body))
        rows = tables.setdefault(names[shape], [])
        if row not in rows:
            rows.append(row)
    return Shaped(Program(tuple(rules), tuple(Atom(f"given{len(f.args)}", (f.pred, *f.args)) for f in program.facts)), tables, holds)
