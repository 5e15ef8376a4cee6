"""The order in which a rule's hypotheses are joined, shared by both ways of evaluation."""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache

from .lang import Program, Rule, Var


@dataclass(frozen=True)
class Step:
    """One hypothesis to join: its place, the variables it shares with what is joined already, and the variables still wanted afterwards."""

    place: int
    on: tuple[Var, ...]
    later: frozenset[Var]


@lru_cache(maxsize=65_536)
def join_steps(rule: Rule, start: int, late: frozenset[str] = frozenset()) -> tuple[frozenset[Var], tuple[Step, ...]]:
    """The variables that occur more than once, and the other hypotheses in order: those with no new variable first, then those that share most.

    Hypotheses of `late` predicates that have new variables wait for the others that share a variable."""
    uses: dict[Var, int] = {}
    for atom in (rule.head, *rule.body, *rule.negated):
        for v in atom.vars:
            uses[v] = uses.get(v, 0) + 1
    needed = frozenset(v for v, n in uses.items() if n > 1)
    have = set(rule.body[start].vars) & needed
    rest = [i for i in range(len(rule.body)) if i != start]
    steps = []
    while rest:
        shared = {i: tuple(v for v in rule.body[i].vars if v in have) for i in rest}
        place = max(rest, key=lambda i: (len(shared[i]) == len(set(rule.body[i].vars) & needed), bool(shared[i]), rule.body[i].pred not in late, len(shared[i]), -i))
        rest.remove(place)
        later = frozenset(v for k in rest for v in rule.body[k].vars) | frozenset(v for a in (rule.head, *rule.negated) for v in a.vars)
        steps.append(Step(place, shared[place], later))
        have |= set(rule.body[place].vars) & needed
    return needed, tuple(steps)


def layouts(program: Program) -> frozenset[tuple[str, tuple[int, ...]]]:
    """(predicate, places) of every look-up by some, not all, arguments: each is one more map over the predicate's facts."""
    derived, out = program.derived | {f.pred for f in program.facts}, set()
    for rule in program.rules:
        for start in [i for i, a in enumerate(rule.body) if a.pred in derived] or [0]:
            for step in join_steps(rule, start)[1]:
                atom = rule.body[step.place]
                places = tuple(i for i, a in enumerate(atom.args) if not isinstance(a, Var) or a in step.on)
                if 0 < len(places) < len(atom.args):
                    out.add((atom.pred, places))
    return frozenset(out)
