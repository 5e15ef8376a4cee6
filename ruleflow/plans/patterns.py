"""Which arguments are bound when a hypothesis is asked: patterns, and the rules copied for them.

A pattern is a predicate with a string over b (bound) and f (free). Variant patterns are all that
occur. Subsuming patterns leave out those that a pattern sure to be asked earlier already covers.

`criterion="sound"` accepts cover only where every fact asked for is certain to be asked more
generally: by an all-free pattern, by one whose bound arguments are the same constants, or by an
earlier hypothesis of the same rule (or a guard made from it) on the very same terms.
`criterion="literal"` is the coarser test by sets of arguments and of hypotheses to the left; it
loses answers, and is there to show that.

Schedules differ in what is sure to be asked. depth_first: the first hypothesis of a rule for a
pattern that is itself sure. local: the same for any rule whose conclusion is sure. batched: the
query, and the first hypothesis of its first rule.
"""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass

from .lang import Atom, Program, Rule, Var


@dataclass(frozen=True)
class Pattern:
    """The place-th hypothesis (from 1) of rule number `rule` (-1: the query), asked with `string`."""

    pred: str
    string: str
    place: int
    rule: int
    sure: bool
    head: str = ""
    atom: Atom | None = None


@dataclass(frozen=True)
class AnnotatedRule:
    rule: Rule
    number: int
    head: str
    strings: tuple[str, ...]

    def __repr__(self) -> str:
        body = ", ".join(f"{a.pred}_{s}{a.args}" for a, s in zip(self.rule.body, self.strings, strict=True))
        return f"{self.rule.head.pred}_{self.head}{self.rule.head.args} <- {body}"


def query_string(query: Atom) -> str:
    return "".join("f" if isinstance(a, Var) else "b" for a in query.args)


def binding_strings(rule: Rule, head: str) -> tuple[str, ...]:
    """The string of each hypothesis when the head is asked with `head`."""
    bound = {a for a, c in zip(rule.head.args, head, strict=True) if c == "b" and isinstance(a, Var)}
    out = []
    for atom in rule.body:
        out.append("".join("b" if not isinstance(a, Var) or a in bound else "f" for a in atom.args))
        bound |= set(atom.vars)
    return tuple(out)


def more_general(a: str, b: str) -> bool:
    """Whether string a properly subsumes b: different, and free or equal in every place."""
    return a != b and len(a) == len(b) and all(x == "f" or x == y for x, y in zip(a, b, strict=True))


def generalisations(string: str) -> list[str]:
    """All strings more general than this one or equal to it, 2 to the number of bound places."""
    out = [""]
    for c in string:
        out = [s + x for s in out for x in ("fb" if c == "b" else "f")]
    return out


def bound_places(string: str) -> tuple[int, ...]:
    return tuple(i for i, c in enumerate(string) if c == "b")


def variant_patterns(program: Program, query: Atom) -> list[tuple[str, str]]:
    """(predicate, string) of every subquery that can occur, in the order found."""
    found = {(query.pred, query_string(query)): None}
    todo = deque(found)
    while todo:
        pred, string = todo.popleft()
        for _, rule in program.rules_of(pred):
            for atom, s in zip(rule.body, binding_strings(rule, string), strict=True):
                if atom.pred in program.derived and (atom.pred, s) not in found:
                    found[atom.pred, s] = None
                    todo.append((atom.pred, s))
    return list(found)


def _covers_soundly(program: Program, old: Pattern, new: Pattern) -> bool:
    if old.sure and "b" not in old.string:
        return True
    places = bound_places(old.string)
    if not all(new.string[i] == "b" for i in places):
        return False
    if old.sure and old.atom and all(not isinstance(old.atom.args[i], Var) and old.atom.args[i] == new.atom.args[i] for i in places):
        return True
    return False


def _covered_in_rule(program: Program, rule: Rule, strings: tuple[str, ...], place: int) -> bool:
    """Whether an earlier hypothesis of the rule, or the one a guard there stands for, asks more generally on the very same terms."""
    new, string = rule.body[place], strings[place]
    for atom, s in zip(rule.body[:place], strings[:place], strict=True):
        asked = [(atom, s)]
        guards = program.rules_of(atom.pred)
        if len(guards) == 1 and len(guards[0][1].body) == 1 and not guards[0][1].negated:
            guard = guards[0][1]
            theta = {h: a for h, a in zip(guard.head.args, atom.args, strict=True) if isinstance(h, Var)}
            inner = guard.body[0]
            asked.append((Atom(inner.pred, tuple(theta.get(a, a) if isinstance(a, Var) else a for a in inner.args)), binding_strings(guard, s)[0]))
        for earlier, e in asked:
            if earlier.pred == new.pred and more_general(e, string) and all(earlier.args[i] == new.args[i] for i in bound_places(e)):
                return True
    return False


def _covers_literally(program: Program, old: Pattern, new: Pattern) -> bool:
    if not old.sure:
        return False
    if "b" not in old.string:
        return True
    left = lambda p: set(program.rules[p.rule].body[: p.place - 1]) if p.rule >= 0 else set()
    return all(new.string[i] == "b" for i in bound_places(old.string)) and left(old) <= left(new)


def subsuming_patterns(program: Program, query: Atom, criterion: str = "sound", schedule: str = "depth_first") -> list[tuple[str, str]]:
    """(predicate, string) of the subqueries that nothing sure to be asked covers."""
    start = Pattern(query.pred, query_string(query), 1, -1, True, "", query)
    found, todo = [start], deque([start])
    while todo:
        now = todo.popleft()
        for order, (number, rule) in enumerate(program.rules_of(now.pred)):
            strings = binding_strings(rule, now.string)
            for j, (atom, s) in enumerate(zip(rule.body, strings, strict=True)):
                if atom.pred not in program.derived:
                    continue
                sure = now.sure and j == 0
                if schedule == "batched":
                    sure = now is start and j == 0 and order == 0
                elif schedule not in ("depth_first", "local"):
                    raise ValueError(f"no schedule {schedule!r}")
                new = Pattern(atom.pred, s, j + 1, number, sure, now.string, atom)
                covers = _covers_literally if criterion == "literal" else _covers_soundly
                same = [p for p in found if p.pred == new.pred]
                if any(p.string == s and (p.sure or not sure) for p in same) or any(p.string != s and covers(program, p, new) for p in same):
                    continue
                if criterion == "sound" and _covered_in_rule(program, rule, strings, j):
                    continue
                found.append(new)
                todo.append(new)
    return list(dict.fromkeys((p.pred, p.string) for p in found))


def annotate(program: Program, patterns: list[tuple[str, str]]) -> list[AnnotatedRule]:
    """A copy of each rule for each pattern of its head; hypotheses keep the string they are asked with, even where no pattern has it."""
    return [AnnotatedRule(rule, number, string, binding_strings(rule, string)) for pred, string in patterns for number, rule in program.rules_of(pred)]
