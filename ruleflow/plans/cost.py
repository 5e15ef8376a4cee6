"""Symbolic cost of annotated rules: time as invocations times local work, space as table entries.

A cost is a sum of products. Factors are sizes of a relation: its facts, the largest number of
values of some arguments for fixed others (fan-out), the number of values of an argument, and the
number of constants that exist (universe). Products are sorted tuples of factors; constants vanish.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import permutations

from .lang import Atom, Program, Var
from .patterns import annotate, bound_places, query_string, subsuming_patterns, variant_patterns


@dataclass(frozen=True, order=True)
class Factor:
    """kind: size, fan, values, universe. Arguments count from 1."""

    kind: str
    pred: str = ""
    free: tuple[int, ...] = ()
    bound: tuple[int, ...] = ()

    def __repr__(self) -> str:
        places = ",".join(map(str, self.free))
        if self.kind == "size":
            return f"#{self.pred}"
        if self.kind == "fan":
            return f"#{self.pred}.{places}/{','.join(map(str, self.bound))}"
        return f"#{self.pred}.{places}" if self.kind == "values" else "universe"


Product = tuple[Factor, ...]
Cost = frozenset[Product]


def hypothesis_factor(atom: Atom, string: str) -> Product:
    """What one look-up with this pattern can return."""
    free = tuple(i + 1 for i, c in enumerate(string) if c == "f")
    bound = tuple(i + 1 for i, c in enumerate(string) if c == "b")
    if not free:
        return ()
    return (Factor("size", atom.pred),) if not bound else (Factor("fan", atom.pred, free, bound),)


def local_work(strings, body) -> Product:
    return tuple(sorted(f for a, s in zip(body, strings, strict=True) for f in hypothesis_factor(a, s)))


def _sources(program: Program, query: Atom, annotated) -> dict[tuple[str, str, int], set[Product]]:
    """For each (predicate, pattern, bound place): where its values come from, as factors or () for the query's constants."""
    out: dict[tuple[str, str, int], set[Product]] = {}
    passes: dict[tuple[str, str, int], set[tuple[str, str, int]]] = {}
    for i in bound_places(query_string(query)):
        out.setdefault((query.pred, query_string(query), i), set()).add(())
    for a in annotated:
        head_vars = {a.rule.head.args[i]: i for i in bound_places(a.head) if isinstance(a.rule.head.args[i], Var)}
        for j, (atom, s) in enumerate(zip(a.rule.body, a.strings, strict=True)):
            if atom.pred not in program.derived:
                continue
            for i in bound_places(s):
                key, term = (atom.pred, s, i), atom.args[i]
                if not isinstance(term, Var):
                    out.setdefault(key, set()).add(())
                elif term in head_vars:
                    passes.setdefault(key, set()).add((a.rule.head.pred, a.head, head_vars[term]))
                else:
                    left = next(x for x in a.rule.body[:j] if term in x.vars)
                    out.setdefault(key, set()).add((Factor("values", left.pred, (left.args.index(term) + 1,)),))
    changed = True
    while changed:
        changed = False
        for key, origins in passes.items():
            for o in origins:
                more = out.get(o, set()) - out.setdefault(key, set())
                if more:
                    out[key] |= more
                    changed = True
    return out


def _upper(program: Program, products: set[Product]) -> Product:
    """One factor for a bound argument: values known to come from one place, else any constant."""
    real = {p for p in products if p}
    if not real:
        return ()
    return next(iter(real)) if len(real) == 1 else (Factor("universe"),)


def invocations(program: Program, query: Atom, annotated, pred: str, string: str) -> Product:
    sources = _sources(program, query, annotated)
    out: list[Factor] = []
    for i in bound_places(string):
        out += _upper(program, sources.get((pred, string, i), set()))
    return tuple(sorted(out))


def program_time(program: Program, query: Atom, mode: str = "subsuming") -> Cost:
    patterns = variant_patterns(program, query) if mode == "variant" else subsuming_patterns(program, query)
    annotated = annotate(program, patterns)
    return frozenset(tuple(sorted((*local_work(a.strings, a.rule.body), *invocations(program, query, annotated, a.rule.head.pred, a.head)))) for a in annotated)


def program_space(program: Program, query: Atom, mode: str = "subsuming") -> Cost:
    """Table entries of each pattern times the facts of one."""
    patterns = variant_patterns(program, query) if mode == "variant" else subsuming_patterns(program, query)
    annotated = annotate(program, patterns)
    out = []
    for pred, string in patterns:
        per = hypothesis_factor(Atom(pred, tuple(Var(f"X{i}") for i in range(len(string)))), string)
        out.append(tuple(sorted((*per, *invocations(program, query, annotated, pred, string)))))
    return frozenset(out)


def origins(program: Program) -> dict[tuple[str, int], set[tuple[str, int]]]:
    """For each argument (from 1) of a derived predicate, the arguments of base predicates that all its values come from; constants come from ("", 0)."""
    out: dict[tuple[str, int], set[tuple[str, int]]] = {(r.head.pred, i + 1): set() for r in program.rules for i in range(len(r.head.args))}
    before = None
    while before != out:
        before = {k: set(v) for k, v in out.items()}
        for rule in program.rules:
            for i, term in enumerate(rule.head.args):
                if not isinstance(term, Var):
                    out[rule.head.pred, i + 1].add(("", 0))
                    continue
                places = [(a.pred, a.args.index(term) + 1) for a in rule.body if term in a.vars]
                given = [x for x in places if x[0] not in program.derived]
                out[rule.head.pred, i + 1] |= {given[0]} if given else out.get(places[0], {places[0]})
    return out


def at_most(a: Factor, b: Factor, known: dict | None = None) -> bool:
    """a <= b for any data: fan-out and values of a relation against its size, values against those of the argument they all come from, all against the universe."""
    if a == b:
        return True
    single = a.kind == "values" or a.kind == "fan" and len(a.free) == 1
    if b.kind == "universe":
        return single
    if b.kind == "size":
        return a.pred == b.pred and a.kind in ("fan", "values")
    if b.kind == "values" and single:
        return a.pred == b.pred and a.free == b.free or (known or {}).get((a.pred, a.free[0])) == {(b.pred, b.free[0])}
    return False


def dominated(a: Product, b: Product, known: dict | None = None) -> bool:
    """Whether a's factors fit under different factors of b. A size also fits under the values of some arguments times the fan-out of the others."""
    if not a:
        return True
    first, rest = a[0], a[1:]
    for i, x in enumerate(b):
        if at_most(first, x, known) and dominated(rest, b[:i] + b[i + 1 :], known):
            return True
    if first.kind == "size":
        for x, y in permutations(b, 2):
            if x.kind == "values" and y.kind == "fan" and x.pred == y.pred == first.pred and y.bound == x.free:
                left = list(b)
                left.remove(x)
                left.remove(y)
                if dominated(rest, tuple(left), known):
                    return True
    return False


def provably_lower(new: Cost, old: Cost, known: dict | None = None) -> bool:
    """Each product of new is under one of old, and some product of old is under none of new."""
    return all(any(dominated(n, o, known) for o in old) for n in new) and any(not any(dominated(o, n, known) for n in new) for o in old)


def evaluate(cost: Cost, stats: dict[Factor, float]) -> float:
    """The cost with measured sizes; a factor that wasn't measured counts as the universe, or as 1."""
    total = 0.0
    for product in cost:
        n = 1.0
        for f in product:
            n *= stats.get(f, stats.get(Factor("universe"), 1.0))
        total += n
    return total


def lookups(string: str, mode: str = "subsuming") -> int:
    """Tables to look into for one call: its own, and in subsuming mode one for each set of its bound arguments left free."""
    return 2 ** string.count("b") if mode == "subsuming" else 1


def beats_variant(program: Program, query: Atom) -> list[tuple[int, int]]:
    """(rule, hypothesis) pairs for which covered subqueries make subsuming methods asymptotically better, if they outnumber their answers:

    the rule answers a query that covers a subquery from its own body, and the extra bound places of that subquery bind no variable of the rule's first hypothesis.
    """
    covered = []
    kept = set(subsuming_patterns(program, query))
    for a in annotate(program, list(kept)):
        for j, (atom, s) in enumerate(zip(a.rule.body, a.strings, strict=True)):
            if atom.pred == a.rule.head.pred and (atom.pred, s) not in kept and s != a.head:
                extra = {a.rule.head.args[i] for i in bound_places(s) if a.head[i] == "f"}
                if not extra & set(a.rule.body[0].vars):
                    covered.append((a.number, j + 1))
    return covered
