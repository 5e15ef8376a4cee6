"""Programs rewritten so that only what a query needs is derived.

`demand_rewrite` puts a demand atom in front of each rule and derives demands from the hypotheses to
the left of each derived hypothesis; with mode="subsuming", a demand is blocked while a more general
one already holds. `magic_rewrite` is the classical baseline, with answers per binding pattern, and
optionally with supplementary predicates. `tabled_rewrite` states memo tables relationally: calls
and answers per pattern, where consumers also read the tables that cover their call.
`focus_rewrite` puts a guard before hypotheses whose pattern should be covered, so that the more
general demand comes first; `choose_focus` finds them by comparing costs.
"""

from __future__ import annotations

from itertools import combinations, product

from .lang import Atom, Program, Rule, Var
from .patterns import annotate, binding_strings, bound_places, generalisations, more_general, query_string, subsuming_patterns, variant_patterns

#: What a predicate without arguments has in their place.
NO_ARGUMENT = (0,)


def demand_name(pred: str, string: str) -> str:
    return f"d_{pred}_{string}"


def _bound(atom: Atom, string: str) -> tuple:
    return atom.at(bound_places(string)) or NO_ARGUMENT


def demand_rewrite(program: Program, query: Atom, mode: str = "subsuming", criterion: str = "sound", schedule: str = "depth_first") -> Program:
    """The program whose plain (variant) or inflationary (subsuming) bottom-up evaluation answers the query."""
    patterns = variant_patterns(program, query) if mode == "variant" else subsuming_patterns(program, query, criterion, schedule)
    known = set(patterns)
    rules: list[Rule] = []
    for a in annotate(program, patterns):
        gate = Atom(demand_name(a.rule.head.pred, a.head), _bound(a.rule.head, a.head))
        rules.append(Rule(a.rule.head, (gate, *a.rule.body), a.rule.negated, f"{a.rule.origin}{a.head}"))
    demands: list[Rule] = []
    for rule in rules:
        for i, atom in enumerate(rule.body[1:], 1):
            string = binding_strings(Rule(rule.head, rule.body), "f" * len(rule.head.args))[i]
            if atom.pred not in program.derived:
                continue
            if (atom.pred, string) not in known:
                continue  # a pattern that was covered: its facts are asked for more generally
            blockers = ()
            if mode == "subsuming":
                blockers = tuple(Atom(demand_name(atom.pred, s), _bound(atom, s)) for p, s in patterns if p == atom.pred and more_general(s, string))
            demands.append(Rule(Atom(demand_name(atom.pred, string), _bound(atom, string)), rule.body[:i], blockers, f"{rule.origin}.{i}"))
    seed = Atom(demand_name(query.pred, query_string(query)), _bound(query, query_string(query)))
    out = Program(tuple(rules + demands), (*program.facts, seed), frozenset(demand_name(*p) for p in patterns), empty=program.empty)
    return prune_dead(out, seed)


def prune_dead(program: Program, seed: Atom) -> Program:
    """Without demand rules that restate their own body or that an unconditional fact blocks always, and without blockers nothing can satisfy."""
    derivable = program.derived | {f.pred for f in program.facts}
    rules = []
    for r in program.rules:
        if r.head in r.body or any(n in program.facts for n in r.negated):
            continue
        rules.append(Rule(r.head, r.body, tuple(n for n in r.negated if n.pred in derivable), r.origin))
    return program.but(rules=tuple(rules))


def _connected(atoms: list[Atom]) -> bool:
    """Whether shared variables join all the atoms that have any."""
    rest = [set(a.vars) for a in atoms if a.vars]
    have = rest.pop(0) if rest else set()
    while near := [s for s in rest if s & have]:
        have = have.union(*near)
        rest = [s for s in rest if not s & have]
    return not rest


def magic_rewrite(program: Program, query: Atom, supplementary: bool = False) -> tuple[Program, Atom]:
    """Adorned rules gated by magic predicates, and the adorned query.

    supplementary: prefixes of bodies are stored and shared, as soon as their hypotheses hang together; a prefix of unconnected ones would store their product.
    """
    patterns = variant_patterns(program, query)
    adorned = lambda a, s: Atom(f"{a.pred}_{s}", a.args) if a.pred in program.derived else a
    magic = lambda a, s: Atom(f"m_{a.pred}_{s}", _bound(a, s))
    rules: list[Rule] = []
    made: set[str] = set()
    for n, a in enumerate(annotate(program, patterns)):
        head = adorned(a.rule.head, a.head)
        body = [adorned(x, s) for x, s in zip(a.rule.body, a.strings, strict=True)]
        prefix: list[Atom] = [magic(a.rule.head, a.head)]
        for i, (atom, s) in enumerate(zip(a.rule.body, a.strings, strict=True)):
            if atom.pred in program.derived and magic(atom, s) not in prefix:
                rules.append(Rule(magic(atom, s), tuple(prefix), (), f"{a.rule.origin}{a.head}.m{i + 1}"))
            prefix.append(body[i])
            if supplementary and i + 1 < len(body) and _connected(prefix):
                later = {v for x in (head, *body[i + 1 :]) for v in x.vars}
                kept = tuple(v for v in dict.fromkeys(v for x in prefix for v in x.vars) if v in later)
                sup = Atom(f"sup_{n}_{i + 1}", kept or NO_ARGUMENT)
                made.add(sup.pred)
                rules.append(Rule(sup, tuple(prefix), (), f"{a.rule.origin}{a.head}.s{i + 1}"))
                prefix = [sup]
        rules.append(Rule(head, tuple(prefix), a.rule.negated, f"{a.rule.origin}{a.head}"))
    s = query_string(query)
    demand = frozenset(f"m_{p}_{t}" for p, t in patterns)
    return Program(tuple(rules), (*program.facts, magic(query, s)), demand, frozenset(made), empty=program.empty), adorned(query, s)


def tabled_rewrite(program: Program, query: Atom, mode: str = "subsuming", criterion: str = "sound", schedule: str = "depth_first", early_completion: bool = False) -> tuple[Program, Atom]:
    """Calls and answers per pattern. A consumer reads the table of its own pattern and, if subsuming, of every more general one.

    With early_completion, a ground call that has its answer derives nothing more and asks nothing more.
    """
    patterns = variant_patterns(program, query) if mode == "variant" else subsuming_patterns(program, query, criterion, schedule)
    known = set(patterns)
    call = lambda a, s: Atom(f"call_{a.pred}_{s}", _bound(a, s))
    rules: list[Rule] = []

    def tables(atom: Atom, string: str) -> list[Atom]:
        if atom.pred not in program.derived:
            return [atom]
        read = [string] if mode == "variant" else generalisations(string)
        return [Atom(f"t_{atom.pred}_{s}", atom.args) for s in read if (atom.pred, s) in known]

    for a in annotate(program, patterns):
        bodies: list[tuple[Atom, ...]] = [(call(a.rule.head, a.head),)]
        done = (Atom(f"t_{a.rule.head.pred}_{a.head}", a.rule.head.args),) if early_completion and "f" not in a.head else ()
        for i, (atom, s) in enumerate(zip(a.rule.body, a.strings, strict=True)):
            if (atom.pred, s) in known:
                blockers = tuple(call(atom, g) for p, g in patterns if p == atom.pred and more_general(g, s)) if mode == "subsuming" else ()
                rules += [Rule(call(atom, s), body, (*blockers, *done), f"{a.rule.origin}{a.head}.c{i + 1}") for body in bodies]
            bodies = [(*body, t) for body in bodies for t in tables(atom, s)]
        head = Atom(f"t_{a.rule.head.pred}_{a.head}", a.rule.head.args)
        rules += [Rule(head, body, (*a.rule.negated, *done), f"{a.rule.origin}{a.head}") for body in bodies]
    s = query_string(query)
    early = frozenset(f"t_{p}_{t}" for p, t in patterns if "f" not in t) if early_completion else frozenset()
    out = Program(tuple(rules), (*program.facts, call(query, s)), frozenset(f"call_{p}_{t}" for p, t in patterns), early=early, empty=program.empty)
    return prune_dead(out, call(query, s)), Atom(f"t_{query.pred}_{s}", query.args)


def focus_rewrite(program: Program, query: Atom, targets: dict[tuple[str, str], str], rules: set[int] | None = None) -> Program:
    """A guard before each hypothesis asked with a target pattern, over the arguments that the covering string binds.

    targets: (predicate, string) to the more general string that should come first. rules: numbers of the rules to treat; all if None.
    """
    patterns = variant_patterns(program, query)
    out: list[Rule] = []
    guards: list[Rule] = []
    taken = {a.pred for a in program.atoms()}
    names: dict[tuple, str] = {}
    heads = [h for _, h in sorted({(p != query.pred or s != query_string(query), (p, s)) for p, s in patterns})]
    for number, rule in enumerate(program.rules):
        wanted: dict[int, str] = {}
        if rules is None or number in rules:
            for pred, string in heads:
                if pred != rule.head.pred or (pred, string) in targets:
                    continue
                for j, (atom, s) in enumerate(zip(rule.body, binding_strings(rule, string), strict=True)):
                    if (atom.pred, s) in targets:
                        wanted[j] = targets[atom.pred, s]
        body: list[Atom] = []
        for j, atom in enumerate(rule.body):
            if j in wanted:
                places = bound_places(wanted[j])
                key = (atom.pred, places, tuple(isinstance(a, Var) for a in atom.args))
                if key not in names:
                    n = len(names) + 1
                    while f"guard{n}" in taken:
                        n += 1
                    names[key] = f"guard{n}"
                    taken.add(names[key])
                    fresh = tuple(Var(f"G{i}") for i in range(len(atom.args)))
                    guards.append(Rule(Atom(names[key], tuple(fresh[i] for i in places) or NO_ARGUMENT), (Atom(atom.pred, fresh),), (), names[key]))
                guard = Atom(names[key], atom.at(places) or NO_ARGUMENT)
                if guard not in body:
                    body.append(guard)
            body.append(atom)
        out.append(Rule(rule.head, tuple(body), rule.negated, rule.origin))
    return program.but(rules=tuple(out + guards))


def focus_candidates(program: Program, query: Atom, occurring: bool = True):
    """Sets of targets, smallest first: some patterns other than the query's, each covered by a more general one.

    occurring: the covering patterns are ones that the query leads to anyway; otherwise all that are more general.
    """
    patterns = subsuming_patterns(program, query)
    own = (query.pred, query_string(query))
    choices = {(p, s): [g for g in generalisations(s) if g != s and (not occurring or (p, g) in patterns)] for p, s in patterns if (p, s) != own}
    choices = {k: v for k, v in choices.items() if v}
    for n in range(1, len(choices) + 1):
        for keys in combinations(sorted(choices), n):
            for chosen in product(*[choices[k] for k in keys]):
                yield dict(zip(keys, chosen, strict=True))


def choose_focus(program: Program, query: Atom, stats: dict | None = None) -> dict[tuple[str, str], str]:
    """The targets whose rewritten program provably costs less (or, with measured stats, costs least); none if none does.

    All sets are tried. Those over patterns that occur anyway come first, and if one of them is lower, the query needn't be made more general than it asks.
    """
    from .cost import evaluate, origins, program_time, provably_lower

    if not any(True for _ in focus_candidates(program, query, False)):
        return {}
    known = origins(program)
    best, targets = program_time(program, query), {}
    for occurring in (True, False):
        for candidate in focus_candidates(program, query, occurring):
            new = program_time(focus_rewrite(program, query, candidate), query)
            better = evaluate(new, stats) < evaluate(best, stats) if stats is not None else provably_lower(new, best, known)
            if better:
                best, targets = new, candidate
        if targets:
            break
    return targets
