"""Rules, atoms and programs; a small text grammar; validation; the dependency graph.

Grammar: ``kin(X, Y) <- fam(U, V), kin(U, X), kin(V, Y), not seen(X).`` Names that begin with a
capital letter are variables; numbers and quoted strings are constants; ``%`` begins a comment; a
rule without a body is a fact and must be ground; ``? kin(7, Y).`` is a query.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace


class RuleError(ValueError):
    """A program that can't be evaluated as written."""


@dataclass(frozen=True, order=True)
class Var:
    name: str

    def __repr__(self) -> str:
        return self.name


Term = Var | int | float | str | bool


@dataclass(frozen=True)
class Atom:
    pred: str
    args: tuple[Term, ...]

    @property
    def vars(self) -> tuple[Var, ...]:
        return tuple(dict.fromkeys(a for a in self.args if isinstance(a, Var)))

    def at(self, places) -> tuple[Term, ...]:
        return tuple(self.args[i] for i in places)

    def __repr__(self) -> str:
        return f"{self.pred}({', '.join(map(repr, self.args))})"


@dataclass(frozen=True)
class Rule:
    head: Atom
    body: tuple[Atom, ...]
    negated: tuple[Atom, ...] = ()
    origin: str = ""

    def __repr__(self) -> str:
        return f"{self.head} <- {', '.join([*map(repr, self.body), *(f'not {n}' for n in self.negated)])}"


@dataclass(frozen=True)
class Program:
    rules: tuple[Rule, ...]
    facts: tuple[Atom, ...] = ()
    #: Predicates of demands, in the sense of scheduling: they go first.
    demand: frozenset[str] = frozenset()
    #: Predicates made by splitting rules; they count as space only.
    split: frozenset[str] = frozenset()
    #: Answers whose presence ends work early: like demands, they may be negated while they still grow.
    early: frozenset[str] = frozenset()
    #: Predicates declared without rules, facts or table: nothing holds for them.
    empty: frozenset[str] = frozenset()

    @property
    def derived(self) -> frozenset[str]:
        return frozenset(r.head.pred for r in self.rules)

    @property
    def arity(self) -> dict[str, int]:
        return {a.pred: len(a.args) for a in self.atoms()}

    def atoms(self):
        for r in self.rules:
            yield from (r.head, *r.body, *r.negated)
        yield from self.facts

    def rules_of(self, pred: str) -> list[tuple[int, Rule]]:
        return [(i, r) for i, r in enumerate(self.rules) if r.head.pred == pred]

    def but(self, **changes) -> Program:
        return replace(self, **changes)


@dataclass
class _Reader:
    tokens: list[str]
    at: int = 0
    anonymous: int = 0
    queries: list[Atom] = field(default_factory=list)

    def take(self, expected: str | None = None) -> str:
        if self.at >= len(self.tokens):
            raise RuleError("the text ends too early")
        token = self.tokens[self.at]
        self.at += 1
        if expected and token != expected:
            raise RuleError(f"expected {expected!r}, found {token!r}")
        return token

    def peek(self) -> str:
        return self.tokens[self.at] if self.at < len(self.tokens) else ""

    def term(self) -> Term:
        token = self.take()
        if token[0] in "'\"":
            return token[1:-1]
        if re.fullmatch(r"-?\d+", token):
            return int(token)
        if re.fullmatch(r"-?\d+\.\d+", token):
            return float(token)
        if token == "_":
            self.anonymous += 1
            return Var(f"_{self.anonymous}")
        if token[0].isupper() or token[0] == "_":
            return Var(token)
        if token in ("true", "false"):
            return token == "true"
        raise RuleError(f"{token!r} is no term: quote strings, capitalise variables")

    def atom(self) -> Atom:
        name = self.take()
        if not re.fullmatch(r"[a-z]\w*", name):
            raise RuleError(f"{name!r} is no predicate")
        args: list[Term] = []
        self.take("(")
        while self.peek() != ")":
            args.append(self.term())
            if self.peek() == ",":
                self.take()
        self.take(")")
        return Atom(name, tuple(args))


def parse(text: str) -> tuple[Program, list[Atom]]:
    """The program of a text, and its queries."""
    text = re.sub(r"%[^\n]*", "", text)
    tokens = re.findall(r"'[^']*'|\"[^\"]*\"|<-|-?\d+\.\d+|-?\d+|\w+|[(),.?]|\S", text)
    reader, rules, facts = _Reader(tokens), [], []
    while reader.peek():
        if reader.peek() == "?":
            reader.take()
            reader.queries.append(reader.atom())
            reader.take(".")
            continue
        head = reader.atom()
        body, negated = [], []
        if reader.peek() == "<-":
            reader.take()
            while True:
                if reader.peek() == "not":
                    reader.take()
                    negated.append(reader.atom())
                else:
                    body.append(reader.atom())
                if reader.peek() != ",":
                    break
                reader.take()
            rules.append(Rule(head, tuple(body), tuple(negated), f"r{len(rules) + 1}"))
        else:
            facts.append(head)
        reader.take(".")
    program = Program(tuple(rules), tuple(facts))
    validate(program, reader.queries)
    return program, reader.queries


def validate(program: Program, queries: list[Atom] = ()) -> Program:
    """Safety, ground facts, one arity for each predicate; RuleError otherwise."""
    arity: dict[str, int] = {}
    for atom in [*program.atoms(), *queries]:
        if arity.setdefault(atom.pred, len(atom.args)) != len(atom.args):
            raise RuleError(f"{atom.pred} has {arity[atom.pred]} and {len(atom.args)} arguments")
    for fact in program.facts:
        if fact.vars:
            raise RuleError(f"the fact {fact} has variables")
    for rule in program.rules:
        bound = {v for a in rule.body for v in a.vars}
        if free := set(rule.head.vars) - bound:
            raise RuleError(f"{sorted(free)} of the head of {rule} occur in no positive hypothesis")
        if free := {v for n in rule.negated for v in n.vars} - bound:
            raise RuleError(f"{sorted(free)} of a negated hypothesis of {rule} occur in no positive one")
        if not rule.body:
            raise RuleError(f"{rule} has no positive hypothesis")
    return program


def dependencies(program: Program) -> dict[str, set[str]]:
    """What each derived predicate's rules use."""
    uses: dict[str, set[str]] = {p: set() for p in program.derived}
    for rule in program.rules:
        uses[rule.head.pred] |= {a.pred for a in (*rule.body, *rule.negated)}
    return uses


def components(program: Program) -> list[frozenset[str]]:
    """Strongly connected sets of derived predicates, used ones first."""
    uses, order, low, stack, out = dependencies(program), {}, {}, [], []
    held: set[str] = set()
    for root in sorted(uses):
        work = [root] if root not in order else []
        rest: dict[str, list[str]] = {}
        while work:  # depth first without recursion, since chains of rules may be long
            p = work[-1]
            if p not in order:
                order[p] = low[p] = len(order)
                stack.append(p)
                held.add(p)
                rest[p] = sorted(uses[p] & uses.keys(), reverse=True)
            if rest[p]:
                q = rest[p].pop()
                if q not in order:
                    work.append(q)
                elif q in held:
                    low[p] = min(low[p], order[q])
                continue
            work.pop()
            if work:
                low[work[-1]] = min(low[work[-1]], low[p])
            if low[p] == order[p]:
                group = set()
                while p not in group:
                    group.add(stack.pop())
                held -= group
                out.append(frozenset(group))
    return out


def without_dead(program: Program) -> Program:
    """Without rules that need a fact of a predicate declared empty, or of one that has no rules left."""
    dead = set(program.empty)
    while dead:
        rules = tuple(r for r in program.rules if not any(a.pred in dead for a in r.body))
        smaller = program.but(rules=rules)
        dead = program.derived - smaller.derived - {f.pred for f in program.facts}
        program = smaller
    return program


def ranks(program: Program) -> dict[str, int]:
    """The place of each derived predicate's component, used ones first."""
    return {p: n for n, group in enumerate(components(program)) for p in group}


def strata(program: Program) -> list[tuple[Rule, ...]]:
    """Rules in groups that are evaluated one after the other, so that a negated derived predicate is complete before it is tested."""
    rank = ranks(program)
    level: dict[str, int] = {}
    for group in components(program):
        mine = [r for r in program.rules if r.head.pred in group]
        if bad := [r for r in mine if any(n.pred in group for n in r.negated)]:
            raise RuleError(f"{bad[0]} negates a predicate that depends on its head")
        below = [level[a.pred] for r in mine for a in r.body if a.pred in level] + [level[n.pred] + 1 for r in mine for n in r.negated if n.pred in level]
        level |= dict.fromkeys(group, max(below, default=0))
    return [tuple(r for r in program.rules if level[r.head.pred] == k) for k in range(max(level.values(), default=-1) + 1)] if rank else []


def merge_queries(program: Program, queries: list[Atom], name: str = "asked") -> tuple[Program, Atom]:
    """One query for several, by a rule whose hypotheses they are."""
    variables = tuple(dict.fromkeys(v for q in queries for v in q.vars))
    head = Atom(name, variables or (0,))
    return validate(program.but(rules=(*program.rules, Rule(head, tuple(queries), (), "merged")))), head


def substitute(atom: Atom, theta: dict[Var, Term]) -> Atom:
    return Atom(atom.pred, tuple(theta.get(a, a) if isinstance(a, Var) else a for a in atom.args))


def subsumes(general: Atom, special: Atom) -> bool:
    """Whether some substitution of general's variables gives special."""
    if general.pred != special.pred or len(general.args) != len(special.args):
        return False
    theta: dict[Var, Term] = {}
    for g, s in zip(general.args, special.args, strict=True):
        if isinstance(g, Var):
            if theta.setdefault(g, s) != s:
                return False
        elif g != s:
            return False
    return True


def is_variant(a: Atom, b: Atom) -> bool:
    """Equal up to renaming of variables."""
    return subsumes(a, b) and subsumes(b, a)
