"""Set-at-a-time bottom-up evaluation: semi-naive waves of joins, with inflationary negation.

A wave takes waiting facts, joins them with the facts taken before, and stores what is new. Each
combination of facts fires once: where several hypotheses of a rule have new facts, positions to
the left of the chosen one see old and new facts, those to the right only old ones.

order="demand_first" takes the oldest demands while there are any, then the other facts of the first
component that has some; order="any" takes everything at once. Negated hypotheses are tested against all that is known at
that moment, and demands of one wave against the more general demands of the same wave first, so
two demands never block each other.

Joins start from the new facts and go on with hypotheses that share variables; a hypothesis that
shares none is a planned product and counted as such. Catalyst picks each join's strategy; sizes
of generations are known from their files.
"""

from __future__ import annotations

import time
from collections.abc import Mapping
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.joins import join_steps, layouts
from ..plans.lang import Atom, Program, Rule, RuleError, Var, ranks, validate
from .onetask import choose
from .relations import LARGE_GENERATION, Manifest, Relation, columns, forget_at_exit, infer_types, stored, write_wave


@dataclass
class Metrics:
    """firings: body matches before duplicates go. inferred: facts per predicate. maps: elements of the maps that look-ups by some arguments need. waves, products, seconds; engine: waves or task."""

    firings: dict[str, int] = field(default_factory=dict)
    inferred: dict[str, int] = field(default_factory=dict)
    demands: int = 0
    maps: int = 0
    waves: int = 0
    products: int = 0
    seconds: float = 0.0
    engine: str = "waves"
    #: Facts handed to partial matches by the hypotheses that were looked up; exact where firings are counted.
    returns: int = 0

    @property
    def all_firings(self) -> int:
        return sum(self.firings.values())

    @property
    def inserts(self) -> int:
        """Answers stored in memo tables, for the tabled methods."""
        return sum(n for p, n in self.inferred.items() if p.startswith("t_"))

    @property
    def space(self) -> int:
        return sum(self.inferred.values()) + self.maps


@dataclass
class EvalResult:
    answers: DataFrame
    relations: Mapping[str, DataFrame]
    metrics: Metrics


def _name(v: Var) -> str:
    return f"v_{v.name}"


def scan_atom(df: DataFrame, atom: Atom, needed: set[Var]) -> DataFrame:
    """The rows that fit the atom's constants and repeated variables, as columns of its needed variables."""
    first: dict[Var, int] = {}
    for i, a in enumerate(atom.args):
        if not isinstance(a, Var):
            df = df.where(F.col(f"c{i}") == F.lit(a))
        elif a in first:
            df = df.where(F.col(f"c{i}") == F.col(f"c{first[a]}"))
        else:
            first[a] = i
    kept = [v for v in first if v in needed]
    return df.select(*[F.col(f"c{first[v]}").alias(_name(v)) for v in kept]) if kept else df.select(F.lit(1).alias("_")).limit(1)


class Evaluation:
    """One program over bound base relations."""

    def __init__(self, spark: SparkSession, program: Program, base: dict[str, DataFrame], order: str = "demand_first", negation: str = "inflationary", count_firings: bool = True, max_waves: int = 10_000, growing: frozenset[str] = frozenset(), store_base: bool = True, state: str | None = None):
        if negation != "inflationary" and any(r.negated for r in program.rules):
            raise RuleError("only inflationary negation is defined for these programs")
        if missing := {a.pred for r in program.rules for a in (*r.body, *r.negated)} - program.derived - set(base) - {f.pred for f in program.facts}:
            raise RuleError(f"no rules, facts or table for {sorted(missing)}")
        if loose := {n.pred for r in program.rules for n in r.negated} & program.derived - program.demand - program.early:
            raise RuleError(f"{sorted(loose)} have rules and are negated; solve() evaluates such programs stratum by stratum")
        for p in program.derived & set(base):
            raise RuleError(f"{p} has rules and a table; name the table otherwise")
        self.spark, self.program, self.order, self.count, self.max_waves = spark, validate(program), order, count_firings, max_waves
        self.types, self.rank = infer_types(program, base), ranks(program)
        self.base = {p: df.toDF(*columns(len(df.columns))) for p, df in base.items()}
        if store_base:  # every wave reads the tables, so what derives them runs once; plain scans stay where they lie
            self.base = {p: df if p in growing else stored(df) for p, df in self.base.items()}
        inner = program.derived | {f.pred for f in program.facts if f.pred not in base} | growing
        self.relations = {p: Relation(spark, p, self.types[p]) for p in sorted(inner)}
        self.metrics = Metrics()
        self.manifest = Manifest(spark, state) if state else None
        self.resumed = self.manifest.load() if self.manifest else None
        if self.resumed:
            for p, r in self.relations.items():
                r.restore(self.resumed["relations"][p])
            self.metrics.waves = self.resumed["waves"]
        for p in growing:  # tables that get more rows later are relations, whose rows wait to be taken
            self._append(p, self.base.pop(p), self.metrics.waves)

    def _commit(self) -> None:
        """The state after a step. Without a manifest the stored folders go when the session ends."""
        if self.manifest:
            self.manifest.save({"waves": self.metrics.waves, "relations": {p: r.state() for p, r in self.relations.items()}})
        else:
            for r in self.relations.values():
                while r.made:
                    forget_at_exit(self.spark, r.made.pop())

    def _source(self, pred: str, new: dict[str, DataFrame], version: str) -> DataFrame | None:
        if pred not in self.relations:
            return self.base[pred]
        if version == "new":
            return new.get(pred)
        old = self.relations[pred].processed()
        if version == "old" or pred not in new:
            return old
        return new[pred] if old is None else old.unionByName(new[pred])

    def _body(self, rule: Rule, sources: list[DataFrame | None], start: int) -> tuple[DataFrame | None, list[DataFrame]]:
        """Matches of the body (None where a source has no facts yet), and what each look-up before that handed on."""
        needed, steps = join_steps(rule, start)
        left, handed, whole = scan_atom(sources[start], rule.body[start], needed), [], all(s is not None for s in sources)
        for step in steps:
            if sources[step.place] is None:
                break
            right, on = scan_atom(sources[step.place], rule.body[step.place], needed), [_name(v) for v in step.on]
            if "_" in left.columns:
                left = left.drop("_") if len(left.columns) > 1 else left
            if on:
                left = left.join(right.drop("_"), on)
            else:
                self.metrics.products += whole  # each side first loses what only it uses, and its duplicates
                kept = [c for c in left.columns if c in {_name(v) for v in step.later} | set(right.columns)]
                left = left.select(*kept).distinct() if kept else left.select(F.lit(1).alias("_l")).limit(1)
                left = left.crossJoin(right.distinct()).drop("_l")
            handed.append(left)
        return left if whole else None, handed

    def _outputs(self, rule: Rule, new: dict[str, DataFrame] | None) -> list[DataFrame]:
        """Heads that the rule derives from new facts (None: from base relations alone)."""
        derived = [i for i, a in enumerate(rule.body) if a.pred in self.relations]
        starts = [0] if new is None else [i for i in derived if rule.body[i].pred in new]
        out = []
        for start in starts:
            sources = []
            for i, atom in enumerate(rule.body):
                version = "new" if i == start else "both" if i < start else "old"
                sources.append(self._source(atom.pred, new or {}, version))
            if any(s is None for s in sources) and not self.count:
                continue
            rows, handed = self._body(rule, sources, start)
            if self.count:  # counts of their own: adaptive plans drop observed nodes below joins, and their rows with them
                self._fired(rule, rows, handed)
            if rows is None:
                continue
            for n in rule.negated:
                if n.pred in self.relations:
                    rows = self._unless(rows, [F.col(_name(a)) if isinstance(a, Var) else F.lit(a) for a in n.args], self.relations[n.pred].known())
                else:
                    rows = self._unless(rows, [F.col(_name(a)) if isinstance(a, Var) else F.lit(a) for a in n.args], self.base[n.pred])
            out.append(self.head_rows(rule, rows))
        return out

    def _fired(self, rule: Rule, rows: DataFrame | None, handed: list[DataFrame]) -> None:
        label = rule.origin or repr(rule)
        counts = [df.agg(F.count(F.lit(1)).alias("n"), F.lit(k).alias("k")) for k, df in enumerate(handed or ([] if rows is None else [rows]))]
        found = {r["k"]: r["n"] for r in reduce(DataFrame.unionByName, counts).collect()} if counts else {}
        if rows is not None:  # the last look-up hands on the matches
            self.metrics.firings[label] = self.metrics.firings.get(label, 0) + found[max(found)]
        if handed:
            self.metrics.returns += sum(found.values())

    def head_rows(self, rule: Rule, rows: DataFrame) -> DataFrame:
        """The rule's conclusions from matches of its body."""
        kinds = self.types[rule.head.pred]
        return rows.select(*[(F.col(_name(a)) if isinstance(a, Var) else F.lit(a)).cast(k).alias(c) for a, k, c in zip(rule.head.args, kinds, columns(len(kinds)), strict=True)])

    @staticmethod
    def _unless(rows: DataFrame, terms, facts: DataFrame | None) -> DataFrame:
        if facts is None:
            return rows
        other = facts.toDF(*[f"n{i}" for i in range(len(terms))])
        return rows.join(other, reduce(lambda a, b: a & b, [t == F.col(f"n{i}") for i, t in enumerate(terms)]), "left_anti")

    def _blockers(self, pred: str) -> list[tuple[str, list]]:
        """(more general demand, its arguments as one-place tuples of this one's or constants)."""
        out = []
        for _, rule in self.program.rules_of(pred):
            for n in rule.negated:
                if n.pred in self.program.demand:
                    places = [(rule.head.args.index(a),) if isinstance(a, Var) else a for a in n.args]
                    if (n.pred, places) not in out:
                        out.append((n.pred, places))
        return out

    def _unknown(self, pred: str, rows: DataFrame) -> DataFrame:
        """The rows not known yet. A large relation is not shuffled for a few new rows: they are stored first, so their size is known and they can be
        sent to where the facts lie; the facts among them are then few as well."""
        known, cols = self.relations[pred].known(), columns(len(self.types[pred]))
        if known is None:
            return rows
        if self.relations[pred].rows >= LARGE_GENERATION:
            rows = stored(rows)
            known = known.join(rows, cols, "left_semi")
        return rows.join(known, cols, "left_anti")

    def _store(self, found: dict[str, list[DataFrame]], wave: int) -> None:
        fresh: dict[str, DataFrame] = {}
        for p in sorted(found, key=lambda p: (len(self.types[p]), p)):  # more general demands have fewer arguments
            rows = self._unknown(p, reduce(DataFrame.unionByName, found[p]).distinct())
            for g, places in self._blockers(p):
                if g in fresh and g != p:
                    rows = self._unless(rows, [F.col(f"c{x[0]}") if isinstance(x, tuple) else F.lit(x) for x in places], fresh[g])
            fresh[p] = rows
        for p, (n, folder) in write_wave(self.spark, fresh, self.relations).items():
            self.relations[p].put(wave, n, folder)
            self.relations[p].made.append(folder)

    def run(self) -> Evaluation:
        began = time.perf_counter()
        for p in sorted({f.pred for f in self.program.facts}):
            rows = [f.args for f in dict.fromkeys(self.program.facts) if f.pred == p]
            if p in self.base:
                self.base[p] = self.base[p].unionByName(self.spark.createDataFrame(rows, self.base[p].schema)).distinct()
            else:
                self._append(p, self.spark.createDataFrame(rows, self.relations[p].schema), 0)
        found: dict[str, list[DataFrame]] = {}
        for rule in self.program.rules:
            if not any(a.pred in self.relations for a in rule.body):
                found.setdefault(rule.head.pred, []).extend(self._outputs(rule, None))
        if found:
            self._store(found, 0)
        return self.drain(began)

    def _append(self, pred: str, df: DataFrame, wave: int) -> None:
        rows = self._unknown(pred, df.toDF(*columns(len(df.columns))))
        for p, (n, folder) in write_wave(self.spark, {pred: rows}, self.relations).items():
            self.relations[p].put(wave, n, folder)
            self.relations[p].made.append(folder)
        self._commit()

    def feed(self, pred: str, df: DataFrame) -> Evaluation:
        """More rows of a growing table, and all that follows from them. Rows known already change nothing."""
        self._append(pred, df, self.metrics.waves)
        return self.drain(time.perf_counter())

    def drain(self, began: float) -> Evaluation:
        """Waves until nothing waits. A wave that fails leaves what it took waiting, so a later call goes on from there."""
        for wave in range(self.metrics.waves + 1, self.metrics.waves + self.max_waves + 1):
            chosen, oldest = choose(self.order, self.program, self.rank, {p: r.waiting[0][0] for p, r in self.relations.items() if r.waiting})
            if not chosen:
                break
            try:
                new = {p: self.relations[p].take(oldest) for p in chosen}
                found = {}
                for rule in self.program.rules:
                    out = self._outputs(rule, new)
                    if out:
                        found.setdefault(rule.head.pred, []).extend(out)
                if found:
                    self._store(found, wave)
            except BaseException:
                for p in chosen:
                    self.relations[p].give_back()
                raise
            for p in chosen:
                self.relations[p].settle()
            self.metrics.waves = wave
            self._commit()
        else:
            raise RuleError(f"no fixpoint after {self.max_waves} waves")
        self._finish()
        self.metrics.seconds += time.perf_counter() - began
        return self

    def _finish(self) -> None:
        self.metrics.inferred = {p: r.rows for p, r in self.relations.items()}
        self.metrics.demands = sum(r.rows for p, r in self.relations.items() if p in self.program.demand)
        if self.count:
            rows = self.metrics.inferred | {p: df.count() for p, df in self.base.items() if any(q == p for q, _ in layouts(self.program))}
            self.metrics.maps = sum(rows[p] for p, _ in layouts(self.program))

    def result(self, query: Atom) -> EvalResult:
        relations = {p: r.facts() for p, r in self.relations.items()}
        known = relations[query.pred] if query.pred in relations else self.base[query.pred]
        return EvalResult(select_answers(known, query), relations, self.metrics)


def select_answers(facts: DataFrame, query: Atom) -> DataFrame:
    """The facts that match the query's constants and repeated variables."""
    first: dict[Var, int] = {}
    for i, a in enumerate(query.args):
        if not isinstance(a, Var):
            facts = facts.where(F.col(f"c{i}") == F.lit(a))
        elif a in first:
            facts = facts.where(F.col(f"c{i}") == F.col(f"c{first[a]}"))
        else:
            first[a] = i
    return facts


def naive(spark: SparkSession, program: Program, base: dict[str, DataFrame]) -> Evaluation:
    """Everything derived anew in each wave from all facts; a baseline for positive programs."""
    e = Evaluation(spark, program, base, count_firings=True)
    began = time.perf_counter()
    for p in {f.pred for f in program.facts} & set(e.relations):
        rows = [f.args for f in dict.fromkeys(program.facts) if f.pred == p]
        e._append(p, spark.createDataFrame(rows, e.relations[p].schema), 0)
        e.relations[p].take(False)
        e.relations[p].settle()
    for wave in range(1, e.max_waves + 1):
        found: dict[str, list[DataFrame]] = {}
        for rule in program.rules:
            sources = [e.base[a.pred] if a.pred in e.base else e.relations[a.pred].processed() for a in rule.body]
            if sources[0] is None:
                continue
            rows, handed = e._body(rule, sources, 0)
            e._fired(rule, rows, handed)
            if rows is None:
                continue
            found.setdefault(rule.head.pred, []).append(e.head_rows(rule, rows))
        e._store(found, wave)
        e.metrics.waves = wave
        moved = False
        for r in e.relations.values():
            if r.waiting:
                moved = True
                r.take(False)
                r.settle()
        if not moved:
            break
    e._finish()
    e.metrics.seconds = time.perf_counter() - began
    return e
