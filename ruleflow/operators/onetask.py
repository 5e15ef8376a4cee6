"""Whole evaluations in one task, for inputs with a proven bound.

A wave of joins costs a Spark job, however few facts it handles. Where the tables that a program reads
are small, the same waves run inside one executor task instead: the base facts go to it as Arrow batches,
constants become numbers, relations are sorted runs of packed keys, and joins are binary searches in
blocks of bounded size. Order, negation, counts and answers are those of `fixpoint.Evaluation`.

The bounds are checked, never assumed: `reads_little` adds up the sizes of the scanned files before
anything runs; the task stops at MOST_FACTS base facts, MOST_STORED derived ones or MOST_ROWS joined
rows, and then says so, and the caller evaluates in distributed waves from the start. Nothing is dropped.
Where plain relations grow too large, because demands hold products or results are dense, the task goes on with
those of `sharedrows`, first for demands, then for all; they have bounds of their own.
Arguments must be whole numbers or strings; programs with others always run in waves.
"""

from __future__ import annotations

import json
import time
import uuid
from collections.abc import Iterator, Mapping
from functools import reduce
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.joins import join_steps
from ..plans.lang import Atom, Program, Rule, Var, ranks
from .relations import columns, forget_at_exit, infer_types, observed, shared_folder

#: Bytes of scanned files, base facts, stored facts, joined rows up to which one task evaluates; rows of one block of a join.
MOST_BYTES, MOST_FACTS, MOST_STORED, MOST_ROWS, BLOCK = 256 << 20, 2_000_000, 6_000_000, 400_000_000, 1 << 20
#: Joined rows, in all and for each base fact, after which shared rows are tried before plain relations go on.
FIRST_ROWS, FIRST_ROWS_A_FACT = 10_000_000, 100
#: Steps of joins up to which results as shared rows are tried before plain relations go on.
FIRST_STEPS = 100_000_000
_WHOLE = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)


class TooLarge(Exception):
    """A bound was met: the evaluation belongs into waves."""


def reads_little(base: dict[str, DataFrame], most: int = MOST_BYTES) -> bool:
    """Whether all files and ranges under the tables are small together, files that are read several times counted once. Sources of unknown size count as large."""
    total, files = 0, set()
    for df in base.values():
        leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
        for i in range(leaves.size()):
            leaf = leaves.apply(i)
            if leaf.getClass().getSimpleName() == "LogicalRelation" and leaf.relation().getClass().getSimpleName() == "HadoopFsRelation":
                paths = leaf.relation().location().rootPaths().mkString(",")
                if paths in files:
                    continue
                files.add(paths)
            total += int(str(leaf.stats().sizeInBytes()))
        if total > most:
            return False
    return True


def eligible(program: Program, types: dict[str, list[T.DataType]]) -> bool:
    """Whole numbers and strings only, and constants of the type of their column."""
    if any(not isinstance(k, (*_WHOLE, T.StringType)) for kinds in types.values() for k in kinds):
        return False
    for atom in program.atoms():
        for a, kind in zip(atom.args, types.get(atom.pred, ()), strict=False):
            if not isinstance(a, Var) and (isinstance(a, bool) or isinstance(a, str) != isinstance(kind, T.StringType) or not isinstance(a, (int, str))):
                return False
    return True


class _Run:
    """Distinct facts as columns of constant numbers, with sorted orders made when first asked for."""

    def __init__(self, cols: list[np.ndarray], count: int):
        self.cols, self.n, self.count = cols, len(cols[0]), count
        self._sorted: dict = {}
        self._views: dict = {}

    def sorted_by(self, places: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
        if places not in self._sorted:
            key = pack([self.cols[i] for i in places], self.count)
            order = np.argsort(key, kind="stable")
            self._sorted[places] = (key[order], order)
        return self._sorted[places]

    def holds(self, keys: np.ndarray) -> np.ndarray:
        mine, _ = self.sorted_by(tuple(range(len(self.cols))))
        at = np.searchsorted(mine, keys)
        return (at < self.n) & (mine[np.minimum(at, self.n - 1)] == keys) if self.n else np.zeros(len(keys), bool)

    def view(self, atom: Atom, code: dict) -> _Run:
        """The facts that fit the atom's constants and repeated variables."""
        fixed = tuple((i, code[a]) for i, a in enumerate(atom.args) if not isinstance(a, Var))
        equal = tuple((i, atom.args.index(a)) for i, a in enumerate(atom.args) if isinstance(a, Var) and atom.args.index(a) < i)
        if not fixed and not equal:
            return self
        if (fixed, equal) not in self._views:
            keep = np.ones(self.n, bool)
            for i, v in fixed:
                keep &= self.cols[i] == v
            for i, j in equal:
                keep &= self.cols[i] == self.cols[j]
            self._views[fixed, equal] = _Run([c[keep] for c in self.cols], self.count)
        return self._views[fixed, equal]


def pack(cols: list[np.ndarray], count: int) -> np.ndarray:
    out = cols[0].astype(np.int64, copy=True)
    for c in cols[1:]:
        out *= count
        out += c
    return out


def unpack(keys: np.ndarray, arity: int, count: int) -> list[np.ndarray]:
    out = []
    for _ in range(arity - 1):
        keys, low = np.divmod(keys, count)
        out.append(low)
    return [keys, *reversed(out)]


class _Facts:
    """One predicate's runs: taken, fresh, waiting (with their waves). Taken runs merge geometrically."""

    def __init__(self, arity: int, count: int):
        self.arity, self.count = arity, count
        self.taken: list[_Run] = []
        self.fresh: list[_Run] = []
        self.waiting: list[tuple[int, _Run]] = []
        self.rows = 0

    def known(self) -> list[_Run]:
        return self.taken + self.fresh + [r for _, r in self.waiting]

    def take(self, oldest_only: bool) -> None:
        first = min(w for w, _ in self.waiting)
        self.fresh = [self._one([r for w, r in self.waiting if not oldest_only or w == first])]
        self.waiting = [(w, r) for w, r in self.waiting if oldest_only and w != first]

    def settle(self) -> None:
        self.taken += self.fresh
        self.fresh = []
        while len(self.taken) > 1 and self.taken[-2].n <= 2 * self.taken[-1].n:
            self.taken[-2:] = [self._one(self.taken[-2:])]

    def _one(self, runs: list[_Run]) -> _Run:
        return runs[0] if len(runs) == 1 else _Run([np.concatenate(c) for c in zip(*[r.cols for r in runs], strict=True)], self.count)


class TaskEvaluation:
    """The waves of `fixpoint.Evaluation` on arrays."""

    def __init__(self, program: Program, base: dict[str, list[np.ndarray]], code: dict, order: str, strategy: str = "seminaive"):
        self.program, self.code, self.order, self.strategy = program, code, order, strategy
        self.count = max(len(code["#"]), 2)
        arity = program.arity
        if self.count ** max([1, *arity.values()]) >= 1 << 62:
            raise TooLarge
        self.base = {p: _Run(cols, self.count) for p, cols in base.items()}
        inner = program.derived | {f.pred for f in program.facts if f.pred not in base}
        self.relations = {p: _Facts(arity[p], self.count) for p in sorted(inner)}
        self.rank = ranks(program)
        self.rules_using: dict[str, list[tuple[int, Rule]]] = {}
        for n, rule in enumerate(program.rules):
            for p in dict.fromkeys(a.pred for a in rule.body):
                self.rules_using.setdefault(p, []).append((n, rule))
        self.firings: dict[str, int] = {}
        self.waves = self.products = self.joined = 0
        self.most_rows = MOST_ROWS

    def _runs(self, pred: str, version: str) -> list[_Run]:
        if pred in self.base:
            return [self.base[pred]]
        facts = self.relations[pred]
        return facts.fresh if version == "new" else facts.taken if version == "old" else facts.taken + facts.fresh

    def _spend(self, rows: int) -> None:
        self.joined += rows
        if self.joined > self.most_rows:
            raise TooLarge

    def _scan(self, run: _Run, atom: Atom, needed) -> tuple[dict[Var, np.ndarray], int]:
        run = run.view(atom, self.code)
        out = {v: run.cols[atom.args.index(v)] for v in atom.vars if v in needed}
        return out, run.n if out else min(run.n, 1)

    def _extend(self, rule: Rule, steps, k: int, rows: dict[Var, np.ndarray], n: int, versions, needed) -> Iterator[tuple[dict[Var, np.ndarray], int]]:
        if not n:
            return
        if k == len(steps):
            yield rows, n
            return
        step = steps[k]
        atom = rule.body[step.place]
        places = tuple(atom.args.index(v) for v in step.on)
        fresh = [v for v in atom.vars if v in needed and v not in step.on]
        for run in self._runs(atom.pred, versions[step.place]):
            run = run.view(atom, self.code)
            if not run.n:
                continue
            keys, order = run.sorted_by(places)
            probe = pack([rows[v] for v in step.on], self.count)
            low, high = np.searchsorted(keys, probe, "left"), np.searchsorted(keys, probe, "right")
            counts = high - low
            ends = np.cumsum(counts)
            total = int(ends[-1])
            if not total:
                continue
            self._spend(total)
            at = 0
            while at < n:
                stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + BLOCK, "right")))
                part = counts[at:stop]
                size = int(part.sum())
                if size:
                    left = np.repeat(np.arange(at, stop), part)
                    offset = np.arange(size) - np.repeat(np.cumsum(part) - part, part)
                    right = order[np.repeat(low[at:stop], part) + offset]
                    out = {v: c[left] for v, c in rows.items()} | {v: run.cols[atom.args.index(v)][right] for v in fresh}
                    yield from self._extend(rule, steps, k + 1, out, size, versions, needed)
                at = stop

    def _matches(self, rule: Rule, start: int, versions) -> Iterator[tuple[dict[Var, np.ndarray], int]]:
        needed, steps = join_steps(rule, start)
        cut = next((k for k, s in enumerate(steps) if not s.on), None)
        parts = chain.from_iterable(self._extend(rule, steps[:cut], 0, rows, n, versions, needed) for rows, n in self._first(rule.body[start], versions[start], needed))
        yield from parts if cut is None else self._product(rule, steps, cut, parts, versions, needed)

    def _first(self, atom: Atom, version: str, needed) -> Iterator[tuple[dict[Var, np.ndarray], int]]:
        for run in self._runs(atom.pred, version):
            rows, n = self._scan(run, atom, needed)
            yield rows, n
            if n and not rows:  # only whether there is a fact counts
                return

    def _product(self, rule: Rule, steps, cut: int, parts, versions, needed) -> Iterator[tuple[dict[Var, np.ndarray], int]]:
        """Both sides lose what only they use, and their duplicates, before they meet; then the rest is joined."""
        self.products += 1
        atom, later = rule.body[steps[cut].place], steps[cut].later
        found = list(parts)
        if not found:
            return
        kept = [v for v in found[0][0] if v in later]
        left, n = self._distinct([{v: rows[v] for v in kept} for rows, _ in found], kept)
        sides = [self._scan(run, atom, needed) for run in self._runs(atom.pred, versions[steps[cut].place])]
        own = [v for v in atom.vars if v in needed]
        sides = [rows for rows, m in sides if m]
        if not sides:
            return
        right, m = self._distinct(sides, own)
        tail = cut + 1 + next((k for k, s in enumerate(steps[cut + 1 :]) if not s.on), len(steps) - cut - 1)
        self._spend(n * m)
        wide = max(1, BLOCK // max(m, 1))
        for at in range(0, n, wide):
            size = min(n, at + wide) - at
            rows = {v: np.repeat(c[at : at + size], m) for v, c in left.items()} | {v: np.tile(c, size) for v, c in right.items()}
            if tail == len(steps):
                yield from self._extend(rule, steps, cut + 1, rows, size * m, versions, needed)
            else:
                yield from self._product(rule, steps, tail, self._extend(rule, steps[:tail], cut + 1, rows, size * m, versions, needed), versions, needed)

    def _distinct(self, parts: list[dict[Var, np.ndarray]], names: list[Var]) -> tuple[dict[Var, np.ndarray], int]:
        if not names:
            return {}, 1
        if self.count ** len(names) >= 1 << 62:
            raise TooLarge
        keys = np.unique(np.concatenate([pack([p[v] for v in names], self.count) for p in parts]))
        return dict(zip(names, unpack(keys, len(names), self.count), strict=True)), len(keys)

    def _heads(self, rule: Rule, start: int, versions) -> list[np.ndarray]:
        """Packed conclusions of the rule, distinct within each block; matches are counted before negations."""
        out, held = [], 0
        label = rule.origin or repr(rule)
        for rows, n in self._matches(rule, start, versions):
            self.firings[label] = self.firings.get(label, 0) + n
            value = lambda a, n=n, rows=rows: rows[a] if isinstance(a, Var) else np.full(n, self.code[a], np.int64)
            keep = np.ones(n, bool)
            for atom in rule.negated:
                runs = [self.base[atom.pred]] if atom.pred in self.base else self.relations[atom.pred].known()
                keys = pack([value(a) for a in atom.args], self.count)
                for run in runs:
                    keep &= ~run.holds(keys)
            keys = np.unique(pack([value(a) for a in rule.head.args], self.count)[keep])
            out.append(keys)
            held += len(keys)
            if held > 4 * BLOCK:
                out = [np.unique(np.concatenate(out))]
                held = len(out[0])
                if held > MOST_STORED:
                    raise TooLarge
        return out

    def _blockers(self, pred: str) -> list[tuple[str, tuple]]:
        out = []
        for _, rule in self.program.rules_of(pred):
            for n in rule.negated:
                if n.pred in self.program.demand:
                    places = tuple((rule.head.args.index(a),) if isinstance(a, Var) else a for a in n.args)
                    if (n.pred, places) not in out:
                        out.append((n.pred, places))
        return out

    def _store(self, found: dict[str, list[np.ndarray]], wave: int) -> None:
        fresh: dict[str, _Run] = {}
        for p in sorted(found, key=lambda p: (self.relations[p].arity, p)):
            facts = self.relations[p]
            keys = np.unique(np.concatenate(found[p])) if found[p] else np.zeros(0, np.int64)
            for run in facts.known():
                keys = keys[~run.holds(keys)]
            cols = unpack(keys, facts.arity, self.count)
            for g, places in self._blockers(p):
                if g in fresh and g != p and len(keys):
                    keep = ~fresh[g].holds(pack([cols[x[0]] if isinstance(x, tuple) else np.full(len(cols[0]), self.code[x], np.int64) for x in places], self.count))
                    cols = [c[keep] for c in cols]
            fresh[p] = _Run(cols, self.count)
        for p, run in fresh.items():
            if run.n:
                self.relations[p].waiting.append((wave, run))
                self.relations[p].rows += run.n
        if self._held() > MOST_STORED:
            raise TooLarge

    def _held(self) -> int:
        return sum(r.rows for r in self.relations.values())

    def run(self) -> TaskEvaluation:
        given: dict[str, list[np.ndarray]] = {}
        for f in dict.fromkeys(self.program.facts):
            given.setdefault(f.pred, []).append(np.array([pack([np.array([self.code[a]]) for a in f.args], self.count)[0]]))
        for p in [p for p in given if p in self.base]:
            arity = len(self.base[p].cols)
            keys = np.unique(np.concatenate([pack(self.base[p].cols, self.count), *given.pop(p)]))
            self.base[p] = _Run(unpack(keys, arity, self.count), self.count)
        if given:
            self._store(given, 0)
        if self.strategy == "naive":
            return self._naive()
        found: dict[str, list[np.ndarray]] = {}
        for rule in self.program.rules:
            if not any(a.pred in self.relations for a in rule.body):
                found.setdefault(rule.head.pred, []).extend(self._heads(rule, 0, ["old"] * len(rule.body)))
        if found:
            self._store(found, 0)
        while True:
            waiting = [p for p, r in self.relations.items() if r.waiting]
            chosen, oldest = choose(self.order, self.program, self.rank, {p: self.relations[p].waiting[0][0] for p in waiting})
            if not chosen:
                return self
            self.waves += 1
            for p in chosen:
                self.relations[p].take(oldest)
            found = {}
            for _, rule in sorted({x for p in chosen for x in self.rules_using.get(p, ())}, key=lambda x: x[0]):
                for start, atom in enumerate(rule.body):
                    if atom.pred in chosen:
                        versions = ["new" if i == start else ("both" if i < start and a.pred in chosen else "old") for i, a in enumerate(rule.body)]
                        found.setdefault(rule.head.pred, []).extend(self._heads(rule, start, versions))
            if found:
                self._store(found, self.waves)
            for p in chosen:
                self.relations[p].settle()

    def _naive(self) -> TaskEvaluation:
        moved = True
        while moved:
            for r in self.relations.values():
                if r.waiting:
                    r.take(False)
                    r.settle()
            self.waves += 1
            found: dict[str, list[np.ndarray]] = {}
            for rule in self.program.rules:
                found.setdefault(rule.head.pred, []).extend(self._heads(rule, 0, ["old"] * len(rule.body)))
            self._store(found, self.waves)
            moved = any(r.waiting for r in self.relations.values())
        return self


def choose(order: str, program: Program, rank: dict[str, int], oldest: dict[str, int]) -> tuple[list[str], bool]:
    """What a wave takes of the waiting predicates (with their oldest waves), and whether only their oldest facts.

    demand_first: the oldest demands while there are any. Otherwise the predicates of the first component that has facts waiting, so what a rule uses is complete
    before the rule joins it; order="any" takes everything.
    """
    demands = [p for p in oldest if p in program.demand]
    if order == "demand_first" and demands:
        first = min(oldest[p] for p in demands)
        return [p for p in demands if oldest[p] == first], True
    if order == "any" or not oldest:
        return list(oldest), False
    least = min(rank.get(p, -1) for p in oldest)
    return [p for p in oldest if rank.get(p, -1) == least], False


class _Answers(Mapping):
    """Relations of a finished evaluation, each made a DataFrame when it is asked for. Those of `unwritten` are evaluated again then, and written with all others."""

    def __init__(self, df: DataFrame, types: dict[str, list[T.DataType]], names: list[str], places: dict[str, int], unwritten: frozenset[str], again):
        self.df, self.types, self.names, self.places, self.unwritten, self.again = df, types, names, places, unwritten, again

    def __getitem__(self, pred: str) -> DataFrame:
        if pred not in self.names:
            raise KeyError(pred)
        if pred in self.unwritten:
            whole = self.again()
            if whole is None:
                raise TooLarge
            self.df, self.places, self.unwritten = whole[0].df, whole[0].places, frozenset()
        if pred in self.places:  # keys with numbers of sets, and each set once
            place, kinds = self.places[pred], self.types[pred]
            keys = self.df.where(F.col("tag") == pred).select("set", *[F.col(f"n{i}").cast(k).alias(f"c{i}") for i, k in enumerate(kinds) if i != place])
            sets = self.df.where(F.col("tag") == "{" + pred).select("set", "members")
            rows = keys.repartition(max(2, self.df.sparkSession.sparkContext.defaultParallelism)).join(sets, "set").withColumn(f"c{place}", F.explode("members"))
            return rows.select(*[F.col(f"c{i}").cast(k).alias(f"c{i}") for i, k in enumerate(kinds)])
        cells = [F.col(("s" if isinstance(k, T.StringType) else "n") + str(i)).cast(k).alias(f"c{i}") for i, k in enumerate(self.types[pred])]
        return self.df.where(F.col("tag") == pred).select(*cells)

    def __iter__(self):
        return iter(self.names)

    def __len__(self) -> int:
        return len(self.names)


def _evaluated(program: Program, base: dict[str, list[np.ndarray]], code: dict, order: str, strategy: str, types: dict[str, list[T.DataType]], counted: bool) -> TaskEvaluation | None:
    """The finished evaluation, or None if all bounds are met. Where demands may hold products, plain relations get a first share of the rows and shared rows for demands come next;
    results as shared rows come last, with a first share of steps before plain relations go on, and only where no derived relation has more than two arguments."""
    from .sharedrows import SharedRows, passengers

    def shared(everything: bool, most: int | None = None):
        places = passengers(program, everything)
        if not places or any(isinstance(k, T.StringType) for p in places for k in types[p]):
            raise TooLarge
        free = everything and not counted and not any(n.pred in program.derived for r in program.rules for n in r.negated)  # order changes no fact then
        done = SharedRows(program, base, code, "any" if free else order, strategy, places, counted)
        done.most_steps = most or done.most_steps
        return done

    def plain(most: int):
        done = TaskEvaluation(program, base, code, order, strategy)
        done.most_rows = most
        return done

    first = min(MOST_ROWS, FIRST_ROWS + FIRST_ROWS_A_FACT * sum(len(c[0]) for c in base.values() if c))
    flat = all(program.arity[p] <= 2 for p in program.derived)
    ways = [lambda: plain(first)]
    if passengers(program, False):
        ways.append(lambda: shared(False))
    if flat:
        ways.append(lambda: shared(True, FIRST_STEPS))
    ways.append(lambda: plain(MOST_ROWS))
    if flat:
        ways.append(lambda: shared(True))
    for make in ways:
        try:
            return make().run()
        except (TooLarge, MemoryError):
            continue
    return None


def evaluate(spark: SparkSession, program: Program, base: dict[str, DataFrame], order: str, strategy: str, counted: bool = True, asked: str | None = None) -> tuple[Mapping, dict] | None:
    """(relations, counts), or None where a bound was met or arguments are of other types. With `asked`, other demands and stored prefixes kept as shared rows are written only once they are read."""
    given = base
    used = {a.pred for a in program.atoms()}
    base = {p: df.toDF(*columns(len(df.columns))) for p, df in base.items() if p in used}
    types = infer_types(program, base)
    if not eligible(program, types):
        return None
    began = time.perf_counter()
    width = max(len(k) for k in types.values())
    plain = {p: [("s" if isinstance(k, T.StringType) else "n") for k in kinds] for p, kinds in types.items()}
    schema = "tag string, " + ", ".join(f"n{i} long" for i in range(width)) + ", " + ", ".join(f"s{i} string" for i in range(width))
    found = schema + ", set long, members array<long>"

    def cells(pred: str) -> list:
        of = {f"{c}{i}": i for i, c in enumerate(plain[pred])}
        return [F.lit(pred).alias("tag"), *[(F.col(f"c{of[x]}") if x in of else F.lit(None)).cast("long" if x[0] == "n" else "string").alias(x) for x in [f"{c}{i}" for c in "ns" for i in range(width)]]]

    start = spark.range(1).select(F.lit("").alias("tag"), *[F.lit(None).cast(kind).alias(f"{c}{i}") for c, kind in (("n", "long"), ("s", "string")) for i in range(width)])  # the task runs without facts too
    facts = reduce(DataFrame.unionByName, [start, *[df.select(*cells(p)) for p, df in base.items()]]).limit(MOST_FACTS + 2).coalesce(1)  # a limit alone goes when the optimiser sees that its input is smaller, and the partitions would stay many
    bases = list(base)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, seen = [], 0
        for b in batches:
            held.append(b)
            seen += b.num_rows
        arrow = pa.schema([("tag", pa.string()), *[(f"n{i}", pa.int64()) for i in range(width)], *[(f"s{i}", pa.string()) for i in range(width)], ("set", pa.int64()), ("members", pa.list_(pa.int64()))])

        def emit(tag: str, cols: dict, n: int) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([tag] * n, pa.string()) if f.name == "tag" else cols.get(f.name, pa.nulls(n, f.type)) for f in arrow], schema=arrow)

        def note(what: dict) -> pa.RecordBatch:
            return emit("#", {"s0": pa.array([json.dumps(what)], pa.string())}, 1)

        if seen > MOST_FACTS + 1:
            yield note({"large": True})
            return
        table = pa.Table.from_batches(held) if held else pa.schema(list(arrow)[:-2]).empty_table()
        tags = np.array(table["tag"].to_pylist(), object)
        loose = [a for atom in program.atoms() for a in atom.args if not isinstance(a, Var)]
        parts: dict[str, list] = {}
        for p in bases:
            mine = table.filter(pa.array(tags == p)) if len(tags) else table
            parts[p] = [mine[f"{c}{i}"].to_numpy() for i, c in enumerate(plain[p])]
        whole = [c for p in bases for k, c in zip(plain[p], parts[p], strict=True) if k == "n"]
        ints = np.unique(np.concatenate([*[np.asarray(c, np.int64) for c in whole], np.array([a for a in loose if isinstance(a, int)], np.int64)]))
        strings = sorted({x for p in bases for k, c in zip(plain[p], parts[p], strict=True) if k == "s" for x in c} | {a for a in loose if isinstance(a, str)})
        code: dict = {a: int(np.searchsorted(ints, a)) for a in loose if isinstance(a, int)}
        code |= {s: len(ints) + i for i, s in enumerate(strings)}
        code["#"] = range(len(ints) + len(strings))
        coded = {
            p: [np.searchsorted(ints, np.asarray(c, np.int64)) if k == "n" else np.array([code[x] for x in c], np.int64) for k, c in zip(plain[p], parts[p], strict=True)] for p in bases
        }
        done = _evaluated(program, coded, code, order, strategy, types, counted)
        if done is None:
            yield note({"large": True})
            return
        text, places = np.array(strings, object), getattr(done, "places", {})
        unwritten = [p for p in places if (p in program.demand or p in program.split) and asked not in (None, p)]
        for p, facts in done.relations.items():
            if p in unwritten:
                continue
            if p in places:
                run, others = facts.everything, [i for i in range(facts.arity) if i != places[p]]
                for at in range(0, len(run.keys), BLOCK):
                    part = slice(at, at + BLOCK)
                    yield emit(p, {f"n{i}": pa.array(ints[c[part]], pa.int64()) for i, c in zip(others, run.cols, strict=True)} | {"set": pa.array(run.ids[part], pa.int64())}, len(run.ids[part]))
                used = np.unique(run.ids)
                cuts = np.flatnonzero(np.diff(np.cumsum(done.pool.size(used)) // BLOCK)) + 1
                for ids in np.split(used, cuts) if len(used) else []:
                    ends = np.concatenate([[0], np.cumsum(done.pool.size(ids))])
                    yield emit("{" + p, {"set": pa.array(ids, pa.int64()), "members": pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ints[done.pool.flat(ids)], pa.int64()))}, len(ids))
                continue
            for r in facts.known():
                for at in range(0, r.n, BLOCK):
                    part = [c[at : at + BLOCK] for c in r.cols]
                    cols = {f"{k}{i}": pa.array(ints[c], pa.int64()) if k == "n" else pa.array(text[c - len(ints)], pa.string()) for i, (k, c) in enumerate(zip(plain[p], part, strict=True))}
                    yield emit(p, cols, len(part[0]))
        yield note({"firings": done.firings, "rows": {p: r.rows for p, r in done.relations.items()}, "waves": done.waves, "products": done.products, "base": {p: r.n for p, r in done.base.items()}, "returns": done.joined, "places": places, "unwritten": unwritten})

    folder, seen = f"{shared_folder(spark)}/task-{uuid.uuid4().hex}", Observation()
    facts.mapInArrow(run, found).observe(seen, F.max(F.when(F.col("tag") == "#", F.col("s0"))).alias("note")).write.parquet(folder)
    counted = observed(seen)
    stored = spark.read.schema(found).parquet(forget_at_exit(spark, folder))
    note = json.loads(counted["note"] if counted else stored.where("tag = '#'").first()["s0"])
    if note.get("large"):
        return None
    note["seconds"] = time.perf_counter() - began
    again = lambda: evaluate(spark, program, given, order, strategy, counted)
    return _Answers(stored, types, list(note["rows"]), note["places"], frozenset(note["unwritten"]), again), note
