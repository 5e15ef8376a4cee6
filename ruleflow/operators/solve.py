"""All methods behind one call: rewrite, evaluate, select the answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..plans.joins import layouts
from ..plans.lang import Atom, Program, RuleError, strata, without_dead
from ..plans.normal import inline, split_binary
from ..plans.rewrite import choose_focus, demand_rewrite, focus_rewrite, magic_rewrite, tabled_rewrite
from . import onetask
from .fixpoint import EvalResult, Evaluation, Metrics, naive, select_answers

METHODS = ("fixpoint", "naive", "demand_variant", "demand_subsuming", "magic", "magic_supplementary", "tabled_variant", "tabled_subsuming", "demand_focus", "tabled_focus")


def prepare(program: Program, query: Atom, method: str, targets: dict | None = None, criterion: str = "sound", schedule: str = "depth_first", early_completion: bool = False, split: bool = False, table_all: bool = True) -> tuple[Program, Atom]:
    """The program that the method evaluates, and the query it then answers.

    split: rules get at most two hypotheses, where a rule and the demand rules made from it share prefixes. A prefix is stored, and one whose hypotheses share
    no variable holds a product, so this is the form to count in and not the default. table_all=False: predicates without recursion are written into their uses first.
    """
    if method not in METHODS:
        raise ValueError(f"no method {method!r}")
    if method not in ("fixpoint", "naive") and (bad := {n.pred for r in program.rules for n in r.negated} & program.derived):
        raise RuleError(f"{sorted(bad)} have rules and are negated; only method='fixpoint' is defined for that")
    if not table_all:
        program = inline(program, {query.pred})
    if method.endswith("_focus"):
        chosen = choose_focus(program, query) if targets is None else targets
        if chosen:
            program = focus_rewrite(program, query, chosen)
    asked = query
    if method.startswith("demand"):
        program = demand_rewrite(program, query, "variant" if method == "demand_variant" else "subsuming", criterion, schedule)
    elif method.startswith("magic"):
        program, asked = magic_rewrite(program, query, method.endswith("supplementary"))
    elif method.startswith("tabled"):
        program, asked = tabled_rewrite(program, query, "variant" if method == "tabled_variant" else "subsuming", criterion, schedule, early_completion)
    return (split_binary(program) if split else program), asked


def run_program(spark: SparkSession, program: Program, asked: Atom, base: dict[str, DataFrame], order: str = "demand_first", count_firings: bool = False, engine: str = "auto", strategy: str = "seminaive") -> EvalResult:
    """One program without strata. engine: waves (distributed), task (one task, or RuleError where its bounds are met), auto (task where the tables read little)."""
    if engine not in ("auto", "waves", "task"):
        raise ValueError(f"no engine {engine!r}")
    program = without_dead(program)
    if asked.pred not in program.derived and asked.pred not in base and not any(f.pred == asked.pred for f in program.facts):
        return EvalResult(spark.createDataFrame([], ", ".join(f"c{i} long" for i in range(len(asked.args)))), {}, Metrics())
    if engine != "waves" and (engine == "task" or onetask.reads_little(base)):
        done = onetask.evaluate(spark, program, base, order, strategy, count_firings, asked.pred)
        if done is not None:
            relations, note = done
            rows = note["rows"]
            metrics = Metrics(note["firings"], rows, sum(n for p, n in rows.items() if p in program.demand), 0, note["waves"], note["products"], note["seconds"], "task", note["returns"])
            metrics.maps = sum((rows | note["base"])[p] for p, _ in layouts(program))
            known = relations[asked.pred] if asked.pred in relations else base[asked.pred].toDF(*[f"c{i}" for i in range(len(asked.args))])
            return EvalResult(select_answers(known, asked), relations, metrics)
        if engine == "task":
            raise RuleError("more facts than one task takes, or arguments other than whole numbers and strings")
    if strategy == "naive":
        return naive(spark, program, base).result(asked)
    return Evaluation(spark, program, base, order, count_firings=count_firings).run().result(asked)


def solve(spark: SparkSession, program: Program, query: Atom, base: dict[str, DataFrame], method: str = "demand_subsuming", order: str = "demand_first", count_firings: bool = False, engine: str = "auto", **how) -> EvalResult:
    """Answers of the query (columns c0, c1, ...), every relation derived on the way, and counts."""
    ready, asked = prepare(program, query, method, **how)
    layers = strata(program) if any(n.pred in program.derived for r in program.rules for n in r.negated) else [ready.rules]
    known, metrics = dict(base), Metrics()
    for rules in layers:  # more than one only where derived predicates are negated
        part = ready.but(rules=rules, facts=tuple(f for f in ready.facts if len(layers) == 1 or f.pred in known or f.pred in {r.head.pred for r in rules} or rules is layers[0]))
        goal = asked if len(layers) == 1 or rules is layers[-1] else rules[0].head
        result = run_program(spark, part, goal, known, order, count_firings, engine, "naive" if method == "naive" else "seminaive")
        if len(layers) == 1:
            return result
        known |= dict(result.relations)
        metrics.firings |= result.metrics.firings
        metrics.inferred |= result.metrics.inferred
        metrics.waves += result.metrics.waves
        metrics.products += result.metrics.products
        metrics.seconds += result.metrics.seconds
    return EvalResult(select_answers(known[asked.pred], asked), known, metrics)


def ask(spark: SparkSession, program: Program, query: Atom, base: dict[str, DataFrame], method: str = "demand_subsuming") -> bool:
    """Whether a ground query holds."""
    if query.vars:
        raise ValueError("ask needs a query without variables")
    return not solve(spark, program, query, base, method).answers.isEmpty()
