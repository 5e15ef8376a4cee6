"""Measured sizes for cost formulas, exact firings over finished relations, predicted against counted."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.fixpoint import scan_atom
from ..operators.solve import METHODS, prepare
from ..plans.cost import Cost, Factor, evaluate, program_space, program_time
from ..plans.lang import Atom, Program, Var


def size(df: DataFrame) -> int:
    return df.distinct().count()


def fanout(df: DataFrame, free: list[str], bound: list[str], approximate: bool = False) -> DataFrame:
    """fanout: the largest number of combinations of the free columns for one of the bound ones. Partial aggregation precedes both shuffles."""
    if approximate:
        per = df.groupBy(*bound).agg(F.approx_count_distinct(F.struct(*free)).alias("n"))
    else:
        per = df.select(*free, *bound).distinct().groupBy(*bound).agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.max("n").alias("fanout"))


def domain(parts: list[DataFrame]) -> DataFrame:
    """domain: the number of constants in one-column parts together."""
    return reduce(DataFrame.union, parts).distinct().agg(F.count(F.lit(1)).alias("domain"))


def measure(cost: Cost, relations: dict[str, DataFrame]) -> dict[Factor, float]:
    """Every factor of a cost, over bound relations with columns c0, c1, ..."""
    out: dict[Factor, float] = {}
    for f in sorted({f for product in cost for f in product}):
        if f.kind == "universe":
            out[f] = domain([df.select(F.col(c).cast("string")) for df in relations.values() for c in df.columns]).first()[0]
        elif f.pred in relations:
            df = relations[f.pred]
            if f.kind == "size":
                out[f] = size(df)
            elif f.kind == "values":
                out[f] = df.select(*[f"c{i - 1}" for i in f.free]).distinct().count()
            else:
                out[f] = fanout(df, [f"c{i - 1}" for i in f.free], [f"c{i - 1}" for i in f.bound]).first()[0] or 0
    return out


def body_join(rule, relations: dict[str, DataFrame]) -> DataFrame:
    """All matches of a rule's body, one row each, as columns of its variables."""
    out = None
    for atom in rule.body:
        right = scan_atom(relations[atom.pred], atom, set(atom.vars))
        if out is None:
            out = right
            continue
        on = [c for c in right.columns if c in out.columns and c != "_"]
        out = out.join(right, on) if on else out.crossJoin(right)
    return out


def exact_firings(program: Program, relations: dict[str, DataFrame]) -> DataFrame:
    """rule, firings: body matches of each rule over the final relations; the same for every order of evaluation."""
    parts = [body_join(r, relations).agg(F.count(F.lit(1)).alias("firings")).select(F.lit(r.origin).alias("rule"), "firings") for r in program.rules]
    return reduce(DataFrame.unionByName, parts)


def advise(spark: SparkSession, program: Program, query: Atom, relations: dict[str, DataFrame]) -> DataFrame:
    """method, predicted_time, predicted_space with measured sizes, cheapest first. Relations may hold derived predicates too; others count as universe.

    The figures are bounds. On bound queries of sparse data, subsumption alone suppresses few demands (504,811 of 505,522 stay on the running example), and only focus lowers the bound.
    """
    rows = []
    for method in METHODS:
        mode = "variant" if "variant" in method or "magic" in method else "subsuming"
        if method in ("fixpoint", "naive"):
            free = Atom(query.pred, tuple(Var(f"F{i}") for i in range(len(query.args))))
            time, space = program_time(program, free), program_space(program, free)
        else:
            from ..plans.rewrite import choose_focus, focus_rewrite

            targets = choose_focus(program, query) if method.endswith("focus") else {}
            chosen = focus_rewrite(program, query, targets) if targets else program
            time, space = program_time(chosen, query, mode), program_space(chosen, query, mode)
        rows.append((method, evaluate(time, measure(time, relations)), evaluate(space, measure(space, relations))))
    return spark.createDataFrame(sorted(rows, key=lambda r: (r[1], r[2], r[0])), "method string, predicted_time double, predicted_space double")


def ratio(program: Program, query: Atom, relations: dict[str, DataFrame], counted: int, mode: str = "subsuming", what: str = "time") -> float:
    """The formula with sizes measured on base and derived relations, over what was counted. At least 1 where the formula is a bound and all its sizes are measured."""
    cost = program_time(program, query, mode) if what == "time" else program_space(program, query, mode)
    return evaluate(cost, measure(cost, relations)) / max(counted, 1)


def program_sizes(program: Program, query: Atom) -> list[tuple[str, int, int, int]]:
    """method, rules, hypotheses, predicates of what each method evaluates."""
    rows = []
    for method in METHODS:
        ready, _ = prepare(program, query, method)
        rows.append((method, len(ready.rules), sum(len(r.body) + len(r.negated) for r in ready.rules), len(ready.arity)))
    return rows


def program_table(spark: SparkSession, program: Program, query: Atom) -> DataFrame:
    """The same as a table."""
    return spark.createDataFrame(program_sizes(program, query), "method string, rules long, hypotheses long, predicates long")
