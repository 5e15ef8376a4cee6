"""SQL recursion, the baseline: what the engine's own recursive queries can and can't state.

`native` states a linear rule pair as WITH RECURSIVE. Spark's recursion has one relation, UNION ALL
and no look at the whole of what was found: bags grow along every path and a ring ends only at the
level limit, rules with two recursive hypotheses lose answers, and mutual recursion can't be stated,
so demand rewrites can't run there. `unrolled` expands any program a fixed number of times into one plan.
Both tell when their limit was too low: what they return raises an error then, when it is evaluated,
instead of lacking rows.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lang import Program, RuleError
from .fixpoint import Evaluation


def native(spark: SparkSession, edges: DataFrame, levels: int = 50) -> DataFrame:
    """c0, c1: the closure of a binary relation without rings. A path of more than `levels` edges is an error."""
    edges.createOrReplaceTempView("ruleflow_edges")
    found = spark.sql(
        f"WITH RECURSIVE r(c0, c1, n) AS (SELECT c0, c1, 1 FROM ruleflow_edges UNION ALL SELECT r.c0, e.c1, r.n + 1 FROM r JOIN ruleflow_edges e ON r.c1 = e.c0 WHERE r.n <= {int(levels)}) SELECT c0, c1, max(n) AS n FROM r GROUP BY c0, c1"
    )
    whole = F.when(F.col("n") > levels, F.raise_error(F.lit(f"paths of more than {levels} edges; raise `levels`")).cast("long")).otherwise(F.lit(1))
    return found.where(whole == 1).select("c0", "c1")


def native_nonlinear(spark: SparkSession, edges: DataFrame) -> DataFrame:
    """The same with two recursive hypotheses: both see the last level only, so answers are lost."""
    edges.createOrReplaceTempView("ruleflow_edges")
    return spark.sql("WITH RECURSIVE r(c0, c1) AS (SELECT c0, c1 FROM ruleflow_edges UNION ALL SELECT a.c0, b.c1 FROM r a JOIN r b ON a.c1 = b.c0) SELECT DISTINCT c0, c1 FROM r")


def native_kin(spark: SparkSession, fam: DataFrame) -> DataFrame:
    """The running example as the engine's recursion takes it: two references to the recursive relation, both of which see the last level only. Answers get lost, and on data with rings its bags grow until the row limit."""
    fam.createOrReplaceTempView("ruleflow_fam")
    return spark.sql("WITH RECURSIVE r(c0, c1) AS (SELECT c0, c1 FROM ruleflow_fam UNION ALL SELECT a.c1, b.c1 FROM ruleflow_fam f JOIN r a ON a.c0 = f.c0 JOIN r b ON b.c0 = f.c1) SELECT DISTINCT c0, c1 FROM r")


def unrolled(spark: SparkSession, program: Program, base: dict[str, DataFrame], pred: str, depth: int) -> DataFrame:
    """Facts of pred with derivations of at most `depth` levels, as one lazy plan; an error if one more level would add facts."""
    if any(r.negated for r in program.rules):
        raise RuleError("unrolling is for positive programs")
    e = Evaluation(spark, program, base, count_firings=False)
    now: dict[str, DataFrame | None] = dict.fromkeys(program.derived)
    before = now
    for _ in range(depth + 1):
        found: dict[str, list[DataFrame]] = {}
        for rule in program.rules:
            sources = [e.base[a.pred] if a.pred in e.base else now[a.pred] for a in rule.body]
            if all(s is not None for s in sources):
                found.setdefault(rule.head.pred, []).append(e.head_rows(rule, e._body(rule, sources, 0)[0]))
        before, now = now, {p: reduce(DataFrame.union, found[p]).distinct() if p in found else now[p] for p in now}
    if before[pred] is None:
        if any(df is not None for df in now.values()):
            raise RuleError(f"no fact of {pred} within {depth} levels; raise `depth`")
        return e.relations[pred].facts()
    cols = now[pred].columns  # a row counts 2 if the last level has it and 1 more if the level before has it: 2 alone is new
    both = now[pred].withColumn("n", F.lit(2)).unionByName(before[pred].withColumn("n", F.lit(1))).groupBy(*cols).agg(F.sum("n").alias("n"))
    whole = F.when(F.col("n") == 2, F.raise_error(F.lit(f"more facts after {depth} levels; raise `depth`")).cast("long")).otherwise(F.lit(1))
    return both.where(whole == 1).select(*cols)
