"""What a user needs around evaluations: views of results, guards and facts made by Python functions, bucketed tables, explanations."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator, Mapping

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.cost import program_space, program_time
from ..plans.lang import Atom, Program
from ..plans.patterns import subsuming_patterns, variant_patterns
from .fixpoint import Evaluation
from .relations import forget_at_exit, shared_folder
from .solve import prepare


def register(relations: Mapping[str, DataFrame], prefix: str = "") -> list[str]:
    """A temporary view for every relation of a finished evaluation; their names."""
    for p in relations:
        relations[p].createOrReplaceTempView(f"{prefix}{p}")
    return [f"{prefix}{p}" for p in relations]


def guard(df: DataFrame, test: Callable[[pd.Series], pd.Series], *cols: str | Column) -> DataFrame:
    """Rows for which a vectorised Python test holds: for conditions that the built-in functions can't state. Null results don't hold."""

    @F.pandas_udf("boolean")
    def holds(*series: pd.Series) -> pd.Series:
        return test(*series)

    return df.where(holds(*cols))


def facts_by(df: DataFrame, make: Callable[[pd.DataFrame], pd.DataFrame], schema: str) -> DataFrame:
    """Facts that a Python function makes of batches of rows, any number for each row."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            yield make(part)

    return df.mapInPandas(run, schema)


def letters_table(spark: SparkSession, name: str = "letters_of") -> None:
    """Registers a table function (id, text) -> (id, letter): one row for each different character."""

    @F.udtf(returnType="id: bigint, letter: string", useArrow=True)
    class Letters:
        def eval(self, id: int, text: str):
            for c in sorted(set(text or "")):
                yield id, c

    spark.udtf.register(name, Letters)


def save_bucketed(df: DataFrame, name: str, cols: list[str], buckets: int = 64) -> DataFrame:
    """A table bucketed and sorted by columns, so that later joins and aggregations on them need no exchange. Its files lie under the shared folder and go with the session."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.bucketBy(buckets, *cols).sortBy(*cols).option("path", path).mode("overwrite").saveAsTable(name)
    forget_at_exit(df.sparkSession, path)
    return df.sparkSession.table(name)


def explain(spark: SparkSession, program: Program, query: Atom, base: dict[str, DataFrame], method: str = "demand_subsuming") -> str:
    """Patterns, rewritten rules, symbolic costs, and the physical plan of every rule's first hypothesis joined with the rest."""
    ready, asked = prepare(program, query, method)
    mode = "variant" if "variant" in method or "magic" in method else "subsuming"
    found = variant_patterns(program, query) if mode == "variant" else subsuming_patterns(program, query)
    lines = [f"method {method}, query {asked}", "patterns " + ", ".join(f"{p}^{s}" for p, s in found)]
    lines += [f"time {program_time(program, query, mode)}", f"space {program_space(program, query, mode)}", *map(repr, ready.rules)]
    e = Evaluation(spark, ready, base, count_firings=False, store_base=False)
    for rule in ready.rules:
        sources = [e.base[a.pred] if a.pred in e.base else e.relations[a.pred].facts() for a in rule.body]
        lines += [f"-- {rule.origin}", e.head_rows(rule, e._body(rule, sources, 0)[0])._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))]
    return "\n".join(lines)
