"""Synthetic relations of exact size, made by executors: worst cases for a chosen fan-out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def worst_case(spark: SparkSession, groups: int, fan: int) -> DataFrame:
    """c0, c1: `groups` complete bipartite layers of width fan, so every value has the greatest fan-out and the relation groups * fan^2 rows."""
    g = F.floor(F.col("id") / (fan * fan))
    return spark.range(groups * fan * fan).select((g * fan + F.floor(F.col("id") / fan) % fan).cast("long").alias("c0"), ((g + 1) * fan + F.col("id") % fan).cast("long").alias("c1"))


def worst_statements(spark: SparkSession, groups: int, fan: int) -> dict[str, DataFrame]:
    """The four kinds of statements over one set of groups * fan variables, each a bipartite cycle of layers with the same fan-out."""
    wide = groups * fan
    pairs = worst_case(spark, groups, fan).select("c0", (F.col("c1") % wide).alias("c1"))
    return {kind: pairs for kind in ("address_of", "copy", "load", "store")}
