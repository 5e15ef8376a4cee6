"""The relational operators around rules, each a thin, declarative use of Spark's own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def equi_join(left: DataFrame, right: DataFrame, on: list[str], strategy: str = "auto", how: str = "inner") -> DataFrame:
    """strategy: auto (Catalyst and AQE choose), merge, hash (shuffled), broadcast (only for a right side known to be small)."""
    hint = {"auto": None, "merge": "merge", "hash": "shuffle_hash", "broadcast": "broadcast"}[strategy]
    return left.join(right.hint(hint) if hint else right, on, how)


def range_join(left: DataFrame, right: DataFrame, key: str, left_at: str, right_at: str, seconds: int) -> DataFrame:
    """Pairs with equal keys and right_at in (left_at, left_at + seconds]. Time buckets turn the range into equality: each left row meets two buckets."""
    bucket = lambda c: F.floor(F.unix_timestamp(c) / seconds)
    a = left.withColumn("bucket", F.explode(F.array(bucket(F.col(left_at)), bucket(F.col(left_at)) + 1)))
    b = right.withColumn("bucket", bucket(F.col(right_at)))
    inside = (F.col(right_at) > F.col(left_at)) & (F.col(right_at) <= F.col(left_at) + F.make_dt_interval(secs=F.lit(seconds)))
    return a.join(b, [key, "bucket"]).where(inside).drop("bucket")


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str, tie: str) -> DataFrame:
    """left with `value` of the right row of the same key latest before it, ties by `tie`; one union and window instead of a join."""
    marked = left.withColumn("__value", F.lit(None).cast(right.schema[value].dataType)).withColumn("__left", F.lit(True))
    other = right.select(*[F.col(c) if c in right.columns and c in (key, at, tie) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.col(value).alias("__value"), F.lit(False).alias("__left"))
    window = Window.partitionBy(key).orderBy(at, tie, "__left").rowsBetween(Window.unboundedPreceding, -1)
    return marked.unionByName(other).withColumn(value, F.last("__value", ignorenulls=True).over(window)).where("__left").drop("__value", "__left")


def salted_join(left: DataFrame, right: DataFrame, on: list[str], salts: int = 16) -> DataFrame:
    """Inner join whose hot keys are spread over `salts` tasks: left rows take one salt, right rows all."""
    a = left.withColumn("__salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    b = right.withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return a.join(b, [*on, "__salt"]).drop("__salt")


def top_per_group(df: DataFrame, group: list[str], order: list[Column], k: int) -> DataFrame:
    """The k first rows of each group; the rank filter is pushed below the shuffle by Catalyst."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).where(F.col("rank") <= k)
