"""Relational idioms that the methods' users need beyond plain Spark: as-of and interval joins, deltas between versions, samples by hash."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.fingerprint import digits, fingerprint


def asof_join(left: DataFrame, right: DataFrame, by: str, at_left: str, at_right: str, values: list[str]) -> DataFrame:
    """left with the values of the latest row of right at or before it, per key.

    One union and one window: a single shuffle by key, whatever the number of matches, and no range join.
    """
    l = left.select("*", F.col(at_left).alias("_at"), F.lit(1).alias("_side"), *[F.lit(None).cast(dict(right.dtypes)[v]).alias(f"_v_{v}") for v in values])  # noqa: E741
    columns = left.columns
    r = right.select(*[F.col(by) if c == by else F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in columns], F.col(at_right).alias("_at"), F.lit(0).alias("_side"), *[F.col(v).alias(f"_v_{v}") for v in values])
    w = Window.partitionBy(by).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    joined = l.unionByName(r).select("*", *[F.last(f"_v_{v}", ignorenulls=True).over(w).alias(v) for v in values])
    return joined.filter("_side = 1").select(*columns, *values)


def interval_join(left: DataFrame, right: DataFrame, by: list[str], at_left: str, at_right: str, seconds: int) -> DataFrame:
    """Pairs with at_left <= at_right <= at_left + seconds: an equi join on slots of that length, each left row in two, then the exact test."""
    slot = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / seconds)
    l = left.withColumn("_slot", F.explode(F.array(slot(at_left), slot(at_left) + 1)))  # noqa: E741
    r = right.withColumn("_slot", slot(at_right))
    inside = (F.col(at_right) >= F.col(at_left)) & (F.col(at_right) <= F.col(at_left) + F.expr(f"make_dt_interval(0, 0, 0, {seconds})"))
    return l.join(r, [*by, "_slot"]).filter(inside).drop("_slot")


def hash_sample(df: DataFrame, key: Column, share: float) -> DataFrame:
    """The same keys every time and everywhere: those whose digest is in the lowest share."""
    return df.filter(digits(fingerprint(key.cast("string")), 1) < F.lit(int(share * (1 << 32))))


def version_delta(recipe: DataFrame) -> DataFrame:
    """vm_id, version, added, dropped against the version before, by the neighbours of each fingerprint's versions: no self join."""
    w = Window.partitionBy("vm_id", "fp").orderBy("version")
    near = recipe.select("vm_id", "version", F.lag("version").over(w).alias("_b"), F.lead("version").over(w).alias("_n"))
    added = near.filter("_b is null or _b < version - 1").select("vm_id", "version", F.lit(1).alias("added"), F.lit(0).alias("dropped"))
    dropped = near.filter("_n is null or _n > version + 1").select("vm_id", (F.col("version") + 1).alias("version"), F.lit(0), F.lit(1))
    return added.union(dropped).groupBy("vm_id", "version").agg(F.sum("added").alias("added"), F.sum("dropped").alias("dropped"))
