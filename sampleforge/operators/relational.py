"""Joins and orderings around the sampling methods: interval, as-of, top-k, bands."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def interval_join(left: DataFrame, right: DataFrame, left_bounds: tuple[str, str], right_bounds: tuple[str, str], width: int) -> DataFrame:
    """Pairs whose whole-number intervals overlap, each once: both sides go to every slot of `width` they touch, meet there by an
    equi join, and a pair is kept in the first slot they share."""
    a, b = left_bounds, right_bounds
    x = left.withColumn("__slot", F.explode(F.sequence(F.floor(F.col(a[0]) / width), F.floor(F.col(a[1]) / width))))
    y = right.withColumn("__other", F.explode(F.sequence(F.floor(F.col(b[0]) / width), F.floor(F.col(b[1]) / width))))
    met = x.join(y, F.col("__slot") == F.col("__other")).where(F.expr(f"{a[0]} <= {b[1]} and {b[0]} <= {a[1]}"))
    return met.where(F.col("__slot") == F.floor(F.greatest(F.col(a[0]), F.col(b[0])) / width)).drop("__slot", "__other")


def asof_join(left: DataFrame, right: DataFrame, time: str, by: str, value: str) -> DataFrame:
    """left with the last `value` of right at or before its time, within the same `by`: one union and one window, no pairs."""
    both = left.select(by, time, F.lit(1).alias("__side"), F.struct(*left.columns).alias("__row"), F.lit(None).cast(right.schema[value].dataType).alias(value))
    other = right.select(by, time, F.lit(0).alias("__side"), F.lit(None).cast(left.select(F.struct(*left.columns)).schema[0].dataType).alias("__row"), value)
    last = F.last(value, ignorenulls=True).over(Window.partitionBy(by).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0))
    return both.unionByName(other).withColumn("__last", last).where("__side = 1").select("__row.*", F.col("__last").alias(value))


def top_k(df: DataFrame, order: list, k: int) -> DataFrame:
    """The first k rows of an order, by a top-k per task and one merge."""
    return df.orderBy(*order).limit(k)


def salted_bottom_k(df: DataFrame, key: str, order: str, salts: int = 64) -> DataFrame:
    """The `k` (a column) rows of least `order` per key, for keys of any size: bottom-k per salt first, then per key."""
    salted = df.withColumn("__salt", F.pmod(F.xxhash64(order), F.lit(salts)))
    part = F.row_number().over(Window.partitionBy(key, "__salt").orderBy(order))
    whole = F.row_number().over(Window.partitionBy(key).orderBy(order))
    near = salted.withColumn("__r", part).where(F.col("__r") <= F.col("k")).drop("__r", "__salt")
    return near.withColumn("__r", whole).where(F.col("__r") <= F.col("k")).drop("__r")
