"""Joins that Spark has no operator for, as equi-joins on bins or as windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def range_join(left: DataFrame, right: DataFrame, left_value: str, right_value: str, reach: float, on: list[str] = []) -> DataFrame:  # noqa: B006
    """Pairs with abs(left_value - right_value) <= reach: bins of width reach, each left row in three of them."""
    bin_of = lambda c: F.floor(F.col(c) / reach).cast("long")
    spread = left.withColumn("__bin", F.explode(F.sequence(bin_of(left_value) - 1, bin_of(left_value) + 1)))
    joined = spread.join(right.withColumn("__bin", bin_of(right_value)), [*on, "__bin"])
    return joined.where(F.abs(F.col(left_value) - F.col(right_value)) <= reach).drop("__bin")


def interval_join(points: DataFrame, spans: DataFrame, at: str, begin: str, end: str, width: float, on: list[str] = []) -> DataFrame:  # noqa: B006
    """Points inside [begin, end): spans are repeated over the bins they touch, so both sides meet in an equi-join."""
    spread = spans.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(begin) / width).cast("long"), F.floor(F.col(end) / width).cast("long"))))
    joined = points.withColumn("__bin", F.floor(F.col(at) / width).cast("long")).join(spread, [*on, "__bin"])
    return joined.where((F.col(at) >= F.col(begin)) & (F.col(at) < F.col(end))).drop("__bin")


def asof_join(left: DataFrame, right: DataFrame, time: str, on: list[str], values: list[str]) -> DataFrame:
    """left with the values of the latest right row at or before its time, by one shuffle on `on` and no join."""
    tagged = left.select(*on, time, F.struct(*left.columns).alias("__row"), *[F.lit(None).cast(right.schema[v].dataType).alias(v) for v in values], F.lit(1).alias("__side"))
    stats = right.select(*on, time, F.lit(None).cast(tagged.schema["__row"].dataType).alias("__row"), *values, F.lit(0).alias("__side"))
    before = Window.partitionBy(*on).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0)
    filled = tagged.unionByName(stats).select("__row", *[F.last(v, ignorenulls=True).over(before).alias(v) for v in values])
    return filled.where(F.col("__row").isNotNull()).select("__row.*", *values)


def salted_join(large: DataFrame, small: DataFrame, on: list[str], salts: int = 16, salt_by: Column | None = None) -> DataFrame:
    """An inner join whose hot keys are spread over `salts` tasks; the smaller side is repeated so often."""
    key = F.pmod(F.xxhash64(*(large.columns)) if salt_by is None else salt_by, F.lit(salts)).cast("int")
    return large.withColumn("__salt", key).join(small.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), [*on, "__salt"]).drop("__salt")
