"""Operators around digests that Spark has no single call for, as compositions of its own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, left_at: str, right_at: str, width: int, keys: list[tuple[str, str]] = (), unit_seconds: int = 86400) -> DataFrame:
    """Pairs with left_at <= right_at < left_at + width units. Times are cut into bins of the width, so each left row
    meets two bins by an equi-join instead of all rows. Columns must differ in name."""
    sec = lambda c: F.unix_seconds(F.col(c).cast("timestamp"))
    span = width * unit_seconds
    a = left.withColumn("bin__", F.explode(F.array(F.floor(sec(left_at) / span), F.floor(sec(left_at) / span) + 1)))
    b = right.withColumn("bin2__", F.floor(sec(right_at) / span))
    on = (F.col("bin__") == F.col("bin2__")) & (F.col(left_at) <= F.col(right_at)) & (sec(right_at) < sec(left_at) + span)
    for x, y in keys:
        on = on & (F.col(x) == F.col(y))
    return a.join(b, on).drop("bin__", "bin2__")


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str, tie: str, name: str) -> DataFrame:
    """left with, for each row, the value of the latest right row of its key at or before its time: a union and a
    running last value, one shuffle by key. tie breaks equal times on the left; of equal times on the right the
    greatest value counts."""
    l = left.select("*", F.lit(None).cast(dict(right.dtypes)[value]).alias("v__"), F.lit(1).alias("side__"))  # noqa: E741
    r = right.groupBy(by, at).agg(F.max(value).alias("v__")).withColumn("side__", F.lit(0))
    both = l.unionByName(r, allowMissingColumns=True)
    order = Window.partitionBy(by).orderBy(at, "side__", F.col(tie).asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(name, F.last("v__", ignorenulls=True).over(order)).where("side__ = 1").drop("v__", "side__")


def top_per_group(df: DataFrame, by: list[str], order: list[Column], n: int) -> DataFrame:
    return df.withColumn("rank__", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank__") <= n).drop("rank__")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int, how: str = "inner") -> DataFrame:
    """An equi-join whose hot keys are spread: left rows get a salt, right rows one copy a salt. The right side should
    be small for a key."""
    a = left.withColumn("salt__", F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int"))
    b = right.withColumn("salt__", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "salt__"], how).drop("salt__")
