"""Joins that Spark has no operator for, as equi-joins on bins or as windows over a union."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def range_join(df: DataFrame, other: DataFrame, value: str, lo: str, hi: str, width: float) -> DataFrame:
    """Rows with lo <= value <= hi: each interval is dealt to the bins it touches, so no nested loop over both sides."""
    bin_of = lambda c: F.floor(F.col(c) / F.lit(width))
    left = df.withColumn("_bin", bin_of(value))
    right = other.withColumn("_bin", F.explode(F.sequence(bin_of(lo), bin_of(hi))))
    return left.join(right, "_bin").where(F.col(value).between(F.col(lo), F.col(hi))).drop("_bin")


def interval_join(df: DataFrame, other: DataFrame, keys: list[str], left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Rows of equal keys where the right time lies at or after the left one by at most `seconds`."""
    slot = lambda c: F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / seconds)
    left = df.withColumn("_slot", F.explode(F.array(slot(left_time), slot(left_time) + 1)))
    right = other.withColumn("_slot", slot(right_time))
    gap = F.col(right_time).cast("timestamp").cast("double") - F.col(left_time).cast("timestamp").cast("double")
    return left.join(right, [*keys, "_slot"]).where((gap >= 0) & (gap <= seconds)).drop("_slot")


def asof_join(df: DataFrame, other: DataFrame, keys: list[str], time: str, order: str, values: list[str]) -> DataFrame:
    """df with `values` of the last row of other of the same keys at or before its time (of equal times the largest
    `order`); null if there is none.  One sort per key over the union, no join."""
    right = other.select(*keys, time, F.lit(0).alias("_side"), F.col(order).alias("_order"), F.struct(*values).alias("_v"))
    left = df.select("*", F.lit(1).alias("_side"), F.lit(None).cast(right.schema["_order"].dataType).alias("_order"))
    w = Window.partitionBy(*keys).orderBy(time, "_side", "_order").rowsBetween(Window.unboundedPreceding, 0)
    both = left.unionByName(right, allowMissingColumns=True)
    out = both.withColumn("_v", F.last("_v", ignorenulls=True).over(w)).where("_side = 1")
    return out.select(*df.columns, *(F.col(f"_v.{v}").alias(v) for v in values))


def salted(df: DataFrame, other: DataFrame, on: list[str], salts: int, how: str = "inner") -> DataFrame:
    """An equi-join whose left rows of one key spread over `salts` tasks; the right side is copied as often."""
    left = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts)).cast("int"))
    right = other.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, [*on, "_salt"], how).drop("_salt")


def checked_broadcast(df: DataFrame, max_bytes: int = 64 << 20) -> DataFrame:
    """df with a broadcast hint if Catalyst's estimate of its size allows; else as it is, for a shuffled join."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return F.broadcast(df) if size <= max_bytes else df


def within(col: Column, centre: Column, share: float) -> Column:
    return col.between(centre * (1 - share), centre * (1 + share))
