"""Joins that Spark plans badly when written plainly: ranges by buckets, as-of and interval joins by sorted unions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, value: str, low: str, high: str, width: int) -> DataFrame:
    """Rows with low <= value <= high: both sides meet in buckets of `width`, an equi-join without a cross product."""
    a = left.withColumn("__b", F.floor(F.col(value) / width))
    b = right.withColumn("__b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, "__b").where(F.col(value).between(F.col(low), F.col(high))).drop("__b")


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, since: str, take: list[str]) -> DataFrame:
    """Each left row with the columns of the last right row of its key that isn't later. One shuffle and sort, no range
    join: both sides are merged by time and the last right values carried forward."""
    payload = F.struct(*[F.col(c) for c in take])
    a = left.select(F.col(key), F.col(at).alias("__t"), F.lit(1).alias("__o"), F.struct(*left.columns).alias("__l"), F.lit(None).cast(right.select(payload.alias("p")).schema["p"].dataType).alias("__r"))
    b = right.select(F.col(key), F.col(since).alias("__t"), F.lit(0).alias("__o"), F.lit(None).cast(a.schema["__l"].dataType).alias("__l"), payload.alias("__r"))
    w = Window.partitionBy(key).orderBy("__t", "__o").rowsBetween(Window.unboundedPreceding, 0)
    out = a.unionByName(b).withColumn("__r", F.last("__r", ignorenulls=True).over(w)).where("__o = 1")
    return out.select("__l.*", *[F.col(f"__r.{c}").alias(c) for c in take])


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int, hot: Column) -> DataFrame:
    """Equi-join in which rows of hot keys are spread over `salts` tasks; the right side's hot rows are repeated for them."""
    a = left.withColumn("__s", F.when(hot, F.pmod(F.monotonically_increasing_id(), F.lit(salts))).otherwise(F.lit(0)).cast("int"))
    b = right.withColumn("__s", F.explode(F.when(hot, F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))))
    return a.join(b, [key, "__s"]).drop("__s")
