"""As-of joins: the latest version before each event, without gathering a key in one task."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof(events: DataFrame, versions: DataFrame, time: str, by: str, value: str, per_range: int = 3_600_000_000) -> DataFrame:
    """``events`` with ``value`` of the last row of ``versions(by, time, value)`` at or before ``time``; null if none.

    Times are integers. Inside ranges of time both sides are merged in order; what a range
    starts from is the last version of the ranges before it.
    """
    e = events.select("*", F.floor(F.col(time) / per_range).alias("__r"), F.lit(1).alias("__side"), F.lit(None).cast(versions.schema[value].dataType).alias("__v"))
    v = versions.select(by, time, F.floor(F.col(time) / per_range).alias("__r"), F.lit(0).alias("__side"), F.col(value).alias("__v"))
    both = e.unionByName(v, allowMissingColumns=True)
    inside = Window.partitionBy(by, "__r").orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0)
    both = both.withColumn("__own", F.last("__v", ignorenulls=True).over(inside))
    last = both.groupBy(by, "__r").agg(F.max_by("__v", F.when(F.col("__side") == 0, F.col(time))).alias("__last"))
    carry = F.last("__last", ignorenulls=True).over(Window.partitionBy(by).orderBy("__r").rowsBetween(Window.unboundedPreceding, -1))
    last = last.select(F.col(by).alias("__b"), F.col("__r").alias("__q"), carry.alias("__carry"))
    out = both.where("__side = 1").join(last, F.col(by).eqNullSafe(F.col("__b")) & (F.col("__r") == F.col("__q")))
    return out.select(*events.columns, F.coalesce("__own", "__carry").alias(value))
