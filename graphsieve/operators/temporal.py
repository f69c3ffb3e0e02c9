"""Joins in time: for each row the last one before it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, value: str, out: str) -> DataFrame:
    """left with `out`: right's `value` of the last row of the same key at or before left's time; null where there is none.

    One pass over both tables in order of time within a key, without pairs of rows; of right's rows at one time the
    largest value counts.
    """
    names = [c for c in left.columns if c not in (key, time)]
    both = left.select(key, time, F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.struct(*names).alias("_row")).unionByName(
        right.groupBy(key, time).agg(F.max(value).alias("_v")).select(key, time, F.lit(0).alias("_side"), "_v"), allowMissingColumns=True
    )
    order = Window.partitionBy(key).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(out, F.last("_v", ignorenulls=True).over(order)).filter("_side = 1").select(key, time, "_row.*", out)
