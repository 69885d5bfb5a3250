"""General operators around the methods: as-of, interval and range joins without cross joins; rankings and rollups."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """left with the last `value` of right at or before its time: one sort of the union instead of a join by inequality."""
    cols = left.columns
    none = F.lit(None)
    tagged = left.select(*cols, F.lit(1).alias("_side"), none.cast(right.schema[value].dataType).alias("_v")).unionByName(right.select(by, at, F.lit(0).alias("_side"), F.col(value).alias("_v")), allowMissingColumns=True)
    order = W.partitionBy(by).orderBy(at, "_side").rowsBetween(W.unboundedPreceding, W.currentRow)
    return tagged.withColumn(value, F.last("_v", ignorenulls=True).over(order)).where("_side = 1").select(*cols, value)


def interval_join(points: DataFrame, spans: DataFrame, by: str, at: Column, start: Column, end: Column, width_s: int) -> DataFrame:
    """Pairs with start <= at <= end (seconds): spans are cut to buckets of a width, and the join is on key and bucket."""
    p = points.withColumn("_b", F.floor(at / width_s))
    s = spans.withColumn("_b", F.explode(F.sequence(F.floor(start / width_s), F.floor(end / width_s))))
    return p.join(s, [by, "_b"]).where((at >= start) & (at <= end)).drop("_b")


def top_per(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(W.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)
