"""SQL functions of the methods: expressions where possible, and one table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, StructField, StructType


def seg_cost(f, total, d, alpha):
    return -F.ln((F.coalesce(f, F.lit(0.0)) + alpha) / (F.coalesce(total, F.lit(0.0)) + alpha * d))


def decay_weight(k, a, b):
    return F.when(k == 0, F.lit(1.0)).otherwise(a * F.exp(b * F.abs(k)))


def circular_gap(t1, t2, T):
    return F.least(F.abs(t1 - t2), T - F.abs(t1 - t2))


def haversine_m(lat1, lng1, lat2, lng2):
    a = F.pow(F.sin(F.radians(lat2 - lat1) / 2), 2) + F.cos(F.radians(lat1)) * F.cos(F.radians(lat2)) * F.pow(F.sin(F.radians(lng2 - lng1) / 2), 2)
    return 2 * 6371000.0 * F.asin(F.sqrt(a))


@F.pandas_udf(DoubleType())
def point_segment_m(x: pd.Series, y: pd.Series, x1: pd.Series, y1: pd.Series, x2: pd.Series, y2: pd.Series) -> pd.Series:
    dx, dy = x2 - x1, y2 - y1
    along = (((x - x1) * dx + (y - y1) * dy) / (dx * dx + dy * dy).clip(lower=1e-12)).clip(0, 1)
    return ((x - x1 - along * dx) ** 2 + (y - y1 - along * dy) ** 2) ** 0.5


@F.udtf(returnType=StructType([StructField(c, IntegerType()) for c in ("pos", "seg", "next")]))
class RouteSteps:
    def eval(self, path):
        for i, s in enumerate(path or ()):
            yield i, s, path[i + 1] if i + 1 < len(path) else None


def register(spark: SparkSession) -> None:
    spark.sql("create or replace temporary function seg_cost(f double, total double, d double, alpha double) returns double return -ln((coalesce(f, 0) + alpha) / (coalesce(total, 0) + alpha * d))")
    spark.sql("create or replace temporary function decay_weight(k int, a double, b double) returns double return case when k = 0 then 1 else a * exp(b * abs(k)) end")
    spark.sql("create or replace temporary function circular_gap(t1 int, t2 int, T int) returns int return least(abs(t1 - t2), T - abs(t1 - t2))")
    spark.udtf.register("route_steps", RouteSteps)
