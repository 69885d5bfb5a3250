"""Accuracy of recommended routes, and the cost model."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MEASURES = ("prec_seg", "prec_dist", "rec_seg", "rec_dist")


def route_accuracy(recommended: DataFrame, truth: DataFrame, segments: DataFrame) -> DataFrame:
    """qid and the four measures; both inputs are (qid, seg). A query without a recommendation scores zero."""
    length = segments.select("seg", "length_m")
    mark = lambda df, name: df.select("qid", "seg").distinct().withColumn(name, F.lit(1))
    each = mark(truth, "t").join(mark(recommended, "r"), ["qid", "seg"], "full").join(length, "seg")
    own, rec, hit = F.col("t").isNotNull(), F.col("r").isNotNull(), F.col("t").isNotNull() & F.col("r").isNotNull()
    total = lambda c, v: F.sum(F.when(c, v).otherwise(F.lit(0.0)))
    one, m = F.lit(1.0), F.col("length_m")
    sums = each.groupBy("qid").agg(total(own, one).alias("nt"), total(rec, one).alias("nr"), total(hit, one).alias("nh"), total(own, m).alias("mt"), total(rec, m).alias("mr"), total(hit, m).alias("mh"))
    share = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(0.0)
    return sums.where("nt > 0").select("qid", share("nh", "nr").alias("prec_seg"), share("mh", "mr").alias("prec_dist"), share("nh", "nt").alias("rec_seg"), share("mh", "mt").alias("rec_dist"))


def accuracy_summary(accuracy: DataFrame, average: str = "macro", recommended: DataFrame | None = None, truth: DataFrame | None = None, segments: DataFrame | None = None) -> DataFrame:
    """One row: the four measures and their mean. "micro" sums over all queries before dividing."""
    if average == "macro":
        out = accuracy.agg(*[F.avg(m).alias(m) for m in MEASURES])
    else:
        one = lambda df: df.select(F.concat_ws("-", "qid", "seg").alias("seg"), F.lit(0).alias("qid"), F.col("seg").alias("s")).distinct()
        keys = one(recommended).unionByName(one(truth)).distinct().join(segments.select(F.col("seg").alias("s"), "length_m"), "s").select("seg", "length_m")
        out = route_accuracy(one(recommended), one(truth), keys).select(*MEASURES)
    return out.withColumn("mean", sum((F.col(m) for m in MEASURES), F.lit(0.0)) / 4)


def improvement(summaries: DataFrame, base: str, better: str) -> DataFrame:
    """points: difference of the four-measure means in percentage points; relative: in percent. summaries: method, mean."""
    a = summaries.where(F.col("method") == better).select(F.col("mean").alias("m1"))
    b = summaries.where(F.col("method") == base).select(F.col("mean").alias("m0"))
    return a.join(F.broadcast(b)).select(F.lit(better).alias("better"), F.lit(base).alias("base"), F.round(100 * (F.col("m1") - F.col("m0")), 3).alias("points"), F.round(100 * (F.col("m1") / F.col("m0") - 1), 3).alias("relative"))


def cost_model(spark: SparkSession, shapes: list[tuple[str, int, int]], k: int = 1) -> DataFrame:
    """dataset, n, m, k: operations of the adjacency and bipartite forms, stored elements of both, and the ratios."""
    df = spark.createDataFrame([(d, n, m, k) for d, n, m in shapes], "dataset string, n bigint, m bigint, k int")
    n, m, kk = (F.col(x).cast("double") for x in ("n", "m", "k"))
    full, bip = kk * F.pow(n + m, F.lit(3.0)), kk * n * m * m
    return df.select("dataset", "n", "m", "k", full.alias("full_ops"), bip.alias("bipartite_ops"), F.round(full / bip, 3).alias("ops_ratio"), F.pow(n + m, F.lit(2.0)).alias("full_elements"), (n * m).alias("bipartite_elements"), F.round(F.pow(n + m, F.lit(2.0)) / (n * m), 3).alias("element_ratio"))
