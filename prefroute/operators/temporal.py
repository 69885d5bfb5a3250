"""Temporal dependency: histogram of time differences, its decay, and counts weighted by neighbouring intervals."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def behavior_totals(freq: DataFrame) -> DataFrame:
    """kind, a, b, t, f over all users: at most T rows a location, whatever the number of users."""
    return freq.groupBy("kind", "a", "b", "t").agg(F.sum("f").alias("f"))


def time_difference_histogram(freq: DataFrame, T: int = 24, circular: bool = True, pairs: str = "ordered", kinds: tuple[str, ...] = ("A", "T"), by: str = "max") -> DataFrame:
    """k, freq, norm for lags -T/2..T/2. Lag 0 counts pairs of equal intervals; a lag k counts products of counts, over both signs.

    pairs="ordered" gives each sign the full product, "unordered" half of it.
    """
    totals = behavior_totals(freq.where(F.col("kind").isin(*kinds)))
    vector = totals.groupBy("kind", "a", "b").agg(F.map_from_entries(F.collect_list(F.struct("t", "f"))).alias("m"))  # at most T entries
    entries = F.map_entries("m")
    zero = vector.select(F.lit(0).alias("k"), F.explode(F.transform(entries, lambda e: e["value"] * (e["value"] - 1) / 2)).alias("x"))
    other = vector.select(F.explode(F.flatten(F.transform(entries, lambda p: F.transform(F.filter(entries, lambda q: q["key"] > p["key"]), lambda q: F.struct((q["key"] - p["key"]).alias("d"), (p["value"] * q["value"]).alias("x")))))).alias("e"))
    lag = F.least(F.col("e.d"), T - F.col("e.d")) if circular else F.col("e.d")
    scale = 1.0 if pairs == "ordered" else 0.5
    signed = other.select(lag.alias("d"), F.col("e.x").alias("x")).groupBy("d").agg(F.sum("x").alias("x")).select(F.explode(F.array(-F.col("d"), F.col("d"))).alias("k"), (F.col("x") * scale).alias("x"))
    most = T // 2 if circular else T - 1
    bins = freq.sparkSession.range(-most, most + 1).select(F.col("id").cast("int").alias("k"))
    summed = bins.join(zero.unionByName(signed).groupBy("k").agg(F.sum("x").alias("freq")), "k", "left").select("k", F.coalesce("freq", F.lit(0.0)).alias("freq"))
    whole = summed.agg((F.max if by == "max" else F.sum)("freq").alias("whole"))
    return summed.join(F.broadcast(whole)).select("k", "freq", F.when(F.col("whole") > 0, F.col("freq") / F.col("whole")).otherwise(0.0).alias("norm"))


@dataclass(frozen=True)
class DecayFit:
    a: float
    b: float

    @property
    def decays(self) -> bool:
        return self.b < 0

    def weight(self, k: int) -> float:
        return 1.0 if k == 0 else self.a * math.exp(self.b * abs(k))


def fit_frame(hist: DataFrame, bins: int = 3) -> DataFrame:
    """a, b of a*exp(b*k) over the closest `bins` lags, by a line through the logarithms (empty bins left out)."""
    near = hist.where((F.col("k") >= 0) & (F.col("k") < bins) & (F.col("norm") > 0)).withColumn("y", F.ln("norm"))
    return near.agg(F.exp(F.regr_intercept("y", F.col("k").cast("double"))).alias("a"), F.regr_slope("y", F.col("k").cast("double")).alias("b"))


def fit_decay(hist: DataFrame, bins: int = 3, method: str = "log_linear", strict: bool = False) -> DecayFit:
    r = fit_frame(hist, bins).first()
    if r.a is None:
        raise ValueError("fewer than two lags have counts")
    fit = DecayFit(r.a, r.b)
    if method == "gauss_newton":  # at most `bins` points
        points = [(x.k, x.norm) for x in hist.where((F.col("k") >= 0) & (F.col("k") < bins)).collect()]
        k, y = (np.array(v, dtype=float) for v in zip(*points, strict=True))
        p = np.array([fit.a, fit.b])
        for _ in range(100):
            e = np.exp(p[1] * k)
            jac = np.stack([e, p[0] * k * e], axis=1)
            step = np.linalg.lstsq(jac, y - p[0] * e, rcond=None)[0]
            p = p + step
            if np.abs(step).max() < 1e-12:
                break
        fit = DecayFit(float(p[0]), float(p[1]))
    if strict and not fit.decays:
        raise ValueError(f"no decay: b = {fit.b}")
    return fit


def weights_from_hist(hist: DataFrame, lags: int) -> DataFrame:
    """k, w straight from the histogram, lag 0 as one."""
    base = hist.where("k = 0").select(F.col("norm").alias("n0"))
    return hist.where(F.abs("k") <= lags).join(F.broadcast(base)).select("k", F.when(F.col("k") == 0, 1.0).otherwise(F.col("norm") / F.col("n0")).alias("w"))


def decay_weights(spark: SparkSession, fit: DecayFit, lags: int = 3) -> DataFrame:
    return spark.createDataFrame([(k, fit.weight(k)) for k in range(-lags, lags + 1)], "k int, w double")


def apply_time_weights(fhat: DataFrame, weights: DataFrame | None, T: int = 24, intervals: DataFrame | None = None, circular: bool = True) -> DataFrame:
    """f(t) plus what neighbouring intervals lend. intervals (user, t): only those pairs are made."""
    if weights is None:
        return fhat
    lent = fhat.join(F.broadcast(weights)).withColumn("t2", F.col("t") + F.col("k"))
    lent = lent.withColumn("t2", F.pmod("t2", F.lit(T))) if circular else lent.where((F.col("t2") >= 0) & (F.col("t2") < T))
    lent = lent.select("user", "kind", "a", "b", F.col("t2").cast("int").alias("t"), (F.col("f") * F.col("w")).alias("f"))
    if intervals is not None:
        lent = lent.join(intervals.select("user", "t").distinct(), ["user", "t"], "left_semi")
    return lent.groupBy("user", "kind", "a", "b", "t").agg(F.sum("f").alias("f"))
