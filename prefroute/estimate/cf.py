"""Collaborative-filtering baselines: item-based and matrix factorisation."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from prefroute.estimate.gram import gram, over_blocks
from prefroute.session import reachable

MAX_PAIRS = 500_000_000  # as rows


class CapacityExceeded(RuntimeError):
    """Item-based filtering would make more pairs than allowed."""


def pair_count(ub: DataFrame) -> int:
    """Pairs of behaviours with a common user, counted once per user, from degrees alone."""
    return ub.groupBy("uid").agg(F.count(F.lit(1)).alias("d")).agg(F.coalesce(F.sum(F.col("d") * (F.col("d") - 1) / 2), F.lit(0)).cast("bigint")).first()[0]


def within(ub: DataFrame, max_pairs: int) -> None:
    pairs = pair_count(ub)
    if pairs > max_pairs:
        raise CapacityExceeded(f"{pairs} pairs, allowed are {max_pairs}")


def _similarities(g, sim: str, min_sim: float, low: int) -> np.ndarray:
    """Behaviours x columns from low: similarities over min_sim, zero elsewhere."""
    s = g.made(low)
    if sim == "cosine":
        s[s <= min_sim] = 0
        return s
    here = np.arange(low, low + s.shape[1])
    s[here, here - low] = 0
    for k, row in enumerate(s):  # a row at a time: no second table
        at = np.flatnonzero(row > 0)
        q1, q2, dot = g.size[k], g.size[here[at]], row[at]
        row[at] = dot / (q1 + q2 - dot) if sim == "jaccard" else np.divide(dot, np.sqrt(q1 * q2), out=np.zeros(len(at)), where=q1 * q2 > 0)
        row[row <= min_sim] = 0
    return s


def item_similarity(ub: DataFrame, sim: str = "cosine", min_sim: float = 0.0, top_n: int | None = None, max_pairs: int | None = None, cells: int | None = None) -> DataFrame:
    """b1, b2, sim, both directions. cosine, jaccard (sets of users) or adjusted_cosine (counts less the user's mean).

    Tasks make them as columns (see gram). Where they cannot open the shared folder, or a limit under zero asks for pairs that are
    not alike, pairs are joined as rows, MAX_PAIRS at most. max_pairs, if given, holds for both."""
    columns = min_sim >= 0 and reachable(ub.sparkSession)
    if max_pairs is not None or not columns:
        within(ub, MAX_PAIRS if max_pairs is None else max_pairs)
    x = ub
    if sim == "adjusted_cosine":
        x = ub.join(ub.groupBy("uid").agg(F.avg("f").alias("m")).hint("merge"), "uid").select("uid", "bid", (F.col("f") - F.col("m")).alias("f"))
    elif sim == "jaccard":
        x = ub.select("uid", "bid", F.lit(1.0).alias("f"))
    s = _columns(x, sim, min_sim, cells) if columns else _joined(x, sim, min_sim)
    if top_n:
        s = s.withColumn("_r", F.row_number().over(W.partitionBy("b1").orderBy(F.desc("sim"), "b2"))).where(F.col("_r") <= top_n).drop("_r")
    return s


def _columns(x: DataFrame, sim: str, min_sim: float, cells: int | None) -> DataFrame:
    def solve(g, lows):
        for low in lows:
            s = _similarities(g, sim, min_sim, low).T
            for k in range(0, len(s), 32):
                b1, b2 = np.nonzero(s[k : k + 32])
                yield pd.DataFrame({"b1": b1 + low + k, "b2": b2, "sim": s[k + b1, b2]})

    return over_blocks(x, gram(x, "cosine" if sim == "cosine" else "dot", cells), solve, "b1 bigint, b2 bigint, sim double")


def _joined(x: DataFrame, sim: str, min_sim: float) -> DataFrame:
    a, b = x.select("uid", F.col("bid").alias("b1"), F.col("f").alias("f1")), x.select("uid", F.col("bid").alias("b2"), F.col("f").alias("f2"))
    dots = a.join(b.hint("merge"), "uid").where("b1 < b2").groupBy("b1", "b2").agg(F.sum(F.col("f1") * F.col("f2")).alias("dot"))
    size = x.groupBy("bid").agg(F.sum(F.col("f") * F.col("f")).alias("q"))
    s = dots.join(size.select(F.col("bid").alias("b1"), F.col("q").alias("q1")), "b1").join(size.select(F.col("bid").alias("b2"), F.col("q").alias("q2")), "b2")
    value = F.col("dot") / (F.col("q1") + F.col("q2") - F.col("dot")) if sim == "jaccard" else F.when(F.col("q1") * F.col("q2") > 0, F.col("dot") / F.sqrt(F.col("q1") * F.col("q2"))).otherwise(0.0)
    s = s.select("b1", "b2", value.alias("sim")).where(F.col("sim") > min_sim)
    return s.unionByName(s.select(F.col("b2").alias("b1"), F.col("b1").alias("b2"), "sim"))


def item_cf(ub: DataFrame, seeds: DataFrame | None = None, sums: bool = False, cells: int | None = None, **options) -> DataFrame:
    """uid, bid, f: observed counts, and similarity-weighted means of a user's counts where a behaviour is unseen. seeds
    (uid): only their rows, which need the similarities of all users. sums: uid, n, total (number and sum of the rows of a user);
    without seeds and options they are taken where the means are made, so there is no table of means."""
    if sums and seeds is None and not options and reachable(ub.sparkSession):
        return _cf_sums(ub, cells)
    s = item_similarity(ub, **options)
    own = ub if seeds is None else ub.join(seeds, "uid", "left_semi")
    guess = own.select("uid", F.col("bid").alias("b2"), "f").join(s.hint("merge"), "b2").groupBy("uid", F.col("b1").alias("bid")).agg((F.sum(F.col("sim") * F.col("f")) / F.sum("sim")).alias("f"))
    counts = own.select("uid", "bid", "f").unionByName(guess.join(own.hint("merge"), ["uid", "bid"], "left_anti"))
    return counts.groupBy("uid").agg(F.count(F.lit(1)).alias("n"), F.sum("f").alias("total")) if sums else counts


def _cf_sums(ub: DataFrame, cells: int | None) -> DataFrame:
    def solve(g, lows):
        got: dict[int, tuple] = {}
        for low in lows:
            near = _similarities(g, "cosine", 0.0, low)
            for file, (uid, starts, ends, bid, f, _, _, inside) in enumerate(g.read(low)):
                n, total = got.setdefault(file, (uid, np.zeros(len(uid), dtype=np.int64), np.zeros(len(uid))))[1:]
                cut = np.searchsorted(inside, np.append(starts, len(bid))).tolist()
                both = np.ones((2, len(f)))
                both[0] = f
                rows = np.empty((int((ends - starts).max()), near.shape[1]))  # made once, as a new one a user costs as much as the sums
                for k, (a, b) in enumerate(zip(starts.tolist(), ends.tolist(), strict=True)):
                    own = np.take(near, bid[a:b], axis=0, out=rows[: b - a], mode="clip")
                    x, over = both[:, a:b] @ own
                    mine = inside[cut[k] : cut[k + 1]]
                    over[bid[mine] - low] = 0
                    at = over > 0
                    n[k] += np.count_nonzero(at) + len(mine)
                    total[k] += np.divide(x, over, out=np.zeros(len(x)), where=at).sum() + f[mine].sum()
        for uid, n, total in got.values():
            yield pd.DataFrame({"uid": uid, "n": n, "total": total})

    return over_blocks(ub, gram(ub, "cosine", cells), solve, "uid bigint, n bigint, total double").groupBy("uid").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))


def mf(ub: DataFrame, rank: int = 30, max_iter: int = 10, reg: float = 0.1, implicit: bool = False, alpha_conf: float = 1.0, nonnegative: bool = True, seed: int = 42):
    """Latent factors by alternating least squares; returns the fitted model."""
    from pyspark.ml.recommendation import ALS

    als = ALS(rank=rank, maxIter=max_iter, regParam=reg, implicitPrefs=implicit, alpha=alpha_conf, nonnegative=nonnegative, seed=seed, userCol="uid", itemCol="bid", ratingCol="f", coldStartStrategy="drop")
    return als.fit(ub.select(F.col("uid").cast("int"), F.col("bid").cast("int"), F.col("f").cast("float")))


def mf_counts(ub: DataFrame, wanted: DataFrame, **options) -> DataFrame:
    """uid, bid, f: observed counts, and predictions for the unseen pairs of `wanted` (uid, bid) only."""
    guess = mf(ub, **options).transform(wanted.select(F.col("uid").cast("int"), F.col("bid").cast("int"))).select(F.col("uid").cast("bigint"), F.col("bid").cast("bigint"), F.greatest(F.lit(0.0), F.col("prediction").cast("double")).alias("f"))
    return ub.select("uid", "bid", "f").unionByName(guess.join(ub, ["uid", "bid"], "left_anti"))
