"""Smoothed Markov probabilities of routes, and their costs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from prefroute.operators.search import near


def _smoothed(alpha: float, over: W, d: str):
    if alpha <= 0:
        raise ValueError("alpha must be positive")
    f = F.coalesce(F.col("f"), F.lit(0.0))
    return (f + alpha) / (F.sum(f).over(over) + alpha * F.col(d))


def appearance_probability(fhat: DataFrame, segments: DataFrame, queries: DataFrame, alpha: float) -> DataFrame:
    """user, t, o, seg, p over the segments that leave o; unseen ones share alpha."""
    starts = segments.select(F.col("start").alias("o"), "seg")
    fan = starts.groupBy("o").agg(F.count(F.lit(1)).alias("d"))
    seen = fhat.where("kind = 'A'").select("user", "t", F.col("a").alias("seg"), "f")
    q = queries.select("user", "t", "o").distinct().join(starts, "o").join(fan, "o").join(seen, ["user", "t", "seg"], "left")
    return q.select("user", "t", "o", "seg", _smoothed(alpha, W.partitionBy("user", "t", "o"), "d").alias("p"))


def transition_rows(fhat: DataFrame, lines: DataFrame, user_times: DataFrame, alpha: float, keep: tuple[str, ...] = ()) -> DataFrame:
    """user, t, seg_i, row (array of seg_j, p), total (of p) for every segment with successors and every asked (user, t), or, with
    keep, every row of user_times, whose columns are kept. Only counts are shuffled: a row without counts is the network's own."""
    if alpha <= 0:
        raise ValueError("alpha must be positive")
    c = F.col
    fan = lines.groupBy(c("a").alias("seg_i")).agg(F.array_sort(F.collect_list("b")).alias("nexts")).withColumn("d", F.size("nexts"))
    total = F.aggregate("row", F.lit(0.0), lambda s, x: s + x["p"])
    whole = F.struct("row", total.alias("total"))
    even = fan.select("seg_i", F.transform("nexts", lambda j: F.struct(j.alias("seg_j"), (F.lit(float(alpha)) / (alpha * c("d"))).alias("p"))).alias("row")).select("seg_i", whole.alias("even"))
    asked = user_times.select("user", "t", *keep)
    times = asked.select("user", "t").distinct()
    seen = fhat.where("kind = 'T'").select("user", "t", c("a").alias("seg_i"), c("b").alias("seg_j"), "f").join(times.hint("merge"), ["user", "t"], "left_semi")
    counts = seen.groupBy("user", "t", "seg_i").agg(F.map_from_entries(F.collect_list(F.struct("seg_j", "f"))).alias("n")).join(near(fan), "seg_i")
    each = counts.withColumn("fs", F.transform("nexts", lambda j: F.coalesce(F.try_element_at("n", j), F.lit(0.0))))
    each = each.withColumn("s", F.aggregate("fs", F.lit(0.0), lambda s, x: s + x) + alpha * c("d"))
    each = each.select("user", "t", "seg_i", F.zip_with("nexts", "fs", lambda j, f: F.struct(j.alias("seg_j"), ((f + alpha) / c("s")).alias("p"))).alias("row"))
    own = each.select("user", "t", "seg_i", whole.alias("whole")).groupBy("user", "t").agg(F.map_from_entries(F.collect_list(F.struct("seg_i", "whole"))).alias("own"))
    every = (asked if keep else times).join(own.hint("merge"), ["user", "t"], "left").join(near(even))
    got = every.select("user", "t", *keep, "seg_i", F.coalesce(F.try_element_at("own", c("seg_i")), c("even")).alias("x"))
    return got.select("user", "t", *keep, "seg_i", "x.row", "x.total")


def transition_probability(fhat: DataFrame, lines: DataFrame, user_times: DataFrame, alpha: float, keep: tuple[str, ...] = ()) -> DataFrame:
    """user, t, seg_i, seg_j, p over the successors of each segment: a row per pair for every asked (user, t), so for asked ones
    only; dijkstra_batch makes no such rows. keep: as in transition_rows."""
    return transition_rows(fhat, lines, user_times, alpha, keep).select("user", "t", *keep, "seg_i", F.inline("row").alias("seg_j", "p"))


def route_cost(routes: DataFrame, fhat: DataFrame, segments: DataFrame, lines: DataFrame, alpha: float) -> DataFrame:
    """trip, cost, prob of routes (trip, user, t, pos, seg): only the states on the routes are looked up."""
    order = W.partitionBy("trip").orderBy("pos")
    r = routes.select("trip", "user", "t", "pos", "seg").withColumn("last", F.lag("seg").over(order))
    starts = segments.select("seg", F.col("start").alias("o"))
    first = r.where("last is null").join(starts, "seg")
    fan = starts.groupBy("o").agg(F.count(F.lit(1)).alias("d"))
    seen = fhat.where("kind = 'A'").join(starts.withColumnRenamed("seg", "a"), "a")
    total = seen.groupBy("user", "t", "o").agg(F.sum("f").alias("s"))
    own = seen.select("user", "t", F.col("a").alias("seg"), "f")
    head = first.join(fan, "o").join(total, ["user", "t", "o"], "left").join(own, ["user", "t", "seg"], "left")
    went = fhat.where("kind = 'T'")
    fan2 = lines.groupBy(F.col("a").alias("last")).agg(F.count(F.lit(1)).alias("d"))
    total2 = went.groupBy("user", "t", F.col("a").alias("last")).agg(F.sum("f").alias("s"))
    own2 = went.select("user", "t", F.col("a").alias("last"), F.col("b").alias("seg"), "f")
    tail = r.where("last is not null").join(fan2, "last").join(total2, ["user", "t", "last"], "left").join(own2, ["user", "t", "last", "seg"], "left")
    zero = F.lit(0.0)
    cost = -F.ln((F.coalesce("f", zero) + alpha) / (F.coalesce("s", zero) + alpha * F.col("d")))
    costs = head.select("trip", cost.alias("c")).unionByName(tail.select("trip", cost.alias("c"))).groupBy("trip").agg(F.sum("c").alias("cost"))
    return costs.withColumn("prob", F.exp(-F.col("cost")))


def behavior_graph(p_app: DataFrame, p_trans: DataFrame, queries: DataFrame, segments: DataFrame) -> DataFrame:
    """qid, src, dst, p, cost. Nodes are segments; -1 is a query's origin, -2 its destination (entered at cost 0). p_trans that
    kept qid has a row per query and pair already, so that no such rows are joined."""
    q = queries.select("qid", "user", "t", "o", "d")
    begin = q.join(p_app, ["user", "t", "o"]).select("qid", F.lit(-1).alias("src"), F.col("seg").alias("dst"), "p")
    middle = (p_trans if "qid" in p_trans.columns else q.join(p_trans, ["user", "t"])).select("qid", F.col("seg_i").alias("src"), F.col("seg_j").alias("dst"), "p")
    end = q.join(segments.select(F.col("end").alias("d"), "seg"), "d").select("qid", F.col("seg").alias("src"), F.lit(-2).alias("dst"), F.lit(1.0).alias("p"))
    return begin.unionByName(middle).unionByName(end).withColumn("cost", -F.ln("p"))
