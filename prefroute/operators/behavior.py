"""Appearance and transition behaviours, their counts, and the user-behaviour matrix."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

KEY = ("kind", "a", "b", "t")
MAX_BROADCAST = 200_000  # behaviours


def assign_interval(column, T: int = 24, source: str = "hour"):
    """Interval of the day (or of the year, or week) of a timestamp, in [0, T)."""
    value, most = {"hour": (F.hour(column), 24), "month": (F.month(column) - 1, 12), "weekday": (F.weekday(column), 7)}[source]
    return F.floor(value * T / most).cast("int")


def appearance(routes: DataFrame) -> DataFrame:
    """user, seg, t, f."""
    return routes.groupBy("user", "seg", "t").agg(F.count(F.lit(1)).cast("double").alias("f"))


def transition(routes: DataFrame) -> DataFrame:
    """user, seg_i, seg_j, t, f; both ends in the same interval."""
    order = W.partitionBy("trip").orderBy("pos")
    nxt = routes.withColumn("seg_j", F.lead("seg").over(order)).withColumn("t_j", F.lead("t").over(order)).where("seg_j is not null and t_j = t")
    return nxt.groupBy("user", F.col("seg").alias("seg_i"), "seg_j", "t").agg(F.count(F.lit(1)).cast("double").alias("f"))


def frequencies(routes: DataFrame) -> DataFrame:
    """user, kind ('A' or 'T'), a, b, t, f in one pass over the routes: each row gives its appearance and its transition."""
    order = W.partitionBy("trip").orderBy("pos")
    both = F.array(
        F.struct(F.lit("A").alias("kind"), F.lit(None).cast(routes.schema["seg"].dataType).alias("b")),
        F.when(F.col("t_j") == F.col("t"), F.struct(F.lit("T").alias("kind"), F.col("seg_j").alias("b"))),
    )
    led = routes.select("user", "t", F.col("seg").alias("a"), F.lead("seg").over(order).alias("seg_j"), F.lead("t").over(order).alias("t_j"))
    return led.select("user", "t", "a", F.explode(F.filter(both, lambda x: x.isNotNull())).alias("x")).groupBy("user", F.col("x.kind").alias("kind"), "a", F.col("x.b").alias("b"), "t").agg(F.count(F.lit(1)).cast("double").alias("f"))


@dataclass
class UBMatrix:
    ub: DataFrame  # uid, bid, f
    users: DataFrame  # user, uid
    behaviors: DataFrame  # bid, kind, a, b, t


def dense_ids(rows: DataFrame, order: list[str], name: str) -> DataFrame:
    """Dense ids from 0 in an order, without a global window: counts by hash-free ranges give offsets, then ranks within a range."""
    parts = max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    from prefroute.session import materialise

    ranged = materialise(rows.repartitionByRange(parts, *order).withColumn("_p", F.spark_partition_id()))
    counts = ranged.groupBy("_p").agg(F.count(F.lit(1)).alias("_n")).withColumn("_base", F.coalesce(F.sum("_n").over(W.orderBy("_p").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    return ranged.withColumn("_r", F.row_number().over(W.partitionBy("_p").orderBy(*order))).join(F.broadcast(counts), "_p").withColumn(name, (F.col("_base") + F.col("_r") - 1).cast("bigint")).drop("_p", "_r", "_n", "_base")


def user_behavior_matrix(freq: DataFrame) -> UBMatrix:
    users = dense_ids(freq.select("user").distinct(), ["user"], "uid")
    behaviors = dense_ids(freq.select(*KEY).distinct(), list(KEY), "bid")
    b = behaviors.select("bid", F.col("kind").alias("_k"), F.col("a").alias("_a"), F.col("b").alias("_b"), F.col("t").alias("_t"))
    how = "broadcast" if b.count() <= MAX_BROADCAST else "merge"
    ub = freq.join(users.hint("merge"), "user").join(b.hint(how), (F.col("kind") == F.col("_k")) & (F.col("a") == F.col("_a")) & F.col("b").eqNullSafe(F.col("_b")) & (F.col("t") == F.col("_t")))
    return UBMatrix(ub.select("uid", "bid", "f"), users, behaviors)


def matrix_profile(freq: DataFrame, segments: DataFrame) -> DataFrame:
    """One row: users, behaviours, elements, nnz, sparseness, segments, vertices."""
    from prefroute.network import network_profile

    m = freq.agg(F.count_distinct("user").alias("users"), F.count_distinct("kind", "a", F.coalesce("b", F.lit(-1)), "t").alias("behaviours"), F.count(F.lit(1)).alias("nnz"))
    m = m.withColumn("elements", F.col("users") * F.col("behaviours")).withColumn("sparseness", F.round(1 - F.col("nnz") / F.col("elements"), 6))
    return m.join(network_profile(segments).select("segments", "vertices"))


def split_trips(routes: DataFrame, train: float = 0.8, how: str = "hash") -> tuple[DataFrame, DataFrame]:
    """(train, test): by a hash of the trip, or the last trips of each user."""
    if how == "hash":
        mark = F.pmod(F.xxhash64("trip"), F.lit(10_000)) < int(round(train * 10_000))
        return routes.where(mark), routes.where(~mark)
    trips = routes.select("user", "trip").distinct().withColumn("r", F.percent_rank().over(W.partitionBy("user").orderBy("trip")))
    return routes.join(trips.where(F.col("r") < train).select("trip"), "trip", "left_semi"), routes.join(trips.where(F.col("r") >= train).select("trip"), "trip", "left_semi")


def lattice_runs(stops: DataFrame, width: int) -> tuple[DataFrame, DataFrame]:
    """The routes of bridge_lattice over stops (trip, user, t, pos, v), without a row per segment: runs (user, t, way, line, low, high,
    turn) and turns (user, t, a, b). A run walks the edges low to high - 1 of its line, way 1 and -1 along x, 2 and -2 along y, and
    turn is 0; where turn is 1 it stands for going straight on at the places low to high - 1. Turns are all other transitions."""
    from prefroute.network import seg_type

    kind, c = seg_type(width), F.col
    nxt = stops.withColumn("d", F.lead("v").over(W.partitionBy("trip").orderBy("pos"))).where("d is not null and d <> v")
    at = nxt.select("trip", "user", "t", "pos", (c("v") % width).alias("xo"), F.floor(c("v") / width).cast("int").alias("yo"), (c("d") % width).alias("xd"), F.floor(c("d") / width).cast("int").alias("yd"))
    wx, wy = F.signum(c("xd") - c("xo")).cast("int"), (2 * F.signum(c("yd") - c("yo"))).cast("int")
    order = W.partitionBy("trip").orderBy("pos")
    legs = at.withColumn("wx", wx).withColumn("wy", wy).withColumn("first", F.when(c("wx") != 0, c("wx")).otherwise(c("wy"))).withColumn("last", F.when(c("wy") != 0, c("wy")).otherwise(c("wx"))).withColumn("next", F.lead("first").over(order))

    def run(way, line, a, b):
        return F.struct(way.alias("way"), line.alias("line"), F.least(a, b).alias("low"), F.greatest(a, b).alias("high"), F.lit(0).alias("turn"))

    def on(way, line, low, high):
        return F.struct(way.alias("way"), line.alias("line"), low.alias("low"), high.alias("high"), F.lit(1).alias("turn"))

    x, y = F.abs("wx") == 1, F.abs("wy") == 2
    lo, hi = (lambda a, b: F.least(a, b) + 1), F.greatest
    level = F.abs("last") == 1
    parts = F.array(
        F.when(x, run(c("wx"), c("yo"), c("xo"), c("xd"))), F.when(x & (F.abs(c("xd") - c("xo")) > 1), on(c("wx"), c("yo"), lo(c("xo"), c("xd")), hi(c("xo"), c("xd")))),
        F.when(y, run(c("wy"), c("xd"), c("yo"), c("yd"))), F.when(y & (F.abs(c("yd") - c("yo")) > 1), on(c("wy"), c("xd"), lo(c("yo"), c("yd")), hi(c("yo"), c("yd")))),
        F.when(c("last") == c("next"), on(c("last"), F.when(level, c("yd")).otherwise(c("xd")), F.when(level, c("xd")).otherwise(c("yd")), F.when(level, c("xd")).otherwise(c("yd")) + 1)),
    )
    runs = legs.select("user", "t", F.inline(F.filter(parts, lambda p: p.isNotNull())))

    def ways(way):  # the step that a way makes from vertex to vertex
        return F.when(F.abs(way) == 1, way).otherwise(F.signum(way) * width).cast("int")

    def pair(px, py, came, goes):
        v, before, after = (py * width + px).cast("int"), ways(came), ways(goes)
        return F.struct((width * width * (v - before).cast(kind) + v).cast(kind).alias("a"), (width * width * v.cast(kind) + v + after).cast(kind).alias("b"))

    corners = F.array(F.when(x & y, pair(c("xd"), c("yo"), c("wx"), c("wy"))), F.when(c("last") != c("next"), pair(c("xd"), c("yd"), c("last"), c("next"))))
    return runs, legs.select("user", "t", F.inline(F.filter(corners, lambda p: p.isNotNull())))


def lattice_totals(runs: DataFrame, turns: DataFrame, width: int) -> DataFrame:
    """kind, a, b, t, f over all users, as behavior_totals(frequencies(routes)): the ends of runs are summed along their line."""
    from prefroute.network import seg_type

    kind, c, line = seg_type(width), F.col, ("way", "line", "turn", "t")
    ends = runs.select(*line, F.inline(F.array(F.struct(c("low").alias("at"), F.lit(1).cast("bigint").alias("n")), F.struct(c("high").alias("at"), F.lit(-1).cast("bigint").alias("n"))))).groupBy(*line, "at").agg(F.sum("n").alias("n"))
    along = W.partitionBy(*line).orderBy("at")
    covered = ends.withColumn("f", F.sum("n").over(along.rowsBetween(W.unboundedPreceding, W.currentRow))).withColumn("to", F.lead("at").over(along)).where("f > 0")
    each = covered.select(*line, c("f").cast("double").alias("f"), F.explode(F.sequence("at", c("to") - 1)).alias("at"))
    level, back = F.abs("way") == 1, c("way") < 0
    step = F.when(level, F.lit(1)).otherwise(width)
    v = F.when(level, c("line") * width + c("at")).otherwise(c("at") * width + c("line")).cast("int")
    seg = lambda s, e: (width * width * s.cast(kind) + e).cast(kind)
    edge = F.when(back, seg(v + step, v)).otherwise(seg(v, v + step))
    into, out = F.when(back, seg(v + step, v)).otherwise(seg(v - step, v)), F.when(back, seg(v, v - step)).otherwise(seg(v, v + step))
    none = F.lit(None).cast(kind)
    straight = each.select(F.when(c("turn") == 0, "A").otherwise("T").alias("kind"), F.when(c("turn") == 0, edge).otherwise(into).alias("a"), F.when(c("turn") == 0, none).otherwise(out).alias("b"), "t", "f")
    turned = turns.groupBy("a", "b", "t").agg(F.count(F.lit(1)).cast("double").alias("f")).select(F.lit("T").alias("kind"), "a", "b", "t", "f")
    return straight.unionByName(turned).groupBy("kind", "a", "b", "t").agg(F.sum("f").alias("f"))


def lattice_profile(runs: DataFrame, turns: DataFrame, width: int, segments: DataFrame) -> DataFrame:
    """As matrix_profile(frequencies(routes)): a user's entries along a line are the length of what the runs cover together."""
    from prefroute.network import network_profile

    own = W.partitionBy("user", "t", "way", "line", "turn").orderBy("low", "high").rowsBetween(W.unboundedPreceding, -1)
    new = F.greatest(F.lit(0), F.col("high") - F.greatest("low", F.coalesce(F.max("high").over(own), F.lit(0))))
    entries = runs.select("user", new.cast("bigint").alias("n")).unionByName(turns.distinct().select("user", F.lit(1).cast("bigint").alias("n")))
    m = entries.agg(F.count_distinct("user").alias("users"), F.coalesce(F.sum("n"), F.lit(0)).alias("nnz"))
    m = m.join(lattice_totals(runs, turns, width).agg(F.count(F.lit(1)).alias("behaviours"))).withColumn("elements", F.col("users") * F.col("behaviours"))
    m = m.select("users", "behaviours", "nnz", "elements", F.round(1 - F.col("nnz") / F.col("elements"), 6).alias("sparseness"))
    return m.join(network_profile(segments).select("segments", "vertices"))
