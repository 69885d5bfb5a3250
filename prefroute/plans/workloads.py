"""The experiments on the given tables. Stand-ins: grid (events), stops (orders and lineitem), planted (orders).

planted is tuned so that the methods can differ: it shows the mechanism and is no independent evidence of accuracy.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from prefroute import network
from prefroute.estimate.cf import CapacityExceeded
from prefroute.operators import behavior, preprocess
from prefroute.plans import evaluate
from prefroute.plans.recommend import RouteConfig, methods, recommend, recommend_all, steps
from prefroute.session import materialise


def load(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def grid_readings(spark: SparkSession, d: str) -> DataFrame:
    """rid, user, ts, x_m, y_m, lat, lng from events on a 10 x 10 lattice of 1000 m."""
    k = F.get_json_object("props", "$.k").cast("int")
    e = load(spark, d, "events").select(F.col("event_id").alias("rid"), F.col("user_id").alias("user"), "ts", "value", k.alias("k")).withColumn("x", F.col("k") % 10).withColumn("y", F.floor(F.col("k") / 10).cast("int"))
    sx, sy = F.when(F.col("x") == 9, -1).otherwise(1), F.when(F.col("y") == 9, -1).otherwise(1)
    e = e.withColumn("x_m", 1000 * F.col("x") + sx * F.least(1.5 * F.col("value"), F.lit(500.0))).withColumn("y_m", 1000 * F.col("y") + sy * F.col("value"))
    return e.withColumn("lat", 40 + F.col("y_m") / 111320).withColumn("lng", 116 + F.col("x_m") / (111320 * math.cos(math.radians(40))))


def grid_network(spark: SparkSession) -> DataFrame:
    return network.lattice(spark, 10, 1000.0)


def grid_points(spark: SparkSession) -> DataFrame:
    return spark.range(100).select(F.col("id").cast("int").alias("v"), (F.col("id") % 10 * 1000.0).alias("x_m"), (F.floor(F.col("id") / 10) * 1000.0).alias("y_m"))


def grid_routes(spark: SparkSession, d: str, interval_of: str = "trip_start") -> DataFrame:
    """trip, user, t, pos, seg: trips by 12-hour gaps through the readings' cells, canonical lattice paths, repeats split.
    interval_of="segment_time": the hour of the reading from which a segment was entered, instead of the trip's first."""
    r = preprocess.segment_trips(grid_readings(spark, d))
    hour = behavior.assign_interval(F.col("ts"))
    stops = r.select("trip", "user", F.col("seq").alias("pos"), (10 * F.col("y") + F.col("x")).cast("int").alias("v"), hour.alias("t"))
    if interval_of == "segment_time":
        return preprocess.bridge_lattice(stops, 10, ("user", "t")).select("trip", "user", "t", "pos", "seg")
    if interval_of != "trip_start":
        raise ValueError(interval_of)
    first = W.partitionBy("trip").orderBy("ts", "rid")
    trips = r.withColumn("t", F.first(hour).over(first)).select("trip", "user", "t").distinct()
    return preprocess.bridge_lattice(stops.select("trip", "pos", "v"), 10).join(trips, "trip").select("trip", "user", "t", "pos", "seg")


def stops_width(spark: SparkSession, d: str) -> int:
    return math.ceil(math.sqrt(load(spark, d, "supplier").count()))


def stops_routes(spark: SparkSession, d: str) -> DataFrame:
    """trip, user, t (month), pos, seg: one trip an order, through its suppliers."""
    o = load(spark, d, "orders").select(F.col("o_orderkey").alias("trip"), F.col("o_custkey").alias("user"), behavior.assign_interval(F.col("o_orderdate"), 12, "month").alias("t"))
    order = W.partitionBy("trip").orderBy("l_linenumber", "l_shipdate", "l_partkey", "l_suppkey")
    li = load(spark, d, "lineitem").select(F.col("l_orderkey").alias("trip"), "l_linenumber", "l_shipdate", "l_partkey", "l_suppkey").withColumn("pos", F.row_number().over(order))
    stops = li.select("trip", "pos", F.col("l_suppkey").cast("int").alias("v"))
    return preprocess.bridge_lattice(stops, stops_width(spark, d)).join(o, "trip").select("trip", "user", "t", "pos", "seg")


def stops_runs(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Runs and turns of stops_routes, written once: two or three rows a hop instead of one a segment."""
    o = load(spark, d, "orders").select(F.col("o_orderkey").alias("trip"), F.col("o_custkey").alias("user"), behavior.assign_interval(F.col("o_orderdate"), 12, "month").alias("t"))
    order = W.partitionBy("trip").orderBy("l_linenumber", "l_shipdate", "l_partkey", "l_suppkey")
    li = load(spark, d, "lineitem").select(F.col("l_orderkey").alias("trip"), "l_linenumber", "l_shipdate", "l_partkey", "l_suppkey").withColumn("pos", F.row_number().over(order))
    runs, turns = behavior.lattice_runs(li.select("trip", "pos", F.col("l_suppkey").cast("int").alias("v")).join(o, "trip"), stops_width(spark, d))
    return materialise(runs), materialise(turns)


def stops_totals(spark: SparkSession, d: str) -> DataFrame:
    """kind, a, b, t, f of stops_routes over all users."""
    return behavior.lattice_totals(*stops_runs(spark, d), stops_width(spark, d))


def planted_trips(spark: SparkSession, d: str) -> DataFrame:
    """trip, user, t, o, d, taste, test."""
    groups = 2 * load(spark, d, "customer").count() // 15
    c = F.col
    div = lambda a, b: F.floor(a / b)
    x = load(spark, d, "orders").select(c("o_orderkey").alias("trip"), c("o_custkey").alias("user"))
    x = x.withColumn("g", c("user") % groups).withColumn("h", div(c("g"), 100)).withColumn("s", c("trip") % 4).withColumn("j", div(c("trip"), 4) % 5 - 2)
    return x.select(
        "trip", "user", ((6 * c("s") + c("g") + c("j") + 24) % 24).cast("int").alias("t"), ((37 * c("g") + 11 * (c("s") % 2) + 7 * c("h")) % 100).cast("int").alias("o"),
        ((53 * c("g") + 29 * (c("s") % 2) + 47 + 19 * c("h")) % 100).cast("int").alias("d"), ((c("g") + c("s") + div(c("s"), 2) + (div(c("trip"), 100) % 10 == 0).cast("int")) % 2).cast("int").alias("taste"), (div(c("trip"), 20) % 5 == 0).alias("test"),
    )


def planted_routes(spark: SparkSession, d: str) -> DataFrame:
    """trip, user, t, pos, seg, test."""
    return preprocess.lattice_steps(planted_trips(spark, d), 10).select("trip", "user", "t", F.col("i").alias("pos"), "seg", "test")


def planted_network(spark: SparkSession) -> DataFrame:
    return network.lattice(spark, 10)


def planted_split(spark: SparkSession, d: str):
    """(training routes, queries, true routes (qid, seg))."""
    r = planted_routes(spark, d)
    q = planted_trips(spark, d).where("test").select(F.col("trip").alias("qid"), "user", "o", "d", "t")
    return r.where("not test").drop("test"), q, r.where("test").select(F.col("trip").alias("qid"), "seg")


def stops_split(spark: SparkSession, d: str):
    """As planted_split, on the orders' stops: the way from the first to the last stop is asked for."""
    r = materialise(stops_routes(spark, d))
    test = F.pmod(F.col("trip"), F.lit(5)) == 0
    n = stops_width(spark, d) ** 2
    ends = r.where(test).groupBy("trip", "user", "t").agg(F.min_by("seg", "pos").alias("a"), F.max_by("seg", "pos").alias("b"))
    q = ends.select(F.col("trip").alias("qid"), "user", F.floor(F.col("a") / n).cast("int").alias("o"), (F.col("b") % n).cast("int").alias("d"), "t").where("o <> d")
    return r.where(~test), q, r.where(test).select(F.col("trip").alias("qid"), "seg").join(q.select("qid"), "qid", "left_semi")


def compare(split, segments: DataFrame, cfgs: dict[str, RouteConfig | None], average: str = "macro") -> DataFrame:
    """method, four measures, mean. Counts are made once, and settings share walks and estimates. A method beyond its
    capacity has null measures."""
    routes, queries, truth = (materialise(x) for x in split)
    freq = materialise(behavior.frequencies(routes))
    found: dict[str, DataFrame] = {}
    sharing: dict[tuple, dict[str, RouteConfig]] = {}
    for name, cfg in cfgs.items():
        if cfg is None:
            found[name] = recommend(routes, segments, queries, RouteConfig(), "shortest_distance")
        else:
            sharing.setdefault((cfg.estimator, cfg.max_pairs), {})[name] = cfg
    for some in sharing.values():
        try:
            answered = materialise(recommend_all(freq, segments, queries, some))
            found |= {name: answered.where(F.col("method") == name).drop("method") for name in some}
        except CapacityExceeded:
            continue
    out = None
    for name in cfgs:
        if name in found:
            rec = steps(materialise(found[name]))
            row = evaluate.accuracy_summary(evaluate.route_accuracy(rec, truth, segments), average, rec, truth, segments)
        else:
            row = routes.sparkSession.range(1).select(*[F.lit(None).cast("double").alias(m) for m in (*evaluate.MEASURES, "mean")])
        row = row.select(F.lit(name).alias("method"), *[F.round(m, 4).alias(m) for m in (*evaluate.MEASURES, "mean")])
        out = row if out is None else out.unionByName(row)
    return out


def base_config(spark: SparkSession, d: str) -> RouteConfig:
    """The settings of the small data set for few users, of the large one for many."""
    few = load(spark, d, "customer").count() <= 150
    return RouteConfig(c=0.5, alpha=1e-5) if few else RouteConfig(c=0.1, alpha=1e-7)


def overall(spark: SparkSession, d: str, cfg: RouteConfig | None = None) -> DataFrame:
    m = methods(cfg or base_config(spark, d))
    return compare(planted_split(spark, d), planted_network(spark), {k: m[k] for k in ("SD", "MF-ROUTE", "PREF-noTD", "PREF")})
