"""From readings to valid routes: trips, outliers, matching, bridging, validation."""

from __future__ import annotations

import heapq
import math

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W
from pyspark.sql.pandas.types import to_arrow_type

from prefroute.network import seg_type
from prefroute.operators.search import Roads, shortest_distance, ship


def by_time():
    return W.partitionBy("user").orderBy("ts", "rid")


def seconds(later, earlier):
    """Seconds between two timestamps without time zone."""
    return F.timestamp_diff("MICROSECOND", earlier, later) / 1e6


def segment_trips(readings: DataFrame, max_gap_s: float = 43200, by: str = "gap", stay_m: float = 200, stay_s: float = 1800) -> DataFrame:
    """Adds trip (user and number) and seq. by: "gap", "day", "session" (a gap of max_gap_s or more cuts) or "stay".

    A stay is a reading from which the user has moved under stay_m by the next one, stay_s or more later.
    """
    since = seconds(F.col("ts"), F.lag("ts").over(by_time()))
    if by == "gap":
        cut = since > max_gap_s
    elif by == "session":
        cut = since >= max_gap_s
    elif by == "day":
        cut = F.to_date("ts") != F.to_date(F.lag("ts").over(by_time()))
    elif by == "stay":
        moved = F.hypot(F.col("x_m") - F.lag("x_m").over(by_time()), F.col("y_m") - F.lag("y_m").over(by_time()))
        cut = (moved < stay_m) & (since >= stay_s)
    else:
        raise ValueError(by)
    numbered = readings.withColumn("_cut", F.coalesce(cut.cast("int"), F.lit(0))).withColumn("_k", F.sum("_cut").over(by_time().rowsBetween(W.unboundedPreceding, W.currentRow)))
    seq = F.row_number().over(W.partitionBy("user", "_k").orderBy("ts", "rid"))
    return numbered.withColumn("trip", F.concat_ws("-", "user", "_k")).withColumn("seq", seq).drop("_cut", "_k")


def enforce_monotone(readings: DataFrame) -> DataFrame:
    """Drops readings that are not later than all readings of their user that came in before them (by rid)."""
    before = W.partitionBy("user").orderBy("rid").rowsBetween(W.unboundedPreceding, -1)
    return readings.withColumn("_m", F.max("ts").over(before)).where(F.col("_m").isNull() | (F.col("ts") > F.col("_m"))).drop("_m")


def monotone_violations(readings: DataFrame) -> DataFrame:
    """user, n: readings in order of rid that are not later than the one before."""
    order = W.partitionBy("user").orderBy("rid")
    return readings.withColumn("late", (F.col("ts") <= F.lag("ts").over(order)).cast("long")).groupBy("user").agg(F.coalesce(F.sum("late"), F.lit(0)).alias("n"))


def flag_speed(readings: DataFrame, max_speed_mps: float, previous: str = "raw", distance: str = "euclid") -> DataFrame:
    """Adds too_fast. previous="raw": against the reading before; "accepted": against the last reading that passed (a fold per user)."""
    if previous == "raw":
        dx, dy = F.col("x_m") - F.lag("x_m").over(by_time()), F.col("y_m") - F.lag("y_m").over(by_time())
        moved = F.hypot(dx, dy) if distance == "euclid" else F.abs(dx) + F.abs(dy)
        return readings.withColumn("too_fast", F.coalesce(moved > max_speed_mps * seconds(F.col("ts"), F.lag("ts").over(by_time())), F.lit(False)))

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["ts", "rid"])
        flags, last = [], None
        for x, y, ts in zip(pdf.x_m, pdf.y_m, pdf.ts, strict=True):
            moved = 0 if last is None else math.hypot(x - last[0], y - last[1]) if distance == "euclid" else abs(x - last[0]) + abs(y - last[1])
            flags.append(last is not None and moved > max_speed_mps * (ts - last[2]).total_seconds())
            if not flags[-1]:
                last = (x, y, ts)
        return pdf.assign(too_fast=flags)

    return readings.groupBy("user").applyInPandas(fold, T.StructType([*readings.schema.fields, T.StructField("too_fast", T.BooleanType())]))


def with_geometry(segments: DataFrame, points: DataFrame) -> DataFrame:
    """segments with the coordinates of both ends; points: v, x_m, y_m."""
    p = lambda side, tail: points.select(F.col("v").alias(side), F.col("x_m").alias(f"x{tail}"), F.col("y_m").alias(f"y{tail}"))
    return segments.join(p("start", 1), "start").join(p("end", 2), "end")


def offset_m():
    """Distance from (x_m, y_m) to the segment (x1, y1)-(x2, y2)."""
    c = F.col
    dx, dy = c("x2") - c("x1"), c("y2") - c("y1")
    along = F.greatest(F.lit(0.0), F.least(F.lit(1.0), ((c("x_m") - c("x1")) * dx + (c("y_m") - c("y1")) * dy) / F.greatest(F.lit(1e-12), dx * dx + dy * dy)))
    return F.hypot(c("x_m") - c("x1") - along * dx, c("y_m") - c("y1") - along * dy)


def candidates(readings: DataFrame, geometry: DataFrame, cell_m: float = 1000, radius_m: float = 1000) -> DataFrame:
    """Readings with every segment whose box, grown by radius_m, meets their cell: an equi-join on grid cells."""
    cell = lambda v: F.floor(v / cell_m)
    span = lambda a, b: F.sequence(cell(F.least(a, b) - radius_m), cell(F.greatest(a, b) + radius_m))
    tiles = geometry.withColumn("cx", F.explode(span(F.col("x1"), F.col("x2")))).withColumn("cy", F.explode(span(F.col("y1"), F.col("y2"))))
    return readings.withColumn("cx", cell(F.col("x_m"))).withColumn("cy", cell(F.col("y_m"))).join(tiles, ["cx", "cy"]).drop("cx", "cy")


def match_nearest(readings: DataFrame, geometry: DataFrame, cell_m: float = 1000, radius_m: float = 1000) -> DataFrame:
    """rid, seg, offset_m of the nearest segment within radius_m (ties: lower seg). Readings farther off have no row."""
    found = candidates(readings.select("rid", "x_m", "y_m"), geometry, cell_m, radius_m).withColumn("offset_m", offset_m()).where(F.col("offset_m") <= radius_m)
    return found.groupBy("rid").agg(F.min(F.struct(F.round("offset_m", 9).alias("o"), F.col("seg").alias("s"))).alias("m")).select("rid", F.col("m.s").alias("seg"), F.col("m.o").alias("offset_m"))


def flag_offroad(matched: DataFrame, max_offset_m: float = 180) -> DataFrame:
    return matched.withColumn("off_road", F.coalesce(F.col("offset_m") > max_offset_m, F.lit(True)))


def match_viterbi(readings: DataFrame, geometry: DataFrame, segments: DataFrame, sigma_m: float = 50, beta: float = 500, cell_m: float = 1000, radius_m: float = 300) -> DataFrame:
    """rid, seg by a hidden Markov model a trip: Gaussian offsets, exponential detours over the road network (which is broadcast).

    Every segment within radius_m is a candidate. A task walks through its sorted trips, many to a batch, and keeps the distances
    it searched for from a vertex (REACHED of them at once) for later readings."""
    found = candidates(readings.select("trip", "seq", "rid", "x_m", "y_m"), geometry, cell_m, radius_m).withColumn("offset_m", offset_m()).where(F.col("offset_m") <= radius_m)
    shared = ship(segments)
    columns = ["trip", "seq", "rid", "x_m", "y_m", "seg", "offset_m"]
    kind = readings.schema["trip"].dataType

    def decode(roads: Roads, reached: Reached, steps: list[tuple]) -> list[tuple[int, int]]:
        """(rid, seg) of the best way through steps (x, y, rid, {seg: offset})."""
        ends, score, back = roads.ends, {}, []
        for k, (x, y, _, offsets) in enumerate(steps):
            emit = [(s, -0.5 * (o / sigma_m) ** 2, ends[s][0]) for s, o in offsets.items()]
            if k == 0:
                score, came = {s: e for s, e, _ in emit}, {}
            else:
                straight, new, came = math.hypot(x - steps[k - 1][0], y - steps[k - 1][1]), {}, {}
                limit = straight + 6 * beta
                for p, sp in score.items():
                    near = reached.within(ends[p][1], limit)
                    for s, e, start in emit:
                        v = sp + e - (0.0 if s == p else abs(min(near.get(start, limit), limit) - straight) / beta)
                        if s not in new or (v, -p) > (new[s], -came[s]):
                            new[s], came[s] = v, p
                score = new
            back.append(came)
        at, out = max(score, key=lambda s: (score[s], -s)), []
        for came, (_, _, rid, _) in zip(reversed(back), reversed(steps), strict=True):
            out.append((rid, at))
            at = came.get(at)
        return out

    def walk(batches):
        roads = shared.value
        reached = Reached(roads)
        trip, seq, steps, rows = None, None, [], []

        def table():
            told = [pa.array([r[k] for r in rows], t) for k, t in enumerate((to_arrow_type(kind), pa.int64(), pa.int32()))]
            return pa.RecordBatch.from_arrays(told, ["trip", "rid", "seg"])

        for batch in batches:
            for of, at, rid, x, y, seg, offset in zip(*(batch.column(k).to_pylist() for k in range(len(columns))), strict=True):
                if of != trip and steps:
                    rows += [(trip, *r) for r in decode(roads, reached, steps)]
                    steps = []
                if not steps or at != seq:
                    steps.append((x, y, rid, {}))
                    trip, seq = of, at
                steps[-1][3][seg] = offset
            if rows:
                yield table()
                rows = []
        if steps:
            rows = [(trip, *r) for r in decode(roads, reached, steps)]
            yield table()

    dealt = found.select(*columns).repartition("trip").sortWithinPartitions("trip", "seq", "offset_m", "seg")
    return dealt.mapInArrow(walk, f"trip {kind.simpleString()}, rid bigint, seg int")


REACHED = 4_000_000


class Reached:
    """Road distances from vertices, searched for once and kept, up to REACHED of them; what was dropped is searched for again."""

    def __init__(self, roads: Roads):
        self.roads, self.kept, self.held = roads, {}, 0

    def within(self, source: int, limit: float) -> dict[int, float]:
        """vertex: distance for all vertices within limit, and some beyond."""
        got = self.kept.get(source)
        if got is not None and got[0] >= limit:
            return got[1]
        if self.held > REACHED:
            self.kept, self.held = {}, 0
        done = self.search(source, 1.5 * limit)
        self.kept[source] = (1.5 * limit, done)
        self.held += len(done)
        return done

    def search(self, source: int, limit: float) -> dict[int, float]:
        done, queue, ends = {}, [(0.0, source)], self.roads.ends
        while queue:
            d, v = heapq.heappop(queue)
            if v in done or d > limit:
                continue
            done[v] = d
            for s in self.roads.out.get(v, ()):
                heapq.heappush(queue, (d + ends[s][2], ends[s][1]))
        return done


def bridge_gaps(stops: DataFrame, segments: DataFrame) -> DataFrame:
    """Stops (trip, pos, v) joined into routes (trip, pos, seg) by shortest paths; each distinct gap is searched once."""
    nxt = stops.withColumn("d", F.lead("v").over(W.partitionBy("trip").orderBy("pos"))).where("d is not null and d <> v").select("trip", "pos", F.col("v").alias("o"), "d")
    paths = shortest_distance(segments, nxt.select("o", "d").distinct()).select("o", "d", "path")
    steps = nxt.join(paths, ["o", "d"]).select("trip", F.col("pos").alias("k"), F.posexplode("path").alias("i", "seg"))
    return steps.withColumn("pos", F.row_number().over(W.partitionBy("trip").orderBy("k", "i")) - 1).select("trip", "pos", "seg")


def bridge_lattice(stops: DataFrame, width: int, keep: tuple[str, ...] = ()) -> DataFrame:
    """bridge_gaps on a lattice by the canonical path, x first then y: no search, no shuffle beyond the window. keep: columns
    of the stop that a segment is walked from."""
    nxt = stops.withColumn("d", F.lead("v").over(W.partitionBy("trip").orderBy("pos"))).where("d is not null and d <> v")
    legs = nxt.select("trip", *keep, F.col("pos").alias("k"), F.col("v").alias("o"), "d", F.lit(0).alias("taste"))
    return lattice_steps(legs, width).withColumn("pos", F.row_number().over(W.partitionBy("trip").orderBy("k", "i")) - 1).select("trip", *keep, "pos", "seg")


def lattice_steps(legs: DataFrame, width: int) -> DataFrame:
    """Legs (o, d, taste) as rows (i, seg): taste 0 walks x first, 1 walks y first."""
    xo, yo, xd, yd = F.col("o") % width, F.floor(F.col("o") / width), F.col("d") % width, F.floor(F.col("d") / width)
    ax, ay = F.abs(xd - xo), F.abs(yd - yo)

    def vertex(i):
        first, second = F.when(F.col("taste") == 0, ax).otherwise(ay), F.col("taste") == 0
        a, b = F.least(i, first), F.greatest(F.lit(0), i - first)
        x, y = xo + F.signum(xd - xo) * F.when(second, a).otherwise(b), yo + F.signum(yd - yo) * F.when(second, b).otherwise(a)
        return (y * width + x).cast("int")

    steps = legs.withColumn("i", F.explode(F.sequence(F.lit(0), (ax + ay - 1).cast("int"))))
    return steps.withColumn("seg", (width * width * vertex(F.col("i")).cast(seg_type(width)) + vertex(F.col("i") + 1)).cast(seg_type(width)))


def match_routes(readings: DataFrame, geometry: DataFrame, segments: DataFrame, how: str = "nearest_bridge", **options) -> DataFrame:
    """Trip readings (trip, seq, rid, x_m, y_m) to routes (trip, pos, seg): matched segments, gaps filled by shortest paths."""
    if how == "viterbi":
        m = match_viterbi(readings, geometry, segments, **options).drop("trip")
    else:
        m = match_nearest(readings, geometry, **options).select("rid", "seg")
    ends = segments.select("seg", "start", "end")
    hits = readings.select("trip", "seq", "rid").join(m, "rid").join(ends, "seg").withColumn("before", F.lag("seg").over(W.partitionBy("trip").orderBy("seq"))).where("before is null or before <> seg")
    stops = hits.select("trip", F.explode(F.array(F.struct((2 * F.col("seq")).alias("pos"), F.col("start").alias("v")), F.struct((2 * F.col("seq") + 1).alias("pos"), F.col("end").alias("v")))).alias("s")).select("trip", "s.pos", "s.v")
    return bridge_gaps(stops, segments)


def validate_routes(routes: DataFrame, segments: DataFrame, repeat: str = "split") -> DataFrame:
    """Routes (trip, pos, seg, ...) whose segments connect. A break starts a new part; repeat="split" also cuts before a
    segment that its part has already, "drop" drops such trips, "keep" keeps them. Adds `part`."""
    order = W.partitionBy("trip").orderBy("pos")
    ends = segments.select("seg", F.col("start").alias("_s"), F.col("end").alias("_e"))
    r = routes.join(ends, "seg")
    r = r.withColumn("_cut", F.coalesce((F.col("_s") != F.lag("_e").over(order)).cast("int"), F.lit(0))).withColumn("part", F.sum("_cut").over(order.rowsBetween(W.unboundedPreceding, W.currentRow)))
    if repeat == "drop":
        bad = r.groupBy("trip", "part", "seg").count().where("count > 1").select("trip").distinct()
        r = r.join(bad, "trip", "left_anti")
    elif repeat == "split":
        # the part begins again after the last earlier place of a segment that comes twice: greedy cuts by a fold over the positions
        last = F.lag("pos").over(W.partitionBy("trip", "part", "seg").orderBy("pos"))
        folded = r.withColumn("_last", last).groupBy("trip", "part").agg(F.array_sort(F.collect_list(F.struct("pos", "_last"))).alias("ps"))
        cuts = F.aggregate("ps", F.struct(F.lit(-1).cast("bigint").alias("since"), F.array().cast("array<bigint>").alias("cuts")), lambda a, p: F.when(p["_last"] >= a["since"], F.struct(p["pos"].cast("bigint").alias("since"), F.concat(a["cuts"], F.array(p["pos"].cast("bigint"))).alias("cuts"))).otherwise(a))["cuts"]
        r = r.join(folded.select("trip", "part", cuts.alias("_cuts")), ["trip", "part"]).withColumn("part", (F.col("part") * 1_000_000 + F.size(F.filter("_cuts", lambda c: c <= F.col("pos")))).cast("bigint")).drop("_cuts")
    return r.drop("_cut", "_s", "_e")


def route_validity(routes: DataFrame, segments: DataFrame) -> DataFrame:
    """trip, connected, repeats."""
    order = W.partitionBy("trip").orderBy("pos")
    r = routes.join(segments.select("seg", "start", "end"), "seg").withColumn("gap", F.col("start") != F.lag("end").over(order))
    return r.groupBy("trip").agg((F.coalesce(F.max(F.col("gap").cast("int")), F.lit(0)) == 0).alias("connected"), (F.count(F.lit(1)) - F.count_distinct("seg")).alias("repeats"))
