"""Shortest paths: an Arrow kernel by (user, interval), and a relaxation in DataFrames alone.

Ties: the smaller cost to nine places, then fewer segments, then the smaller path.
"""

from __future__ import annotations

import heapq
import itertools
import math
from collections.abc import Callable, Iterable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MAX_SEGMENTS = 2_000_000
ANSWER = "qid bigint, cost double, prob double, n_seg int, length_m double, path array<int>"
COLUMNS = ["qid", "cost", "prob", "n_seg", "length_m", "path"]


class Roads:
    """The network as dictionaries, for a kernel."""

    def __init__(self, rows, u_turn: bool = True):
        self.ends = {r[0]: (r[1], r[2], r[3]) for r in rows}
        self.out: dict[int, list[int]] = {}
        for seg, start, *_ in sorted(rows):
            self.out.setdefault(start, []).append(seg)
        self.u_turn = u_turn
        self.background: dict[int, list[tuple[int, float]]] = {}

    def successors(self, seg: int) -> list[int]:
        start, end, _ = self.ends[seg]
        return [s for s in self.out.get(end, ()) if self.u_turn or self.ends[s][1] != start]

    def uniform(self, seg: int) -> list[tuple[int, float]]:
        """Costs behind a segment from which nothing was observed: the same for every user, so they are kept."""
        got = self.background.get(seg)
        if got is None:
            after = self.successors(seg)
            got = self.background[seg] = [(s, math.log(len(after))) for s in after]
        return got


def ship(segments: DataFrame, u_turn: bool = True):
    """The network, broadcast after a check of its size; larger networks take relax_frontier."""
    n = segments.count()
    if n > MAX_SEGMENTS:
        raise ValueError(f"{n} segments: too many to broadcast, use relax_frontier")
    rows = [tuple(r) for r in segments.select("seg", "start", "end", "length_m").toLocalIterator()]
    return segments.sparkSession.sparkContext.broadcast(Roads(rows, u_turn))


def near(df: DataFrame) -> DataFrame:
    """df with a broadcast hint where it is a network's size at most, and without one beyond."""
    return F.broadcast(df) if df.limit(MAX_SEGMENTS + 1).count() <= MAX_SEGMENTS else df


class Label:
    """A way to a segment: its last segment and the label before. Ways are only spelled out to break ties and at the end."""

    __slots__ = ("back", "cost", "seg")

    def __init__(self, seg: int, cost: float, back: Label | None):
        self.seg, self.cost, self.back = seg, cost, back

    def path(self) -> list[int]:
        out, at = [], self
        while at is not None:
            out.append(at.seg)
            at = at.back
        return out[::-1]

    def holds(self, seg: int) -> bool:
        at = self
        while at is not None and at.seg != seg:
            at = at.back
        return at is not None

    def __lt__(self, other: Label) -> bool:
        return self.path() < other.path()


def best_paths(roads: Roads, o: int, targets: set[int], first_cost, next_costs, k: int = 1, bound=None) -> dict[int, list[tuple[float, tuple[int, ...]]]]:
    """The k best loop-free paths from vertex o to each target, by uniform-cost search over segments."""
    found: dict[int, list] = {d: [] for d in targets}
    missing, visits = {d for d in targets if d != o}, {}
    queue: list[tuple[float, int, Label]] = []
    best: dict[int, tuple[float, int]] = {}

    def put(seg, cost, n, back):
        key = (round(cost + bound(seg) if bound else cost, 9), n)
        if k == 1:
            was = best.get(seg)
            if was is not None and was < key:
                return
            best[seg] = key
        heapq.heappush(queue, (*key, Label(seg, cost, back)))

    for s, c in first_cost(o):
        put(s, c, 1, None)
    while queue and missing:
        _, n, label = heapq.heappop(queue)
        seg, cost = label.seg, label.cost
        if visits.get(seg, 0) >= k:
            continue
        visits[seg] = visits.get(seg, 0) + 1
        v = roads.ends[seg][1]
        if v in missing:
            found[v].append((cost, tuple(label.path())))
            if len(found[v]) >= k:
                missing.discard(v)
        for s, c in next_costs(seg):
            if visits.get(s, 0) < k and (k == 1 or not label.holds(s)):
                put(s, cost + c, n + 1, label)
    return found


class Preferences:
    """Costs of one user in one interval, from observed or estimated counts; what has no count shares the background."""

    def __init__(self, net: Roads, alpha: float, kind: Iterable[str], a: Iterable[int], b: Iterable[int], f: Iterable[float]):
        self.net, self.alpha = net, alpha
        self.appear: dict[int, float] = {}
        self.moves: dict[int, dict[int, float]] = {}
        for k, x, y, n in zip(kind, a, b, f, strict=True):
            if k == "A":
                self.appear[x] = n
            else:
                self.moves.setdefault(x, {})[y] = n
        self.memo: dict[int, list] = {}

    def _costs(self, options, seen):
        total = sum(seen.get(s, 0.0) for s in options) + self.alpha * len(options)
        return [(s, -math.log((seen.get(s, 0.0) + self.alpha) / total)) for s in options]

    def first(self, o: int):
        return self._costs(self.net.out.get(o, []), self.appear)

    def following(self, seg: int):
        got = self.memo.get(seg)
        if got is None:
            seen = self.moves.get(seg)
            got = self.memo[seg] = self._costs(self.net.successors(seg), seen) if seen else self.net.uniform(seg)
        return got


def answers(net: Roads, prefer: Preferences, asked: dict[tuple[int, int], list[int]], k: int) -> list[tuple]:
    """Rows for asked (o, d): qids; one search serves all destinations of an origin."""
    rows, by_origin = [], {}
    for o, d in asked:
        by_origin.setdefault(o, set()).add(d)
    found = {o: best_paths(net, o, goals, prefer.first, prefer.following, k) for o, goals in by_origin.items()}
    for (o, d), qids in asked.items():
        if d == o:
            told = [(0.0, 1.0, 0, 0.0, [])]
        else:
            told = [(cost, math.exp(-cost), len(path), sum(net.ends[s][2] for s in path), list(path)) for cost, path in found[o][d]] or [(None,) * 5]
        rows += [(qid, *t) for qid in qids for t in told]
    return rows


def grouped(q: pd.DataFrame) -> dict[tuple, dict[tuple[int, int], list[int]]]:
    """Queries as (user, t): (o, d): qids."""
    out: dict[tuple, dict] = {}
    for qid, user, t, o, d in zip(q.qid.tolist(), q.user.tolist(), q.t.tolist(), q.o.tolist(), q.d.tolist(), strict=True):
        out.setdefault((user, t), {}).setdefault((o, d), []).append(qid)
    return out


def dijkstra_batch(fhat: DataFrame, segments: DataFrame, queries: DataFrame, alpha: float, k: int = 1, u_turn: bool = True, per_task: int = 256) -> DataFrame:
    """Most probable routes of queries (qid, user, o, d, t). A task gets some (user, interval, origin) with their queries and
    counts; the uniform background of unseen behaviours comes from the broadcast network, so only counts travel."""
    from prefroute.session import materialise

    roads = ship(segments, u_turn)
    asked = materialise(queries.select("qid", "user", "t", "o", "d"))
    searches = asked.select("user", "t", "o").distinct()
    tasks = max(1, math.ceil(searches.count() / per_task))
    bucket = F.pmod(F.xxhash64("user", "t", "o"), F.lit(tasks)).cast("int").alias("bucket")

    def solve(q: pd.DataFrame, f: pd.DataFrame) -> pd.DataFrame:
        net, rows = roads.value, []
        own = f.groupby(["user", "t"]).indices if len(f) else {}
        kind, a, b, n = f.kind.to_numpy(), f.a.fillna(-1).to_numpy().astype(np.int64), f.b.fillna(-1).to_numpy().astype(np.int64), f.f.to_numpy()
        for key, wanted in grouped(q).items():
            i = own.get(key, np.zeros(0, np.int64))
            rows += answers(net, Preferences(net, alpha, kind[i].tolist(), a[i].tolist(), b[i].tolist(), n[i].tolist()), wanted, k)
        return pd.DataFrame(rows, columns=COLUMNS)

    wanted = fhat.join(searches.select("user", "t", bucket).distinct(), ["user", "t"]).select("user", "t", "kind", "a", "b", "f", "bucket")
    return asked.withColumn("bucket", bucket).groupBy("bucket").cogroup(wanted.groupBy("bucket")).applyInPandas(solve, ANSWER)


def shortest_distance(segments: DataFrame, od: DataFrame, weight: str = "length_m", how: str = "dijkstra", points: DataFrame | None = None) -> DataFrame:
    """o, d, length_m, n_seg, path for each distinct pair. how="astar" is led by straight lines between `points` (v, x_m, y_m)."""
    weighted = segments.select("seg", "start", "end", F.col(weight).alias("length_m"))
    roads = ship(weighted)
    led = how == "astar" and points is not None
    if led and points.limit(2 * MAX_SEGMENTS + 1).count() > 2 * MAX_SEGMENTS:
        raise ValueError("too many points to broadcast")
    places = od.sparkSession.sparkContext.broadcast({r.v: (r.x_m, r.y_m) for r in points.toLocalIterator()} if led else None)

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        net, xy, rows = roads.value, places.value, []
        step: Callable = lambda options: [(s, net.ends[s][2]) for s in options]
        memo: dict[int, list] = {}
        ratio = min(1.0, min((m / max(1e-9, math.dist(xy[a], xy[b])) for a, b, m in net.ends.values()), default=0)) if led else 0

        def following(seg):
            if seg not in memo:
                memo[seg] = step(net.out.get(net.ends[seg][1], []))
            return memo[seg]

        for o, group in pdf.groupby("o"):
            goals = set(map(int, group.d))
            found = {}
            for batch in [{d} for d in goals] if led else [goals]:
                bound = None
                if led:
                    to = xy[next(iter(batch))]
                    bound = lambda s, to=to: ratio * math.dist(xy[net.ends[s][1]], to)
                found |= best_paths(net, int(o), batch, lambda v: step(net.out.get(v, [])), following, 1, bound)
            for d in sorted(goals):
                if d == o:
                    rows.append((int(o), d, 0.0, 0, []))
                elif found[d]:
                    rows.append((int(o), d, found[d][0][0], len(found[d][0][1]), list(found[d][0][1])))
                else:
                    rows.append((int(o), d, None, None, None))
        return pd.DataFrame(rows, columns=["o", "d", "length_m", "n_seg", "path"])

    return od.select(F.col("o").cast("int"), F.col("d").cast("int")).distinct().groupBy("o").applyInPandas(solve, "o int, d int, length_m double, n_seg int, path array<int>")


def shortest_time(segments: DataFrame, od: DataFrame, speed) -> DataFrame:
    """As shortest_distance, by seconds: speed is a column or a number of metres a second."""
    timed = segments.withColumn("seconds", F.col("length_m") / (F.lit(float(speed)) if isinstance(speed, (int, float)) else speed))
    return shortest_distance(timed, od, "seconds").withColumnRenamed("length_m", "seconds")


def relax_frontier(graph: DataFrame, queries: DataFrame, max_hops: int | None = None, checkpoint_every: int = 4) -> DataFrame:
    """qid, cost, path by label correction on behaviour graphs (qid, src, dst, cost): each round extends the labels that got
    better, and drops those that cost no less than the best complete route of their query. Nothing is broadcast. It ends when
    no label got better (costs must not be negative); labels that still do after `max_hops` rounds, if given, raise an error."""
    from prefroute.session import materialise

    label = F.struct(F.round("cost", 9).alias("c"), F.size("path").alias("n"), "path", "cost")
    best = materialise(queries.select("qid", F.lit(-1).alias("node"), F.lit(0.0).alias("cost"), F.array().cast("array<int>").alias("path")))
    fresh = best
    for hop in itertools.count():
        goal = best.where("node = -2").select("qid", F.col("cost").alias("bound"))
        step = fresh.where("node <> -2").join(graph.select("qid", F.col("src").alias("node"), "dst", F.col("cost").alias("w")), ["qid", "node"]).join(goal, "qid", "left").where("bound is null or cost + w < bound + 1e-9")
        tried = step.select("qid", F.col("dst").alias("node"), (F.col("cost") + F.col("w")).alias("cost"), F.when(F.col("dst") >= 0, F.concat("path", F.array("dst"))).otherwise(F.col("path")).alias("path"))
        tried = tried.groupBy("qid", "node").agg(F.min(label).alias("m")).select("qid", "node", "m.cost", "m.path")
        old = best.select("qid", "node", label.alias("was"))
        better = tried.join(old, ["qid", "node"], "left").where(F.col("was").isNull() | (label < F.col("was"))).select("qid", "node", "cost", "path")
        fresh = materialise(better)
        if fresh.isEmpty():
            break
        if max_hops is not None and hop + 1 >= max_hops:
            raise RuntimeError(f"routes still got better after {max_hops} rounds")
        best = best.join(fresh.select("qid", "node"), ["qid", "node"], "left_anti").unionByName(fresh)
        if hop % checkpoint_every == checkpoint_every - 1:
            best = materialise(best)
    return queries.select("qid").join(best.where("node = -2").select("qid", "cost", "path"), "qid", "left")


def shortest_sql(graph_view: str, queries_view: str, max_hops: int) -> str:
    """The same as a recursive query, without pruning: for cross-checks on small graphs."""
    return f"""
with recursive w(qid, node, cost, path, hop) as (
  select qid, -1, cast(0 as double), cast(array() as array<int>), 0 from {queries_view}
  union all
  select w.qid, g.dst, w.cost + g.cost, case when g.dst >= 0 then concat(w.path, array(g.dst)) else w.path end, w.hop + 1
  from w join {graph_view} g on g.qid = w.qid and g.src = w.node
  where w.hop < {max_hops} and w.node <> -2 and not array_contains(w.path, g.dst))
select qid, min(struct(round(cost, 9) as c, size(path) as n, path, cost)).cost as cost, min(struct(round(cost, 9) as c, size(path) as n, path)).path as path
from w where node = -2 group by qid"""
