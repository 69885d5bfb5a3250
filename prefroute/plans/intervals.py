"""Estimate and search interval by interval, for matrices too large to broadcast.

A task answers the queries of one interval. It makes the columns of the behaviours' Gram matrix that the interval needs (already
weighted by time), reads the matrix from files, some users at a time, takes the asked users' rows through the columns and searches.
Factorisation needs no such columns: behaviours' factors are broadcast, and a user's come with the queries. So neither the matrix is broadcast, nor are estimates written or pairs of behaviours made as rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow.parquet as pq
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.estimate.cf import mf
from prefroute.operators.behavior import UBMatrix
from prefroute.operators.search import ANSWER, COLUMNS, Preferences, answers, grouped, ship
from prefroute.session import materialise, opened, reachable

CELLS = 1 << 26  # numbers a task holds as columns: behaviours x places
ROWS = 500_000  # entries of the matrix in a file


def serves(variants: dict) -> bool:
    """Three or four steps of the walk with observed counts kept, item-based filtering without neighbouring intervals, factorisation."""
    cfg = next(iter(variants.values()))
    if cfg.estimator == "mf":
        return True
    if cfg.estimator == "item_cf":
        return all(not v.lags for v in variants.values())
    return cfg.estimator == "rwr_bipartite" and cfg.eps is None and cfg.max_iter in (3, 4) and cfg.fill == "missing" and cfg.scale in ("row_total", "raw")


def _read(path: str) -> list[np.ndarray]:
    with opened(path) as f:
        return [c.to_numpy() for c in pq.ParquetFile(f).read().columns]


def _users(files: list[str]):
    """A file's users, the start and end of each one's entries, and its columns."""
    for path in files:
        uid, *columns = _read(path)
        if len(uid):
            starts = np.flatnonzero(np.diff(uid, prepend=-1))
            yield uid[starts], starts, np.append(starts[1:], len(uid)), columns


def _by_user(df: DataFrame, entries: int) -> list[str]:
    """Files of df by user: all entries of a user are in one, in order."""
    parts = max(4 * df.sparkSession.sparkContext.defaultParallelism, -(-entries // ROWS))
    return sorted(materialise(df.repartition(parts, "uid").sortWithinPartitions("uid", "bid")).inputFiles())


class Columns:
    """How entries weigh, and the columns of the Gram matrix of some intervals, place by place."""

    def __init__(self, norm: str, place: np.ndarray, time: np.ndarray, size: np.ndarray):
        self.norm, self.place, self.time, self.size = norm, place, time, size  # size: a behaviour's total, or its sum of squares
        self.places = int(place.max(initial=-1)) + 1

    def ways(self, bid, f, starts, ends) -> tuple[np.ndarray, np.ndarray]:
        """The entries' weights from user to behaviour and back."""
        total = np.repeat(np.add.reduceat(f, starts), ends - starts)
        if self.norm == "cosine":
            w = f / np.sqrt(self.size[bid])
            return w, w
        if self.norm == "shared":
            return f / total, f / total
        if self.norm == "two_sided":
            return f / total, f / self.size[bid]
        if self.norm == "symmetric":
            w = f / np.sqrt(total * self.size[bid])
            return w, w
        raise ValueError(self.norm)

    def inside(self, bid, starts, weigh) -> tuple[np.ndarray, np.ndarray, list[int]]:
        """The entries in the intervals of weigh (interval: weight), their weights, and each user's first one."""
        by_time = np.zeros(self.time.max(initial=0) + 1)
        for t, w in weigh.items():
            if 0 <= t < len(by_time):
                by_time[t] = w
        weight = by_time[self.time[bid]]
        at = np.flatnonzero(weight)
        return at, weight[at], np.searchsorted(at, np.append(starts, len(bid))).tolist()

    def made(self, files: list[str], weigh: dict[int, float]) -> np.ndarray:
        """Behaviours x places: the Gram matrix with the intervals of weigh added up."""
        out = np.zeros((len(self.place), self.places))
        for _, starts, ends, (bid, f, *_) in _users(files):
            w, p = self.ways(bid, f, starts, ends)
            at, weight, cut = self.inside(bid, starts, weigh)
            x, to = w[at] * weight, self.place[bid[at]]
            for k, (a, b) in enumerate(zip(starts.tolist(), ends.tolist(), strict=True)):
                low, high = cut[k], cut[k + 1]
                if low < high:
                    goals, values = to[low:high], x[low:high]
                    if len(weigh) > 1:  # a place may occur in several intervals
                        goals, which = np.unique(goals, return_inverse=True)
                        values = np.bincount(which, values)
                    out[bid[a:b, None], goals] += p[a:b, None] * values
        if self.norm == "cosine":  # no behaviour is similar to itself
            for t in weigh:
                own = np.flatnonzero(self.time == t)
                out[own, self.place[own]] = 0
        return out


def _with_seen(spark, columns, files: list[str], entries: int) -> list[str]:
    """Files of the matrix with a further column: what its user's row gives in the entry's own column."""

    def solve(parts):
        for t in (t for pdf in parts for t in pdf.id.tolist()):
            made = columns.value.made(files, {t: 1.0})
            for uid, starts, ends, (bid, f) in _users(files):
                w, _ = columns.value.ways(bid, f, starts, ends)
                at, _, cut = columns.value.inside(bid, starts, {t: 1.0})
                s, to = np.zeros(len(at)), columns.value.place[bid[at]]
                for k, (a, b) in enumerate(zip(starts.tolist(), ends.tolist(), strict=True)):
                    low, high = cut[k], cut[k + 1]
                    if low < high:
                        s[low:high] = w[a:b] @ made[bid[a:b, None], to[low:high]]
                yield pd.DataFrame({"uid": np.repeat(uid, np.diff(cut)), "bid": bid[at], "f": f[at], "s": s})

    times = int(columns.value.time.max(initial=-1)) + 1
    return _by_user(spark.range(0, times, 1, max(1, times)).mapInPandas(solve, "uid bigint, bid bigint, f double, s double"), entries)


def interval_routes(matrix: UBMatrix, ub: DataFrame, segments: DataFrame, queries: DataFrame, variants: dict, fits: dict, cells: int | None = None, batch: int = 2000) -> DataFrame | None:
    """method and answers of settings that share an estimator, as walked_routes. None where the settings are not served, tasks
    cannot open the shared folder or an interval's columns are over `cells` numbers."""
    cfg, spark = next(iter(variants.values())), ub.sparkSession
    if not serves(variants) or not reachable(spark):
        return None
    cf, factored = cfg.estimator == "item_cf", cfg.estimator == "mf"
    sizes = ub.groupBy("bid").agg(F.sum(F.col("f") * F.col("f") if cf else F.col("f")).cast("double").alias("size"), F.count(F.lit(1)).alias("n"))
    named = matrix.behaviors.join(sizes.hint("merge"), "bid").select("bid", "kind", "a", F.coalesce("b", F.lit(-1)).alias("b"), "t", "size", "n").toArrow().to_pandas().sort_values("bid")
    place = named.groupby(["kind", "a", "b"], sort=False).ngroup().to_numpy()
    first = np.unique(place, return_index=True)[1]
    if not factored and len(place) * len(first) > (cells or CELLS):
        return None
    places = (named.kind.to_numpy()[first], named.a.to_numpy()[first], named.b.to_numpy()[first])
    columns = spark.sparkContext.broadcast(Columns("cosine" if cf else cfg.norm, place, named.t.to_numpy().astype(np.int64), named["size"].to_numpy()))
    entries = int(named.n.sum())
    files = _by_user(ub.select(F.col("uid").cast("bigint"), F.col("bid").cast("bigint"), F.col("f").cast("double")), entries)
    if not factored and any(v.lags for v in variants.values()):
        files = _with_seen(spark, columns, files, entries)
    asked, things = queries.select("qid", "user", "t", "o", "d").join(matrix.users.hint("merge"), "user", "left"), None
    if factored:
        model = mf(ub, rank=cfg.rank, implicit=cfg.implicit)
        asked = asked.join(model.userFactors.select(F.col("id").cast("bigint").alias("uid"), "features").hint("merge"), "uid", "left")
        items = model.itemFactors.toArrow()
        traits = np.zeros((len(place), cfg.rank))
        traits[items.column("id").to_numpy()] = np.stack(items.column("features").to_numpy())
        things = spark.sparkContext.broadcast(traits)
    asked = materialise(asked)
    asked_files = sorted(asked.inputFiles())
    times = [r.t for r in asked.select("t").distinct().collect()]  # at most T
    slices = -(-spark.sparkContext.defaultParallelism // max(1, len(times)))
    roads = {u: ship(segments, u) for u in {v.u_turn for v in variants.values()}}
    lent = {name: tuple((k, 1.0 if not k else fits[name].weight(k)) for k in range(-v.lags, v.lags + 1)) for name, v in variants.items()}
    far = (1 - cfg.c) ** 3 * (cfg.c if cfg.max_iter == 4 else 1)

    def solve(parts):
        kind, a_of, b_of = places
        cols = columns.value

        def told(name, wanted, sums):
            v = variants[name]
            i = np.flatnonzero(sums)
            prefer = Preferences(roads[v.u_turn].value, v.alpha, kind[i].tolist(), a_of[i].tolist(), b_of[i].tolist(), sums[i].tolist())
            return [(name, *r) for r in answers(roads[v.u_turn].value, prefer, wanted, v.top_routes)]

        def counts(made, weigh, bid, f, w, s, own, weight, taste):
            """A user's counts by place: f, w and s are all its entries, own those in the intervals asked for."""
            to = cols.place[bid[own]]
            if factored:
                sums = np.zeros(cols.places)
                for at, lent_by in weigh.items():
                    i = np.flatnonzero(cols.time == at)
                    guess = np.maximum(0, things.value[i] @ taste)
                    mine = own[cols.time[bid[own]] == at]
                    guess[np.searchsorted(i, bid[mine])] = f[mine]
                    sums[cols.place[i]] += lent_by * guess  # a place has one behaviour an interval
                return sums
            if cf:
                near = made[bid]
                over = near.sum(axis=0)
                sums = np.divide(f @ near, over, out=np.zeros(len(over)), where=over > 0)
            else:
                scale = far * (f.sum() if cfg.scale == "row_total" else 1.0)
                sums = scale * (w @ made[bid])
                if len(weigh) > 1:
                    return sums + np.bincount(to, weight * (f[own] - scale * s[own]), len(sums))
            sums[to] = weight * f[own]
            return sums

        for task in (x for pdf in parts for x in pdf.id.tolist()):
            t, part = times[task // slices], task % slices
            read = []
            for path in asked_files:
                with opened(path) as f:
                    pdf = pq.ParquetFile(f).read(columns=["qid", "user", "t", "o", "d", "uid", *["features"] * factored]).to_pandas()
                mine = (pdf.t.isna() if t is None else pdf.t == t) & ((pdf.uid.fillna(0).astype(np.int64) % slices) == part)
                read.append(pdf[mine])
            q = pd.concat(read)
            known = q.uid.notna()
            users = {int(u): user for u, user in zip(q.uid[known], q.user[known], strict=True)} if t is not None else {}
            tastes = {int(u): np.asarray(x, dtype=float) for u, x in zip(q.uid[known], q.features[known], strict=True)} if factored else {}
            wanted = {user: w for (user, _), w in grouped(q.assign(t=0)).items()}
            rows = []
            for weights in dict.fromkeys(lent.values()):
                names = [n for n in variants if lent[n] == weights]
                weigh: dict[int, float] = {}
                for k, w in weights:
                    if t is not None:
                        at = (t + k) % cfg.T if cfg.circular else t + k
                        weigh[at] = weigh.get(at, 0.0) + w
                met = set()
                made = cols.made(files, weigh) if users and not factored else None
                for uid, starts, ends, (bid, f, *s) in _users(files) if users else ():
                    w, _ = cols.ways(bid, f, starts, ends)
                    at, weight, cut = cols.inside(bid, starts, weigh)
                    for k in np.flatnonzero(np.isin(uid, list(users))).tolist():
                        low, high, user = starts[k], ends[k], users[int(uid[k])]
                        met.add(user)
                        own = at[cut[k] : cut[k + 1]] - low
                        sums = counts(made, weigh, bid[low:high], f[low:high], w[low:high], s[0][low:high] if s else None, own, weight[cut[k] : cut[k + 1]], tastes.get(int(uid[k])))
                        for name in names:
                            rows += told(name, wanted[user], sums)
                        if len(rows) >= batch:
                            yield pd.DataFrame(rows, columns=["method", *COLUMNS])
                            rows = []
                del made
                none = np.zeros(cols.places)
                for user in wanted.keys() - met:  # without history
                    for name in names:
                        rows += told(name, wanted[user], none)
            yield pd.DataFrame(rows, columns=["method", *COLUMNS])

    jobs = len(times) * slices
    return spark.range(0, jobs, 1, max(1, jobs)).mapInPandas(solve, f"method string, {ANSWER}")
