"""Estimating unseen behaviour counts by a random walk with restart on the user-behaviour graph.

Norms. "shared": both blocks use the matrix with rows normalised by user (the return block is its transpose; the walk may
diverge, so a guard runs first). "two_sided": each side normalised by its own totals (always converges). "symmetric":
normalised by the square roots of both totals.
"""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.estimate.gram import gram, over_blocks, paired, read, runs
from prefroute.session import materialise, reachable

MAX_NNZ, MAX_USERS = 4_000_000, 2000


class DivergenceError(ValueError):
    pass


class NotConverged(RuntimeError):
    """The walk still changed by more than eps after its last allowed iteration."""


def _settled(deltas: list[float], eps: float | None, max_iter: int) -> None:
    if eps is not None and not (deltas and deltas[-1] < eps):
        raise NotConverged(f"change {deltas[-1] if deltas else math.nan:.3g} >= {eps} after {max_iter} iterations")


@dataclass(frozen=True)
class Step:
    """What one iteration of the pair form did."""

    iteration: int
    x_rows: int
    y_rows: int
    delta: float
    seconds: float


@dataclass
class RWRResult:
    scores: DataFrame  # uid, bid, score
    iterations: int
    deltas: list[float] = field(default_factory=list)


def row_normalize(ub: DataFrame) -> DataFrame:
    """uid, bid, w: counts as shares of their user's total."""
    totals = ub.groupBy("uid").agg(F.sum("f").alias("s"))
    return ub.join(totals.hint("merge"), "uid").select("uid", "bid", (F.col("f") / F.col("s")).alias("w"))


def walks(ub: DataFrame, norm: str = "shared") -> DataFrame:
    """uid, bid, w (user to behaviour), p (behaviour to user)."""
    if norm == "shared":
        return row_normalize(ub).withColumn("p", F.col("w"))
    both = ub.join(ub.groupBy("uid").agg(F.sum("f").alias("su")).hint("merge"), "uid").join(ub.groupBy("bid").agg(F.sum("f").alias("sb")).hint("merge"), "bid")
    if norm == "two_sided":
        return both.select("uid", "bid", (F.col("f") / F.col("su")).alias("w"), (F.col("f") / F.col("sb")).alias("p"))
    if norm == "symmetric":
        w = F.col("f") / F.sqrt(F.col("su") * F.col("sb"))
        return both.select("uid", "bid", w.alias("w"), w.alias("p"))
    raise ValueError(norm)


def spectral_guard(ub: DataFrame, c: float, norm: str = "shared", steps: int = 60) -> dict:
    """max_col_sum, bound (from it), low and high (of sigma, where the bound does not settle it), ok.

    Power iteration on N'N: the largest ratio of a step bounds sigma squared from above for any positive vector, the
    Rayleigh quotient from below; ok needs a proof from above."""
    if norm != "shared":
        return {"max_col_sum": None, "bound": 1 - c, "low": None, "high": 1.0, "ok": True}
    n = row_normalize(ub)
    most = n.groupBy("bid").agg(F.sum("w").alias("s")).agg(F.max("s")).first()[0] or 0.0
    bound, low, high = (1 - c) * math.sqrt(most), 0.0, math.sqrt(most)
    if bound >= 1:
        n = materialise(n)
        x = materialise(n.select("bid").distinct().withColumn("x", F.lit(1.0)))
        for _ in range(steps):
            y = n.join(x, "bid").groupBy("uid").agg(F.sum(F.col("w") * F.col("x")).alias("y"))
            z = materialise(n.join(y, "uid").groupBy("bid").agg(F.sum(F.col("w") * F.col("y")).alias("z")).join(x, "bid"))
            r = z.agg(F.max(F.col("z") / F.col("x")).alias("most"), (F.sum(F.col("z") * F.col("x")) / F.sum(F.col("x") * F.col("x"))).alias("mean"), F.max("z").alias("size")).first()
            low, high = max(low, math.sqrt(r.mean)), min(high, math.sqrt(r.most))
            if (1 - c) * high < 1 or (1 - c) * low >= 1:
                break
            x = z.select("bid", (F.col("z") / r.size).alias("x"))
    return {"max_col_sum": most, "bound": bound, "low": low, "high": high, "ok": (1 - c) * high < 1}


def guard(ub: DataFrame, c: float, norm: str) -> None:
    got = spectral_guard(ub, c, norm)
    if got["low"] and (1 - c) * got["low"] >= 1:
        raise DivergenceError(f"(1-c)*sigma is at least {(1 - c) * got['low']:.3f}, so the walk has no limit: take norm='two_sided' or a larger c")
    if not got["ok"]:
        raise DivergenceError(f"(1-c)*sigma is not proved under 1, but only under {(1 - c) * got['high']:.3f}: take norm='two_sided' or a larger c")


def expected_iterations(c: float, eps: float) -> int:
    return math.ceil(math.log(eps) / math.log(1 - c))


def adjacency(ub: DataFrame, n: int, norm: str = "shared", sim_users: DataFrame | None = None, sim_behaviors: DataFrame | None = None) -> DataFrame:
    """i, j, w over users (i < n) and behaviours (shifted by n). Similarity blocks (i, j, w), if given, share each row equally with the walk."""
    e = walks(ub, norm)
    walk = e.select(F.col("uid").alias("i"), (F.col("bid") + n).alias("j"), "w").unionByName(e.select((F.col("bid") + n).alias("i"), F.col("uid").alias("j"), F.col("p").alias("w")))
    extra = [(s, shift) for s, shift in ((sim_users, 0), (sim_behaviors, n)) if s is not None]
    if not extra:
        return walk
    more = None
    for s, shift in extra:
        total = s.groupBy("i").agg(F.sum("w").alias("s"))
        part = s.join(total, "i").select((F.col("i") + shift).alias("i"), (F.col("j") + shift).alias("j"), (F.col("w") / F.col("s") / 2).alias("w"))
        more = part if more is None else more.unionByName(part)
    shared = more.select("i").distinct().withColumn("half", F.lit(0.5))
    return walk.join(shared, "i", "left").select("i", "j", (F.col("w") * F.coalesce("half", F.lit(1.0))).alias("w")).unionByName(more)


def _distance(new: DataFrame, old: DataFrame, keys: list[str], metric: str) -> float:
    gap = new.select(*keys, F.col("x").alias("x1")).join(old.select(*keys, F.col("x").alias("x0")), keys, "full").select(F.abs(F.coalesce("x1", F.lit(0.0)) - F.coalesce("x0", F.lit(0.0))).alias("g"))
    return gap.agg(F.coalesce((F.max if metric == "max" else F.sum)("g"), F.lit(0.0))).first()[0]


def rwr_full(ub: DataFrame, c: float, eps: float | None = 5e-10, max_iter: int = 500, norm: str = "shared", metric: str = "max", n: int | None = None, adj: DataFrame | None = None) -> RWRResult:
    """The adjacency form: all pairs of nodes. For small matrices and for comparison; scores are its user-behaviour block."""
    if eps is not None:
        guard(ub, c, norm)
    n = n if n is not None else ub.agg(F.max("uid")).first()[0] + 1
    a = materialise(adj if adj is not None else adjacency(ub, n, norm))
    nodes = a.select(F.col("i").alias("i")).union(a.select("j")).distinct()
    start = nodes.select("i", F.col("i").alias("j"), F.lit(1.0).alias("x"))
    r, deltas = materialise(start), []
    for _ in range(max_iter):
        walked = r.join(a.select(F.col("i").alias("j"), F.col("j").alias("to"), "w"), "j").select("i", F.col("to").alias("j"), (F.col("x") * F.col("w") * (1 - c)).alias("x"))
        new = walked.unionByName(start.withColumn("x", F.lit(c))).groupBy("i", "j").agg(F.sum("x").alias("x"))
        if eps is not None or len(deltas) % 4 == 3:
            new = materialise(new)
        deltas.append(_distance(new, r, ["i", "j"], metric) if eps is not None else math.nan)
        r = new
        if eps is not None and deltas[-1] < eps:
            break
    _settled(deltas, eps, max_iter)
    return RWRResult(r.where((F.col("i") < n) & (F.col("j") >= n)).select(F.col("i").alias("uid"), (F.col("j") - n).alias("bid"), F.col("x").alias("score")), len(deltas), deltas)


def _pair(ub, c, eps, max_iter, norm, metric, seeds, prune, log=None) -> RWRResult:
    """X (seed, bid) and Y (seed, uid): next X = (1-c) Y N, next Y = (1-c) X P + c I. Rows of different seeds never mix. Joins
    are merged: the tables are small as files but not in memory, so a broadcast chosen by file size would fill the driver."""
    e = materialise(walks(ub, norm))
    n, p = e.select("uid", "bid", "w"), e.select("bid", "uid", "p")
    start = (seeds if seeds is not None else ub.select("uid").distinct()).select(F.col("uid").alias("seed"), "uid", F.lit(1.0).alias("x"))
    y, x, deltas = start, None, []
    for _ in range(max_iter):
        began = time.time()
        nx = y.join(n.hint("merge"), "uid").groupBy("seed", "bid").agg(((1 - c) * F.sum(F.col("x") * F.col("w"))).alias("x"))
        back = start.withColumn("x", F.lit(c))
        if x is not None:
            back = x.join(p.hint("merge"), "bid").select("seed", "uid", ((1 - c) * F.col("x") * F.col("p")).alias("x")).unionByName(back)
        ny = back.groupBy("seed", "uid").agg(F.sum("x").alias("x"))
        if prune:
            nx, ny = nx.where(F.col("x") >= prune), ny.where(F.col("x") >= prune)
        if eps is not None or log is not None or len(deltas) % 4 == 3:
            nx, ny = materialise(nx), materialise(ny)
        if eps is not None or log is not None:
            deltas.append(max(_distance(ny, y, ["seed", "uid"], metric), _distance(nx, x, ["seed", "bid"], metric) if x is not None else 1.0))
        else:
            deltas.append(math.nan)
        x, y = nx, ny
        if log is not None:
            log.append(Step(len(deltas), x.count(), y.count(), deltas[-1], time.time() - began))
        if eps is not None and deltas[-1] < eps:
            break
    _settled(deltas, eps, max_iter)
    return RWRResult(x.select(F.col("seed").alias("uid"), "bid", F.col("x").alias("score")), len(deltas), deltas)


class Blocks:
    """The matrix and its walk in arrays, sorted for sums by behaviour and by user, and cut so that a piece stays in cache."""

    PIECE = 8192

    def __init__(self, uid: np.ndarray, bid: np.ndarray, f: np.ndarray, norm: str):
        self.users, self.behaviors = int(uid.max(initial=-1)) + 1, int(bid.max(initial=-1)) + 1
        u = np.lexsort((bid, uid))
        self.uid, self.bid, self.f = uid[u], bid[u], f[u]
        self.own = np.searchsorted(self.uid, np.arange(self.users + 1))  # a user's entries
        self.total = np.bincount(self.uid, self.f, self.users)
        w, p = self._walk(norm)
        self.to_u = self._pieces(self.bid, p, self.uid)
        b = np.lexsort((self.uid, self.bid))
        self.to_b = self._pieces(self.uid[b], w[b], self.bid[b])

    def _walk(self, norm: str) -> tuple[np.ndarray, np.ndarray]:
        w = self.f / self.total[self.uid]
        if norm == "shared":
            return w, w
        column = np.bincount(self.bid, self.f, self.behaviors)[self.bid]
        if norm == "two_sided":
            return w, self.f / column
        if norm == "symmetric":
            w = self.f / np.sqrt(self.total[self.uid] * column)
            return w, w
        raise ValueError(norm)

    def _pieces(self, source, weight, target) -> list[tuple]:
        ids, starts = np.unique(target, return_index=True)
        cuts = np.unique(np.searchsorted(starts, np.arange(0, len(target) + self.PIECE, self.PIECE)).clip(0, len(ids)))
        ends = np.append(starts, len(target))
        out = []
        for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            low, high = ends[a], ends[b]
            out.append((source[low:high], weight[low:high, None], ids[a:b], starts[a:b] - low))
        return out

    @staticmethod
    def spread(rows, pieces, size):
        out = np.zeros((size, rows.shape[1]))
        for source, weight, ids, starts in pieces:
            out[ids] = np.add.reduceat(rows[source] * weight, starts, axis=0)
        return out

    def run(self, seeds, c, eps, max_iter):
        """Scores (behaviours x seeds), iterations, last change. An iterate of the behaviours follows from the users' one
        before it alone, so only every other iterate of either is made: the last one is that of all iterations."""
        start = np.zeros((self.users, len(seeds)))
        start[seeds, np.arange(len(seeds))] = 1
        y = start if eps is not None or max_iter % 2 else c * start
        steps = 1 if eps is not None or max_iter % 2 else 2
        x, delta = (1 - c) * self.spread(y, self.to_b, self.behaviors), math.inf
        while steps + 2 <= max_iter and (eps is None or delta >= eps):
            ny = (1 - c) * self.spread(x, self.to_u, self.users) + c * start
            nx = (1 - c) * self.spread(ny, self.to_b, self.behaviors)
            delta = max(np.abs(nx - x).max(initial=0), np.abs(ny - y).max(initial=0))
            x, y, steps = nx, ny, steps + 2
        _settled([delta], eps, max_iter)
        return x, steps, delta


def fits(ub: DataFrame) -> bool:
    """Whether the matrix may be broadcast."""
    return ub.limit(MAX_NNZ + 1).count() <= MAX_NNZ


def _blocks(ub: DataFrame, norm: str) -> Blocks:
    """The walk on the driver, after a check of its size."""
    if not fits(ub):
        raise ValueError(f"over {MAX_NNZ} entries: too many to broadcast, take form='pair'")
    t = ub.select(F.col("uid").cast("bigint"), F.col("bid").cast("bigint"), F.col("f").cast("double")).toArrow()
    return Blocks(*(t.column(k).to_numpy() for k in range(3)), norm)


def _kernel(ub, c, eps, max_iter, norm, seeds, batch=24) -> RWRResult:
    """As the pair form, a few seeds at a time against a broadcast of the walk: exact, and no row is shuffled."""
    spark = ub.sparkSession
    shared = spark.sparkContext.broadcast(_blocks(ub, norm))
    asked = (seeds if seeds is not None else ub.select("uid").distinct()).select("uid")

    def solve(parts):
        for pdf in parts:
            uid = pdf.uid.to_numpy()
            for k in range(0, len(uid), batch):
                own = uid[k : k + batch]
                x, steps, _ = shared.value.run(own, c, eps, max_iter)
                b, s = np.nonzero(x)
                yield pd.DataFrame({"uid": own[s], "bid": b, "score": x[b, s], "steps": steps})

    scores = materialise(asked.repartition(max(1, spark.sparkContext.defaultParallelism)).mapInPandas(solve, "uid bigint, bid bigint, score double, steps int"))
    return RWRResult(scores.drop("steps"), scores.agg(F.coalesce(F.max("steps"), F.lit(0))).first()[0])


def _user_solve(ub, c, norm) -> RWRResult:
    """X = (1-c) c (I - (1-c)^2 N P)^-1 N with the users' Gram matrix on the driver (few users only)."""
    g = _blocks(ub, norm)
    if g.users > MAX_USERS:
        raise ValueError(f"{g.users} users: too many for a solve on the driver")
    n, p = np.zeros((g.users, g.behaviors)), np.zeros((g.behaviors, g.users))
    n[g.uid, g.bid], p[g.bid, g.uid] = g._walk(norm)
    x = (1 - c) * c * np.linalg.solve(np.eye(g.users) - (1 - c) ** 2 * n @ p, n)
    i, j = np.nonzero(x)
    spark = ub.sparkSession
    return RWRResult(spark.createDataFrame(pd.DataFrame({"uid": i, "bid": j, "score": x[i, j]})), 0)


def _gram(ub, c, eps, max_iter, norm, metric) -> RWRResult:
    """X = (1-c)^2 X (P N) + c (1-c) N with the behaviours' Gram matrix made once; for matrices with rare behaviours."""
    e = materialise(walks(ub, norm))
    g = materialise(e.select(F.col("bid").alias("b1"), "uid", "p").join(e.select("uid", F.col("bid").alias("b2"), "w"), "uid").groupBy("b1", "b2").agg(F.sum(F.col("p") * F.col("w")).alias("g")))
    base = e.select("uid", "bid", (c * (1 - c) * F.col("w")).alias("x"))
    x, deltas = base, []
    for _ in range(max_iter):
        new = x.select("uid", F.col("bid").alias("b1"), "x").join(g, "b1").select("uid", F.col("b2").alias("bid"), ((1 - c) ** 2 * F.col("x") * F.col("g")).alias("x")).unionByName(base).groupBy("uid", "bid").agg(F.sum("x").alias("x"))
        new = materialise(new)
        deltas.append(_distance(new, x, ["uid", "bid"], metric) if eps is not None else math.nan)
        x = new
        if eps is not None and deltas[-1] < eps:
            break
    _settled(deltas, eps, max_iter)
    return RWRResult(x.withColumnRenamed("x", "score"), len(deltas), deltas)


def walk_sums(ub: DataFrame, c: float = 0.5, steps: int = 3, norm: str = "shared", cells: int | None = None, top: bool = True) -> DataFrame | None:
    """uid, n, total, n_seen and seen (number and sum of a user's scores that are not zero, of all and of those on the user's own
    behaviours) and with top the largest one, after three or four steps of the walk, without a table of scores. None where tasks
    cannot open the shared folder or a count is not over zero.

    Such scores are c (1-c) N + k N (P N). Tasks make columns of P N (see gram), where a user's number of scores is that of the
    columns met by any own behaviour (bits, as nothing cancels out), the sum follows from sums of rows, and only scores on own
    behaviours are made one by one. The largest of the others is then looked for where bounds allow one over the own ones."""
    if steps not in (3, 4):
        raise ValueError(steps)
    g = gram(ub, norm, cells, positive=True) if reachable(ub.sparkSession) else None
    if g is None:
        return None
    near, far = c * (1 - c), (1 - c) ** 3 * (1 if steps == 3 else c)

    def solve(g, lows):
        got: dict[int, tuple] = {}
        for low in lows:
            made = g.made(low)
            flat, width, over = made.reshape(-1), made.shape[1], made.sum(axis=1)
            bits = np.packbits(made > 0, axis=1)
            bits = np.pad(bits, ((0, 0), (0, -bits.shape[1] % 8))).view(np.uint64)
            for file, (uid, starts, ends, bid, _, w, _, inside) in enumerate(g.read(low)):
                n, n_seen, total, seen, best = got.setdefault(file, (uid, *np.zeros((2, len(uid)), dtype=np.int64), *np.zeros((3, len(uid)))))[1:]
                for a, b in runs(starts, ends):
                    met = np.bitwise_or.reduceat(bits[bid[starts[a] : ends[b - 1]]], starts[a:b] - starts[a], axis=0)
                    n[a:b] += np.bitwise_count(met).sum(axis=1, dtype=np.int64)
                total += far * np.add.reduceat(w * over[bid], starts)
                to = bid * width
                for at, own, each, count, first in paired(starts, ends, inside):
                    x = near * w[at] + far * np.add.reduceat(w[each] * flat[to[each] + np.repeat(bid[at] - low, count)], first)
                    n_seen += np.bincount(own, minlength=len(uid))
                    seen += np.bincount(own, x, len(uid))
                    total += np.bincount(own, near * w[at], len(uid))
                    np.maximum.at(best, own, x)
        for uid, n, n_seen, total, seen, best in got.values():
            yield pd.DataFrame({"uid": uid, "n": n, "total": total, "top": best, "n_seen": n_seen, "seen": seen})

    parts = over_blocks(ub, g, solve, "uid bigint, n bigint, total double, top double, n_seen bigint, seen double")
    sums = materialise(parts.groupBy("uid").agg(F.sum("n").alias("n"), F.sum("total").alias("total"), F.max("top").alias("top"), F.sum("n_seen").alias("n_seen"), F.sum("seen").alias("seen")))
    if not top:
        return sums.drop("top")
    more = _higher(ub, g, sums, far).groupBy("uid").agg(F.max("more").alias("more"))
    return materialise(sums.join(more.hint("merge"), "uid", "left").withColumn("top", F.greatest("top", "more")).drop("more"))


def _higher(ub: DataFrame, g, sums: DataFrame, far: float, group: int = 32) -> DataFrame:
    """uid, more: scores over the largest one on the user's own behaviours, the largest of each task among them. A sum over the
    largest entry of some columns bounds that over any of them: first for a whole block, then for groups of columns."""
    files = sorted(sums.select("uid", "top").inputFiles())
    slack = 1 + 1e-9  # over the rounding of sums

    def solve(g, lows):
        known = [np.concatenate(x) for x in zip(*(read(path, ["uid", "top"]) for path in files), strict=True)]
        best = np.zeros(int(known[0].max(initial=-1)) + 1)
        best[known[0]] = known[1]
        raised = np.zeros(len(best), dtype=bool)
        for low in lows:
            made = g.made(low)
            cuts = np.arange(0, made.shape[1], group)
            most = np.maximum.reduceat(made, cuts, axis=1)
            highest = most.max(axis=1)
            for uid, starts, ends, bid, _, w, _, _ in g.read(low):
                bound = far * slack * np.add.reduceat(w * highest[bid], starts)
                for k in np.flatnonzero(bound > best[uid]).tolist():
                    own, share, u = bid[starts[k] : ends[k]], w[starts[k] : ends[k]], uid[k]
                    by_group = far * slack * (share @ most.take(own, axis=0))
                    for j in np.argsort(-by_group).tolist():
                        if by_group[j] <= best[u]:
                            break
                        x = far * (share @ made[own, cuts[j] : cuts[j] + group]).max()
                        if x > best[u]:
                            best[u], raised[u] = x, True
        at = np.flatnonzero(raised)
        yield pd.DataFrame({"uid": at, "more": best[at]})

    return over_blocks(ub, g, solve, "uid bigint, more double")


def count_sums(sums: DataFrame, ub: DataFrame, fill: str = "missing", scale: str = "row_total") -> DataFrame:
    """uid, n, total: number and sum of what scores_to_counts makes of the scores behind walk_sums."""
    own = ub.groupBy("uid").agg(F.count(F.lit(1)).alias("n_own"), F.sum("f").alias("own"))
    factor = {"row_total": F.col("own"), "calibrated": F.col("own") / F.col("seen"), "raw": F.lit(1.0)}[scale]
    each = sums.join(own.hint("merge"), "uid")
    if fill == "all":
        return each.select("uid", "n", (F.col("total") * factor).alias("total"))
    return each.select("uid", (F.col("n_own") + F.col("n") - F.col("n_seen")).alias("n"), (F.col("own") + (F.col("total") - F.col("seen")) * factor).alias("total"))


def rwr_bipartite(ub: DataFrame, c: float = 0.5, eps: float | None = 5e-10, form: str = "pair", norm: str = "shared", seeds: DataFrame | None = None, max_iter: int = 500, metric: str = "max", prune: float | None = None, top_k: int | None = None, log: list[Step] | None = None) -> RWRResult:
    """User-behaviour scores without the two empty blocks. seeds (uid) asks for some users' rows only, which is exact.

    form: "pair" (DataFrames), "kernel" (broadcast of the walk, size checked), "auto" (kernel where the matrix may be
    broadcast, else pair), "behavior_gram", "user_solve" (both make all rows; seeds are picked at the end). prune drops what
    lies under it in each step; see prune_residual. log gets a Step for each iteration of the pair form. top_k keeps the best per user. A walk that has not settled raises NotConverged.
    """
    if eps is not None:  # a fixed number of steps ends whether or not the walk would settle
        guard(ub, c, norm)
    if form == "auto":
        form = "kernel" if not prune and metric == "max" and fits(ub) else "pair"
    if form == "pair":
        out = _pair(ub, c, eps, max_iter, norm, metric, seeds, prune, log)
    elif form == "kernel":
        out = _kernel(ub, c, eps, max_iter, norm, seeds)
    elif form == "behavior_gram":
        out = _gram(ub, c, eps, max_iter, norm, metric)
    elif form == "user_solve":
        out = _user_solve(ub, c, norm)
    else:
        raise ValueError(form)
    if seeds is not None and form in ("behavior_gram", "user_solve"):
        out.scores = out.scores.join(seeds.select("uid"), "uid", "left_semi")
    if top_k:
        from pyspark.sql import Window as W

        out.scores = out.scores.withColumn("_r", F.row_number().over(W.partitionBy("uid").orderBy(F.desc("score"), "bid"))).where(F.col("_r") <= top_k).drop("_r")
    return out


def prune_residual(prune: float, behaviors: int, users: int, c: float, sigma: float = 1.0) -> float:
    """The most a score can be too small by when each step drops entries under `prune`: a step loses prune * sqrt(entries) at
    most, and later steps shrink it by (1-c) * sigma each."""
    q = (1 - c) * sigma
    if q >= 1:
        raise DivergenceError("the walk does not shrink what is lost")
    return prune * math.sqrt(behaviors + users) / (1 - q)


def scores_to_counts(scores: DataFrame, ub: DataFrame, fill: str = "missing", scale: str = "row_total") -> DataFrame:
    """uid, bid, f. fill="missing" keeps observed counts; scale "row_total" multiplies by the user's total count,
    "calibrated" by observed over scored on the user's seen pairs, "raw" by one."""
    if scale == "row_total":
        factor = ub.groupBy("uid").agg(F.sum("f").alias("k"))
    elif scale == "calibrated":
        factor = ub.join(scores.hint("merge"), ["uid", "bid"]).groupBy("uid").agg((F.sum("f") / F.sum("score")).alias("k"))
    elif scale == "raw":
        factor = ub.select("uid").distinct().withColumn("k", F.lit(1.0))
    else:
        raise ValueError(scale)
    scaled = scores.join(factor.hint("merge"), "uid").select("uid", "bid", (F.col("score") * F.col("k")).alias("f"))
    if fill == "all":
        return scaled
    return ub.select("uid", "bid", "f").unionByName(scaled.join(ub.hint("merge"), ["uid", "bid"], "left_anti"))
