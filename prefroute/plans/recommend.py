"""The whole method: estimate, weigh by time, search. Estimator, weights and search are exchangeable."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.estimate import cf, rwr
from prefroute.operators import behavior, temporal
from prefroute.operators.search import ANSWER, COLUMNS, Preferences, answers, dijkstra_batch, grouped, ship, shortest_distance
from prefroute.plans.intervals import interval_routes, serves
from prefroute.session import materialise


@dataclass(frozen=True)
class RouteConfig:
    T: int = 24
    interval: str = "hour"
    estimator: str = "rwr_bipartite"  # or rwr_full, item_cf, mf, none
    c: float = 0.5
    eps: float | None = 5e-10
    max_iter: int = 500
    form: str = "auto"
    norm: str = "shared"
    fill: str = "missing"
    scale: str = "row_total"
    rank: int = 30
    implicit: bool = False
    max_pairs: int | None = None  # of item-based filtering; None: no limit where no pairs are made, else cf's
    alpha: float = 1e-5
    lags: int = 3
    fit_bins: int = 3
    hist_pairs: str = "unordered"
    circular: bool = True
    decay: temporal.DecayFit | None = None  # fitted where none is given
    u_turn: bool = True
    top_routes: int = 1


# fixed values: the settings of the two published experiments
PRESET_BJ = RouteConfig(c=0.5, alpha=1e-5, decay=temporal.DecayFit(1.067, -0.57))
PRESET_SZ = RouteConfig(c=0.1, alpha=1e-7, decay=temporal.DecayFit(1.0057, -0.038))


def nearby(asked: DataFrame, cfg: RouteConfig) -> DataFrame:
    """The (user, t) whose counts the asked (user, t) need: their own and their neighbours'."""
    lags = F.sequence(F.lit(-cfg.lags), F.lit(cfg.lags))
    return asked.select("user", F.explode(F.transform(lags, lambda k: F.pmod(F.col("t") + k, F.lit(cfg.T)).cast("int"))).alias("t")).distinct()


def estimated(freq: DataFrame, cfg: RouteConfig, asked: DataFrame | None = None) -> DataFrame:
    """user, kind, a, b, t, f with unseen behaviours filled in. asked (user, t): only these users get estimates (rows of the
    walk are independent), and only in the intervals that theirs need."""
    near = nearby(asked, cfg) if asked is not None else None
    if cfg.estimator == "none":
        own = freq.select("user", "kind", "a", "b", "t", "f")
        return own if near is None else own.join(near, ["user", "t"], "left_semi").select(*own.columns)
    matrix = behavior.user_behavior_matrix(freq)
    ub = materialise(matrix.ub)
    seeds = matrix.users.join(asked, "user", "left_semi").select("uid") if asked is not None else None
    if cfg.estimator == "rwr_bipartite":
        scores = rwr.rwr_bipartite(ub, cfg.c, cfg.eps, cfg.form, cfg.norm, seeds, cfg.max_iter).scores
        counts = rwr.scores_to_counts(scores, ub, cfg.fill, cfg.scale)
    elif cfg.estimator == "rwr_full":
        counts = rwr.scores_to_counts(rwr.rwr_full(ub, cfg.c, cfg.eps, cfg.max_iter, cfg.norm).scores, ub, cfg.fill, cfg.scale)
    elif cfg.estimator == "item_cf":
        counts = cf.item_cf(ub, seeds, **({} if cfg.max_pairs is None else {"max_pairs": cfg.max_pairs}))
    elif cfg.estimator == "mf":
        times = near if near is not None else freq.select("user", "t").distinct()
        pairs = times.join(matrix.users, "user").join(matrix.behaviors, "t").select("uid", "bid")
        counts = cf.mf_counts(ub, pairs, rank=cfg.rank, implicit=cfg.implicit)
    else:
        raise ValueError(cfg.estimator)
    if seeds is not None:
        counts = counts.join(seeds, "uid", "left_semi")
    out = counts.join(matrix.users, "uid").join(matrix.behaviors, "bid").select("user", "kind", "a", "b", "t", "f")
    return out if near is None else out.join(near, ["user", "t"], "left_semi").select("user", "kind", "a", "b", "t", "f")


def fitted(freq: DataFrame, cfg: RouteConfig) -> temporal.DecayFit:
    return cfg.decay or temporal.fit_decay(temporal.time_difference_histogram(freq, cfg.T, cfg.circular, cfg.hist_pairs), cfg.fit_bins)


def time_weights(freq: DataFrame, cfg: RouteConfig, fit: temporal.DecayFit | None = None) -> DataFrame | None:
    return temporal.decay_weights(freq.sparkSession, fit or fitted(freq, cfg), cfg.lags) if cfg.lags else None


def walked_routes(freq: DataFrame, segments: DataFrame, queries: DataFrame, variants: dict[str, RouteConfig], fits: dict[str, temporal.DecayFit | None], batch: int = 24) -> DataFrame | None:
    """method and answers of settings that share one walk, without a table of estimates: a task walks for some users, fills
    in, weighs and searches, so that nothing of the size users x behaviours is ever written. A matrix too large to broadcast is
    left to interval_routes; None where that does not serve."""
    cfg = next(iter(variants.values()))
    matrix = behavior.user_behavior_matrix(freq)
    ub = materialise(matrix.ub)
    if not rwr.fits(ub):
        return interval_routes(matrix, ub, segments, queries, variants, fits)
    if cfg.eps is not None:
        rwr.guard(ub, cfg.c, cfg.norm)
    spark = freq.sparkSession
    named = matrix.behaviors.select("bid", "kind", "a", F.coalesce("b", F.lit(-1)).alias("b"), "t").toArrow().to_pandas().sort_values("bid")
    place = named.groupby(["kind", "a", "b"], sort=False).ngroup().to_numpy()
    first = np.unique(place, return_index=True)[1]
    by_time = {t: np.flatnonzero(named.t.to_numpy() == t) for t in range(cfg.T)}
    places = (named.kind.to_numpy()[first], named.a.to_numpy()[first], named.b.to_numpy()[first])
    shared = spark.sparkContext.broadcast((rwr._blocks(ub, cfg.norm), place, by_time, places))
    roads = {u: ship(segments, u) for u in {v.u_turn for v in variants.values()}}
    weights = {name: [(k, 1.0 if not k else fits[name].weight(k)) for k in range(-v.lags, v.lags + 1)] for name, v in variants.items()}

    def solve(parts):
        walk, place, by_time, (kind, a, b) = shared.value

        def routes(users: list[tuple], asked: dict) -> pd.DataFrame:
            """users: (user, uid), the uid not a number for a user without history; asked: user: t: (o, d): qids."""
            known = [int(uid) for _, uid in users if uid == uid]
            x = walk.run(known, cfg.c, cfg.eps, cfg.max_iter)[0] if known else None
            columns, rows = iter(range(len(known))), []
            for user, uid in users:
                counts = None
                if uid == uid:
                    uid, scores = int(uid), x[:, next(columns)]
                    own = slice(walk.own[uid], walk.own[uid + 1])
                    seen, f = walk.bid[own], walk.f[own]
                    scale = {"row_total": lambda: f.sum(), "calibrated": lambda: f.sum() / scores[seen].sum(), "raw": lambda: 1.0}[cfg.scale]()  # noqa: B023
                    counts = scores * scale
                    if cfg.fill == "missing":
                        counts[seen] = f
                for name, v in variants.items():
                    for t, wanted in asked[user].items():
                        sums = np.zeros(len(kind))
                        for k, w in weights[name] if counts is not None else ():
                            at = (t + k) % v.T if v.circular else t + k
                            i = by_time.get(at, ())
                            sums[place[i]] += w * counts[i]  # a place has one behaviour an interval
                        i = np.flatnonzero(sums)
                        prefer = Preferences(roads[v.u_turn].value, v.alpha, kind[i].tolist(), a[i].tolist(), b[i].tolist(), sums[i].tolist())
                        rows += [(name, *r) for r in answers(roads[v.u_turn].value, prefer, wanted, v.top_routes)]
            return pd.DataFrame(rows, columns=["method", *COLUMNS])

        users, asked = [], {}
        for pdf in parts:
            for (user, t), wanted in grouped(pdf).items():
                if user not in asked:
                    if len(users) == batch:
                        yield routes(users, asked)
                        users, asked = [], {}
                    users.append((user, pdf.uid[pdf.user == user].iloc[0]))
                mine = asked.setdefault(user, {}).setdefault(t, {})
                for od, qids in wanted.items():
                    mine.setdefault(od, []).extend(qids)
        if users:
            yield routes(users, asked)

    tasks = max(spark.sparkContext.defaultParallelism, 1)
    dealt = queries.select("qid", "user", "t", "o", "d").join(matrix.users, "user", "left").repartition(4 * tasks, "user").sortWithinPartitions("user", "t", "o")
    return dealt.mapInPandas(solve, f"method string, {ANSWER}")


def recommend(routes: DataFrame, segments: DataFrame, queries: DataFrame, cfg: RouteConfig = RouteConfig(), method: str = "preference", fhat: DataFrame | None = None) -> DataFrame:
    """Answers (qid, cost, prob, n_seg, length_m, path) to queries (qid, user, o, d, t), learned from routes (trip, user, t, pos, seg).

    o = d gives an empty path; no way gives null; a user without history gets the uniform background. fhat: estimates made before.
    """
    if method == "shortest_distance":
        paths = shortest_distance(segments, queries.select("o", "d"))
        return queries.select("qid", F.col("o").cast("int"), F.col("d").cast("int")).join(paths, ["o", "d"], "left").select("qid", F.col("length_m").alias("cost"), F.lit(None).cast("double").alias("prob"), "n_seg", "length_m", "path")
    freq = materialise(behavior.frequencies(routes))
    return recommend_all(freq, segments, queries, {"": cfg}, {"": fhat} if fhat is not None else None).drop("method")


def recommend_all(freq: DataFrame, segments: DataFrame, queries: DataFrame, cfgs: dict[str, RouteConfig], fhats: dict[str, DataFrame] | None = None) -> DataFrame:
    """method and answers of several settings from the same counts. Settings share what they have in common: one walk for all
    values of alpha, lags and routes; one table of estimates for those of the same estimator; one fit of the decay."""
    fits, out = {}, []
    made: dict[tuple, temporal.DecayFit] = {}
    for name, v in cfgs.items():
        key = (v.decay, v.T, v.circular, v.hist_pairs, v.fit_bins)
        if v.lags and key not in made:
            made[key] = fitted(freq, v)
        fits[name] = made[key] if v.lags else None
    families: dict[RouteConfig, dict[str, RouteConfig]] = {}
    for name, v in cfgs.items():
        families.setdefault(replace(v, alpha=1.0, lags=0, fit_bins=0, hist_pairs="", decay=None, u_turn=True, top_routes=1), {})[name] = v
    for variants in families.values():
        widest = max(variants.values(), key=lambda v: v.lags)
        answered = None
        if not fhats and widest.estimator == "rwr_bipartite" and widest.form in ("auto", "kernel"):
            answered = walked_routes(freq, segments, queries, variants, fits)
        elif not fhats and widest.estimator in ("item_cf", "mf") and serves(variants):
            matrix = behavior.user_behavior_matrix(freq)
            ub = materialise(matrix.ub)
            if widest.estimator == "item_cf" and widest.max_pairs is not None:
                cf.within(ub, widest.max_pairs)
            answered = interval_routes(matrix, ub, segments, queries, variants, fits)
        if answered is not None:
            out.append(answered)
            continue
        fhat = None if fhats else materialise(estimated(freq, widest, queries.select("user", "t").distinct()))
        for name, v in variants.items():
            weighted = temporal.apply_time_weights(fhats[name] if fhats else fhat, time_weights(freq, v, fits[name]), v.T, queries.select("user", "t"), v.circular)
            got = dijkstra_batch(weighted, segments, queries, v.alpha, v.top_routes, v.u_turn)
            out.append(got.select(F.lit(name).alias("method"), *COLUMNS))
    whole = out[0]
    for more in out[1:]:
        whole = whole.unionByName(more)
    return whole


def steps(answers: DataFrame) -> DataFrame:
    """qid, pos, seg."""
    return answers.select("qid", F.posexplode("path").alias("pos", "seg"))


def methods(cfg: RouteConfig) -> dict[str, RouteConfig | None]:
    """The compared methods by name; None is the shortest distance."""
    off = replace(cfg, lags=0)
    return {"SD": None, "MF-ROUTE": replace(off, estimator="mf"), "IBF-noTD": replace(off, estimator="item_cf"), "PREF-noTD": off, "PREF": cfg}
