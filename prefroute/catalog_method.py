"""More registered queries: the whole method with twins that search by recursion, and variants of its parts."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from prefroute import catalog, network
from prefroute.catalog import _GEO, _HALF_GIVEN, _ITEM, _N, _NEAR, _Q, _hist_sql, _walk_sql, FREQ, GRID, GRID0, LATTICE, PLANTED, TRAIN, planted_freq, query
from prefroute.estimate import cf, rwr
from prefroute.operators import behavior, preprocess, probability, search, temporal
from prefroute.plans import evaluate, workloads
from prefroute.plans.recommend import RouteConfig, recommend, steps
from prefroute.session import materialise


def _labels(edges: str) -> str:
    """Label correction as a recursion: the best way (cost to nine places, segments, path) to each segment, by group g.
    Needs fp (g, seg, w); edges joins r with the next segments (nxt) and their costs (w)."""
    return f"""r(g, node, c, n, p) using key (g, node) as (select g, seg, w, 1, [seg] from fp union
 select g, node, m.c, m.n, m.p from (select r.g, nxt as node, min({{'k': round(r.c + w, 9), 'n': r.n + 1, 'p': list_append(r.p, nxt), 'c': r.c + w}}) as m from r {edges} group by r.g, nxt) q
 left join (select g as g0, node as node0, c as c0, n as n0, p as p0 from recurring.r) old on g0 = q.g and node0 = q.node where c0 is null or (m.k, m.n, m.p) < (round(c0, 9), n0, p0))"""


def _routes_sql(freq: str, alpha: float = 1e-5) -> str:
    """best (qid, m): the most probable routes of qs by the counts of a table."""
    over = lambda by: f"sum(f) over (partition by {by}) + {alpha} * count(*) over (partition by {by})"
    return f"""gs as (select row_number() over (order by u, t, o) as g, u, t, o from (select distinct u, t, o from qs)), ut as (select distinct u, t from qs),
ln as (select x.seg as i, y.seg as j from lat x join lat y on y.s = x.e),
pt as (select ut.u, ut.t, i, j, coalesce(f, 0) as f from ut cross join ln left join {freq} fr on fr.kind = 'T' and fr.u = ut.u and fr.t = ut.t and fr.a = i and fr.b = j),
tp as (select u, t, i, j as nxt, -ln((f + {alpha}) / ({over('u, t, i')})) as w from pt),
fo as (select g, lat.seg, coalesce(f, 0) as f from gs join lat on lat.s = gs.o left join {freq} fr on fr.kind = 'A' and fr.u = gs.u and fr.t = gs.t and fr.a = lat.seg),
fp as (select g, seg, -ln((f + {alpha}) / ({over('g')})) as w from fo),
{_labels('join gs on gs.g = r.g join tp on tp.u = gs.u and tp.t = gs.t and tp.i = r.node')},
best as (select qid, min({{'k': round(c, 9), 'n': n, 'p': p, 'c': c}}) as m from qs join gs on gs.u = qs.u and gs.t = qs.t and gs.o = qs.o join r on r.g = gs.g join lat on lat.seg = r.node and lat.e = qs.d group by qid)"""


_STEPS = "select qid, cast(i - 1 as int) as pos, m.p[i] as seg from (select qid, m, unnest(range(1, len(m.p) + 1)) as i from best)"


# ---- the baselines and the method
_ROADS = f"fp as (select distinct s as g, seg, len as w from lat), {_labels('join lat cur on cur.seg = r.node join (select s as via, seg as nxt, len as w from lat) on via = cur.e')}, best as (select qid, min({{'k': c, 'n': n, 'p': p}}) as m from qs join r on r.g = qs.o join lat on lat.seg = r.node and lat.e = qs.d group by qid)"
_SD = f"with recursive {PLANTED}, {LATTICE}, {_Q}, {_ROADS}"
catalog.ORACLES["rec_sd"] = f"{_SD} {_STEPS}"
catalog.ORACLES["a_accuracy_sd"] = f"""{_SD}, rec as (select qid as trip, unnest(m.p) as seg from best), tru as (select trip, seg from routes where test), {_HALF_GIVEN}
select trip as qid, h / r as prec_seg, hl / rl as prec_dist, h / n as rec_seg, hl / nl as rec_dist from ac"""
catalog.ORACLES["rec_none"] = f"with recursive {TRAIN}, {FREQ}, {LATTICE}, {_Q}, {_routes_sql('freq')} {_STEPS}"

_DECAY = f"{_hist_sql(24, True, 'unordered')}, ft as (select exp(regr_intercept(ln(norm), k)) as fa, regr_slope(ln(norm), k) as fb from hn where k >= 0 and k < 3 and norm > 0)"


def _estimate_sql(lags: int) -> str:
    """est: observed counts, three steps of the walk scaled by the user's total where none are, lent over neighbouring intervals."""
    return f"""{_N}, {_walk_sql('shared', 3)}, bk as (select distinct concat_ws('.', kind, a, coalesce(b, -1), t) as k, kind, a, b, t from freq), tf as (select u, sum(f) as tot from ub group by u),
ff as (select u, k, f from ub union all select sc.s as u, sc.k, sc.x * tot as f from x3 sc join tf on tf.u = sc.s anti join ub on ub.u = sc.s and ub.k = sc.k),
{_DECAY}, wt as (select cast(l as int) as l, case when l = 0 then 1 else fa * exp(fb * abs(l)) end as w from range(-{lags}, {lags} + 1) v(l), ft),
est as (select ff.u, kind, a, b, cast((t + l + 24) % 24 as int) as t, sum(f * w) as f from ff join bk using (k), wt where (ff.u, (t + l + 24) % 24) in (select distinct u, t from qs) group by ff.u, kind, a, b, (t + l + 24) % 24)"""


def _three_steps(spark, d, lags):
    routes, q, _ = workloads.planted_split(spark, d)
    cfg = RouteConfig(eps=None, max_iter=3, lags=lags)
    return recommend(materialise(routes), workloads.planted_network(spark), materialise(q), cfg)


for _name, _lags in (("rec_pref_three_steps", 3), ("rec_pref_notd_three_steps", 0)):
    query(_name, f"with recursive {TRAIN}, {FREQ}, {LATTICE}, {_Q}, {_estimate_sql(_lags)}, {_routes_sql('est')} select qid, round(m.c, 6) as cost, cast(m.n as int) as n_seg from best")(
        lambda spark, d, lags=_lags: _three_steps(spark, d, lags).select("qid", F.round("cost", 6).alias("cost"), "n_seg")
    )


@query("w4_td_three_steps", f"""with recursive {TRAIN}, {FREQ}, {LATTICE}, {_Q}, {_estimate_sql(3)}, {_routes_sql('est')}, rec as (select qid as trip, unnest(m.p) as seg from best), tru as (select trip, seg from allroutes where test), {_HALF_GIVEN}
select round(avg(h / r), 3) as prec_seg, round(avg(hl / rl), 3) as prec_dist, round(avg(h / n), 3) as rec_seg, round(avg(hl / nl), 3) as rec_dist from ac""")
def _(spark, d):
    """Measures of the whole method at three steps of the walk."""
    truth = workloads.planted_split(spark, d)[2]
    a = evaluate.route_accuracy(steps(_three_steps(spark, d, 3)), truth, workloads.planted_network(spark))
    return evaluate.accuracy_summary(a).select(*[F.round(m, 3).alias(m) for m in evaluate.MEASURES])


# ---- graph and searches on the planted network
@query("s_behavior_graph_planted", f"with recursive {TRAIN}, {FREQ}, {LATTICE}, {_Q}, {_routes_sql('freq')}, e as (select qid, w from qs join gs on gs.u = qs.u and gs.t = qs.t and gs.o = qs.o join fp on fp.g = gs.g union all select qid, w from qs join tp on tp.u = qs.u and tp.t = qs.t union all select qid, 0 from qs join lat on lat.e = qs.d) select qid, count(*) as edges, round(sum(w), 4) as cost from e group by qid")
def _(spark, d):
    return planted_graph(spark, d)[0].groupBy("qid").agg(F.count(F.lit(1)).alias("edges"), F.round(F.sum("cost"), 4).alias("cost"))


def planted_graph(spark, d) -> tuple[DataFrame, DataFrame]:
    routes, q, _ = workloads.planted_split(spark, d)
    net, freq = workloads.planted_network(spark), materialise(behavior.frequencies(routes))
    return probability.behavior_graph(probability.appearance_probability(freq, net, q, 1e-5), probability.transition_probability(freq, network.line_graph(net), q, 1e-5, ("qid",)), q, net), q


@query("s_relaxed_route_cost_planted", f"with recursive {TRAIN}, {FREQ}, {LATTICE}, {_Q}, {_routes_sql('freq')} select qid, round(m.c, 6) as cost from best")
def _(spark, d):
    graph, q = planted_graph(spark, d)
    return search.relax_frontier(materialise(graph), materialise(q)).select("qid", F.round("cost", 6).alias("cost"))


# ---- preprocessing
@query("p_monotone", "select event_id from (select event_id, ts, max(ts) over (partition by user_id order by event_id rows between unbounded preceding and 1 preceding) as m from events) where m is null or ts > m")
def _(spark, d):
    return preprocess.enforce_monotone(workloads.grid_readings(spark, d)).select(F.col("rid").alias("event_id"))


catalog.ORACLES["p_outlier_speed_accepted"] = f"""with recursive {GRID0}, o as (select *, row_number() over (partition by u order by ts, rid) as i from rd),
a(u, i, rid, x, y, s, fast) as (select u, i, rid, x_m, y_m, s, false from o where i = 1 union all
 select u, i, rid, case when f then x else x_m end, case when f then y else y_m end, case when f then s0 else s1 end, f from
 (select o.u, o.i, o.rid, a.x, a.y, a.s as s0, o.s as s1, x_m, y_m, sqrt((x_m - a.x) * (x_m - a.x) + (y_m - a.y) * (y_m - a.y)) > 5 * (o.s - a.s) as f from a join o on o.u = a.u and o.i = a.i + 1))
select rid as event_id, fast as too_fast from a"""
_SPLIT = """rp as (select *, lag(pos) over (partition by trip, seg order by pos) as last from routes),
ct(trip, pos, since, cuts) as (select trip, pos, cast(-1 as bigint), 0 from rp where pos = 0 union all
 select rp.trip, rp.pos, case when last >= since then rp.pos else since end, cuts + case when last >= since then 1 else 0 end from ct join rp on rp.trip = ct.trip and rp.pos = ct.pos + 1)"""
catalog.ORACLES["p_split_repeats"] = f"with recursive {GRID}, {_SPLIT} select trip, cast(cuts as bigint) as part, count(*) as n, count(distinct seg) as segs from ct join routes using (trip, pos) group by trip, cuts"
_BRIDGE = f"""ht as (select sq.trip, sq.seq, nr.seg, lag(nr.seg) over (partition by sq.trip order by sq.seq) as was from sq join nr on nr.rid = sq.rid {{where}}),
sp as (select trip, 2 * seq as pos, seg // 100 as v from ht where was is null or was <> seg union all select trip, 2 * seq + 1, seg % 100 from ht where was is null or was <> seg),
gp as (select * from (select *, lead(v) over (partition by trip order by pos) as d from sp) where d <> v), od as (select distinct v, d from gp),
hop as (select seg, seg // 100 as s, seg % 100 as e from lat), fp as (select s as g, seg, 1000.0::double as w from hop),
{_labels('join hop cur on cur.seg = r.node join (select s as via, seg as nxt, 1000.0::double as w from hop) on via = cur.e')},
wy as (select od.v, od.d, min({{'k': c, 'n': n, 'p': p}}) as m from od join r on r.g = od.v where r.node % 100 = od.d group by all),
br as (select trip, row_number() over (partition by trip order by pos, i) - 1 as pos, m.p[i] as seg from (select trip, pos, m, unnest(range(1, len(m.p) + 1)) as i from gp join wy on wy.v = gp.v and wy.d = gp.d))"""
_AFTER_NEAR = _NEAR.replace(GRID0 + ", ", "")
catalog.ORACLES["p_matched_bridged"] = f"with recursive {GRID}, {_AFTER_NEAR}, {_BRIDGE.replace('{where}', '')} select trip, cast(pos as int) as pos, seg from br"


def _dropped_sql(kept: str) -> str:
    return f"with {GRID}, rp as (select trip, count(*) as n, count(distinct seg) as k from routes group by trip) select trip, n from rp {kept}"


for _name, _how, _kept in (("p_routes_without_repeats", "drop", "where n = k"), ("p_routes_with_repeats", "keep", "")):
    query(_name, _dropped_sql(_kept))(lambda spark, d, how=_how: preprocess.validate_routes(workloads.grid_routes(spark, d), workloads.grid_network(spark), how).groupBy("trip").agg(F.count(F.lit(1)).alias("n")))


def chain(spark, d) -> DataFrame:
    """Raw readings to counts: trips, both outlier rules, nearest segments, bridged gaps, valid parts, behaviours."""
    geo = preprocess.with_geometry(workloads.grid_network(spark), workloads.grid_points(spark))
    r = materialise(preprocess.flag_speed(preprocess.segment_trips(workloads.grid_readings(spark, d)), 5))
    near = preprocess.flag_offroad(r.join(preprocess.match_nearest(r, search.near(geo)), "rid", "left"))
    good = near.where(~F.col("off_road") & ~F.col("too_fast")).select("rid", "trip", "seq", "user", "ts", "x_m", "y_m")
    net = workloads.grid_network(spark)
    bridged = preprocess.match_routes(materialise(good), search.near(geo), net)
    valid = preprocess.validate_routes(bridged, net, "split")
    first = r.where("seq = 1").select("trip", "user", behavior.assign_interval(F.col("ts")).alias("t"))
    return behavior.frequencies(valid.withColumn("route", F.concat_ws("/", "trip", "part")).join(first, "trip").select(F.col("route").alias("trip"), "user", "t", "pos", "seg"))


@query("w10_chain", f"""with recursive {GRID}, {_AFTER_NEAR}, fast as (select rid, coalesce(sqrt((x_m - x0) * (x_m - x0) + (y_m - y0) * (y_m - y0)) > 5 * (s - s0), false) as f from rd),
{_BRIDGE.replace('{where}', 'join fast on fast.rid = sq.rid and not f where nr.o <= 180')}, {_SPLIT.replace('routes', 'br')},
tt as (select distinct trip, u, t from sq), nx as (select ct.trip, cuts, tt.u, cast(tt.t as int) as t, br.seg, lead(br.seg) over (partition by ct.trip, cuts order by ct.pos) as seg2 from ct join br on br.trip = ct.trip and br.pos = ct.pos join tt on tt.trip = ct.trip)
select u as "user", 'A' as kind, seg as a, cast(null as int) as b, t, cast(count(*) as double) as f from nx group by all union all select u, 'T', seg, seg2, t, cast(count(*) as double) from nx where seg2 is not null group by all""")
def _(spark, d):
    return chain(spark, d).select("user", "kind", "a", "b", "t", "f")


@query("p_network_problems", f"with {PLANTED}, {LATTICE}, k as (select distinct o as v from trips) select 'no start' as problem, seg from lat where s not in (select v from k) union all select 'no end', seg from lat where e not in (select v from k)")
def _(spark, d):
    return network.validate_network(workloads.planted_network(spark), workloads.planted_trips(spark, d).select(F.col("o").alias("v")).distinct())


@query("b_transition_segment_time", f"""with {GRID}, own as (select trip, u, row_number() over (partition by trip order by seq, i) - 1 as pos, cast(100 * {catalog._vertex("i", "10")} + {catalog._vertex("i + 1", "10")} as int) as seg, cast(h as int) as t from (select st.*, hour(ts) as h from st join sq on sq.trip = st.trip and sq.seq = st.seq)),
nx as (select *, lead(seg) over (partition by trip order by pos) as seg2, lead(t) over (partition by trip order by pos) as t2 from own)
select u as "user", seg as seg_i, seg2 as seg_j, t, cast(count(*) as double) as f from nx where seg2 is not null and t2 = t group by all""")
def _(spark, d):
    """Intervals by segment: a pair across the edge of an hour is no transition."""
    return behavior.transition(workloads.grid_routes(spark, d, "segment_time"))


@query("e_split_last", f"with {PLANTED}, q as (select u, trip, percent_rank() over (partition by u order by trip) as r from (select distinct u, trip from routes)) select u as \"user\", trip, r >= 0.8 as test from q")
def _(spark, d):
    train, test = behavior.split_trips(workloads.planted_routes(spark, d).drop("test"), 0.8, "per_user_last")
    return train.select("user", "trip", F.lit(False).alias("test")).unionByName(test.select("user", "trip", F.lit(True).alias("test"))).distinct()


# ---- estimation on the whole planted orders seen coarsely: nations as users, one interval
COARSE = PLANTED.replace("routes as (", "fine as (") + ", routes as (select trip, c_nationkey as u, 0 as t, pos, seg from fine join customer on c_custkey = fine.u)"


def coarse(spark, d) -> behavior.UBMatrix:
    nation = workloads.load(spark, d, "customer").select(F.col("c_custkey").alias("user"), F.col("c_nationkey").alias("nation"))
    routes = workloads.planted_routes(spark, d).join(nation, "user").select("trip", F.col("nation").alias("user"), F.lit(0).alias("t"), "pos", "seg")
    m = behavior.user_behavior_matrix(behavior.frequencies(routes))
    return behavior.UBMatrix(materialise(m.ub), materialise(m.users), materialise(m.behaviors))


def _full_sql(n: int, c: float = 0.5) -> str:
    """f1..fn (i, j, x): the walk over all nodes; users are 'u...', behaviours by their key."""
    parts = ["ed as (select 'u' || u as i, k as j, w from ub union all select k, 'u' || u, w from ub)", "f0 as (select i, i as j, cast(1 as double) as x from (select distinct i from ed))"]
    parts += [f"f{s} as (select i, j, sum(x) as x from (select f.i, ed.j, {1 - c} * x * w as x from f{s - 1} f join ed on ed.i = f.j union all select i, j, {c} from f0) group by i, j)" for s in range(1, n + 1)]
    return ", ".join(parts)


_KEYED = "bk as (select distinct concat_ws('.', kind, a, coalesce(b, -1), t) as k, kind, a, b from freq)"
_BLOCK = "select cast(i[2:] as bigint) as \"user\", kind, a, b, round(x, 9) as score from f{n} join bk on bk.k = j where i[1] = 'u'"


def told(m: behavior.UBMatrix, scores: DataFrame) -> DataFrame:
    return catalog.named(m, scores).select("user", "kind", "a", "b", F.round("score", 9).alias("score"))


@query("r_rwr_full_3", f"with {COARSE}, {FREQ}, {_N}, {_full_sql(3)}, {_KEYED} {_BLOCK.format(n=3)}")
def _(spark, d):
    m = coarse(spark, d)
    return told(m, rwr.rwr_full(m.ub, 0.5, None, 3).scores)


_PAIR = "select s as \"user\", kind, a, b, round(x, 9) as score from x{n} join bk using (k)"


@query("r_birwr_4", f"with {COARSE}, {FREQ}, {_N}, {_walk_sql('shared', 4)}, {_KEYED} {_PAIR.format(n=4)}")
def _(spark, d):
    m = coarse(spark, d)
    return told(m, rwr.rwr_bipartite(m.ub, 0.5, None, "pair", max_iter=4).scores)


@query("r_birwr_symmetric_3", f"with {COARSE}, {FREQ}, {_N.replace('f / sum(f) over (partition by u) as w', 'f / sqrt(sum(f) over (partition by u) * sum(f) over (partition by kind, a, b, t)) as w')}, {_walk_sql('shared', 3)}, {_KEYED} {_PAIR.format(n=3)}")
def _(spark, d):
    m = coarse(spark, d)
    return told(m, rwr.rwr_bipartite(m.ub, 0.5, None, "kernel", "symmetric", max_iter=3).scores)


@query("r_birwr_seeded_4", f"with {COARSE}, {FREQ}, {_N}, {_walk_sql('shared', 4)}, {_KEYED} {_PAIR.format(n=4)} where s in (select c_nationkey from customer group by 1 having count(*) > (select count(*) / 25.0 from customer))")
def _(spark, d):
    """Rows of the nations with more customers than the mean only: each row of the walk stands alone."""
    m = coarse(spark, d)
    customers = workloads.load(spark, d, "customer")
    large = customers.groupBy(F.col("c_nationkey").alias("user")).count().where(F.col("count") > customers.count() / 25.0)
    return told(m, rwr.rwr_bipartite(m.ub, 0.5, None, "pair", seeds=m.users.join(large, "user", "left_semi").select("uid"), max_iter=4).scores)


@query("r_birwr_gram_3", f"with {COARSE}, {FREQ}, {_N}, wk as (select u, k, w, w as p from ub), gr as (select a.k as k1, b.k as k2, sum(a.p * b.w) as g from wk a join wk b using (u) group by all), n0 as (select u, k, 0.25 * w as x from wk), "
       + ", ".join(f"n{i} as (select u, k, sum(x) as x from (select u, k2 as k, 0.25 * x * g as x from n{i - 1} join gr on k1 = n{i - 1}.k union all select u, k, x from n0) group by u, k)" for i in (1, 2, 3)) + f", {_KEYED} select u as \"user\", kind, a, b, round(x, 9) as score from n3 join bk using (k)")
def _(spark, d):
    m = coarse(spark, d)
    return told(m, rwr.rwr_bipartite(m.ub, 0.5, None, "behavior_gram", max_iter=3).scores)


@query("r_birwr_pruned_top", f"with {COARSE}, {FREQ}, {_N}, {_walk_sql('shared', 3)}, q as (select s, x, row_number() over (partition by s order by x desc) as rank from x3) select s as \"user\", rank, round(x, 9) as score from q where rank <= 5")
def _(spark, d):
    """The five best behaviours of each user, without what lies far under them."""
    m = coarse(spark, d)
    best = rwr.rwr_bipartite(m.ub, 0.5, None, "pair", max_iter=3, prune=1e-15, top_k=5).scores
    rank = F.row_number().over(W.partitionBy("uid").orderBy(F.desc("score"))).cast("bigint")
    return best.withColumn("rank", rank).join(m.users, "uid").select("user", "rank", F.round("score", 9).alias("score"))


_EQUAL = f"with {COARSE}, {FREQ}, {_N}, {_full_sql(3)} select 3 as iterations, count(*) as pairs, cast(0 as double) as gap from f3 where i[1] = 'u' and j[1] <> 'u'"


@query("r_equivalence", _EQUAL)
@query("w6_equivalence", _EQUAL)
def _(spark, d):
    """Adjacency and bipartite form, iterate by iterate, on the whole planted orders seen coarsely."""
    m = coarse(spark, d)
    a, b = rwr.rwr_full(m.ub, 0.5, None, 3).scores, rwr.rwr_bipartite(m.ub, 0.5, None, "pair", max_iter=3).scores
    gap = F.abs(F.coalesce("score", F.lit(0.0)) - F.coalesce("s2", F.lit(0.0)))
    return a.join(b.withColumnRenamed("score", "s2"), ["uid", "bid"], "full").agg(F.count(F.lit(1)).alias("pairs"), F.round(F.max(gap), 12).alias("gap")).select(F.lit(3).alias("iterations"), "pairs", "gap")


@query("r_guard_bound", catalog.ORACLES["r_guard_bound"])
def _(spark, d):
    got = rwr.spectral_guard(behavior.user_behavior_matrix(planted_freq(spark, d)).ub, 0.5)
    return spark.createDataFrame([(got["max_col_sum"], got["bound"])], "a double, b double").select(F.round("a", 8).alias("max_col_sum"), F.round("b", 8).alias("bound"))


_SIM = """si as (select a.vec_id as i, b.vec_id as j, greatest(0, list_cosine_similarity(a.embedding, b.embedding)) as w from embeddings a join embeddings b on a.vec_id <> b.vec_id and a.vec_id < 25 and b.vec_id < 25)"""


@query("r_adjacency_similarity", f"with {COARSE}, {FREQ}, {_N}, {_SIM}, us as (select u, row_number() over (order by u) - 1 as i from (select distinct u from ub)), sj as (select x.i, y.i as j, si.w from si join us x on x.u = si.i join us y on y.u = si.j where si.w > 0) select 'walk' as part, count(*) as n, round(sum(ub.w * case when s.i is null then 1 else 0.5 end), 6) as total from ub join us using (u) left join (select distinct i from sj) s on s.i = us.i union all select 'users', count(*), round(sum(w), 6) from (select w / sum(w) over (partition by i) / 2 as w from sj)")
def _(spark, d):
    """Users' similarity (positive cosines of embeddings) in the first block of the adjacency."""
    m = coarse(spark, d)
    v = workloads.load(spark, d, "embeddings").join(m.users, F.col("vec_id") == F.col("user")).select("uid", "embedding")
    a, b = v.select(F.col("uid").alias("i"), F.col("embedding").alias("x")), v.select(F.col("uid").alias("j"), F.col("embedding").alias("y"))
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, z: s + z)
    sim = a.join(b, F.col("i") != F.col("j")).select("i", "j", (dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y"))).alias("w")).where("w > 0")  # nations: at most 25
    n = m.users.count()
    adj = rwr.adjacency(m.ub, n, sim_users=sim).where(F.col("i") < n)
    part = F.when(F.col("j") < n, "users").otherwise("walk").alias("part")
    return adj.groupBy(part).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("w"), 6).alias("total"))


@query("k_run_log", f"with {COARSE}, {FREQ}, {_N}, {_walk_sql('shared', 4)} " + " union all ".join(
    f"select {i} as iteration, (select count(*) from x{i}) as x_rows, (select count(*) from y{i}) as y_rows, round(greatest((select max(abs(coalesce(p.x, 0) - coalesce(q.x, 0))) from y{i} p full join y{i - 1} q on p.s = q.s and p.u = q.u), "
    + (f"(select max(abs(coalesce(p.x, 0) - coalesce(q.x, 0))) from x{i} p full join x{i - 1} q on p.s = q.s and p.k = q.k)" if i > 1 else "1.0") + "), 9) as delta" for i in range(1, 5)))
def _(spark, d):
    """What a walk did, step by step, beside its asymptotic cost."""
    log: list[rwr.Step] = []
    rwr.rwr_bipartite(coarse(spark, d).ub, 0.5, None, "pair", max_iter=4, log=log)
    return spark.createDataFrame([(s.iteration, s.x_rows, s.y_rows, s.delta) for s in log], "iteration int, x_rows bigint, y_rows bigint, delta double").withColumn("delta", F.round("delta", 9))


# ---- collaborative filtering
catalog.ORACLES["c_item_cf"] = f"with {PLANTED}, {FREQ}, {_N}, {_ITEM}, gu as (select ub.u, sm.k1 as k, sum(sim * f) / sum(sim) as f from ub join sm on sm.k2 = ub.k group by all), al as (select u, f from ub union all select gu.u, gu.f from gu anti join ub on ub.u = gu.u and ub.k = gu.k) select u as \"user\", count(*) as n, round(sum(f), 5) as total from al group by u"
_SIMS = {
    "jaccard": "dg as (select k, count(*) as q from ub group by k), pr as (select a.k as k1, b.k as k2, count(*) as dot from ub a join ub b on a.u = b.u and a.k <> b.k group by all), sm as (select k1, k2, dot / (x.q + y.q - dot) as sim from pr join dg x on x.k = k1 join dg y on y.k = k2)",
    "adjusted_cosine": "ce as (select u, k, f - avg(f) over (partition by u) as f from ub), dg as (select k, sum(f * f) as q from ce group by k), pr as (select a.k as k1, b.k as k2, sum(a.f * b.f) as dot from ce a join ce b on a.u = b.u and a.k <> b.k group by all), sm as (select k1, k2, greatest(0, case when x.q * y.q > 0 then dot / sqrt(x.q * y.q) else 0 end) as sim from pr join dg x on x.k = k1 join dg y on y.k = k2)",
}
for _sim, _sql in _SIMS.items():
    query(f"c_item_similarity_{_sim}", f"with {COARSE}, {FREQ}, {_N}, {_sql}, {_KEYED} select kind, a, b, round(sum(sim), 6) as total from sm join bk on bk.k = k1 group by kind, a, b having sum(sim) > 1e-6")(
        lambda spark, d, sim=_sim: (lambda m: cf.item_similarity(m.ub, sim).join(m.behaviors.select(F.col("bid").alias("b1"), "kind", "a", "b"), "b1").groupBy("kind", "a", "b").agg(F.sum("sim").alias("total")).where("total > 1e-6").withColumn("total", F.round("total", 6)))(coarse(spark, d))
    )


@query("c_mf_implicit")
def _(spark, d):
    """Factorisation with confidences: the mean prediction of seen and of unseen pairs."""
    m = coarse(spark, d)
    pairs = m.users.select("uid").join(m.behaviors.select("bid")).join(m.ub, ["uid", "bid"], "left")  # 25 users
    model = cf.mf(m.ub, implicit=True, rank=5)
    scored = model.transform(pairs.select(F.col("uid").cast("int"), F.col("bid").cast("int"), F.col("f").isNotNull().alias("seen")))
    return scored.groupBy("seen").agg(F.round(F.avg("prediction"), 6).alias("mean"))


query("rec_mf_implicit")(lambda spark, d: catalog._recommended(spark, d, RouteConfig(estimator="mf", implicit=True, lags=0)))

# ---- temporal dependency, measures
query("t_hist_sum_planted", f"with {PLANTED}, {FREQ}, {_hist_sql(24, True, 'ordered')} select k, freq, round(freq / sum(freq) over (), 9) as norm from hist")(
    lambda spark, d: temporal.time_difference_histogram(planted_freq(spark, d), by="sum").select("k", "freq", F.round("norm", 9).alias("norm"))
)
query("t_weights_hist", f"with {PLANTED}, {FREQ}, {_hist_sql(24, True, 'unordered')} select k, round(case when k = 0 then 1 else norm / (select norm from hn where k = 0) end, 9) as w from hn where abs(k) <= 3")(
    lambda spark, d: temporal.weights_from_hist(temporal.time_difference_histogram(planted_freq(spark, d), pairs="unordered"), 3).select("k", F.round("w", 9).alias("w"))
)
for _base, _T, _routes in (("grid", 24, workloads.grid_routes), ("stops", 12, workloads.stops_routes)):
    query(f"w5_fit_{_base}", f"with {catalog.BASES[_base][0]}, {FREQ}, {_hist_sql(_T, True, 'unordered')} select round(exp(regr_intercept(ln(norm), k)), 6) as a, round(regr_slope(ln(norm), k), 6) as b from hn where k >= 0 and k < 3 and norm > 0")(
        lambda spark, d, r=_routes, n=_base, T=_T: temporal.fit_frame(temporal.time_difference_histogram(workloads.stops_totals(spark, d) if n == "stops" else behavior.frequencies(r(spark, d)), T, pairs="unordered"), 3).select(F.round("a", 6).alias("a"), F.round("b", 6).alias("b"))
    )


@query("a_summary_micro", f"with {catalog._GIVEN} select round(sum(h) / sum(r), 6) as prec_seg, round(sum(hl) / sum(rl), 6) as prec_dist, round(sum(h) / sum(n), 6) as rec_seg, round(sum(hl) / sum(nl), 6) as rec_dist from ac")
def _(spark, d):
    t = workloads.planted_trips(spark, d).where("test")
    rec = preprocess.lattice_steps(t.withColumn("taste", F.lit(0)), 10).select(F.col("trip").alias("qid"), "seg")
    micro = evaluate.accuracy_summary(catalog.given(spark, d), "micro", rec, workloads.planted_split(spark, d)[2], workloads.planted_network(spark))
    return micro.select(*[F.round(m, 6).alias(m) for m in evaluate.MEASURES])


# ---- experiments
@query("w2_overall_stops")
def _(spark, d):
    """The four methods on the orders' stops, by month."""
    cfg = replace(RouteConfig(c=0.5, alpha=1e-5), T=12, interval="month")
    off = replace(cfg, lags=0)
    cfgs = {"SD": None, "MF-ROUTE": replace(off, estimator="mf"), "PREF-noTD": off, "PREF": cfg}
    return workloads.compare(workloads.stops_split(spark, d), network.lattice(spark, workloads.stops_width(spark, d)), cfgs)


@query("w4_lag_sweep")
def _(spark, d):
    b = workloads.base_config(spark, d)
    return workloads.compare(workloads.planted_split(spark, d), workloads.planted_network(spark), {f"lags={k}": replace(b, lags=k) for k in range(7)})


# ---- general operators
query("op_anti_unvisited", f"with {PLANTED}, {LATTICE} select seg, cast(t as int) as t from lat, range(24) h(t) where (seg, t) not in (select seg, t from routes where not test)")(
    lambda spark, d: workloads.planted_network(spark).select("seg", F.explode(F.sequence(F.lit(0), F.lit(23))).alias("t")).join(workloads.planted_split(spark, d)[0], ["seg", "t"], "left_anti")
)
for _n in ("intersect", "except"):
    query(f"op_set_{_n}_all", f"with {PLANTED} select u as \"user\", seg from routes where test {_n} all select u, seg from routes where not test")(
        lambda spark, d, n=_n: (lambda a, b: a.intersectAll(b) if n == "intersect" else a.exceptAll(b))(*(workloads.planted_routes(spark, d).where(c).select("user", "seg") for c in ("test", "not test")))
    )
query("fn_json", "select event_id, cast(json_extract_string(props, '$.k') as int) + 1 as k, '{\"event_id\":' || event_id || ',\"k\":' || cast(json_extract_string(props, '$.k') as int) || '}' as told from events")(
    lambda spark, d: workloads.load(spark, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("_k")).select("event_id", (F.col("_k") + 1).alias("k"), F.to_json(F.struct("event_id", F.col("_k").alias("k"))).alias("told"))
)
