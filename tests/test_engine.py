"""Toys with known results, properties, and exhaustive references."""

import datetime as dt
import math
from dataclasses import replace
from itertools import product

import numpy as np
import pytest
from pyspark.sql import functions as F

from prefroute import catalog, network
from prefroute.estimate import cf, rwr
from prefroute.functions import sql as fn
from prefroute.operators import behavior, preprocess, probability, search, temporal
from prefroute.plans import evaluate, workloads
from prefroute.plans.recommend import RouteConfig, estimated, recommend, recommend_all

UB = [(0, 0, 2.0), (0, 1, 2.0), (1, 1, 1.0), (1, 2, 3.0)]


def toy(spark):
    return spark.createDataFrame(UB, "uid bigint, bid bigint, f double")


def dense(scores, n=2, m=3):
    out = np.zeros((n, m))
    for r in scores.collect():
        out[r.uid, r.bid] = r.score
    return out


LIMITS = {"shared": [[0.143046, 0.145695, 0.007947], [0.005298, 0.079470, 0.222517]], "two_sided": [[0.158333, 0.1625, 0.0125], [0.008333, 0.0875, 0.2375]]}


@pytest.mark.parametrize("norm", ["shared", "two_sided"])
def test_walk_limits(spark, norm):
    want = np.array(LIMITS[norm])
    for form in ("pair", "kernel", "user_solve", "behavior_gram"):
        assert np.abs(dense(rwr.rwr_bipartite(toy(spark), 0.5, 1e-9, form, norm).scores) - want).max() < 1e-6, form


def test_adjacency_form_equals_bipartite_form_each_step(spark):
    for steps in (1, 2, 3):
        a, b, c = (dense(s) for s in (rwr.rwr_full(toy(spark), 0.5, None, steps, n=2).scores, rwr.rwr_bipartite(toy(spark), 0.5, None, "pair", max_iter=steps).scores, rwr.rwr_bipartite(toy(spark), 0.5, None, "kernel", max_iter=steps).scores))
        assert np.abs(a - b).max() < 1e-12 and np.abs(a - c).max() < 1e-12
    seeds = spark.createDataFrame([(1,)], "uid bigint")
    one = dense(rwr.rwr_bipartite(toy(spark), 0.5, 1e-9, "pair", seeds=seeds).scores)
    assert one[0].sum() == 0 and np.abs(one[1] - LIMITS["shared"][1]).max() < 1e-6


def test_divergence_is_refused(spark):
    ub = spark.createDataFrame([(u, 0, 1.0) for u in range(22)], "uid bigint, bid bigint, f double")
    with pytest.raises(rwr.DivergenceError):
        rwr.rwr_bipartite(ub, 0.5)
    assert rwr.rwr_bipartite(ub, 0.5, 1e-6, "kernel", "two_sided").scores.count() == 22
    assert rwr.expected_iterations(0.5, 5e-10) == 31 and rwr.expected_iterations(0.1, 5e-10) == 204


def test_item_filtering_knows_its_capacity(spark):
    with pytest.raises(cf.CapacityExceeded):
        cf.item_similarity(toy(spark), max_pairs=1)
    s = {(r.b1, r.b2): r.sim for r in cf.item_similarity(toy(spark)).collect()}
    assert math.isclose(s[0, 1], 4 / (2 * math.sqrt(5))) and s[0, 1] == s[1, 0] and (0, 2) not in s


def test_histogram_and_weights(spark):
    f = spark.createDataFrame([(1, "A", 7, None, t, x) for t, x in ((0, 3.0), (1, 2.0), (23, 1.0))], "user bigint, kind string, a int, b int, t int, f double")
    bins = lambda **o: {r.k: (r.freq, round(r.norm, 9)) for r in temporal.time_difference_histogram(f, **o).collect()}
    o, u = bins(), bins(pairs="unordered")
    assert o[0] == (4, round(4 / 9, 9)) and o[1] == o[-1] == (9, 1) and o[2][0] == 2
    assert u[0] == (4, round(8 / 9, 9)) and u[1] == (4.5, 1) and u[2][0] == 1
    fit = temporal.DecayFit(1.0778, -0.58)
    assert [round(fit.weight(k), 4) for k in range(1, 5)] == [0.6035, 0.3379, 0.1892, 0.1059]
    assert temporal.apply_time_weights(f, None) is f
    lent = {r.t: r.f for r in temporal.apply_time_weights(f, temporal.decay_weights(spark, fit, 1)).collect()}
    assert math.isclose(lent[0], 3 + fit.weight(1) * 3) and math.isclose(lent[22], fit.weight(1))
    hist = spark.createDataFrame([(k, 0.0, 0.9 * math.exp(-0.4 * k)) for k in range(5)], "k int, freq double, norm double")
    for how in ("log_linear", "gauss_newton"):
        got = temporal.fit_decay(hist, 5, how)
        assert math.isclose(got.a, 0.9, rel_tol=1e-6) and math.isclose(got.b, -0.4, rel_tol=1e-6)


def test_toy_routes(spark):
    f, net, q = catalog.toy_inputs(spark)
    got = search.dijkstra_batch(f, net, q, 1.0, k=4).orderBy("cost").collect()
    assert [(r.path, round(r.prob, 6)) for r in got] == [([12, 25, 56], 0.4), ([12, 24, 46], 0.266667), ([13, 34, 46], 0.222222), ([13, 35, 56], 0.111111)]
    relaxed = search.relax_frontier(catalog.toy_graph(spark), q).first()
    assert relaxed.path == [12, 25, 56] and math.isclose(relaxed.cost, got[0].cost)
    sd = search.shortest_distance(net, spark.createDataFrame([(1, 6), (6, 1), (2, 2)], "o int, d int")).orderBy("o").collect()
    assert (sd[0].path, sd[0].length_m) == ([13, 34, 46], 7.0) and sd[1].path == [] and sd[2].path is None
    with pytest.raises(ValueError):
        probability.appearance_probability(f, net, q, 0)


def test_edge_queries(spark):
    net = network.toy(spark)
    routes = spark.createDataFrame([("x", 1, 0, 0, 12), ("x", 1, 0, 1, 25), ("x", 1, 0, 2, 56)], "trip string, user bigint, t int, pos int, seg int")
    q = spark.createDataFrame([(1, 1, 3, 3, 0), (2, 1, 6, 1, 0), (3, 99, 1, 6, 0), (4, 1, 1, 6, 0)], "qid bigint, user bigint, o int, d int, t int")
    got = {r.qid: r for r in recommend(routes, net, q, RouteConfig(estimator="none", lags=0)).collect()}
    assert got[1].path == [] and got[2].path is None and len(got[3].path) == 3 and got[4].path == [12, 25, 56]


def test_probabilities_sum_to_one(spark):
    f, net, q = catalog.toy_inputs(spark)
    p = probability.transition_probability(f, network.line_graph(net), q, 1e-5).groupBy("seg_i").agg(F.sum("p").alias("s"), F.min("p").alias("low")).collect()
    assert all(math.isclose(r.s, 1) and r.low > 0 for r in p)


def test_accuracy(spark):
    rows = lambda s: spark.createDataFrame([(1, x) for x in s], "qid int, seg int")
    net = spark.createDataFrame([(i, 0, 0, float(i)) for i in range(1, 6)], network.SEGMENTS)
    a = evaluate.route_accuracy(rows([1, 2, 3]), rows([2, 3, 4, 5]), net).first()
    assert np.allclose([a.prec_seg, a.prec_dist, a.rec_seg, a.rec_dist], [2 / 3, 5 / 6, 0.5, 5 / 14])
    assert evaluate.route_accuracy(rows([1]).limit(0), rows([2]), net).first().prec_seg == 0


def test_published_arithmetic(spark):
    means = {(data, method): sum(four) / 4 for data, method, *four in catalog.PUBLISHED}
    given = spark.createDataFrame([(f"{data} {method}", m) for (data, method), m in means.items()], "method string, mean double")
    points = {(data, base): evaluate.improvement(given, f"{data} {base}", f"{data} PREF").first().points for data, base in means if base != "PREF"}
    for key, want in {("BJ", "SD"): 38.9, ("BJ", "MF-ROUTE"): 8.5, ("SZ", "SD"): 38.6, ("SZ", "MF-ROUTE"): 11.5, ("BJ", "PREF-noTD"): 5.6, ("SZ", "PREF-noTD"): 5.1}.items():
        assert abs(points[key] - want) <= 0.1
    rows = {r.dataset: r for r in evaluate.cost_model(spark, [("BJ", 22, 26123), ("SZ", 274, 677068)]).collect()}
    assert rows["BJ"].bipartite_elements == 574706 and rows["SZ"].bipartite_elements == 185516632 and round(rows["BJ"].element_ratio) == 1189 and round(rows["SZ"].ops_ratio) == 2474


def test_split_repeats_leaves_no_repeat(spark):
    r = spark.createDataFrame([("x", i, s) for i, s in enumerate([12, 24, 46, 12, 25, 12, 24])], "trip string, pos int, seg int")
    net = spark.createDataFrame([(s, 0, 0, 1.0) for s in (12, 24, 46, 25)], network.SEGMENTS)
    got = preprocess.validate_routes(r, net, "split").groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("seg").alias("k")).orderBy("part").collect()
    assert [(x.n, x.k) for x in got] == [(3, 3), (2, 2), (2, 2)]


def test_dense_ids(spark):
    got = sorted((r.user, r.uid) for r in behavior.dense_ids(spark.range(0, 500, 5).select(F.col("id").alias("user")), ["user"], "uid").collect())
    assert got == [(5 * i, i) for i in range(100)]


def test_methods_keep_the_reported_order(spark):
    d = "/root/testdata/sf0.001"
    means = {r.method: r.mean for r in workloads.overall(spark, d).collect()}
    assert means["SD"] < means["MF-ROUTE"] and means["SD"] < means["PREF-noTD"] < means["PREF"] and means["MF-ROUTE"] < means["PREF"]


def test_dijkstra_is_optimal_on_all_small_graphs(spark):
    net = search.Roads([(r[0], r[1], r[2], r[3]) for r in network.TOY])
    for o, d in product(range(1, 7), repeat=2):
        best = {}

        def walk(v, path, cost):
            if v == d and path:
                best[d] = min(best.get(d, (math.inf,)), (cost, len(path), path))
                return
            for s in net.out.get(v, ()):
                if s not in path:
                    walk(net.ends[s][1], (*path, s), cost + net.ends[s][2])

        walk(o, (), 0.0)
        step = lambda v: [(s, net.ends[s][2]) for s in net.out.get(v, ())]
        got = search.best_paths(net, o, {d}, step, lambda s: step(net.ends[s][1]))[d]
        if o != d:
            assert (got[0] if got else None) == ((best[d][0], best[d][2]) if d in best else None)


def test_viterbi_path_is_the_best_of_all_candidates(spark):
    ends = [(i, 0, i + 1) for i in range(1, 8)] + [(8, 9, 10), (9, 11, 12)]  # seven segments out of one vertex; 8 ties with them, 9 goes on from 8
    xy = {0: (0.0, 0.0), 9: (0.0, 0.0), 10: (100.0, 0.0), 11: (100.0, 0.0), 12: (200.0, 0.0)} | {i: (100.0, 0.0) for i in range(2, 9)}
    net = spark.createDataFrame([(s, a, b, 100.0) for s, a, b in ends] + [(10, 10, 11, 1.0)], network.SEGMENTS)
    points = spark.createDataFrame([(v, x, y) for v, (x, y) in xy.items()], "v int, x_m double, y_m double")
    read = [(50.0, 10.0), (150.0, 10.0)]
    readings = spark.createDataFrame([("a", k, k, x, y) for k, (x, y) in enumerate(read)], "trip string, seq int, rid bigint, x_m double, y_m double")
    got = preprocess.match_viterbi(readings, preprocess.with_geometry(net, points), net).orderBy("rid").collect()

    length, places = {s: 100.0 for s, *_ in ends} | {10: 1.0}, {s: (xy[a], xy[b]) for s, a, b in [*ends, (10, 10, 11)]}
    heads = {s: (a, b) for s, a, b in [*ends, (10, 10, 11)]}

    def offset(p, s):
        (x1, y1), (x2, y2) = places[s]
        along = max(0.0, min(1.0, ((p[0] - x1) * (x2 - x1) + (p[1] - y1) * (y2 - y1)) / max(1e-12, (x2 - x1) ** 2 + (y2 - y1) ** 2)))
        return math.hypot(p[0] - x1 - along * (x2 - x1), p[1] - y1 - along * (y2 - y1))

    def detour(p, s):
        if p == s:
            return 0.0
        queue, far = {heads[p][1]: 0.0}, math.inf
        for _ in range(len(heads)):
            for e, (a, b) in heads.items():
                if a in queue:
                    queue[b] = min(queue.get(b, math.inf), queue[a] + length[e])
        far = queue.get(heads[s][0], math.inf)
        return abs(min(far, 100 + 6 * 500) - 100)

    value = lambda path: sum(-0.5 * (offset(p, s) / 50) ** 2 for p, s in zip(read, path, strict=True)) - detour(*path) / 500
    best = max(value(path) for path in product(heads, repeat=2))
    assert math.isclose(value([r.seg for r in got]), best)


def test_relaxation_ends_only_with_an_empty_frontier(spark):
    q = spark.createDataFrame([(1,)], "qid bigint")
    chain = spark.createDataFrame([(1, i - 1, i, 1.0) for i in range(67)] + [(1, 66, -2, 0.0), (1, 0, -2, 100.0)], "qid bigint, src int, dst int, cost double")
    with pytest.raises(RuntimeError):
        search.relax_frontier(chain, q, max_hops=3)
    got = search.relax_frontier(chain, q).first()
    assert got.cost == 67 and got.path == list(range(67))


def test_shared_settings_equal_separate_runs(spark):
    d = "/root/testdata/sf0.001"
    routes, q, _ = workloads.planted_split(spark, d)
    net, freq = workloads.planted_network(spark), behavior.frequencies(routes)
    cfgs = {f"{c} {a} {k}": RouteConfig(c=c, alpha=a, lags=k) for c in (0.1, 0.5) for a in (1e-5, 1e-7) for k in (0, 2)}
    shared = {(r.method, r.qid): (round(r.cost, 6), r.path) for r in recommend_all(freq, net, q, cfgs).collect()}
    for name in ("0.5 1e-05 2", "0.1 1e-07 0"):
        alone = {r.qid: (round(r.cost, 6), r.path) for r in recommend(routes, net, q, cfgs[name]).collect()}
        assert alone == {qid: x for (m, qid), x in shared.items() if m == name}
    name = "0.5 1e-05 2"
    tables = {r.qid: round(r.cost, 5) for r in recommend(routes, net, q, replace(cfgs[name], form="pair", eps=1e-8)).collect()}  # estimates as tables, and no broadcast
    assert len(tables) == 300 and all(math.isclose(x, shared[name, qid][0], abs_tol=1e-4) for qid, x in tables.items())


def test_adjacency_form_gives_the_same_routes(spark):
    net = network.toy(spark)
    routes = spark.createDataFrame([("x", 1, 0, 0, 12), ("x", 1, 0, 1, 25), ("x", 1, 0, 2, 56), ("y", 2, 0, 0, 13), ("y", 2, 0, 1, 34), ("y", 2, 0, 2, 46), ("z", 2, 0, 0, 12), ("z", 2, 0, 1, 24)], "trip string, user bigint, t int, pos int, seg int")
    q = spark.createDataFrame([(1, 1, 1, 6, 0), (2, 2, 1, 6, 0), (3, 2, 2, 6, 0)], "qid bigint, user bigint, o int, d int, t int")
    got = [sorted((r.qid, round(r.cost, 6), r.path) for r in recommend(routes, net, q, RouteConfig(estimator=e, lags=0, eps=1e-8)).collect()) for e in ("rwr_full", "rwr_bipartite")]
    assert got[0] == got[1]


def test_walks_that_have_not_settled_are_refused(spark):
    for run in (lambda: rwr.rwr_full(toy(spark), 0.5, 1e-12, 3, n=2), *[lambda f=f: rwr.rwr_bipartite(toy(spark), 0.5, 1e-12, f, max_iter=3).scores.count() for f in ("pair", "kernel", "behavior_gram")]):
        with pytest.raises(Exception, match="change"):
            run()


def test_guard_bounds_the_largest_singular_value(spark):
    rng = np.random.default_rng(3)
    m = (rng.random((30, 8)) < 0.5) * rng.integers(1, 5, (30, 8))
    m[m.sum(axis=1) == 0, 0] = 1
    ub = spark.createDataFrame([(int(u), int(b), float(m[u, b])) for u, b in zip(*np.nonzero(m), strict=True)], "uid bigint, bid bigint, f double")
    sigma = np.linalg.svd(m / m.sum(axis=1, keepdims=True), compute_uv=False)[0]
    for c in (0.3, 1 - 0.98 / sigma, 1 - 1.02 / sigma):
        got = rwr.spectral_guard(ub, c)
        assert got["ok"] == ((1 - c) * sigma < 1) and got["low"] <= sigma + 1e-9 and got["high"] >= sigma - 1e-9


def test_pruning_loses_no_more_than_it_says(spark):
    whole = dense(rwr.rwr_bipartite(toy(spark), 0.5, 1e-10, "pair").scores)
    pruned = dense(rwr.rwr_bipartite(toy(spark), 0.5, 1e-10, "pair", prune=0.01).scores)
    lost = whole - pruned
    assert 0 < lost.max() <= rwr.prune_residual(0.01, 3, 2, 0.5) and lost.min() > -1e-9
    assert rwr.rwr_bipartite(toy(spark), 0.5, 1e-6, "pair", top_k=1).scores.count() == 2
    for form in ("behavior_gram", "user_solve"):
        assert {r.uid for r in rwr.rwr_bipartite(toy(spark), 0.5, 1e-6, form, seeds=spark.createDataFrame([(1,)], "uid bigint")).scores.collect()} == {1}


def test_ties_take_fewer_segments_then_the_smaller_path():
    net = search.Roads([(1, 0, 1, 1.0), (2, 1, 3, 1.0), (3, 0, 2, 1.0), (4, 2, 3, 1.0), (5, 0, 3, 2.0), (6, 3, 4, 1.0)])
    step = lambda v: [(s, net.ends[s][2]) for s in net.out.get(v, ())]
    go = lambda k, d: [p for _, p in search.best_paths(net, 0, {d}, step, lambda s: step(net.ends[s][1]), k)[d]]
    assert go(1, 3) == [(5,)] and go(3, 3) == [(5,), (1, 2), (3, 4)] and go(3, 4) == [(5, 6), (1, 2, 6), (3, 4, 6)]


def test_a_long_path_takes_little_memory():
    n = 20_000
    net = search.Roads([(i, i, i + 1, 1.0) for i in range(n)])
    step = lambda v: [(s, 1.0) for s in net.out.get(v, ())]
    cost, path = search.best_paths(net, 0, {n}, step, lambda s: step(net.ends[s][1]))[n][0]
    assert cost == n and len(path) == n


def test_readings_that_come_late_are_dropped(spark):
    at = lambda s: dt.datetime(2024, 1, 1, 0, 0, s)
    r = spark.createDataFrame([(1, 1, at(5)), (1, 2, at(9)), (1, 3, at(7)), (1, 4, at(9)), (1, 5, at(10)), (2, 6, at(1))], "user bigint, rid bigint, ts timestamp_ntz")
    assert sorted(x.rid for x in preprocess.enforce_monotone(r).collect()) == [1, 2, 5, 6]


def test_functions_for_points_and_paths(spark):
    df = spark.createDataFrame([(0.5, 2.0, 0.0, 0.0, 1.0, 0.0), (3.0, 4.0, 0.0, 0.0, 0.0, 0.0)], "x double, y double, x1 double, y1 double, x2 double, y2 double")
    assert [round(r[0], 6) for r in df.select(fn.point_segment_m("x", "y", "x1", "y1", "x2", "y2")).collect()] == [2.0, 5.0]
    fn.register(spark)
    rows = spark.sql("select * from route_steps(array(12, 25, 56))").collect()
    assert [tuple(r) for r in rows] == [(0, 12, 25), (1, 25, 56), (2, 56, None)]


def test_wide_lattices_have_wide_ids_and_runs_count_what_routes_count(spark):
    for width, kind in ((7, "int"), (245, "bigint")):
        rows = [(trip, trip % 3, trip % 2, k, (trip * 7919 + k * k * 104729 + width * (k // 2)) % width**2) for trip in range(40) for k in range(6)]
        rows += [(100, 1, 0, k, v) for k, v in enumerate((0, 2, 4, 1, 1, 1 + 3 * width, 1 + 5 * width, 1))] + [(101, 1, 0, k, width**2 - 1 - k * width) for k in range(4)]
        stops = spark.createDataFrame(rows, "trip bigint, user bigint, t int, pos int, v int")
        net = network.lattice(spark, width)
        freq = behavior.frequencies(preprocess.bridge_lattice(stops, width).join(stops.select("trip", "user", "t").distinct(), "trip"))
        runs, turns = behavior.lattice_runs(stops, width)
        told = behavior.lattice_totals(runs, turns, width)
        assert dict(net.dtypes)["seg"] == dict(told.dtypes)["b"] == dict(freq.dtypes)["a"] == kind
        assert {tuple(r) for r in told.collect()} == {tuple(r) for r in temporal.behavior_totals(freq).select(*told.columns).collect()}
        assert behavior.lattice_profile(runs, turns, width, net).first() == behavior.matrix_profile(freq, net).first()


def test_fixed_steps_need_no_proof_of_convergence(spark):
    ub = spark.createDataFrame([(u, 0, 1.0) for u in range(22)], "uid bigint, bid bigint, f double")
    for form in ("pair", "kernel"):
        assert {round(r.score, 9) for r in rwr.rwr_bipartite(ub, 0.5, None, form, max_iter=2).scores.collect()} == {0.25}
    assert rwr.rwr_full(ub, 0.5, None, 2).scores.count() == 22


def test_matrices_are_not_broadcast_by_their_file_size(spark):
    ub = toy(spark)
    joins = [rwr.walks(ub), rwr.walks(ub, "two_sided"), rwr.rwr_bipartite(ub, 0.5, None, "pair", max_iter=3).scores, rwr.scores_to_counts(ub.withColumnRenamed("f", "score"), ub)]
    for df in joins:
        assert "BroadcastHashJoin" not in df._jdf.queryExecution().executedPlan().toString()
    dots = cf.item_similarity(ub)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin [uid" in dots


def test_rows_of_unseen_segments_are_not_shuffled(spark):
    """Shuffles lie under the join with the network: what it makes is not dealt again, by (user, t) or by segment."""
    net = network.lattice(spark, 3)
    q = spark.createDataFrame([(1, 7, 0), (2, 7, 0), (3, 8, 1)], "qid int, user int, t int")
    f = spark.createDataFrame([(7, "T", 1, 11, 0, 2.0), (7, "T", 1, 13, 0, 1.0), (9, "T", 1, 11, 0, 5.0)], "user int, kind string, a int, b int, t int, f double")
    p = probability.transition_probability(f, network.line_graph(net), q, 0.5)
    got = {(r.user, r.seg_i, r.seg_j): r.p for r in p.collect()}
    fan = network.line_graph(net).where("a = 1").count()
    assert len(got) == 2 * network.line_graph(net).count() and abs(got[7, 1, 11] - 2.5 / (3 + 0.5 * fan)) < 1e-12 and abs(got[8, 1, 11] - 1 / fan) < 1e-12
    plan = p._jdf.queryExecution().executedPlan().toString()
    assert "Window" not in plan and "Exchange" not in plan[: plan.index("NestedLoopJoin")]
    assert probability.transition_probability(f, network.line_graph(net), q, 0.5, ("qid",)).groupBy("qid").count().count() == 3


def test_matching_searches_once_from_a_vertex(spark):
    """A search serves all readings with its limit or a lower one, also after others were dropped; trips do not mix."""
    roads = search.Roads([(1, 0, 1, 5.0), (2, 1, 2, 5.0), (3, 2, 0, 5.0)])
    reached, asked = preprocess.Reached(roads), []
    reached.search = lambda s, m: asked.append(s) or preprocess.Reached.search(reached, s, m)
    assert [reached.within(0, m).get(1) for m in (6.0, 5.0, 9.0)] == [5.0] * 3 and reached.within(0, 20.0) == {0: 0.0, 1: 5.0, 2: 10.0} and asked == [0, 0]
    net = spark.createDataFrame([(1, 0, 1, 100.0), (2, 1, 0, 100.0)], network.SEGMENTS)
    geo = preprocess.with_geometry(net, spark.createDataFrame([(0, 0.0, 0.0), (1, 100.0, 0.0)], "v int, x_m double, y_m double"))
    readings = spark.createDataFrame([(t, k, 10 * i + k, 20.0 + 30 * k, 5.0) for i, t in enumerate((None, "a", "b")) for k in range(3)], "trip string, seq int, rid bigint, x_m double, y_m double")
    got = preprocess.match_viterbi(readings, geo, net)
    assert "FlatMapGroups" not in got._jdf.queryExecution().executedPlan().toString()
    assert sorted((str(r.trip), r.rid, r.seg) for r in got.collect()) == sorted((str(t), 10 * i + k, 1) for i, t in enumerate((None, "a", "b")) for k in range(3))


@pytest.mark.parametrize("norm,steps_", [("shared", 3), ("two_sided", 3), ("symmetric", 4)])
def test_walk_sums_beyond_a_broadcast(spark, monkeypatch, norm, steps_):
    """Sums of the scores without a table of them and without the matrix in one place, over several blocks of columns."""

    rng = np.random.default_rng(3)
    cells = sorted({(int(u), int(b)) for u, b in zip(rng.integers(0, 30, 160), rng.integers(0, 50, 160), strict=True)} | {(30, 50)})
    ub = spark.createDataFrame([(u, b, float(rng.integers(1, 5))) for u, b in cells], "uid bigint, bid bigint, f double")
    scores = rwr.rwr_bipartite(ub, 0.4, None, "pair", norm, max_iter=steps_).scores.toPandas()
    monkeypatch.setattr(rwr, "MAX_NNZ", 10)
    sums = rwr.walk_sums(ub, 0.4, steps_, norm, cells=7 * 51)
    got = {r.uid: r for r in sums.collect()}
    own = {(u, b) for u, b in cells}
    for uid, part in scores.groupby("uid"):
        seen = part[[(uid, b) in own for b in part.bid]]
        r = got[uid]
        assert (r.n, r.n_seen) == (len(part), len(seen))
        assert np.allclose([r.total, r.top, r.seen], [part.score.sum(), part.score.max(), seen.score.sum()], rtol=1e-12)
    assert len(got) == scores.uid.nunique()


@pytest.mark.parametrize("fill", ["missing", "all"])
@pytest.mark.parametrize("scale", ["row_total", "calibrated", "raw"])
def test_count_sums_are_those_of_the_counts(spark, fill, scale):
    ub = spark.createDataFrame([(0, 0, 2.0), (0, 1, 1.0), (1, 1, 3.0), (1, 2, 1.0), (2, 3, 4.0), (3, 3, 1.0), (3, 0, 2.0)], "uid bigint, bid bigint, f double")
    counts = rwr.scores_to_counts(rwr.rwr_bipartite(ub, 0.5, None, "pair", max_iter=3).scores, ub, fill, scale).toPandas()
    want = {u: (len(p), p.f.sum()) for u, p in counts.groupby("uid")}
    got = {r.uid: (r.n, r.total) for r in rwr.count_sums(rwr.walk_sums(ub, 0.5, 3), ub, fill, scale).collect()}
    assert got.keys() == want.keys() and all(got[u][0] == want[u][0] and np.isclose(got[u][1], want[u][1], rtol=1e-12) for u in want)


def test_walk_queries_beyond_a_broadcast(spark, monkeypatch):
    monkeypatch.setattr(rwr, "MAX_NNZ", 10)
    for name in ("r_birwr_3", "r_birwr_two_sided_3", "r_estimated_counts_all_raw"):
        assert catalog.QUERIES[name](spark, "/root/testdata/sf0.001").count() == 150


@pytest.mark.parametrize("norm", ["shared", "two_sided", "symmetric"])
def test_fixed_steps_beyond_a_broadcast_search_by_interval(spark, monkeypatch, norm):
    d = "/root/testdata/sf0.001"
    routes, q, _ = workloads.planted_split(spark, d)
    q = q.unionByName(spark.createDataFrame([(-1, -7, 0, 99, 5)], "qid bigint, user bigint, o int, d int, t int"))  # a user without history
    net, freq = workloads.planted_network(spark), behavior.frequencies(routes)
    cfgs = {f"{k} {n}": RouteConfig(eps=None, max_iter=n, lags=k, norm=norm, c=0.4) for k, n in ((3, 3), (0, 4))}
    run = lambda: {(r.method, r.qid): (round(r.cost, 6), r.path) for r in recommend_all(freq, net, q, cfgs).collect()}
    want = run()
    monkeypatch.setattr(rwr, "MAX_NNZ", 0)
    monkeypatch.setattr("prefroute.plans.recommend.estimated", lambda *_: pytest.fail("estimates were written"))
    assert len(want) == 602 and run() == want


def test_item_based_routes_make_no_pairs(spark, monkeypatch):
    d = "/root/testdata/sf0.001"
    routes, q, _ = workloads.planted_split(spark, d)
    net, freq, cfg = workloads.planted_network(spark), behavior.frequencies(routes), RouteConfig(estimator="item_cf", lags=0)
    fhat = estimated(freq, cfg)
    want = {r.qid: (round(r.cost, 6), r.path) for r in recommend_all(freq, net, q, {"": cfg}, {"": fhat}).collect()}
    monkeypatch.setattr(cf, "item_similarity", lambda *_, **__: pytest.fail("pairs were made"))
    assert {r.qid: (round(r.cost, 6), r.path) for r in recommend_all(freq, net, q, {"": cfg}).collect()} == want


def test_a_walk_without_a_limit_is_named(spark):
    ub = spark.createDataFrame([(u, 0, 1.0) for u in range(22)], "uid bigint, bid bigint, f double")
    with pytest.raises(rwr.DivergenceError, match=r"at least 2\.345, so the walk has no limit"):
        rwr.guard(ub, 0.5, "shared")


def test_factorised_routes_write_no_predictions(spark, monkeypatch):
    d = "/root/testdata/sf0.001"
    routes, q, _ = workloads.planted_split(spark, d)
    q = q.where("qid % 3 = 0").unionByName(spark.createDataFrame([(-1, -7, 0, 99, 5)], "qid bigint, user bigint, o int, d int, t int"))
    net, freq, cfg = workloads.planted_network(spark), behavior.frequencies(routes).cache(), RouteConfig(estimator="mf", lags=1, rank=5)
    fhat = estimated(freq, cfg, q.select("user", "t").distinct()).cache()
    want = {r.qid: r.cost for r in recommend_all(freq, net, q, {"": cfg}, {"": fhat}).collect()}
    monkeypatch.setattr(cf, "mf_counts", lambda *_, **__: pytest.fail("predictions were written"))
    got = {r.qid: r.cost for r in recommend_all(freq, net, q, {"": cfg}).collect()}
    assert got.keys() == want.keys() and all(math.isclose(x, want[qid], abs_tol=1e-4) for qid, x in got.items())


@pytest.mark.parametrize("sim", ["cosine", "jaccard", "adjusted_cosine"])
def test_similarities_made_as_columns(spark, monkeypatch, sim):
    """No pairs as rows, whose number is limited, over several blocks of columns."""
    rng = np.random.default_rng(5)
    cells = sorted({(int(u), int(b)) for u, b in zip(rng.integers(0, 30, 160), rng.integers(0, 50, 160), strict=True)})
    ub = spark.createDataFrame([(u, b, float(rng.integers(1, 5))) for u, b in cells], "uid bigint, bid bigint, f double")
    pairs = lambda s: {(r.b1, r.b2): r.sim for r in s.collect()}
    with monkeypatch.context() as m:
        m.setattr(cf, "reachable", lambda _: False)
        want = pairs(cf.item_similarity(ub, sim))
        monkeypatch.setattr(cf, "MAX_PAIRS", 1)
        with pytest.raises(cf.CapacityExceeded):
            cf.item_similarity(ub, sim)
    got = pairs(cf.item_similarity(ub, sim, cells=7 * 50))
    assert len(want) > 200 and all(math.isclose(got.get(k, 0), x, abs_tol=1e-12) for k, x in want.items()) and all(x < 1e-12 for k, x in got.items() if k not in want)


def test_item_filtering_sums_where_means_are_made(spark, monkeypatch):
    rng = np.random.default_rng(6)
    cells = sorted({(int(u), int(b)) for u, b in zip(rng.integers(0, 30, 120), rng.integers(0, 50, 120), strict=True)} | {(30, 50)})
    ub = spark.createDataFrame([(u, b, float(rng.integers(1, 5))) for u, b in cells], "uid bigint, bid bigint, f double")
    want = {u: (len(p), p.f.sum()) for u, p in cf.item_cf(ub).toPandas().groupby("uid")}
    monkeypatch.setattr(cf, "item_similarity", lambda *_, **__: pytest.fail("pairs were made"))
    got = {r.uid: (r.n, r.total) for r in cf.item_cf(ub, sums=True, cells=7 * 51).collect()}
    assert got.keys() == want.keys() and all(got[u][0] == want[u][0] and np.isclose(got[u][1], want[u][1], rtol=1e-12) for u in want)


def test_the_largest_score_may_be_on_another_behaviour(spark):
    ub = spark.createDataFrame([(0, 1, 1.0)] + [(u, b, f) for u in range(1, 41) for b, f in ((0, 9.0), (1, 1.0))], "uid bigint, bid bigint, f double")
    scores = rwr.rwr_bipartite(ub, 0.5, None, "pair", max_iter=3).scores.toPandas()
    best = scores.loc[scores.groupby("uid").score.idxmax()].set_index("uid")
    assert best.bid[0] == 0  # none of its own
    got = {r.uid: r for r in rwr.walk_sums(ub, 0.5, 3, cells=2).collect()}
    assert all(np.isclose(got[u].top, best.score[u], rtol=1e-12) for u in range(41))


def test_walk_sums_without_the_largest_make_no_scores(spark, monkeypatch):
    ub = spark.createDataFrame([(0, 0, 2.0), (0, 1, 1.0), (1, 1, 3.0), (1, 2, 1.0)], "uid bigint, bid bigint, f double")
    full = {r.uid: (r.n, r.total, r.n_seen, r.seen) for r in rwr.walk_sums(ub).collect()}
    monkeypatch.setattr(rwr, "_higher", lambda *_: pytest.fail("the largest was looked for"))
    assert {r.uid: (r.n, r.total, r.n_seen, r.seen) for r in rwr.walk_sums(ub, top=False).collect()} == full
    assert rwr.walk_sums(ub.withColumn("f", F.col("f") - 1), top=False) is None  # scores may cancel out
