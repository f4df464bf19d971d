"""Hand-made graphs with computed answers, and invariants of the rules, measures and searches."""

import math

import numpy as np
import pytest

from proxgraph.operators import builders, evaluate, intrinsic, knn, prune, rebalance, search, topology
from proxgraph.operators.builders import Params


def vectors(spark, rows):
    return spark.createDataFrame([(i, [float(x) for x in v]) for i, v in rows], "id long, vec array<double>")


def cloud(n=80, d=6, seed=1):
    return np.arange(n), np.random.default_rng(seed).normal(size=(n, d))


def heads(t):
    out = {}
    for s, d in zip(t.column("src").to_pylist(), t.column("dst").to_pylist(), strict=True):
        out.setdefault(s, []).append(d)
    return out


def test_skewness_of_known_degrees(spark):
    hist = spark.createDataFrame([(1, 1), (2, 1), (10, 1), (3, 1)], "degree long, nodes long")
    row = topology.skewness(hist).first()
    assert row.n == 4 and row.mean == 4 and math.isclose(row.skew, 1.018234, abs_tol=1e-5)
    trimmed = topology.skewness(hist, 0.25).first()
    assert trimmed.n == 2 and trimmed.mean == 2.5


def test_lid_of_known_radii(spark):
    e = spark.createDataFrame([(0, 1, 1.0, 1), (0, 2, 2.0, 2), (0, 3, 4.0, 3), (1, 0, 2.0, 1), (1, 2, 2.0, 2), (2, 0, 0.0, 1), (2, 1, 1.0, 2)], "src long, dst long, dist double, rank int")
    got = {r.src: r for r in intrinsic.lid(e).collect()}
    assert math.isclose(got[0].lid, 1.442695, abs_tol=1e-5)
    assert got[1].lid_status == "flat" and got[1].lid is None and got[2].lid_status == "zero_distance"


def test_line_keeps_only_the_nearest_of_each_side(spark):
    line = vectors(spark, [(i, (i * i * 0.01 + i,)) for i in range(7)])
    got = heads(builders.build(line, "refined_knnpool", Params(pool=6)).toArrow())
    assert got == {0: [1], 1: [0, 2], 2: [1, 3], 3: [2, 4], 4: [3, 5], 5: [4, 6], 6: [5]}


def test_budget_bounds(spark):
    d = spark.createDataFrame([(0, 0), (1, 16), (2, 32), (3, 64)], "node long, indeg long")
    assert [r.budget for r in topology.candidate_budget(d, 32).orderBy("node").collect()] == [64, 48, 32, 32]


def test_in_degree_sums_and_zeros(spark):
    ids, x = cloud(40)
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    d = topology.in_degree(knn.exact_knn(v, v, 5), v)
    assert d.agg({"indeg": "sum"}).first()[0] == 200 and d.count() == 40


def test_blocks_and_partitions_do_not_change_lists(spark):
    ids, x = cloud(70, 4)
    x[10:14] = x[3]  # ties of distance 0
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    want = knn.sql_knn(v, v, 6).orderBy("src", "rank").collect()
    for block, parts in ((4096, 1), (16, 3), (9, 8)):
        got = knn.exact_knn(v.repartition(parts), v, 6, block).select("src", "dst", "dist", "rank").orderBy("src", "rank").collect()
        assert [(r.src, r.dst) for r in got] == [(r.src, r.dst) for r in want]


@pytest.mark.parametrize("rule", [prune.strict(), prune.ratio(1.2), prune.offset(0.1), prune.strict(keep_ties=True)])
def test_every_pruned_row_has_its_certificate(rule):
    _, x = cloud()
    d = prune.Distances(x)
    rows, dist = builders._lists(d, len(x), 40)
    for i in range(len(x)):
        kept = prune.occlude(i, rows[i], dist[i], d, rule, 8)
        assert kept[0] == 0 and len(kept) <= 8 and len(set(kept)) == len(kept)
        assert prune.certificate(i, rows[i], dist[i], kept, d, rule, 8)


def test_neutral_parameters_change_nothing():
    ids, x = cloud()
    base = builders.rule_kernel(ids, x, Params(), "strict")
    assert builders.rule_kernel(ids, x, Params(ratio=1.0), "ratio").equals(base)
    assert builders.rule_kernel(ids, x, Params(tau=0.0), "offset").equals(base)
    plain = Params(power=0.0)
    assert builders.scaled_kernel(ids, x, plain).equals(builders.rule_kernel(ids, x, plain, "strict"))


def test_offset_never_hides_edges_below_its_slack():
    _, x = cloud()
    d = prune.Distances(x)
    rows, dist = builders._lists(d, len(x), 40)
    tau = float(np.median(dist[:, 3])) / 3
    for i in range(len(x)):
        kept = prune.occlude(i, rows[i], dist[i], d, prune.offset(tau), 100)
        assert set(np.flatnonzero(dist[i] < 3 * tau)) <= set(kept)


def test_constant_factor_reproduces_the_graph(spark):
    ids, x = cloud()
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    e = builders.build(v, "ratio_knnpool")
    again = rebalance.rebalance(v, e, "ratio", rebalance.Profile("const"))
    assert heads(e.toArrow()) == heads(again.toArrow())


def test_exchange_keeps_edges_and_in_degrees():
    ids, x = cloud(120, 12, 3)
    p = Params(hub_quantile=0.9)
    before, after = builders.budget_kernel(ids, x, p), builders.budget_kernel(ids, x, Params(hub_quantile=0.9, exchange=True))
    count = lambda t: np.bincount(t.column("dst").to_numpy(), minlength=120)
    assert before.num_rows == after.num_rows and (count(before) == count(after)).all()
    assert max(map(len, heads(after).values())) <= p.most


def test_refined_graph_reaches_every_node():
    ids, x = cloud(150, 10, 5)
    h = heads(builders.refined_kernel(ids, x, Params(most=8)))
    root = builders.medoid(x)
    seen, todo = {root}, [root]
    while todo:
        for y in h.get(todo.pop(), []):
            if y not in seen:
                seen.add(y)
                todo.append(y)
    assert len(seen) == 150


def reference_beam(h, x, q, seed, k, width):
    """Two lists, as one would write it down: a queue of what to expand and the results so far."""
    d = lambda i: float(np.sqrt(((x[i] - q) ** 2).sum()))
    queue, seen, done, ndc = [(d(seed), seed)], {seed}, [], 1
    while queue:
        queue.sort()
        best = queue.pop(0)
        if len(done) >= width and best > sorted(done)[width - 1]:
            break
        done.append(best)
        for y in h.get(best[1], []):
            if y not in seen:
                seen.add(y)
                ndc += 1
                queue.append((d(y), y))
    # what is seen but not expanded also counts as found
    return sorted(set(done) | set(queue) | {best})[:k], ndc


def test_beam_against_a_reference_loop_and_exactness():
    ids, x = cloud(120, 5, 7)
    t = builders.rule_kernel(ids, x, Params(), "ratio")
    g = search.Graph.build(ids, x, t.column("src").to_numpy(), t.column("dst").to_numpy())
    g.seeds = [builders.medoid(x)]
    h = heads(t)
    for q in np.random.default_rng(9).normal(size=(25, 5)):
        found, ndc, raw, hops = search.beam(g, q, 5, 12)
        want, cost = reference_beam(h, x, q, g.seeds[0], 5, 12)
        assert [r for _, r in found] == [r for _, r in want] and ndc == cost
        assert hops <= ndc <= 120 and raw >= ndc - 1
        assert search.beam(g, q, 5, 40, stop="k")[:2] == search.beam(g, q, 5, 5)[:2]
        exact = np.argsort(((x - q) ** 2).sum(1), kind="stable")[:5]
        assert [r for _, r in search.beam(g, q, 5, 10_000)[0]] == exact.tolist()
        path = [d for _, d in search.greedy(g, q, g.seeds[0])]
        assert all(a > b for a, b in zip(path, path[1:], strict=False))


def test_engines_agree(spark):
    ids, x = cloud(60, 4, 11)
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    q = vectors(spark, [(1000 + i, r) for i, r in enumerate(np.random.default_rng(2).normal(size=(4, 4)))])
    nodes = search.packed(v, builders.build(v, "ratio_knnpool", Params(most=6, pool=20)), search.entry_medoid(v))
    rows = lambda f: sorted((r.qid, r.rank, r.id, r.ndc, r.hops) for r in f.collect())
    assert rows(search.sharded(nodes, q, 3, 5)) == rows(search.superstep(nodes, q, 3, 5))


def test_greedy_fails_where_a_beam_succeeds():
    # A hub next to the query leads nowhere; the target hangs on a vertex that is farther away.
    x = np.array([[0.0, 0.0], [3.0, 0.0], [2.0, 3.0], [4.0, 0.1]])
    g = search.Graph.build(np.arange(4), x, np.array([0, 0, 2, 1]), np.array([1, 2, 3, 0]))
    g.seeds = [0]
    q = np.array([4.0, 0.0])
    assert search.greedy(g, q, 0)[-1][0] == 1
    assert search.beam(g, q, 1, 3)[0][0][1] == 3


def test_accuracy_measures(spark):
    truth = spark.createDataFrame([(1, 1, 10, 1.0), (1, 2, 11, 3.0), (2, 1, 12, 0.0), (2, 2, 13, 0.0)], "qid long, rank int, id long, dist double")
    found = spark.createDataFrame([(1, 1, 10, 1.0), (1, 2, 99, 5.0)], "qid long, rank int, id long, dist double")
    assert {r.qid: r.recall for r in evaluate.recall(found, truth, 2).collect()} == {1: 0.5, 2: 0.0}
    got = {r.qid: r.adr for r in evaluate.adr(found, truth, 2).collect()}
    assert got[1] == 1.5 and got[2] is None


def test_halves_are_even_and_ordered(spark):
    cost = spark.createDataFrame([(i, (i * 37) % 11) for i in range(9)], "qid long, ndc long")
    rows = evaluate.halves(cost).collect()
    hard, easy = ([r.cost for r in rows if r.cls == c] for c in ("OQ", "TQ"))
    assert abs(len(hard) - len(easy)) <= 1 and min(hard) >= max(easy)


def test_capped_build(spark):
    ids, x = cloud(80, 8, 4)
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    e = builders.capped(knn.exact_knn(v, v, 20), 6, 8)
    assert topology.in_degree(e, v).agg({"indeg": "max"}).first()[0] <= 8
    assert topology.out_degree(e, v).agg({"outdeg": "max"}).first()[0] <= 6


def test_directions_on_the_hubness_set(spark):
    """Trimmed skew: flat above ratio above strict; rebalancing lowers that of the ratio graph."""
    from proxgraph.sources.sets import base_of, load

    b = base_of(load(spark, "/root/testdata/sf0.01", "prefix_32"))
    skew = lambda e: topology.skewness(topology.histogram(topology.in_degree(e, b)), 0.03).first().skew
    graphs = {k: builders.build(b, k) for k in ("flat_knn", "ratio_knnpool", "refined_knnpool")}
    s = {k: skew(e) for k, e in graphs.items()}
    assert s["flat_knn"] > s["refined_knnpool"] and s["ratio_knnpool"] > s["refined_knnpool"]
    assert skew(rebalance.rebalance(b, graphs["ratio_knnpool"], "ratio")) < s["ratio_knnpool"]


def test_balls_give_the_same_lists(spark):
    rng = np.random.default_rng(4)
    x = rng.integers(0, 12, (900, 3)).astype(float)
    x[:200] = x[0]  # one very common vector
    v = vectors(spark, zip(range(900), x, strict=True))
    q = vectors(spark, [(5000 + i, r) for i, r in enumerate(rng.normal(size=(20, 3)) * 9)])
    rows = lambda f: sorted((r.src, r["rank"], r.dst, r.dist) for r in f.collect())
    for left in (v, q):
        assert rows(knn.pruned_knn(left, v, 7, 20, 64)) == rows(knn.sql_knn(left, v, 7))
    assert rows(knn.pruned_knn(v, v.limit(5), 7, 3, 64)) == rows(knn.sql_knn(v, v.limit(5), 7))


def test_ranges_number_rows_as_one_window_would(spark):
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    for n in (1, 7, 10, 23, 101):
        f = spark.createDataFrame([(i, float(i * 37 % 11)) for i in range(n)], "id long, c double").repartition(3)
        want = {r.id: (r.a - 1, r.d) for r in f.select("id", F.row_number().over(Window.orderBy("c", "id")).alias("a"), F.ntile(10).over(Window.orderBy("c", "id")).alias("d")).collect()}
        assert {r.id: r.at for r in topology.numbered(f, "c", "id").collect()} == {i: a for i, (a, _) in want.items()}
        assert {r.id: r.decile for r in intrinsic.deciles(f, "c", "id").collect()} == {i: d for i, (_, d) in want.items()}


def test_reach_has_no_limit_of_hops(spark):
    line = spark.createDataFrame([(i, i + 1) for i in range(90)] + [(91, 92)], "src long, dst long")
    seeds = spark.createDataFrame([(0,)], "node long")
    assert {r.node: r.hops for r in topology.reach(line, seeds).collect()} == {i: i for i in range(91)}
    assert {r.node for r in topology.reach(line, seeds, 5).collect()} == set(range(6))


def test_merge_and_backlinks_by_rule(spark):
    ids, x = cloud(160, 6, 13)
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    merged = builders.build_cells(v, "refined_knnpool", Params(most=8, pool=24), cells=4)
    h = heads(merged.toArrow())
    assert topology.reach(merged, search.entry_medoid(v)).count() == 160
    assert sum(len(r) > 8 for r in h.values()) <= 8 and all(i not in r for i, r in h.items())
    e = builders.build(v, "refined_knnpool", Params(most=6, pool=24))
    got, out = heads(topology.backlinks(e, 6, v, prune.strict()).toArrow()), heads(e.toArrow())
    d = prune.Distances(x)
    for i in range(160):
        pool = np.array(sorted(set(out.get(i, [])) | {j for j, r in out.items() if i in r}))
        want = pool if len(pool) <= 6 else builders._repruned(i, pool, d, prune.strict(), 6)
        assert sorted(got[i]) == sorted(want.tolist())


def test_updates_prune_every_touched_node(spark):
    from proxgraph.operators import maintain

    ids, x = cloud(120, 5, 17)
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    p = Params(most=6, pool=20)
    e = builders.build(v, "ratio_knnpool", p)
    gone = [3, 40, 77]
    left = v.where("id NOT IN (3, 40, 77)")
    got = heads(maintain.apply_updates(left, e, left.limit(0), spark.createDataFrame([(g,) for g in gone], "node long"), p).toArrow())
    out, d = heads(e.toArrow()), prune.Distances(x)
    for i in set(range(120)) - set(gone):
        pool = set(out[i]) - set(gone)
        for g in set(out[i]) & set(gone):
            pool |= set(out[g]) - set(gone) - {i}
        want = builders._repruned(i, np.array(sorted(pool)), d, prune.strict(), 6).tolist() if set(out[i]) & set(gone) else out[i]
        assert sorted(got[i]) == sorted(want)


def test_layered_search(spark):
    ids, x = cloud(200, 6, 19)
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    q = vectors(spark, [(1000 + i, r) for i, r in enumerate(np.random.default_rng(3).normal(size=(15, 6)))])
    p = Params(most=8)
    e = builders.build(v, "layered_occlusion", p).cache()
    assert e.agg({"layer": "max"}).first()[0] >= 1
    truth = knn.ground_truth(q, v, 5)
    wide, narrow = (search.layered(v, e, q, 5, w, p.most) for w in (10_000, 24))
    assert evaluate.recall(wide, truth, 5).agg({"recall": "avg"}).first()[0] >= 0.95  # the builder promises no way to every node
    assert evaluate.recall(narrow, truth, 5).agg({"recall": "avg"}).first()[0] >= 0.9
    both = search.layered(v, e, q, 5, (24, 10_000), p.most).cache()
    rows = lambda f: sorted((r.qid, r.rank, r.id, r.ndc, r.hops) for r in f.collect())
    assert rows(both.where("beam = 24")) == rows(narrow) and rows(both.where("beam = 10000")) == rows(wide)
    # One layer from one seed is the plain beam.
    t = e.where("layer = 0").toArrow()
    g = search.Graph.build(ids, x, t.column("src").to_numpy(), t.column("dst").to_numpy())
    assert search.layered_beam([g], x[5] + 0.1, 5, 12, 7) == (lambda: (setattr(g, "seeds", [7]), search.beam(g, x[5] + 0.1, 5, 12))[1])()


def test_rebalance_of_every_rule(spark):
    ids, x = cloud(140, 8, 23)
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    p = Params(most=8, pool=30)
    const = rebalance.Profile("const")
    for name in ("refined_knnpool", "ratio_knnpool", "relaxed_offset", "density_scaled"):
        e = builders.build(v, name, p)
        assert heads(rebalance.rebalance(v, e, rebalance.RULES[name], const, params=p).toArrow()) == heads(e.toArrow())
    e = builders.build(v, "ratio_knnpool", p)
    lists = knn.exact_knn(v, v, 30)
    assert heads(rebalance.rebalance(v, e, "ratio", params=p, lists=lists).toArrow()) == heads(rebalance.rebalance(v, e, "ratio", params=p).toArrow())
    for name in ("refined_knnpool", "ratio_knnpool", "relaxed_offset"):
        again = rebalance.rebalance(v, builders.build(v, name, p), rebalance.RULES[name], params=p)
        assert heads(rebalance.built_and_rebalanced(v, name, params=p).toArrow()) == heads(again.toArrow())
    joined = rebalance.rebalance(v, e, "ratio", params=p, connect=True)
    assert topology.reach(joined, search.entry_medoid(v)).count() == 140
    assert min(map(len, heads(rebalance.rebalance(v, e, "strict", params=p, fill=True, pool="search").toArrow()).values())) >= 4
    for bad in ({"kind": "unheard"}, {"pool": "unheard"}, {"on": "unheard"}):
        with pytest.raises((ValueError, KeyError)):
            rebalance.rebalance(v, e, **({"kind": "ratio"} | bad))


def test_restarts_find_at_least_as_much():
    ids, x = cloud(150, 6, 29)
    t = builders.flat_kernel(ids, x, Params(most=4))
    g = search.Graph.build(ids, x, t.column("src").to_numpy(), t.column("dst").to_numpy())
    g.seeds = [builders.medoid(x)]
    more = 0
    for q in np.random.default_rng(9).normal(size=(30, 6)):
        plain = search.beam(g, q, 5, 8)
        assert search.beam(g, q, 5, 8, adaptive=search.Adaptive(0.0, 4, 1.0, 5)) == plain
        far = search.beam(g, q, 5, 8, adaptive=search.Adaptive(0.01, 2, 1.0, 5))
        exact = set(np.argsort(((x - q) ** 2).sum(1))[:5].tolist())
        more += len(exact & {r for _, r in far[0]}) - len(exact & {r for _, r in plain[0]})
    assert more > 0


def test_cost_measures_and_predictions(spark):
    sweep = spark.createDataFrame([(1, 10, 0.5, 20), (1, 20, 1.0, 40), (2, 10, 0.9, 30), (2, 20, 0.9, 60)], "qid long, beam int, recall double, ndc long")
    assert {r.qid: (r.beam, r.cost, r.reached) for r in evaluate.cost_to_recall(sweep, 0.99).collect()} == {1: (20, 40, True), 2: (None, None, False)}
    table = spark.createDataFrame([(1.0, 9.0), (2.0, 7.0), (2.0, 5.0), (4.0, 1.0), (None, 3.0)], "x double, y double")
    row = evaluate.rank_correlation(table, "x", "y").first()
    assert row.n == 4 and math.isclose(row.rho, -0.948683, abs_tol=1e-6)
    rng = np.random.default_rng(5)
    f = rng.normal(size=(60, 4))
    rows = spark.createDataFrame([(i, *map(float, r), float(r @ [3, -2, 0.5, 7] + 11)) for i, r in enumerate(f)], "qid long, f0 double, f1 double, f2 double, f4 double, ndc double")
    weights = evaluate.fit_cost(rows)
    assert np.allclose(weights, [3, -2, 0.5, 7, 11], atol=1e-4)
    predicted = evaluate.predicted_cost(rows, weights)
    assert all(abs(r.predicted - r.ndc) < 1e-3 for r in predicted.collect())
    beams = evaluate.assign_beams(predicted, (10, 20, 40)).join(predicted, "qid").collect()
    assert [sum(r.beam == b for r in beams) for b in (10, 20, 40)] == [20, 20, 20] and max(r.ndc for r in beams if r.beam == 10) <= min(r.ndc for r in beams if r.beam == 40)


def test_sweeps_measure_as_single_runs_do(spark):
    ids, x = cloud(100, 5, 31)
    v = vectors(spark, zip(ids.tolist(), x, strict=True))
    q = vectors(spark, [(1000 + i, r) for i, r in enumerate(np.random.default_rng(1).normal(size=(8, 5)))])
    nodes, truth = search.packed(v, builders.build(v, "ratio_knnpool", Params(most=6)), search.entry_medoid(v)), knn.ground_truth(q, v, 4)
    swept = evaluate.sweep_costs(search.sweep(nodes, q, 4, (5, 9)), truth, 4)
    for w in (5, 9):
        one = {r.qid: (r.recall, r.ndc, r.hops, r.adr) for r in evaluate.costs(search.sharded(nodes, q, 4, w), truth, 4).collect()}
        assert {r.qid: (r.recall, r.ndc, r.hops, r.adr) for r in swept.where(f"beam = {w}").collect()} == one


@pytest.mark.parametrize("name", ["knn_approx", "search_sharded", "quantised_recall"])
def test_recall_of_approximate_ways(spark, name):
    from proxgraph import registry

    row = registry.QUERIES[name](spark, "/root/testdata/sf0.01").first().asDict()
    assert row.get("recall", row.get("edge_recall")) >= 0.9


def test_sweep_rows_are_stored(spark):
    from proxgraph.plans import measures

    runs = measures._sweep(spark, "/root/testdata/sf0.001", "radial64", ("flat_knn", "ratio_knnpool"), (10, 20))
    assert {(r.algo, r.beam) for r in runs.select("algo", "beam").distinct().collect()} == {(a, w) for a in ("flat_knn", "ratio_knnpool") for w in (10, 20)}
    assert "Exchange" not in runs._jdf.queryExecution().executedPlan().toString()


def test_the_full_matrix_has_every_set(spark, monkeypatch):
    from proxgraph.plans import measures

    seen = []

    def sweep(spark, sf_dir, name, kinds, beams):
        seen.append((name, kinds, beams))
        return spark.createDataFrame([("flat_knn", 10, "OQ", 1, 0.5, 3, 2, 1.0)], "algo string, beam int, cls string, qid long, recall double, ndc long, hops long, adr double")

    monkeypatch.setattr(measures, "_sweep", sweep)
    got = measures.QUERIES["w_full_matrix"](spark, "nowhere")
    assert [s[0] for s in seen] == list(measures.TABLE_SETS) and len(set(measures.TABLE_SETS)) == 8
    assert all(set(s[1]) == set(measures.ALL_BUILDERS) and s[2] == (10, 40, 160) for s in seen)
    assert {r.dataset for r in got.select("dataset").distinct().collect()} == set(measures.TABLE_SETS)
