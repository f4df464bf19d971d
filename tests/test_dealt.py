"""A large cell dealt to tasks gives what the task of a whole cell gives, to the last bit."""

import numpy as np
import pytest

from proxgraph.operators import builders, dealt, dealt_builders, prune, rebalance, search
from proxgraph.operators.builders import Params


def cell_of(spark, n=360, d=8, seed=0):
    x = np.random.default_rng(seed).normal(size=(n, d))
    x[50:56] = x[3]  # copies
    ids = np.arange(n) * 3 + 1
    return ids, x, spark.createDataFrame([(int(i), r.tolist()) for i, r in zip(ids, x, strict=True)], "id long, vec array<double>")


@pytest.fixture
def small_steps(monkeypatch):
    monkeypatch.setattr(dealt, "STEP", 150)
    monkeypatch.setattr(dealt_builders, "ALONE", 64)
    monkeypatch.setattr(prune.Distances, "WHOLE", 100)


def rows(t, names=("src", "dst", "dist", "rank")):
    return sorted(zip(*[t.column(c).to_pylist() for c in names], strict=True))


def test_a_large_cell_is_dealt(spark, small_steps, monkeypatch):
    _, _, v = cell_of(spark)
    spans = []
    ranges = dealt.Cell.ranges
    monkeypatch.setattr(dealt.Cell, "ranges", lambda self, work, schema, step=None, rows=None: (spans.append(step or dealt.STEP), ranges(self, work, schema, step, rows))[1])
    builders.build(v, "relaxed_ratio")
    assert spans.count(150) == 5 and spans.count(360) == 1  # all but the draw of the random graph


@pytest.mark.parametrize("name", list(dealt_builders.BUILDERS))
def test_builders(spark, small_steps, name):
    ids, x, v = cell_of(spark)
    for p in (Params(), Params(most=6, pool=20, beam=12, exchange=True, hub_quantile=0.9)):
        got = builders.build(v, name, p)
        names = ("src", "dst", "dist", "rank", "layer") if name == "layered_occlusion" else ("src", "dst", "dist", "rank")
        want = builders.layered_kernel(ids, x, p) if name == "layered_occlusion" else builders.KERNELS[name](ids, x, p)
        assert rows(got.toArrow(), names) == rows(want, names)


def test_rebalance(spark, small_steps, monkeypatch):
    ids, x, v = cell_of(spark)
    p = Params(most=6, pool=20, beam=12)
    for kind, name, more in (
        ("ratio", "ratio_knnpool", {}), ("ratio", "ratio_knnpool", {"pool": "two_hop"}), ("ratio", "ratio_knnpool", {"pool": "out", "on": "source"}), ("strict", "refined_knnpool", {"pool": "search", "connect": True}),
        ("strict", "refined_knnpool", {"fill": True}), ("scaled", "density_scaled", {}), ("offset", "relaxed_offset", {"rounds": 2, "guard": 0.05}), ("ratio", "ratio_knnpool", {"profile": rebalance.Profile("shuffled")}),
    ):
        e = builders.build(v, name, p).cache()
        got = rows(rebalance.rebalance(v, e, kind, params=p, **more).toArrow())
        with monkeypatch.context() as m:
            m.setattr(prune.Distances, "WHOLE", 4096)
            assert got == rows(rebalance.rebalance(v, e, kind, params=p, **more).toArrow())


def test_searches_in_step(spark):
    ids, x, v = cell_of(spark)
    queries = np.random.default_rng(1).normal(size=(30, 8))
    q = spark.createDataFrame([(5000 + i, r.tolist()) for i, r in enumerate(queries)], "id long, vec array<double>")
    t = builders.rule_kernel(ids, x, Params(), "ratio")
    g = search.Graph.build(ids, x, t.column("src").to_numpy(), t.column("dst").to_numpy())
    g.seeds = [builders.medoid(x)]
    nodes = search.packed(v, spark.createDataFrame(t.to_pandas()), search.entry_medoid(v))
    for width in (5, 12, 10_000):
        want, steps = [], []
        for i, one in enumerate(queries):
            trace = []
            found, ndc, raw, hops = search.beam(g, one, 5, width, trace=trace)
            want += [(5000 + i, r, int(ids[row]), d, ndc, raw, hops) for r, (d, row) in enumerate(found, 1)]
            steps += [(5000 + i, s, int(ids[row]), d, int(ids[p]) if p >= 0 else None, n) for s, row, d, p, n in trace]
        assert sorted(tuple(r)[:7] for r in search.sharded(nodes, q, 5, width).collect()) == want
        assert sorted(map(tuple, search.traced(nodes, q, 5, width).collect()), key=lambda r: r[:2]) == steps


def test_lists_with_a_held_side(spark):
    from proxgraph.operators import knn

    ids, x, v = cell_of(spark, 150, 9)
    for left in (v, v.where("id % 5 = 0").unionByName(spark.createDataFrame([(9000, [0.1] * 9)], v.schema))):
        for k in (4, 149):
            assert rows(knn.exact_knn(left, v, k, block=64).toArrow()) == rows(knn.sql_knn(left, v, k).toArrow())
    # A bound of the bytes held: beyond it the grid of blocks.
    assert rows(knn.held_knn(v, v, 5).toArrow()) == rows(knn.exact_knn(v, v, 5).toArrow())


def test_range_search_and_lateral_top_k(spark, tmp_path):
    """Plans without a nested loop of the queries and the base; the same rows as brute force."""
    from proxgraph.operators import knn
    from proxgraph.plans.relational import QUERIES

    ids, x, v = cell_of(spark, 130, 8)
    spark.createDataFrame([(int(i), [float(a) for a in r]) for i, r in zip(ids, x, strict=True)], "vec_id long, embedding array<double>").coalesce(1).write.parquet(f"{tmp_path}/embeddings.parquet")
    far = {(int(a), int(b)): float(np.sqrt(np.cumsum((x[i] - x[j]) ** 2)[-1])) for i, a in enumerate(ids) for j, b in enumerate(ids)}
    for block in (7, 4096):
        got = {(r.src, r.dst): r.dist for r in knn.within(v, v, 2.5, block).collect()}
        assert got == {p: d for p, d in far.items() if d < 2.5}
    for name in ("filter_vector_predicates", "join_lateral_topk"):
        df = QUERIES[name](spark, str(tmp_path))
        assert "BroadcastNestedLoopJoin" not in df._jdf.queryExecution().executedPlan().toString().replace("BuildRight, Cross", "") and "CartesianProduct" not in df._jdf.queryExecution().executedPlan().toString()
    want = {(q, b, r) for q in ids.tolist() if q % 5 == 0 for r, (_, b) in enumerate(sorted((far[q, b], b) for b in ids.tolist() if b % 5)[:3], 1)}
    assert {tuple(r) for r in QUERIES["join_lateral_topk"](spark, str(tmp_path)).collect()} == want
    want = {(q, b, round(d, 6)) for (q, b), d in far.items() if q % 5 == 0 and b % 5 and d < 1.2}
    assert {tuple(r) for r in QUERIES["filter_vector_predicates"](spark, str(tmp_path)).collect()} == want


def test_the_recursive_query_reads_the_orders(spark, tmp_path):
    from proxgraph.plans.relational import QUERIES

    # Keys 2 and 11 are missing, so their nodes and all below are not there.
    keys = [k for k in range(1, 40) if k not in (2, 11)]
    spark.createDataFrame([(k,) for k in keys], "o_orderkey long").coalesce(1).write.parquet(f"{tmp_path}/orders.parquet")
    want, now, hops = {}, [1], 0
    while now and hops <= 8:
        want[hops] = len(now)
        now, hops = [c for n in now for c in (2 * n + 1, 2 * n + 2) if c in keys], hops + 1
    assert {r.hops: r.nodes for r in QUERIES["cte_recursive"](spark, str(tmp_path)).collect()} == want


def test_a_beam_as_wide_as_the_graph_is_a_scan_of_what_it_reaches():
    ids = np.arange(80)
    x = np.random.default_rng(5).integers(0, 4, (80, 3)).astype(float)  # many ties
    t = builders.rule_kernel(ids, x, Params(most=4, pool=10), "strict")
    g = search.Graph.build(ids, x, t.column("src").to_numpy(), t.column("dst").to_numpy())
    g.seeds = [7]
    rows = search.reached(g)
    assert 1 < len(rows) < 80
    for q in np.random.default_rng(6).integers(0, 4, (20, 3)).astype(float):
        for k in (1, 9, 80):
            assert search.nearest_of(x, rows, (x[rows] ** 2).sum(1), q, k) == search.beam(g, q, k, 100_000)[0]


def test_wide_beams_of_many_queries(monkeypatch):
    """As the kernel finds one by one, and with it only where a beam of ``WIDE`` has missed something."""
    rng = np.random.default_rng(5)
    x = rng.integers(0, 6, (300, 3)).astype(float)
    src, dst = np.divmod(np.unique(np.repeat(np.arange(300), 3) * 300 + rng.integers(0, 290, 900)), 300)
    g = search.Graph.build(np.arange(300), x, src, dst)
    g.seeds = [7]
    q = np.random.default_rng(6).normal(size=(40, 3)) * 2
    beam, calls = search.beam, []
    monkeypatch.setattr(search, "WIDE", 80)
    monkeypatch.setattr(search, "beam", lambda *a: (calls.append(1), beam(*a))[1])
    for k, width in ((1, 8), (5, 90), (9, 120), (9, 200), (5, 100_000), (300, 100_000), (0, 9)):
        assert search.beam_or_nearest(g, q, k, width) == [beam(g, one, k, width)[0] for one in q]
    assert 0 < len(calls) < 120


def test_lost_rows_meet_few_distances(monkeypatch):
    rng = np.random.default_rng(0)
    for x in (rng.integers(0, 5, (700, 3)).astype(float), rng.normal(size=(700, 32)), rng.normal(size=(200, 4)) * 1e20):
        n, most = len(x), 4
        lists = [np.setdiff1d(rng.integers(max(0, i - 20), min(n, i + 20), rng.integers(0, most + 1)), [i]) for i in range(n)]
        want = builders.attach([v.copy() for v in lists], prune.Distances(x), 3, most)
        for room in (1, 1 << 23):
            pairs = []
            plain = dealt.Measure.plain
            with monkeypatch.context() as m:
                m.setattr(dealt_builders, "BOUNDS", room)
                m.setattr(dealt.Measure, "plain", lambda self, a, b: (pairs.append(len(a)), plain(self, a, b))[1])
                got = dealt_builders.attached([v.copy() for v in lists], x, 3, most)
            assert [v.tolist() for v in got] == [v.tolist() for v in want]
            assert len(pairs) > 5 and (n < 700 or sum(pairs) < 60 * len(pairs))


def test_lists_beside_all_pairs():
    """The bounds of single precision lose nothing: copies, ties, far points, lengths beyond it, no numbers, and distances scaled by a side."""
    rng = np.random.default_rng(8)
    x = rng.integers(0, 3, (300, 6)).astype(float)
    far = np.concatenate([rng.normal(size=(300, 6)), rng.normal(size=(20, 6)) * 1e9, rng.normal(size=(20, 6)) * 1e-12 + 5])
    for v in (x, far, far * 1e20, np.where(rng.random(far.shape) < 0.001, np.nan, far)):
        n = len(v)
        for measure in (dealt.Measure(v), dealt.Measure(v, rng.uniform(0.01, 9, n))):
            own = np.arange(5, 60)
            d = np.stack([measure(np.full(n, i), np.arange(n)) for i in own])
            d[np.arange(len(own)), own] = np.inf
            want = np.argsort(d, axis=1, kind="stable")[:, :7]
            got = dealt.nearest(v[own], own, v, np.arange(n), 7, lambda r, c: measure(own[r], c), measure.widen, block=64)
            assert (got[1].reshape(-1, 7) == want).all() or np.isnan(v).any()
            assert np.array_equal(got[2].reshape(-1, 7), np.take_along_axis(d, want, 1), equal_nan=True)


def test_distances_of_few_pairs_are_added_from_left_to_right():
    x = np.random.default_rng(3).normal(size=(40, 64))
    for many in (1, 2, 3, 17, 1024, 1025):
        a, b = np.random.default_rng(many).integers(0, 40, (2, many))
        want = np.sqrt(np.cumsum((x[a] - x[b]) ** 2, axis=1)[:, -1])
        assert (dealt.between_rows(x, a, x, b) == want).all()


def test_a_list_pass_computes_few_distances(monkeypatch):
    """Only what can be among the nearest gets its distance in double precision: before, some four times as many pairs."""
    x = np.random.default_rng(2).normal(size=(6000, 8))
    pairs, plain = [], dealt.between_rows
    monkeypatch.setattr(dealt, "between_rows", lambda x, a, y, b: pairs.append(len(a)) or plain(x, a, y, b))
    dealt.row_lists(dealt.Measure(x), 0, 256, 32)
    assert sum(pairs) < 1.2 * 256 * 32


def test_pruning_computes_few_distances(monkeypatch):
    """Inner products decide which candidates are occluded; before, every pair that was met was computed."""
    x = np.random.default_rng(4).normal(size=(500, 8))
    rows, dist = dealt.row_lists(dealt.Measure(x), 0, 200, 40)
    want = [prune.occlude(i, rows[i], dist[i], prune.Distances(x), prune.strict(), 16) for i in range(200)]
    pairs, plain = [], dealt.between_rows
    monkeypatch.setattr(dealt, "between_rows", lambda x, a, y, b: pairs.append(len(a)) or plain(x, a, y, b))
    kept = dealt.occlude_many(rows, dist, dealt.Measure(x), prune.strict(), 16)
    assert [np.flatnonzero(k).tolist() for k in kept] == [w.tolist() for w in want] and sum(pairs) < 20


def test_reach_in_one_task_and_in_rounds(spark, monkeypatch):
    """A graph that a task can hold is walked without rounds of jobs; both ways give the same hops."""
    from proxgraph.operators import topology

    pairs = {(int(a), int(b)) for a, b in np.random.default_rng(6).integers(0, 120, (160, 2))} | {(i, i + 1) for i in range(200, 209)}
    edges, seeds = spark.createDataFrame(sorted(pairs), "src long, dst long"), spark.createDataFrame([(0,), (200,), (999,)], "node long")
    for hops in (None, 3):
        checkpoints, pinned = [], topology.pinned
        with monkeypatch.context() as m:
            m.setattr(topology, "pinned", lambda df: checkpoints.append(1) or pinned(df))
            got = {tuple(r) for r in topology.reach(edges, seeds, hops).collect()}
        assert not checkpoints
        with monkeypatch.context() as m:
            m.setattr(topology, "HELD", 0)
            assert got == {tuple(r) for r in topology.reach(edges, seeds, hops).collect()}


def test_a_wide_pool_widens_few(monkeypatch):
    """Pools of like size are pruned together; before, one wide pool padded all that shared its step."""
    x = np.random.default_rng(9).normal(size=(900, 5))
    m, own = dealt.Measure(x), np.arange(40)
    row = np.concatenate([np.repeat(own[:7], 12), np.full(600, 7), np.repeat(own[8:], 12)])
    head = np.concatenate([np.random.default_rng(i).integers(0, 900, 600 if i == 7 else 12) for i in range(40)])
    widths, plain = [], dealt.occlude_many
    monkeypatch.setattr(dealt, "TOGETHER", 10)
    monkeypatch.setattr(dealt, "occlude_many", lambda pools, *more: widths.append(pools.shape[1]) or plain(pools, *more))
    got = dealt.repruned(row, head, own, m, prune.ratio(1.2), 8)
    want = [builders._repruned(i, np.unique(head[row == i]), prune.Distances(x), prune.ratio(1.2), 8) for i in range(40)]
    assert [g.tolist() for g in got] == [w.tolist() for w in want] and sum(w > 12 for w in widths) == 1


@pytest.mark.parametrize("ties", (True, False))
def test_one_walk_gives_every_beam(ties, monkeypatch):
    """A search of several beams takes the steps of the widest only, and gives each what it finds and costs alone."""
    rng = np.random.default_rng(1)
    x = rng.integers(0, 5, (300, 4)).astype(float) if ties else rng.normal(size=(300, 16))
    src, dst = np.divmod(np.unique(np.repeat(np.arange(300), 5) * 300 + rng.integers(0, 300, 1500)), 300)
    g = search.Graph.build(np.arange(300), x, src, dst)
    g.seeds = [1, 5, 9]
    q = rng.normal(size=(30, x.shape[1])) * 2
    walks, many = [], search.beam_many
    monkeypatch.setattr(search, "beam_many", lambda *a, **k: (walks.append(a[4]), many(*a, **k))[1])
    widths = (40, 5, 20, 2, 1000, 20)
    got = search._walked(dealt.Rows.of_graph(g), x, q, np.tile(g.seeds, (len(q), 1)), 10, widths)
    assert walks == [300]
    for width, columns in zip(widths, got, strict=True):
        want = []
        for i, one in enumerate(q):
            found, ndc, raw, hops = search.beam(g, one, 10, width)
            want += [(i, rank, row, dist, ndc, raw, hops) for rank, (dist, row) in enumerate(found, 1)]
        assert list(zip(*[c.tolist() for c in columns[:7]], strict=True)) == want


def test_a_worker_keeps_what_its_last_tasks_read(monkeypatch):
    reads = []
    read = lambda path: (reads.append(path), np.zeros(100))[1]
    monkeypatch.setattr(dealt, "KEPT", 2000)
    monkeypatch.setattr(dealt, "_held", {})
    dealt._process().held.clear()
    dealt.held("a", read)
    monkeypatch.setattr(dealt, "_held", {})  # as in a new task
    dealt.held("a", read)
    assert reads == ["a"]
    monkeypatch.setattr(dealt, "_held", {})
    for path in "bcde":
        dealt.held(path, read)
    assert "a" not in dealt._process().held and set("bcde") <= set(dealt._process().held)
    dealt._process().held.clear()
