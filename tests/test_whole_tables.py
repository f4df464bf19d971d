"""Sets and joins cover their whole tables: small fixtures with ids on both sides of every former cut, against brute force."""

import hashlib

import numpy as np


def write(spark, folder, **tables):
    for name, (schema, rows) in tables.items():
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


def word_counts(text):
    out = [0] * 256
    for w in text.split():
        out[hashlib.md5(w.encode()).digest()[0]] += 1
    return out


def test_sets_hold_ids_beyond_two_thousand(spark, tmp_path):
    from proxgraph.plans import measures
    from proxgraph.sources.sets import load

    rng = np.random.default_rng(3)
    texts = {i: " ".join(f"w{rng.integers(40)}" for _ in range(30)) for i in range(1990, 2021)}
    lines = [(k, float(q), 0.05, 0.02) for k in (1, 1999, 2000, 50_001) for q in (3, 4)]
    sf = write(
        spark, tmp_path / "sf",
        documents=("doc_id long, text string", list(texts.items())),
        part=("p_partkey long, p_size int, p_retailprice double", [(k, 25, 1250.0) for k in (1, 1999, 2000, 30_000)]),
        lineitem=("l_orderkey long, l_quantity double, l_discount double, l_tax double", lines),
    )
    assert {r.id: r.vec for r in load(spark, sf, "part2").collect()} == dict.fromkeys((1, 1999, 2000, 30_000), [0.5, 0.5])
    assert {r.id: r.vec for r in load(spark, sf, "order4").collect()} == dict.fromkeys((1, 1999, 2000, 50_001), [7.0, 2.0, 10.0, 4.0])
    want = {i: word_counts(t) for i, t in texts.items()}
    assert {r.id: r.vec for r in load(spark, sf, "doc_count256").collect()} == want
    assert {r.id for r in load(spark, sf, "doc_unit256").collect()} == set(texts)
    assert {r.id for r in measures.QUERIES["doc_vectors"](spark, sf).collect()} == set(texts)
    base = {i: np.array(v, float) for i, v in want.items() if i % 5}
    near = {(i, r, j) for i, x in base.items() for r, (_, j) in enumerate(sorted((float(np.sqrt(((x - y) ** 2).sum())), j) for j, y in base.items() if j != i)[:5], 1)}
    assert {(r.src, r["rank"], r.dst) for r in measures.QUERIES["doc_knn"](spark, sf).collect()} == near


def test_joins_cover_both_whole_tables(spark, tmp_path):
    from proxgraph.plans.relational import QUERIES

    customers = [(c, 100.0 * c, c % 3) for c in range(1, 8)]
    suppliers = [(s, 150.0 * s, s % 3) for s in range(1, 5)]
    orders = [(o, o % 9, 10.0 * o, "1-URGENT") for o in range(1, 20)]
    lines = [(o, n, 1.0) for o in range(1, 20) for n in (1, 2)]
    events = [(e, 10.0 + e) for e in range(1, 13)]
    parts = [(e, 910.0 + e + 0.01) for e in range(1, 13)]
    vecs = {i: [float(i * i % 101)] * 8 for i in range(40, 70)}
    sf = write(
        spark, tmp_path / "sf",
        customer=("c_custkey long, c_acctbal double, c_nationkey int", customers),
        supplier=("s_suppkey long, s_acctbal double, s_nationkey int", suppliers),
        orders=("o_orderkey long, o_custkey long, o_totalprice double, o_orderpriority string", orders),
        lineitem=("l_orderkey long, l_linenumber int, l_extendedprice double", lines),
        events=("event_id long, value double", events),
        part=("p_partkey long, p_retailprice double", parts),
        embeddings=("vec_id long, embedding array<float>", list(vecs.items())),
    )
    rows = lambda name, *cols: {tuple(r[c] for c in cols) for r in QUERIES[name](spark, sf).collect()}
    known = {c for c, *_ in customers}
    inner = {(c, o) for o, c, *_ in orders if c in known}
    left, right = {(c, None) for c in known - {c for c, _ in inner}}, {(None, o) for o, c, *_ in orders if c not in known}
    for kind, want in (("inner", inner), ("left", inner | left), ("right", inner | right), ("full", inner | left | right)):
        assert rows(f"join_{kind}", "c_custkey", "o_orderkey") == want
    for kind in ("broadcast", "sortmerge", "shuffle_hash"):
        assert rows(f"join_{kind}", "l_orderkey", "l_linenumber") == {(o, n) for o, n, _ in lines}
    assert rows("join_range", "event_id", "p_partkey") == {(e, e) for e, _ in events}
    assert rows("join_theta_nested_loop", "s_suppkey", "c_custkey") == {(s, c) for s, sa, sn in suppliers for c, ca, cn in customers if sa > ca and sn != cn}
    dist = lambda i, j: sum((x - y) ** 2 for x, y in zip(vecs[i], vecs[j], strict=True)) ** 0.5
    want = {(q, b, r) for q in vecs if q % 5 == 0 for r, (_, b) in enumerate(sorted((dist(q, b), b) for b in vecs if b % 5)[:3], 1)}
    assert rows("join_lateral_topk", "qid", "id", "rank") == want
