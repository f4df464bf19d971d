"""The driver's contract: names, schemas, and a sample of queries against their SQL."""

import math

import pytest

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def value(v):
    return None if isinstance(v, float) and math.isnan(v) else float(f"{v:.9g}") if isinstance(v, float) else v if isinstance(v, (int, bool, type(None))) else str(v)


def compare(spark, frame, sql):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    r = con.execute(sql)
    names = [c[0] for c in r.description]
    rows = r.fetchall()
    assert sorted(names) == sorted(frame.columns)
    order = sorted(names)
    got = sorted((tuple(value(x[c]) for c in order) for x in frame.collect()), key=repr)
    want = sorted((tuple(value(x[names.index(c)]) for c in order) for x in rows), key=repr)
    assert got == want


@pytest.mark.parametrize("name", ["k_occurrence", "build_density_scaled", "search_beam", "rebalance_step", "join_asof", "agg_collect", "bfs_hops", "st_degree_state", "graph_source"])
def test_against_sql(spark, name):
    from proxgraph import registry

    compare(spark, registry.QUERIES[name](spark, SF), registry.ORACLES[name])


def test_entry_and_registry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 6
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_plans(spark):
    """Columns are pruned, filters pushed, and group limits placed on both sides of the shuffle."""
    from proxgraph import registry

    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    pushed = plan(registry.QUERIES["scan_pushed"](spark, SF))
    assert "PushedFilters: [IsNotNull(l_shipdate), IsNotNull(l_quantity), GreaterThanOrEqual(l_shipdate" in pushed
    assert "ReadSchema: struct<l_orderkey:bigint,l_linenumber:int,l_quantity:double,l_shipdate:" in pushed
    assert "ReadSchema: struct<vec_id:bigint,label:int>" in plan(registry.QUERIES["scan_projected"](spark, SF))
    assert plan(registry.QUERIES["topk_per_group"](spark, SF)).count("WindowGroupLimit") == 2
    assert "BroadcastHashJoin" in plan(registry.QUERIES["join_broadcast"](spark, SF))
