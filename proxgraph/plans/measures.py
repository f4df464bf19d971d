"""Registered queries of methods, measures and workloads over the vector sets, each with its DuckDB form where SQL has one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from proxgraph.functions.distance import dot, l2, to_mips, to_unit
from proxgraph.operators import builders, evaluate, intrinsic, knn, maintain, prune, rebalance, search, theory, topology
from proxgraph.operators.builders import Params
from proxgraph.operators.dealt import at_once
from proxgraph.plans import sqlgraph
from proxgraph.sources.sets import base_of, load, queries_of, sql_knn, sql_with, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
SETS = ("raw64", "prefix_32", "radial64", "part2", "order4", "user8")
#: Sets of the tables of data sets: those above and the two that stand for text embeddings.
TABLE_SETS = (*SETS, "doc_count256", "doc_unit256")
HUBBY = ("raw64", "prefix_32", "radial64")
#: Builders whose pools come from searches, which SQL cannot rebuild.
SEARCHED = ("layered_occlusion", "refined_occlusion", "relaxed_ratio")
#: The six builders that are rebalanced, and the six with the control.
SIX = (*SEARCHED, "relaxed_offset", "budgeted_exchange", "density_scaled")
SEVEN = ("flat_knn", *SIX)
#: Builders that SQL can rebuild edge by edge.
SQL_BUILDERS = ("flat_knn", "refined_knnpool", "ratio_knnpool", "relaxed_offset", "density_scaled", "budgeted_exchange")
ALL_BUILDERS = ("flat_knn", "layered_occlusion", "refined_occlusion", "relaxed_ratio", "relaxed_offset", "density_scaled", "budgeted_exchange", "uniform_random")


def query(oracle: str | None = None, name: str | None = None):
    def register(f):
        key = name or f.__name__
        QUERIES[key] = f
        if oracle:
            ORACLES[key] = oracle
        return f

    return register


def round6(df: DataFrame, *columns: str) -> DataFrame:
    for c in columns:
        df = df.withColumn(c, F.round(c, 6))
    return df


def parts(spark, sf_dir, name):
    s = load(spark, sf_dir, name)
    return base_of(s), queries_of(s)


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def sql_union(items: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({i})" for i in items)


# --- vectors and neighbours -------------------------------------------------------------------------------------------


@query("SELECT a.vec_id AS a, b.vec_id AS b, round(list_distance(list_transform(a.embedding, lambda x: x::DOUBLE), list_transform(b.embedding, lambda x: x::DOUBLE)), 6) AS dist FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def dist_pairs(spark, sf_dir):
    s = load(spark, sf_dir, "raw64")
    return s.select(F.col("id").alias("a"), F.col("vec").alias("x")).join(s.select(F.col("id").alias("b"), F.col("vec").alias("y")), F.col("b") == F.col("a") + 1).select("a", "b", F.round(l2("x", "y"), 6).alias("dist"))


@query(sql_with("radial64") + "SELECT qid, rank, id FROM (SELECT q.id AS qid, b.id, row_number() OVER (PARTITION BY q.id ORDER BY list_inner_product(q.vec, b.vec) / (sqrt(list_inner_product(q.vec, q.vec)) * sqrt(list_inner_product(b.vec, b.vec))) DESC, b.id)::INTEGER AS rank FROM q, b) WHERE rank <= 5")
def metric_cosine_topk(spark, sf_dir):
    b, q = parts(spark, sf_dir, "radial64")
    return knn.ground_truth(to_unit(q), to_unit(b), 5).select("qid", "rank", "id")


@query(sql_with("radial64") + "SELECT qid, rank, id FROM (SELECT q.id AS qid, b.id, row_number() OVER (PARTITION BY q.id ORDER BY list_inner_product(q.vec, b.vec) DESC, b.id)::INTEGER AS rank FROM q, b) WHERE rank <= 5")
def metric_mips_topk(spark, sf_dir):
    b, q = parts(spark, sf_dir, "radial64")
    lb, lq = to_mips(b, q)
    return knn.ground_truth(lq, lb, 5).select("qid", "rank", "id")


for _k in (10, 32):

    @query(sql_with("prefix_32", sql_knn(_k)) + "SELECT src, dst, rank, round(dist, 6) AS dist FROM knn", f"knn_exact_{_k}")
    def _knn_exact(spark, sf_dir, k=_k):
        b, _ = parts(spark, sf_dir, "prefix_32")
        return round6(knn.exact_knn(b, b, k), "dist").select("src", "dst", "rank", "dist")


@query(sql_with("user8", sql_knn(5)) + "SELECT src, dst, rank, round(dist, 6) AS dist FROM knn")
def knn_window_form(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "user8")
    return round6(knn.sql_knn(b, b, 5), "dist").select("src", "dst", "rank", "dist")


for _k in (1, 10, 100):

    @query(sql_with("radial64", sql_knn(_k, "gt", "q", "b")) + "SELECT src AS qid, rank, dst AS id, round(dist, 6) AS dist FROM gt", f"ground_truth_k{_k}")
    def _truth(spark, sf_dir, k=_k):
        b, q = parts(spark, sf_dir, "radial64")
        return round6(knn.ground_truth(q, b, k), "dist")


@query()
def knn_approx(spark, sf_dir):
    """Share of the exact lists that overlapping cells and one refinement round find."""
    b, _ = parts(spark, sf_dir, "prefix_32")
    got, exact = knn.approx_knn(b, 10, cells=4, overlap=2), knn.exact_knn(b, b, 10)
    return exact.select("src", "dst").join(got.select("src", "dst", F.lit(1).alias("hit")), ["src", "dst"], "left").agg(F.count(F.lit(1)).alias("edges"), (F.sum(F.coalesce("hit", F.lit(0))) / F.count(F.lit(1))).alias("edge_recall"))


@query(sql_with("doc_count256", sql_knn(5)) + "SELECT src, dst, rank, round(dist, 6) AS dist FROM knn")
def doc_knn(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "doc_count256")
    return round6(knn.exact_knn(b, b, 5), "dist").select("src", "dst", "rank", "dist")


@query(sql_with("doc_count256") + "SELECT id, list_sum(vec)::BIGINT AS words, len(list_filter(vec, lambda x: x > 0))::BIGINT AS buckets FROM s")
def doc_vectors(spark, sf_dir):
    s = load(spark, sf_dir, "doc_count256")
    return s.select("id", F.aggregate("vec", F.lit(0.0).cast("double"), lambda a, x: a + x).cast("long").alias("words"), F.size(F.filter("vec", lambda x: x > 0)).cast("long").alias("buckets"))


# --- degrees and skewness -----------------------------------------------------------------------------------------------


def flat_edges(spark, sf_dir, name, k=10):
    b, _ = parts(spark, sf_dir, name)
    return knn.exact_knn(b, b, k), b


@query(sql_with("radial64", sql_knn(10)) + "SELECT b.id AS node, count(k.src) AS indeg FROM b LEFT JOIN knn k ON k.dst = b.id GROUP BY b.id")
def k_occurrence(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "radial64")
    return topology.in_degree(e, b)


def _skew_query(trim):
    def run(spark, sf_dir):
        out = []
        for name in SETS:
            e, b = flat_edges(spark, sf_dir, name)
            out.append(topology.skewness(topology.histogram(topology.in_degree(e, b)), trim).withColumn("dataset", F.lit(name)))
        return round6(union(out), "mean", "sd", "skew")

    return run


def _skew_sql(trim):
    one = [sql_with(n, sql_knn(10), sqlgraph.degrees("knn")) + f"SELECT dataset, n, round(mean, 6) AS mean, round(sd, 6) AS sd, round(skew, 6) AS skew FROM ({sqlgraph.moments('deg', trim)}) CROSS JOIN (SELECT '{n}' AS dataset)" for n in SETS]
    return sql_union(one)


query(_skew_sql(0.0), "indegree_skewness")(_skew_query(0.0))
query(_skew_sql(0.03), "indegree_skew_trimmed")(_skew_query(0.03))


@query(sql_union([sql_with(n, sql_knn(k), sqlgraph.degrees("knn")) + f"SELECT '{n}' AS dataset, {k} AS k, n AS degree, count(*) AS nodes FROM deg GROUP BY n" for n in TABLE_SETS for k in (10, 32)]))
def w_indegree_by_set(spark, sf_dir):
    out = []
    for name in TABLE_SETS:
        e, b = flat_edges(spark, sf_dir, name, 32)
        for k in (10, 32):
            out.append(topology.histogram(topology.in_degree(e.where(F.col("rank") <= k), b)).select(F.lit(name).alias("dataset"), F.lit(k).alias("k"), "degree", "nodes"))
    return union(out)


@query(sql_with("radial64", sql_knn(32), sqlgraph.degrees("knn")) + "SELECT quantile_cont(n, 0.25) AS p25, quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.75) AS p75, max(n) AS most, count(*) FILTER (WHERE n = 0) AS isolated FROM deg")
def indegree_quantiles(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "radial64", 32)
    d = topology.in_degree(e, b)
    return d.agg(*[F.percentile("indeg", F.lit(q)).alias(n) for n, q in (("p25", 0.25), ("p50", 0.5), ("p75", 0.75))], F.max("indeg").alias("most"), F.sum((F.col("indeg") == 0).cast("long")).alias("isolated"))


@query(
    sql_with("radial64", sql_knn(10), sqlgraph.degrees("knn"))
    + "SELECT node, n AS indeg, cls FROM (SELECT *, row_number() OVER (ORDER BY n DESC, node) AS r, count(*) OVER () AS a FROM deg), (SELECT 'hub' AS cls) WHERE r <= greatest(1, floor(a * 0.01 + 1e-9)) "
    + "UNION ALL SELECT node, n, cls FROM (SELECT *, row_number() OVER (ORDER BY n, node) AS r, count(*) OVER () AS a FROM deg), (SELECT 'antihub' AS cls) WHERE r <= greatest(1, floor(a * 0.01 + 1e-9))"
)
def hub_classes(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "radial64")
    return topology.hub_classes(topology.in_degree(e, b))


_CLASSES = "hubs AS MATERIALIZED (SELECT node FROM (SELECT *, row_number() OVER (ORDER BY n DESC, node) AS r FROM deg) WHERE r <= (SELECT greatest(1, floor(count(*) * {s} + 1e-9)) FROM deg)), antis AS MATERIALIZED (SELECT node FROM (SELECT *, row_number() OVER (ORDER BY n, node) AS r FROM deg) WHERE r <= (SELECT greatest(1, floor(count(*) * {s} + 1e-9)) FROM deg))"


@query(sql_with("prefix_32", sql_knn(10), sqlgraph.degrees("knn"), _CLASSES.format(s=0.05)) + "SELECT a.node, count(DISTINCT k.src) AS size FROM antis a LEFT JOIN knn k ON k.dst = a.node GROUP BY a.node")
def gateway_sets(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "prefix_32")
    return topology.gateways(e, topology.hub_classes(topology.in_degree(e, b), 0.05).where("cls = 'antihub'"))


_REFS = "refs AS MATERIALIZED (SELECT id, vec FROM {t} ORDER BY (id * 7919) % 1009, id LIMIT 100)"


def _cdf_sql(name):
    return (
        sql_with(name, sql_knn(10), sqlgraph.degrees("knn"), _CLASSES.format(s=0.01), _REFS.format(t="b"))
        + f"SELECT '{name}' AS dataset, cls, step / 10.0::DOUBLE AS quantile, round(quantile_cont, 6) AS dist FROM (SELECT cls, unnest(range(0, 11)) AS step, unnest(quantile_cont(d, [i / 10.0 for i in range(0, 11)])) AS quantile_cont FROM "
        "(SELECT cls, list_distance(b.vec, r.vec) AS d FROM (SELECT node, 'hub' AS cls FROM hubs UNION ALL SELECT node, 'antihub' FROM antis) c JOIN b ON b.id = c.node JOIN refs r ON r.id <> b.id) GROUP BY cls)"
    )


@query(sql_union([_cdf_sql(n) for n in ("raw64", "radial64")]))
def w_hub_cdf(spark, sf_dir):
    out = []
    for name in ("raw64", "radial64"):
        e, b = flat_edges(spark, sf_dir, name)
        cdf = intrinsic.hub_distance_cdf(b, topology.hub_classes(topology.in_degree(e, b)), intrinsic.reference_sample(b, 100))
        out.append(cdf.withColumn("dataset", F.lit(name)))
    return round6(union(out), "dist")


# --- the data itself ----------------------------------------------------------------------------------------------------


_LID = "lid AS MATERIALIZED (SELECT src, CASE WHEN min(dist) <= 0 THEN 'zero_distance' WHEN min(dist) >= max(dist) THEN 'flat' ELSE 'ok' END AS lid_status, -1.0 / avg(CASE WHEN dist > 0 THEN ln(dist / far) END) AS lid FROM (SELECT *, max(dist) OVER (PARTITION BY src) AS far FROM knn) GROUP BY src)"


@query(sql_with("raw64", sql_knn(20), _LID) + "SELECT src, lid_status, CASE WHEN lid_status = 'ok' THEN round(lid, 6) END AS lid FROM lid")
def lid_points(spark, sf_dir):
    e, _ = flat_edges(spark, sf_dir, "raw64", 20)
    return round6(intrinsic.lid(e), "lid")


@query(
    sql_union(
        [
            sql_with(n, sql_knn(20), _LID)
            + f"SELECT '{n}' AS dataset, count(*) FILTER (WHERE lid_status = 'ok') AS n_ok, count(*) FILTER (WHERE lid_status <> 'ok') AS n_other, {', '.join(f'round(quantile_cont(lid, {q}) FILTER (WHERE lid_status = {chr(39)}ok{chr(39)}), 6) AS {a}' for a, q in (('p25', 0.25), ('p50', 0.5), ('p75', 0.75)))}, round(avg(lid) FILTER (WHERE lid_status = 'ok'), 6) AS mean FROM lid"
            for n in TABLE_SETS
        ]
    )
)
def w_lid_table(spark, sf_dir):
    out = []
    for name in TABLE_SETS:
        e, _ = flat_edges(spark, sf_dir, name, 20)
        out.append(intrinsic.lid_stats(intrinsic.lid(e)).withColumn("dataset", F.lit(name)))
    return round6(union(out), "p25", "p50", "p75", "mean")


@query(sql_with("radial64", sql_knn(16)) + "SELECT src, round(avg(dist), 6) AS mu FROM knn GROUP BY src")
def local_scale(spark, sf_dir):
    e, _ = flat_edges(spark, sf_dir, "radial64", 16)
    return round6(intrinsic.local_scale(e), "mu")


@query(
    sql_with("radial64", sql_knn(16), "m AS MATERIALIZED (SELECT src, avg(dist) AS mu FROM knn GROUP BY src)")
    + "SELECT src, dst, rank, round(dist, 6) AS dist, round(scaled, 6) AS scaled FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY scaled, dst)::INTEGER AS rank FROM (SELECT k.src, k.dst, k.dist, k.dist * pow((SELECT avg(mu) FROM m) * (SELECT avg(mu) FROM m) / (a.mu * b2.mu), 1.0) AS scaled FROM knn k JOIN m a ON a.src = k.src JOIN m b2 ON b2.src = k.dst)) WHERE rank <= 8"
)
def scaled_knn(spark, sf_dir):
    e, _ = flat_edges(spark, sf_dir, "radial64", 16)
    return round6(intrinsic.scaled_knn(e, 8), "dist", "scaled")


def _refpairs(t="b"):
    return f"rp AS MATERIALIZED (SELECT b.id, r.id AS ref, list_distance(b.vec, r.vec) AS dist FROM {t} b JOIN refs r ON r.id <> b.id)"


_DIMS = (2, 4, 8, 16, 32, 64)


@query(sql_union([sql_with(f"prefix_{m}", _REFS.format(t="s"), _refpairs("s")) + f"SELECT {m} AS dim, count(*) AS pairs, round(stddev_pop(dist) / avg(dist), 6) AS ratio FROM rp" for m in _DIMS]))
def distance_concentration(spark, sf_dir):
    out = []
    for m in _DIMS:
        s = load(spark, sf_dir, f"prefix_{m}")
        out.append(intrinsic.concentration(s, intrinsic.reference_sample(s, 100)).withColumn("dim", F.lit(m)))
    return round6(union(out), "ratio")


_MEAN = "mean AS MATERIALIZED (SELECT list(m ORDER BY pos) AS mean FROM (SELECT pos, avg(x) AS m FROM (SELECT unnest(vec) AS x, unnest(range(1, len(vec) + 1)) AS pos FROM b) GROUP BY pos))"
_CENTRAL = "ce AS MATERIALIZED (SELECT b.id, (SELECT avg(dist) FROM rp WHERE rp.id = b.id) AS mean_dist, list_distance(b.vec, mean) AS to_mean FROM b, mean)"


@query(sql_with("radial64", _REFS.format(t="b"), _refpairs(), _MEAN, _CENTRAL) + "SELECT id, round(mean_dist, 6) AS mean_dist, round(to_mean, 6) AS to_mean FROM ce")
def centrality(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "radial64")
    return round6(intrinsic.centrality(b, intrinsic.reference_sample(b, 100)), "mean_dist", "to_mean")


@query(
    sql_union(
        [
            sql_with(f"prefix_{m}", _REFS.format(t="b"), _refpairs(), _MEAN, _CENTRAL)
            + f"SELECT {m} AS dim, round((avg(mean_dist) FILTER (WHERE d = 10) - avg(mean_dist) FILTER (WHERE d = 1)) / avg(mean_dist), 6) AS gap FROM (SELECT *, ntile(10) OVER (ORDER BY to_mean, id) AS d FROM ce)"
            for m in _DIMS
        ]
    )
)
def w_dim_sweep(spark, sf_dir):
    out = []
    for m in _DIMS:
        b, _ = parts(spark, sf_dir, f"prefix_{m}")
        out.append(intrinsic.centrality_gap(b, intrinsic.reference_sample(b, 100)).withColumn("dim", F.lit(m)))
    return round6(union(out), "gap")


@query(sql_with("prefix_32", sql_knn(32), sqlgraph.degrees("knn"), _REFS.format(t="b"), _refpairs(), _MEAN, _CENTRAL) + "SELECT round(corr(n::DOUBLE, mean_dist), 6) AS r_mean_dist, round(corr(n::DOUBLE, to_mean), 6) AS r_to_mean FROM deg JOIN ce ON ce.id = deg.node")
def hub_centrality_corr(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "prefix_32", 32)
    c = intrinsic.centrality(b, intrinsic.reference_sample(b, 100)).withColumnRenamed("id", "node")
    j = topology.in_degree(e, b).join(c, "node")
    return round6(j.agg(F.corr("indeg", "mean_dist").alias("r_mean_dist"), F.corr("indeg", "to_mean").alias("r_to_mean")), "r_mean_dist", "r_to_mean")


@query(sql_union([sql_with(n) + f"SELECT '{n}' AS dataset, count(*) AS n, max(len(vec))::BIGINT AS dim, (SELECT count(*) FROM q) AS queries, count(DISTINCT vec) AS different FROM s" for n in TABLE_SETS]))
def w_dataset_overview(spark, sf_dir):
    out = []
    for name in TABLE_SETS:
        s = load(spark, sf_dir, name)
        out.append(s.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("vec")).cast("long").alias("dim"), F.sum((F.col("id") % 5 == 0).cast("long")).alias("queries"), F.countDistinct("vec").alias("different")).withColumn("dataset", F.lit(name)))
    return union(out)


@query("SELECT count(*) AS n, count(*) - count(DISTINCT vec_id) AS repeated_ids, count(*) FILTER (WHERE embedding IS NULL) AS missing, count(DISTINCT len(embedding)) AS dims, count(*) FILTER (WHERE list_sum(list_transform(embedding, lambda x: x * x)) = 0) AS zero, count(*) - count(DISTINCT embedding) AS copies FROM embeddings")
def validate_vectors(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings").withColumn("v", F.transform("embedding", lambda x: x.cast("double")))
    return e.agg(F.count(F.lit(1)).alias("n"), (F.count(F.lit(1)) - F.countDistinct("vec_id")).alias("repeated_ids"), F.sum(F.col("embedding").isNull().cast("long")).alias("missing"), F.countDistinct(F.size("embedding")).alias("dims"), F.sum((dot("v", "v") == 0).cast("long")).alias("zero"), (F.count(F.lit(1)) - F.countDistinct("embedding")).alias("copies"))


# --- builders -----------------------------------------------------------------------------------------------------------


def _builder(kind, name="prefix_32"):
    def run(spark, sf_dir):
        b, _ = parts(spark, sf_dir, name)
        return round6(builders.build(b, kind), "dist").select("src", "dst", "rank", "dist")

    return run


for _kind in SQL_BUILDERS:
    query(sqlgraph.with_graph("prefix_32", _kind) + "SELECT src, dst, rank, round(dist, 6) AS dist FROM e", f"build_{_kind}")(_builder(_kind))
query(sqlgraph.with_graph("doc_count256", "refined_knnpool") + "SELECT src, dst, rank, round(dist, 6) AS dist FROM e", "build_ties_refined")(_builder("refined_knnpool", "doc_count256"))
for _kind in ("refined_occlusion", "relaxed_ratio"):
    query(None, f"build_{_kind}")(_builder(_kind))


@query()
def build_layered_occlusion(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "prefix_32")
    return round6(builders.build(b, "layered_occlusion"), "dist")


@query(sql_with("prefix_32") + "SELECT floor(-ln(((id * 7919 + 104729) % 1000003 + 1) / 1000004.0::DOUBLE) / ln(16))::BIGINT AS level, count(*) AS nodes FROM b GROUP BY 1")
def layer_levels(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "prefix_32")
    u = (F.pmod(F.col("id") * 7919 + 104729, F.lit(1000003)) + 1) / F.lit(1000004.0)
    return b.select(F.floor(-F.log(u) / F.log(F.lit(16.0))).alias("level")).groupBy("level").agg(F.count(F.lit(1)).alias("nodes"))


@query(
    sql_with("prefix_32", "num AS MATERIALIZED (SELECT id, vec, row_number() OVER (ORDER BY id) - 1 AS at FROM b)")
    + "SELECT src, dst, rank, round(dist, 6) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY dist, dst)::INTEGER AS rank FROM (SELECT DISTINCT s.id AS src, t.id AS dst, list_distance(s.vec, t.vec) AS dist FROM num s, range(1, 17) d(draw), num t WHERE t.at = (((s.at * 1000003 + draw * 7919 + 7) * 48271 % 2147483647) * 16807 % 2147483647) % (SELECT count(*) FROM b) AND s.id <> t.id)) WHERE rank <= 16"
)
def random_graph(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "prefix_32")
    return round6(builders.random_graph(b, 16), "dist").select("src", "dst", "rank", "dist")


@query(sql_with("radial64", sql_knn(16), sqlgraph.degrees("knn")) + "SELECT node, n AS indeg, 64 - least(32, n) AS budget FROM deg")
def candidate_budget(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "radial64", 16)
    return topology.candidate_budget(topology.in_degree(e, b), 32)


@query(sqlgraph.with_graph("prefix_32", "refined_knnpool") + "SELECT src, dst, rank, round(dist, 6) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY dist, dst)::INTEGER AS rank FROM (SELECT src, dst, dist FROM e UNION SELECT dst, src, dist FROM e)) WHERE rank <= 16")
def backlink_cap(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "prefix_32")
    return round6(topology.backlinks(builders.build(b, "refined_knnpool"), 16), "dist").select("src", "dst", "rank", "dist")


@query()
def build_exchange(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "radial64")
    return round6(builders.build(b, "budgeted_exchange", Params(exchange=True)), "dist")


@query()
def build_capped(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "radial64")
    return round6(builders.capped(knn.exact_knn(b, b, 48), 16, 24), "dist")


@query("SELECT 24::BIGINT AS cap, true AS held")
def capped_indegree_max(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "radial64")
    e = builders.capped(knn.exact_knn(b, b, 48), 16, 24)
    return topology.in_degree(e, b).agg(F.lit(24).cast("long").alias("cap"), (F.max("indeg") <= 24).alias("held"))


@query()
def cells_merged(spark, sf_dir):
    """Graph of overlapping cells, merged by the rule and repaired, against the graph of one cell: nodes, edges, shared edges, nodes reached from the medoid."""
    b, _ = parts(spark, sf_dir, "prefix_32")
    merged = topology.pinned(builders.build_cells(b, "refined_knnpool", cells=3))
    whole = builders.build(b, "refined_knnpool")
    both = whole.select("src", "dst").join(merged.select("src", "dst"), ["src", "dst"], "left_semi")
    reached = topology.reach(merged, search.entry_medoid(b))
    return merged.agg(F.countDistinct("src").alias("nodes"), F.count(F.lit(1)).alias("edges")).withColumn("shared", both.agg(F.count(F.lit(1))).scalar()).withColumn("reached", reached.agg(F.count(F.lit(1))).scalar())


@query()
def backlink_rule(spark, sf_dir):
    """Edges and their reverses; a node's pool is pruned by the strict rule where it exceeds the cap."""
    b, _ = parts(spark, sf_dir, "prefix_32")
    return round6(topology.backlinks(builders.build(b, "refined_knnpool"), 16, b, prune.strict()), "dist").select("src", "dst", "rank", "dist")


# --- topology of built graphs --------------------------------------------------------------------------------------------


def _per_builder(f, names=("prefix_32", "radial64"), kinds=SQL_BUILDERS, params=Params()):
    def run(spark, sf_dir):
        out = []
        for name in names:
            b, q = parts(spark, sf_dir, name)
            for kind in kinds:
                e = builders.build(b, kind, params)
                out.append(f(topology.pinned(e) if kind in SEARCHED or params.exchange else e, b, q).withColumn("dataset", F.lit(name)).withColumn("algo", F.lit(kind)))
        return union(out)

    return run


def _sql_per_builder(body, names=("prefix_32", "radial64"), kinds=SQL_BUILDERS):
    return sql_union([sqlgraph.with_graph(n, k, sqlgraph.degrees("e")) + body.format(tag=f"'{n}' AS dataset, '{k}' AS algo") for n in names for k in kinds])


query(
    _sql_per_builder("SELECT {tag}, n, round(mean, 6) AS mean, round(sd, 6) AS sd, round(skew, 6) AS skew FROM (" + sqlgraph.moments("deg", 0.03) + ")"), "w_skew_table"
)(lambda spark, sf: round6(_per_builder(lambda e, b, q: topology.skewness(topology.histogram(topology.in_degree(e, b)), 0.03))(spark, sf), "mean", "sd", "skew"))
query(
    _sql_per_builder("SELECT {tag}, round((SELECT count(*) FROM e) / (SELECT count(*) FROM b), 6) AS mean_out, (SELECT max(c) FROM (SELECT count(*) AS c FROM e GROUP BY src)) AS most_out, (SELECT count(*) FROM deg WHERE n = 0) AS isolated"), "w_outdegree_table"
)(
    lambda spark, sf: round6(
        _per_builder(
            lambda e, b, q: topology.out_degree(e, b).agg(F.avg("outdeg").alias("mean_out"), F.max("outdeg").alias("most_out")).withColumn("isolated", topology.in_degree(e, b).agg(F.sum((F.col("indeg") == 0).cast("long"))).scalar())
        )(spark, sf),
        "mean_out",
    )
)

for _key, _measure in (
    ("w_skew_table_searched", lambda e, b, q: topology.skewness(topology.histogram(topology.in_degree(base_layer(e), b)), 0.03)),
    ("w_outdegree_table_searched", lambda e, b, q: topology.out_degree(base_layer(e), b).agg(F.avg("outdeg").alias("mean_out"), F.max("outdeg").alias("most_out")).withColumn("isolated", topology.in_degree(base_layer(e), b).agg(F.sum((F.col("indeg") == 0).cast("long"))).scalar())),
):
    # The builders whose pools come from searches, and the budgeted one with its exchange.
    query(None, _key)(lambda spark, sf, f=_measure: _per_builder(f, ("prefix_32", "radial64", "doc_unit256"), SEARCHED)(spark, sf).unionByName(_per_builder(f, ("prefix_32", "radial64", "doc_unit256"), ("budgeted_exchange",), Params(exchange=True))(spark, sf)))


def base_layer(e: DataFrame) -> DataFrame:
    """The lowest layer of a layered graph; other graphs as they are."""
    return e.where("layer = 0").drop("layer") if "layer" in e.columns else e


_RSQL = ["SELECT {tag}, round(skew, 6) AS skew FROM (" + sqlgraph.moments("deg", 0.03) + ")"]
query(
    sql_union([sqlgraph.with_graph("radial64", k, sqlgraph.degrees("e"), most=r) + f"SELECT {r} AS r, '{k}' AS algo, round(skew, 6) AS skew FROM ({sqlgraph.moments('deg', 0.03)})" for k in ("refined_knnpool", "ratio_knnpool") for r in (8, 16, 32, 48, 64)]), "w_sweep_R"
)(
    lambda spark, sf: round6(
        union(
            [
                topology.skewness(topology.histogram(topology.in_degree(builders.build(b, k, Params(most=r)), b)), 0.03).select(F.lit(r).alias("r"), F.lit(k).alias("algo"), "skew")
                for b in [parts(spark, sf, "radial64")[0]]
                for k in ("refined_knnpool", "ratio_knnpool")
                for r in (8, 16, 32, 48, 64)
            ]
        ),
        "skew",
    )
)


@query()
def w_sweep_R_searched(spark, sf_dir):
    """Trimmed skewness at several numbers of out-edges of the graphs whose pools come from searches."""
    b = topology.pinned(parts(spark, sf_dir, "radial64")[0])
    out = [topology.skewness(topology.histogram(topology.in_degree(base_layer(topology.pinned(builders.build(b, k, Params(most=r)))), b)), 0.03).select(F.lit(r).alias("r"), F.lit(k).alias("algo"), "skew") for k in SEARCHED for r in (8, 16, 32, 64)]
    return round6(union(out), "skew")


def _medoid_reach(spark, sf_dir, kind="ratio_knnpool"):
    b, _ = parts(spark, sf_dir, "radial64")
    return topology.reach(builders.build(b, kind), search.entry_medoid(b)), b


_BFS = (
    *sqlgraph.MEDOID,
    "hop(node, hops) AS (SELECT id, 0 FROM medoid UNION SELECT e.dst, hops + 1 FROM hop JOIN e ON e.src = hop.node WHERE hops < 64)",
    "bfs AS MATERIALIZED (SELECT node, min(hops) AS hops FROM hop GROUP BY node)",
)


@query(sqlgraph.with_graph("radial64", "ratio_knnpool", *_BFS) + "SELECT node, hops FROM bfs")
def bfs_hops(spark, sf_dir):
    return _medoid_reach(spark, sf_dir)[0]


@query(sqlgraph.with_graph("radial64", "ratio_knnpool", *_BFS, sqlgraph.degrees("e")) + "SELECT count(*) AS nodes, count(bfs.node) AS reached, count(*) FILTER (WHERE n = 0) AS no_in_edge, count(*) FILTER (WHERE n > 0 AND bfs.node IS NULL) AS only_unreached_in_edges FROM deg LEFT JOIN bfs ON bfs.node = deg.node")
def reachability(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "radial64")
    e = builders.build(b, "ratio_knnpool")
    d = topology.in_degree(e, b).join(topology.reach(e, search.entry_medoid(b)), "node", "left")
    return d.agg(F.count(F.lit(1)).alias("nodes"), F.count("hops").alias("reached"), F.sum((F.col("indeg") == 0).cast("long")).alias("no_in_edge"), F.sum(((F.col("indeg") > 0) & F.col("hops").isNull()).cast("long")).alias("only_unreached_in_edges"))


@query(sql_with("prefix_32", sql_knn(8)) + "SELECT count(*) AS nodes, round(avg(c), 6) AS clustering FROM (SELECT x.src, sum((z.src IS NOT NULL)::INT) / count(*) AS c FROM knn x JOIN knn y ON x.src = y.src AND x.dst <> y.dst LEFT JOIN knn z ON z.src = x.dst AND z.dst = y.dst GROUP BY x.src)")
def clustering_coeff(spark, sf_dir):
    e, _ = flat_edges(spark, sf_dir, "prefix_32", 8)
    return round6(topology.clustering(e), "clustering")


@query(sql_with("prefix_32", sql_knn(8)) + "SELECT count(*) AS pairs, round(sum((z.src IS NOT NULL)::INT) / count(*), 6) AS rate FROM (SELECT DISTINCT x.src, y.dst FROM knn x JOIN knn y ON x.dst = y.src WHERE x.src <> y.dst) t LEFT JOIN knn z ON z.src = t.src AND z.dst = t.dst")
def transitive_rate(spark, sf_dir):
    e, _ = flat_edges(spark, sf_dir, "prefix_32", 8)
    return round6(topology.transitivity(e), "rate")


# --- search -------------------------------------------------------------------------------------------------------------


@query(sql_with("radial64", *sqlgraph.MEDOID) + "SELECT id AS node FROM medoid")
def entry_medoid(spark, sf_dir):
    return search.entry_medoid(parts(spark, sf_dir, "radial64")[0])


@query(sql_with("radial64") + "SELECT id AS node FROM b ORDER BY (id * 1103515245 + 17 * 12345) % 2147483648, id LIMIT 4")
def entry_random(spark, sf_dir):
    return search.entry_random(parts(spark, sf_dir, "radial64")[0], 4)


@query(sql_with("radial64", sql_knn(10), sqlgraph.degrees("knn")) + "SELECT src AS node FROM knn k JOIN deg d ON d.node = k.dst AND d.n <= (SELECT quantile_cont(n, 0.5) FROM deg) GROUP BY src ORDER BY count(*) DESC, src LIMIT 4")
def entry_gateways(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "radial64")
    return search.entry_gateways(e, topology.in_degree(e, b), 4)


def run_search(b, q, edges, k=10, width=20, stop="beam", entry=None, adaptive=None):
    return search.sharded(search.packed(b, edges, entry if entry is not None else search.entry_medoid(b)), q, k, width, stop, adaptive)


def run_sweep(b, q, edges, k, widths, entry, most):
    """Results of several beams in one pass; a layered graph is searched through its layers."""
    if "layer" in edges.columns:
        return search.layered(b, edges, q, k, tuple(widths), most)
    return search.sweep(search.packed(b, edges, entry), q, k, tuple(widths))


_FOUND = "SELECT f.qid, f.rank, f.id, round(f.dist, 6) AS dist, c.ndc, c.hops::BIGINT AS hops FROM found f JOIN cost c ON c.qid = f.qid"


def _search_query(kind, width, stop="beam", name="prefix_32"):
    def run(spark, sf_dir):
        b, q = parts(spark, sf_dir, name)
        return round6(run_search(b, q, builders.build(b, kind), 10, width, stop), "dist").select("qid", "rank", "id", "dist", "ndc", "hops")

    return run


def _search_sql(kind, width, name="prefix_32"):
    return sqlgraph.with_graph(name, kind, *sqlgraph.MEDOID, *sqlgraph.search(10, width)) + _FOUND


query(_search_sql("ratio_knnpool", 20), "search_beam")(_search_query("ratio_knnpool", 20))
query(_search_sql("ratio_knnpool", 10), "search_stop_k")(_search_query("ratio_knnpool", 40, "k"))
query(_search_sql("flat_knn", 40, "radial64"), "search_flat_control")(_search_query("flat_knn", 40, "beam", "radial64"))


@query(_search_sql("ratio_knnpool", 10, "user8"))
def search_superstep(spark, sf_dir):
    b, q = parts(spark, sf_dir, "user8")
    nodes = search.packed(b, builders.build(b, "ratio_knnpool"), search.entry_medoid(b))
    return round6(search.superstep(nodes, q, 10, 10), "dist").select("qid", "rank", "id", "dist", "ndc", "hops")


@query()
def search_sharded(spark, sf_dir):
    """Recall of a search over four overlapping cells, two of them probed."""
    b, q = parts(spark, sf_dir, "prefix_32")
    centres = knn.kmeans_centres(b, 4)
    placed = knn.assign_cells(b, centres, 2)
    edges = knn.by_cell(placed, lambda i, x: builders.rule_kernel(i, x, Params(), "ratio"))
    cells = placed.select("cell", "id")
    edges = edges.join(cells.select("cell", F.col("id").alias("src")), "src").join(cells.select("cell", F.col("id").alias("dst")), ["cell", "dst"]).select("cell", "src", "dst").distinct()
    medoids = spark.createDataFrame([], "node long")  # each cell starts at its own
    found = search.sharded(search.packed(placed, edges, medoids), q, 10, 40, centres=centres, probes=3)
    return evaluate.recall(found, knn.ground_truth(q, b, 10), 10).agg(F.count(F.lit(1)).alias("queries"), F.avg("recall").alias("recall"))


@query()
def search_layered(spark, sf_dir):
    """Search of the layered graph through its layers."""
    b, q = parts(spark, sf_dir, "prefix_32")
    e = builders.build(b, "layered_occlusion")
    return round6(search.layered(b, e, q, 10, 20, Params().most), "dist").select("qid", "rank", "id", "dist", "ndc", "hops")


@query()
def search_adaptive(spark, sf_dir):
    b, q = parts(spark, sf_dir, "radial64")
    e, truth = builders.build(b, "ratio_knnpool"), knn.ground_truth(q, b, 10)
    runs = [evaluate.costs(run_search(b, q, e, 10, 12, adaptive=a), truth, 10).agg(F.avg("recall").alias("recall"), F.avg("ndc").alias("ndc")).withColumn("mode", F.lit(m)) for m, a in (("plain", None), ("widen", search.Adaptive(0.001, 4, 3.0)), ("restart", search.Adaptive(0.001, 4, 1.0, 8)), ("both", search.Adaptive(0.001, 4, 3.0, 8)))]
    return union(runs)


_GREEDY = (
    "ad AS MATERIALIZED (SELECT x.src, x.dst FROM e x)",
    "dqq AS MATERIALIZED (SELECT q.id AS qid, b.id, list_distance(b.vec, q.vec) AS d FROM q, b)",
    "nxt AS MATERIALIZED (SELECT qid, src AS node, arg_min({'n': dst, 'd': d}, {'d': d, 'n': dst}) AS best FROM ad JOIN dqq ON dqq.id = ad.dst GROUP BY qid, src)",
    "gw(qid, step, node, dist) AS (SELECT qid, 0, dqq.id, d FROM dqq JOIN medoid m ON m.id = dqq.id UNION ALL SELECT g.qid, step + 1, n.best.n, n.best.d FROM gw g JOIN nxt n ON n.qid = g.qid AND n.node = g.node WHERE n.best.d < g.dist)",
)


@query(sqlgraph.with_graph("prefix_32", "ratio_knnpool", *sqlgraph.MEDOID, *_GREEDY) + "SELECT qid, step, node, round(dist, 6) AS dist FROM gw")
def greedy_walk(spark, sf_dir):
    b, q = parts(spark, sf_dir, "prefix_32")
    nodes = search.packed(b, builders.build(b, "ratio_knnpool"), search.entry_medoid(b))
    return round6(search.traced(nodes, q, 1, 1, "greedy"), "dist").select("qid", "step", "node", "dist")


@query(sqlgraph.with_graph("prefix_32", "ratio_knnpool", *sqlgraph.MEDOID, *_GREEDY) + "SELECT count(*) AS queries, round(avg(CASE WHEN last = best THEN 1 ELSE 0 END), 6) AS global_optimum, round(avg(steps), 6) AS mean_steps FROM (SELECT qid, min(dist) AS last, max(step) AS steps FROM gw GROUP BY qid) w JOIN (SELECT qid, min(d) AS best FROM dqq GROUP BY qid) t ON t.qid = w.qid")
def greedy_monotone_rate(spark, sf_dir):
    b, q = parts(spark, sf_dir, "prefix_32")
    nodes = search.packed(b, builders.build(b, "ratio_knnpool"), search.entry_medoid(b))
    per = search.traced(nodes, q, 1, 1, "greedy").groupBy("qid").agg(F.min("dist").alias("last"), F.max("step").alias("steps"))
    t = knn.ground_truth(q, b, 1).select("qid", F.col("dist").alias("best"))
    return round6(per.join(t, "qid").agg(F.count(F.lit(1)).alias("queries"), F.avg(F.when(F.col("last") == F.col("best"), 1).otherwise(0)).alias("global_optimum"), F.avg("steps").alias("mean_steps")), "global_optimum", "mean_steps")


_GT = sql_knn(10, "gt", "q", "b")
_PER = "per AS MATERIALIZED (SELECT t.qid, t.recall, a.adr, c.ndc, c.hops::BIGINT AS hops FROM (SELECT gt.src AS qid, count(f.id) / count(*) AS recall, avg(gt.dist) AS best FROM gt LEFT JOIN found f ON f.qid = gt.src AND f.id = gt.dst GROUP BY 1) t JOIN (SELECT gt.src AS qid, CASE WHEN avg(gt.dist) > 0 THEN (SELECT avg(dist) FROM found f WHERE f.qid = gt.src) / avg(gt.dist) END AS adr FROM gt GROUP BY 1) a ON a.qid = t.qid JOIN cost c ON c.qid = t.qid)"


def _per_sql(kind, width, name, *more):
    return sqlgraph.with_graph(name, kind, *sqlgraph.MEDOID, *sqlgraph.search(10, width), _GT, _PER, *more)


def measured(spark, sf_dir, name, kind, width, params=Params()):
    b, q = parts(spark, sf_dir, name)
    return evaluate.costs(run_search(b, q, builders.build(b, kind, params), 10, width), knn.ground_truth(q, b, 10), 10)


query(_per_sql("ratio_knnpool", 20, "radial64") + "SELECT qid, round(recall, 6) AS recall FROM per", "recall_at_k")(lambda s, d: round6(measured(s, d, "radial64", "ratio_knnpool", 20), "recall").select("qid", "recall"))
query(_per_sql("ratio_knnpool", 20, "radial64") + "SELECT qid, round(adr, 6) AS adr FROM per", "adr")(lambda s, d: round6(measured(s, d, "radial64", "ratio_knnpool", 20), "adr").select("qid", "adr"))
query(_per_sql("flat_knn", 20, "radial64") + "SELECT avg(ndc) AS ndc, quantile_cont(ndc, 0.5) AS p50, max(ndc) AS most, avg(hops) AS hops FROM per", "search_cost")(
    lambda s, d: measured(s, d, "radial64", "flat_knn", 20).agg(F.avg("ndc").alias("ndc"), F.percentile("ndc", F.lit(0.5)).alias("p50"), F.max("ndc").alias("most"), F.avg("hops").alias("hops"))
)

_HALF = "half AS MATERIALIZED (SELECT qid, ndc AS cost, CASE WHEN ntile(2) OVER (ORDER BY ndc DESC, qid) = 1 THEN 'OQ' ELSE 'TQ' END AS cls FROM per)"
query(_per_sql("flat_knn", 20, "radial64", _HALF) + "SELECT qid, cost, cls FROM half", "difficulty_split")(lambda s, d: evaluate.halves(measured(s, d, "radial64", "flat_knn", 20)))


@query(_per_sql("flat_knn", 20, "radial64", _HALF, sqlgraph.degrees("e")) + "SELECT cls, round(avg(n), 6) AS mean_indeg FROM (SELECT cls, n, row_number() OVER (PARTITION BY cls ORDER BY n, node) AS r FROM (SELECT DISTINCT h.cls, d.node, d.n FROM gt JOIN half h ON h.qid = gt.src JOIN deg d ON d.node = gt.dst)) WHERE r <= 100 GROUP BY cls")
def w_truth_connectivity(spark, sf_dir):
    b, q = parts(spark, sf_dir, "radial64")
    e, truth = builders.build(b, "flat_knn"), knn.ground_truth(q, b, 10)
    cls = evaluate.halves(evaluate.costs(run_search(b, q, e, 10, 20), truth, 10))
    return round6(evaluate.truth_connectivity(truth, topology.in_degree(e, b), cls), "mean_indeg")


def _truth_sql(name, kind):
    """Mean in-degree of each half's least connected true neighbours in one builder's graph, with the control's halves."""
    control = sqlgraph.with_graph(name, "flat_knn", *sqlgraph.MEDOID, *sqlgraph.search(10, 20), _GT, _PER, _HALF) + "SELECT qid, cls FROM half"
    return sqlgraph.with_graph(name, kind, sqlgraph.degrees("e"), _GT) + (
        f"SELECT '{name}' AS dataset, '{kind}' AS algo, cls, round(avg(n), 6) AS mean_indeg FROM (SELECT cls, n, row_number() OVER (PARTITION BY cls ORDER BY n, node) AS r FROM "
        f"(SELECT DISTINCT h.cls, d.node, d.n FROM gt JOIN ({control}) h ON h.qid = gt.src JOIN deg d ON d.node = gt.dst)) WHERE r <= 100 GROUP BY cls"
    )


def _truth_table(names, kinds, params=Params()):
    def run(spark, sf_dir):
        out = []
        for name in names:
            b, q = parts(spark, sf_dir, name)
            b, q = topology.pinned(b), topology.pinned(q)
            truth = topology.pinned(knn.ground_truth(q, b, 10))
            cls = topology.pinned(evaluate.halves(evaluate.costs(run_search(b, q, builders.build(b, "flat_knn"), 10, 20), truth, 10)))
            for kind in kinds:
                degrees = topology.in_degree(base_layer(topology.pinned(builders.build(b, kind, params))), b)
                out.append(evaluate.truth_connectivity(truth, degrees, cls).select(F.lit(name).alias("dataset"), F.lit(kind).alias("algo"), "cls", "mean_indeg"))
        return round6(union(out), "mean_indeg")

    return run


query(sql_union([_truth_sql(n, k) for n in ("prefix_32", "radial64") for k in SQL_BUILDERS]), "w_truth_connectivity_graphs")(_truth_table(("prefix_32", "radial64"), SQL_BUILDERS))
query(None, "w_truth_connectivity_searched")(_truth_table(("prefix_32", "radial64", "doc_unit256"), SEARCHED))


def _sweep(spark, sf_dir, name, kinds, beams, params=Params(), k=10, graphs=None, built=None):
    """Per-query rows of every builder and beam with the control's halves: (algo, beam, cls, recall, ndc, hops, adr). ``built``: graphs by builder, kept for the next call."""
    b, q = parts(spark, sf_dir, name)
    b, q = topology.pinned(b), topology.pinned(q)
    truth, entry = topology.pinned(knn.ground_truth(q, b, k)), topology.pinned(search.entry_medoid(b))
    built = {} if built is None else built
    new = [kind for kind in dict.fromkeys(("flat_knn", *kinds)) if kind not in built]
    built |= dict(zip(new, at_once([lambda kind=kind: topology.pinned(builders.build(b, kind, params)) for kind in new]), strict=True))
    cls = topology.pinned(evaluate.halves(evaluate.costs(run_search(b, q, built["flat_knn"], k, max(20, k), entry=entry), truth, k)).select("qid", "cls"))

    def swept(kind):
        e = topology.pinned(graphs(kind, built[kind], b)) if graphs else built[kind]
        found = topology.pinned(run_sweep(b, q, e, k, beams, entry, params.most))
        # Stored one builder at a time: a plan over all of them is read twice by its callers and planned anew after each of its stages.
        return topology.pinned(evaluate.sweep_costs(found, truth, k).join(cls, "qid").withColumn("algo", F.lit(kind)))

    return union(at_once([lambda kind=kind: swept(kind) for kind in kinds]))


def _long(curves: DataFrame, dataset: str, variant: str = "base") -> DataFrame:
    measures = ("recall", "ndc", "hops", "adr")
    return curves.select(F.lit(dataset).alias("dataset"), "algo", F.lit(variant).alias("variant"), "beam", "cls", F.explode(F.array(*[F.struct(F.lit(m).alias("measure"), F.round(m, 6).alias("value")) for m in measures])).alias("x")).select("dataset", "algo", "variant", "beam", "cls", "x.measure", "x.value")


def _curve_sql(name, kind, width):
    """Long rows of one builder and beam, with halves from the control at beam 20."""
    control = sqlgraph.with_graph(name, "flat_knn", *sqlgraph.MEDOID, *sqlgraph.search(10, 20), _GT, _PER, _HALF) + "SELECT qid, cls FROM half"
    per = _per_sql(kind, width, name) + "SELECT qid, recall, ndc, hops, adr FROM per"
    means = ", ".join(f"round(avg({m}), 6) AS {m}" for m in ("recall", "ndc", "hops", "adr"))
    grouped = f"SELECT coalesce(cls, 'ALL') AS cls, {means} FROM ({per}) p JOIN ({control}) h ON h.qid = p.qid GROUP BY GROUPING SETS ((cls), ())"
    return f"SELECT '{name}' AS dataset, '{kind}' AS algo, 'base' AS variant, {width} AS beam, cls, measure, value FROM (UNPIVOT (SELECT cls, recall::DOUBLE AS recall, ndc::DOUBLE AS ndc, hops::DOUBLE AS hops, adr::DOUBLE AS adr FROM ({grouped})) ON recall, ndc, hops, adr INTO NAME measure VALUE value)"


def _workload(key, names, kinds, beams, oracle=True):
    def run(spark, sf_dir):
        return union([_long(evaluate.curve(_sweep(spark, sf_dir, n, kinds, beams)), n) for n in names])

    query(sql_union([_curve_sql(n, k, w) for n in names for k in kinds for w in beams]) if oracle else None, key)(run)


_workload("w_curve_halves", ("radial64",), ("flat_knn",), (10, 20, 40, 80))
_workload("w_control_six", ("prefix_32",), ("flat_knn",), (20, 40))
_workload("w_halves_by_algo", ("prefix_32",), ("refined_knnpool", "ratio_knnpool", "relaxed_offset", "density_scaled", "budgeted_exchange"), (10, 20, 40, 80))
_workload("w_halves_searched", ("prefix_32", "radial64"), ("layered_occlusion", "refined_occlusion", "relaxed_ratio"), (10, 20, 40, 80, 160), oracle=False)
_workload("w_full_matrix", TABLE_SETS, ALL_BUILDERS, (10, 40, 160), oracle=False)
_workload("w_scaling", ("radial64",), ("flat_knn", "ratio_knnpool", "density_scaled"), (20, 80), oracle=False)


@query()
def w_cost_distribution(spark, sf_dir):
    """Cost to 99 % recall of every query for three builders: moments and right skew over the queries that reach it, and their share; the others have no cost."""
    runs = topology.pinned(_sweep(spark, sf_dir, "radial64", SEARCHED, (10, 20, 40, 80, 160, 320)))
    out = [evaluate.cost_to_recall(runs.where(F.col("algo") == a), 0.99).agg(F.avg("cost").alias("mean"), F.percentile("cost", F.lit(0.5)).alias("p50"), F.percentile("cost", F.lit(0.99)).alias("p99"), F.skewness("cost").alias("skew"), F.avg(F.col("reached").cast("double")).alias("reached")).withColumn("algo", F.lit(a)) for a in SEARCHED]
    return round6(union(out), "mean", "p50", "p99", "skew", "reached")


@query()
def w_sweep_k(spark, sf_dir):
    out, built = [], {}
    for k in (1, 10, 50, 100):
        out.append(evaluate.curve(_sweep(spark, sf_dir, "radial64", SEVEN, (max(20, k), max(80, 2 * k)), k=k, built=built)).withColumn("k", F.lit(k)))
    return round6(union(out), "recall", "ndc", "hops", "adr")


@query()
def skew_cost_correlation(spark, sf_dir):
    """Rank correlation, over the seven graphs, of the trimmed skewness with the hard half's cost at equal recall, of each set."""
    out = []
    for name in ("prefix_32", "radial64"):
        built = {}
        curves = evaluate.curve(_sweep(spark, sf_dir, name, SEVEN, (10, 20, 40, 80, 160), built=built))
        cost = topology.pinned(evaluate.at_recall(curves, 0.8).where("cls = 'OQ'").select("algo", "ndc"))
        b, _ = parts(spark, sf_dir, name)
        skew = union([topology.pinned(topology.skewness(topology.histogram(topology.in_degree(base_layer(e), b)), 0.03).select(F.lit(k).alias("algo"), "skew")) for k, e in built.items()])
        out.append(evaluate.rank_correlation(topology.pinned(cost.join(skew, "algo")), "skew", "ndc").withColumn("dataset", F.lit(name)))
    return round6(union(out), "rho")


@query()
def stability_gap(spark, sf_dir):
    """Cost of the hard half over that of the easy half at equal recall, per builder, beside the builder's trimmed skew."""
    curves = evaluate.curve(_sweep(spark, sf_dir, "radial64", ("flat_knn", "ratio_knnpool", "density_scaled"), (10, 20, 40, 80, 160)))
    cost = topology.pinned(evaluate.at_recall(curves, 0.8))
    gap = cost.groupBy("algo").pivot("cls", ["OQ", "TQ"]).agg(F.first("ndc"))
    b, _ = parts(spark, sf_dir, "radial64")
    skew = union([topology.skewness(topology.histogram(topology.in_degree(builders.build(b, k), b)), 0.03).select(F.lit(k).alias("algo"), "skew") for k in ("flat_knn", "ratio_knnpool", "density_scaled")])
    return round6(gap.join(skew, "algo").withColumn("gap", F.col("OQ") / F.col("TQ")), "OQ", "TQ", "gap", "skew")


# --- rebalance ----------------------------------------------------------------------------------------------------------

_REB = (
    ("refined_knnpool", "strict", 1.0, 1.2), ("ratio_knnpool", "ratio", 0.85, 1.2), ("relaxed_offset", "offset", 0.85, 1.2), ("budgeted_exchange", "strict", 1.0, 1.2), ("density_scaled", "scaled", 1.0, 1.2),
)


def rebalanced(kind, e, b):
    """A builder's graph rebalanced by its own rule; of a layered one the lowest layer, below its upper ones."""
    rule = rebalance.RULES[kind]
    if "layer" not in e.columns:
        return rebalance.rebalance(b, e, rule)
    low = rebalance.rebalance(b, base_layer(e), rule).withColumn("layer", F.lit(0))
    return low.unionByName(e.where("layer > 0"))


@query()
def w_rebalance_skew_searched(spark, sf_dir):
    """Trimmed skewness before and after rebalancing of the graphs whose pools come from searches."""
    out = []
    for name in ("prefix_32", "radial64", "doc_unit256"):
        b = topology.pinned(parts(spark, sf_dir, name)[0])
        for kind in SEARCHED:
            e = topology.pinned(builders.build(b, kind))
            skew = [topology.skewness(topology.histogram(topology.in_degree(base_layer(g), b)), 0.03).select("skew") for g in (e, rebalanced(kind, e, b))]
            out.append(skew[0].select(F.lit(name).alias("dataset"), F.lit(kind).alias("algo"), F.col("skew").alias("before")).withColumn("after", skew[1].scalar()))
    return round6(union(out), "before", "after")


@query(sql_with("prefix_32", *sqlgraph.rebalanced("ratio_knnpool", 0.85, 1.2)) + "SELECT src, dst, rank, round(dist, 6) AS dist FROM g")
def rebalance_step(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "prefix_32")
    return round6(rebalance.rebalance(b, builders.build(b, "ratio_knnpool"), "ratio"), "dist").select("src", "dst", "rank", "dist")


query(
    sql_union(
        [
            sql_with(n, *sqlgraph.rebalanced(k, lo, hi), sqlgraph.degrees("e"), sqlgraph.degrees("g").replace("deg AS", "deg2 AS"))
            + f"SELECT '{n}' AS dataset, '{k}' AS algo, round(x.skew, 6) AS before, round(y.skew, 6) AS after FROM ({sqlgraph.moments('deg', 0.03)}) x, ({sqlgraph.moments('deg2', 0.03)}) y"
            for n in ("prefix_32", "radial64")
            for k, _, lo, hi in _REB
        ]
    ),
    "w_rebalance_skew",
)(
    lambda spark, sf: round6(
        union(
            [
                topology.skewness(topology.histogram(topology.in_degree(e, b)), 0.03)
                .select(F.lit(n).alias("dataset"), F.lit(k).alias("algo"), F.col("skew").alias("before"))
                .withColumn("after", topology.skewness(topology.histogram(topology.in_degree(rebalance.rebalance(b, e, rule), b)), 0.03).select("skew").scalar())
                for n in ("prefix_32", "radial64")
                for b in [parts(spark, sf, n)[0]]
                for k, rule, _, _ in _REB
                for e in [builders.build(b, k)]
            ]
        ),
        "before",
        "after",
    )
)


@query()
def w_rebalance_curves(spark, sf_dir):
    built, widths = {}, (10, 20, 40, 80)
    base = _long(evaluate.curve(_sweep(spark, sf_dir, "radial64", SIX, widths, built=built)), "radial64")
    after = _long(evaluate.curve(_sweep(spark, sf_dir, "radial64", SIX, widths, graphs=rebalanced, built=built)), "radial64", "rebalanced")
    return base.unionByName(after)


@query()
def rebalance_pools(spark, sf_dir):
    """Trimmed skew, isolated nodes and edges after one round from each pool, by head and by source, and with a constant factor."""
    b, _ = parts(spark, sf_dir, "radial64")
    e = topology.pinned(builders.build(b, "ratio_knnpool"))
    variants = (("base", None), ("knn", {}), ("two_hop", {"pool": "two_hop"}), ("out", {"pool": "out"}), ("search", {"pool": "search"}), ("filled", {"fill": True}), ("connected", {"connect": True}), ("source", {"on": "source"}), ("constant", {"profile": rebalance.Profile("const")}), ("step", {"profile": rebalance.Profile("step")}), ("rank", {"profile": rebalance.Profile("rank")}), ("guarded", {"rounds": 3, "guard": 0.05}))

    def measured_after(label, kw):
        g = e if kw is None else rebalance.rebalance(b, e, "ratio", **kw)
        d = topology.in_degree(g, b)
        return topology.pinned(topology.skewness(topology.histogram(d), 0.03).select(F.lit(label).alias("variant"), "skew", "mean").withColumn("isolated", d.agg(F.sum((F.col("indeg") == 0).cast("long"))).scalar()))

    out = at_once([lambda v=v: measured_after(*v) for v in variants])
    return round6(union(out), "skew", "mean")


@query(
    sql_union([sql_with(n, sql_knn(20), _LID, sql_knn(10, "k10"), sqlgraph.degrees("k10")) + f"SELECT '{n}' AS dataset, (SELECT round(avg(lid) FILTER (WHERE lid_status = 'ok'), 6) FROM lid) AS mean_lid, (SELECT max(len(vec))::BIGINT FROM s) AS dim, round(skew, 6) AS skew FROM ({sqlgraph.moments('deg', 0.03)})" for n in TABLE_SETS])
)
def w_skew_vs_lid(spark, sf_dir):
    out = []
    for name in TABLE_SETS:
        e20, b = flat_edges(spark, sf_dir, name, 20)
        d = topology.in_degree(e20.where("rank <= 10"), b)
        row = topology.skewness(topology.histogram(d), 0.03).select(F.lit(name).alias("dataset"), "skew")
        out.append(row.withColumn("mean_lid", intrinsic.lid_stats(intrinsic.lid(e20)).select("mean").scalar()).withColumn("dim", load(spark, sf_dir, name).agg(F.max(F.size("vec")).cast("long")).scalar()))
    return round6(union(out), "mean_lid", "skew")


# --- theory over traces, insights, prediction ------------------------------------------------------------------------------


@query()
def hub_capture(spark, sf_dir):
    out = []
    for kind in ("flat_knn", "refined_knnpool"):
        b, q = parts(spark, sf_dir, "prefix_32")
        e = topology.pinned(builders.build(b, kind))
        trace = search.traced(search.packed(b, e, search.entry_medoid(b)), q, 10, 20)
        hubs = topology.hub_classes(topology.in_degree(e, b), 0.05).where("cls = 'hub'")
        out.append(theory.capture_rate(trace, e, hubs).withColumn("algo", F.lit(kind)))
    return union(out)


@query()
def gateway_hit(spark, sf_dir):
    b, q = parts(spark, sf_dir, "radial64")
    e = topology.pinned(builders.build(b, "ratio_knnpool"))
    trace = search.traced(search.packed(b, e, search.entry_medoid(b)), q, 10, 20)
    return theory.gateway_hits(trace, e, knn.ground_truth(q, b, 1)).agg(F.count(F.lit(1)).alias("queries"), F.avg(F.col("hit").cast("double")).alias("hit_rate"))


@query()
def hub_capture_by_centrality(spark, sf_dir):
    """Capture rate of steps by the tenth of the vertices, from near the mean to far from it, that the step leaves."""
    b, q = parts(spark, sf_dir, "prefix_32")
    b = topology.pinned(b)
    e = topology.pinned(builders.build(b, "flat_knn"))
    trace = topology.pinned(search.traced(search.packed(b, e, search.entry_medoid(b)), q, 10, 20))
    hubs = topology.hub_classes(topology.in_degree(e, b), 0.05).where("cls = 'hub'")
    tenth = topology.pinned(intrinsic.deciles(intrinsic.centrality(b, intrinsic.reference_sample(b, 100)), "to_mean", "id").select(F.col("id").alias("node"), "decile"))
    return theory.capture_rate(trace, e, hubs, tenth)


@query()
def gateway_hit_by_skew(spark, sf_dir):
    """Share of searches that pass a door of their nearest true neighbour, over graphs of different skew."""
    b, q = parts(spark, sf_dir, "radial64")
    b, q = topology.pinned(b), topology.pinned(q)
    truth, out = topology.pinned(knn.ground_truth(q, b, 1)), []
    for kind in ("flat_knn", "ratio_knnpool", "refined_knnpool", "density_scaled"):
        e = topology.pinned(builders.build(b, kind))
        trace = search.traced(search.packed(b, e, search.entry_medoid(b)), q, 10, 20)
        hit = theory.gateway_hits(trace, e, truth).agg(F.avg(F.col("hit").cast("double"))).scalar()
        out.append(topology.skewness(topology.histogram(topology.in_degree(e, b)), 0.03).select(F.lit(kind).alias("algo"), "skew").withColumn("hit_rate", hit))
    return round6(union(out), "skew", "hit_rate")


@query(
    sql_with("prefix_32", sql_knn(8), "e AS MATERIALIZED (SELECT * FROM knn)", sqlgraph.degrees("e"), *_BFS)
    + "SELECT (SELECT count(*) FROM b) AS nodes, round((SELECT avg(n) FROM deg), 6) AS mean_indeg, round((SELECT var_pop(n) FROM deg), 6) AS var_indeg, round((SELECT avg(n) * (1 - avg(n) / (count(*) - 1)) FROM deg), 6) AS var_binomial, "
    "round((SELECT avg(hops) FROM bfs WHERE hops > 0), 6) AS mean_hops, round((SELECT ln(count(*)) / ln(8) FROM b), 6) AS hops_expected, "
    "round((SELECT avg(c) FROM (SELECT x.src, sum((z.src IS NOT NULL)::INT) / count(*) AS c FROM knn x JOIN knn y ON x.src = y.src AND x.dst <> y.dst LEFT JOIN knn z ON z.src = x.dst AND z.dst = y.dst GROUP BY x.src)), 6) AS clustering, round((SELECT 8 / (count(*) - 1) FROM b), 6) AS clustering_expected"
)
def er_likeness(spark, sf_dir):
    """The neighbour graph beside a random graph of as many edges: variance of in-degrees, mean hops from the medoid, clustering, each with what the random one has."""
    e, b = flat_edges(spark, sf_dir, "prefix_32", 8)
    e, b = topology.pinned(e), topology.pinned(b)
    hops = topology.average_path(e, search.entry_medoid(b)).select("mean_hops").scalar()
    n = topology.in_degree(e, b).agg(F.count(F.lit(1)).alias("nodes"), F.avg("indeg").alias("mean_indeg"), F.var_pop("indeg").alias("var_indeg"))
    n = n.withColumn("var_binomial", F.col("mean_indeg") * (1 - F.col("mean_indeg") / (F.col("nodes") - 1))).withColumn("mean_hops", hops).withColumn("hops_expected", F.log("nodes") / F.log(F.lit(8.0)))
    n = n.withColumn("clustering", topology.clustering(e).select("clustering").scalar()).withColumn("clustering_expected", 8 / (F.col("nodes") - 1))
    return round6(n, "mean_indeg", "var_indeg", "var_binomial", "mean_hops", "hops_expected", "clustering", "clustering_expected")


@query()
def predicted_beams(spark, sf_dir):
    """A search with beams dealt by predicted cost beside one with the middle beam for all. The prediction is fitted on the even queries from features of their first
    search's results, and used on the odd ones."""
    b, q = parts(spark, sf_dir, "radial64")
    b, q = topology.pinned(b), topology.pinned(q)
    e, entry, truth = topology.pinned(builders.build(b, "ratio_knnpool")), topology.pinned(search.entry_medoid(b)), topology.pinned(knn.ground_truth(q, b, 10))
    degrees = topology.pinned(topology.in_degree(e, b))
    skew = topology.skewness(topology.histogram(degrees), 0.03).first().skew
    widths = (12, 20, 36)
    found = topology.pinned(run_sweep(b, q, e, 10, (10, *widths), entry, Params().most))
    features = topology.pinned(evaluate.query_features(found.where("beam = 10"), degrees, topology.hub_classes(degrees, 0.05), skew))
    costs = topology.pinned(evaluate.sweep_costs(found, truth, 10))
    # What a query needs: the cost of the least beam with all true neighbours, the widest one's where none has them.
    need = costs.groupBy("qid").agg(F.coalesce(F.min(F.when(F.col("recall") >= 0.999, F.col("ndc"))), F.max("ndc")).cast("double").alias("ndc"))
    even = F.pmod(F.floor(F.col("qid") / 5), F.lit(2)) == 0
    weights = evaluate.fit_cost(features.join(need, "qid").where(even))
    beams = evaluate.assign_beams(evaluate.predicted_cost(features.where(~even), weights), widths)
    both = (("predicted", costs.join(beams, ["qid", "beam"])), ("uniform", costs.where(~even & (F.col("beam") == widths[1]))))
    return round6(union([c.agg(F.lit(m).alias("mode"), F.count(F.lit(1)).alias("queries"), F.avg("recall").alias("recall"), F.min("recall").alias("least"), F.avg("ndc").alias("ndc")) for m, c in both]), "recall", "least", "ndc")


@query()
def path_detours(spark, sf_dir):
    b, q = parts(spark, sf_dir, "radial64")
    trace = search.traced(search.packed(b, builders.build(b, "ratio_knnpool"), search.entry_medoid(b)), q, 10, 20)
    return theory.monotone(trace)


@query(_per_sql("flat_knn", 20, "radial64", sqlgraph.degrees("e")) + "SELECT round(regr_slope(ndc, low), 6) AS slope, round(regr_intercept(ndc, low), 6) AS intercept, round(regr_r2(ndc, low), 6) AS r2 FROM (SELECT p.qid, p.ndc::DOUBLE AS ndc, min(d.n)::DOUBLE AS low FROM per p JOIN gt ON gt.src = p.qid JOIN deg d ON d.node = gt.dst GROUP BY 1, 2)")
def tail_regression(spark, sf_dir):
    """Cost of a query on the least in-degree among its true neighbours."""
    b, q = parts(spark, sf_dir, "radial64")
    e, truth = builders.build(b, "flat_knn"), knn.ground_truth(q, b, 10)
    low = truth.join(topology.in_degree(e, b), F.col("id") == F.col("node")).groupBy("qid").agg(F.min("indeg").cast("double").alias("low"))
    return round6(evaluate.fit_tail(evaluate.costs(run_search(b, q, e, 10, 20), truth, 10).withColumn("ndc", F.col("ndc").cast("double")).join(low, "qid"), "low", "ndc"), "slope", "intercept", "r2")


# --- live graphs ---------------------------------------------------------------------------------------------------------


def _tenth(b):
    return b.where("id % 10 = 1").select(F.col("id").alias("node"))


@query(sqlgraph.with_graph("prefix_32", "ratio_knnpool") + "SELECT src, dst FROM e WHERE src % 10 <> 1 AND dst % 10 <> 1")
def edges_after_delete(spark, sf_dir):
    b, _ = parts(spark, sf_dir, "prefix_32")
    return maintain.remove(builders.build(b, "ratio_knnpool"), _tenth(b)).select("src", "dst")


@query()
def updates_applied(spark, sf_dir):
    """Delete a tenth and put it back: nodes, edges, most out-edges, nodes without an in-edge, before and after."""
    b, _ = parts(spark, sf_dir, "prefix_32")
    e = topology.pinned(builders.build(b, "ratio_knnpool"))
    gone = _tenth(b)
    left = b.where("id % 10 <> 1")
    less = topology.pinned(maintain.apply_updates(left, e, left.limit(0), gone))
    back = topology.pinned(maintain.apply_updates(b, less, b.where("id % 10 = 1"), gone.limit(0)))
    out = []
    for label, g, n in (("built", e, b), ("deleted", less, left), ("restored", back, b)):
        d = topology.in_degree(g, n)
        out.append(topology.out_degree(g, n).agg(F.count(F.lit(1)).alias("nodes"), F.sum("outdeg").alias("edges"), F.max("outdeg").alias("most")).withColumn("no_in_edge", d.agg(F.sum((F.col("indeg") == 0).cast("long"))).scalar()).withColumn("state", F.lit(label)))
    return union(out)


@query(sql_with("prefix_32", sql_knn(10), sqlgraph.degrees("knn")) + "SELECT node, n AS indeg, CASE WHEN used <= 8000 THEN 'hot' WHEN used <= 24000 THEN 'warm' ELSE 'cold' END AS tier FROM (SELECT *, 256 * row_number() OVER (ORDER BY n DESC, node) AS used FROM deg)")
def tier_assign(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "prefix_32")
    return maintain.assign_tiers(topology.in_degree(e, b), 256, 8000, 16000)


@query()
def tier_visits(spark, sf_dir):
    e, b = flat_edges(spark, sf_dir, "prefix_32")
    q = queries_of(load(spark, sf_dir, "prefix_32"))
    trace = search.traced(search.packed(b, e, search.entry_medoid(b)), q, 10, 20)
    return maintain.hot_share(trace, maintain.assign_tiers(topology.in_degree(e, b), 256, 8000, 16000))


@query()
def quantised_recall(spark, sf_dir):
    b, q = parts(spark, sf_dir, "raw64")
    return evaluate.recall(maintain.quantised_knn(q, b, 10), knn.ground_truth(q, b, 10), 10).agg(F.avg("recall").alias("recall"))


@query()
def suggested_beam(spark, sf_dir):
    return evaluate.suggest_beam(evaluate.curve(_sweep(spark, sf_dir, "prefix_32", ("ratio_knnpool",), (10, 20, 40, 80))), 0.9)


@query()
def insights(spark, sf_dir):
    """Edge recall against the exact lists and trimmed skew of each builder: the flat and the random graph are the extremes."""
    b, _ = parts(spark, sf_dir, "prefix_32")
    exact = topology.pinned(knn.exact_knn(b, b, 16).select("src", "dst", F.lit(1).alias("hit")))
    out = []
    for kind in ALL_BUILDERS:
        e = topology.pinned(builders.build(b, kind))
        e = e.where("layer = 0") if "layer" in e.columns else e
        got = exact.join(e.select("src", "dst").distinct().withColumn("in", F.lit(1)), ["src", "dst"], "left").agg((F.sum(F.coalesce("in", F.lit(0))) / F.count(F.lit(1))))
        out.append(topology.skewness(topology.histogram(topology.in_degree(e, b)), 0.03).select(F.lit(kind).alias("algo"), "skew").withColumn("edge_recall", got.scalar()))
    return round6(union(out), "skew", "edge_recall")


@query(sqlgraph.with_graph("radial64", "flat_knn", *_BFS, _GT) + "SELECT count(*) AS truths, count(*) FILTER (WHERE bfs.node IS NOT NULL) AS reached FROM (SELECT DISTINCT dst FROM gt) t LEFT JOIN bfs ON bfs.node = t.dst")
def truth_reachability(spark, sf_dir):
    """How many of the queries' true neighbours the control graph reaches from its entry."""
    b, q = parts(spark, sf_dir, "radial64")
    seen = topology.reach(builders.build(b, "flat_knn"), search.entry_medoid(b))
    t = knn.ground_truth(q, b, 10).select(F.col("id").alias("node")).distinct().join(seen, "node", "left")
    return t.agg(F.count(F.lit(1)).alias("truths"), F.count("hops").alias("reached"))


@query()
def rebalance_placebo(spark, sf_dir):
    """Trimmed skew after factors from the true in-degrees and after factors from in-degrees dealt to the wrong nodes."""
    b, _ = parts(spark, sf_dir, "radial64")
    e = topology.pinned(builders.build(b, "ratio_knnpool"))
    out = []
    for label, profile in (("degrees", rebalance.Profile()), ("shuffled", rebalance.Profile("shuffled")), ("constant", rebalance.Profile("const"))):
        d = topology.in_degree(rebalance.rebalance(b, e, "ratio", profile), b)
        out.append(topology.skewness(topology.histogram(d), 0.03).select(F.lit(label).alias("factors"), "skew"))
    return round6(union(out), "skew")
