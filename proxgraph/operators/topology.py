"""Degrees, skewness, hubs, gateways, reachability and other measures of a directed graph given as (src, dst) edges."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Bytes of edges that a task may hold whole.
HELD = 64 << 20


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, which driver and executors share. Where it is unset, a local session gets a temporary folder and a cluster an error."""
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not folder:
        if sc.master.split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        import tempfile

        folder = tempfile.mkdtemp(prefix="proxgraph-")
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(folder)
    return folder


def pinned(df: DataFrame) -> DataFrame:
    """Cut lineage by a reliable checkpoint in the shared folder."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def numbered(df: DataFrame, *order: str, at: str = "at") -> DataFrame:
    """``df`` with its rows' places, from 0, in an order of its columns: ranges are sorted apart, and counts of the ranges, one row each, give their
    offsets, so no task sees all rows. Ties of the whole order are numbered arbitrarily."""
    low = (1 << 33) - 1
    parts = pinned(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__m", F.monotonically_increasing_id()))
    part = F.shiftright("__m", 33)
    counts = parts.groupBy(part.alias("__p")).agg(F.count(F.lit(1)).alias("__n"))
    before = counts.select("__p", F.coalesce(F.sum("__n").over(Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__b"))
    return parts.withColumn("__p", part).join(before, "__p").withColumn(at, F.col("__b") + F.col("__m").bitwiseAND(low)).drop("__m", "__p", "__b")


def in_degree(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, indeg) of every node, zeros too. Counts are pre-aggregated, so hubs do not weigh on the shuffle."""
    counted = edges.groupBy(F.col("dst").alias("node")).agg(F.count(F.lit(1)).alias("n"))
    return nodes.select(F.col("id").alias("node")).join(counted, "node", "left").select("node", F.coalesce("n", F.lit(0)).cast("long").alias("indeg"))


def out_degree(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    counted = edges.groupBy(F.col("src").alias("node")).agg(F.count(F.lit(1)).alias("n"))
    return nodes.select(F.col("id").alias("node")).join(counted, "node", "left").select("node", F.coalesce("n", F.lit(0)).cast("long").alias("outdeg"))


def histogram(degrees: DataFrame, column: str = "indeg") -> DataFrame:
    """(degree, nodes): as many rows as there are different degrees; every skewness comes from it."""
    return degrees.groupBy(F.col(column).alias("degree")).agg(F.count(F.lit(1)).alias("nodes"))


def _moments(hist: DataFrame, weight: Column) -> DataFrame:
    """n, mean, sd and skewness from a histogram by raw integer power sums, exact to the last division."""
    w = hist.withColumn("w", weight).withColumn("d", F.col("degree").cast("decimal(20,0)"))
    sums = w.agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("d")).cast("double").alias("s1"), F.sum(F.col("w") * F.col("d") * F.col("d")).cast("double").alias("s2"), F.sum(F.col("w") * F.col("d") * F.col("d") * F.col("d")).cast("double").alias("s3"))
    mean = F.col("s1") / F.col("n")
    variance = F.col("s2") / F.col("n") - mean * mean
    third = F.col("s3") / F.col("n") - 3 * mean * F.col("s2") / F.col("n") + 2 * mean * mean * mean
    return sums.select(F.col("n").cast("long").alias("n"), mean.alias("mean"), F.sqrt(variance).alias("sd"), F.when(variance > 1e-12, third / F.pow(variance, F.lit(1.5))).alias("skew"))


def skewness(hist: DataFrame, trim: float = 0.0) -> DataFrame:
    """One row (n, mean, sd, skew); ``trim`` drops that share of the nodes at each end, in order of degree.

    A bucket keeps the part of it that lies between the two cuts; the histogram is small, so its window is too.
    """
    order = Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, 0)
    placed = hist.withColumn("upto", F.sum("nodes").over(order)).withColumn("all", F.sum("nodes").over(Window.partitionBy()))
    cut = F.floor(F.col("all") * F.lit(trim) + F.lit(1e-9))
    kept = F.least(F.col("upto"), F.col("all") - cut) - F.greatest(F.col("upto") - F.col("nodes"), cut)
    return _moments(placed, F.greatest(F.lit(0), kept))


def hub_classes(degrees: DataFrame, share: float = 0.01) -> DataFrame:
    """(node, indeg, cls): the share of nodes of most and of least in-degree, at least one of each."""
    n = degrees.agg(F.greatest(F.lit(1), F.floor(F.count(F.lit(1)) * F.lit(share) + F.lit(1e-9))).cast("long")).scalar()
    sized = degrees.withColumn("m", n)
    # Two rank windows over all nodes would be one task; thresholds on the small histogram leave only border nodes to rank.
    hist = histogram(degrees)
    down = Window.orderBy(F.col("degree").desc()).rowsBetween(Window.unboundedPreceding, -1)
    up = Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, -1)
    borders = hist.withColumn("above", F.coalesce(F.sum("nodes").over(down), F.lit(0))).withColumn("below", F.coalesce(F.sum("nodes").over(up), F.lit(0)))
    near = sized.join(borders.withColumnRenamed("degree", "indeg"), "indeg")
    top = near.where(F.col("above") < F.col("m")).withColumn("r", F.row_number().over(Window.partitionBy("indeg").orderBy("node"))).where(F.col("above") + F.col("r") <= F.col("m")).select("node", "indeg", F.lit("hub").alias("cls"))
    low = near.where(F.col("below") < F.col("m")).withColumn("r", F.row_number().over(Window.partitionBy("indeg").orderBy("node"))).where(F.col("below") + F.col("r") <= F.col("m")).select("node", "indeg", F.lit("antihub").alias("cls"))
    return top.unionByName(low)


def gateways(edges: DataFrame, targets: DataFrame) -> DataFrame:
    """(node, size): how many in-neighbours lead to each target, zero too."""
    counted = edges.join(targets.select(F.col("node").alias("dst")), "dst", "left_semi").groupBy(F.col("dst").alias("node")).agg(F.countDistinct("src").alias("n"))
    return targets.select("node").join(counted, "node", "left").select("node", F.coalesce("n", F.lit(0)).alias("size"))


def _walked(edges: DataFrame, seeds: DataFrame, max_hops: int | None) -> DataFrame:
    """``reach`` in one task, which reads the edges from the shared folder."""
    from proxgraph.operators.dealt import Rows, fresh_path, table_at

    spark, graph, start = edges.sparkSession, fresh_path(edges.sparkSession), fresh_path(edges.sparkSession)
    edges.write.parquet(graph)
    seeds.select(F.col("node").cast("long").alias("node")).distinct().write.parquet(start)

    def run(batches):
        for _ in batches:
            pass
        t = table_at(graph, ["src", "dst"])
        first = table_at(start, ["node"]).column("node").to_numpy()
        src, dst = t.column("src").to_numpy(), t.column("dst").to_numpy()
        ids = np.unique(np.concatenate([src, dst, first]))
        src, dst, now = (np.searchsorted(ids, v) for v in (src, dst, first))
        order = np.argsort(src, kind="stable")
        rows, hops, hop = Rows(np.bincount(src, minlength=len(ids)), dst[order]), np.full(len(ids), -1, np.int32), 0
        hops[now] = 0
        while len(now) and (max_hops is None or hop < max_hops):
            hop += 1
            heads = rows.of_rows(now)[1]
            now = np.unique(heads[hops[heads] < 0])
            hops[now] = hop
        seen = hops >= 0
        yield pa.RecordBatch.from_arrays([pa.array(ids[seen]), pa.array(hops[seen])], names=["node", "hops"])

    return spark.range(0, 1, 1, 1).mapInArrow(run, "node long, hops int")


def reach(edges: DataFrame, seeds: DataFrame, max_hops: int | None = None, stride: int = 4) -> DataFrame:
    """(node, hops) of everything reachable from ``seeds`` (node), within ``max_hops`` where given: breadth-first rounds, each a join and a grouped minimum.

    Edges of at most ``HELD`` bytes are walked in one task. Of more, ``stride`` rounds go between two checkpoints; the rounds end when a stride has found nothing new.
    """
    edges = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    if 16 * edges.count() <= HELD:
        return _walked(edges, seeds, max_hops)
    edges = pinned(edges.distinct())
    seen = pinned(seeds.select("node").distinct().withColumn("hops", F.lit(0)))
    known, hop = seen.count(), 0
    while max_hops is None or hop < max_hops:
        for _ in range(stride if max_hops is None else min(stride, max_hops - hop)):
            step = edges.join(seen.where(F.col("hops") == hop).select(F.col("node").alias("src")), "src", "left_semi").select(F.col("dst").alias("node"), F.lit(hop + 1).alias("hops"))
            seen = seen.unionByName(step).groupBy("node").agg(F.min("hops").alias("hops"))
            hop += 1
        seen = pinned(seen)
        now = seen.count()
        if now == known or seen.where(F.col("hops") == hop).isEmpty():
            break
        known = now
    return seen


def clustering(edges: DataFrame) -> DataFrame:
    """One row: mean over nodes of the share of ordered pairs of out-neighbours that an edge joins."""
    e = edges.select("src", "dst").distinct()
    pairs = e.alias("x").join(e.alias("y"), F.col("x.src") == F.col("y.src")).where("x.dst <> y.dst").select(F.col("x.src").alias("node"), F.col("x.dst").alias("u"), F.col("y.dst").alias("v"))
    closed = pairs.join(e.select(F.col("src").alias("u"), F.col("dst").alias("v"), F.lit(1).alias("hit")), ["u", "v"], "left")
    per = closed.groupBy("node").agg((F.sum(F.coalesce("hit", F.lit(0))) / F.count(F.lit(1))).alias("c"))
    return per.agg(F.count(F.lit(1)).alias("nodes"), F.avg("c").alias("clustering"))


def backlinks(edges: DataFrame, cap: int, vectors: DataFrame | None = None, rule=None) -> DataFrame:
    """Edges and their reverses: the ``cap`` shortest of each source, or with ``vectors`` and a ``rule`` its pool pruned by that rule where it
    exceeds the cap. In the first form each task keeps only what can stay of its own rows (the window's group limit)."""
    from proxgraph.operators.knn import first_ranks

    both = edges.select("src", "dst", "dist").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "dist")).distinct()
    if rule is None:
        return first_ranks(both, cap)
    both = pinned(both)
    over = both.groupBy("src").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > cap).select("src")
    again = pruned_union(both.join(over, "src", "left_semi"), vectors, rule, cap)
    return first_ranks(both.join(over, "src", "left_anti").unionByName(again.drop("rank")), cap)


def pruned_union(edges: DataFrame, vectors: DataFrame, rule, most: int, rows: int = 4096) -> DataFrame:
    """Each source's heads (src, dst, dist) as one pool, pruned by ``rule`` to at most ``most``: (src, dst, dist, rank).

    Sources are dealt by hash to groups of about ``rows`` edges, each with the vectors of its heads.
    """
    import numpy as np
    import pyarrow as pa

    from proxgraph.operators.knn import EDGES, edge_table, matrix
    from proxgraph.operators.prune import Distances, occlude

    pool = pinned(edges.select("src", "dst", "dist").distinct())
    groups = max(1, -(-pool.count() // rows))
    placed = pool.join(vectors.select(F.col("id").alias("dst"), "vec"), "dst").select(F.pmod(F.xxhash64("src"), F.lit(groups)).alias("part"), "src", "dst", "dist", "vec")

    def run(t: pa.Table) -> pa.Table:
        src, dst, dist = (t.column(c).to_numpy() for c in ("src", "dst", "dist"))
        order = np.lexsort((dst, dist, src))
        src, dst, dist, x = src[order], dst[order], dist[order], matrix(t.column("vec"))[order]
        kept, ranks = [], []
        cuts = [0, *(np.flatnonzero(np.diff(src)) + 1).tolist(), len(src)]
        for a, b in zip(cuts, cuts[1:], strict=False):
            own = occlude(-1, np.arange(b - a), dist[a:b], Distances(x[a:b]), rule, most) + a
            kept.append(own)
            ranks.append(np.arange(1, len(own) + 1))
        at = np.concatenate(kept)
        return edge_table(src[at], dst[at], dist[at], np.concatenate(ranks))

    return placed.groupBy("part").applyInArrow(run, EDGES)


def repaired(edges: DataFrame, vectors: DataFrame, seeds: DataFrame, most: int) -> DataFrame:
    """Edges and, for every node that ``seeds`` (node) do not reach, one more from its nearest reached node with room (with any, if none has).

    One round: the nearest reached node of every lost one is found exactly, so all that were lost are attached. Only nodes that are the nearest of
    more lost ones than they have room for exceed ``most``.
    """
    from proxgraph.operators.knn import exact_knn, first_ranks

    edges = pinned(edges.select("src", "dst", "dist"))
    seen = reach(edges, seeds).select(F.col("node").alias("id"))
    lost = pinned(vectors.join(seen, "id", "left_anti").select("id", "vec"))
    if lost.isEmpty():
        return first_ranks(edges, 1 << 30)
    full = edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= most).select("id")
    reached = pinned(vectors.join(seen, "id", "left_semi").select("id", "vec"))
    room = pinned(reached.join(full, "id", "left_anti"))
    nearest = exact_knn(lost, reached if room.isEmpty() else room, 1)
    return first_ranks(edges.unionByName(nearest.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "dist")).distinct(), 1 << 30)


def average_path(edges: DataFrame, sources: DataFrame) -> DataFrame:
    """One row (sources, pairs, mean_hops): mean number of hops from the sources (node) to all other nodes that each of them reaches."""
    out = None
    for row in sources.select("node").collect():  # a stated few
        one = reach(edges, edges.sparkSession.createDataFrame([(row.node,)], "node long")).where("hops > 0")
        out = one if out is None else out.unionByName(one)
    return out.agg(F.lit(sources.count()).cast("long").alias("sources"), F.count(F.lit(1)).alias("pairs"), F.avg("hops").alias("mean_hops"))


def transitivity(knn: DataFrame) -> DataFrame:
    """One row: share of two-step pairs that are neighbours themselves."""
    e = knn.select("src", "dst")
    two = e.join(e.toDF("dst", "end"), "dst").where("src <> end").select("src", "end").distinct()
    hit = two.join(e.select("src", F.col("dst").alias("end"), F.lit(1).alias("hit")), ["src", "end"], "left")
    return hit.agg(F.count(F.lit(1)).alias("pairs"), (F.sum(F.coalesce("hit", F.lit(0))) / F.count(F.lit(1))).alias("rate"))


def candidate_budget(degrees: DataFrame, base: int) -> DataFrame:
    """Budget of candidates: between once and twice ``base``, more for nodes of low in-degree."""
    return degrees.withColumn("budget", F.lit(2 * base) - F.least(F.lit(base), F.col("indeg")))
