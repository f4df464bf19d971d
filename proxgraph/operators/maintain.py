"""Updates of a live graph, placement by degree, and compressed distances."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from proxgraph.functions.distance import l2
from proxgraph.operators.builders import Params
from proxgraph.operators.knn import exact_knn, first_ranks
from proxgraph.operators.prune import strict
from proxgraph.operators.topology import pruned_union


def remove(edges: DataFrame, gone: DataFrame) -> DataFrame:
    """Edges without those from or to removed nodes (node)."""
    g = gone.select("node")
    return edges.join(g.withColumnRenamed("node", "src"), "src", "left_anti").join(g.withColumnRenamed("node", "dst"), "dst", "left_anti")


def bridges(edges: DataFrame, gone: DataFrame) -> DataFrame:
    """(src, dst) from every remaining in-neighbour of a removed node to each of its remaining out-neighbours."""
    g = gone.select("node")
    into = edges.join(g.withColumnRenamed("node", "dst"), "dst", "left_semi").join(g.withColumnRenamed("node", "src"), "src", "left_anti").select("src", F.col("dst").alias("via"))
    out = edges.join(g.withColumnRenamed("node", "src"), "src", "left_semi").join(g.withColumnRenamed("node", "dst"), "dst", "left_anti").select(F.col("src").alias("via"), "dst")
    return into.join(out, "via").where("src <> dst").select("src", "dst").distinct()


def apply_updates(vectors: DataFrame, edges: DataFrame, added: DataFrame, gone: DataFrame, params: Params = Params(), max_touch: int = 64) -> DataFrame:
    """Edges after deletes and inserts. ``vectors``: all that remain with the added (id, vec).

    Deletes: in-neighbours of a removed node get its out-neighbours as candidates. Inserts: a new node gets its nearest
    as candidates and asks them for an edge back. Only nodes with new candidates, at most ``max_touch`` per update nearest
    first, are pruned again; all others keep their rows.
    """
    kept = remove(edges, gone).select("src", "dst")
    patched = bridges(edges, gone)
    fresh = exact_knn(added, vectors, min(params.pool, max_touch)).select("src", "dst", "rank")
    back = fresh.where(F.col("rank") <= params.most).select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    more = patched.unionByName(fresh.select("src", "dst")).unionByName(back).distinct()
    touched = more.select("src").distinct()
    pool = kept.join(touched, "src", "left_semi").unionByName(more).distinct().where("src <> dst")
    # Every touched node is pruned on its own, with the vectors of its candidates: groups of nodes, dealt by hash.
    ends = pool.join(vectors.select(F.col("id").alias("src"), F.col("vec").alias("a")), "src").join(vectors.select(F.col("id").alias("dst"), F.col("vec").alias("b")), "dst")
    redone = pruned_union(ends.select("src", "dst", l2("a", "b").alias("dist")), vectors, strict(), params.most)
    same = remove(edges, gone).join(touched, "src", "left_anti").select("src", "dst", "dist")
    return first_ranks(same.unionByName(redone.select("src", "dst", "dist")), params.most)


def assign_tiers(degrees: DataFrame, bytes_each: int, hot: int, warm: int) -> DataFrame:
    """(node, indeg, tier): by falling in-degree, nodes fill ``hot`` bytes, then ``warm``; the rest is cold.

    The cumulative sum runs over the small degree histogram; only the node's place within its degree is ranked.
    """
    hist = degrees.groupBy("indeg").agg(F.count(F.lit(1)).alias("n"))
    above = hist.withColumn("above", F.coalesce(F.sum("n").over(Window.orderBy(F.col("indeg").desc()).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("indeg", "above")
    placed = degrees.join(above, "indeg").withColumn("used", (F.col("above") + F.row_number().over(Window.partitionBy("indeg").orderBy("node"))) * bytes_each)
    return placed.select("node", "indeg", F.when(F.col("used") <= hot, "hot").when(F.col("used") <= hot + warm, "warm").otherwise("cold").alias("tier"))


def hot_share(trace: DataFrame, tiers: DataFrame) -> DataFrame:
    """(tier, visits): expansions of a trace served by each tier."""
    return trace.join(tiers, "node").groupBy("tier").agg(F.count(F.lit(1)).alias("visits"))


def quantised_knn(queries: DataFrame, base: DataFrame, k: int, keep: int = 4) -> DataFrame:
    """8-bit codes pick ``keep * k`` candidates, whole vectors rank them: (qid, rank, id, dist). One step size for each coordinate, from the base's extremes."""
    dims = base.select(F.posexplode("vec").alias("i", "x")).groupBy("i").agg(F.min("x").alias("lo"), F.max("x").alias("hi"))
    box = dims.agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "lo", "hi"))), lambda s: F.struct(s["lo"].alias("lo"), F.greatest((s["hi"] - s["lo"]) / 255, F.lit(1e-12)).alias("step"))).alias("box"))

    def coded(frame: DataFrame) -> DataFrame:
        return frame.crossJoin(F.broadcast(box)).withColumn("vec", F.zip_with("vec", "box", lambda x, b: F.round((x - b["lo"]) / b["step"]) * b["step"] + b["lo"])).select("id", "vec")

    near = exact_knn(coded(queries), coded(base), keep * k).select(F.col("src").alias("qid"), F.col("dst").alias("id"))
    exact = near.join(queries.select(F.col("id").alias("qid"), F.col("vec").alias("q")), "qid").join(base.select("id", "vec"), "id").select("qid", "id", l2("q", "vec").alias("dist"))
    return exact.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id"))).where(F.col("rank") <= k).select("qid", "rank", "id", "dist")
