"""Measures over stored traces: hub capture, gateway hits, monotone paths."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def capture_rate(trace: DataFrame, edges: DataFrame, hubs: DataFrame, buckets: DataFrame | None = None) -> DataFrame:
    """One row (chances, captures): the steps at whose vertex a hub is a neighbour, and those of them whose next vertex is a hub; with ``buckets``
    (node, decile), a row for each decile of the vertices left."""
    w = Window.partitionBy("qid").orderBy("step")
    steps = trace.withColumn("next", F.lead("node").over(w)).where("next IS NOT NULL")
    heads = edges.join(hubs.select(F.col("node").alias("dst")), "dst", "left_semi").select(F.col("src").alias("node")).distinct()
    tried = steps.join(heads, "node", "left_semi")
    hit = tried.join(hubs.select(F.col("node").alias("next"), F.lit(1).alias("hit")), "next", "left")
    counted = (F.count(F.lit(1)).alias("chances"), F.sum(F.coalesce("hit", F.lit(0))).alias("captures"))
    return hit.agg(*counted) if buckets is None else hit.join(buckets, "node").groupBy("decile").agg(*counted)


def gateway_hits(trace: DataFrame, edges: DataFrame, truth: DataFrame) -> DataFrame:
    """(qid, hit): whether a search expanded an in-neighbour of its nearest true neighbour."""
    doors = truth.where("rank = 1").select("qid", F.col("id").alias("dst")).join(edges.select("src", "dst"), "dst").select("qid", F.col("src").alias("node")).distinct()
    hit = trace.join(doors, ["qid", "node"], "left_semi").select("qid").distinct().withColumn("hit", F.lit(True))
    return truth.where("rank = 1").select("qid").join(hit, "qid", "left").select("qid", F.coalesce("hit", F.lit(False)).alias("hit"))


def monotone(trace: DataFrame) -> DataFrame:
    """(qid, steps, detours, monotone): steps that go away from the query, and whether there are none."""
    w = Window.partitionBy("qid").orderBy("step")
    d = trace.withColumn("away", (F.col("dist") > F.lag("dist").over(w)).cast("long"))
    return d.groupBy("qid").agg(F.count(F.lit(1)).alias("steps"), F.sum(F.coalesce("away", F.lit(0))).alias("detours")).withColumn("monotone", F.col("detours") == 0)
