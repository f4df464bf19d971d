"""Measures of the data itself: intrinsic dimension, local scale, concentration and centrality of distances."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from proxgraph.functions.distance import l2
from proxgraph.operators.topology import numbered


def lid(knn: DataFrame) -> DataFrame:
    """(src, lid, lid_status) by maximum likelihood over a node's neighbour distances."""
    reachd = F.max("dist").over(Window.partitionBy("src"))
    per = knn.withColumn("far", reachd).groupBy("src").agg(F.min("dist").alias("near"), F.max("far").alias("far"), F.avg(F.when(F.col("dist") > 0, F.log(F.col("dist") / F.col("far")))).alias("mean_log"))
    status = F.when(F.col("near") <= 0, "zero_distance").when(F.col("near") >= F.col("far"), "flat").otherwise("ok")
    return per.select("src", F.when(status == "ok", -1.0 / F.col("mean_log")).alias("lid"), status.alias("lid_status"))


def lid_stats(points: DataFrame) -> DataFrame:
    ok = F.col("lid_status") == "ok"
    p = lambda q: F.percentile(F.when(ok, F.col("lid")), F.lit(q))
    return points.agg(F.sum(ok.cast("long")).alias("n_ok"), F.sum((~ok).cast("long")).alias("n_other"), p(0.25).alias("p25"), p(0.5).alias("p50"), p(0.75).alias("p75"), F.avg(F.when(ok, F.col("lid"))).alias("mean"))


def local_scale(knn: DataFrame) -> DataFrame:
    """(src, mu): mean neighbour distance."""
    return knn.groupBy("src").agg(F.avg("dist").alias("mu"))


def scaled_knn(knn: DataFrame, k: int, power: float = 1.0) -> DataFrame:
    """Neighbour lists again under local scale, with plain and scaled distances: (src, dst, dist, scaled, rank)."""
    from proxgraph.functions.distance import scaled

    mu = local_scale(knn)
    mean = mu.agg(F.avg("mu")).scalar()
    out = knn.join(mu, "src").join(mu.toDF("dst", "mu_dst"), "dst").withColumn("scaled", scaled(F.col("dist"), F.col("mu"), F.col("mu_dst"), mean, power))
    return out.withColumn("rank", F.row_number().over(Window.partitionBy("src").orderBy("scaled", "dst"))).where(F.col("rank") <= k).select("src", "dst", "dist", "scaled", "rank")


def reference_sample(vectors: DataFrame, size: int) -> DataFrame:
    """The ``size`` rows of least (id * 7919) mod 1009, ties by id: the same in every run; its size is the bound of what is broadcast."""
    return vectors.orderBy(F.pmod(F.col("id") * 7919, F.lit(1009)), "id").limit(size)


def to_references(vectors: DataFrame, references: DataFrame) -> DataFrame:
    """(id, ref, dist) to each reference but itself; references are a sample of bounded size and are broadcast."""
    refs = F.broadcast(references.select(F.col("id").alias("ref"), F.col("vec").alias("rv")))
    return vectors.join(refs, F.col("id") != F.col("ref")).select("id", "ref", l2("vec", "rv").alias("dist"))


def centrality(vectors: DataFrame, references: DataFrame) -> DataFrame:
    """(id, mean_dist, to_mean): mean distance to the references, and distance to the mean of all vectors."""
    spread = to_references(vectors, references).groupBy("id").agg(F.avg("dist").alias("mean_dist"))
    return spread.join(vectors.crossJoin(F.broadcast(centroid(vectors))).select("id", l2("vec", "mean").alias("to_mean")), "id")


def centroid(vectors: DataFrame) -> DataFrame:
    """One row: the mean vector."""
    per = vectors.select(F.posexplode("vec").alias("at", "x")).groupBy("at").agg(F.avg("x").alias("m"))
    return per.agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "m"))), lambda s: s["m"]).alias("mean"))


def concentration(vectors: DataFrame, references: DataFrame) -> DataFrame:
    """One row: spread of distances over their mean."""
    return to_references(vectors, references).agg(F.count(F.lit(1)).alias("pairs"), (F.stddev_pop("dist") / F.avg("dist")).alias("ratio"))


def deciles(rows: DataFrame, *order: str) -> DataFrame:
    """Rows with their tenth of an order, from 1; the first tenths hold the odd ones. Ranges are ordered, not all rows in one task."""
    placed = numbered(rows, *order, at="__at")
    n = placed.agg(F.count(F.lit(1))).scalar()
    whole, odd = F.floor(n / 10), n % 10
    decile = F.when(F.col("__at") < odd * (whole + 1), F.floor(F.col("__at") / (whole + 1))).otherwise(odd + F.floor((F.col("__at") - odd * (whole + 1)) / F.greatest(whole, F.lit(1))))
    return placed.withColumn("decile", (decile + 1).cast("int")).drop("__at")


def centrality_gap(vectors: DataFrame, references: DataFrame) -> DataFrame:
    """One row: mean distance of the tenth farthest from the mean less that of the tenth nearest, over the overall mean."""
    c = deciles(centrality(vectors, references), "to_mean", "id")
    at = lambda d: F.avg(F.when(F.col("decile") == d, F.col("mean_dist")))
    return c.agg(((at(10) - at(1)) / F.avg("mean_dist")).alias("gap"))


def hub_distance_cdf(vectors: DataFrame, classes: DataFrame, references: DataFrame, bins: int = 10) -> DataFrame:
    """(cls, quantile, dist) of distances from hubs and anti-hubs to the references."""
    points = vectors.join(classes.select(F.col("node").alias("id"), "cls"), "id")
    d = points.join(F.broadcast(references.select(F.col("id").alias("ref"), F.col("vec").alias("rv"))), F.col("id") != F.col("ref")).select("cls", l2("vec", "rv").alias("dist"))
    steps = [i / bins for i in range(bins + 1)]
    return d.groupBy("cls").agg(F.percentile("dist", F.array(*[F.lit(s) for s in steps])).alias("p")).select("cls", F.posexplode("p").alias("step", "dist")).select("cls", (F.col("step") / bins).alias("quantile"), "dist")
