"""Accuracy and cost of searches, hard and easy halves, and tail prediction."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from proxgraph.operators.topology import numbered


def _mean(column: str) -> Column:
    """Mean of a group's few numbers, added in ascending order whatever order they come in."""
    return F.aggregate(F.array_sort(F.collect_list(column)), F.lit(0.0).cast("double"), lambda a, b: a + b) / F.count(column)


def recall(found: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, recall): share of the k true neighbours found; 0 for queries without results."""
    hit = found.where(F.col("rank") <= k).select("qid", "id", F.lit(1).alias("hit"))
    return truth.where(F.col("rank") <= k).join(hit, ["qid", "id"], "left").groupBy("qid").agg((F.sum(F.coalesce("hit", F.lit(0))) / F.count(F.lit(1))).alias("recall"))


def adr(found: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, adr): mean distance found over mean true distance; null where the latter is 0."""
    a = found.where(F.col("rank") <= k).groupBy("qid").agg(_mean("dist").alias("got"))
    b = truth.where(F.col("rank") <= k).groupBy("qid").agg(_mean("dist").alias("best"))
    return b.join(a, "qid", "left").select("qid", F.when(F.col("best") > 0, F.col("got") / F.col("best")).alias("adr"))


def costs(found: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """One row per query: recall, adr, ndc, hops."""
    per = found.where("rank = 1").select("qid", "ndc", "hops")
    return recall(found, truth, k).join(adr(found, truth, k), "qid").join(per, "qid", "left")


def sweep_costs(found: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, beam, recall, adr, ndc, hops) of results with a ``beam``: what ``costs`` gives, for all beams at once; queries without results are left out."""
    top = found.where(F.col("rank") <= k)
    best = truth.where(F.col("rank") <= k)
    hits = top.join(best.select("qid", "id", F.lit(1).alias("hit")), ["qid", "id"], "left")
    per = hits.groupBy("qid", "beam").agg(F.sum(F.coalesce("hit", F.lit(0))).alias("hits"), _mean("dist").alias("got"), F.max(F.when(F.col("rank") == 1, F.struct("ndc", "hops"))).alias("cost"))
    per = per.join(best.groupBy("qid").agg(F.count(F.lit(1)).alias("n"), _mean("dist").alias("best")), "qid")
    return per.select("qid", "beam", (F.col("hits") / F.col("n")).alias("recall"), F.when(F.col("best") > 0, F.col("got") / F.col("best")).alias("adr"), "cost.ndc", "cost.hops")


def halves(cost: DataFrame, column: str = "ndc") -> DataFrame:
    """(qid, cost, cls): the dearer half is OQ, the cheaper TQ, and the odd one OQ; ties by id. Costs are ordered by ranges, not in one task."""
    placed = numbered(cost.select("qid", F.col(column).alias("cost"), (-F.col(column)).alias("__down")), "__down", "qid", at="__at")
    half = F.ceil(placed.agg(F.count(F.lit(1))).scalar() / 2)
    return placed.select("qid", "cost", F.when(F.col("__at") < half, "OQ").otherwise("TQ").alias("cls"))


def cost_to_recall(sweep: DataFrame, target: float) -> DataFrame:
    """(qid, beam, cost, reached): least beam of a sweep (qid, beam, recall, ndc) that reaches the target and what it costs; both null where none does."""
    hit = F.when(F.col("recall") >= target - 1e-9, F.struct(F.col("beam"), F.col("ndc")))
    per = sweep.groupBy("qid").agg(F.min(hit).alias("hit"))
    return per.select("qid", F.col("hit.beam").alias("beam"), F.col("hit.ndc").alias("cost"), F.col("hit").isNotNull().alias("reached"))


def rank_correlation(rows: DataFrame, x: str, y: str) -> DataFrame:
    """One row (n, rho): correlation of the ranks of two columns of a small table, ties sharing their mean rank."""

    def ranked(c: str):
        return F.rank().over(Window.orderBy(c)) + (F.count(F.lit(1)).over(Window.partitionBy(c)) - 1) / 2

    r = rows.where(F.col(x).isNotNull() & F.col(y).isNotNull()).select(ranked(x).cast("double").alias("x"), ranked(y).cast("double").alias("y"))
    return r.agg(F.count(F.lit(1)).alias("n"), F.corr("x", "y").alias("rho"))


def truth_connectivity(truth: DataFrame, degrees: DataFrame, cls: DataFrame, m: int = 100) -> DataFrame:
    """(cls, mean_indeg): mean in-degree of the m least connected different true neighbours of each half."""
    d = truth.join(cls, "qid").select("cls", F.col("id").alias("node")).distinct().join(degrees, "node")
    low = d.withColumn("r", F.row_number().over(Window.partitionBy("cls").orderBy("indeg", "node"))).where(F.col("r") <= m)
    return low.groupBy("cls").agg(F.avg("indeg").alias("mean_indeg"))


def curve(runs: DataFrame) -> DataFrame:
    """Mean measures by (algo, beam, cls) of per-query rows, halves and all together."""
    both = runs.unionByName(runs.withColumn("cls", F.lit("ALL")))
    return both.groupBy("algo", "beam", "cls").agg(F.avg("recall").alias("recall"), F.avg("ndc").alias("ndc"), F.avg("hops").alias("hops"), F.avg("adr").alias("adr"))


def at_recall(curves: DataFrame, target: float) -> DataFrame:
    """(algo, cls, ndc): cost at a recall, interpolated between the two beams around it; null if not reached."""
    w = Window.partitionBy("algo", "cls").orderBy("beam")
    steps = curves.withColumn("r0", F.lag("recall").over(w)).withColumn("n0", F.lag("ndc").over(w)).where(F.col("recall") >= target)
    first = steps.withColumn("i", F.row_number().over(w)).where("i = 1")
    share = (F.lit(target) - F.col("r0")) / (F.col("recall") - F.col("r0"))
    return first.select("algo", "cls", F.when(F.col("r0").isNull() | (F.col("recall") <= F.col("r0")), F.col("ndc")).otherwise(F.col("n0") + share * (F.col("ndc") - F.col("n0"))).alias("ndc"))


def latency(found: DataFrame) -> DataFrame:
    """One row: mean, P50, P99 and P99.9 of nanoseconds per query, and queries per second of one worker."""
    per = found.where("rank = 1").select("qid", "ns").distinct()
    return per.agg(F.avg("ns").alias("mean_ns"), F.percentile("ns", F.array(F.lit(0.5), F.lit(0.99), F.lit(0.999))).alias("p"), (F.count(F.lit(1)) * 1e9 / F.sum("ns")).alias("qps"))


def fit_tail(records: DataFrame, x: str, y: str) -> DataFrame:
    """One row: slope, intercept and determination of y on x."""
    return records.agg(F.regr_slope(F.col(y), F.col(x)).alias("slope"), F.regr_intercept(F.col(y), F.col(x)).alias("intercept"), F.regr_r2(F.col(y), F.col(x)).alias("r2"))


def query_features(truth: DataFrame, degrees: DataFrame, hubs: DataFrame, skew: float) -> DataFrame:
    """(qid, f0..f4) of a query's true neighbours: their mean and least in-degree, the share of anti-hubs, the query's intrinsic dimension times the graph's
    skew, and that dimension. What a query needs for them is its nearest neighbours, such as a first search finds."""
    far = F.max("dist").over(Window.partitionBy("qid"))
    near = truth.withColumn("far", far).join(degrees, F.col("id") == F.col("node")).join(hubs.where("cls = 'antihub'").select(F.col("node").alias("low"), F.lit(1).alias("anti")), F.col("id") == F.col("low"), "left")
    per = near.groupBy("qid").agg(F.avg("indeg").alias("f0"), F.min("indeg").cast("double").alias("f1"), F.avg(F.coalesce("anti", F.lit(0))).alias("f2"), (-1.0 / F.avg(F.when((F.col("dist") > 0) & (F.col("dist") < F.col("far")), F.log(F.col("dist") / F.col("far"))))).alias("lid"))
    lid = F.coalesce("lid", F.lit(0.0))
    return per.select("qid", "f0", "f1", "f2", (lid * skew).alias("f3"), lid.alias("f4"))


FEATURES = ("f0", "f1", "f2", "f4")


def fit_cost(rows: DataFrame, target: str = "ndc") -> list[float]:
    """Least squares of a cost on ``FEATURES`` by normal equations: one aggregated row of sums reaches the driver; the last weight is the constant."""
    import numpy as np

    names = [*FEATURES, "one"]
    r = rows.withColumn("one", F.lit(1.0))
    sums = r.agg(*[F.sum(F.col(a) * F.col(b)).alias(f"{a}_{b}") for a in names for b in names], *[F.sum(F.col(a) * F.col(target)).alias(f"{a}_y") for a in names]).first()
    xx, xy = np.array([[sums[f"{a}_{b}"] for b in names] for a in names], float), np.array([sums[f"{a}_y"] for a in names], float)
    return np.linalg.lstsq(xx + 1e-9 * np.trace(xx) * np.eye(len(names)), xy, rcond=None)[0].tolist()


def predicted_cost(rows: DataFrame, weights: list[float]) -> DataFrame:
    total = F.lit(float(weights[-1]))
    for name, w in zip(FEATURES, weights, strict=False):
        total = total + F.col(name) * F.lit(float(w))
    return rows.withColumn("predicted", total)


def assign_beams(predicted: DataFrame, beams: tuple[int, ...]) -> DataFrame:
    """(qid, beam): queries in order of predicted cost, in as many even classes as there are beams."""
    placed = numbered(predicted.select("qid", "predicted"), "predicted", "qid", at="__at")
    n = placed.agg(F.count(F.lit(1))).scalar()
    place = F.floor(F.col("__at") * len(beams) / n).cast("int")
    return placed.select("qid", F.element_at(F.array(*[F.lit(b) for b in sorted(beams)]), place + 1).alias("beam"))


def suggest_beam(curves: DataFrame, target: float) -> DataFrame:
    """(algo, cls, beam): least beam whose mean recall reaches the target."""
    return curves.where(F.col("recall") >= target).groupBy("algo", "cls").agg(F.min("beam").alias("beam"))
