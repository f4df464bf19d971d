"""Distances as Column expressions and as block kernels; both add squares from left to right in double precision."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def l2sq(a: Column | str, b: Column | str) -> Column:
    parts = F.zip_with(a, b, lambda x, y: (x - y) * (x - y))
    return F.aggregate(parts, F.lit(0.0).cast("double"), lambda s, v: s + v)


def l2(a: Column | str, b: Column | str) -> Column:
    return F.sqrt(l2sq(a, b))


def dot(a: Column | str, b: Column | str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0).cast("double"), lambda s, v: s + v)


def to_unit(vectors: DataFrame) -> DataFrame:
    """Scaled to length one, so that L2 order is cosine order; zero vectors become null."""
    norm = F.sqrt(dot("vec", "vec"))
    return vectors.withColumn("norm", norm).withColumn("vec", F.when(F.col("norm") > 0, F.transform("vec", lambda x: x / F.col("norm")))).drop("norm")


def to_mips(base: DataFrame, queries: DataFrame) -> tuple[DataFrame, DataFrame]:
    """One more coordinate, so that L2 order is inner-product order: what is missing to the largest norm, and 0 for queries."""
    largest = base.agg(F.max(dot("vec", "vec"))).scalar()
    lifted = base.withColumn("top", largest).withColumn("vec", F.concat("vec", F.array(F.sqrt(F.greatest(F.lit(0.0), F.col("top") - dot("vec", "vec")))))).drop("top")
    return lifted, queries.withColumn("vec", F.concat("vec", F.array(F.lit(0.0))))


def scaled(dist: Column, mu_a: Column, mu_b: Column, mu_mean: Column, power: float = 1.0) -> Column:
    """Distance under local density: longer in dense places, shorter in sparse ones."""
    return dist * F.pow(mu_mean * mu_mean / (mu_a * mu_b), F.lit(float(power)))


def block_l2(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """All distances of two blocks, coordinate by coordinate: equal to the Column form to the last bit."""
    total = np.zeros((len(a), len(b)))
    for k in range(a.shape[1]):
        step = a[:, k, None] - b[None, :, k]
        total += step * step
    return np.sqrt(total)


def near_candidates(a: np.ndarray, b: np.ndarray, count: int) -> np.ndarray:
    """Places in ``b`` of the ``count`` nearest of each row of ``a`` by matrix products, a superset by a rounding margin at the border."""
    square = (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * (a @ b.T)
    count = min(count, len(b))
    return np.argpartition(square, count - 1, axis=1)[:, :count]
