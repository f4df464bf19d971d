"""Vector sets derived from the tables, as DataFrames (id, vec) and as DuckDB SQL of the same rows."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

QUERY_SHARE = 5


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def raw64(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: x.cast("double")).alias("vec"))


def prefix(m: int):
    def build(spark: SparkSession, sf_dir: str) -> DataFrame:
        return raw64(spark, sf_dir).withColumn("vec", F.slice("vec", 1, m))

    return build


def radial64(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Norms spread over a fixed grid by id: a centre, and many isolated vertices."""
    factor = F.lit(0.7) + F.lit(0.6) * F.pmod(F.col("id") * 7919, F.lit(1000)) / F.lit(1000.0)
    return raw64(spark, sf_dir).withColumn("vec", F.transform("vec", lambda x: x * factor))


def grown(spark: SparkSession, sf_dir: str, copies: int) -> DataFrame:
    """``radial64`` with ``copies`` of every vector, each coordinate moved by up to 0.05 by a hash of id, copy and place."""
    shift = lambda i: (F.pmod(F.xxhash64("id", "copy", i), F.lit(100_001)) / F.lit(1_000_000.0)) - F.lit(0.05)
    many = radial64(spark, sf_dir).withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    return many.select((F.col("id") * copies + F.col("copy")).alias("id"), F.transform("vec", lambda x, i: x + shift(i)).alias("vec"))


def part2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), F.array(F.col("p_size") / F.lit(50.0), (F.col("p_retailprice") - 1000) / F.lit(500.0)).alias("vec"))


def order4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per order: integer sums, so that ties are exact."""
    sums = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(
        F.sum(F.col("l_quantity").cast("long")).alias("a"), F.count(F.lit(1)).alias("b"), F.sum(F.round(F.col("l_discount") * 100).cast("long")).alias("c"), F.sum(F.round(F.col("l_tax") * 100).cast("long")).alias("d")
    )
    return sums.select(F.col("l_orderkey").alias("id"), F.array(*[F.col(c).cast("double") for c in "abcd"]).alias("vec"))


KINDS = ("click", "error", "purchase", "signup", "view")


def user8(spark: SparkSession, sf_dir: str) -> DataFrame:
    hour = F.hour("ts")
    counts = table(spark, sf_dir, "events").groupBy("user_id").agg(
        *[F.sum((F.col("event_type") == k).cast("double")).alias(k) for k in KINDS],
        F.sum((hour < 8).cast("double")).alias("early"), F.sum(((hour >= 8) & (hour < 16)).cast("double")).alias("day"), F.sum((F.col("value") > 100).cast("double")).alias("large"),
    )
    return counts.select(F.col("user_id").alias("id"), F.array(*KINDS, "early", "day", "large").alias("vec"))


def doc_count256(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hashed word counts: a bucket is the first byte of a word's digest. Where every id is one document's, texts are counted where they are read."""
    documents = table(spark, sf_dir, "documents").select("doc_id", "text")
    if not documents.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1 OR doc_id IS NULL").isEmpty():
        return _grouped_counts(documents)
    return documents.select("doc_id", F.col("text").cast("binary").alias("text")).mapInArrow(_counted, "id long, vec array<double>")


#: Different words whose buckets a worker keeps.
WORDS = 1 << 18


class _Buckets(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > WORDS:
            self.clear()
        self[word] = bucket = hashlib.md5(word).digest()[0] if word else 256
        return bucket


def _counted(batches):
    """(id, vec) of the documents that have words; the empty word between two separators counts in a bucket that is dropped."""
    buckets = _Buckets()
    for batch in batches:
        ids, texts = batch.column("doc_id").to_numpy(), batch.column("text")
        for low in range(0, len(ids), 512):
            own, rows = [], []
            for i, text in zip(ids[low : low + 512].tolist(), texts.slice(low, 512).to_pylist(), strict=True):
                words = (text or b"").replace(b"\n", b" ").replace(b"\t", b" ").split(b" ")
                counts = np.bincount(np.fromiter(map(buckets.__getitem__, words), np.int16, len(words)), minlength=257)[:256]
                if counts.any():
                    own.append(i)
                    rows.append(counts)
            if own:
                values = np.concatenate(rows).astype(np.float64)
                yield pa.RecordBatch.from_arrays([pa.array(own, pa.int64()), pa.ListArray.from_arrays(pa.array(np.arange(0, len(values) + 1, 256, dtype=np.int32)), pa.array(values))], names=["id", "vec"])


def _grouped_counts(documents: DataFrame) -> DataFrame:
    """The same of documents of which several may have one id: their counts are added."""
    words = documents.select("doc_id", F.explode(F.split("text", r"[ \n\t]+")).alias("w")).where("w <> ''")
    bucket = F.conv(F.substring(F.md5("w"), 1, 2), 16, 10).cast("int")
    counts = words.groupBy("doc_id", bucket.alias("b")).agg(F.count(F.lit(1)).alias("n")).groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("b", "n"))).alias("m"))
    return counts.select(F.col("doc_id").alias("id"), F.transform(F.sequence(F.lit(0), F.lit(255)), lambda b: F.coalesce(F.try_element_at("m", b), F.lit(0)).cast("double")).alias("vec"))


def doc_unit256(spark: SparkSession, sf_dir: str) -> DataFrame:
    from proxgraph.functions.distance import to_unit

    return to_unit(doc_count256(spark, sf_dir)).where("vec IS NOT NULL")


_RAW = "SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE) AS vec FROM embeddings"
_DOC = r"""SELECT doc_id AS id, list_transform(range(0, 256), lambda b: coalesce(m[b], 0)::DOUBLE) AS vec FROM (SELECT doc_id, map_from_entries(list((b, n))) AS m FROM
 (SELECT doc_id, b, count(*) AS n FROM (SELECT doc_id, ('0x' || substr(md5(w), 1, 2))::INTEGER AS b FROM (SELECT doc_id, unnest(regexp_split_to_array(text, '[ \n\t]+')) AS w FROM documents) WHERE w <> '') GROUP BY 1, 2) GROUP BY 1)"""
SQL: dict[str, str] = {
    "raw64": _RAW,
    "radial64": "SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE * (0.7::DOUBLE + 0.6::DOUBLE * ((vec_id * 7919) % 1000) / 1000.0::DOUBLE)) AS vec FROM embeddings",
    "part2": "SELECT p_partkey AS id, [p_size / 50.0::DOUBLE, (p_retailprice - 1000) / 500.0::DOUBLE] AS vec FROM part",
    "order4": "SELECT l_orderkey AS id, [sum(l_quantity::BIGINT)::DOUBLE, count(*)::DOUBLE, sum(round(l_discount * 100)::BIGINT)::DOUBLE, sum(round(l_tax * 100)::BIGINT)::DOUBLE] AS vec FROM lineitem GROUP BY 1",
    "user8": "SELECT user_id AS id, [" + ", ".join(f"sum((event_type = '{k}')::INT)::DOUBLE" for k in KINDS) + ", sum((hour(ts) < 8)::INT)::DOUBLE, sum((hour(ts) >= 8 AND hour(ts) < 16)::INT)::DOUBLE, sum((value > 100)::INT)::DOUBLE] AS vec FROM events GROUP BY 1",
    "doc_count256": _DOC,
    "doc_unit256": f"SELECT id, list_transform(vec, lambda x: x / sqrt(list_inner_product(vec, vec))) AS vec FROM ({_DOC}) WHERE list_inner_product(vec, vec) > 0",
}
SETS = {"raw64": raw64, "radial64": radial64, "part2": part2, "order4": order4, "user8": user8, "doc_count256": doc_count256, "doc_unit256": doc_unit256}
for _m in (2, 4, 8, 16, 32, 64):
    SETS[f"prefix_{_m}"] = prefix(_m)
    SQL[f"prefix_{_m}"] = f"SELECT vec_id AS id, list_slice(list_transform(embedding, lambda x: x::DOUBLE), 1, {_m}) AS vec FROM embeddings"


def base_of(vectors: DataFrame) -> DataFrame:
    return vectors.where(F.col("id") % QUERY_SHARE != 0)


def queries_of(vectors: DataFrame) -> DataFrame:
    return vectors.where(F.col("id") % QUERY_SHARE == 0)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return SETS[name](spark, sf_dir)


def sql_with(name: str, *more: str) -> str:
    """Opening of a query: the whole set ``s``, base ``b`` and queries ``q``, then ``more`` common table expressions."""
    parts = [f"s AS MATERIALIZED ({SQL[name]})", f"b AS MATERIALIZED (SELECT * FROM s WHERE id % {QUERY_SHARE} <> 0)", f"q AS MATERIALIZED (SELECT * FROM s WHERE id % {QUERY_SHARE} = 0)", *more]
    return "WITH RECURSIVE " + ", ".join(parts) + " "


def sql_knn(k: int, name: str = "knn", left: str = "b", right: str = "b") -> str:
    """Common table expression of neighbour lists (src, dst, dist, rank)."""
    return (
        f"{name} AS MATERIALIZED (SELECT src, dst, dist, rank FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY dist, dst)::INTEGER AS rank FROM "
        f"(SELECT x.id AS src, y.id AS dst, list_distance(x.vec, y.vec) AS dist FROM {left} x JOIN {right} y ON x.id <> y.id)) WHERE rank <= {k})"
    )
