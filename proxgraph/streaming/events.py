"""Structured Streaming over the event table, read as a file stream and run to the end of what is there.

Every query returns the sink's final table, so that it can be held against the same statement over the batch table.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from proxgraph.sources.sets import table

QUERIES: dict = {}
ORACLES: dict = {}


def query(oracle: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return register


def shared(spark: SparkSession) -> str:
    from proxgraph.operators.topology import shared_dir

    return f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"


#: First days of the bands of a month that arrive as one file each.
BANDS = (1, 9, 17, 25)


def event_stream(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, str]:
    """The events cut by time into files that arrive one per trigger, in order; and the folder of this stream's state.

    A file source takes files by age, so the bands are written one after another.
    """
    home = shared(spark)
    e = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    for low, high in zip(BANDS, (*BANDS[1:], 32), strict=True):
        e.where((F.dayofmonth("ts") >= low) & (F.dayofmonth("ts") < high)).coalesce(1).write.mode("append").parquet(f"{home}/in")
    return spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(f"{home}/in"), home


def drain(stream: DataFrame, home: str, mode: str) -> DataFrame:
    """Run to the end into Parquet (append) or a memory table's last state (complete), and return it."""
    spark = stream.sparkSession
    if mode == "append":
        stream.writeStream.format("parquet").option("checkpointLocation", f"{home}/state").option("path", f"{home}/out").outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{home}/out")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{home}/out-{number}")
        batch.sparkSession.createDataFrame([(number,)], "n long").write.mode("overwrite").parquet(f"{home}/last")

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{home}/state").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    last = spark.read.parquet(f"{home}/last").first().n
    return spark.read.schema(stream.schema).parquet(f"{home}/out-{last}")


_HOUR = "date_trunc('hour', ts)"


@query(f"SELECT {_HOUR}::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def st_tumbling(spark, sf_dir):
    s, home = event_stream(spark, sf_dir)
    out = drain(s.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")), home, "complete")
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("SELECT (epoch_ms(w * 21600000))::TIMESTAMP AS start, count(*) AS n FROM (SELECT unnest([floor(epoch_ms(ts) / 21600000)::BIGINT, floor(epoch_ms(ts) / 21600000)::BIGINT - 1]) AS w FROM events) GROUP BY 1")
def st_sliding(spark, sf_dir):
    s, home = event_stream(spark, sf_dir)
    out = drain(s.groupBy(F.window("ts", "12 hours", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n")), home, "complete")
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, session")
def st_session(spark, sf_dir):
    s, home = event_stream(spark, sf_dir)
    out = drain(s.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n")), home, "complete")
    return out.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY event_type")
def st_running(spark, sf_dir):
    s, home = event_stream(spark, sf_dir)
    return drain(s.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")), home, "complete")


@query("SELECT start, n FROM (SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, max(max(ts)) OVER () AS top FROM events GROUP BY 1) WHERE start + INTERVAL 1 DAY <= top - INTERVAL 2 HOUR")
def st_watermark_late(spark, sf_dir):
    """Days that the watermark has closed, each written once; rows come in order here, so none is late."""
    s, home = event_stream(spark, sf_dir)
    out = drain(s.withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n")), home, "append")
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT count(*) AS n, count(DISTINCT event_id) AS ids FROM events")
def st_dedup(spark, sf_dir):
    """Every event arrives twice; the watermark bounds what is remembered."""
    s, home = event_stream(spark, sf_dir)
    twice = s.select("*", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy"))
    out = drain(twice.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), home, "append")
    return out.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("event_id").alias("ids"))


@query("SELECT label, count(*) AS n FROM events JOIN embeddings ON vec_id = event_id % (SELECT count(*) FROM embeddings) GROUP BY label")
def st_stream_static(spark, sf_dir):
    """Arrivals joined with the vectors that they name."""
    s, home = event_stream(spark, sf_dir)
    v = table(spark, sf_dir, "embeddings").select("vec_id", "label")
    n = v.count()
    return drain(s.withColumn("vec_id", F.col("event_id") % n).join(v, "vec_id").groupBy("label").agg(F.count(F.lit(1)).alias("n")), home, "complete")


@query("SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def st_stream_stream(spark, sf_dir):
    s, home = event_stream(spark, sf_dir)
    a = s.where("event_type = 'click'").withWatermark("ts", "1 day").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t1"))
    b = s.where("event_type = 'purchase'").withWatermark("ts", "1 day").select(F.col("user_id").alias("u2"), F.col("event_id").alias("purchase"), F.col("ts").alias("t2"))
    both = a.join(b, (F.col("user_id") == F.col("u2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr("INTERVAL 1 HOUR")))
    return drain(both.select("click", "purchase"), home, "append")


@query("SELECT user_id, count(*) AS degree, count(*) FILTER (WHERE event_type = 'error') AS retractions FROM events GROUP BY user_id")
def st_degree_state(spark, sf_dir):
    """Degrees kept as keyed state: a partial aggregate per trigger, merged into the table of all before it."""
    s, home = event_stream(spark, sf_dir)

    def merge(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        fresh = batch.groupBy("user_id").agg(F.count(F.lit(1)).alias("degree"), F.sum((F.col("event_type") == "error").cast("long")).alias("retractions"))
        if number:
            fresh = spark.read.parquet(f"{home}/v{number - 1}").unionByName(fresh).groupBy("user_id").agg(F.sum("degree").alias("degree"), F.sum("retractions").alias("retractions"))
        fresh.write.mode("overwrite").parquet(f"{home}/v{number}")  # a version per trigger: a replay writes the same one again
        spark.createDataFrame([(number,)], "n long").write.mode("overwrite").parquet(f"{home}/last")

    s.writeStream.foreachBatch(merge).option("checkpointLocation", f"{home}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{home}/v{spark.read.parquet(f'{home}/last').first().n}")


@query(
    "SELECT id, op, event_id FROM (SELECT event_id % (SELECT count(*) FROM embeddings) AS id, CASE WHEN event_type = 'error' THEN 'delete' ELSE 'upsert' END AS op, event_id, row_number() OVER (PARTITION BY event_id % (SELECT count(*) FROM embeddings) ORDER BY ts DESC, event_id DESC) AS r FROM events) WHERE r = 1"
)
def st_index_ingest(spark, sf_dir):
    """Latest operation on every vector of an arrival stream, merged trigger by trigger."""
    s, home = event_stream(spark, sf_dir)
    n = table(spark, sf_dir, "embeddings").count()

    def merge(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        rows = batch.select((F.col("event_id") % n).alias("id"), F.when(F.col("event_type") == "error", "delete").otherwise("upsert").alias("op"), "event_id", "ts")
        if number:
            rows = rows.unionByName(spark.read.parquet(f"{home}/v{number - 1}"))
        last = rows.groupBy("id").agg(F.max(F.struct("ts", "event_id", "op")).alias("m")).select("id", "m.op", "m.event_id", "m.ts")
        last.write.mode("overwrite").parquet(f"{home}/v{number}")
        spark.createDataFrame([(number,)], "n long").write.mode("overwrite").parquet(f"{home}/last")

    s.writeStream.foreachBatch(merge).option("checkpointLocation", f"{home}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{home}/v{spark.read.parquet(f'{home}/last').first().n}").select("id", "op", "event_id")
