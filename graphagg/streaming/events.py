"""Accumulators as streaming state over the events: order-free accumulators merge micro-batch by micro-batch.

Each query reads its table as a stream of files until it is used up, and returns what the sink then holds.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphagg.lineage import shared_dir


def stream(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """The table as a stream; `ts` as a timestamp, since watermarks take no other type."""
    path = f"{sf_dir}/{name}.parquet"
    schema = spark.read.parquet(path).schema
    folder, _, last = path.rpartition("/")
    df = spark.readStream.schema(schema).option("pathGlobFilter", last if "." in last else "*").parquet(folder if _is_file(spark, path) else path)
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def _is_file(spark: SparkSession, path: str) -> bool:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(where).isFile()


def drained(df: DataFrame, mode: str) -> DataFrame:
    """Runs the stream over all that there is and returns its result as a batch, by way of the shared folder."""
    spark, path = df.sparkSession, f"{shared_dir(df.sparkSession)}/s{uuid.uuid4().hex}"
    spark.createDataFrame([], df.schema).write.parquet(path)

    def put(batch: DataFrame, n: int) -> None:
        # a batch that is run again replaces its own rows; in complete mode the last one replaces all
        batch.write.mode("overwrite").parquet(f"{path}/n={0 if mode == 'complete' else n}")

    df.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{path}-log").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).option("recursiveFileLookup", "true").parquet(path)


def tumbling(s, d):
    e = stream(s, d).withWatermark("ts", "1 hour")
    out = drained(e.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n")), "complete")
    return out.select(F.unix_seconds("window.start").alias("start"), "event_type", "n")


def sliding(s, d):
    out = drained(stream(s, d).groupBy(F.window("ts", "6 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n")), "complete")
    return out.select(F.unix_seconds("window.start").alias("start"), "n")


def state(s, d):
    """Sum, Max and Or accumulators per user as the stream's state."""
    e = stream(s, d).groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.max("value").alias("top"), F.bool_or(F.col("event_type") == "error").alias("failed"))
    return drained(e, "complete")


def session(s, d):
    out = drained(stream(s, d).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n")), "complete")
    return out.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("longest"))


def joined(s, d):
    c = s.read.parquet(f"{d}/customer.parquet").select("c_custkey", "c_mktsegment")
    out = stream(s, d).join(c, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
    return drained(out, "complete")


def deduplicated(s, d):
    """Repeated events within the watermark count once."""
    e = stream(s, d).withWatermark("ts", "30 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return drained(e.select("user_id", "event_type"), "append")


def upserted(s, d):
    """Per micro-batch, vertex state is merged with the batch's partial accumulators."""
    path = f"{shared_dir(s)}/state{uuid.uuid4().hex}"

    def merge(batch: DataFrame, n: int) -> None:
        now = batch.groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.max("value").alias("top"))
        if n:
            now = now.union(batch.sparkSession.read.parquet(f"{path}/{n - 1}")).groupBy("user_id").agg(F.sum("n").alias("n"), F.max("top").alias("top"))
        now.write.mode("overwrite").parquet(f"{path}/{n}")

    q = stream(s, d).writeStream.foreachBatch(merge).option("checkpointLocation", f"{path}-log").trigger(availableNow=True).start()
    q.awaitTermination()
    return s.read.parquet(f"{path}/{q.lastProgress['batchId']}")


STREAMS = {
    "x3_dedup": (deduplicated, "SELECT DISTINCT user_id, event_type FROM events"),
    "x6_upsert": (upserted, "SELECT user_id, count(*) AS n, max(value) AS top FROM events GROUP BY 1"),
    "x2_tumbling": (tumbling, "SELECT CAST(epoch(time_bucket(INTERVAL 1 HOUR, ts)) AS BIGINT) AS start, event_type, count(*) AS n FROM events GROUP BY ALL"),
    "x2_sliding": (sliding, "SELECT CAST(epoch(time_bucket(INTERVAL 1 HOUR, ts)) AS BIGINT) - 3600 * k AS start, count(*) AS n FROM events, range(6) AS r(k) GROUP BY ALL"),
    "x2_session": (session, "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), i AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS sid FROM g), c AS (SELECT user_id, sid, count(*) AS n FROM i GROUP BY ALL) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY 1"),
    "x4_state": (state, "SELECT user_id, count(*) AS n, max(value) AS top, bool_or(event_type = 'error') AS failed FROM events GROUP BY 1"),
    "x5_stream_static": (joined, "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1"),
}
