"""Streams over replayed files: windows, sessions, duplicates, carts and assignment to centres.

Every query has a watermark.  In append mode it bounds the state by event time: a
window is given once, when the watermark has passed its end, and rows that come
later than that are dropped; windows still open when the stream is drained stay in
its state.  Complete mode keeps every window and writes all of them anew per batch;
its queries are there to be compared with batch twins over all rows.  ``run``
drains what is there into a written table and returns it.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from loopframe.core.state import shared_dir


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream, with ``at`` as a timestamp for watermarks."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    folder, name = path.rsplit("/", 1)
    stream = spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder)
    return stream.withColumn("at", F.col("ts").cast("timestamp"))


def run(stream: DataFrame, label: str, mode: str = "append") -> DataFrame:
    """Drain a stream into a table in the shared folder and read it back."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{label}-{uuid.uuid4().hex}"
    if mode == "complete":
        def keep(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(f"{base}/out")

        stream.writeStream.outputMode("complete").foreachBatch(keep).option("checkpointLocation", f"{base}/log").trigger(availableNow=True).start().awaitTermination()
    else:
        stream.writeStream.outputMode("append").format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/log").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def tumbling(stream: DataFrame, width: str = "1 hour") -> DataFrame:
    return stream.withWatermark("at", "10 minutes").groupBy(F.window("at", width), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sliding(stream: DataFrame, width: str = "2 hours", every: str = "1 hour") -> DataFrame:
    return stream.withWatermark("at", "10 minutes").groupBy(F.window("at", width, every)).agg(F.count(F.lit(1)).alias("n"))


def sessions(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return stream.withWatermark("at", "10 minutes").groupBy(F.session_window("at", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def deduplicated(stream: DataFrame) -> DataFrame:
    """First rows per (user, type) within the watermark."""
    return stream.withWatermark("at", "3650 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")


def carts(stream: DataFrame) -> DataFrame:
    """The set of event types of each user and day."""
    return stream.withWatermark("at", "10 minutes").groupBy(F.window("at", "1 day"), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"))


def assigned(stream: DataFrame, centres: list[tuple]) -> DataFrame:
    """Each event's nearest of a few given values: a stateless join with literals."""
    options = F.array(*[F.struct(F.abs(F.col("value") - F.lit(float(v))).alias("d"), F.lit(int(c)).alias("cid")) for c, v in centres])
    return stream.select("event_id", F.array_min(options)["cid"].alias("cid"))


def ranked_edges(*, iterations: int = 5):
    """A function for ``foreachBatch`` that keeps all edges seen, appending each batch's, and ranks them anew from the start."""
    seen: dict = {}

    def on_batch(batch: DataFrame, number: int) -> DataFrame:
        from loopframe.core.state import Appended
        from loopframe.graph.pagerank import pagerank

        fresh = batch.select("src", "dst")
        if "edges" in seen:
            seen["edges"].add(fresh)
        else:
            seen["edges"] = Appended(fresh, "stream-edges")
        seen["ranks"] = pagerank(seen["edges"].df.distinct(), iterations=iterations)
        return seen["ranks"]

    on_batch.seen = seen
    return on_batch
