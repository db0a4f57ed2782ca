"""Streams of edges: windowed counts, deduplication, joins, blocks and components that keep up.

The functions take a streaming (or batch) DataFrame of events or edges and give
one back; ``run_available`` works off what a folder holds and stops.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from lockgraph.functions.durable import durable, scratch_path
from lockgraph.plans.components import component_labels
from lockgraph.plans.partition import assign_new_edges


def edge_stream(spark: SparkSession, folder: str, schema: StructType, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files of a folder as they arrive; the schema is given, never guessed."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def tumbling_counts(events: DataFrame, width: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Events per type and window; rows later than ``late`` are passed over."""
    w = F.window("ts", width).alias("w")
    return events.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n"))


def sliding_counts(events: DataFrame, width: str = "1 hour", slide: str = "15 minutes", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, slide).alias("w")).agg(F.count(F.lit(1)).alias("n"))


def user_sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def distinct_edges(edges: DataFrame, late: str = "2 hours") -> DataFrame:
    """Repeats of an edge within the watermark go."""
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def clicks_before_purchases(events: DataFrame, within: str = "10 minutes", late: str = "2 hours") -> DataFrame:
    """A click and a later purchase of the same user: a join of two streams in an interval."""
    clicks = events.filter("event_type = 'click'").select(F.col("user_id").alias("who"), F.col("event_id").alias("click"), F.col("ts").alias("at")).withWatermark("at", late)
    buys = events.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("bought"), "ts").withWatermark("ts", late)
    return clicks.join(buys, F.expr(f"who = user_id AND ts > at AND ts <= at + INTERVAL {within}")).select("click", "bought")


def with_border_blocks(edges: DataFrame, border: DataFrame) -> DataFrame:
    """Arriving edges next to what is known of their source: a stream against a table."""
    return edges.join(border.withColumnRenamed("id", "src"), "src", "left")


class LiveComponents:
    """Component labels that follow a stream of edges.

    A batch joins at most the trees its edges touch: its ends are replaced by
    their labels, the small graph of labels is solved, and labels are rewritten.
    """

    def __init__(self, spark: SparkSession):
        self.labels = spark.createDataFrame([], "id long, component long")

    def update(self, batch: DataFrame, _: int = 0) -> None:
        edges = durable(batch.select("src", "dst").distinct(), "arrived")
        old = self.labels
        a = old.select(F.col("id").alias("src"), F.col("component").alias("a"))
        b = old.select(F.col("id").alias("dst"), F.col("component").alias("b"))
        between = edges.join(a, "src", "left").join(b, "dst", "left").select(F.coalesce("a", "src").alias("src"), F.coalesce("b", "dst").alias("dst"))
        merged = component_labels(between).select(F.col("id").alias("component"), F.col("component").alias("low"))
        ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct().join(old.select("id"), "id", "left_anti")
        every = old.unionByName(ends.withColumn("component", F.col("id")))
        self.labels = durable(every.join(merged, "component", "left").select("id", F.coalesce("low", "component").alias("component")), "live")


class LiveBlocks:
    """Blocks that take in new edges without a new partition."""

    def __init__(self, blocks: DataFrame):
        self.blocks = blocks

    def update(self, batch: DataFrame, _: int = 0) -> None:
        new = batch.select("src", "dst").distinct().join(self.blocks.select("src", "dst"), ["src", "dst"], "left_anti")
        self.blocks = durable(self.blocks.select("src", "dst", "block").unionByName(assign_new_edges(self.blocks, new)), "live_blocks")


def run_available(stream: DataFrame, sink, checkpoint: str | None = None, mode: str = "append") -> None:
    """Work off all that has arrived; ``sink`` is a folder, or a function of (batch, number)."""
    spark = stream.sparkSession
    writer = stream.writeStream.trigger(availableNow=True).outputMode(mode).option("checkpointLocation", checkpoint or scratch_path(spark, "stream"))
    query = writer.foreachBatch(sink).start() if callable(sink) else writer.format("parquet").start(sink)
    query.awaitTermination()
