"""Streams of events as graph edges: windowed counts, distinct edges, degrees and small censuses kept up to date."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.draws import draw
from ..graphs.model import SLICE, SPAN, node_id
from ..session import shared_path


def event_source(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    schema = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def watermarked(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)


def edge_stream(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """at, u, v: the edges of watermarked events, each once within the watermark."""
    marked = watermarked(events, delay)
    far = F.array(node_id("U", "user_id"), node_id("T", draw(F.col("event_type"))), node_id("K", F.get_json_object("props", "$.k")), node_id("H", F.date_format("ts", "yyyyMMddHH")))
    pairs = marked.select("at", node_id("E", "event_id").alias("u"), F.explode(far).alias("v")).where("v is not null")
    return pairs.dropDuplicatesWithinWatermark(["u", "v"])


def windowed_edges(events: DataFrame, width: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """begin, event_type, n: edges to users by tumbling or sliding window."""
    w = F.window("at", width, slide) if slide else F.window("at", width)
    return watermarked(events, delay).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("begin"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    return watermarked(events, delay).groupBy(F.session_window("at", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("begin"), F.col("w.end").alias("end"), "user_id", "n")


def degree_stream(edges: DataFrame) -> DataFrame:
    """nid, degree, labels after each batch in which a node gains an edge; state per node is its count of edges and a bit for each neighbour label."""
    bit = lambda far: F.call_function("shiftleft", F.lit(1), F.floor((F.col(far) % SLICE) / SPAN).cast("int"))
    sides = F.array(F.struct(F.col("u").alias("nid"), bit("v").alias("bit")), F.struct(F.col("v").alias("nid"), bit("u").alias("bit")))
    counted = edges.select(F.inline(sides)).groupBy("nid").agg(F.count(F.lit(1)).alias("degree"), F.bit_count(F.bit_or("bit")).cast("bigint").alias("labels"))
    return counted.select("nid", "degree", "labels")


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now, and stop; each batch is a folder in the shared one, so nothing is held by the driver."""
    spark = stream.sparkSession
    folder = shared_path(spark, name)

    def save(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/batch={number}")

    stream.writeStream.foreachBatch(save).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{folder}/batch=*")


def degrees_by_batch(edges: DataFrame, table_path: str):
    """A query that keeps a table of edge counts per touched node, one Parquet folder for each batch; sums of the folders are the degrees."""

    def save(batch: DataFrame, number: int) -> None:
        sides = batch.select(F.col("u").alias("nid")).union(batch.select(F.col("v").alias("nid")))
        sides.groupBy("nid").agg(F.count(F.lit(1)).alias("degree")).write.mode("overwrite").parquet(f"{table_path}/batch={number}")

    return edges.writeStream.foreachBatch(save).trigger(availableNow=True)
