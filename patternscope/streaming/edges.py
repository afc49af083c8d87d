"""Edge-pattern supports over an event stream, and windowed counts; insert-only supports never fall, so updates are final bounds."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from ..graph import PropertyGraph
from ..operators.mine import mine_topk
from ..plans.scratch import cut, passing, scratch_dir


def event_stream(spark: SparkSession, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def deduplicated(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Late rows beyond the watermark are dropped, and repeats of an event within it."""
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def endpoint_counts(events: DataFrame) -> DataFrame:
    """Distinct events and users of each user-event label pair, with state per (type, user) only: the first level is the
    streaming aggregate, the second runs on its snapshots."""
    return events.groupBy("event_type", "user_id").agg(F.count("*").alias("n"))


def edge_supports(counts: DataFrame) -> DataFrame:
    """``event_type, img_event, img_user, min_image``; the labels differ, so density equals min-image."""
    out = counts.groupBy("event_type").agg(F.sum("n").alias("img_event"), F.count("*").alias("img_user"))
    return out.withColumn("min_image", F.least("img_event", "img_user"))


def accepted(spark: SparkSession, path: str, schema, watermark: str = "1 hour") -> DataFrame:
    """``event_type, events``: what deduplication keeps of a stream of files, one file a micro-batch."""
    kept = deduplicated(event_stream(spark, path, schema), watermark).select("event_id", "event_type")
    return run_available(spark, kept, f"accepted-{uuid.uuid4().hex}").groupBy("event_type").agg(F.count("*").alias("events"))


def windowed(events: DataFrame, kind: str = "tumbling", watermark: str = "1 hour") -> DataFrame:
    """Counts by type in tumbling hours or hours sliding by a quarter; by user in sessions of 30 minutes."""
    e = events.withWatermark("ts", watermark)
    if kind == "session":
        w = F.session_window("ts", "30 minutes")
        return e.groupBy("user_id", w.alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")
    w = F.window("ts", "1 hour") if kind == "tumbling" else F.window("ts", "1 hour", "15 minutes")
    return e.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n")


def run_available(spark: SparkSession, stream: DataFrame, name: str, mode: str = "append", keys: tuple[str, ...] = ()) -> DataFrame:
    """Run a stream over what is there and return what it says as a stored table. Every micro-batch writes its rows as Parquet to
    the shared folder, none go through the driver.

    'append': finished rows, each written once. 'update': the rows that a batch changed; the last one of each of ``keys`` counts.
    'complete': all rows of the last batch, for session windows, which have no update mode."""
    out, shape = f"{scratch_dir(spark)}/stream-{name}", stream.schema

    def save(rows: DataFrame, batch: int) -> None:
        rows.withColumn("batch_", F.lit(batch).cast("long")).write.mode("overwrite").parquet(f"{out}/rows/{batch}")  # the same folder when a batch is run again

    q = stream.writeStream.foreachBatch(save).outputMode(mode).option("checkpointLocation", f"{out}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.schema(StructType(shape.fields + [StructField("batch_", LongType())])).parquet(f"{out}/rows/*")
    if mode == "update":
        rest = [c for c in stream.columns if c not in keys]
        rows = rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch_").alias("last")).select(*keys, "last.*")
    elif mode == "complete":
        rows = rows.join(F.broadcast(rows.agg(F.max("batch_").alias("batch_"))), "batch_")
    return cut(rows.select(*stream.columns), name)


def user_edges(events: DataFrame) -> DataFrame:
    """``src, dst, src_label, dst_label`` of each event and its user; users' ids start at 10^12."""
    return events.filter("event_id is not null and user_id is not null").select(
        F.col("event_id").alias("src"), (F.lit(10**12) + F.col("user_id")).cast("long").alias("dst"), F.col("event_type").alias("src_label"), F.lit("user").alias("dst_label"))


def mined(spark: SparkSession, edges: DataFrame, name: str, k: int, max_edges: int = 2, measure: str = "density", every: int = 1) -> DataFrame:
    """``batch, rank, code, n_edges, support, family``: the ``k`` best patterns of all edges so far, mined again after every
    ``every`` micro-batches and after the last. ``edges``: a stream of ``src, dst, src_label, dst_label``; repeats count once.

    Edges lie in the shared folder, a folder a batch that a repeated batch writes anew, and answers likewise. A run of the miner
    reads the whole graph, so ``every`` sets how often that is paid. An empty stream gives no rows."""
    out, seen = f"{scratch_dir(spark)}/mined-{name}", []

    def mine(session: SparkSession, batch: int) -> None:
        with passing():
            whole = cut(session.read.schema(edges.schema).parquet(f"{out}/edges/*").distinct(), "stream-edges")
            ends = whole.select(F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("src_label").alias("label")), F.struct(F.col("dst").alias("v"), F.col("dst_label").alias("label")))).alias("e"))
            answers = mine_topk(PropertyGraph(ends.select("e.*").distinct(), whole).stored(), k, measure, max_edges).frame(session)
            answers.select(F.lit(batch).cast("long").alias("batch"), "*").write.mode("overwrite").parquet(f"{out}/answers/{batch}")

    def take(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{out}/edges/{batch}")
        seen.append(batch)
        if (batch + 1) % every == 0:
            mine(rows.sparkSession, batch)

    edges.writeStream.foreachBatch(take).option("checkpointLocation", f"{out}/state").trigger(availableNow=True).start().awaitTermination()
    if seen and (seen[-1] + 1) % every:
        mine(spark, seen[-1])
    shape = "batch long, rank int, code string, n_edges int, support double, family string"
    return spark.read.schema(shape).parquet(f"{out}/answers/*") if seen else spark.createDataFrame([], shape)
