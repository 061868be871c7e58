"""Streaming surface over events: an incremental catalog, leaderboards of windows, and standing queries checked again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ranklens.sources.session import shared_folder

EVENT_SCHEMA = T.StructType(
    [
        T.StructField("event_id", T.LongType()),
        T.StructField("ts", T.TimestampNTZType()),
        T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("props", T.StringType()),
    ]
)


def read_events(spark: SparkSession, path: str, files_per_batch: int | None = None) -> DataFrame:
    """A stream of Parquet files of events; time as a timestamp, which watermarks need."""
    reader = spark.readStream.schema(EVENT_SCHEMA)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def run(stream: DataFrame, name: str, checkpoint: str | None = None, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there now into Parquet states in the shared folder, and reads the last; nothing
    comes to the driver. A state of mode 'complete' is the whole result, of mode 'append' what its batch adds to the ones
    before. With a checkpoint folder a later run goes on."""
    spark = stream.sparkSession
    path = shared_folder(spark, name)

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")

    writer = stream.writeStream.foreachBatch(write).outputMode(mode).trigger(availableNow=True)
    query = writer.option("checkpointLocation", checkpoint or f"{path}-checkpoint").start()
    query.awaitTermination()
    last = query.lastProgress["batchId"] if query.lastProgress else 0
    if mode == "complete":
        return catalog_state(spark, path)
    return spark.read.parquet(*[f"{path}/{n}" for n in range(last + 1)])


def leaderboard(events: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str = "6 hours", gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Value totals per user and window; rows later than the watermark are left out."""
    marked = events.withWatermark("ts", late)
    window = F.session_window("ts", gap) if kind == "session" else F.window("ts", size, slide if kind == "sliding" else None)
    keyed = marked.groupBy(window.alias("w"), "user_id").agg(F.sum(F.col("value").cast("decimal(12,2)")).cast("double").alias("score"), F.count("*").alias("n"))
    return keyed.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "score", "n")


def catalog_stream(events: DataFrame, path: str, checkpoint: str, top_n: int = 1000) -> None:
    """Keeps range, count and top entries of the measure `value` as Parquet states; each batch merges into the last.

    A state lies under its batch's number, so a batch that runs again after a failure writes the same state again."""

    def merge(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        new = batch.groupBy(F.col("user_id").cast("string").alias("entity")).agg(F.max("value").alias("value"), F.min("value").alias("low"), F.count("*").alias("n"))
        old = spark.read.parquet(f"{path}/{number - 1}") if number else None
        both = new if old is None else new.unionByName(old)
        merged = both.groupBy("entity").agg(F.max("value").alias("value"), F.min("low").alias("low"), F.sum("n").alias("n"))
        merged.write.mode("overwrite").parquet(f"{path}/{number}")

    query = events.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def catalog_state(spark: SparkSession, path: str, number: int | None = None) -> DataFrame:
    """A state by its batch's number; without one the last that was written whole."""
    if number is None:
        folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        found = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        states = [s.getPath() for s in found.listStatus(folder)]
        done = [int(s.getName()) for s in states if found.exists(spark.sparkContext._jvm.org.apache.hadoop.fs.Path(s, "_SUCCESS"))]
        number = max(done)
    return spark.read.parquet(f"{path}/{number}")


def revalidate(events: DataFrame, wanted: list[str], condition, checkpoint: str, k: int, sink: list) -> None:
    """Runs a standing query (best value per user under a condition) on each batch and notes the Jaccard of its entities
    with the list it once returned: (batch, jaccard)."""

    def check(batch: DataFrame, number: int) -> None:
        rows = batch.where(condition).groupBy("user_id").agg(F.max("value").alias("v")).orderBy(F.desc("v"), "user_id").limit(k).collect()
        got = {str(r["user_id"]) for r in rows}
        sink.append((number, len(got & set(wanted)) / max(1, len(got | set(wanted)))))

    query = events.writeStream.foreachBatch(check).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def unseen_counters(changes: DataFrame) -> DataFrame:
    """Per-entity counts of rows changed or deleted in a stream of changes (entity, op), for risk."""
    return changes.groupBy("entity").agg(F.count_if(F.col("op").isin("update", "delete")).alias("unseen"), F.count_if(F.col("op") == "insert").alias("added"))
