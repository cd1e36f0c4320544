"""Streams of events and vectors: windows, late rows, and continuous cluster upkeep."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hdvec.operators import hierarchy
from hdvec.plans.scratch import scratch_path


def events(spark: SparkSession, d: str, files_per_batch: int = 1) -> DataFrame:
    """The events table as a stream; ts as an instant, so that watermarks take it."""
    schema = spark.read.parquet(f"{d}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events*.parquet").option("maxFilesPerTrigger", files_per_batch).parquet(d)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run over all that is there now, and return the result as a table."""
    spark = stream.sparkSession
    out, state = scratch_path(spark, "stream"), scratch_path(spark, "stream-state")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    else:
        stream.writeStream.outputMode(mode).foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(out)).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def windowed_counts(stream: DataFrame, kind: str, length: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    """start, event_type, n per tumbling, sliding or session window."""
    w = F.session_window("ts", length) if kind == "session" else F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def cluster_statistics(stream: DataFrame, folder: str, centres: list[tuple[int, list[float]]]) -> None:
    """Keep additive statistics of a stream of (obj_id, vec), one version of the table per batch.

    A batch's version is written whole before the next reads it, and a repeated batch number
    overwrites the same version from the same parent, so a retry counts nothing twice.
    """
    spark = stream.sparkSession

    def step(batch: DataFrame, number: int) -> None:
        delta = hierarchy.cluster_stats(hierarchy.assign(batch, centres))
        if number:
            delta = hierarchy.add_stats(spark.read.parquet(f"{folder}/v{number - 1}"), delta)
        delta.write.mode("overwrite").parquet(f"{folder}/v{number}")

    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()


def split_late(stream: DataFrame, folder: str, time_col: str, lateness: str) -> tuple[DataFrame, DataFrame]:
    """(rows on time, late rows): late is what lies more than ``lateness`` before the newest row of the earlier batches.

    Each batch writes its rows and its newest time under its number, over what a failed
    attempt left, so a retry counts nothing twice; rows without a time are late.
    """
    spark = stream.sparkSession

    def step(batch: DataFrame, number: int) -> None:
        past = spark.read.parquet(f"{folder}/newest/n={number - 1}") if number else spark.createDataFrame([(None,)], "newest timestamp")
        seen = batch.join(F.broadcast(past))
        on_time = F.col(time_col).isNotNull() & (F.col("newest").isNull() | (F.col(time_col) >= F.col("newest") - F.expr(f"INTERVAL {lateness}")))
        for name, rows in (("on_time", seen.where(on_time)), ("late", seen.where(~on_time))):
            rows.drop("newest").write.mode("overwrite").parquet(f"{folder}/{name}/n={number}")
        latest = batch.agg(F.max(time_col).alias("t")).join(F.broadcast(past))
        latest.select(F.greatest("t", "newest").alias("newest")).write.mode("overwrite").parquet(f"{folder}/newest/n={number}")

    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return tuple(spark.read.schema(stream.schema).parquet(f"{folder}/{name}/n=*") for name in ("on_time", "late"))


def ingest(stream: DataFrame, folder: str, id_col: str, vec_col: str, dim: int) -> None:
    """Check a stream of vectors batch by batch; good rows and rejects are written under the batch's number."""
    from hdvec.sources.stores import ingest_vectors

    def step(batch: DataFrame, number: int) -> None:
        for name, rows in zip(("good", "rejects"), ingest_vectors(batch, id_col, vec_col, dim)):
            rows.write.mode("overwrite").parquet(f"{folder}/{name}/n={number}")

    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
