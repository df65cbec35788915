"""Windowed counts over streams of readings; late rows beyond the watermark are dropped by Spark."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import new_path


def counts(stream: DataFrame, kind: str = "tumbling", length: str = "1 day", slide: str = "6 hours", gap: str = "30 minutes", delay: str = "1 hour", once_by: str | None = None) -> DataFrame:
    """(sensor, start, end, n) of a stream with a timestamp column ts. Kinds: tumbling, sliding, session. once_by: a key
    whose repeats within the watermark count once."""
    w = {"tumbling": lambda: F.window("ts", length), "sliding": lambda: F.window("ts", length, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    d = stream.withWatermark("ts", delay)
    d = d if once_by is None else d.dropDuplicatesWithinWatermark([once_by])
    return d.groupBy(w.alias("w"), "sensor").agg(F.count("*").alias("n")).select("sensor", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def run_to_table(stream: DataFrame, tag: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there, into Parquet in the shared folder, and read the rows back. A restart with the
    same folders goes on where the run stopped; each batch is written once."""
    spark = stream.sparkSession
    path, state = new_path(spark, tag), new_path(spark, tag + "-state")
    q = stream.writeStream.format("parquet").outputMode(mode).option("path", path).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def upsert(keys: list[str], path: str) -> Callable[[DataFrame, int], None]:
    """For foreachBatch in update mode: a batch goes to a folder of its number, so that a repeated one replaces itself."""

    def put(batch: DataFrame, number: int) -> None:
        batch.dropDuplicates(keys).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return put


def latest(spark: SparkSession, path: str, keys: list[str], values: list[str]) -> DataFrame:
    """The last row of each key that upsert() wrote."""
    d = spark.read.parquet(path)
    return d.groupBy(*keys).agg(*[F.max_by(v, "batch").alias(v) for v in values])
