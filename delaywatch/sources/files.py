"""Readings from Parquet, ORC, CSV and JSON files, as tables or file streams, and results partitioned by group and day."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.clusters import US_PER_DAY

READING = "grp string, sensor string, step long, ts_us long, value double, seq long"
FORMATS = ("parquet", "orc", "csv", "json")


def _format(kind: str) -> str:
    if kind not in FORMATS:
        raise ValueError(f"no format {kind}; there are {', '.join(FORMATS)}")
    return kind


def read_readings(spark: SparkSession, path: str, kind: str = "parquet", schema: str = READING) -> DataFrame:
    """Readings with a stated schema: no inference pass, and filters and columns reach the scan."""
    return spark.read.schema(schema).format(_format(kind)).load(path)


def stream_readings(spark: SparkSession, path: str, kind: str = "parquet", schema: str = READING, files_per_batch: int | None = None) -> DataFrame:
    """The same files as a stream."""
    reader = spark.readStream.schema(schema).format(_format(kind))
    return (reader if files_per_batch is None else reader.option("maxFilesPerTrigger", files_per_batch)).load(path)


def write_by_day(df: DataFrame, path: str, time: str = "ts_us", kind: str = "parquet", mode: str = "error") -> None:
    """Rows in folders of group and day, which later scans prune. Rows of one folder are dealt over several files by a
    hash of the time, so that a large group isn't one task."""
    d = df.withColumn("day", F.floor(F.col(time) / US_PER_DAY))
    d.repartition("grp", "day", F.pmod(F.xxhash64(time), F.lit(16))).write.format(_format(kind)).mode(mode).partitionBy("grp", "day").save(path)


def replay_slices(df: DataFrame, path: str, speedup: float, slice_us: int) -> None:
    """Readings as they are replayed, in a folder for each slice of replay time: files for stream_readings()."""
    from ..operators.signals import replay

    d = replay(df, speedup).withColumn("slice", F.floor(F.col("replay_us") / slice_us))
    d.repartitionByRange("slice", "replay_us").write.mode("error").partitionBy("slice").parquet(path)
