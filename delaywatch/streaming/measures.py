"""Measures of the real-time chain: throughput, latency of clustering, capacity."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession

from ..operators.selection import box_summary, latency_window
from . import windows

#: Events per second of one sensor in the scalability runs.
SENSOR_RATE = 10_000
RUN = "sensors int, pairs int, events long, seconds double, events_per_s double, input_rate double"


def run_throughput(spark: SparkSession, clustered: DataFrame, readings: DataFrame, sensors: int, tag: str = "throughput") -> tuple[DataFrame, DataFrame]:
    """Run a chain of monitor_stream() over what is there. (a row of RUN, the clustered delays). Events are the rows
    of `readings`, the same source in batch; the time is the whole run's, start included."""
    started = time.perf_counter()
    out = windows.run_to_table(clustered, tag)
    took = time.perf_counter() - started
    n = readings.count()
    row = (sensors, sensors * (sensors - 1), n, took, n / took, float(SENSOR_RATE * sensors))
    return spark.createDataFrame([row], RUN), out


def run_latency(clustered: DataFrame, a: str, b: str, start_us: int, samples: int = 100) -> DataFrame:
    """Five numbers of the microseconds that clustering took, over consecutive samples of a pair from a time on."""
    return box_summary(latency_window(clustered.withColumn("seq", clustered["class_id"]), a, b, start_us, samples), ("a", "b"), "took_us")


def capacity(runs: DataFrame) -> DataFrame:
    """(pairs, sensors): the largest run that kept up with its input; null if none did."""
    return runs.where("events_per_s >= input_rate").selectExpr("max(pairs) as pairs", "max_by(sensors, pairs) as sensors")
