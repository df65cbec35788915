"""Streams over what the tables hold, compared with batch SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import fixtures as fx
from ..operators import signals as sg
from ..registry import assigned, delays_cte, folded_sql, query, with_
from . import windows
from .monitor import monitor_stream

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
PROVIDER = "spark.sql.streaming.stateStore.providerClass"


def events(spark, sf_dir):
    """The table events as a file stream: (event_id, sensor, ts, value, props)."""
    schema = fx.table(spark, sf_dir, "events").schema
    s = spark.readStream.schema(schema).parquet(f"{sf_dir}/event[s].parquet")  # a glob: the table may be one file
    return s.select("event_id", F.col("event_type").alias("sensor"), F.timestamp_micros(fx.micros("ts")).alias("ts"), fx.micros("ts").alias("ts_us"), "value", "props")


def counted(kind):
    def run(s, d):
        got = windows.run_to_table(windows.counts(events(s, d), kind, once_by="event_id" if kind == "tumbling" else None), f"stream-{kind}")
        return got.select("sensor", F.unix_micros("start").alias("start_us"), F.unix_micros("end").alias("end_us"), "n")

    return run


#: Windows that the watermark passed: an hour after the last reading's millisecond.
_PAST = " WHERE end_us <= (SELECT (max(epoch_us(ts)) // 1000) * 1000 - 3600000000 FROM events)"
_T = "SELECT event_type AS sensor, epoch_us(ts) AS t FROM events"
query("stream_tumbling_counts", f"SELECT * FROM (SELECT sensor, t // 86400000000 * 86400000000 AS start_us, t // 86400000000 * 86400000000 + 86400000000 AS end_us, count(*) AS n FROM ({_T}) GROUP BY ALL){_PAST}")(counted("tumbling"))
query("stream_sliding_counts", f"SELECT * FROM (SELECT sensor, t // 21600000000 * 21600000000 - i * 21600000000 AS start_us, t // 21600000000 * 21600000000 - i * 21600000000 + 86400000000 AS end_us, count(*) AS n FROM ({_T}), range(0, 4) r(i) GROUP BY ALL){_PAST}")(counted("sliding"))
query("stream_session_steps", f"SELECT * FROM (SELECT sensor, min(t) AS start_us, max(t) + 1800000000 AS end_us, count(*) AS n FROM (SELECT *, sum(o) OVER (PARTITION BY sensor ORDER BY t RANGE UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN t - lag(t) OVER (PARTITION BY sensor ORDER BY t) < 1800000000 THEN 0 ELSE 1 END AS o FROM ({_T}))) GROUP BY sensor, g){_PAST}")(counted("session"))


def chain(s, d):
    """The real-time chain over the file stream of events, every ordered pair watched."""
    r = events(s, d).select(F.lit("all").alias("grp"), "sensor", "ts", "ts_us", F.col("event_id").alias("seq"), "value")
    return monitor_stream(sg.digitize(r), sg.candidate_pairs(fx.by_type(s, d)))


@query("stream_cluster_equals_batch", with_(*delays_cte("type"), folded_sql(), recursive=True) + "SELECT a, b, ta_us, tb_us, class_id, mc_id, is_new FROM assigned WHERE tb_us // 1000 < (SELECT max(epoch_us(ts)) // 1000 - 10000 FROM events)")
def stream_clusters(s, d):
    """The real-time chain over the file stream of events: rows that the watermark passed equal the batch's."""
    before = s.conf.get(PROVIDER, None)
    s.conf.set(PROVIDER, ROCKS)
    try:
        got = windows.run_to_table(chain(s, d), "stream-clusters")
    finally:
        s.conf.set(PROVIDER, before) if before else s.conf.unset(PROVIDER)
    return got.select("a", "b", "ta_us", "tb_us", "class_id", "mc_id", "is_new")
