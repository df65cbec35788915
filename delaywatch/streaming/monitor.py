"""Real-time monitoring: readings to edges to delays to clusters, as two stateful operators in one stream.

Both hold rows back until the watermark passes them, so results don't depend on the order of arrival within the
watermark's delay. Clusters of a pair are the state, not its delays; a sensor's state is its last level."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..operators.clusters import Fold, Rule

EDGE = "grp string, sensor string, t_us long, edge_seq long, at timestamp"
CLUSTERED = "grp string, a string, b string, ta_us long, tb_us long, class_id int, delay_s double, mc_id int, is_new boolean, took_us double"


class Edges(StatefulProcessor):
    """Rising edges of one sensor: readings wait until the watermark passes them, then go in order of time."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.waiting = handle.getListState("waiting", "t long, seq long, level int")
        self.last = handle.getValueState("last", "level int")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        new = [(int(t), int(s), int(v)) for b in rows for t, s, v in zip(b["ts_us"], b["seq"], b["level"])]
        self.waiting.appendList(new)
        self.handle.registerTimer(min(t for t, _, _ in new) // 1000 + 1)
        return iter(())

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        limit = timerValues.getCurrentWatermarkInMs()
        rows = sorted(self.waiting.get())
        ready, later = [r for r in rows if r[0] // 1000 < limit], [r for r in rows if r[0] // 1000 >= limit]
        last, out = self.last.get() if self.last.exists() else None, []
        last = None if last is None else last[0]
        for t, seq, level in ready:
            if last == 0 and level > 0:
                out.append((*key, t, seq, pd.Timestamp(limit + 1, unit="ms")))
            last = level
        if ready:
            self.last.update((last,))
        if later:
            self.waiting.put(later)
            self.handle.registerTimer(later[0][0] // 1000 + 1)
        else:
            self.waiting.clear()
        if out:
            yield pd.DataFrame(out, columns=["grp", "sensor", "t_us", "edge_seq", "at"])

    def close(self) -> None:
        pass


def pair_processor(rule: Rule) -> StatefulProcessor:
    class Pair(StatefulProcessor):
        """Delays of one pair (latest A edge before a B edge), and their classes' clusters."""

        def init(self, handle: StatefulProcessorHandle) -> None:
            self.now = handle.getValueState("now", "ta long, n int")
            self.mcs = handle.getMapState("mcs", "class_id int, mc_id int", "w double, cf1 double, cf2 double, t long, n int, created long")
            self.made = handle.getMapState("made", "class_id int", "made int")

        def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
            import time

            edges = sorted((int(t), bool(a), int(s)) for b in rows for t, a, s in zip(b["t_us"], b["is_a"], b["seq"]))
            ta, n = self.now.get() if self.now.exists() else (None, 0)
            folds: dict[int, Fold] = {}
            known = [(k, v) for k, v in self.mcs.iterator()]
            out = []
            for t, is_a, _ in edges:
                if is_a:
                    ta, n = t, n if t == ta else 0
                    continue
                if ta is None or ta >= t:
                    continue
                start, n = time.perf_counter(), n + 1
                f = folds.get(n)
                if f is None:
                    f = folds[n] = Fold(rule)
                    f.mcs = sorted([k[1], *v] for k, v in known if k[0] == n)
                    f.made = self.made.getValue((n,))[0] if self.made.containsKey((n,)) else 0
                x = (t - ta) / 1e6
                mc, new, _ = f.put(t, x)
                out.append((*key, ta, t, n, x, mc, new, 1e6 * (time.perf_counter() - start)))
            if ta is not None:
                self.now.update((ta, n))
            for c, f in folds.items():
                kept = {m[0] for m in f.mcs}
                for k, _ in known:
                    if k[0] == c and k[1] not in kept:
                        self.mcs.removeKey((c, k[1]))
                for m in f.mcs:
                    self.mcs.updateValue((c, m[0]), tuple(m[1:]))
                self.made.updateValue((c,), (f.made,))
            if out:
                yield pd.DataFrame(out, columns=[x.split()[0] for x in CLUSTERED.split(", ")])

        def close(self) -> None:
            pass

    return Pair()


def monitor_stream(levels: DataFrame, pairs: DataFrame, rule: Rule = Rule(), delay: str = "10 seconds") -> DataFrame:
    """Clustered delays of the selected pairs from a stream of levels (grp, sensor, ts, ts_us, seq, level).

    Pairing is until_next of correlate(); took_us is the time that clustering the delay took. Readings later than the
    watermark are dropped. State is in RocksDB, which the session's setting names while the stream is started."""
    e = levels.where("level is not null").withWatermark("ts", delay).groupBy("grp", "sensor").transformWithStateInPandas(statefulProcessor=Edges(), outputStructType=EDGE, outputMode="append", timeMode="eventTime", eventTimeColumnName="at")
    roles = F.explode(F.array(F.struct(F.lit(True).alias("is_a"), F.col("sensor").alias("s")), F.struct(F.lit(False).alias("is_a"), F.col("sensor").alias("s"))))
    e = e.select("grp", "t_us", F.col("edge_seq").alias("seq"), "at", roles.alias("r")).select("grp", "t_us", "seq", "at", "r.is_a", "r.s")
    p = pairs.select("grp", "a", "b", F.explode(F.array(F.lit(True), F.lit(False))).alias("is_a")).withColumn("s", F.when(F.col("is_a"), F.col("a")).otherwise(F.col("b")))
    both = e.join(p, ["grp", "is_a", "s"]).select("grp", "a", "b", "is_a", "t_us", "seq", "at")
    return both.groupBy("grp", "a", "b").transformWithStateInPandas(statefulProcessor=pair_processor(rule), outputStructType=CLUSTERED, outputMode="append", timeMode="eventTime")
