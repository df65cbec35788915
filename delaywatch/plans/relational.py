"""Joins, aggregates, windows and functions around readings, delays and selections, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .. import fixtures as fx
from ..functions import udf
from ..operators import selection as sel
from ..operators import signals as sg
from ..registry import _A, _S, _SEL, assigned, delays_cte, delays_of, edges_cte, edges_of, query, tidy, two, with_
from ..session import materialize

R = with_(fx.EVENTS_SQL, fx.READINGS_SQL["module"])
E = with_(*edges_cte("module"))
D = with_(*delays_cte("module"))
T = with_(*delays_cte("type"))
O = with_(*delays_cte("ordered"))
readings, delays, typed = fx.by_module, delays_of("module"), delays_of("type")
DAY = 86_400_000_000
#: End of the fixtures' month, in microseconds.
AT = 1_706_745_600_000_000


query("scan_readings", "SELECT event_id, event_type, round(value, 6) AS value FROM events WHERE event_id >= 100 AND value > 50")(lambda s, d: tidy(fx.table(s, d, "events").where("event_id >= 100 and value > 50").select("event_id", "event_type", "value")))
query("active_readings", R + "SELECT DISTINCT grp, sensor FROM readings WHERE value BETWEEN 1 AND 60 AND grp IN ('g1', 'g3') AND value IS NOT NULL")(lambda s, d: readings(s, d).where(F.col("value").between(1, 60) & F.col("grp").isin("g1", "g3") & F.col("value").isNotNull()).select("grp", "sensor").distinct())

# Joins. Spark broadcasts a side only where it finds it small enough.
query("join_inner", E + "SELECT e.grp, sensor, b, count(*) AS n FROM edges e JOIN pairs p ON e.grp = p.grp AND sensor = a GROUP BY ALL")(lambda s, d: (lambda e: e.join(sg.candidate_pairs(e).withColumnRenamed("a", "sensor"), ["grp", "sensor"]).groupBy("grp", "sensor", "b").agg(F.count("*").alias("n")))(edges_of("module")(s, d)))


def allow_list(spark):
    """Pairs an expert chose (literal rows)."""
    return spark.createDataFrame([("g1", "s00", "s01"), ("g1", "s01", "s02"), ("g2", "s10", "s12")], "grp string, a string, b string")


query("join_semi_allowlist", D + "SELECT grp, a, b, tb_us, class_id FROM delays WHERE (grp, a, b) IN (('g1', 's00', 's01'), ('g1', 's01', 's02'), ('g2', 's10', 's12'))")(lambda s, d: delays(s, d).join(allow_list(s), list(sg.PAIR), "left_semi").select(*sg.PAIR, "tb_us", "class_id"))


def ordered(s, d):
    e = fx.machine(s, d)
    pairs = sg.candidate_pairs(e)
    return pairs, sg.correlate(e)


query("join_anti_unobserved", O + "SELECT grp, a, b FROM pairs ANTI JOIN delays USING (grp, a, b)")(lambda s, d: (lambda p, x: p.join(x, list(sg.PAIR), "left_anti"))(*ordered(s, d)))
query("join_left_observed", O + "SELECT p.grp, p.a, p.b, count(x.tb_us) AS n, round(min(x.delay_s), 6) AS least FROM pairs p LEFT JOIN delays x USING (grp, a, b) GROUP BY ALL")(lambda s, d: (lambda p, x: tidy(p.join(x.groupBy(*sg.PAIR).agg(F.count("*").alias("m"), F.min("delay_s").alias("least")), list(sg.PAIR), "left").select(*sg.PAIR, F.coalesce("m", F.lit(0)).alias("n"), "least")))(*ordered(s, d)))
query("join_full_revalidate", _SEL + "SELECT coalesce(x.grp, y.grp) AS grp, count(x.a) AS n_before, count(y.a) AS n_after FROM s1 x FULL JOIN s2 y ON x.grp = y.grp AND x.a = y.a AND x.b = y.b GROUP BY ALL")(lambda s, d: (lambda x, y: x.select(*sg.PAIR, F.lit(1).alias("x")).join(y.select(*sg.PAIR, F.lit(1).alias("y")), list(sg.PAIR), "full").groupBy("grp").agg(F.count("x").alias("n_before"), F.count("y").alias("n_after")))(*two(s, d)))


@query("join_asof_edges", R + "SELECT r.grp, r.sensor, r.seq, max(e.t_us) AS edge_us FROM readings r LEFT JOIN (" + E + "SELECT * FROM edges) e ON e.grp = r.grp AND e.sensor = r.sensor AND e.t_us <= r.ts_us GROUP BY ALL")
def join_asof_edges(s, d):
    """The latest edge of the sensor at each reading: one sort of both sides together in place of a join on a range."""
    r = readings(s, d)
    both = r.select("grp", "sensor", "ts_us", "seq", F.lit(None).cast("long").alias("e")).unionByName(edges_of("module")(s, d).select("grp", "sensor", F.col("t_us").alias("ts_us"), F.lit(None).cast("long").alias("seq"), F.col("t_us").alias("e")))
    w = Window.partitionBy("grp", "sensor").orderBy("ts_us").rangeBetween(Window.unboundedPreceding, 0)
    return both.withColumn("edge_us", F.max("e").over(w)).where("seq is not null").select("grp", "sensor", "seq", "edge_us")


@query("join_interval_edges", E + "SELECT p.grp, a, b, count(*) AS n FROM pairs p JOIN edges x ON x.grp = p.grp AND x.sensor = a JOIN edges y ON y.grp = p.grp AND y.sensor = b AND y.t_us > x.t_us AND y.t_us <= x.t_us + 600000000 GROUP BY ALL")
def join_interval_edges(s, d):
    """Edges of B within ten minutes after one of A: equal buckets of ten minutes make the range a hash join."""
    e, span = edges_of("module")(s, d), 600_000_000
    x = e.select("grp", F.col("sensor").alias("a"), F.col("t_us").alias("ta"), F.floor(F.col("t_us") / span).alias("k"))
    x = x.withColumn("k", F.explode(F.array("k", F.col("k") + 1)))
    y = e.select("grp", F.col("sensor").alias("b"), F.col("t_us").alias("tb"), F.floor(F.col("t_us") / span).alias("k"))
    return x.join(y, ["grp", "k"]).where(f"a <> b and tb > ta and tb <= ta + {span}").groupBy("grp", "a", "b").agg(F.count("*").alias("n"))


query("join_range_bands", T + "SELECT a, b, tb_us, class_id, name FROM delays JOIN (VALUES ('short', 0, 600), ('middle', 600, 7200), ('long', 7200, 1e12)) v(name, lo, hi) ON delay_s >= lo AND delay_s < hi")(lambda s, d: typed(s, d).join(F.broadcast(s.createDataFrame([("short", 0.0, 600.0), ("middle", 600.0, 7200.0), ("long", 7200.0, 1e12)], "name string, lo double, hi double")), F.expr("delay_s >= lo and delay_s < hi")).select("a", "b", "tb_us", "class_id", "name"))

# Aggregates.
query("agg_sensor_totals", R + "SELECT grp, sensor, count(*) AS n, count(*) FILTER (WHERE value > 50) AS n_on, round(max(value), 6) AS most, arg_max(seq, (ts_us, seq)) AS last_seq FROM readings GROUP BY ALL")(lambda s, d: tidy(readings(s, d).groupBy("grp", "sensor").agg(F.count("*").alias("n"), F.count_if(F.col("value") > 50).alias("n_on"), F.max("value").alias("most"), F.max_by("seq", F.struct("ts_us", "seq")).alias("last_seq"))))
query("agg_cube_group_sensor", R + "SELECT grp, sensor, count(*) AS n FROM readings GROUP BY CUBE (grp, sensor)")(lambda s, d: readings(s, d).cube("grp", "sensor").agg(F.count("*").alias("n")))
_DAYS = R + "SELECT grp, day, count(*) AS n FROM (SELECT grp, CAST(floor(ts_us / 86400000000) AS BIGINT) AS day FROM readings) GROUP BY "
query("agg_rollup_group_day", _DAYS + "ROLLUP (grp, day)")(lambda s, d: readings(s, d).withColumn("day", F.floor(F.col("ts_us") / DAY)).rollup("grp", "day").agg(F.count("*").alias("n")))
query("agg_grouping_sets", _DAYS + "GROUPING SETS ((grp), (day), ())")(lambda s, d: readings(s, d).withColumn("day", F.floor(F.col("ts_us") / DAY)).groupingSets([["grp"], ["day"], []], "grp", "day").agg(F.count("*").alias("n")))
query("agg_distinct_sensors", R + "SELECT grp, count(DISTINCT sensor) AS sensors, string_agg(DISTINCT sensor, ',' ORDER BY sensor) AS names FROM readings GROUP BY grp")(lambda s, d: readings(s, d).groupBy("grp").agg(F.count_distinct("sensor").alias("sensors"), F.array_join(F.array_sort(F.collect_set("sensor")), ",").alias("names")))
query("agg_percentiles", D + "SELECT a, b, round(quantile_cont(delay_s, 0.1), 2) AS p10, round(quantile_cont(delay_s, 0.9), 2) AS p90 FROM delays GROUP BY ALL")(lambda s, d: tidy(delays(s, d).groupBy("a", "b").agg(F.percentile("delay_s", F.lit(0.1)).alias("p10"), F.percentile("delay_s", F.lit(0.9)).alias("p90")), places=2))
query("agg_pivot_levels", R + "SELECT sensor, count(*) FILTER (WHERE value > 50) AS on_1, count(*) FILTER (WHERE NOT value > 50) AS off_0 FROM readings GROUP BY sensor")(lambda s, d: sg.digitize(readings(s, d)).groupBy("sensor").pivot("level", [0, 1]).agg(F.count("seq")).select("sensor", F.coalesce("1", F.lit(0)).alias("on_1"), F.coalesce("0", F.lit(0)).alias("off_0")))
query("agg_approx_distinct")(lambda s, d: readings(s, d).groupBy("grp").agg(F.approx_count_distinct("seq", 0.02).alias("about"), F.count_distinct("seq").alias("exact")))

# Windows.
_W, _O = "PARTITION BY grp, a, b ORDER BY tb_us, ta_us, seq", ("tb_us", "ta_us", "seq")


def by_pair():
    """The order of a pair's delays; made when asked for, as it needs a session."""
    return Window.partitionBy(*sg.PAIR).orderBy(*_O)


KEY = ["a", "b", "tb_us", "class_id"]
query("win_lag_levels", R + "SELECT sensor, seq, lag(value > 50) OVER v AS was, lead(value > 50) OVER v AS next FROM readings WINDOW v AS (PARTITION BY grp, sensor ORDER BY ts_us, seq)")(lambda s, d: (lambda v, x: readings(s, d).select("sensor", "seq", F.lag(x).over(v).alias("was"), F.lead(x).over(v).alias("next")))(Window.partitionBy("grp", "sensor").orderBy("ts_us", "seq"), F.col("value") > 50))
query("win_rank_pairs", _S + "SELECT grp, a, b, rank() OVER (PARTITION BY grp ORDER BY k) AS r, dense_rank() OVER (PARTITION BY grp ORDER BY k) AS dr, round(cume_dist() OVER (PARTITION BY grp ORDER BY k), 6) AS cd, round(percent_rank() OVER (PARTITION BY grp ORDER BY k), 6) AS pr FROM summary")(lambda s, d: (lambda v: tidy(sel.pair_summary(assigned("module")(s, d)).select(*sg.PAIR, F.rank().over(v).cast("long").alias("r"), F.dense_rank().over(v).cast("long").alias("dr"), F.cume_dist().over(v).alias("cd"), F.percent_rank().over(v).alias("pr"))))(Window.partitionBy("grp").orderBy("k")))
query("win_moving_delay", D + f"SELECT a, b, tb_us, class_id, CAST(sum(tb_us - ta_us) OVER ({_W} ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS BIGINT) AS five_us FROM delays")(lambda s, d: delays(s, d).select(*KEY, F.sum(F.col("tb_us") - F.col("ta_us")).over(by_pair().rowsBetween(-4, 0)).alias("five_us")))
query("win_range_hour", D + "SELECT a, b, tb_us, class_id, count(*) OVER (PARTITION BY grp, a, b ORDER BY tb_us RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM delays")(lambda s, d: delays(s, d).select(*KEY, F.count("*").over(Window.partitionBy(*sg.PAIR).orderBy("tb_us").rangeBetween(-3_600_000_000, 0)).alias("n")))
query("win_ntile_delay", D + f"SELECT a, b, tb_us, class_id, ntile(4) OVER ({_W}) AS q FROM delays")(lambda s, d: delays(s, d).select(*KEY, F.ntile(4).over(by_pair()).cast("long").alias("q")))
query("win_first_last", D + f"SELECT a, b, tb_us, class_id, first_value(tb_us) OVER ({_W}) AS first_us, last_value(tb_us) OVER ({_W} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last_us FROM delays")(lambda s, d: delays(s, d).select(*KEY, F.first("tb_us").over(by_pair()).alias("first_us"), F.last("tb_us").over(by_pair().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("last_us")))

# Order and sets.
query("topk_delays", D + "SELECT a, b, tb_us, tb_us - ta_us AS us FROM delays ORDER BY us DESC, grp, a, b, tb_us LIMIT 20")(lambda s, d: delays(s, d).withColumn("us", F.col("tb_us") - F.col("ta_us")).orderBy(F.desc("us"), *sg.PAIR, "tb_us").limit(20).select("a", "b", "tb_us", "us"))
query("topk_per_pair", D + "SELECT a, b, tb_us, class_id FROM delays QUALIFY row_number() OVER (PARTITION BY grp, a, b ORDER BY tb_us - ta_us DESC, tb_us, class_id) <= 3")(lambda s, d: delays(s, d).withColumn("r", F.row_number().over(Window.partitionBy(*sg.PAIR).orderBy(F.desc(F.col("tb_us") - F.col("ta_us")), "tb_us", "class_id"))).where("r <= 3").select(*KEY))
query("set_union_pairs", _SEL + "SELECT * FROM s1 UNION SELECT * FROM s2")(lambda s, d: (lambda x, y: x.select(*sg.PAIR).union(y.select(*sg.PAIR)).distinct())(*two(s, d)))
query("set_intersect_pairs", _SEL + "SELECT * FROM s1 INTERSECT SELECT * FROM s2")(lambda s, d: (lambda x, y: x.select(*sg.PAIR).intersect(y.select(*sg.PAIR)))(*two(s, d)))
query("set_except_pairs", _SEL + "SELECT * FROM s2 EXCEPT SELECT * FROM s1")(lambda s, d: (lambda x, y: y.select(*sg.PAIR).subtract(x.select(*sg.PAIR)))(*two(s, d)))

# Functions.
query("fn_sensor_names", R + "SELECT DISTINCT upper(sensor) AS up, substr(sensor, 2) AS digits, lpad(substr(sensor, 2), 5, '0') AS padded, grp || ':' || sensor AS full_name, CAST(regexp_extract(sensor, '([0-9]+)', 1) AS INT) AS id FROM readings")(lambda s, d: readings(s, d).select("grp", "sensor").distinct().select(F.upper("sensor").alias("up"), F.substring("sensor", 2, 99).alias("digits"), F.lpad(F.substring("sensor", 2, 99), 5, "0").alias("padded"), F.concat_ws(":", "grp", "sensor").alias("full_name"), F.regexp_extract("sensor", "([0-9]+)", 1).cast("int").alias("id")))
query("fn_time_parts", "SELECT event_id, CAST(hour(ts) AS INT) AS h, CAST(day(ts) AS INT) AS dom, date_trunc('hour', ts) = ts AS on_hour, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS days FROM events")(lambda s, d: fx.table(s, d, "events").select("event_id", F.hour("ts").alias("h"), F.dayofmonth("ts").alias("dom"), F.expr("minute(ts) = 0 and extract(second from ts) = 0").alias("on_hour"), F.date_diff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).cast("long").alias("days")))
query("fn_math", "SELECT event_id, round(sqrt(value), 6) AS root, round(log2(value + 1), 6) AS lg, CAST(floor(value / 7) AS BIGINT) AS bin, greatest(value, 50) = value AS high, CAST(event_id % 7 AS BIGINT) AS m FROM events")(lambda s, d: fx.table(s, d, "events").select("event_id", F.round(F.sqrt("value"), 6).alias("root"), F.round(F.log2(F.col("value") + 1), 6).alias("lg"), F.floor(F.col("value") / 7).alias("bin"), (F.greatest("value", F.lit(50.0)) == F.col("value")).alias("high"), F.pmod("event_id", F.lit(7)).cast("long").alias("m")))
query("fn_sizes_arrays", _S + "SELECT grp, a, b, sizes[1] AS top, CAST(list_sum(sizes[1:3]) AS BIGINT) AS three, len(list_filter(sizes, lambda x: x > 2)) AS above_two FROM summary")(lambda s, d: sel.pair_summary(assigned("module")(s, d)).select(*sg.PAIR, F.element_at("sizes", 1).alias("top"), F.aggregate(F.slice("sizes", 1, 3), F.lit(0).cast("long"), lambda x, y: x + y).alias("three"), F.size(F.filter("sizes", lambda x: x > 2)).cast("long").alias("above_two")))
query("fn_adjacency_map", _SEL + "SELECT grp, a, string_agg(b, ',' ORDER BY b) AS outs FROM s2 GROUP BY ALL")(lambda s, d: two(s, d)[1].groupBy("grp", "a").agg(F.array_sort(F.collect_list("b")).alias("bs")).groupBy("grp").agg(F.map_from_entries(F.collect_list(F.struct("a", "bs"))).alias("m")).select("grp", F.explode("m").alias("a", "bs")).select("grp", "a", F.array_join("bs", ",").alias("outs")))
query("fn_props_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k, '{\"k\":' || json_extract_string(props, '$.k') || '}' AS again FROM events")(lambda s, d: fx.table(s, d, "events").select("event_id", F.from_json("props", "k int").alias("p")).select("event_id", "p.k", F.to_json("p").alias("again")))
query("cte_reachable_components", _SEL.rstrip() + ", reach AS (SELECT grp, b AS node FROM s2 WHERE a = 's10' UNION SELECT r.grp, s2.b FROM reach r JOIN s2 ON s2.grp = r.grp AND s2.a = r.node) SELECT * FROM reach")(lambda s, d: reachable(two(s, d)[1], "s10"))


def reachable(arrows, start: str):
    """(grp, node) reached from a sensor along arrows; a round for each step of the longest path, over N(N-1) arrows."""
    arrows = materialize(arrows.select(*sg.PAIR), "arrows")
    seen = materialize(arrows.where(F.col("a") == start).select("grp", F.col("b").alias("node")).distinct(), "seen")
    while True:
        new = seen.join(arrows.withColumnRenamed("a", "node"), ["grp", "node"]).select("grp", F.col("b").alias("node")).distinct().join(seen, ["grp", "node"], "left_anti")
        new = materialize(new, "new")
        if new.isEmpty():
            return seen
        seen = materialize(seen.union(new), "seen")


query("udf_age_weight", T + f"SELECT a, b, tb_us, class_id, round(pow(2, -0.1 * ({AT} - tb_us) / 86400000000), 6) AS wt FROM delays")(lambda s, d: tidy(udf.weighted(typed(s, d), 0.1, AT), *KEY, "wt"))
query("udaf_aged_mean", T + f"SELECT a, b, round(sum(wt * delay_s) / sum(wt), 2) AS mean_s FROM (SELECT *, pow(2, -0.1 * ({AT} - tb_us) / 86400000000) AS wt FROM delays) GROUP BY ALL")(lambda s, d: tidy(udf.weighted(typed(s, d), 0.1, AT).groupBy("a", "b").agg(udf.aged_mean()("delay_s", "wt").alias("mean_s")), places=2))


@query("udtf_mc_table", _A + "SELECT a, b, class_id, mc_id, count(*) AS n, round(avg(x), 2) AS center FROM assigned GROUP BY ALL")
def udtf_mc_table(s, d):
    s.udtf.register("mc_table", udf.mc_table())
    one = delays(s, d).groupBy(*sg.PAIR, "class_id").agg(F.array_sort(F.collect_list(F.struct("tb_us", "ta_us", "seq", "delay_s"))).alias("p"))
    one = one.select("*", F.col("p.tb_us").alias("times"), F.col("p.delay_s").alias("xs"))
    return tidy(s.sql("SELECT a, b, class_id, m.mc_id, m.n, m.center FROM {one}, LATERAL mc_table(times, xs) m", one=one), places=2)
