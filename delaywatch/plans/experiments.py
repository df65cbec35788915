"""Queries of the experiments and of the methods that no other module registers, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import fixtures as fx
from ..operators import clusters as cl
from ..operators import selection as sel
from ..operators import signals as sg
from ..registry import EDGES, LAGGED, LEVELS, PAIRS, READS, SUMMARY, assigned, delays_cte, delays_of, delays_sql, edges_of, folded_sql, judged, query, sizes, with_

#: Sensors of the scalability runs.
SCALES = (5, 10, 15, 20, 25, 30, 35)
#: Half of 30 days, replayed at 30 times the speed: hour 12.
HALF_US = 15 * 86_400_000_000
#: End of training in the queries on aging and alerts.
TRAINED_US = 1_706_745_600_000_000
HOUR_US = 3_600_000_000

_ASSIGNED = with_(*delays_cte("module"), folded_sql(), recursive=True)


@query("level_edges", READS + f", lv AS (SELECT *, CAST(value >= 20 AS INT) + CAST(value >= 50 AS INT) + CAST(value >= 100 AS INT) AS level FROM readings) SELECT sensor || ':' || level AS sensor, ts_us AS t_us, seq AS edge_seq FROM (SELECT *, {LAGGED} AS before FROM lv) WHERE before <> level AND level > 0")
def level_edges(s: SparkSession, d: str) -> DataFrame:
    return sg.expand_levels(sg.digitize(fx.by_type(s, d), "bands", cuts=(20.0, 50.0, 100.0))).select("sensor", "t_us", "edge_seq")


@query("sensor_groups", with_(fx.EVENTS_SQL) + "SELECT r_name AS grp, count(DISTINCT user_id) AS sensors, count(*) AS readings FROM ev JOIN customer ON c_custkey = user_id JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY r_name")
def sensor_groups(s: SparkSession, d: str) -> DataFrame:
    """Prior knowledge: a customer's region is the group of the customer's sensor. Spark picks the joins by size."""
    nation, region = fx.table(s, d, "nation"), fx.table(s, d, "region")
    known = fx.table(s, d, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    readings = fx.events(s, d).select(F.col("user_id").alias("sensor"))
    g = sg.group_sensors(readings, known.select(F.col("c_custkey").alias("sensor"), F.col("r_name").alias("grp")))
    return g.groupBy("grp").agg(F.count_distinct("sensor").alias("sensors"), F.count("*").alias("readings"))


def further(change: str, sensor: str) -> str:
    """SQL of the edges of changed levels."""
    return READS + f", {LEVELS}, w AS (SELECT grp, {sensor} AS sensor, seq, {change} FROM lv) SELECT sensor, ts_us AS t_us, seq AS edge_seq FROM (SELECT *, {LAGGED} AS before FROM w) WHERE before = 0 AND level > 0"


query("sensor_inverted", further("ts_us, 1 - level AS level", "sensor || '~'"))(lambda s, d: sg.edges(sg.invert_sensor(sg.digitize(fx.by_type(s, d)))).select("sensor", "t_us", "edge_seq"))
query("sensor_shifted", further(f"ts_us + {HOUR_US} AS ts_us, level", "sensor || '+'"))(lambda s, d: sg.edges(sg.shift_sensor(sg.digitize(fx.by_type(s, d)), HOUR_US)).select("sensor", "t_us", "edge_seq"))

_USERS = with_(fx.EVENTS_SQL, fx.by_user_sql(max(SCALES)), LEVELS, EDGES, PAIRS, delays_sql("until_next"))
_RANKS = "rk AS (SELECT sensor, row_number() OVER (ORDER BY sensor) AS r FROM (SELECT DISTINCT sensor FROM readings)), ns AS (SELECT unnest([5, 10, 15, 20, 25, 30, 35]) AS n)"


@query("scale_pairs", _USERS.rstrip() + f", {_RANKS}, pr AS (SELECT greatest(x.r, y.r) AS r, count(*) AS m FROM delays JOIN rk x ON x.sensor = a JOIN rk y ON y.sensor = b GROUP BY a, b, x.r, y.r), po AS (SELECT n, count(*) AS sensors FROM ns JOIN rk ON r <= n GROUP BY n) SELECT CAST(po.n AS INT) AS n, sensors * (sensors - 1) AS pairs, count(m) AS observed, CAST(coalesce(sum(m), 0) AS BIGINT) AS delays FROM po LEFT JOIN pr ON pr.r <= po.n GROUP BY po.n, sensors")
def scale_pairs(s: SparkSession, d: str) -> DataFrame:
    """Pairs and delays that n sensors bring, of every pair: one pass over the largest n serves all of them."""
    readings = fx.by_user(max(SCALES))(s, d)
    e = sg.edges(sg.digitize(readings))
    delays = sg.correlate(e, sg.candidate_pairs(e), window="until_next")
    # At most 35 sensors, so one task ranks them.
    rank = readings.select("sensor").distinct().withColumn("r", F.row_number().over(Window.orderBy("sensor")))
    n = F.explode(F.array(*[F.lit(x) for x in SCALES]))
    per = delays.groupBy("a", "b").agg(F.count("*").alias("m"))
    per = per.join(rank.select(F.col("sensor").alias("a"), F.col("r").alias("ra")), "a").join(rank.select(F.col("sensor").alias("b"), F.col("r").alias("rb")), "b")
    seen = per.withColumn("n", n).where("greatest(ra, rb) <= n").groupBy("n").agg(F.count("*").alias("observed"), F.sum("m").alias("delays"))
    possible = rank.withColumn("n", n).where("r <= n").groupBy("n").agg(F.count("*").alias("k"))
    zero = F.lit(0).cast("long")
    return possible.join(seen, "n", "left").select("n", (F.col("k") * (F.col("k") - 1)).alias("pairs"), F.coalesce("observed", zero).alias("observed"), F.coalesce("delays", zero).alias("delays"))


@query("latency_window", with_(*delays_cte("type")) + f"SELECT a, b, ta_us, tb_us, class_id FROM delays WHERE a = 'click' AND b = 'purchase' AND tb_us >= (SELECT min(ts_us) FROM ev) + {HALF_US} ORDER BY tb_us, ta_us, seq LIMIT 100")
def latency_window(s: SparkSession, d: str) -> DataFrame:
    """The 100 consecutive samples of one pair whose clustering is timed: a report of fixed length."""
    start = fx.by_type(s, d).agg(F.min("ts_us")).first()[0]
    if start is None:
        return delays_of("type")(s, d).limit(0).select("a", "b", "ta_us", "tb_us", "class_id")
    return sel.latency_window(delays_of("type")(s, d), "click", "purchase", start + HALF_US).select("a", "b", "ta_us", "tb_us", "class_id")


query("age_weights", with_(*delays_cte("type")) + f"SELECT a, b, tb_us, class_id, round(pow(2, -0.1 * ({TRAINED_US} - tb_us) / 86400000000), 6) AS weight FROM delays")(lambda s, d: delays_of("type")(s, d).select("a", "b", "tb_us", "class_id", F.round(sg.age_weight((F.lit(TRAINED_US) - F.col("tb_us")) / cl.US_PER_DAY, 0.1), 6).alias("weight")))


@query("mc_geometry", _ASSIGNED + "SELECT a, b, class_id, mc_id, round(avg(x), 2) AS center, round(sqrt(greatest(avg(x * x) - avg(x) * avg(x), 0)) / avg(x), 4) AS rel_radius FROM assigned GROUP BY ALL")
def mc_geometry(s: SparkSession, d: str) -> DataFrame:
    """Center, and radius relative to it, of every final cluster."""
    m = cl.final_mcs(assigned("module")(s, d))
    c = cl.center(F.col("w"), F.col("cf1"))
    return m.select("a", "b", "class_id", "mc_id", F.round(c, 2).alias("center"), F.round(cl.radius(F.col("w"), F.col("cf1"), F.col("cf2")) / c, 4).alias("rel_radius"))


query("regular_clusters", _ASSIGNED + "SELECT a, b, class_id, mc_id, m, CASE WHEN nth <= 2 * l THEN 'regular' ELSE 'outlier' END AS label FROM (SELECT *, row_number() OVER (PARTITION BY grp, a, b ORDER BY m DESC, class_id, mc_id) AS nth FROM (SELECT grp, a, b, class_id, mc_id, count(*) AS m FROM assigned GROUP BY ALL) JOIN (SELECT grp, a, b, count(DISTINCT class_id) AS l FROM assigned GROUP BY ALL) USING (grp, a, b))")(lambda s, d: sel.label_clusters(assigned("module")(s, d)).select("a", "b", "class_id", "mc_id", "m", "label"))


@query("naive_pairs", with_(*delays_cte("module")) + "SELECT p.grp, count(*) AS pairs, count(n) AS observed, CAST(coalesce(sum(n), 0) AS BIGINT) AS delays FROM pairs p LEFT JOIN (SELECT grp, a, b, count(*) AS n FROM delays GROUP BY ALL) USING (grp, a, b) GROUP BY p.grp")
def naive_pairs(s: SparkSession, d: str) -> DataFrame:
    """What watching every ordered pair costs in each group."""
    e = edges_of("module")(s, d)
    pairs = sg.candidate_pairs(e)
    return sg.observed_pairs(pairs, sg.correlate(e, pairs, window="until_next")).groupBy("grp").agg(F.count("*").alias("pairs"), F.count_if(F.col("n") > 0).alias("observed"), F.sum("n").alias("delays"))


#: The expected result: pairs of one group are selected alike without groups.
@query("grouping_equivalence", with_(*delays_cte("module"), folded_sql(), SUMMARY, recursive=True) + f"SELECT a, b, true AS grouped, true AS ungrouped FROM summary WHERE {' OR '.join(judged('2', '0.7'))}")
def grouping_equivalence(s: SparkSession, d: str) -> DataFrame:
    """Pairs that selection keeps with groups, without them, or both; pairs across groups aren't compared."""
    readings = fx.by_module(s, d)
    home = readings.select("sensor", "grp").distinct()
    chosen = []
    for r in (readings, sg.group_sensors(readings)):
        e = sg.edges(sg.digitize(r))
        delays = sg.correlate(e, sg.candidate_pairs(e), window="until_next")
        chosen.append(sel.select_pairs(sel.pair_summary(cl.cluster_delays(delays)), 2.0, 0.7).select("a", "b"))
    a, b = (home.select(F.col("sensor").alias(x), F.col("grp").alias("g" + x)) for x in "ab")
    within = chosen[1].join(a, "a").join(b, "b").where("ga = gb").select("a", "b", F.lit(True).alias("y"))
    both = chosen[0].withColumn("x", F.lit(True)).join(within, ["a", "b"], "full")
    return both.select("a", "b", F.coalesce("x", F.lit(False)).alias("grouped"), F.coalesce("y", F.lit(False)).alias("ungrouped"))


RULES = [("rare_cluster", "n < 10", "warning"), ("new_cluster", f"created >= {TRAINED_US}", "notice"), ("slow", "n >= 10 and cf1 / w > 86400", "error")]


@query("alerts", _ASSIGNED.rstrip() + f", mcs AS (SELECT a, b, class_id, mc_id, count(*) AS n, min(tb_us) AS created, avg(x) AS c FROM assigned GROUP BY ALL) SELECT a, b, class_id, mc_id, 'rare_cluster' AS rule, 'warning' AS severity FROM mcs WHERE n < 10 UNION ALL SELECT a, b, class_id, mc_id, 'new_cluster', 'notice' FROM mcs WHERE created >= {TRAINED_US} UNION ALL SELECT a, b, class_id, mc_id, 'slow', 'error' FROM mcs WHERE n >= 10 AND c > 86400")
def alerts(s: SparkSession, d: str) -> DataFrame:
    return sel.alerts(cl.final_mcs(assigned("module")(s, d)), RULES).select("a", "b", "class_id", "mc_id", "rule", "severity")


_FLAGGED = "fl AS (SELECT a, b, step FROM assigned QUALIFY count(*) OVER (PARTITION BY grp, a, b, class_id, mc_id) <= 0.1 * count(*) OVER (PARTITION BY grp, a, b, class_id))"
_FAULTY = "tr AS (SELECT printf('s%02d', i) AS a, printf('s%02d', j) AS b, event_id AS step FROM ev, range(0, 5) x(i), range(5, 10) y(j) WHERE k >= 97)"


@query("anomaly_score", with_(*delays_cte("ordered"), folded_sql(), _FLAGGED, _FAULTY, recursive=True) + "SELECT tp, np - tp AS fp, nt - tp AS fn, round(tp / np, 6) AS precision, round(tp / nt, 6) AS recall FROM (SELECT (SELECT count(*) FROM fl SEMI JOIN tr USING (a, b, step)) AS tp, (SELECT count(*) FROM fl) AS np, (SELECT count(*) FROM tr) AS nt)")
def anomaly_score(s: SparkSession, d: str) -> DataFrame:
    """Delays flagged as members of rare clusters against the planted faulty steps, whose pairs straddle the fault."""
    flagged = sel.flag_rare(assigned("ordered")(s, d), share=0.1, sizes=sizes("ordered")(s, d))
    i, j = (F.explode(F.sequence(F.lit(x), F.lit(x + 4))) for x in (0, 5))
    truth = fx.events(s, d).where("k >= 97").withColumn("i", i).withColumn("j", j)
    truth = truth.select(F.format_string("s%02d", "i").alias("a"), F.format_string("s%02d", "j").alias("b"), F.col("event_id").alias("step"))
    got = sel.score(flagged, truth, ("a", "b", "step"))
    return got.select("tp", "fp", "fn", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"))
