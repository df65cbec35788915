"""Queries on periods, nesting, demotion, rule tables and samples, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import fixtures as fx
from ..operators import clusters as cl
from ..operators import sampling
from ..operators import selection as sel
from ..operators import signals as sg
from ..registry import LAGGED, LEVELS, READS, SUMMARY, assigned, delays_cte, delays_of, folded_sql, judged, query, tidy, with_

#: The middle of the events' 30 days.
HALF_US = 1_705_363_200_000_000
#: End of training in the queries on aging.
TRAINED_US = 1_706_745_600_000_000
#: Settings from weak to strict.
PATH = ((10.0, 0.3), (5.0, 0.5), (3.0, 0.6), (2.0, 0.7))

_A = with_(*delays_cte("module"), folded_sql(), recursive=True)
_S = with_(*delays_cte("module"), folded_sql(), SUMMARY, recursive=True)
_D = "SELECT grp, a, b FROM summary WHERE " + " OR ".join(judged("{r}", "{t}"))
_CHOSEN = _D.format(r=2, t=0.7)


def split_delays(kind: str) -> tuple[str, ...]:
    *before, delays = delays_cte(kind)
    whole = delays.replace("delays AS (", "whole AS (", 1)
    return (*before, whole, f"delays AS (SELECT * REPLACE (CASE WHEN tb_us < {HALF_US} THEN '1' ELSE '2' END || ':' || grp AS grp) FROM whole)")


@query("revalidate_pairs", with_(*split_delays("module"), folded_sql(), SUMMARY, f"chosen AS ({_CHOSEN})", recursive=True) + "SELECT grp, a, b, CASE WHEN x AND y THEN 'kept' WHEN x THEN 'lost' ELSE 'gained' END AS status FROM (SELECT grp[3:] AS grp, a, b, true AS x FROM chosen WHERE grp[1] = '1') FULL JOIN (SELECT grp[3:] AS grp, a, b, true AS y FROM chosen WHERE grp[1] = '2') USING (grp, a, b)")
def revalidate_pairs(s: SparkSession, d: str) -> DataFrame:
    """Pairs selected in the first half of the events against those of the second."""
    return sel.revalidate_periods(delays_of("module")(s, d), HALF_US)


_PATH = " UNION ALL ".join(f"SELECT CAST({i} AS INT) AS setting, * FROM ({_D.format(r=r, t=t)})" for i, (r, t) in enumerate(PATH, 1))


@query("diagram_nesting", _S + f", path AS ({_PATH}) SELECT x.setting, count(y.setting) AS kept, count(*) - count(y.setting) AS added FROM path x LEFT JOIN path y ON y.setting = x.setting - 1 AND y.grp = x.grp AND y.a = x.a AND y.b = x.b WHERE x.setting > 1 GROUP BY x.setting")
def diagram_nesting(s: SparkSession, d: str) -> DataFrame:
    points = F.array(*[F.struct(F.lit(i).alias("setting"), F.lit(r).alias("rho"), F.lit(t).alias("theta")) for i, (r, t) in enumerate(PATH, 1)])
    summary = sel.pair_summary(assigned("module")(s, d)).withColumn("p", F.explode(points)).select("*", "p.setting", "p.rho", "p.theta")
    return sel.nesting(sel.judge(summary).where("by_count or by_coverage"))


@query("mc_demotions", _A + f"SELECT grp, a, b, class_id, mc_id, faded FROM (SELECT grp, a, b, class_id, mc_id, round(count(*) * pow(2, -0.1 * ({TRAINED_US} - max(tb_us)) / 86400000000), 6) AS faded, count(*) AS n FROM assigned GROUP BY ALL) WHERE n >= 10 AND faded < 10")
def mc_demotions(s: SparkSession, d: str) -> DataFrame:
    """Clusters that were potential and, faded to the end of training, are outliers."""
    return tidy(cl.mc_demoted(cl.final_mcs(assigned("module")(s, d)), TRAINED_US, 0.1), *cl.MC, "faded")


@query("mc_merged", _A + "SELECT grp, a, b, class_id, count(*) AS n, round(sum(x), 2) AS cf1, round(avg(x), 2) AS center FROM assigned GROUP BY ALL")
def mc_merged(s: SparkSession, d: str) -> DataFrame:
    """All clusters of a class merged into one: its sums are those of all points."""
    m = cl.merge_mcs(cl.final_mcs(assigned("module")(s, d)), cl.CLASS, TRAINED_US)
    return tidy(m.withColumn("center", F.col("cf1") / F.col("w")), *cl.CLASS, "n", "cf1", "center", places=2)


RULES = (("click", "above", 40.0, 0.0), ("view", "below", 0.0, 30.0), ("purchase", "range", 20.0, 60.0), ("error", "above", 10.0, 0.0))
_RULES = ", ".join(f"('{a}', '{k}', {low}, {high})" for a, k, low, high in RULES)


@query("digitize_rules", READS + f"SELECT sensor, seq, CAST(CASE kind WHEN 'above' THEN value > low WHEN 'below' THEN value < high ELSE value BETWEEN low AND high END AS INT) AS level FROM readings JOIN (VALUES {_RULES}) r(sensor, kind, low, high) USING (sensor)")
def digitize_rules(s: SparkSession, d: str) -> DataFrame:
    """Levels by a table with a rule for each sensor; sensors without one are left out."""
    rules = s.createDataFrame(RULES, "sensor string, kind string, low double, high double")
    return sg.rule_levels(fx.by_type(s, d), rules).select("sensor", "seq", "level")


@query("edges_initial", with_(fx.EVENTS_SQL, fx.READINGS_SQL["module"], LEVELS) + f"SELECT grp, sensor, ts_us AS t_us, seq AS edge_seq FROM (SELECT *, {LAGGED} AS before FROM lv) WHERE coalesce(before, 0) = 0 AND level > 0")
def edges_initial(s: SparkSession, d: str) -> DataFrame:
    """Rising edges, of which a first reading that is on is one."""
    return sg.edges(sg.digitize(fx.by_module(s, d)), initial_is_edge=True).select("grp", "sensor", "t_us", "edge_seq")


_PLACE = "CAST('0x' || md5(CAST(seq AS VARCHAR))[1:8] AS BIGINT)"


@query("sample_readings", READS + f"SELECT sensor, seq FROM readings WHERE {_PLACE} < {16**8 // 4}")
def sample_readings(s: SparkSession, d: str) -> DataFrame:
    return sampling.bernoulli(fx.by_type(s, d), "seq", 0.25).select("sensor", "seq")


@query("sample_stratified", READS + f"SELECT sensor, seq FROM readings WHERE {_PLACE} < CASE sensor WHEN 'error' THEN {16**8} WHEN 'view' THEN {16**8 // 8} ELSE {16**8 // 2} END")
def sample_stratified(s: SparkSession, d: str) -> DataFrame:
    return sampling.stratified(fx.by_type(s, d), "seq", "sensor", {"error": 1.0, "view": 0.125}, 0.5).select("sensor", "seq")


@query("sample_fixed", READS + f"SELECT sensor, seq FROM readings QUALIFY row_number() OVER (PARTITION BY sensor ORDER BY {_PLACE}, seq) <= 20")
def sample_fixed(s: SparkSession, d: str) -> DataFrame:
    """Twenty readings of each sensor."""
    return sampling.fixed_size(fx.by_type(s, d), "seq", "sensor", 20).select("sensor", "seq")
