"""Worked examples, laws of the rule, and equality with the SQL oracle on small tables."""

import math
import os

import duckdb
import pytest

from delaywatch import fixtures as fx
from delaywatch import registry
from delaywatch.operators import clusters as cl
from delaywatch.operators import selection as sel
from delaywatch.operators import signals as sg
from delaywatch.plans import experiments, periods, relational  # noqa: F401
from delaywatch.session import ship
from delaywatch.sources import files
from delaywatch.streaming import measures
from delaywatch.streaming import queries as streams

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def oracle():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"create view {f[:-8]} as select * from '{SF}/{f}'")
    return con


@pytest.mark.parametrize("name", ["digitize_hysteresis", "rising_edges", "rising_edges_bucketed", "delays_last_a", "delays_all_b", "observed_pairs", "cluster_statistical_native", "cluster_distance_sorted", "select_pairs", "selection_sweep_ordered", "diagram_diff", "join_asof_edges", "join_interval_edges", "agg_pivot_levels", "fn_adjacency_map", "cte_reachable_components", "udtf_mc_table", "stream_tumbling_counts", "stream_session_steps", "stream_cluster_equals_batch", "level_edges", "sensor_groups", "sensor_inverted", "sensor_shifted", "scale_pairs", "latency_window", "mc_geometry", "regular_clusters", "grouping_equivalence", "alerts", "anomaly_score", "revalidate_pairs", "diagram_nesting", "mc_demotions", "mc_merged", "mc_transitions", "macro_clusters", "selection_score", "digitize_rules", "edges_initial", "sample_readings", "sample_stratified", "sample_fixed", "work_saved"])
def test_equals_oracle(spark, oracle, name):
    df = registry.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    want = sorted(map(str, oracle.sql(f"select {', '.join(cols)} from ({registry.ORACLES[name]})").fetchall()))
    assert sorted(str(tuple(r[c] for c in cols)) for r in df.collect()) == want


def test_two_similar_delays_and_a_longer_one(spark):
    ship(spark)
    e = fx.literal_edges(spark, {"A": [0, 100, 200], "B": [10, 110.1, 225]})
    d = sg.correlate(e, sg.candidate_pairs(e)).where("a = 'A'")
    got = cl.cluster_delays(d).orderBy("tb_us").collect()
    assert [round(r.delay_s, 6) for r in got] == [10, 10.1, 25] and [r.mc_id for r in got] == [1, 1, 2]


def test_two_classes(spark):
    e = fx.literal_edges(spark, {"A": [0, 100], "B": [5, 5.2, 105, 105.2]})
    d = sg.correlate(e, sg.candidate_pairs(e)).where("a = 'A'")
    assert sorted((r.class_id, r["count"]) for r in d.groupBy("class_id").count().collect()) == [(1, 2), (2, 2)]


@pytest.mark.parametrize("boundary,values,clusters", [("distance", [10, 10, 10, 11.0], 2), ("distance", [100, 100, 100, 101.0], 1), ("statistical", [10, 10, 10, 11.0], 1)])
@pytest.mark.parametrize("engine", ["sorted", "native"])
def test_relative_radius(spark, boundary, values, clusters, engine):
    got = cl.cluster_delays(fx.literal_delays(spark, [float(v) for v in values]), cl.Rule(rel_radius=0.05, boundary=boundary), engine)
    assert got.agg({"mc_id": "max"}).first()[0] == clusters


def test_rare(spark):
    d = cl.cluster_delays(fx.literal_delays(spark, [10 + (i % 7) / 100 for i in range(200)] + [30.0] * 5))
    assert sel.flag_rare(d).count() == 5


def test_aging_halves_and_sums_agree(spark):
    rule = cl.Rule(lam=1.0)
    d = fx.literal_delays(spark, [10.0, 10.1, 9.9])
    last = cl.final_mcs(cl.cluster_delays(d, rule)).first()
    direct = cl.mc_stats(d, cl.CLASS, last.t_last, 1.0).first()
    assert math.isclose(last.w, direct.w, rel_tol=1e-9) and math.isclose(last.cf1, direct.cf1, rel_tol=1e-9) and math.isclose(last.cf2, direct.cf2, rel_tol=1e-9)


def test_ordered_machine_shows_half_of_the_pairs(spark):
    s = sel.sweep(sel.pair_summary(registry.assigned("ordered")(spark, SF)), [1.0, 2.0, 100.0], [0.0, 1.0]).collect()
    got = {(r.rho, r.theta): r.n_selected for r in s}
    assert got[100.0, 0.0] == 45 and got[1.0, 1.0] == 20 and got[2.0, 1.0] == 45


def test_planted_pairs_are_selected(spark):
    r = registry.selection_score(spark, SF).first()
    assert (r.tp, r.fp, r.fn) == (28, 0, 0)


def test_empty(spark):
    e = fx.literal_edges(spark, {"A": [1.0]}).where("false")
    assert cl.cluster_delays(sg.correlate(e, sg.candidate_pairs(e))).count() == 0


def test_no_cartesian_product(spark):
    plan = registry.delays_of("module")(spark, SF)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan


@pytest.mark.parametrize("kind", files.FORMATS)
def test_formats_round_trip(spark, tmp_path, kind):
    r = fx.by_type(spark, SF).limit(50)
    r.write.format(kind).save(str(tmp_path / kind))
    assert sorted(map(str, files.read_readings(spark, str(tmp_path / kind), kind).collect())) == sorted(map(str, r.select("grp", "sensor", "step", "ts_us", "value", "seq").collect()))


def test_days_prune(spark, tmp_path):
    files.write_by_day(fx.by_module(spark, SF), str(tmp_path / "d"))
    d = spark.read.parquet(str(tmp_path / "d")).where("grp = 'g1' and day = 19724")
    assert "PartitionFilters: [isnotnull(grp" in d._jdf.queryExecution().toString()
    assert d.count() == fx.by_module(spark, SF).where("grp = 'g1' and floor(ts_us / 86400000000) = 19724").count()


def test_capacity(spark):
    runs = spark.createDataFrame([(5, 20, 9, 1.0, 60_000.0, 50_000.0), (10, 90, 9, 1.0, 100_000.0, 100_000.0), (15, 210, 9, 1.0, 90_000.0, 150_000.0)], measures.RUN)
    assert tuple(measures.capacity(runs).first()) == (90, 10)
    assert tuple(measures.capacity(runs.limit(0)).first()) == (None, None)


def test_throughput_and_latency_of_the_chain(spark):
    readings = fx.by_type(spark, SF)
    before = spark.conf.get(streams.PROVIDER)
    spark.conf.set(streams.PROVIDER, streams.ROCKS)
    try:
        run, out = measures.run_throughput(spark, streams.chain(spark, SF), readings, 5)
    finally:
        spark.conf.set(streams.PROVIDER, before)
    r = run.first()
    assert (r.pairs, r.events, r.input_rate) == (20, readings.count(), 50_000.0) and r.events_per_s > 0
    a, b = out.select("a", "b").first()
    box = measures.run_latency(out, a, b, 0).first()
    assert 0 < box.least <= box.q1 <= box.median <= box.q3 <= box.most


def test_periods_tell_kept_lost_and_gained(spark):
    # The first hundred delays of a pair agree and the others don't, or the other way round.
    same, wild = [10.0] * 100, [float(2**i) for i in range(100)]
    days = {("A", "B"): same + same, ("A", "C"): same + wild, ("A", "D"): wild + same, ("A", "E"): wild + wild}
    d = None
    for (a, b), values in days.items():
        one = fx.literal_delays(spark, [v % 1e6 for v in values], a, b).withColumn("tb_us", sel.F.col("seq") * 1_000_000)
        d = one if d is None else d.union(one)
    got = {r.b: r.status for r in sel.revalidate_periods(d, 100_000_000, 1.0, 0.9).collect()}
    assert got == {"B": "kept", "C": "lost", "D": "gained"}


def test_merged_clusters_are_those_of_all_points(spark):
    d = fx.literal_delays(spark, [10.0, 30.0, 10.1, 31.0, 9.9])
    rule = cl.Rule(lam=1.0)
    mcs = cl.final_mcs(cl.cluster_delays(d, rule))
    at = 50_000_000
    merged, direct = cl.merge_mcs(mcs, cl.CLASS, at, 1.0).first(), cl.mc_stats(d, cl.CLASS, at, 1.0).first()
    assert mcs.count() == 2 and all(math.isclose(merged[c], direct[c], rel_tol=1e-9) for c in ("w", "cf1", "cf2"))


def test_kmeans_parts_two_groups(spark):
    d = fx.literal_delays(spark, [10.0, 10.2, 30.0, 9.8, 30.5, 29.5])
    got = sorted((r.delay_s, r.mc_id, round(r.center, 6)) for r in cl.kmeans_delays(d).collect())
    assert got == [(9.8, 1, 10.0), (10.0, 1, 10.0), (10.2, 1, 10.0), (29.5, 2, 30.0), (30.0, 2, 30.0), (30.5, 2, 30.0)]


def test_base_clusterer_in_two_dimensions(spark):
    ship(spark)
    v = [[0.0, 0.0], [5.0, 5.0], [0.1, 0.0], [5.0, 5.1], None, [0.0, 0.1]]
    d = spark.createDataFrame([(i, x, "g") for i, x in enumerate(v)], "vec_id long, embedding array<double>, label string")
    got = {r.vec_id: r.mc_id for r in cl.cluster_vectors(d).collect()}
    assert got == {0: 1, 1: 2, 2: 1, 3: 2, 5: 1}


def test_arrows_as_graphviz(spark):
    s = spark.createDataFrame([("g", "x", "y"), ("g", "y", "z")], "grp string, a string, b string")
    assert sel.to_dot(s) == 'digraph {\n  "g/x" -> "g/y";\n  "g/y" -> "g/z";\n}\n'
