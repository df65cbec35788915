"""Folds and rounds over classes of many points."""

import random

import numpy as np
from pyspark.sql import functions as F

from delaywatch import fixtures as fx, registry
from delaywatch.operators import clusters as cl
from delaywatch.operators import pairing
from delaywatch.operators import selection as sel
from delaywatch.operators import signals as sg


def test_native_fold_over_chunks(spark):
    draw = random.Random(2)
    for n in (1, cl.CHUNK, cl.CHUNK + 1, 3 * cl.CHUNK + 7):
        d = fx.literal_delays(spark, [draw.randint(1, 400) / 4 for _ in range(n)])
        for rule in (cl.Rule(), cl.Rule(boundary="distance"), cl.Rule(abs_radius=5.0)):
            x, y = (cl.cluster_delays(d, rule, e).select("seq", "mc_id", "is_new", F.coalesce(F.nanvl("dist", F.lit(-1.0)), F.lit(-1.0)), "w", "cf1", "cf2").orderBy("seq").collect() for e in ("native", "sorted"))
            assert x == y and len(x) == n


def test_native_fold_copies_no_more_than_a_chunk_for_a_point(spark):
    plan = cl.cluster_native(fx.literal_delays(spark, [1.0, 2.0]))._jdf.queryExecution().optimizedPlan().toString()
    assert f", {cl.CHUNK})" in plan  # the points are cut


def test_sizes_are_those_of_assignments(spark):
    draw = random.Random(4)
    d = fx.literal_delays(spark, [draw.randint(1, 90) / 4 for _ in range(200)])
    d = d.unionByName(fx.literal_delays(spark, [3.0, 9.0, 3.1], "B", "A")).withColumn("class_id", F.when(F.col("seq") % 5 == 0, 2).otherwise(1))
    key = ["grp", "a", "b", "class_id", "mc_id"]
    for rule in (cl.Rule(), cl.Rule(boundary="distance", center_at="before"), cl.Rule(abs_radius=2.0), cl.Rule(min_radius=3.0), cl.Rule(lam=1e4, prune_below=0.5)):
        want = cl.cluster_sorted(d, rule).groupBy(*key).agg(F.count("*").alias("m"))
        assert sorted(map(tuple, cl.cluster_sizes(d, rule).collect())) == sorted(map(tuple, want.collect()))
    assert cl.cluster_sizes(d.limit(0)).count() == 0
    a = cl.cluster_sorted(d)
    n = a.groupBy(*key).count().where("count < 10").agg(F.sum("count")).first()[0]
    for sizes in (None, cl.cluster_sizes(d)):
        got = sel.flag_rare(a, sizes=sizes)
        assert got.count() == n and got.where("members >= 10").isEmpty()


def test_flags_and_summaries_deal_the_delays_once(spark):
    for name in ("selection_score", "selection_sweep_mixed", "anomaly_score"):
        plan = registry.QUERIES[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("MapInPandas") == 1 and "Window" not in plan
        assert plan.count("Repartition") == 2  # edges by step, delays by class


def test_kmeans_pairs_edges_once_a_result(spark):
    e = spark.createDataFrame([("g", i, s, 100 * i + t, i) for i in range(40) for s, t in (("p", 0), ("q", 5 if i % 4 else 50))], "grp string, step long, sensor string, t_us long, edge_seq long")
    d = cl.kmeans_delays(sg.correlate(e), rounds=4)
    assert d._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 1
    got = d.groupBy("delay_s", "mc_id", "center").count().orderBy("delay_s").collect()
    assert [(r.delay_s, r.mc_id, r["count"]) for r in got] == [(5e-06, 1, 30), (5e-05, 2, 10)] and all(abs(r.center - r.delay_s) < 1e-12 for r in got)


def test_squeezed_numbers_come_back():
    draw = np.random.default_rng(1)
    for v in (np.zeros(0, np.int64), np.array([-5]), draw.integers(0, 9, 1000), draw.integers(-300, 300, 5000), draw.integers(-(1 << 62), 1 << 62, 70_000)):
        assert np.array_equal(pairing.unsqueeze(pairing.squeeze(v)), v)


def test_packed_delays_give_the_same_sizes(spark, monkeypatch):
    # Steps overlap in time, lie in any order and have repeated times, so parts must be merged.
    draw = random.Random(8)
    rows = [("g", i, s, draw.randint(0, 60) * 1_000_000, i) for i in range(80) for s in "pqqr"]
    e = spark.createDataFrame(rows, "grp string, step long, sensor string, t_us long, edge_seq long").repartition(3, "step").sortWithinPartitions("step")
    key = ["grp", "a", "b", "class_id", "mc_id", "m"]
    for gathered in (20, pairing.GATHERED):
        # Steps of few edges a batch, so that a task packs often.
        monkeypatch.setattr(pairing, "PIECE", 30)
        monkeypatch.setattr(pairing, "GATHERED", gathered)
        for rule in (cl.Rule(), cl.Rule(boundary="distance"), cl.Rule(lam=1e3)):
            want = cl.cluster_sizes(sg.correlate(e, together=True), rule)
            got = cl.cluster_sizes_packed(pairing.packed_steps(e), rule)
            assert sorted(map(tuple, got.select(*key).collect())) == sorted(map(tuple, want.select(*key).collect()))
    assert cl.cluster_sizes_packed(pairing.packed_steps(e.limit(0))).count() == 0


def test_parts_that_overlap_are_merged():
    draw = np.random.default_rng(6)
    rows = draw.integers(0, 50, (3, 300))
    parts = [rows[:, i : i + 40] for i in range(0, 300, 40)]
    parts = sorted((x[:, np.lexsort(x[::-1])] for x in parts), key=lambda x: x[0, 0])
    got = np.concatenate(list(cl.in_order((x[0, 0], tuple(x)) for x in parts)), axis=1)
    assert np.array_equal(got, rows[:, np.lexsort(rows[::-1])])


def test_selection_shuffles_packed_delays(spark):
    for name in ("selection_score", "selection_sweep_mixed", "selection_sweep_ordered"):
        plan = registry.QUERIES[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("MapInArrow") == 1 and "delay_s" not in plan
