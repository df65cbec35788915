"""Delays within steps: against plain Python, and what they shuffle."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from delaywatch import fixtures as fx, registry
from delaywatch.operators import pairing
from delaywatch.operators import signals as sg

SF = "/root/testdata/sf0.001"


def expected(rows, how, most):
    out = []
    for g, step in {r[:2] for r in rows if None not in r[:4]}:
        own = [r[2:] for r in rows if r[:2] == (g, step) and None not in r[2:4]]
        for a, b in itertools.permutations({r[0] for r in own}, 2):
            d = []
            for _, tb, seq in (r for r in own if r[0] == b):
                before = [r[1] for r in own if r[0] == a and r[1] < tb]
                d += [(tb, ta, seq) for ta in (before if how == "all_b" else before and [max(before)])]
            if how == "first_b":
                d = [min(x for x in d if x[1] == ta) for ta in {x[1] for x in d}]
            d = sorted(x for x in d if most is None or x[0] - x[1] <= most)
            out += [(g, a, b, step, ta, tb, seq, n) for n, (tb, ta, seq) in enumerate(d, 1)]
    return sorted(out)


@pytest.mark.parametrize("how", ["last_a", "first_b", "all_b"])
def test_pairs_of_steps(spark, how):
    draw = random.Random(5)
    none = lambda x: None if draw.random() < 0.05 else x
    rows = [(none(draw.choice("gh")), none(draw.randint(0, 5)), none(draw.choice("pqrs")), none(draw.randint(0, 9)), i) for i in range(150)]
    e = spark.createDataFrame([*rows, *[("long", 1, s, t, t) for t in range(40) for s in "pq"]], "grp string, step long, sensor string, t_us long, edge_seq long").repartition(3)
    rows = [tuple(r) for r in e.collect()]
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)  # steps go on over batches
    try:
        for most in (None, 3):
            got = sg.correlate(e, pairing=how, max_delay_us=most).select("grp", "a", "b", "step", "ta_us", "tb_us", "seq", "class_id").collect()
            assert sorted(map(tuple, got)) == expected(rows, how, most)
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)


@pytest.mark.parametrize("how", ["last_a", "first_b", "all_b"])
def test_pieces(monkeypatch, how):
    draw = np.random.default_rng(3)
    step, t = np.sort(draw.integers(0, 6, 200)), draw.integers(0, 9, 200)
    order, sensor = np.lexsort((t, step)), draw.integers(0, 4, 200)
    got = []
    for piece in (1, 50, 1 << 20):
        monkeypatch.setattr(pairing, "PIECE", piece)
        made = list(pairing.pair_rows(step, sensor, t[order], how, None, True))
        assert (len(made) > 1) == (piece < 1 << 20)
        got.append(sorted(zip(*(map(int, np.concatenate(c)) for c in zip(*made)))))
    assert got[0] == got[1] == got[2]


def test_given_pairs_only(spark):
    e = spark.createDataFrame([("g", 1, s, t, t) for t, s in enumerate("pqrpq")], "grp string, step long, sensor string, t_us long, edge_seq long")
    pairs = spark.createDataFrame([("g", "p", "q"), ("g", "q", "r"), ("h", "p", "r")], "grp string, a string, b string")
    got = sg.correlate(e, pairs).select("a", "b", "ta_us", "tb_us", "class_id").collect()
    assert sorted(map(tuple, got)) == [("p", "q", 0, 1, 1), ("p", "q", 3, 4, 2), ("q", "r", 1, 2, 1)]


@pytest.mark.parametrize("name", ["delays_last_a", "delays_first_b", "delays_all_b"])
def test_only_edges_are_shuffled(spark, name):
    plan = registry.QUERIES[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Join" not in plan and "Window" not in plan


@pytest.mark.parametrize("kind", ["double", "mixed"])
def test_steps_that_lie_together(spark, kind):
    columns = ["grp", "a", "b", "step", "ta_us", "tb_us", "seq", "class_id"]
    want = sg.correlate(fx.machine(spark, SF, kind)).select(*columns)
    d = sg.correlate(fx.machine(spark, SF, kind, together=True), together=True)
    assert sorted(map(tuple, d.select(*columns).collect())) == sorted(map(tuple, want.collect()))
    # Events are dealt, not the edges made of them.
    plan = d._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Repartition") == 1 and "Generate" not in plan.split("Repartition")[1] and "Generate" in plan.split("Repartition")[0]


def test_tasks_take_ranges_of_steps(spark):
    before = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", "false")  # small partitions stay apart
    try:
        d = registry.QUERIES["delays_last_a"](spark, SF).withColumn("p", F.spark_partition_id())
        ends = sorted(map(tuple, d.groupBy("p").agg(F.min("step"), F.max("step")).select("min(step)", "max(step)").collect()))
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", before)
    assert len(ends) > 1 and all(x[1] < y[0] for x, y in zip(ends, ends[1:]))
