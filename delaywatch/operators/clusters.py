"""Micro-clusters of delays: statistics, the tailored online clusterer, and what is made of its assignments."""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import discard, materialize
from .pairing import unpack
from .signals import PAIR

CLASS = (*PAIR, "class_id")
MC = (*CLASS, "mc_id")
US_PER_DAY = 86_400_000_000
#: Points that the native fold takes before it sets their results aside.
CHUNK = 256


@dataclass(frozen=True)
class Rule:
    """rel_radius: the radius limit as a share of a centre's size; abs_radius replaces it by a fixed limit. boundary:
    statistical (radius of the trial cluster) or distance (of the point to the centre). center_at: trial or before.
    lam: decay per day. prune_below: faded clusters of less weight are forgotten."""

    rel_radius: float = 0.1
    abs_radius: float | None = None
    min_radius: float = 0.0
    boundary: str = "statistical"
    center_at: str = "trial"
    lam: float = 0.0
    n_min: float = 10.0
    prune_below: float | None = None


def accepts(rule: Rule, w: float, cf1: float, cf2: float, x: float) -> bool:
    """Whether a cluster (already faded to now) takes a point without growing over its limit."""
    w1, s1, s2 = w + 1, cf1 + x, cf2 + x * x
    c = s1 / w1 if rule.center_at == "trial" else cf1 / w
    limit = max(rule.rel_radius * abs(c), rule.min_radius) if rule.abs_radius is None else rule.abs_radius
    if rule.boundary == "distance":
        return abs(x - cf1 / w) <= limit
    m = s1 / w1
    return math.sqrt(max(s2 / w1 - m * m, 0.0)) <= limit


class Fold:
    """The clusters of one class; points come in order of time."""

    def __init__(self, rule: Rule):
        self.rule, self.mcs, self.made = rule, [], 0  # [id, w, cf1, cf2, last time, n, created]

    def put(self, t: int, x: float) -> tuple[int, bool, float | None]:
        """(cluster, is new, signed distance to the nearest centre before, None for the first)."""
        r = self.rule
        if r.lam:
            for m in self.mcs:
                f = 2.0 ** (-r.lam * (t - m[4]) / US_PER_DAY)
                m[1], m[2], m[3], m[4] = m[1] * f, m[2] * f, m[3] * f, t
            if r.prune_below:
                self.mcs = [m for m in self.mcs if m[1] >= r.prune_below]
        near = min(self.mcs, key=lambda m: (abs(x - m[2] / m[1]), m[0]), default=None)
        d = None if near is None else x - near[2] / near[1]
        if near is not None and accepts(r, near[1], near[2], near[3], x):
            near[1], near[2], near[3], near[4], near[5] = near[1] + 1, near[2] + x, near[3] + x * x, t, near[5] + 1
            return near[0], False, d
        self.made += 1
        self.mcs.append([self.made, 1.0, x, x * x, t, 1, t])
        return self.made, True, d

    def count(self, points: list[float], n: Counter) -> None:
        """put() of many points under a rule without aging, in short; n counts those of each cluster."""
        r, mcs, sqrt = self.rule, self.mcs, math.sqrt
        trial, distance, fixed, rel, least = r.center_at == "trial", r.boundary == "distance", r.abs_radius, r.rel_radius, r.min_radius
        for x in points:
            near, d = None, 0.0
            for m in mcs:
                e = abs(x - m[2] / m[1])
                if near is None or e < d:
                    near, d = m, e
            if near is not None:
                w, s1, s2 = near[1] + 1, near[2] + x, near[3] + x * x
                c = s1 / w
                limit = max(rel * abs(c if trial else near[2] / near[1]), least) if fixed is None else fixed
                if (d if distance else sqrt(max(s2 / w - c * c, 0.0))) <= limit:
                    near[1], near[2], near[3] = w, s1, s2
                    n[near[0]] += 1
                    continue
            self.made += 1
            n[self.made] += 1
            mcs.append([self.made, 1.0, x, x * x])


def _run(rule: Rule) -> Callable[[Iterator], Iterator]:
    """Fold over sorted batches, with the state of one class at a time: memory is that of its clusters."""

    def run(batches: Iterator) -> Iterator:
        key, fold = None, None
        for b in batches:
            ids, new, dist, w, cf1, cf2 = [], [], [], [], [], []
            for *k, t, x in zip(*(b[c] for c in CLASS), b["tb_us"], b["delay_s"]):
                if k != key:
                    key, fold = k, Fold(rule)
                i, n, d = fold.put(int(t), float(x))
                m = next(m for m in reversed(fold.mcs) if m[0] == i)
                for out, v in zip((ids, new, dist, w, cf1, cf2), (i, n, math.nan if d is None else d, m[1], m[2], m[3])):
                    out.append(v)
            yield b.assign(mc_id=np.array(ids, np.int32), is_new=np.array(new, bool), dist=np.array(dist, float), w=np.array(w, float), cf1=np.array(cf1, float), cf2=np.array(cf2, float))

    return run


ASSIGNED = "grp string, a string, b string, step long, ta_us long, tb_us long, class_id int, delay_s double, seq long, mc_id int, is_new boolean, dist double, w double, cf1 double, cf2 double"


def cluster_sorted(delays: DataFrame, rule: Rule = Rule()) -> DataFrame:
    """Assignments of every delay, by a fold over partitions sorted by class and time. A class may be of any length;
    dist is NaN for the first point of a class; w, cf1, cf2 are its cluster's after the point."""
    return _dealt(delays.select(*PAIR, "step", "ta_us", "tb_us", "class_id", "delay_s", "seq")).mapInPandas(_run(rule), ASSIGNED)


def _dealt(d: DataFrame) -> DataFrame:
    return d.repartition(*CLASS).sortWithinPartitions(*CLASS, "tb_us", "ta_us", "seq")


def cluster_sizes(delays: DataFrame, rule: Rule = Rule()) -> DataFrame:
    """(class, mc_id, m): how many delays each cluster of cluster_sorted() takes. The fold counts, so the delays are
    dealt once, without what counting doesn't need, and never leave it."""

    def run(batches: Iterator) -> Iterator:
        key, fold, n = None, None, Counter()
        columns = [*MC, "m"]
        for b in batches:
            ended, keys = [], [b[c].to_numpy() for c in CLASS]
            cuts = np.flatnonzero(np.any([k[1:] != k[:-1] for k in keys], axis=0)) + 1
            for i, to in zip([0, *cuts], [*cuts, len(b)]):
                if to == i:
                    continue
                k = [c[i] for c in keys]
                if k != key:
                    ended += [(*key, *im) for im in n.items()] if key else []
                    key, fold, n = k, Fold(rule), Counter()
                x = b["delay_s"].iloc[i:to].tolist()
                if rule.lam:
                    n.update(fold.put(t, v)[0] for t, v in zip(b["tb_us"].iloc[i:to].tolist(), x))
                else:
                    fold.count(x, n)
            if ended:
                yield pd.DataFrame(ended, columns=columns)
        if key:
            yield pd.DataFrame([(*key, *im) for im in n.items()], columns=columns)

    d = _dealt(delays.select(*CLASS, "tb_us", "ta_us", "seq", "delay_s"))
    return d.mapInPandas(run, "grp string, a string, b string, class_id int, mc_id int, m long")


def in_order(parts: Iterator[tuple[int, tuple]]) -> Iterator[np.ndarray]:
    """(tb, ta, seq) of one class as rows of three, in order, from sorted parts in order of their least tb. What lies
    before the next part's least is final; only parts that overlap in time are held together."""
    held = np.zeros((3, 0), np.int64)
    for low, part in parts:
        to = np.searchsorted(held[0], low)
        if to:
            yield held[:, :to]
        rest = held[:, to:]
        held = np.concatenate([rest, np.stack(part)], axis=1)
        if rest.shape[1]:
            held = held[:, np.lexsort(held[::-1])]
    yield held


def cluster_sizes_packed(packed: DataFrame, rule: Rule = Rule()) -> DataFrame:
    """cluster_sizes() of the delays that packed_steps() packs, so that a delay takes a few bytes of the shuffle. Parts of
    a class that overlap in time are held together, so steps should come roughly in order of time."""

    def run(batches: Iterator) -> Iterator:
        from itertools import groupby

        rows = (r for b in batches for r in b.itertuples(index=False))
        for key, own in groupby(rows, key=lambda r: (r.grp, r.a, r.b, r.class_id)):
            fold, n = Fold(rule), Counter()
            for tb, ta, _ in in_order((r.low, unpack(r.tb, r.delay, r.seq)) for r in own):
                x = ((tb - ta) / 1e6).tolist()
                if rule.lam:
                    n.update(fold.put(t, v)[0] for t, v in zip(tb.tolist(), x))
                else:
                    fold.count(x, n)
            yield pd.DataFrame([(*key, *im) for im in n.items()], columns=[*MC, "m"])

    # So many partitions even if they are small: a byte stands for much work.
    parts = max(1, int(packed.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    d = packed.repartition(parts, *CLASS).sortWithinPartitions(*CLASS, "low")
    return d.mapInPandas(run, "grp string, a string, b string, class_id int, mc_id int, m long")


def cluster_native(delays: DataFrame, rule: Rule = Rule()) -> DataFrame:
    """The same by Catalyst expressions alone: an aggregate over the sorted points of a class. For classes that fit a
    row; cluster_delays() takes the one it is asked for. Points are folded in chunks, so that what grows by a point at a
    time, and is copied each time, stays short."""
    if rule.lam or rule.prune_below is not None or rule.center_at != "trial":
        raise ValueError("the native fold has no aging; use the sorted one")
    point = F.struct("tb_us", "ta_us", "seq", "step", "delay_s")
    points = delays.groupBy(*CLASS).agg(F.array_sort(F.collect_list(point)).alias("points"))
    mc = "struct<id:int,w:double,cf1:double,cf2:double>"
    out = "struct<id:int,is_new:boolean,dist:double,w:double,cf1:double,cf2:double>"
    start = F.struct(F.array().cast(f"array<{mc}>").alias("mcs"), F.array().cast(f"array<array<{out}>>").alias("outs"))

    def step(acc: Column, p: Column) -> Column:
        x, mcs = p["delay_s"], acc["mcs"]
        near = F.array_min(F.transform(mcs, lambda m: F.struct(F.abs(x - m["cf1"] / m["w"]).alias("d"), m["id"].alias("id"))))

        def chosen(n: Column) -> Column:
            return F.get(F.transform(F.array(F.get(mcs, n["id"] - 1)), lambda m: tried(m)), F.lit(0))

        def tried(m: Column) -> Column:
            w, s1, s2 = m["w"] + 1, m["cf1"] + x, m["cf2"] + x * x
            c = s1 / w
            limit = F.lit(rule.abs_radius) if rule.abs_radius is not None else F.greatest(rule.rel_radius * F.abs(c), F.lit(rule.min_radius))
            ok = F.abs(x - m["cf1"] / m["w"]) <= limit if rule.boundary == "distance" else F.sqrt(F.greatest(s2 / w - c * c, F.lit(0.0))) <= limit
            here = F.struct(m["id"].alias("id"), w.alias("w"), s1.alias("cf1"), s2.alias("cf2")).cast(mc)
            fresh = F.struct((F.size(mcs) + 1).alias("id"), F.lit(1.0).alias("w"), x.alias("cf1"), (x * x).alias("cf2")).cast(mc)
            return F.struct(ok.alias("ok"), F.when(ok, here).otherwise(fresh).alias("mc"), (x - m["cf1"] / m["w"]).alias("dist"))

        first = F.struct(F.lit(False).alias("ok"), F.struct(F.lit(1).alias("id"), F.lit(1.0).alias("w"), x.alias("cf1"), (x * x).alias("cf2")).cast(mc).alias("mc"), F.lit(math.nan).alias("dist"))
        got = F.when(F.size(mcs) == 0, first).otherwise(F.get(F.transform(F.array(near), chosen), F.lit(0)))

        def put(g: Column) -> Column:
            m = g["mc"]
            kept = F.when(g["ok"], F.transform(mcs, lambda o: F.when(o["id"] == m["id"], m).otherwise(o))).otherwise(F.concat(mcs, F.array(m)))
            row = F.struct(m["id"].alias("id"), (~g["ok"]).alias("is_new"), g["dist"].alias("dist"), m["w"].alias("w"), m["cf1"].alias("cf1"), m["cf2"].alias("cf2")).cast(out)
            return F.struct(kept.alias("mcs"), F.concat(acc["out"], F.array(row)).alias("out"))

        return F.get(F.transform(F.array(got), put), F.lit(0))

    def chunk(acc: Column, i: Column) -> Column:
        inner = F.aggregate(F.slice("points", i, F.lit(CHUNK)), F.struct(acc["mcs"].alias("mcs"), F.array().cast(f"array<{out}>").alias("out")), step)
        return F.get(F.transform(F.array(inner), lambda g: F.struct(g["mcs"].alias("mcs"), F.concat(acc["outs"], F.array(g["out"])).alias("outs"))), F.lit(0))

    folded = points.withColumn("out", F.aggregate(F.sequence(F.lit(1), F.size("points"), F.lit(CHUNK)), start, chunk, lambda acc: F.flatten(acc["outs"])))
    rows = folded.select(*CLASS, F.explode(F.arrays_zip("points", "out")).alias("z"))
    return rows.select(*PAIR, "z.points.step", "z.points.ta_us", "z.points.tb_us", "class_id", "z.points.delay_s", "z.points.seq", F.col("z.out.id").alias("mc_id"), "z.out.is_new", "z.out.dist", "z.out.w", "z.out.cf1", "z.out.cf2")


def cluster_delays(delays: DataFrame, rule: Rule = Rule(), engine: str = "sorted") -> DataFrame:
    return {"sorted": cluster_sorted, "native": cluster_native}[engine](delays, rule)


def final_mcs(assigned: DataFrame) -> DataFrame:
    """State of every cluster after its last point: (class, mc_id, w, cf1, cf2, n, t_last, created)."""
    last = F.struct("tb_us", "ta_us", "seq")
    return assigned.groupBy(*MC).agg(F.max_by("w", last).alias("w"), F.max_by("cf1", last).alias("cf1"), F.max_by("cf2", last).alias("cf2"), F.count("*").alias("n"), F.max("tb_us").alias("t_last"), F.min("tb_us").alias("created"))


def center(w: Column, cf1: Column) -> Column:
    return cf1 / w


def radius(w: Column, cf1: Column, cf2: Column) -> Column:
    return F.sqrt(F.greatest(cf2 / w - (cf1 / w) * (cf1 / w), F.lit(0.0)))


def fade(w: Column, dt_us: Column, lam: float) -> Column:
    """A faded statistic; the same factor holds for w, cf1 and cf2, so that clusters faded to one time add up."""
    return w * F.pow(F.lit(2.0), -lam * dt_us / US_PER_DAY)


def mc_stats(points: DataFrame, keys: tuple[str, ...], at_us: int, lam: float) -> DataFrame:
    """cf1, cf2 and w of sets of points at a time: sums that Spark makes in part before the shuffle."""
    weight = F.pow(F.lit(2.0), -lam * (F.lit(at_us) - F.col("tb_us")) / US_PER_DAY)
    p = points.where(F.col("tb_us") <= at_us).withColumn("wt", weight)
    x = F.col("delay_s")
    return p.groupBy(*keys).agg(F.sum(F.col("wt") * x).alias("cf1"), F.sum(F.col("wt") * x * x).alias("cf2"), F.sum("wt").alias("w"))


def mc_kind(mcs: DataFrame, n_min: float = 10.0, at_us: int | None = None, lam: float = 0.0) -> DataFrame:
    """potential from weight n_min on, else outlier; at a time, with weights faded to it."""
    w = F.col("w") if at_us is None else fade(F.col("w"), F.lit(at_us) - F.col("t_last"), lam)
    return mcs.withColumn("kind", F.when(w >= n_min, "potential").otherwise("outlier"))


def mc_transitions(assigned: DataFrame, n_min: float = 10.0) -> DataFrame:
    """Points at which a cluster's kind changes from what it was after the point before."""
    w = Window.partitionBy(*MC).orderBy("tb_us", "ta_us", "seq")
    d = assigned.withColumn("kind", F.when(F.col("w") >= n_min, "potential").otherwise("outlier")).withColumn("was", F.lag("kind").over(w))
    return d.where("was <> kind").select(*MC, "tb_us", "was", "kind")


def mc_demoted(mcs: DataFrame, at_us: int, lam: float, n_min: float = 10.0) -> DataFrame:
    """Clusters that were potential after their last point and whose weight, faded to a time, no longer is: (MC, faded)."""
    faded = fade(F.col("w"), F.lit(at_us) - F.col("t_last"), lam)
    return mcs.withColumn("faded", faded).where((F.col("w") >= n_min) & (F.col("faded") < n_min)).select(*MC, "faded")


def merge_mcs(mcs: DataFrame, keys: tuple[str, ...], at_us: int, lam: float = 0.0) -> DataFrame:
    """One cluster for each key: statistics faded to one time add up, so this is the cluster of all their points."""
    dt = F.lit(at_us) - F.col("t_last")
    sums = [F.sum(fade(F.col(c), dt, lam)).alias(c) for c in ("w", "cf1", "cf2")]
    return mcs.groupBy(*keys).agg(*sums, F.sum("n").alias("n"), F.max("t_last").alias("t_last"), F.min("created").alias("created"))


def group_mcs(mcs: DataFrame, reach: float = 0.2) -> DataFrame:
    """Offline grouping: clusters of a class in order of their centres, a new group where the gap exceeds `reach` times the
    centre before."""
    w = Window.partitionBy(*CLASS).orderBy("c", "mc_id")
    m = mcs.withColumn("c", F.col("cf1") / F.col("w")).withColumn("before", F.lag("c").over(w))
    opens = (F.col("before").isNull() | (F.col("c") - F.col("before") > reach * F.abs("before"))).cast("int")
    return m.withColumn("opens", opens).withColumn("macro_id", F.sum("opens").over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("int")).select(*MC, F.col("c").alias("center"), "macro_id")


def cluster_exact(delays: DataFrame, rel_radius: float = 0.1) -> DataFrame:
    """All points kept: a class's delays in order of size, cut where the gap exceeds rel_radius times the delay before."""
    w = Window.partitionBy(*CLASS).orderBy("delay_s", "tb_us", "ta_us", "seq")
    d = delays.withColumn("before", F.lag("delay_s").over(w))
    opens = (F.col("before").isNull() | (F.col("delay_s") - F.col("before") > rel_radius * F.col("before"))).cast("int")
    return d.withColumn("opens", opens).withColumn("mc_id", F.sum("opens").over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("int")).drop("before", "opens")


def kmeans_delays(delays: DataFrame, k: int = 2, rounds: int = 10) -> DataFrame:
    """k-means per class with constant k: Lloyd's rounds from quantiles, as aggregates and joins on the class. The rounds
    run over a table of the different delays of each class and their numbers; it and the centres are written, so that
    no round pairs edges again or keeps the plan of the one before."""
    starts = [(i + 0.5) / k for i in range(k)]
    points = materialize(delays.groupBy(*CLASS, "delay_s").agg(F.count("*").alias("n")), "kmeans")
    c = materialize(points.groupBy(*CLASS).agg(F.array_sort(F.array_distinct(F.percentile("delay_s", F.array(*map(F.lit, starts)), F.col("n")))).alias("cs")), "centres")

    def nearest(d: DataFrame) -> DataFrame:
        near = F.array_min(F.transform("cs", lambda m, i: F.struct(F.abs(F.col("delay_s") - m).alias("d"), i.alias("i"))))
        return d.withColumn("mc_id", near["i"] + 1)

    mean = F.try_divide(F.sum(F.col("delay_s") * F.col("n")), F.sum(F.when(F.col("delay_s").isNotNull(), F.col("n"))))
    for _ in range(rounds):
        d = nearest(points.join(c, list(CLASS)))
        new = materialize(d.groupBy(*CLASS, "mc_id").agg(mean.alias("m")).groupBy(*CLASS).agg(F.array_sort(F.collect_list("m")).alias("cs")), "centres")
        discard(c)
        c = new
    discard(points)
    return nearest(delays.join(c, list(CLASS))).withColumn("center", F.get("cs", F.col("mc_id") - 1)).drop("cs")


def cluster_vectors(df: DataFrame, key: str = "vec_id", vector: str = "embedding", group: str = "label", eps: float = 0.5, n_min: int = 10, var_limit: float | None = None) -> DataFrame:
    """The base clusterer in d dimensions, over rows in order of key: a point goes to the nearest potential cluster that
    takes it, else to the nearest outlier cluster that does, else opens one. A cluster takes it if its radius, over the dimensions
    whose variance is at most var_limit (all if None), stays within eps. State is a cluster's sums, not its points."""
    kind = f"{df.schema[key].dataType.simpleString()}"
    d = df.select(F.col(group).cast("string").alias("g"), F.col(key).alias("k"), F.col(vector).cast("array<double>").alias("v")).where("v is not null").repartition("g").sortWithinPartitions("g", "k")

    def run(batches: Iterator) -> Iterator:
        now, w, s1, s2 = None, np.zeros(0), None, None
        for b in batches:
            ids = []
            for g, v in zip(b["g"], b["v"]):
                v = np.asarray(v, float)
                if g != now or s1 is None:
                    now, w, s1, s2 = g, np.zeros(0), np.zeros((0, len(v))), np.zeros((0, len(v)))
                took = None
                dist = ((s1 / np.maximum(w, 1)[:, None] - v) ** 2).sum(1)
                for potential in (True, False):
                    own = np.flatnonzero((w >= n_min) == potential)
                    if len(own) and took is None:
                        i = own[np.argmin(dist[own])]
                        m = (s1[i] + v) / (w[i] + 1)
                        var = np.maximum((s2[i] + v * v) / (w[i] + 1) - m * m, 0)
                        use = var <= var_limit if var_limit is not None else np.ones(len(v), bool)
                        if math.sqrt(var[use].sum()) <= eps:
                            took = i
                if took is None:
                    took, w, s1, s2 = len(w), np.r_[w, 0.0], np.vstack([s1, 0 * v]), np.vstack([s2, 0 * v])
                w[took] += 1
                s1[took] += v
                s2[took] += v * v
                ids.append(int(took) + 1)
            yield b[["g", "k"]].assign(mc_id=ids)

    return d.mapInPandas(run, f"g string, k {kind}, mc_id int").toDF(group, key, "mc_id")
