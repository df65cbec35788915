"""Mixing sources to target weights by entropy balancing, in DataFrame operations only."""

from __future__ import annotations

import math
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, discard, materialize

#: Rates are kept in whole units of this fraction of a copy, so that sums don't depend on their order.
UNIT = 1 << 20
#: Bounds of the dual variables before a step has passed them.
FAR = 1e6
#: Kinds of documents (source and size) whose rates go to all tasks as one table; with more of them the texts are shuffled.
SENT_RULES = 500_000
#: First bits of hashes by which the documents of one size are counted.
CUT_BITS = 10


def numbered(sources: DataFrame, parts: int) -> DataFrame:
    """Sources with their number `i` in code-point order, null last: counted within sorted ranges, then the ranges are added up."""
    ranged = sources.repartitionByRange(parts, F.col("s").asc_nulls_last()).withColumn("part", F.spark_partition_id())
    ranged = materialize(ranged, "mix-sources")
    ahead = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each range
    before = ranged.groupBy("part").agg(F.count("*").alias("n_part")).select("part", F.coalesce(F.sum("n_part").over(ahead), F.lit(0)).alias("ahead"))
    within = Window.partitionBy("part").orderBy(F.col("s").asc_nulls_last())
    return ranged.withColumn("nth", F.row_number().over(within) - 1).join(before, "part").withColumn("i", F.col("nth") + F.col("ahead")).drop("part", "nth", "ahead")


def targets(sources: DataFrame, weights: tuple[float, ...], share: float, most: float) -> DataFrame:
    """Adds `goal`: `share` times all words dealt by weight; what exceeds `most` times a source's words is dealt again.

    A source stops at its bound when the words for a unit of weight exceed bound / weight. That level only rises, and
    each round reads three sums; rounds end when no further source stops."""
    w = F.element_at(F.lit(list(map(float, weights))), (F.pmod("i", F.lit(len(weights))) + 1).cast("int"))
    dealt = materialize(sources.withColumn("w", w), "mix-weights")
    live = dealt.where("total > 0")
    bound = F.col("total") * F.lit(float(most)) / F.col("w")
    level, stopped = 0.0, -1
    everything = live.agg(F.sum("total")).first()[0] or 0
    while True:
        is_over = bound < level
        sums = live.agg(F.sum(F.when(is_over, F.col("total")).otherwise(0)).alias("held"), F.sum(F.when(is_over, 0.0).otherwise(F.col("w"))).alias("w"), F.sum(is_over.cast("long")).alias("n")).first()
        if sums["n"] is None or sums["n"] == stopped:
            break
        stopped = sums["n"]
        level = (share * everything - most * sums["held"]) / sums["w"] if sums["w"] else math.inf
    most_of = F.col("total") * F.lit(float(most))
    return dealt.withColumn("goal", F.when(F.col("total") == 0, 0.0).when(bound < level, most_of).otherwise(F.least(most_of, F.col("w") * F.lit(level)))).drop("w")


def words(text: str) -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def newton(tolerance: float) -> list[Column]:
    """t, low, high and todo after a step of Newton's method that stays within the bracket (low, high), which shrinks.

    t is rounded, so that sums added up in another order give the same rates."""
    t, got, goal = F.col("t"), F.col("got"), F.col("goal")
    less = got < goal
    low, high = F.when(less, t).otherwise(F.col("low")), F.when(less, F.col("high")).otherwise(t)
    step = F.when(F.col("slope") > 0, t + (goal - got) / F.col("slope"))
    widened = F.when(high == FAR, 2 * t + 1).when(low == -FAR, 2 * t - 1).otherwise((low + high) / 2)
    step = F.round(F.when((step > low) & (step < high), step).otherwise(widened), 10)
    near = F.abs(got - goal) <= tolerance * F.greatest(goal, F.lit(1.0))
    moves = F.coalesce(F.col("todo") & ~near & (step != t) & (high - low > 1e-13 * F.greatest(F.lit(1.0), F.abs(t))), F.lit(False))
    return [F.when(moves, step).otherwise(t).alias("t"), F.when(moves, low).otherwise(F.col("low")).alias("low"), F.when(moves, high).otherwise(F.col("high")).alias("high"), moves.alias("todo")]


def whole_copies(rated: DataFrame) -> DataFrame:
    """Adds `copies`, which each document of a source and size gets, and `more`: how many of them get one copy more.

    The running sum of rates over a source's sizes, largest first, is rounded after each size."""
    ahead = Window.partitionBy("s").orderBy(F.col("size").desc()).rowsBetween(Window.unboundedPreceding, 0)
    units = rated.withColumn("units", F.floor(F.col("rate") * UNIT + 0.5).cast("long"))
    run = units.withColumn("run", F.sum(F.col("units") * F.col("n")).over(ahead))
    given = F.expr(f"(run + {UNIT // 2}) div {UNIT} - (run - units * n + {UNIT // 2}) div {UNIT}")
    return run.withColumn("copies", F.expr(f"units div {UNIT}")).withColumn("more", given - F.col("copies") * F.col("n")).drop("run", "units")


def cuts(narrow: DataFrame, rated: DataFrame) -> DataFrame:
    """Adds to (source, size): `cut`, up to which hash documents get a copy more, so that `more` do; where rows share that
    hash (repeated ones) and only `tied` of them do, `tie` is that hash too.

    Hashes are counted by their first bits, then ordered among those of one such range only, so no task orders all
    documents of a size."""
    open_ = rated.where("more > 0 and more < n").select(F.col("s").alias("os"), F.col("size").alias("oz"), "more")
    own = narrow.join(open_, narrow.s.eqNullSafe(open_.os) & (F.col("size") == F.col("oz"))).select("s", "size", "more", "h", F.shiftright("h", 64 - CUT_BITS).alias("first"))
    upto = Window.partitionBy("s", "size").orderBy("first").rowsBetween(Window.unboundedPreceding, 0)
    counted = own.groupBy("s", "size", "more", "first").agg(F.count("*").alias("c")).withColumn("upto", F.sum("c").over(upto))
    last = counted.where("upto >= more and upto - c < more").select(F.col("s").alias("ls"), F.col("size").alias("lz"), F.col("first").alias("lf"), (F.col("more") - F.col("upto") + F.col("c")).alias("still"))
    near = own.join(last, own.s.eqNullSafe(last.ls) & (F.col("size") == F.col("lz")) & (F.col("first") == F.col("lf"))).groupBy("s", "size", "still", "first", "h").agg(F.count("*").alias("c"))
    near = near.withColumn("upto", F.sum("c").over(Window.partitionBy("s", "size").orderBy("h").rowsBetween(Window.unboundedPreceding, 0)))
    at = near.where("upto >= still and upto - c < still").select(F.col("s").alias("cs"), F.col("size").alias("cz"), F.col("h").alias("at"), F.when(F.col("upto") > F.col("still"), F.col("h")).alias("tie"), (F.col("still") - F.col("upto") + F.col("c")).alias("tied"))
    cut = F.when(F.col("more") == F.col("n"), F.lit((1 << 63) - 1)).otherwise(F.col("at"))
    return rated.join(at, rated.s.eqNullSafe(at.cs) & (F.col("size") == F.col("cz")), "left").withColumn("cut", cut).drop("cs", "cz", "at", "more", "n")


def balance(docs: DataFrame, source: str = "source", text: str = "text", key: str = "doc_id", keep: tuple[str, ...] = (), weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, most: float = 2.0, tolerance: float = 1e-9, max_steps: int = 80) -> DataFrame:
    """Copies of every document: (key, source, size, source_size, target, rate, copies, *keep).

    Sources in code-point order, null last, get the weights, repeating, and share `share` times all words; a target
    stops at `most` times its source's words. The rates nearest to 1 in relative entropy that meet each source's target
    and don't exceed `most` are r = min(most, exp(t * size / mean size)), with t the dual variable of the source. t
    comes from Newton steps on the convex dual, kept inside a shrinking bracket: each step is one aggregation over the
    table of (source, size, documents) joined to the table of duals. Sources stay tables, however many; only sums
    over all of them reach the driver. Rates become copies by rounding the running sum of rates over the sizes of a
    source, largest first, so a source's words miss the target by one long document at most; of the documents of one
    size, those with the smallest hashes get the copy that others don't. Only sizes and hashes are shuffled, and the
    texts are read in place: once to be counted, once to be returned. Running sums are whole numbers: results don't
    depend on partitions or reruns. Null texts and texts without words have size 0 and get the rate 1 rounded like the
    others, no words. Null sources are one source. Repeated rows are documents of their own. No rows in, no rows out."""
    spark = docs.sparkSession
    hashed = F.xxhash64(F.col(key), F.col(source), F.col(text))
    narrow = materialize(docs.select(F.col(source).alias("s"), words(text).alias("size"), hashed.alias("h")), "mix")
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    bins = materialize(narrow.groupBy("s", "size").agg(F.count("*").alias("n")).coalesce(8), "mix-bins")
    stats = bins.groupBy("s").agg(F.sum(F.col("size") * F.col("n")).alias("total"), F.sum(F.when(F.col("size") > 0, F.col("n"))).alias("n"))
    goals = targets(numbered(stats, parts), weights, share, most)
    mean = F.when(F.col("total") > 0, F.col("total") / F.col("n")).otherwise(1.0)
    full = (F.col("goal") >= F.col("total") * F.lit(float(most))) & (F.col("total") > 0)
    start = goals.select("s", "total", "goal", mean.alias("mean"), F.when(full, math.inf).otherwise(0.0).alias("t"), F.lit(-FAR).alias("low"), F.lit(FAR).alias("high"), (~full & (F.col("total") > 0)).alias("todo"))
    duals = materialize(start.coalesce(8), "mix-duals")
    top = math.log(most)
    for _ in range(max_steps):
        if duals.where("todo").isEmpty():
            break
        d = duals.where("todo").select(F.col("s").alias("ds"), "mean", "t")
        x = F.col("size") / F.col("mean")
        r = F.exp(F.least(F.col("t") * x, F.lit(top)))
        at = bins.join(d, bins.s.eqNullSafe(d.ds)).groupBy("ds").agg(F.sum(r * F.col("size") * F.col("n")).alias("got"), F.sum(F.when(F.col("t") * x < top, r * x * F.col("size") * F.col("n")).otherwise(0.0)).alias("slope"))
        new = materialize(duals.join(at, F.col("todo") & duals.s.eqNullSafe(at.ds), "left").select("s", "total", "goal", "mean", *newton(tolerance)).coalesce(8), "mix-duals")
        discard(duals)
        duals = new
    facts = duals.select(F.col("s").alias("fs"), "t", "mean", F.col("total").alias("source_size"), F.col("goal").alias("target"))
    rate = F.when(F.col("size") == 0, 1.0).when(F.col("t") == math.inf, most).otherwise(F.exp(F.least(F.col("t") * F.col("size") / F.col("mean"), F.lit(top))))
    rated = bins.join(facts, bins.s.eqNullSafe(facts.fs)).withColumn("rate", rate).drop("fs", "t", "mean")
    rates = materialize(whole_copies(rated).coalesce(8), "mix-rates")
    rules = materialize(cuts(narrow, rates).coalesce(8), "mix-rules")
    discard(narrow, rates, bins, duals)
    facts_of = rules.select(F.col("s").alias("rs"), F.col("size").alias("rz"), "source_size", "target", "rate", "copies", "cut", "tie", "tied")
    plain = docs.select(F.col(key).alias("k"), F.col(source).alias("s"), words(text).alias("size"), hashed.alias("h"), *[F.col(c).alias(f"keep_{i}") for i, c in enumerate(keep)])
    got = plain.join(F.broadcast(facts_of) if rules.count() <= SENT_RULES else facts_of, plain.s.eqNullSafe(facts_of.rs) & (F.col("size") == F.col("rz")))
    one_more = F.coalesce(F.col("h") <= F.col("cut"), F.lit(False))
    if not rules.where("tie is not null").isEmpty():
        # Repeated rows of which some get a copy more: only these are told apart by number.
        is_tied = F.coalesce(F.col("h") == F.col("tie"), F.lit(False))
        nth = F.row_number().over(Window.partitionBy("s", "size", "h").orderBy("k"))
        got = got.where(~is_tied).withColumn("more", one_more).unionByName(got.where(is_tied).withColumn("more", nth <= F.col("tied")))
    else:
        got = got.withColumn("more", one_more)
    return got.select(F.col("k").alias(key), F.col("s").alias(source), "size", "source_size", "target", "rate", (F.col("copies") + F.col("more").cast("int")).cast("int").alias("copies"), *[F.col(f"keep_{i}").alias(c) for i, c in enumerate(keep)])
