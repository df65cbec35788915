"""Readings to digital levels, edges, steps, and delays between the edges of two sensors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .pairing import pair_steps

SENSOR = ("grp", "sensor")
PAIR = ("grp", "a", "b")


def digitize(df: DataFrame, kind: str = "threshold", *, limit: float = 50.0, above: bool = True, low: float = 0.0, high: float = 0.0, cuts: tuple[float, ...] = (), predicate: str = "true") -> DataFrame:
    """`df` with a column level. Kinds: threshold, range (low..high), bands (number of cuts reached), expr (SQL
    predicate), hysteresis (on at high, off below low, else as before; off at first). Null or NaN values have the level
    null and are left out of edges; under hysteresis they keep the level before."""
    v = F.when(~F.isnan("value"), F.col("value"))
    if kind == "threshold":
        level = (v > limit if above else v < limit).cast("int")
    elif kind == "range":
        level = v.between(low, high).cast("int")
    elif kind == "bands":
        level = sum((F.when(v >= c, 1).otherwise(0) for c in cuts), F.lit(0))
        level = F.when(v.isNotNull(), level)
    elif kind == "expr":
        level = F.expr(predicate).cast("int")
    elif kind == "hysteresis":
        clear = F.when(v >= high, 1).when(v < low, 0)
        level = F.coalesce(F.last(clear, ignorenulls=True).over(Window.partitionBy(*SENSOR).orderBy("ts_us", "seq").rowsBetween(Window.unboundedPreceding, 0)), F.lit(0))
    else:
        raise ValueError(f"no rule of kind {kind}")
    return df.withColumn("level", level)


def rule_levels(df: DataFrame, rules: DataFrame) -> DataFrame:
    """Levels by a rule per sensor: rules (sensor, kind, low, high) of kinds above, below, range; a row for each
    sensor, so broadcast when small by Spark's own measure. Sensors without a rule are dropped."""
    level = F.when(F.col("kind") == "above", F.col("value") > F.col("low")).when(F.col("kind") == "below", F.col("value") < F.col("high")).otherwise(F.col("value").between(F.col("low"), F.col("high")))
    return df.join(rules, "sensor").withColumn("level", level.cast("int")).drop("kind", "low", "high")


def expand_levels(df: DataFrame) -> DataFrame:
    """A sensor of several levels as one pseudo-sensor for each level above 0."""
    top = F.col("level")
    w = Window.partitionBy(*SENSOR).orderBy("ts_us", "seq")
    entered = df.where("level is not null").withColumn("before", F.lag("level").over(w)).where(F.col("before").isNotNull() & (F.col("before") != top) & (top > 0))
    return entered.select("grp", F.concat_ws(":", "sensor", "level").alias("sensor"), "step", F.col("ts_us").alias("t_us"), F.col("seq").alias("edge_seq"))


def edges(df: DataFrame, kind: str = "rising", initial_is_edge: bool = False) -> DataFrame:
    """Transitions of binary levels: rising (0 to 1), falling or both. A first reading that is on is no edge unless
    asked for. One shuffle by sensor; within it time, then seq, give the order."""
    w = Window.partitionBy(*SENSOR).orderBy("ts_us", "seq")
    d = df.where("level is not null").withColumn("before", F.coalesce(F.lag("level").over(w), F.lit(0 if initial_is_edge else None)))
    change = {"rising": "before = 0 and level > 0", "falling": "before > 0 and level = 0", "both": "(before > 0) <> (level > 0)"}[kind]
    return d.where(change).select("grp", "sensor", "step", F.col("ts_us").alias("t_us"), F.col("seq").alias("edge_seq"), *([F.col("level")] if kind == "both" else []))


def edges_bucketed(df: DataFrame, bucket_us: int = 3_600_000_000) -> DataFrame:
    """Rising edges, exact, with a task for each sensor and time bucket: the last level of a bucket goes to the next one
    that has readings. For few sensors with very long histories."""
    d = df.where("level is not null").withColumn("bucket", F.floor(F.col("ts_us") / bucket_us))
    last = d.groupBy(*SENSOR, "bucket").agg(F.max_by("level", F.struct("ts_us", "seq")).alias("last"))
    carried = last.withColumn("carry", F.lag("last").over(Window.partitionBy(*SENSOR).orderBy("bucket"))).drop("last")
    w = Window.partitionBy(*SENSOR, "bucket").orderBy("ts_us", "seq")
    d = d.withColumn("own", F.lag("level").over(w)).join(carried, [*SENSOR, "bucket"]).where((F.coalesce("own", "carry") == 0) & (F.col("level") > 0))
    return d.select("grp", "sensor", "step", F.col("ts_us").alias("t_us"), F.col("seq").alias("edge_seq"))


def assign_step(e: DataFrame, mode: str = "step_key", *, anchor: str | None = None, gap_us: int = 60_000_000) -> DataFrame:
    """Steps: step_key (the column as it is), anchor (each edge of the anchor sensor opens a step; edges before the first
    have none), gap (a pause longer than gap_us opens a step)."""
    if mode == "step_key":
        return e
    w = Window.partitionBy("grp").orderBy("t_us", "sensor", "edge_seq")
    if mode == "anchor":
        opens = F.sum((F.col("sensor") == anchor).cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0))
        return e.withColumn("step", opens).where("step > 0")
    fresh = F.coalesce((F.col("t_us") - F.lag("t_us").over(w) > gap_us).cast("long"), F.lit(1))
    return e.withColumn("fresh", fresh).withColumn("step", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("fresh")


def group_sensors(df: DataFrame, mapping: DataFrame | None = None) -> DataFrame:
    """Groups by prior knowledge (sensor, grp); without it all sensors form one."""
    d = df.drop("grp")
    return d.join(mapping, "sensor") if mapping is not None else d.withColumn("grp", F.lit("all"))


def candidate_pairs(sensors: DataFrame) -> DataFrame:
    """All ordered pairs of different sensors of a group: N(N-1), from (grp, sensor)."""
    s = sensors.select(*SENSOR).distinct()
    a, b = s.withColumnRenamed("sensor", "a"), s.withColumnRenamed("sensor", "b")
    return a.join(b, "grp").where("a <> b").select(*PAIR)


def invert_sensor(df: DataFrame, suffix: str = "~") -> DataFrame:
    """A further stream of each sensor with its levels turned over."""
    return df.withColumn("sensor", F.concat("sensor", F.lit(suffix))).withColumn("level", 1 - F.col("level"))


def shift_sensor(df: DataFrame, by_us: int, suffix: str = "+") -> DataFrame:
    """A further stream of each sensor, later by by_us."""
    return df.withColumn("sensor", F.concat("sensor", F.lit(suffix))).withColumn("ts_us", F.col("ts_us") + by_us)


def _roles(e: DataFrame, pairs: DataFrame) -> DataFrame:
    """Each edge once as A and once as B of every pair it belongs to."""
    as_a, as_b = (e.withColumnRenamed("sensor", role).join(pairs, ["grp", role]).select(*PAIR, "step", "t_us", F.col("edge_seq").alias("seq"), F.lit(role == "a").alias("is_a")) for role in "ab")
    return as_a.unionByName(as_b)


def correlate(e: DataFrame, pairs: DataFrame | None = None, pairing: str = "last_a", window: str = "step", max_delay_us: int | None = None, classes: bool = True, together: bool = False) -> DataFrame:
    """Delays (grp, a, b, step, ta_us, tb_us, class_id, delay_s, seq) from an edge of A to a later edge of B, of the given
    pairs of different sensors, or of every pair of a group.

    pairing: last_a (each B edge to the latest A edge before it), first_b (each A edge to the next B edge, unless
    another A edge comes first... of last_a's delays the first for each A edge), all_b (every A edge to every later B edge of
    the step). window: step (same step), or until_next (from an A edge, exclusive, to the next A edge, inclusive). B must be strictly later.
    class_id numbers the correlations of a pair within a step (until_next: within the window of the A edge), by
    time of B, then of A. Within steps the edges are dealt by step and paired there (pair_steps). Otherwise as-of pairing is a
    window over the rows of a pair, whose exchange serves the class numbers too. The pairs are broadcast only if Spark
    finds them small. together: the edges of a step already lie next to each other in one task."""
    if pairing == "all_b" and window != "step":
        raise ValueError("all_b needs steps")
    if window == "step":
        d = pair_steps(e, pairing, max_delay_us, classes, together)
        if pairs is not None:
            d = d.join(pairs.select(*PAIR), list(PAIR), "left_semi")
        d = d.select(*PAIR, "step", "ta_us", "tb_us", "seq", "class_id")
    else:
        r = _roles(e, candidate_pairs(e) if pairs is None else pairs)
        # Before a B edge only A edges of strictly smaller time count: B edges sort first among equal times.
        w = Window.partitionBy(*PAIR).orderBy("t_us", "is_a", "seq").rowsBetween(Window.unboundedPreceding, 0)
        d = r.withColumn("ta_us", F.last(F.when(F.col("is_a"), F.col("t_us")), ignorenulls=True).over(w)).where("not is_a and ta_us is not null")
        d = d.select(*PAIR, "step", "ta_us", F.col("t_us").alias("tb_us"), "seq")
        if pairing == "first_b":
            first = Window.partitionBy(*PAIR, "ta_us").orderBy("tb_us", "seq")
            d = d.withColumn("nth", F.row_number().over(first)).where("nth = 1").drop("nth")
        if max_delay_us is not None:
            d = d.where(F.col("tb_us") - F.col("ta_us") <= max_delay_us)
        d = with_class(d, window, classes)
    return d.withColumn("delay_s", (F.col("tb_us") - F.col("ta_us")) / 1e6)


def with_class(d: DataFrame, window: str = "step", classes: bool = True) -> DataFrame:
    keys = [*PAIR, "step"] if window == "step" else [*PAIR, "ta_us"]
    nth = F.row_number().over(Window.partitionBy(*keys).orderBy("tb_us", "ta_us", "seq"))
    return d.withColumn("class_id", (nth if classes else F.lit(1)).cast("int"))


def observed_pairs(pairs: DataFrame, delays: DataFrame) -> DataFrame:
    """(grp, a, b, n): every candidate pair with the number of its delays."""
    n = delays.groupBy(*PAIR).agg(F.count("*").alias("n"))
    return pairs.join(n, list(PAIR), "left").select(*PAIR, F.coalesce("n", F.lit(0)).alias("n"))


def replay(df: DataFrame, speedup: float) -> DataFrame:
    """Readings with times as they are replayed: since the first reading, divided by speedup. The start is a one-row
    aggregate that joins as a scalar."""
    start = df.agg(F.min("ts_us").alias("start"))
    return df.join(F.broadcast(start)).withColumn("replay_us", F.floor((F.col("ts_us") - F.col("start")) / speedup)).drop("start")


def age_weight(dt: Column, lam: float) -> Column:
    return F.pow(F.lit(2.0), -lam * dt)
