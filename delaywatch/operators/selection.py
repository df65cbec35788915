"""Selection of pairs worth watching, interaction diagrams, monitoring of clusters, and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import materialize
from .clusters import CLASS, MC, US_PER_DAY, Rule, cluster_delays
from .signals import PAIR


def pair_summary(assigned: DataFrame) -> DataFrame:
    """(grp, a, b, n, l, k, sizes): delays, classes, clusters and the clusters' sizes, largest first."""
    return summary_of_sizes(assigned.groupBy(*MC).agg(F.count("*").alias("m")))


def summary_of_sizes(sizes: DataFrame) -> DataFrame:
    """The summary from (class, mc_id, m), a row for each cluster, as cluster_sizes() gives them."""
    return sizes.groupBy(*PAIR).agg(F.sum("m").alias("n"), F.count_distinct("class_id").alias("l"), F.count("*").alias("k"), F.sort_array(F.collect_list("m"), asc=False).alias("sizes"))


def persisted_summary(assigned: DataFrame) -> DataFrame:
    """The summary as a table in the shared folder: settings are tuned on it without clustering again."""
    return materialize(pair_summary(assigned), "summary")


def judge(summary: DataFrame, top_scope: str = "rho_l") -> DataFrame:
    """Summaries with columns rho and theta, plus by_count (k <= rho * l) and by_coverage (the top clusters hold at least
    theta * n). top_scope: rho_l takes the floor of rho * l clusters, rho the floor of rho."""
    top = F.floor(F.col("rho") * F.col("l") if top_scope == "rho_l" else F.col("rho")).cast("int")
    covered = F.aggregate(F.slice("sizes", F.lit(1), top), F.lit(0).cast("long"), lambda s, m: s + m)
    return summary.withColumn("by_count", F.col("k") <= F.col("rho") * F.col("l")).withColumn("by_coverage", covered >= F.col("n") * F.col("theta"))


def select_pairs(summary: DataFrame, rho: float = 2.0, theta: float = 0.7, top_scope: str = "rho_l", conditions: tuple[str, ...] = ("count", "coverage")) -> DataFrame:
    """Pairs that meet at least one condition. Pairs without delays aren't in the summary and never selected."""
    if rho < 1 or not 0 <= theta <= 1:
        raise ValueError("rho is at least 1 and theta from 0 to 1")
    j = judge(summary.withColumn("rho", F.lit(float(rho))).withColumn("theta", F.lit(float(theta))), top_scope)
    return j.where(" or ".join(f"by_{c}" for c in conditions))


def sweep(summary: DataFrame, rhos: list[float], thetas: list[float], top_scope: str = "rho_l") -> DataFrame:
    """(rho, theta, grp, n_selected), zeros kept. One summary serves the whole grid, which is exploded from literals."""
    s = summary.withColumn("rho", F.explode(F.lit([float(r) for r in rhos]))).withColumn("theta", F.explode(F.lit([float(t) for t in thetas])))
    chosen = (F.col("by_count") | F.col("by_coverage")).cast("long")
    return judge(s, top_scope).groupBy("rho", "theta", "grp").agg(F.sum(chosen).alias("n_selected"))


def revalidate(before: DataFrame, after: DataFrame) -> DataFrame:
    """Pairs of two selections with status kept, lost or gained."""
    x, y = (d.select(*PAIR).distinct().withColumn(c, F.lit(True)) for d, c in ((before, "was"), (after, "now")))
    status = F.when(F.col("was") & F.col("now"), "kept").when(F.col("was"), "lost").otherwise("gained")
    return x.join(y, list(PAIR), "full").select(*PAIR, status.alias("status"))


def revalidate_periods(delays: DataFrame, cut_us: int, rho: float = 2.0, theta: float = 0.7, rule: Rule = Rule()) -> DataFrame:
    """Pairs selected before a time against those selected from it on: kept, lost or gained.

    Both periods are clustered from the start in one fold, with the period as part of the group, and selected from one
    persisted summary."""
    period = F.when(F.col("tb_us") < cut_us, "1").otherwise("2")
    d = delays.withColumn("grp", F.concat(period, F.lit(":"), "grp"))
    chosen = select_pairs(persisted_summary(cluster_delays(d, rule)), rho, theta).select(F.substring("grp", 1, 1).alias("period"), F.expr("substring(grp, 3)").alias("grp"), "a", "b")
    return revalidate(chosen.where("period = '1'"), chosen.where("period = '2'"))


def nesting(path: DataFrame) -> DataFrame:
    """Along a path of settings (setting, grp, a, b): (setting, kept, added) for each setting against the one before it.

    A stricter rule only takes arrows away, so `added` is 0 on a path from weak to strict."""
    x = path.select("setting", *PAIR)
    before = x.withColumn("setting", F.col("setting") + 1).withColumn("was", F.lit(1))
    d = x.join(before, ["setting", *PAIR], "left").where("setting > 1")
    return d.groupBy("setting").agg(F.count("was").alias("kept"), (F.count("*") - F.count("was")).alias("added"))


def diagram_nodes(selected: DataFrame) -> DataFrame:
    """(grp, node, n_out, n_in) of the arrows a to b."""
    ends = selected.select("grp", F.col("a").alias("node"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(selected.select("grp", "b", F.lit(0), F.lit(1)))
    return ends.groupBy("grp", "node").agg(F.sum("o").alias("n_out"), F.sum("i").alias("n_in"))


def diagram_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Arrows that only one of two diagrams has: removed (only a) or added (only b)."""
    keys, x, y = list(PAIR), a.select(*PAIR), b.select(*PAIR)
    return x.join(y, keys, "left_anti").withColumn("change", F.lit("removed")).union(y.join(x, keys, "left_anti").withColumn("change", F.lit("added")))


def direct_arrows(selected: DataFrame) -> DataFrame:
    """Arrows a to c without a third node b with arrows a to b and b to c."""
    s = selected.select(*PAIR)
    two = s.alias("x").join(s.alias("y"), (F.col("x.grp") == F.col("y.grp")) & (F.col("x.b") == F.col("y.a")) & (F.col("x.a") != F.col("y.b")))
    around = two.select(F.col("x.grp").alias("grp"), F.col("x.a").alias("a"), F.col("y.b").alias("b")).distinct()
    return s.join(around, list(PAIR), "left_anti")


def to_dot(selected: DataFrame) -> str:
    """Graphviz text of the diagram; there are at most N(N-1) arrows for N sensors."""
    rows = selected.select(*PAIR).orderBy(*PAIR).collect()
    return "digraph {\n" + "".join(f'  "{r.grp}/{r.a}" -> "{r.grp}/{r.b}";\n' for r in rows) + "}\n"


def flag_rare(assigned: DataFrame, max_members: int = 10, share: float | None = None, after_us: int | None = None, sizes: DataFrame | None = None) -> DataFrame:
    """Delays in clusters of fewer than max_members, or than a share of their class; from a time on if one is given.

    The rare clusters are written first (from sizes, as cluster_sizes() gives them, or else counted in assigned), so
    that Spark sees how many they are and, if few, broadcasts them instead of dealing out all delays."""
    if sizes is None:
        sizes = assigned.groupBy(*MC).agg(F.count("*").alias("m"))
    members = sizes.select(*MC, F.col("m").alias("members"), F.sum("m").over(Window.partitionBy(*CLASS)).alias("of_class"))
    rare = materialize(members.where(F.col("members") <= share * F.col("of_class") if share is not None else F.col("members") < max_members), "rare")
    d = assigned.alias("d").join(rare.alias("r"), F.expr(" and ".join(f"d.{c} <=> r.{c}" for c in MC))).select("d.*", "members", "of_class")
    return d if after_us is None else d.where(F.col("tb_us") >= after_us)


def label_clusters(assigned: DataFrame, rho: float = 2.0) -> DataFrame:
    """Clusters of each pair, the floor of rho * l largest regular, the others outliers."""
    sizes = assigned.groupBy(*MC).agg(F.count("*").alias("m"))
    w = Window.partitionBy(*PAIR)
    d = sizes.withColumn("l", F.size(F.collect_set("class_id").over(w))).withColumn("nth", F.row_number().over(w.orderBy(F.col("m").desc(), "class_id", "mc_id")))
    return d.select(*MC, "m", F.when(F.col("nth") <= F.floor(rho * F.col("l")), "regular").otherwise("outlier").alias("label"))


def cluster_stats(assigned: DataFrame) -> DataFrame:
    return assigned.groupBy(*MC).agg(F.count("*").alias("n"), F.avg("delay_s").alias("mean_s"), F.stddev_pop("delay_s").alias("sd_s"), F.min("delay_s").alias("min_s"), F.max("delay_s").alias("max_s"))


def trend_slope(delays: DataFrame, by: str = "step") -> DataFrame:
    """Least-squares slope of the delay over `by`, for each pair and class."""
    y, x = F.col("delay_s"), F.col(by).cast("double")
    return delays.groupBy(*CLASS).agg(F.count("*").alias("n"), F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))


def trend_daily(delays: DataFrame) -> DataFrame:
    return delays.withColumn("day", F.floor(F.col("tb_us") / US_PER_DAY)).groupBy(*PAIR, "day").agg(F.count("*").alias("n"), F.avg("delay_s").alias("mean_s"))


def alerts(df: DataFrame, rules: list[tuple[str, str, str]]) -> DataFrame:
    """A row for each rule (name, SQL predicate, severity) that a row meets; one pass over the rows."""
    hits = F.array(*[F.when(F.expr(p), F.struct(F.lit(n).alias("rule"), F.lit(s).alias("severity"))) for n, p, s in rules])
    return df.withColumn("hit", F.explode(F.filter(hits, lambda h: h.isNotNull()))).select("*", "hit.rule", "hit.severity").drop("hit")


def work_saved(observed: DataFrame, selected: DataFrame) -> DataFrame:
    """(strategy, pairs, delays): watching every pair against the selected ones."""
    kept = observed.join(selected.select(*PAIR).distinct(), list(PAIR), "left_semi")
    total = lambda d, name: d.agg(F.lit(name).alias("strategy"), F.count("*").alias("pairs"), F.coalesce(F.sum("n"), F.lit(0)).alias("delays"))
    return total(observed, "naive").union(total(kept, "selected"))


def score(predicted: DataFrame, truth: DataFrame, keys: tuple[str, ...] = PAIR) -> DataFrame:
    """True and false positives, false negatives, precision, recall and F1 of a set of keys."""
    x = predicted.select(*keys).distinct().withColumn("p", F.lit(1))
    y = truth.select(*keys).distinct().withColumn("t", F.lit(1))
    hit = (F.col("p").isNotNull() & F.col("t").isNotNull()).cast("long")
    d = x.join(y, list(keys), "full").agg(F.coalesce(F.sum(hit), F.lit(0)).alias("tp"), F.count("p").alias("np"), F.count("t").alias("nt"))
    precision, recall = F.try_divide(F.col("tp") * 1.0, "np"), F.try_divide(F.col("tp") * 1.0, "nt")
    return d.select("tp", (F.col("np") - F.col("tp")).alias("fp"), (F.col("nt") - F.col("tp")).alias("fn"), precision.alias("precision"), recall.alias("recall"), F.try_divide(2.0 * F.col("tp"), F.col("np") + F.col("nt")).alias("f1"))


def box_summary(df: DataFrame, keys: tuple[str, ...] = PAIR, column: str = "delay_s") -> DataFrame:
    q = F.percentile(column, F.lit([0.0, 0.25, 0.5, 0.75, 1.0]))
    return df.groupBy(*keys).agg(q.alias("q")).select(*keys, *[F.col("q")[i].alias(n) for i, n in enumerate(("least", "q1", "median", "q3", "most"))])


def state_size(assigned: DataFrame) -> DataFrame:
    """Clusters against points of each class: what a summary saves."""
    return assigned.groupBy(*CLASS).agg(F.count_distinct("mc_id").alias("clusters"), F.count("*").alias("points"))


def latency_window(delays: DataFrame, a: str, b: str, start_us: int, samples: int = 100) -> DataFrame:
    """The first `samples` delays of a pair from a time on (a report of fixed length)."""
    d = delays.where((F.col("a") == a) & (F.col("b") == b) & (F.col("tb_us") >= start_us))
    return d.orderBy("tb_us", "ta_us", "seq").limit(samples)
