"""The functions a SQL user may call: aging weights, aged means, and a table function over a class's clusters."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from ..operators.clusters import Fold, Rule


def register_age_weight(spark: SparkSession) -> None:
    """age_weight(dt, lam) as a SQL function: it stays in Catalyst, so filters and codegen see through it."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION age_weight(dt DOUBLE, lam DOUBLE) RETURNS DOUBLE RETURN pow(2D, -lam * dt)")


def aged_mean():
    """Grouped aggregate: the mean of x with weights w. It gathers a group in one task; for groups of any size,
    divide the sums of clusters.mc_stats()."""

    def run(x: pd.Series, w: pd.Series) -> float:
        return float((x * w).sum() / w.sum()) if len(x) else float("nan")

    run.__annotations__ = {"x": pd.Series, "w": pd.Series, "return": float}
    return pandas_udf(run, "double")


def mc_table():
    """Table function: mc_table(times, delays) gives the clusters (mc_id, n, center) of one class's delays in their order."""

    class Clusters:
        def eval(self, times, delays):
            fold = Fold(Rule())
            for t, x in zip(times or (), delays or ()):
                fold.put(t, x)
            for m in fold.mcs:
                yield m[0], m[5], m[2] / m[1]

    return udtf(Clusters, returnType="mc_id int, n bigint, center double")


def register_views(spark: SparkSession, frames: dict[str, DataFrame]) -> None:
    """Temporary views by name (readings, edges, delays, assignments, pair_summary, selected) and the functions."""
    for name, df in frames.items():
        df.createOrReplaceTempView(name)
    register_age_weight(spark)
    spark.udf.register("aged_mean", aged_mean())
    spark.udtf.register("mc_table", mc_table())


def weighted(df: DataFrame, lam: float, at_us: int) -> DataFrame:
    """`df` with column wt: the aging weight of a delay at a time, by the SQL function."""
    register_age_weight(df.sparkSession)
    return df.withColumn("wt", F.expr(f"age_weight(({at_us} - tb_us) / 86400000000D, {lam}D)"))
