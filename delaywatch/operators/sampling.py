"""Samples that reruns repeat: a row is in by a hash of its key, whatever the partitions are."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Hexadecimal digits of the hash that are compared.
DIGITS = 8


def place(key: str) -> Column:
    """A number from 0 to 2^32 - 1 by the md5 of a key."""
    return F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, DIGITS), 16, 10).cast("long")


def bernoulli(df: DataFrame, key: str, share: float) -> DataFrame:
    """About `share` of the rows, chosen by their keys, without a shuffle. Null keys are never in."""
    return df.where(place(key) < int(share * 16**DIGITS))


def stratified(df: DataFrame, key: str, stratum: str, shares: dict[str, float], otherwise: float = 0.0) -> DataFrame:
    """A share of each stratum, by the keys, without a shuffle."""
    bound = F.lit(int(otherwise * 16**DIGITS))
    for value, share in shares.items():
        bound = F.when(F.col(stratum) == value, int(share * 16**DIGITS)).otherwise(bound)
    return df.where(place(key) < bound)


def fixed_size(df: DataFrame, key: str, stratum: str, rows: int) -> DataFrame:
    """`rows` rows of each stratum (all, if it has fewer): those with the least hashes, ties by key. Spark keeps the best
    of each task before the shuffle, so a large stratum is not gathered."""
    w = Window.partitionBy(stratum).orderBy("place", key)
    return df.withColumn("place", place(key)).withColumn("nth", F.row_number().over(w)).where(F.col("nth") <= rows).drop("place", "nth")
