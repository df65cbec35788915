"""Helpers shared by the operators of this subpackage: table access, memory of workers and connected components."""

from __future__ import annotations

import ctypes
import gc

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import discard, materialize, new_path, scratch, shared_dir, ship, trim  # noqa: F401  used by the operators through this module

#: Words of the contracts: maximal runs of characters other than space, tab, line feed, vertical tab, form feed, return.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_remembered: dict[str, dict] = {}


def memory_of(operator: str) -> dict:
    """What this worker process remembers for one operator, from task to task.

    Executors reuse worker processes for all operators. The first task of another one empties what the others
    remembered and gives the memory back, so that a chain of operators needs no more than its largest."""
    if operator not in _remembered:
        _remembered.clear()
        release()
        _remembered[operator] = {}
    return _remembered[operator]


def release() -> None:
    """Give freed memory back to the operating system."""
    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def ease(spark: SparkSession) -> None:
    """Give back what finished operators left in the driver: freed Python memory; in the JVM, garbage and the classes
    generated for plans that are done, after which Spark also drops their shuffles and broadcasts, and native memory. For
    chains of operators in one application; Spark collects garbage by itself, but every half hour only."""
    release()
    spark.sparkContext._jvm.System.gc()
    trim(spark)


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Label every vertex of undirected `edges` (a, b) with the smallest vertex it can reach: rows (v, root).

    Alternates two contractions: each vertex hangs its larger neighbours under the smallest neighbour (large star),
    then its smaller ones (small star). The number of edges never grows and the rounds are logarithmic: 60 are enough for
    any number of vertices that can be stored, and more raise an error. Least neighbours are written before they are
    joined to the edges, so that both sides of the join are plain shuffles and Spark splits the rows of a vertex with very
    many neighbours over tasks (adaptive skew joins); the same table tells whether all is settled. Works for any orderable
    type. Null ends and loops are ignored; no edges give no rows."""
    e = edges.select("a", "b").where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    e = materialize(e, "cc")
    for _ in range(max_rounds):
        both = e.select("a", "b").union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = materialize(both.groupBy("a").agg(F.min("b").alias("low"), F.max("b").alias("high")), "cc-low")
        # Settled when the edges are stars: each vertex has only larger neighbours, or a single one that is smaller.
        if not low.agg(F.count_if(F.expr("low < a and low < high"))).first()[0]:
            discard(low)
            break
        low_or_own = low.select("a", F.least("low", "a").alias("m"))
        large = both.where("b > a").join(low_or_own, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        large = materialize(large, "cc-large")
        least = materialize(large.groupBy("a").agg(F.min("b").alias("m")), "cc-low")
        small = large.join(least, "a")
        small = small.select("a", F.col("m").alias("b")).union(small.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))).distinct()
        new = materialize(small, "cc")
        discard(e, low, large, least)
        e = new
    else:
        raise RuntimeError("connected components did not settle")
    return e.select(F.col("a").alias("v"), F.col("b").alias("root")).union(e.select(F.col("b").alias("v"), F.col("b").alias("root")).distinct())
