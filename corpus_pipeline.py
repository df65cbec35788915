"""A corpus pipeline over `documents`: four stages, each on all that the stage before it kept."""

from __future__ import annotations

from delaywatch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from delaywatch.llm import bpe, jaccard, mixing, toxicity
from delaywatch.llm.common import ease, materialize, scratch, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: Ids of left-out documents that go to all tasks as one table; with more of them the documents are shuffled.
SENT_IDS = 2_000_000


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score below 0.7; the model learns from the labels of these documents."""
    ease(spark)
    model = toxicity.train(docs, table(spark, sf_dir, "labels"))
    return toxicity.score(docs.select(*COLUMNS), model).where("score < 0.7").select(*COLUMNS)


def distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates: that whose doc_id names the class. Texts without words stay."""
    table(spark, sf_dir, "documents")
    ease(spark)
    with scratch() as made:
        ids = jaccard.classes(docs).where("doc_id is not null").groupBy("doc_id").agg(F.bool_or(F.col("doc_id") == F.col("component_id")).alias("stays"), F.count("*").alias("n"))
        odd = materialize(ids.where("not stays or n > 1"), "odd")
        made.remove(odd)
    # Few documents are left out, so their ids are sent to the texts and not the texts shuffled.
    out = odd.where("not stays").select("doc_id")
    n = odd.agg(F.count_if(~F.col("stays")), F.count_if("stays")).first()
    found = docs.select(*COLUMNS).join(F.broadcast(out) if n[0] <= SENT_IDS else out, "doc_id", "left_anti")
    # Of rows repeated with their doc_id, one stays.
    repeated = odd.where("stays").select("doc_id")
    if not n[1]:
        return found
    once = found.join(repeated, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])
    return found.join(repeated, "doc_id", "left_anti").unionByName(once)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    table(spark, sf_dir, "documents")
    ease(spark)
    copies = mixing.balance(docs, keep=("text", "lang", "n_chars"))
    return copies.where("copies > 0").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).select(*COLUMNS)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with the number and hash of their token ids and the hash of what these decode to."""
    table(spark, sf_dir, "documents")
    ease(spark)
    return bpe.code(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, keep=COLUMNS)


STAGES = [("toxicity", clean), ("n-gram Jaccard join", distinct), ("mixing sources", mixed), ("byte-level BPE", encoded)]

#: Trained scores and merges by rank aren't expressed in SQL; tests/llm/test_pipeline.py holds each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), "stage")
    return STAGES[-1][1](spark, docs, sf_dir)
