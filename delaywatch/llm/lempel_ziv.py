"""Document fingerprints from Lempel-Ziv phrases."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Minimum hashes of a signature.
WIDTH = 64
_GEN = [xxhash.xxh3_64_intdigest(b"lz %d" % k) for k in range(2 * WIDTH)]
FACTORS = np.array([g | 1 for g in _GEN[:WIDTH]], np.uint64)
SHIFTS = np.array(_GEN[WIDTH:], np.uint64)


def grow(text: str, known: set[str], found: list[str], phrase: str = "") -> str:
    """Parse `text` on from an open phrase; new phrases go to `known` and `found`. Returns the phrase left open.

    A phrase is the shortest beginning of the rest that isn't known yet."""
    add, keep = known.add, found.append
    for c in text:
        phrase += c
        if phrase not in known:
            add(phrase)
            keep(phrase)
            phrase = ""
    return phrase


def phrases(text: str) -> list[str]:
    found: list[str] = []
    grow(text, set(), found)
    return found


def least(found: list[str]) -> np.ndarray:
    """Least values of WIDTH hash functions over phrases; all ones if there are none."""
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, found), np.uint64, len(found))
    out = np.full(WIDTH, 0xFFFFFFFFFFFFFFFF, np.uint64)
    for i in range(0, len(h), 2048):
        out = np.minimum(out, (h[i : i + 2048, None] * FACTORS + SHIFTS).min(0))
    return out


def signature(raw: np.ndarray) -> np.ndarray:
    return (raw >> np.uint64(32)).astype(">u4")


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Estimated share of phrases that two texts have in common."""
    return float((a == b).mean())


def edited(text: str, following: str) -> str:
    """The last quarter of the code points replaced by the first as many (or all) of the following text."""
    k = len(text) // 4
    return text[: len(text) - k] + following[:k]


def both(text: str, following: str) -> tuple[np.ndarray, np.ndarray]:
    """Signatures of a text and of its edited text; their common beginning is parsed once."""
    k = len(text) // 4
    known: set[str] = set()
    begin: list[str] = []
    left = grow(text[: len(text) - k], known, begin)
    common = least(begin)
    if not k:
        return signature(common), signature(common)
    out = []
    for tail in (text[len(text) - k :], following[:k]):
        new: list[str] = []
        grow(tail, known, new, left)
        out.append(signature(np.minimum(common, least(new))))
        known.difference_update(new)
    return out[0], out[1]


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, fingerprint): the signature in hexadecimal. Null texts count as empty; equal texts have equal fingerprints."""

    def run(batches: Iterator) -> Iterator:
        for b in batches:
            yield b[["k"]].assign(f=[signature(least(phrases(x))).tobytes().hex() for x in b["x"]])

    kind = docs.schema[key].dataType.simpleString()
    rows = docs.select(F.col(key).alias("k"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("x"))
    return rows.mapInPandas(run, f"k {kind}, f string").select(F.col("k").alias(key), F.col("f").alias("fingerprint"))


#: Ranges that borders are kept for on the driver; for more rows, ranges grow instead.
MAX_RANGES = 16_384
LOWEST = -(2**63)


def ranged(docs: DataFrame, key: str, text: str, part_rows: int) -> tuple[DataFrame, int]:
    """Rows (part, extra, k, h, x) where part numbers ranges in the order of (key, hash of the text), null keys first.

    Borders are quantiles of the keys; a key that fills whole ranges is split by hash. The first row of each range
    comes once more, marked extra, in the range before it (of the first range: in the last)."""
    spark: SparkSession = docs.sparkSession
    rows = docs.select(F.col(key).cast("long").alias("k"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("x"))
    n = rows.count()
    parts = max(1, min(MAX_RANGES, math.ceil(n / part_rows)))
    sort_key = F.coalesce("k", F.lit(LOWEST))
    got = rows.agg(F.percentile_approx(sort_key, [i / parts for i in range(1, parts)], 100 * parts).alias("q")).first()["q"] if parts > 1 else []
    hot = {q for i, q in enumerate(got) if i and q == got[i - 1]}
    cuts = sorted({(q, LOWEST) for q in got} | {(q, (2 * j - 64) << 57) for q in hot for j in range(1, 64)})
    rows = rows.withColumn("s", sort_key).withColumn("h", F.xxhash64("x")).withColumn("at", F.struct("s", F.col("h").alias("g")))
    part = F.lit(0)
    if cuts:
        borders = F.from_json(F.lit("[" + ",".join(f'{{"s":{k},"g":{h}}}' for k, h in cuts) + "]"), "array<struct<s:bigint,g:bigint>>")
        halves = F.lit([1 << i for i in range(len(cuts).bit_length() - 1, -1, -1)])
        part = F.aggregate(halves, F.lit(0), lambda acc, half: F.when(F.get(borders, acc + half - 1) <= F.col("at"), acc + half).otherwise(acc))
    rows = rows.withColumn("part", part)
    heads = sorted(rows.groupBy("part").agg(F.min("at").alias("at")).collect())  # a row for each range
    again = [(r["at"]["s"], r["at"]["g"], heads[i - 1]["part"]) for i, r in enumerate(heads)]
    again = F.broadcast(spark.createDataFrame(again, "hs long, hg long, before int"))
    copies = F.when(F.col("before").isNull(), F.array(F.struct("part", F.lit(False).alias("extra")))).otherwise(F.array(F.struct("part", F.lit(False).alias("extra")), F.struct(F.col("before").alias("part"), F.lit(True).alias("extra"))))
    rows = rows.join(again, (F.col("s") == F.col("hs")) & (F.col("h") == F.col("hg")), "left").withColumn("copy", F.explode(copies))
    return rows.select("copy.part", "copy.extra", "k", "s", "h", "x"), max(1, len(heads))


def compare_edits(docs: DataFrame, key: str = "doc_id", text: str = "text", part_rows: int = 4000) -> DataFrame:
    """Every text against its edited text and the next document:
    (key, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next).

    Next goes by ascending key (null first, repeated keys by hash of the text), after the last comes the first; a single
    document is its own next. Texts are shuffled once, into ranges that also hold the row after them; a task keeps
    two texts at a time. Null texts are empty; a text without phrases is like another such text only."""
    rows, parts = ranged(docs, key, text, part_rows)
    rows = rows.repartition(parts, "part").sortWithinPartitions("part", "extra", "s", "h")

    def run(batches: Iterator) -> Iterator:
        import pandas as pd

        columns = ["k", "n_chars", "sha", "f", "e", "ne", "nn"]
        part, last, waiting = None, None, None  # last: the row before; waiting: the one before that, which lacks near_next

        def done(w, own):
            return (*w[:3], w[3].tobytes().hex(), w[4].tobytes().hex(), likeness(w[3], w[4]), likeness(w[3], own))

        for b in batches:
            out = []
            for p, extra, k, x in zip(b["part"], b["extra"], b["k"], b["x"]):
                if p != part:
                    part, last, waiting, closed = p, None, None, False
                if extra and (closed or last is None):
                    continue
                if last is not None:
                    own, other = both(last[1], x)
                    if waiting:
                        out.append(done(waiting, own))
                    waiting = (last[0], len(last[1]), hashlib.sha256(edited(last[1], x).encode("utf-8", "surrogatepass")).hexdigest(), own, other)
                if extra:
                    out.append(done(waiting, signature(least(phrases(x)))))
                    closed = True
                last = (None if k is None or k != k else int(k), x)
            got = pd.DataFrame(out, columns=columns)
            yield got.assign(k=got["k"].astype("Int64"))

    got = rows.select("part", "extra", "k", "x").mapInPandas(run, "k long, n_chars long, sha string, f string, e string, ne double, nn double")
    return got.toDF(key, "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next")
