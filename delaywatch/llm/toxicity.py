"""Toxicity by class-conditional Kneser-Ney models of the letters of words."""

from __future__ import annotations

import math
import pickle
import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from heapq import nlargest

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import memory_of, release

#: Letters, digits and marks, as Python's regular expressions know them.
EXPRESSION = re.compile(r"[^\W_]+")
#: Scores of so many distinct words are remembered by a task; then it starts afresh.
MEMO = 200_000
#: Longer words are scored over a window that slides through them, at this many letters a step.
WINDOW = 64
#: Numbers of most toxic words, repetitions counted, whose differences are added up.
TOPS = (3, 8)


class Stored:
    """A dictionary that is unpacked where it is first looked up: in tasks, not in the driver that hands it on."""

    def __init__(self, packed: bytes):
        self.packed = packed

    def __getstate__(self) -> dict:
        return {"packed": self.packed}

    def get(self, key: str, default: float | None = None) -> float | None:
        if "held" not in self.__dict__:
            self.held = pickle.loads(self.packed)
        return self.held.get(key, default)


@dataclass
class Model:
    """order: letters of a gram. gram, context: log ratio toxic : ordinary. weights, offset: of the logistic curve."""

    order: int
    gram: dict[str, float] | Stored
    context: dict[str, float] | Stored
    weights: tuple[float, ...] = (0.0,) * (3 + len(TOPS))
    offset: float = 0.0
    ease: float = 8.0
    memo: dict[str, float] = field(default_factory=dict, repr=False)

    def total(self, w: str) -> float:
        """Difference of the log-likelihoods of a word under the two models."""
        got = self.memo.get(w)
        if got is None:
            s, n, got = f"^{w}$", self.order, 0.0
            for j in range(1, len(s)):
                g = s[max(0, j - n + 1) : j + 1]
                r = self.gram.get(g)
                got += self.context.get(g[:-1], 0.0) if r is None else r
            if len(w) <= WINDOW:
                if len(self.memo) >= MEMO:
                    self.memo.clear()
                self.memo[w] = got
        return got

    def worst(self, w: str) -> str:
        """The most toxic window of a word."""
        return w if len(w) <= WINDOW else max((w[i : i + WINDOW] for i in range(0, len(w) - WINDOW // 2, WINDOW // 2)), key=self.total)

    def features(self, text: str | None) -> tuple[float, ...] | None:
        """Statistics of the differences of all words of a text, repetitions counted; None for a text without any.

        The difference of the whole text a word, the sums of the largest ones, the largest of a word by its length
        (plus `ease`), and the log of the number of words, by which a largest sum is judged."""
        counts = Counter(EXPRESSION.findall((text or "").lower()))
        if not counts:
            return None
        n, whole, largest, differences = counts.total(), 0.0, -math.inf, []
        for w, c in counts.items():
            got = self.total(w)
            whole += c * got
            if len(w) > WINDOW:
                w = self.worst(w)
                got = self.total(w)
            differences.append((got, c))
            largest = max(largest, got / (len(w) + self.ease))
        top = [d for d, c in nlargest(TOPS[-1], differences) for _ in range(min(c, TOPS[-1]))]
        return (largest, *(sum(top[:k]) for k in TOPS), whole / n, math.log(n + self.ease))

    def score(self, text: str | None) -> float:
        found = self.features(text)
        if found is None:
            return 0.0
        z = sum(w * f for w, f in zip(self.weights, found)) + self.offset
        return 1 / (1 + math.exp(-max(-500.0, min(500.0, z))))


def estimate(words: Iterable[tuple[str, int, int]], order: int = 6, discount: float = 0.75) -> Model:
    """Model from rows (word, count in ordinary texts, count in toxic texts).

    Each class has counts of the grams of `order` letters (shorter at the start of a word). Both back off to one set of
    Kneser-Ney continuation counts, pooled over the classes, through all shorter orders. Where neither class knows
    the context, both models say the same, so rare expressions are smoothed towards no difference."""
    counts: dict[str, list[int]] = {}
    every: set[str] = set()
    for w, *by in words:
        s = f"^{w}$"
        for j in range(1, len(s)):
            top = s[max(0, j - order + 1) : j + 1]
            c = counts.setdefault(top, [0, 0])
            c[0] += by[0]
            c[1] += by[1]
            if len(top) == order:
                every.update(top[k:] for k in range(1, order))
            else:
                every.update(top[k:] for k in range(1, len(top)))
    every.update(counts)
    after: Counter[str] = Counter(g[1:] for g in every if len(g) > 1)
    total: Counter[str] = Counter()
    kinds: Counter[str] = Counter()
    for g, c in after.items():
        total[g[:-1]] += c
        kinds[g[:-1]] += 1
    flat = 1 / (1 + sum(len(g) == 1 for g in every))
    memo: dict[str, float] = {}

    def shared(g: str) -> float:
        if not g:
            return flat
        got = memo.get(g)
        if got is None:
            got = shared(g[1:]) if len(g) > 1 else flat
            if t := total.get(g[:-1]):
                got = max(after.get(g, 0) - discount, 0) / t + discount * kinds[g[:-1]] / t * got
            memo[g] = got
        return got

    sums: dict[str, list[int]] = {}
    for g, c in counts.items():
        h = sums.setdefault(g[:-1], [0, 0, 0, 0])
        for y in (0, 1):
            h[y] += c[y]
            h[2 + y] += c[y] > 0
    back = {h: tuple(discount * v[2 + y] / v[y] if v[y] else 1.0 for y in (0, 1)) for h, v in sums.items()}
    gram = {}
    for g, c in counts.items():
        h, low = g[:-1], shared(g[1:])
        p = [(max(c[y] - discount, 0) / sums[h][y] if sums[h][y] else 0.0) + back[h][y] * low for y in (0, 1)]
        gram[g] = math.log(p[1] / p[0])
    return Model(order, gram, {h: math.log(b[1] / b[0]) for h, b in back.items()})


def logistic(rows: list[tuple[tuple[float, ...], int]], ridge: float = 0.001, steps: int = 60) -> tuple[tuple[float, ...], float]:
    """Weights and offset by damped Newton steps, both classes of equal weight; a weak ridge keeps them finite where
    the classes part cleanly."""
    if len({y for _, y in rows}) < 2:
        return (0.0,) * (3 + len(TOPS)), -6.0
    x, y = np.array([f for f, _ in rows], float), np.array([y for _, y in rows], float)
    centre, spread = x.mean(0), np.maximum(x.std(0), 0.01)
    spread[-1] = max(spread[-1], 0.5)  # texts of like length say little about others
    z = np.c_[(x - centre) / spread, np.ones(len(x))]
    weight = np.where(y == 1, 0.5 / y.sum(), 0.5 / (1 - y).sum())
    pull = np.r_[np.full(x.shape[1], ridge), 1e-9]
    b = np.zeros(z.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ b, -50, 50)))
        step = np.linalg.solve((z * (weight * p * (1 - p))[:, None]).T @ z + np.diag(pull), z.T @ (weight * (y - p)) - pull * b)
        b += np.clip(step, -2, 2)
        if np.abs(step).sum() < 1e-9:
            break
    a = b[:-1] / spread
    return tuple(a.tolist()), float(b[-1] - a @ centre)


def held_out(key: str) -> Column:
    return F.crc32(F.col(key).cast("string")) % 3 == 1


def train(docs: DataFrame, labels: DataFrame, per_class: int = 8192, calibrate: int = 4, key: str = "doc_id", text: str = "text", label: str = "toxic") -> Model:
    """Fit on at most `per_class` labelled rows of each class (documented bound; chosen by hash of the key).

    Rows whose key has remainder 1 (see held_out) are never used. One row in `calibrate`, by hash, isn't counted but
    used for the curve that turns the differences into a score. Words are counted over whole texts by Spark; one
    task estimates the model from the words of the bounded sample, and the driver holds it packed only. Labels other than
    0 and 1, null keys and null texts are left out; a key that is labelled twice counts by its larger label. Without both
    classes nothing is toxic."""
    y = labels.select(F.col(key).alias("k"), F.col(label).cast("int").alias("y")).where("k is not null and y in (0, 1)").groupBy("k").agg(F.max("y").alias("y")).where(~held_out("k"))
    order = F.xxhash64("k", F.lit("sample"))
    chosen = [y.where(F.col("y") == c).orderBy(order, "k").limit(per_class) for c in (0, 1)]
    chosen = chosen[0].union(chosen[1])
    rows = docs.select(F.col(key).alias("k"), F.col(text).alias("x")).where("x is not null").join(F.broadcast(chosen), "k")  # 2 * per_class rows at most
    part = F.pmod(F.xxhash64("k", F.lit("part")), F.lit(calibrate)) == 0
    spread = F.split(F.lower("x"), r"[^\p{L}\p{N}]+")
    counts = rows.where(~part).select("y", F.explode(spread).alias("w")).where("w <> ''").groupBy("w").agg(F.sum(1 - F.col("y")).alias("a"), F.sum("y").alias("b"))

    def estimated(batches: Iterator) -> Iterator:
        import pandas as pd

        memory_of("toxicity")
        m = estimate(row for b in batches for row in zip(b["w"], b["a"].tolist(), b["b"].tolist()))
        packed = [pickle.dumps(x) for x in (m.gram, m.context)]
        order = m.order
        del m
        release()
        yield pd.DataFrame({"n": [order], "gram": [packed[0]], "context": [packed[1]]})

    got = counts.repartition(1).mapInPandas(estimated, "n int, gram binary, context binary").first()
    model = Model(got["n"], Stored(bytes(got["gram"])), Stored(bytes(got["context"]))) if got else estimate([])
    del got
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def features(batches: Iterator) -> Iterator:
        memory_of("toxicity")
        m = shared.value
        for b in batches:
            yield b[["y"]].assign(f=[m.features(x) for x in b["x"]])[["f", "y"]].dropna()

    seen = rows.where(part).select("x", "y").mapInPandas(features, "f array<double>, y int").collect()  # numbers of the bounded sample
    shared.destroy()
    model.weights, model.offset = logistic(sorted((tuple(r.f), r.y) for r in seen))
    return model


def score(docs: DataFrame, model: Model, text: str = "text", name: str = "score") -> DataFrame:
    """`docs` with a column `name` from 0 to 1: how likely the whole text is toxic. Texts without
    expressions, null ones too, score 0. Only the text is looked at. All columns are kept; one called `name` is replaced."""
    spark: SparkSession = docs.sparkSession
    shared = spark.sparkContext.broadcast(model)

    return docs.withColumn(name, scored_column(shared)(F.col(text)))


def scored_column(shared):
    import pandas as pd
    from pyspark.sql.functions import PandasUDFType, pandas_udf

    def run(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        memory_of("toxicity")
        m = shared.value
        for part in parts:
            yield pd.Series([m.score(t) for t in part], dtype="float64")

    return pandas_udf(run, "double", PandasUDFType.SCALAR_ITER)
