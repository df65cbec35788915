"""Near-duplicate vectors by an epsilon grid order join."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import connected_components, materialize

#: Leading principal dimensions of the grid.
DIMS = 6
#: Vectors of an interval of the sequence that a task holds.
BLOCK = 1024
#: Intervals that aren't split further by the recursive join.
LEAF = 128
#: Room for rounding of distances in the projection; verification is exact.
SLACK = 1e-6


def matrix(column) -> np.ndarray:
    return np.stack([np.asarray(v, dtype=np.float64) for v in column]) if len(column) else np.zeros((0, 0))


def unit(x: np.ndarray) -> np.ndarray:
    """Rows of length 1; scaled first, so that very large and very small components neither overflow nor vanish."""
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def principal(vectors: DataFrame, dims: int) -> dict[int, np.ndarray]:
    """Leading principal directions of the unit vectors of each width, from sums that each task makes of its rows."""

    def sums(batches):
        import pandas as pd

        held: dict[int, list] = {}
        for b in batches:
            for w, v in b.groupby("w")["v"]:
                u = unit(matrix(v))
                n, s, ss = held.get(w, (0, 0.0, 0.0))
                held[w] = n + len(u), s + u.sum(0), ss + u.T @ u
        yield pd.DataFrame([(w, n, s.tolist(), ss.ravel().tolist()) for w, (n, s, ss) in held.items()], columns=["w", "n", "s", "ss"])

    def whole(b):
        import pandas as pd

        return pd.DataFrame({"w": b["w"][:1], "n": [int(b["n"].sum())], "s": [np.sum([np.asarray(v) for v in b["s"]], axis=0).tolist()], "ss": [np.sum([np.asarray(v) for v in b["ss"]], axis=0).tolist()]})

    kind = "w int, n long, s array<double>, ss array<double>"
    parts = vectors.select("w", "v").mapInPandas(sums, kind)
    got = parts.groupBy("w", F.spark_partition_id() % 16).applyInPandas(whole, kind).collect()  # 16 rows a width at most
    out = {}
    for w in {r.w for r in got}:
        own = [r for r in got if r.w == w]
        n = sum(r.n for r in own)
        s = np.sum([r.s for r in own], axis=0) / n
        cov = np.sum([r.ss for r in own], axis=0).reshape(w, w) / n - np.outer(s, s)
        out[w] = np.linalg.eigh(cov)[1][:, ::-1][:, :dims]
    return out


def ego_join(a: np.ndarray, b: np.ndarray, pa: np.ndarray, pb: np.ndarray, eps: float, same: bool, leaf) -> None:
    """Call leaf(slice of a, slice of b) for all intervals that may hold pairs within eps.

    a, b: row numbers in sequence order; pa, pb: projections. Intervals whose boxes are more than eps apart are skipped
    whole; others are halved until they are small."""
    todo = [(0, len(a), 0, len(b))]
    while todo:
        i, j, k, m = todo.pop()
        if same and k + 1 > j + (m - k) and m <= i:
            continue
        x, y = pa[i:j], pb[k:m]
        gap = np.maximum(0, np.maximum(x.min(0) - y.max(0), y.min(0) - x.max(0)))
        if (gap * gap).sum() > (eps + SLACK) ** 2:
            continue
        if j - i <= LEAF and m - k <= LEAF:
            leaf(slice(i, j), slice(k, m))
            continue
        halves_a = [(i, (i + j) // 2), ((i + j) // 2, j)] if j - i > LEAF else [(i, j)]
        halves_b = [(k, (k + m) // 2), ((k + m) // 2, m)] if m - k > LEAF else [(k, m)]
        todo += [(*p, *q) for p in halves_a for q in halves_b if not same or q[1] > p[0]]


def link(vectors: DataFrame, threshold: float = 0.98, key: str = "vec_id", vector: str = "embedding", label: str = "label") -> DataFrame:
    """Links of every vector with vectors of its label: (key, n_links, component_id, kept).

    Vectors within cosine `threshold` are within eps = sqrt(2 - 2 threshold) once they have length 1. They are sorted
    by the cells of side eps on the leading principal dimensions, cut into intervals of about BLOCK rows, and
    intervals whose boxes come within eps are joined, recursively, skipping what is provably distant; pairs are verified
    by dot products in double precision. Tasks return the number of links of each vector and a spanning forest, never
    all pairs, so groups of near copies don't multiply. Equal vectors of a label are joined once and counted.
    Only vectors of one width are compared. Null labels; null, zero or non-finite vectors and vectors with null components
    link with nothing and stay. Vectors with null keys link like others, but name a component only if no other vector is in
    it: then it is null, and all of them are kept. Keys are taken as unique; rows repeated with their key count as
    links of each other. No rows in, no rows out."""
    rows = vectors.select(F.col(key).alias("id"), F.col(vector).cast("array<double>").alias("v"), F.col(label).alias("l"))
    ok = F.col("l").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0)
    ok &= ~F.coalesce(F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == math.inf)), F.lit(True)) & F.coalesce(F.exists("v", lambda x: x != 0), F.lit(False))
    # Different vectors are numbered as they are written, so the numbers hold whatever is computed again later.
    good = rows.where(ok).groupBy("l", "v").agg(F.min("id").alias("rep"), F.count("*").alias("m"))
    good = materialize(good.select("l", F.size("v").alias("w"), "v", "rep", "m", F.monotonically_increasing_id().alias("x")), "ego")
    spark, eps, n = vectors.sparkSession, math.sqrt(max(0.0, 2 - 2 * threshold)), good.count()
    if not n:
        return rows.select(F.col("id").alias(key), F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"), F.lit(True).alias("kept"))
    axes = spark.sparkContext.broadcast(principal(good, DIMS))

    def project(batches):
        for b in batches:
            p = np.zeros((len(b), DIMS))  # narrow vectors have zeros on the other dimensions
            for w, at in b.groupby("w").indices.items():
                p[at, : min(DIMS, w)] = unit(matrix(b["v"].iloc[at])) @ axes.value[w]
            yield b.assign(p=list(p), cell=list(np.floor(p / eps).astype(np.int64) if eps else np.zeros(p.shape, np.int64)))

    lkind = rows.schema["l"].dataType.simpleString()
    placed = good.select("l", "w", "v", "x", "m").mapInPandas(project, f"l {lkind}, w int, v array<double>, x long, m long, p array<double>, cell array<long>")
    # The sequence: sorted ranges over all labels and widths, cut into blocks; a block's box tells which others it must meet.
    ranges = max(1, math.ceil(n / (8 * BLOCK)))
    placed = materialize(placed.repartitionByRange(ranges, "l", "w", "cell", "x").withColumn("part", F.spark_partition_id()), "ego-seq")
    nth = Window.partitionBy("part", "l", "w").orderBy("cell", "x")
    placed = placed.withColumn("block", F.concat_ws("/", F.col("part"), F.col("l"), F.col("w"), F.floor((F.row_number().over(nth) - 1) / BLOCK)))
    placed = materialize(placed, "ego-blocks")
    boxes = placed.groupBy("l", "w", "block").agg(*[f(F.col("p")[d]).alias(f"{s}{d}") for d in range(DIMS) for f, s in ((F.min, "lo"), (F.max, "hi"))])
    strip = max(eps, 0.05)
    first = F.explode(F.sequence(F.floor((F.col("lo0") - eps) / strip), F.floor((F.col("hi0") + eps) / strip))).alias("strip")
    x, y = (boxes.select("*", first).alias(s) for s in "xy")
    near = sum((F.pow(F.greatest(F.lit(0.0), F.col(f"x.lo{d}") - F.col(f"y.hi{d}"), F.col(f"y.lo{d}") - F.col(f"x.hi{d}")), 2) for d in range(DIMS)), F.lit(0.0)) <= (eps + SLACK) ** 2
    met = x.join(y, (F.col("x.l") == F.col("y.l")) & (F.col("x.w") == F.col("y.w")) & (F.col("x.strip") == F.col("y.strip")) & (F.col("x.block") <= F.col("y.block")) & near)
    met = met.select(F.col("x.block").alias("bx"), F.col("y.block").alias("by")).distinct()
    met = met.withColumn("task", F.concat_ws("|", "bx", "by"))
    sides = met.select("task", F.col("bx").alias("block"), F.lit(0).alias("side")).union(met.where("bx <> by").select("task", F.col("by").alias("block"), F.lit(1).alias("side")))
    sent = sides.join(placed.select("block", "x", "m", "v", "p", "cell"), "block")

    def pairs(group):
        import pandas as pd

        group = group.assign(c=[tuple(c) for c in group["cell"]]).sort_values(["side", "c", "x"], kind="stable")
        left, right = group[group["side"] == 0], group[group["side"] == 1]
        same = not len(right)
        right = left if same else right
        ua = unit(matrix(left["v"]))
        ub = ua if same else unit(matrix(right["v"]))
        pa, pb = matrix(left["p"]), matrix(right["p"])
        ma, mb = left["m"].to_numpy(), right["m"].to_numpy()
        na, nb = np.zeros(len(ua), np.int64), np.zeros(len(ub), np.int64)
        up = list(range(len(ua) if same else len(ua) + len(ub)))

        def top(i):
            while up[i] != i:
                up[i] = up[up[i]]
                i = up[i]
            return i

        def leaf(s, t):
            hit = ua[s] @ ub[t].T >= threshold
            if same:
                r, q = np.nonzero(hit)
                good = r + s.start < q + t.start
                r, q = r[good], q[good]
            else:
                r, q = np.nonzero(hit)
            np.add.at(na, r + s.start, mb[q + t.start])
            np.add.at(na if same else nb, q + t.start, ma[r + s.start])
            for i, j in zip((r + s.start).tolist(), (q + t.start + (0 if same else len(ua))).tolist()):
                i, j = top(i), top(j)
                if i != j:
                    up[max(i, j)] = min(i, j)

        ego_join(np.arange(len(ua)), np.arange(len(ub)), pa, pb, eps, same, leaf)
        ids = left["x"].tolist() + ([] if same else right["x"].tolist())
        counts = np.concatenate([na, [] if same else nb]).astype(np.int64)
        roots = [ids[top(i)] for i in range(len(ids))]
        out = pd.DataFrame({"x": ids, "n": counts, "root": roots})
        return out[(out["n"] > 0) | (out["x"] != out["root"])]

    got = materialize(sent.groupBy("task").applyInPandas(pairs, "x long, n long, root long"), "ego-links")
    links = got.groupBy("x").agg(F.sum("n").alias("n"))
    comp = connected_components(got.select(F.col("x").alias("a"), F.col("root").alias("b"))).withColumnRenamed("v", "x")
    comp = materialize(good.select("x", "rep").join(comp, "x"), "ego-components")
    names = comp.groupBy("root").agg(F.min("rep").alias("name"))
    comp = comp.join(names, "root").select("x", F.lit(True).alias("linked"), "name")
    known = good.join(links, "x", "left").join(comp, "x", "left")
    known = known.select(F.col("l").alias("gl"), F.col("v").alias("gv"), (F.coalesce("n", F.lit(0)) + F.col("m") - 1).alias("n"), F.when(F.col("linked"), F.col("name")).otherwise(F.col("rep")).alias("name"))
    known = known.withColumn("h", F.xxhash64("gl", "gv"))
    keyed = rows.withColumn("h", F.when(ok, F.xxhash64("l", "v")))
    # Copies of one vector are found again by its hash and then compared whole.
    out = keyed.join(known, (keyed.h == known.h) & (keyed.l == F.col("gl")) & (keyed.v == F.col("gv")), "left")
    named = F.when(F.col("gv").isNotNull(), F.col("name")).otherwise(F.col("id"))
    return out.select(F.col("id").alias(key), F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), named.alias("component_id"), F.col("id").eqNullSafe(named).alias("kept"))
