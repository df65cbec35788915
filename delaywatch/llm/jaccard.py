"""N-gram Jaccard join with prefix filters under several global orders."""

from __future__ import annotations

import math

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import connected_components, discard, ease, materialize, memory_of, release

LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
#: Tokens that a range of the token index holds on average.
RANGE_TOKENS = 1_000_000
#: Global orders of the tokens. All put tokens of one text first; then the first goes by frequency, the others by hash.
ORDERS = 3
#: Texts of a group that a task compares at a time.
BLOCK = 1024
#: Tokens of more texts of a block than this are counted by a matrix product, others pair by pair.
DENSE = 24
MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)


def mixed(x: np.ndarray, k: int = 0) -> np.ndarray:
    x = x.astype(np.uint64) * np.uint64(MIX[k])
    x ^= x >> np.uint64(31)
    x *= np.uint64(MIX[(k + 1) % 3])
    return x ^ (x >> np.uint64(29))


def shingles(text: str | None, n: int, memo: dict[bytes, int]) -> tuple[int, np.ndarray]:
    """(64-bit hash of the sequence of words, sorted distinct 64-bit hashes of its n-word shingles)."""
    if text is None:
        return 0, np.zeros(0, np.uint64)
    found = text.encode("utf-8", "surrogatepass").translate(LOWER).split()  # bytes.split() parts at the contract's white space
    if not found:
        return 0, np.zeros(0, np.uint64)
    whole = xxhash.xxh3_64_intdigest(b" ".join(found))
    if len(memo) > 100_000:
        memo.clear()
    if len(found) < n:
        return whole, np.array([xxhash.xxh3_64_intdigest(b"\x00" + b" ".join(found))], np.uint64)
    get, ids = memo.get, []
    for w in found:
        h = get(w)
        if h is None:
            h = memo[w] = xxhash.xxh3_64_intdigest(w)
        ids.append(h)
    a = np.array(ids, np.uint64)
    h = np.zeros(len(a) - n + 1, np.uint64)
    for j in range(n):
        h = mixed(h + a[j : len(a) - n + 1 + j], j % 3)
    return whole, np.unique(h)


def needed(n: np.ndarray, percent: int) -> np.ndarray:
    """Least overlap of a set of n tokens with any set that it links with."""
    return (n * percent + 99) // 100


def index_tokens(docs: DataFrame, n: int, bits: int, key: str, text: str) -> DataFrame:
    """Rows of two kinds. kind 0: for each task and range of tokens, the tokens text by text. kind 1: the texts.

    A token is `bits` bits that name its range and 32 bits within it. Texts are numbered within their task."""

    def run(batches):
        import pandas as pd
        from pyspark import TaskContext

        memory_of("jaccard")
        task, memo, number = TaskContext.get().partitionId(), {}, {}
        tokens, lens, held, ids = [], [], 0, []

        def flush():
            nonlocal tokens, lens, held
            if not lens:
                return
            all_tokens = np.concatenate(tokens) if tokens else np.zeros(0, np.uint64)
            of = np.repeat(np.arange(len(lens)), lens)
            first = len(number) - len(lens)
            top = (all_tokens >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(all_tokens), np.int64)
            low = ((all_tokens >> np.uint64(32 - bits)) & np.uint64(0xFFFFFFFF)).astype("<u4")
            order = np.lexsort((of, top))
            top, low, of = top[order], low[order], of[order]
            cuts = np.flatnonzero(np.r_[True, top[1:] != top[:-1]]) if len(top) else np.zeros(0, int)
            out = []
            for i, j in zip(cuts, np.r_[cuts[1:], len(top)]):
                each = np.bincount(of[i:j], minlength=len(lens))  # tokens of each text since the last flush
                out.append((0, int(top[i]), task, low[i:j].tobytes(), int(first).to_bytes(4, "little"), each.astype("u1" if each.max() < 256 else "<u4").tobytes()))
            tokens, lens, held = [], [], 0
            yield pd.DataFrame(out, columns=["kind", "range", "task", "a", "b", "c"])

        for b in batches:
            rows = []
            for k, x in zip(b["k"], b["x"]):
                whole, found = shingles(x, n, memo)
                rows.append((k, whole, len(found)))
                at = (whole, len(found))
                if len(found) and at not in number:
                    number[at] = len(number)
                    ids.append(at)
                    tokens.append(found)
                    lens.append(len(found))
                    held += len(found)
                    if held > 1_000_000:
                        yield from flush()
            table = pd.DataFrame(rows, columns=["k", "whole", "n"])
            missing = table["k"].isna().to_numpy()
            yield pd.DataFrame({"kind": [2], "range": [-1], "task": [task], "a": [table["k"].fillna(0).to_numpy().astype("<i8").tobytes()], "b": [table["whole"].to_numpy(np.uint64).tobytes()], "c": [table["n"].to_numpy().astype("<u4").tobytes() + missing.astype("u1").tobytes()]})
        yield from flush()
        if ids:
            yield pd.DataFrame({"kind": [1], "range": [-1], "task": [task], "a": [np.array([w for w, _ in ids], np.uint64).tobytes()], "b": [np.array([c for _, c in ids], "<u4").tobytes()], "c": [b""]})
        number.clear()
        ids.clear()
        memo.clear()
        release()  # workers stay, and the next stages need the room

    return docs.select(F.col(key).cast("long").alias("k"), F.col(text).cast("string").alias("x")).mapInPandas(run, "kind int, range long, task int, a binary, b binary, c binary")


def shared_tokens(group):
    """Of one range: the tokens that at least two texts have, for each task, text by text, with their frequency."""
    import pandas as pd

    low = [np.frombuffer(a, "<u4") for a in group["a"]]
    of = []
    for x, b, c in zip(low, group["b"], group["c"]):
        each = np.frombuffer(c, "u1")
        each = each if each.sum() == len(x) and len(c) else np.frombuffer(c, "<u4")
        of.append(np.repeat(np.arange(len(each), dtype=np.int64) + int.from_bytes(b, "little"), each))
    row = np.repeat(np.arange(len(low)), [len(x) for x in low])
    low, of = np.concatenate(low), np.concatenate(of)
    order = np.argsort(low, kind="stable")
    s = low[order]
    starts = np.flatnonzero(np.r_[True, s[1:] != s[:-1]])
    runs = np.diff(np.r_[starts, len(s)])
    df = np.empty(len(s), np.int64)
    df[order] = np.repeat(runs, runs)
    keep = df > 1
    low, of, row, df, task, rng = low[keep], of[keep], row[keep], df[keep], group["task"].to_numpy(), group["range"].iloc[0]
    out = []
    for r in np.unique(row):
        m = row == r
        out.append((int(task[r]), rng, low[m].tobytes(), of[m].astype("<u4").tobytes(), np.minimum(df[m], 65535).astype("<u2").tobytes()))
    return pd.DataFrame(out, columns=["task", "range", "a", "b", "c"])


def survivors(percent: int, bits: int):
    def run(group):
        """Of one task's texts: those with enough shared tokens to link at all, with these tokens."""
        import pandas as pd

        texts, parts = group[group["kind"] == 1], group[group["kind"] == 0]
        if not len(texts) or not len(parts):
            return pd.DataFrame({"whole": [], "n": [], "tokens": [], "df": []}).astype({"whole": "int64", "n": "int64"})
        whole, n = np.frombuffer(texts["a"].iloc[0], np.int64), np.frombuffer(texts["b"].iloc[0], "<u4").astype(np.int64)
        count = np.zeros(len(n), np.int64)
        for b in parts["b"]:
            count += np.bincount(np.frombuffer(b, "<u4"), minlength=len(n))
        alive = count >= needed(n, percent)
        token, of, df = [], [], []
        for rng, a, b, c in zip(parts["range"], parts["a"], parts["b"], parts["c"]):
            o = np.frombuffer(b, "<u4")
            m = alive[o]
            high = np.uint64(rng) << np.uint64(32)
            token.append(np.frombuffer(a, "<u4")[m].astype(np.uint64) | high)
            of.append(o[m])
            df.append(np.frombuffer(c, "<u2")[m])
        token, of, df = np.concatenate(token), np.concatenate(of), np.concatenate(df)
        order = np.lexsort((token, of))
        token, of, df = token[order], of[order], df[order]
        ids = np.flatnonzero(alive)
        i, j = np.searchsorted(of, ids), np.searchsorted(of, ids, "right")
        return pd.DataFrame({"whole": whole[ids], "n": n[ids], "tokens": [token[x:y].astype("<u8").tobytes() for x, y in zip(i, j)], "df": [df[x:y].tobytes() for x, y in zip(i, j)]})

    return run


def prefix(tokens: np.ndarray, df: np.ndarray, size: int, k: int) -> np.ndarray:
    """The first `size` tokens of a text under the k-th global order."""
    h = mixed(tokens, k)
    return tokens[np.lexsort((h, df))[:size] if k == 0 else np.argsort(h, kind="stable")[:size]]


def prefix_size(n: int, stored: int, percent: int) -> int:
    """Tokens that a partner must share one of; tokens of this text alone aren't stored and come first in every order."""
    return stored - int(needed(np.array([n]), percent)[0]) + 1


def prefixes(percent: int):
    """Tokens that a partner must share one of under each global order: (order, token, vertex)."""

    def run(batches):
        import pandas as pd

        for b in (batch.iloc[i : i + 256] for batch in batches for i in range(0, len(batch), 256)):
            vertex, order, token = [], [], []
            for v, n, t, d in zip(b["v"], b["n"], b["tokens"], b["df"]):
                t, d = np.frombuffer(t, "<u8"), np.frombuffer(d, "<u2")
                for k in range(ORDERS):
                    first = prefix(t, d, prefix_size(n, len(t), percent), k)
                    vertex.append(np.full(len(first), v))
                    order.append(np.full(len(first), k))
                    token.append(first.astype(np.int64))
            if vertex:
                yield pd.DataFrame({"o": np.concatenate(order), "t": np.concatenate(token), "v": np.concatenate(vertex)})

    return run


def overlaps(sides: list[np.ndarray]) -> np.ndarray:
    """Sizes of all intersections within a list of sorted sets, above the diagonal."""
    rows = np.repeat(np.arange(len(sides)), [len(s) for s in sides])
    _, col, df = np.unique(np.concatenate(sides), return_inverse=True, return_counts=True)
    out = np.zeros((len(sides), len(sides)), np.int64)
    order = np.argsort(col, kind="stable")
    rows, starts = rows[order], np.r_[0, np.cumsum(df)]
    for d in range(2, DENSE + 1):
        at = starts[:-1][df == d]
        if len(at):
            lists = rows[at[:, None] + np.arange(d)]
            for i in range(d):
                for j in range(i + 1, d):
                    np.add.at(out, (lists[:, i], lists[:, j]), 1)
    dense = np.flatnonzero(df > DENSE)
    for k in range(0, len(dense), 4096):
        part = dense[k : k + 4096]
        m = np.zeros((len(sides), len(part)), np.float32)
        for c, p in enumerate(part):
            m[rows[starts[p] : starts[p + 1]], c] = 1
        out += np.triu(m @ m.T, 1).astype(np.int64)
    return out


def verified(group, percent: int) -> list[tuple[int, int]]:
    """A forest of the links among some texts: candidates are pairs of one group, of different sides if there are two,
    that share a prefix token under every order; only these are verified."""
    v, n, g, side = (group[c].to_numpy() for c in ("v", "n", "g", "side"))
    sets = [np.frombuffer(t, "<u8") for t in group["tokens"]]
    dfs = [np.frombuffer(d, "<u2") for d in group["df"]]
    candidate = np.triu(g[:, None] == g[None, :], 1)
    if (side == 1).any():
        candidate &= side[:, None] != side[None, :]
    for k in range(ORDERS):
        if candidate.any():
            candidate &= overlaps([np.sort(prefix(t, d, prefix_size(m, len(t), percent), k)) for t, d, m in zip(sets, dfs, n)]) > 0
    i, j = np.nonzero(candidate)
    if not len(i):
        return []
    live = np.unique(np.r_[i, j])
    c = overlaps([sets[x] for x in live])[np.searchsorted(live, i), np.searchsorted(live, j)]
    ok = 100 * c >= percent * (n[i] + n[j] - c)
    up = list(range(len(v)))

    def top(a):
        while up[a] != a:
            up[a] = up[up[a]]
            a = up[a]
        return a

    out = []
    for a, b in zip(i[ok].tolist(), j[ok].tolist()):
        x, y = top(a), top(b)
        if x != y:
            up[max(x, y)] = min(x, y)
            out.append((v[a], v[b]))
    return out


def compare(percent: int):
    def run(group):
        """Links found in one task: two blocks of a group, or whole groups, of which about BLOCK texts are held at a time."""
        import pandas as pd

        group = group.drop_duplicates("v").sort_values(["side", "g", "n", "v"], kind="stable")
        if (group["side"] == 1).any():
            cuts = [0, len(group)]
        else:
            g = group["g"].to_numpy()
            cuts = [0]
            for end in [*np.flatnonzero(g[1:] != g[:-1]) + 1, len(g)]:
                if end - cuts[-1] >= BLOCK or end == len(g):
                    cuts.append(int(end))
        out = [link for i, j in zip(cuts, cuts[1:]) for link in verified(group.iloc[i:j], percent)]
        return pd.DataFrame(out, columns=["a", "b"]).astype("int64")

    return run


def classes(docs: DataFrame, words: int = 5, percent: int = 75, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Class of every document: (key, n_shingles, component_id), where links have 100 * overlap >= percent * union.

    Steps, all over whole texts: (1) an index of all shingles, written once, range by range, finds those of a single
    text; a text with too few others links with nothing. (2) For the rest, a pair must share a token of the prefixes
    under each of several global orders. Texts are grouped by shared prefix tokens for every order, and these groupings
    are intersected, without making pairs. (3) Groups meet in blocks of about 1024 texts of like size; there, pairs that
    share a prefix token under every order are the candidates, which are verified by their overlap. Tasks return a
    forest of the links. Copies are one vertex throughout. No cap on groups or tokens.
    Letters A-Z are lowered; words part at white space of ASCII. Null texts and texts without words have no shingles and
    their own class. Null keys are allowed; a class is named by its smallest key. Repeated rows stay. Keys are whole
    numbers. Shingles are 64-bit hashes cut to 32 bits and the range's number, at least 40 bits in all and more for
    more data, so that about 1 pair in 10 million counts one shingle too many."""
    spark: SparkSession = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length(F.col(text).cast("string")))).first()[0] or 0
    bits = max(8, min(30, math.ceil(math.log2(max(1.0, size / 6 / RANGE_TOKENS)))))
    raw = materialize(index_tokens(docs, words, bits, key, text), "jaccard")
    packed = raw.where("kind = 2").select("a", "b", "c")

    def unpack(batches):
        import pandas as pd

        for b in batches:
            for k, w, c in zip(b["a"], b["b"], b["c"]):
                k, w = np.frombuffer(k, "<i8"), np.frombuffer(w, np.int64)
                n, missing = np.frombuffer(c[: 4 * len(k)], "<u4").astype(np.int64), np.frombuffer(c[4 * len(k) :], "u1")
                yield pd.DataFrame({"k": pd.arrays.IntegerArray(k.copy(), missing.astype(bool)), "whole": w, "n": n})

    narrow = materialize(packed.mapInPandas(unpack, "k long, whole long, n long"), "jaccard-rows")
    kind0 = raw.where("kind = 0").select("range", "task", "a", "b", "c")
    shared = kind0.groupBy("range").applyInPandas(shared_tokens, "task int, range long, a binary, b binary, c binary")
    texts = raw.where("kind = 1").select("task", F.lit(-1).cast("long").alias("range"), "a", "b", "c", F.lit(1).alias("kind"))
    alive = shared.select("task", "range", "a", "b", "c", F.lit(0).alias("kind")).union(texts).groupBy("task").applyInPandas(survivors(percent, bits), "whole long, n long, tokens binary, df binary")
    alive = alive.groupBy("whole", "n").agg(F.first("tokens").alias("tokens"), F.max("df").alias("df"))
    alive = materialize(alive.withColumn("v", F.xxhash64("whole", "n")), "jaccard-alive")
    discard(raw)
    ease(spark)  # the index and its shuffles go before the prefixes come
    tokens = materialize(alive.select("v", "n", "tokens", "df").mapInPandas(prefixes(percent), "o int, t long, v long"), "jaccard-prefix")
    hubs = tokens.groupBy("o", "t").agg(F.min("v").alias("m"), F.count("*").alias("c")).where("c > 1")
    star = tokens.join(hubs.select("o", "t", "m"), ["o", "t"]).where("v <> m").select(F.struct("o", F.col("v").alias("x")).alias("a"), F.struct("o", F.col("m").alias("x")).alias("b")).distinct()
    by_order = connected_components(star).select(F.col("v.o").alias("o"), F.col("v.x").alias("v"), F.col("root.x").alias("r"))
    discard(tokens)
    ease(spark)
    # A partner is in the same group under every order, so only texts that have a group in each of them go on.
    groups = by_order.groupBy("v").agg(F.count("*").alias("c"), F.sort_array(F.collect_list(F.struct("o", "r"))).alias("rs")).where(F.col("c") == ORDERS).select("v", F.xxhash64("rs").alias("g"))
    groups = materialize(alive.select("v", "n").join(groups, "v"), "jaccard-groups")
    sizes = groups.groupBy("g").agg(F.count("*").alias("m")).where("m > 1")
    placed = groups.join(sizes, "g")
    # Small groups share tasks by hash; larger ones are cut into blocks by size, and blocks of like sizes meet.
    bins = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")) * 2)
    small = placed.where(F.col("m") <= BLOCK // 4).select("v", "g", F.concat(F.lit("bin "), F.pmod("g", F.lit(bins))).alias("task"), F.lit(0).alias("side"))
    big = placed.where(F.col("m") > BLOCK // 4)
    # Blocks: by size class (a quarter of a doubling), then by hash within it.
    big = big.withColumn("class", F.floor(F.log2(F.col("n").cast("double")) * 4).cast("int"))
    of_class = big.groupBy("g", "class").agg(F.count("*").alias("mc"))
    big = big.join(of_class, ["g", "class"]).withColumn("part", F.pmod(F.xxhash64("v"), F.ceil(F.col("mc") / BLOCK)).cast("int"))
    big = big.withColumn("block", F.concat_ws(".", "g", "class", "part")).drop("m")
    kinds = big.groupBy("g", "block").agg(F.min("n").alias("lo"), F.max("n").alias("hi"))
    x, y = kinds.alias("x"), kinds.alias("y")
    meet = x.join(y, (F.col("x.g") == F.col("y.g")) & (F.col("x.block") <= F.col("y.block")) & (F.col("x.lo") * percent <= F.col("y.hi") * 100) & (F.col("y.lo") * percent <= F.col("x.hi") * 100))
    meet = meet.select(F.col("x.block").alias("bx"), F.col("y.block").alias("by"), F.concat_ws("|", "x.block", "y.block").alias("task"))
    ends = meet.select("task", F.col("bx").alias("block"), F.lit(0).alias("side")).union(meet.where("bx <> by").select("task", F.col("by").alias("block"), F.lit(1).alias("side")))
    large = ends.join(big.select("v", "g", "block"), "block").select("v", "g", "task", "side")
    work = small.union(large).join(alive.select("v", "n", "tokens", "df"), "v")
    links = materialize(work.groupBy("task").applyInPandas(compare(percent), "a long, b long"), "jaccard-links")
    discard(alive, groups)
    comp = connected_components(links)
    own = narrow.withColumn("v", F.when(F.col("n") > 0, F.xxhash64("whole", "n")))
    copies = own.where("v is not null").groupBy("v").agg(F.min("k").alias("rep"))
    named = copies.join(comp, "v", "left").withColumn("root", F.coalesce("root", "v"))
    least = named.groupBy("root").agg(F.min("rep").alias("least"))
    named = named.join(least, "root").select("v", "least")
    return own.join(named, "v", "left").select(F.col("k").alias(key), F.col("n").alias("n_shingles"), F.coalesce("least", "k").alias("component_id"))
