"""Byte-level BPE: ranked merges folded by higher-order functions over distinct words; decoding."""

from __future__ import annotations

import base64
import hashlib
import heapq
import json
from array import array
from collections.abc import Iterator

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import memory_of, release
from .cutting import Encoder

#: Buckets of the literal rank map: an array is indexed by hash, then a few keys are compared.
BUCKETS = 1 << 14
#: Distinct words that Spark encodes and tasks get as a table: the most frequent of the corpus, of so many bytes at most.
TABLE_WORDS, TABLE_BYTES = 65_536, 48
NONE = 1 << 62
#: Further words, and runs of several words between spaces, that a worker process remembers.
WORDS, RUNS = 300_000, 200_000
#: Rows of a matrix of words.
ROWS = 20_000


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f) if a}


def rank_literal(ranks: dict[bytes, int]) -> Column:
    """The rank map as one literal: array<map<string, int>>, bytes written as the characters of the same numbers."""
    buckets: list[dict[str, int]] = [{} for _ in range(BUCKETS)]
    for b, r in ranks.items():
        piece = b.decode("latin-1")
        buckets[xxhash.xxh64_intdigest(piece.encode(), seed=42) % BUCKETS][piece] = r  # Spark's xxhash64 of a string
    return F.from_json(F.lit(json.dumps(buckets)), "array<map<string,int>>")


def fold(word: Column, literal: Column) -> Column:
    """Ids of a word (a column of its bytes as characters): merges in order of rank, the leftmost first, until none is left.

    The rank map is bound to a lambda's variable, so that the plan, and what tasks get of it, holds the literal once."""
    return F.get(F.transform(F.array(literal), lambda ranks: folded(word, ranks)), F.lit(0))


def folded(word: Column, ranks: Column) -> Column:

    def rank(piece: Column) -> Column:
        slot = F.xxhash64(piece).bitwiseAND(F.lit(BUCKETS - 1)).cast("int")
        return F.try_element_at(F.get(ranks, slot), piece)

    def merged(parts: Column) -> Column:
        pairs = F.transform(F.slice(parts, 1, F.size(parts) - 1), lambda p, i: F.concat(p, F.get(parts, i + 1)))

        def at(r: Column) -> Column:
            low = F.array_min(r)
            k = F.array_position(r, low).cast("int")
            joined = F.concat(F.slice(parts, 1, k - 1), F.array(F.concat(F.get(parts, k - 1), F.get(parts, k))), F.slice(parts, k + 2, F.size(parts)))
            return F.when(low.isNull(), parts).otherwise(joined)

        return F.when(F.size(parts) < 2, parts).otherwise(F.get(F.transform(F.array(F.transform(pairs, rank)), at), F.lit(0)))

    letters = F.transform(F.sequence(F.lit(1), F.length(word)), lambda i: F.substring(word, i, F.lit(1)))
    steps = F.sequence(F.lit(1), F.length(word))
    pieces = F.aggregate(steps, letters, lambda parts, _: merged(parts))
    whole = rank(word)
    return F.when(whole.isNotNull(), F.array(whole)).otherwise(F.transform(pieces, rank))


def frequent_words(docs: DataFrame, ranks: dict[bytes, int], pattern: str, text: str = "text", words: int = TABLE_WORDS) -> DataFrame:
    """(word, ids) of the `words` most frequent distinct words, counted over all texts and encoded by the fold.

    Words are cut out of the distinct runs between spaces, each taken as if a space came before it. The counts only
    choose the words of the table; encoding doesn't depend on them."""
    runs = docs.select(F.explode(F.split(F.col(text).cast("string"), " ")).alias("run")).groupBy("run").agg(F.count("*").alias("n")).where(F.octet_length("run") <= 8 * TABLE_BYTES)
    found = runs.select("n", F.explode(F.regexp_extract_all(F.concat(F.lit(" "), "run"), F.lit("(?U)" + pattern), F.lit(0))).alias("word"))
    counted = found.groupBy("word").agg(F.sum("n").alias("n")).where((F.octet_length("word") <= TABLE_BYTES) & (F.col("n") > 1))
    top = counted.orderBy(F.col("n").desc(), "word").limit(words)
    latin = F.decode(F.encode("word", "UTF-8"), "ISO-8859-1")
    return top.repartition(32, "word").select("word", fold(latin, rank_literal(ranks)).alias("ids"))


class Merges:
    """The same merges for many words at once: words of like length are rows of a matrix of ids, and each round merges
    the pair of least rank, the leftmost first, in all rows. An id is its piece's rank."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.letters = np.array([ranks.get(bytes([i]), -1) for i in range(256)], np.int64)
        pairs = {ranks[p[:i]] << 32 | ranks[p[i:]]: r for p, r in ranks.items() for i in range(1, len(p)) if p[:i] in ranks and p[i:] in ranks}
        # A table of open addresses, one eighth full at most, so that nearly all keys are found at their first place.
        bits = max(4, (8 * len(pairs)).bit_length())
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.keys, self.values = np.full(1 << bits, -1, np.int64), np.full(1 << bits, NONE, np.int64)
        left = np.fromiter(pairs, np.int64, len(pairs))
        value, at = np.fromiter(pairs.values(), np.int64, len(pairs)), self.place(left)
        while len(left):
            free = np.flatnonzero(self.keys[at] == -1)
            put = free[np.unique(at[free], return_index=True)[1]]
            self.keys[at[put]], self.values[at[put]] = left[put], value[put]
            rest = np.ones(len(left), bool)
            rest[put] = False
            left, value, at = left[rest], value[rest], (at[rest] + 1) & self.mask

    def place(self, keys: np.ndarray) -> np.ndarray:
        return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> self.shift).astype(np.int64)

    def rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of a and b joined; NONE if that is no piece."""
        keys = (a << 32 | b).ravel()
        at = self.place(keys)
        out, held = self.values[at], self.keys[at]
        todo = np.flatnonzero((held != keys) & (held != -1))
        out[held != keys] = NONE
        while len(todo):
            at[todo] = (at[todo] + 1) & self.mask
            held = self.keys[at[todo]]
            hit = held == keys[todo]
            out[todo[hit]] = self.values[at[todo[hit]]]
            todo = todo[~hit & (held != -1)]
        return out.reshape(a.shape)

    def rows(self, ids: np.ndarray) -> list[bytes]:
        """Rows of ids, filled up with -1, merged."""
        done, live = np.full(ids.shape, -1, np.int64), np.arange(len(ids))
        ranks = np.where((ids[:, :-1] >= 0) & (ids[:, 1:] >= 0), self.rank(ids[:, :-1], ids[:, 1:]), NONE)
        while len(live):
            width, row = ids.shape[1], np.arange(len(live))
            at = ranks.argmin(1) if width > 1 else np.zeros(len(live), np.int64)
            low = ranks[row, at] if width > 1 else np.full(len(live), NONE)
            on = low != NONE
            if not on.all():
                done[live[~on], :width] = ids[~on]
                live, ids, ranks, at, low = live[on], ids[on], ranks[on], at[on], low[on]
                row = np.arange(len(live))
                if not len(live):
                    break
            ids[row, at] = low
            keep = np.ones(ids.shape, bool)
            keep[row, at + 1] = False
            ids = ids[keep].reshape(len(live), width - 1)
            keep = np.ones(ranks.shape, bool)
            keep[row, np.minimum(at + 1, width - 2)] = False
            ranks = ranks[keep].reshape(len(live), width - 2)
            for side in (at - 1, at):  # pairs of the merged piece with its neighbours
                near = np.flatnonzero((side >= 0) & (side < width - 2))
                a, b = ids[near, side[near]], ids[near, side[near] + 1]
                ranks[near, side[near]] = np.where(b >= 0, self.rank(a, b), NONE)
        there = done >= 0
        ends = [0, *(4 * np.cumsum(there.sum(1))).tolist()]
        raw = done[there].astype("<u4").tobytes()
        return [raw[i:j] for i, j in zip(ends, ends[1:])]

    def many(self, words: list[bytes]) -> list[bytes]:
        """Ids of each word as little-endian unsigned 32-bit integers."""
        out: list[bytes] = [b""] * len(words)
        alike: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            if w in self.ranks or len(w) > 64:
                out[i] = array("I", merge(w, self.ranks)).tobytes()
            else:
                alike.setdefault(-(-len(w) // 4), []).append(i)
        for fours, at in alike.items():
            for k in range(0, len(at), ROWS):
                some = [words[i] for i in at[k : k + ROWS]]
                raw = np.frombuffer(b"".join([w.ljust(4 * fours, b"\0") for w in some]), np.uint8).reshape(-1, 4 * fours)
                beyond = np.arange(4 * fours) >= np.fromiter(map(len, some), np.int64, len(some))[:, None]
                for i, ids in zip(at[k : k + ROWS], self.rows(np.where(beyond, -1, self.letters[raw]))):
                    out[i] = ids
        return out


def merge(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The same merges for one word of any length, in time n log n: a heap of pairs over a linked list."""
    if word in ranks:
        return [ranks[word]]
    if len(word) <= 64:
        return merge_short(word, ranks)
    parts = [word[i : i + 1] for i in range(len(word))]
    right, left, alive = list(range(1, len(parts) + 1)), list(range(-1, len(parts) - 1)), [True] * len(parts)
    heap = [(r, i, parts[i], parts[i + 1]) for i in range(len(parts) - 1) if (r := ranks.get(parts[i] + parts[i + 1])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, a, b = heapq.heappop(heap)
        j = right[i]
        if not alive[i] or j >= len(parts) or parts[i] != a or parts[j] != b:
            continue
        parts[i], alive[j], right[i] = a + b, False, right[j]
        if right[i] < len(parts):
            left[right[i]] = i
            if (r := ranks.get(parts[i] + parts[right[i]])) is not None:
                heapq.heappush(heap, (r, i, parts[i], parts[right[i]]))
        if left[i] >= 0 and (r := ranks.get(parts[left[i]] + parts[i])) is not None:
            heapq.heappush(heap, (r, left[i], parts[left[i]], parts[i]))
    return [ranks[p] for p, live in zip(parts, alive) if live]


def merge_short(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    get, parts = ranks.get, [word[i : i + 1] for i in range(len(word))]
    pairs = [get(a + b, NONE) for a, b in zip(parts, parts[1:])]
    while pairs and (low := min(pairs)) != NONE:
        i = pairs.index(low)
        parts[i : i + 2] = [parts[i] + parts[i + 1]]
        del pairs[i]
        if i < len(pairs):
            pairs[i] = get(parts[i] + parts[i + 1], NONE)
        if i:
            pairs[i - 1] = get(parts[i - 1] + parts[i], NONE)
    return [ranks[p] for p in parts]


def decode(ids: list[int], pieces: list[bytes]) -> bytes:
    return b"".join(map(pieces.__getitem__, ids))


class Coder:
    """Encodes and decodes texts in a task: a table of frequent words, and merges for all others."""

    def __init__(self, ranks: dict[bytes, int], table: dict[str, bytes], pattern: str):
        merges = Merges(ranks)
        self.encoder = Encoder(pattern, lambda words: merges.many([w.encode("utf-8", "replace") for w in words]), "<u4", WORDS + len(table), RUNS)
        for w, ids in table.items():
            if w[0] == " ":
                self.encoder.after[w[1:]] = ids
            else:
                self.encoder.words[w] = ids
        self.pieces = [b""] * (max(ranks.values(), default=-1) + 1)
        for b, r in ranks.items():
            self.pieces[r] = b

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids as little-endian unsigned 32-bit integers."""
        return self.encoder.encode(texts)

    def decode(self, ids: bytes) -> bytes:
        return decode(np.frombuffer(ids, "<u4").tolist(), self.pieces)


def coder_of(shared, pattern: str) -> Coder:
    """The coder of this worker process for a broadcast; only the last one is kept."""
    values, held = shared.value, memory_of("bpe")
    if held.get("of") is not values:
        held.clear()
        held.update(of=values, coder=Coder(*values, pattern))
    return held["coder"]


def code(docs: DataFrame, rank_file: str, pattern: str, text: str = "text", keep: tuple[str, ...] = ("doc_id",), payload: bool = False) -> DataFrame:
    """Encode whole texts and decode the ids again: (*keep, n_tokens, ids_sha256, decoded_sha256), with payload also
    `ids` and `decoded` as bytes.

    Spark counts the distinct words of all texts and folds the ranked merges over the most frequent ones, with the rank
    map as a literal; the resulting table (65,536 words of 48 bytes at most) goes to all tasks, which look words up in
    it and run the same merges for the others. Null texts are empty. Columns to keep may have any names."""
    ranks = load_ranks(rank_file)
    spark = docs.sparkSession
    table = {r.word: np.array(r.ids, "<u4").tobytes() for r in frequent_words(docs, ranks, pattern, text).collect()}  # TABLE_WORDS rows at most
    shared = spark.sparkContext.broadcast((ranks, table))
    del table, ranks
    release()
    rows = docs.select(*[F.col(c).alias(f"keep_{i}") for i, c in enumerate(keep)], F.coalesce(F.col(text).cast("string"), F.lit("")).alias("x"))
    kept = [f for f in rows.schema.fields if f.name != "x"]

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        coder = coder_of(shared, pattern)
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                b = batch.slice(at, 500)
                n, a, d, ids, back = [], [], [], [], []
                for raw in coder.encode(b.column(b.num_columns - 1).to_pylist()):
                    text_bytes = coder.decode(raw)
                    n.append(len(raw) // 4)
                    a.append(hashlib.sha256(raw).hexdigest())
                    d.append(hashlib.sha256(text_bytes).hexdigest())
                    if payload:
                        ids.append(raw)
                        back.append(text_bytes)
                more = [pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(d, pa.string())] + ([pa.array(ids, pa.binary()), pa.array(back, pa.binary())] if payload else [])
                names = [*b.schema.names[:-1], "n_tokens", "ids_sha256", "decoded_sha256", *(("ids", "decoded") if payload else ())]
                yield pa.RecordBatch.from_arrays([*b.columns[:-1], *more], names=names)

    from pyspark.sql.types import BinaryType, LongType, StringType, StructField, StructType

    out = StructType([*kept, StructField("n_tokens", LongType()), StructField("ids_sha256", StringType()), StructField("decoded_sha256", StringType()), *([StructField("ids", BinaryType()), StructField("decoded", BinaryType())] if payload else [])])
    got = rows.mapInArrow(run, out)
    return got.toDF(*keep, *out.names[len(keep) :])
