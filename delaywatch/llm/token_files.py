"""Token ids in binary shards with a minimal perfect hash index from keys to offsets.

A shard `name.ids` is the raw ids, document after document: little-endian unsigned numbers of 16 bits where the
tokenizer and the end id need no more, else of 32 bits; the manifest says which. Its index `name.mph` is:
magic, version, keys, levels; for each level its bits; the rank of each 512-bit block; then for each slot the
fingerprint (32 bits), the ordinal of the first document of the key (32 bits); the first id of each document (64 bits, one more
than documents); the keys in file order with a byte that tells nulls. A null key is indexed as one key."""

from __future__ import annotations

import io
import json
import math
import struct
import uuid
import zlib
from array import array

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, memory_of, new_path
from .cutting import Encoder

MAGIC = b"DWIDX1\0\0"
#: Bits per key left at a level; levels end when no key is left.
GAMMA = 2
NULL_KEY = 0x9E3779B97F4A7C15


def spread(keys: np.ndarray, salt: int) -> np.ndarray:
    """64-bit hashes of 64-bit keys."""
    x = keys.astype(np.uint64) + np.uint64((salt * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) & (2**64 - 1))
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class PerfectHash:
    """Levels of bits; a key's slot is the rank of its bit at the first level where its bit is set, over all levels."""

    def __init__(self, levels: list[np.ndarray], fingerprints: np.ndarray, values: np.ndarray):
        self.levels, self.fingerprints, self.values = levels, fingerprints, values
        ones = np.concatenate([np.unpackbits(b, bitorder="little") for b in levels]) if levels else np.zeros(0, np.uint8)
        self.starts = np.r_[0, np.cumsum([len(b) * 8 for b in levels])].astype(np.int64)
        pad = np.pad(ones, (0, -len(ones) % 512))
        self.ones = pad
        self.ranks = np.r_[0, np.cumsum(pad.reshape(-1, 512).sum(1, dtype=np.int64))]

    @classmethod
    def build(cls, keys: np.ndarray, values: np.ndarray) -> PerfectHash:
        """keys: distinct 64-bit numbers."""
        left, levels = keys.astype(np.uint64), []
        while len(left):
            m = max(64, -(-GAMMA * len(left) // 64) * 64)
            at = spread(left, len(levels) + 1) % np.uint64(m)
            hits = np.bincount(at.astype(np.int64), minlength=m)
            bits = (hits == 1).astype(np.uint8)
            levels.append(np.packbits(bits, bitorder="little"))
            left = left[hits[at.astype(np.int64)] != 1]
            if len(levels) > 200:
                raise ValueError("keys are not distinct")
        out = cls(levels, np.zeros(len(keys), np.uint32), np.zeros(len(keys), np.uint32))
        slot = out.slots(keys)
        out.fingerprints[slot] = spread(keys, 0) >> np.uint64(32)
        out.values[slot] = values
        return out

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """-1 where no level has the key's bit."""
        keys = keys.astype(np.uint64)
        found = np.full(len(keys), -1, np.int64)
        todo = np.arange(len(keys))
        for k, bits in enumerate(self.levels):
            at = (spread(keys[todo], k + 1) % np.uint64(len(bits) * 8)).astype(np.int64) + self.starts[k]
            hit = self.ones[at] == 1
            found[todo[hit]] = at[hit]
            todo = todo[~hit]
            if not len(todo):
                break
        known = np.flatnonzero(found >= 0)
        if len(known):
            block, inner = found[known] // 512, found[known] % 512
            before = (self.ones.reshape(-1, 512)[block] * (np.arange(512) < inner[:, None])).sum(1, dtype=np.int64) if len(known) < 4096 else np.r_[0, np.cumsum(self.ones, dtype=np.int64)][found[known]] - self.ranks[block]
            found[known] = self.ranks[block] + before
        return found

    def get(self, keys: np.ndarray) -> np.ndarray:
        """Value of each key; -1 where the stored fingerprint says that the key isn't there."""
        slot = self.slots(keys)
        ok = slot >= 0
        ok[ok] = self.fingerprints[slot[ok]] == (spread(keys[ok], 0) >> np.uint64(32)).astype(np.uint32)
        out = np.full(len(keys), -1, np.int64)
        out[ok] = self.values[slot[ok]]
        return out


def numbers(keys: np.ndarray, missing: np.ndarray) -> np.ndarray:
    return np.where(missing, np.uint64(NULL_KEY), keys.astype(np.int64).view(np.uint64))


def dump(keys: np.ndarray, missing: np.ndarray, starts: np.ndarray) -> bytes:
    ids = numbers(keys, missing)
    distinct, first = np.unique(ids, return_index=True)
    h = PerfectHash.build(distinct, first.astype(np.uint32))
    out = io.BytesIO()
    out.write(MAGIC + struct.pack("<QQQ", len(keys), len(distinct), len(h.levels)))
    for b in h.levels:
        out.write(struct.pack("<Q", len(b)) + b.tobytes())
    for a in (h.fingerprints.astype("<u4"), h.values.astype("<u4"), starts.astype("<u8"), keys.astype("<i8"), missing.astype("u1")):
        out.write(a.tobytes())
    return out.getvalue()


class Index:
    def __init__(self, raw: bytes):
        if raw[:8] != MAGIC:
            raise ValueError("not an index file")
        docs, distinct, levels = struct.unpack_from("<QQQ", raw, 8)
        at, bits = 32, []
        for _ in range(levels):
            (n,) = struct.unpack_from("<Q", raw, at)
            bits.append(np.frombuffer(raw, np.uint8, n, at + 8))
            at += 8 + n

        def take(kind: str, n: int) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(raw, kind, n, at)
            at += out.nbytes
            return out

        fingerprints, values = take("<u4", distinct), take("<u4", distinct)
        self.starts, self.keys, self.missing = take("<u8", docs + 1).astype(np.int64), take("<i8", docs), take("u1", docs).astype(bool)
        self.hash = PerfectHash(bits, fingerprints, values)

    def find(self, keys: np.ndarray, missing: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(first id, ids) of the first document with each key; -1 where there is none."""
        k = self.hash.get(numbers(keys, np.zeros(len(keys), bool) if missing is None else missing))
        ok = k >= 0
        return np.where(ok, self.starts[k], -1), np.where(ok, self.starts[k + 1 if len(k) else k] - self.starts[k], -1)


def storage(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else "file://" + uri)


#: Characters that are encoded at a time (more if one text is longer).
BATCH_CHARS = 1_000_000
#: Words, and words as they stand between spaces, that a worker process remembers.
MEMO_WORDS, MEMO_RUNS = 600_000, 400_000


_SHOWN = [*range(33, 127), *range(161, 173), *range(174, 256)]
#: Byte-level BPE writes bytes as letters: those that show as the characters of their numbers, the others from U+0100 on.
LETTERS = {b: 256 + i for i, b in enumerate(sorted(set(range(256)).difference(_SHOWN)))}


class Words:
    """Encodes texts by the tokenizers library, each distinct word once; for tokenizers that encode the matches of
    `pattern` apart from each other, as byte-level BPE does. Texts that hold an added token, which the library finds before
    it cuts words, go through it whole, as do all texts without a pattern or with a normalizer."""

    def __init__(self, path: str, pattern: str | None, end_id: int | None):
        import os

        from tokenizers import Tokenizer
        from tokenizers.models import BPE
        from tokenizers.pre_tokenizers import ByteLevel

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.library = Tokenizer.from_file(path)
        self.kind = "<u2" if max(self.library.get_vocab_size(), end_id or 0) < 1 << 16 else "<u4"
        self.code = "H" if self.kind == "<u2" else "I"
        before = self.library.pre_tokenizer
        plain = isinstance(before, ByteLevel) and not before.add_prefix_space and isinstance(self.library.model, BPE)
        self.encoder = Encoder(pattern, self.many if plain else self.batch, self.kind, MEMO_WORDS, MEMO_RUNS) if pattern and self.library.normalizer is None else None
        self.added = [t.content for t in self.library.get_added_tokens_decoder().values() if t.content]
        self.end = b"" if end_id is None else np.array([end_id], self.kind).tobytes()

    def batch(self, texts: list[str]) -> list[bytes]:
        return [array(self.code, e.ids).tobytes() for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def many(self, words: list[str]) -> list[bytes]:
        """Words go to the library's model straight away: they are cut already, and only ids are wanted."""
        tokenize, code, letters = self.library.model.tokenize, self.code, LETTERS
        return [array(code, [t.id for t in tokenize("\u0120" + w[1:] if w[0] == " " and w.isascii() and w[1:].isalpha() else w.encode().decode("latin-1").translate(letters))]).tobytes() for w in words]

    def ids(self, texts: list[str]) -> list[bytes]:
        """Distinct words are encoded once in a batch and remembered while there is room."""
        if not self.encoder:
            return self.batch(texts)
        whole = [i for i, x in enumerate(texts) if any(t in x for t in self.added)]
        if not whole:
            return self.encoder.encode(texts)
        out, rest = [b""] * len(texts), sorted(set(range(len(texts))).difference(whole))
        for at, encode in ((whole, self.batch), (rest, self.encoder.encode)):
            for i, found in zip(at, encode([texts[i] for i in at])):
                out[i] = found
        return out


def words_of(*key) -> Words:
    """The encoder of this worker process; only the last one is kept."""
    held = memory_of("token files")
    if key not in held:
        held.clear()
        held[key] = Words(*key)
    return held[key]


def write(docs: DataFrame, tokenizer: str, end_id: int | None = 2, pattern: str | None = None, folder: str | None = None, key: str = "doc_id", text: str = "text", shard_rows: int = 20_000) -> str:
    """Write all documents as shards in ascending key order (null first); returns the folder.

    One shuffle deals the rows into ranges of (key, hash of the text); each task encodes its range and writes one shard
    and its index under names of its own attempt. The manifest lists the shards of successful attempts and the first id
    of each, so that files of lost executors are never read. The folder is in a file system that pyarrow reaches
    from executors; by default it's a new one in the shared folder. `tokenizer` is a file of the tokenizers library on all
    executors. Null texts are empty; end_id (None: nothing) ends each document; repeated rows and keys stay, in order of
    hash. Texts are encoded whole, word by word where `pattern`
    says what the tokenizer takes for a word; added tokens in a text are matched as the library does by default. No rows give a manifest without shards."""
    spark: SparkSession = docs.sparkSession
    folder = folder or new_path(spark, "tokens")
    rows = docs.select(F.col(key).cast("long").alias("k"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("x"))
    shards = max(1, math.ceil(rows.count() / shard_rows), int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = rows.withColumn("h", F.xxhash64("x")).repartitionByRange(shards, F.col("k").asc_nulls_first(), "h").sortWithinPartitions(F.col("k").asc_nulls_first(), "h")

    def run(batches):
        import pandas as pd

        fs, at = storage(folder)
        fs.create_dir(at, recursive=True)
        name, t = uuid.uuid4().hex, words_of(tokenizer, pattern, end_id)
        width = int(t.kind[2])
        keys, missing, lens, first, out = [], [], [], None, None
        for b in batches:
            null = b["k"].isna().to_numpy()
            plain = b["k"].fillna(0).to_numpy().astype(np.int64)
            texts, i = b["x"].tolist(), 0
            while i < len(texts):
                j, chars = i, 0
                while j < len(texts) and (j == i or chars + len(texts[j]) <= BATCH_CHARS):
                    chars += len(texts[j])
                    j += 1
                found = [ids + t.end for ids in t.ids(texts[i:j])]
                out = out or fs.open_output_stream(f"{at}/{name}.ids")
                out.write(b"".join(found))
                lens += [len(f) // width for f in found]
                i = j
            keys.append(plain)
            missing.append(null)
            if first is None and len(plain):
                first = (None if null[0] else int(plain[0]), int(b["h"].iloc[0]))
        if out is None:
            return
        out.close()
        starts = np.r_[0, np.cumsum(np.array(lens, np.int64))]
        with fs.open_output_stream(f"{at}/{name}.mph") as f:
            f.write(dump(np.concatenate(keys), np.concatenate(missing), starts))
        yield pd.DataFrame({"name": [name], "low": pd.array([first[0]], "Int64"), "h": [first[1]], "docs": [len(lens)], "ids": [int(starts[-1])], "bits": [8 * width]})

    found = materialize(rows.mapInPandas(run, "name string, low long, h long, docs long, ids long, bits int"), "manifest").collect()  # a row for each shard
    found.sort(key=lambda r: (r.low is not None, r.low or 0, r.h))
    lines, start = [], 0
    for r in found:
        lines.append(json.dumps({"name": r.name, "low": r.low, "docs": r.docs, "ids": r.ids, "bits": r.bits, "start": start}))
        start += r.ids
    fs, at = storage(folder)
    fs.create_dir(at, recursive=True)
    with fs.open_output_stream(f"{at}/manifest.tmp") as f:
        f.write("".join(x + "\n" for x in lines).encode())
    fs.move(f"{at}/manifest.tmp", f"{at}/manifest.jsonl")
    return folder


def manifest(folder: str) -> list[dict]:
    fs, at = storage(folder)
    with fs.open_input_stream(f"{at}/manifest.jsonl") as f:
        return [json.loads(x) for x in f.read().decode().splitlines()]


def read(spark: SparkSession, folder: str, payload: bool = False) -> DataFrame:
    """Read all shards back: (key, start, n_tokens, ids_crc32), with payload also the ids' bytes.

    A task for each shard finds every key of it through the index and reads the ids there; documents that share their
    key come one after the other from that place. start counts the ids of all documents before."""
    shards = manifest(folder)
    kind = "key long, start long, n_tokens long, ids_crc32 long" + ", ids binary" * payload
    if not shards:
        return spark.createDataFrame([], kind)
    rows = spark.createDataFrame([(s["name"], s["start"], s["bits"]) for s in shards], "name string, start long, bits int").repartition(len(shards), "name")

    def run(batches):
        import pandas as pd

        fs, at = storage(folder)
        for b in batches:
            for name, base, bits in zip(b["name"], b["start"], b["bits"]):
                width = bits // 8
                with fs.open_input_stream(f"{at}/{name}.mph") as f:
                    index = Index(f.read())
                n = len(index.keys)
                first = index.hash.get(numbers(index.keys, index.missing))
                if (first < 0).any():
                    raise ValueError(f"keys of {name} are missing from its index")
                own = numbers(index.keys, index.missing)
                ordinal = first + (np.arange(n) - np.maximum.accumulate(np.where(np.r_[True, own[1:] != own[:-1]], np.arange(n), 0)))
                begin, end = index.starts[ordinal], index.starts[ordinal + 1]
                with fs.open_input_file(f"{at}/{name}.ids") as f:
                    for i in range(0, n, 500):
                        lo, hi = int(begin[i : i + 500].min()), int(end[i : i + 500].max())
                        raw = np.frombuffer(f.read_at(width * (hi - lo), width * lo), f"<u{width}").astype("<u4")
                        parts = [raw[int(x) - lo : int(y) - lo].tobytes() for x, y in zip(begin[i : i + 500], end[i : i + 500])]
                        keys = pd.arrays.IntegerArray(index.keys[i : i + 500].astype(np.int64), index.missing[i : i + 500].copy())
                        out = pd.DataFrame({"key": keys, "start": begin[i : i + 500] + base, "n_tokens": (end - begin)[i : i + 500], "ids_crc32": [zlib.crc32(p) for p in parts]})
                        yield out.assign(ids=parts) if payload else out

    return rows.mapInPandas(run, kind)


def lookup(folder: str, key: int | None) -> np.ndarray | None:
    """Ids of one document (the first with this key) by one index and one read; None if it isn't there."""
    shards = manifest(folder)
    order = lambda k: (k is not None, k or 0)
    near = [i for i, s in enumerate(shards) if order(s["low"]) <= order(key)]
    if not near:
        return None
    # A key that several shards hold begins in the first of them.
    at = next((i for i, s in enumerate(shards) if order(s["low"]) == order(key)), near[-1])
    for i in (at - 1, at) if at else (at,):
        fs, place = storage(folder)
        with fs.open_input_stream(f"{place}/{shards[i]['name']}.mph") as f:
            index = Index(f.read())
        start, n = index.find(np.array([key or 0], np.int64), np.array([key is None]))
        if n[0] >= 0:
            with fs.open_input_file(f"{place}/{shards[i]['name']}.ids") as f:
                width = shards[i]["bits"] // 8
                return np.frombuffer(f.read_at(width * int(n[0]), width * int(start[0])), f"<u{width}").astype("<u4")
    return None
