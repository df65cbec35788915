"""Sharding by a consistent-hash ring with virtual nodes and bounded loads."""

from __future__ import annotations

import math
import zlib

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SEGMENT_BITS = 12
#: Rows that one rank is counted over; cells are split until they hold about so many.
CELL_ROWS = 50_000


def ring(shards: int, vnodes: int) -> list[list[int]]:
    """For each of the 2**SEGMENT_BITS segments, the distinct shards met clockwise from it."""
    n = 1 << SEGMENT_BITS
    points = sorted((zlib.crc32(f"shard {s} node {v}".encode()), s) for s in range(shards) for v in range(vnodes))
    at: list[list[int]] = [[] for _ in range(n)]
    for p, s in points:
        at[p >> (32 - SEGMENT_BITS)].append(s)
    owners = [s for _, s in points]
    out, first = [], 0
    for seg in range(n):
        seen: dict[int, None] = {}
        for k in range(len(owners)):
            seen.setdefault(owners[(first + k) % len(owners)])
            if len(seen) == shards:
                break
        out.append(list(seen))
        first += len(at[seg])
    return out


def flow(counts: list[int], walk: list[list[int]], room: list[int]) -> list[tuple[int, int, int, int, int]]:
    """Pour the keys of every segment into shards: (segment, first rank, end rank, shard, first slot).

    In round r each segment offers what is left to the r-th shard clockwise, which takes what it has room for. A key
    thus lands in the first shard on its way that wasn't full when it came, as if keys were put in one by one."""
    left, done, used, out = list(counts), [0] * len(counts), [0] * len(room), []
    for r in range(len(room)):
        for seg, way in enumerate(walk):
            if left[seg] and (take := min(left[seg], room[way[r]] - used[way[r]])) > 0:
                out.append((seg, done[seg], done[seg] + take, way[r], used[way[r]]))
                used[way[r]] += take
                done[seg] += take
                left[seg] -= take
    if any(left):
        raise ValueError("the shards have less room than there are rows")
    return out


def assign_shards(docs: DataFrame, shards: int = 8, key: str = "doc_id", text: str = "text", vnodes: int = 64, capacity_factor: float = 1.0) -> DataFrame:
    """Shard of every row: (key, size, text_crc32, segment, shard, slot).

    A key's hash puts it on the ring; the next virtual node clockwise owns it. A shard takes at most
    ceil(capacity_factor * rows / shards) rows; at factor 1 the bounds are the floor, and one more for the first
    shards, so that counts differ by one at most. Keys that find their shard full go on clockwise, so only they move.
    Only the counts of the 4096 ring segments reach the driver; ranks are counted in cells of a segment, split by the
    hash of the whole row so that a hot key doesn't meet in one cell. slot is gapless from 0 in each shard.
    Null keys have one place on the ring; null texts have size 1 and the CRC of an empty text. Repeated rows each get a
    slot. No rows in, no rows out. Other columns aren't read."""
    spark = docs.sparkSession
    rows = docs.select(F.col(key).alias("k"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("x"))
    n = rows.count()
    splits = max(1, math.ceil(n / CELL_ROWS / (1 << SEGMENT_BITS)))
    rows = rows.select("k", (F.octet_length("x") + 1).cast("long").alias("size"), F.crc32(F.encode("x", "utf-8")).alias("text_crc32"))
    rows = rows.withColumn("segment", F.shiftrightunsigned(F.xxhash64("k"), 64 - SEGMENT_BITS).cast("int"))
    rows = rows.withColumn("mixed", F.xxhash64("k", "size", "text_crc32")).withColumn("cell", F.pmod("mixed", F.lit(splits)).cast("int"))
    cells = rows.groupBy("segment", "cell").count()
    ahead = Window.partitionBy("segment").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    cells = cells.select("segment", "cell", F.coalesce(F.sum("count").over(ahead), F.lit(0)).alias("ahead"), "count")
    counts = [0] * (1 << SEGMENT_BITS)
    for segment, c in cells.groupBy("segment").agg(F.sum("count")).collect():  # 4096 rows at most
        counts[segment] = c
    if capacity_factor == 1.0:
        room = [n // shards + (s < n % shards) for s in range(shards)]
    else:
        room = [math.ceil(capacity_factor * n / shards)] * shards
    pieces = spark.createDataFrame(flow(counts, ring(shards, vnodes), room), "segment int, low long, high long, shard int, base long")
    within = Window.partitionBy("segment", "cell").orderBy("mixed", "k", "size", "text_crc32")
    placed = rows.withColumn("rank", F.row_number().over(within) - 1).join(cells.select("segment", "cell", "ahead"), ["segment", "cell"])
    placed = placed.withColumn("rank", F.col("rank") + F.col("ahead")).join(F.broadcast(pieces), "segment").where("rank >= low and rank < high")  # at most 4096 + shards pieces
    return placed.select(F.col("k").alias(key), "size", "text_crc32", "segment", "shard", (F.col("base") + F.col("rank") - F.col("low")).cast("long").alias("slot"))
