"""Delays within steps: one shuffle of the edges by step, then pairing in array operations over many steps at once."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, IntegerType, LongType, StructField, StructType

#: Candidates that are tried at a time; a piece ends after the edges of a sensor in a step.
PIECE = 200_000
#: Delays that a task gathers before it packs them by class.
GATHERED = 2_000_000


def spread(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each of sum(counts) places: the number that it belongs to, and its place within that one."""
    of = np.repeat(np.arange(len(counts)), counts)
    return of, np.arange(len(of)) - np.repeat(np.cumsum(counts) - counts, counts)


def nth_of(*keys: np.ndarray) -> np.ndarray:
    """Number from 1 within equal values of the first key, in the order of the others."""
    order = np.lexsort(keys[::-1])
    k = keys[0][order]
    first = np.flatnonzero(np.r_[True, k[1:] != k[:-1]]) if len(k) else np.zeros(0, int)
    nth = np.empty(len(k), np.int64)
    nth[order] = np.arange(len(k)) - np.repeat(first, np.diff(np.r_[first, len(k)])) + 1
    return nth


def pair_rows(step: np.ndarray, sensor: np.ndarray, t: np.ndarray, pairing: str, max_delay_us: int | None, classes: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows of A, rows of B, class numbers), of rows sorted by step, time and seq; steps are numbered from 0."""
    n = len(t)
    if not n:
        return
    start = np.flatnonzero(np.r_[True, step[1:] != step[:-1]])
    fresh = np.r_[True, (step[1:] != step[:-1]) | (t[1:] != t[:-1])]
    moment = np.cumsum(fresh) - 1  # of step and time
    first_at = np.flatnonzero(fresh)
    n_sensors = int(sensor.max()) + 1
    own, line = np.unique(step.astype(np.int64) * n_sensors + sensor, return_inverse=True)  # line: edges of a sensor in a step
    lines = np.bincount(own // n_sensors, minlength=len(start))
    first_line = np.cumsum(lines) - lines
    order = np.argsort(line, kind="stable")
    by_line, span = line[order], len(first_at)
    sought = by_line * span + moment[order]
    tries = lines[step[order]] if pairing != "all_b" else first_at[moment[order]] - start[step[order]]
    ends = np.flatnonzero(np.r_[by_line[1:] != by_line[:-1], True]) + 1
    tried, at, k = np.cumsum(tries)[ends - 1], 0, 0
    while at < n:
        last = max(k, np.searchsorted(tried, (tried[k - 1] if k else 0) + PIECE, side="right") - 1)
        to, k = ends[last], last + 1
        of, nth = spread(tries[at:to])
        of += at
        y = order[of]
        if pairing == "all_b":
            x = start[step[y]] + nth
            hit = line[x] != line[y]
        else:
            # The last edge of the line strictly before the moment of B.
            other = first_line[step[y]] + nth
            p = np.searchsorted(sought, other * span + moment[y]) - 1
            hit = (other != line[y]) & (p >= 0) & (by_line[p] == other)
            x = order[p]
        x, y = x[hit], y[hit]
        pair = line[y] * len(own) + line[x]
        if pairing == "first_b":
            o = np.lexsort((y, moment[x], pair))
            keep = o[np.r_[True, (pair[o][1:] != pair[o][:-1]) | (moment[x][o][1:] != moment[x][o][:-1])]] if len(o) else o
            x, y, pair = x[keep], y[keep], pair[keep]
        if max_delay_us is not None:
            near = t[y] - t[x] <= max_delay_us
            x, y, pair = x[near], y[near], pair[near]
        if len(x):
            yield x, y, nth_of(pair, moment[y], moment[x], y) if classes else np.ones(len(x), np.int64)
        at = to


def _pair(table: pa.Table, pairing: str, max_delay_us: int | None, classes: bool, together: bool) -> Iterator[pa.RecordBatch]:
    table = table.combine_chunks()
    grp, step, sensor, seq = (table.column(c).combine_chunks() for c in ("grp", "step", "sensor", "edge_seq"))
    g, s, sn = grp.dictionary_encode(), step.dictionary_encode(), sensor.dictionary_encode()
    gi, si = (np.asarray(x.indices) for x in (g, s))
    number = np.cumsum(np.r_[False, (gi[1:] != gi[:-1]) | (si[1:] != si[:-1])])
    order = np.lexsort((seq.to_numpy(), table.column("t_us").to_numpy(), number)) if together else None
    if order is not None and (order[1:] < order[:-1]).any():
        table = table.take(pa.array(order))
        grp, step, sensor, seq = (table.column(c).combine_chunks() for c in ("grp", "step", "sensor", "edge_seq"))
        sn, number = sensor.dictionary_encode(), number[order]
    t, of = table.column("t_us").to_numpy(), np.asarray(sn.indices)
    for x, y, nth in pair_rows(number, of, t, pairing, max_delay_us, classes):
        cols = [grp.take(pa.array(y)), sn.dictionary.take(pa.array(of[x])), sn.dictionary.take(pa.array(of[y])), step.take(pa.array(y)), pa.array(t[x]), pa.array(t[y]), seq.take(pa.array(y)), pa.array(nth.astype(np.int32))]
        yield pa.RecordBatch.from_arrays(cols, ["grp", "a", "b", "step", "ta_us", "tb_us", "seq", "class_id"])


def _run(*how) -> Callable[[Iterator], Iterator]:
    """Whole steps of the sorted batches; a step that goes on stays in memory until its end."""

    def key(b: pa.RecordBatch, i: int) -> tuple:
        return b.column("grp")[i], b.column("step")[i]

    def run(batches: Iterator) -> Iterator:
        kept: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            last = key(b, b.num_rows - 1)
            if kept and key(kept[0], 0) == last:
                kept.append(b)
                continue
            low, high = 0, b.num_rows - 1  # first row of the last step, by bisection of sorted rows
            while low < high:
                mid = (low + high) // 2
                low, high = (low, mid) if key(b, mid) == last else (mid + 1, high)
            if kept or low:
                yield from _pair(pa.Table.from_batches([*kept, b.slice(0, low)]), *how)
            kept = [b.slice(low)]
        if kept:
            yield from _pair(pa.Table.from_batches(kept), *how)

    return run


def pair_steps(e: DataFrame, pairing: str = "last_a", max_delay_us: int | None = None, classes: bool = True, together: bool = False) -> DataFrame:
    """Delays (grp, a, b, step, ta_us, tb_us, seq, class_id) between the edges of different sensors in a step.

    Edges without group, sensor, step or time pair with none. They are dealt and sorted once, before they become pairs,
    so neither a shuffle nor a sort ever holds more rows than there are edges. A task holds the edges of one step, and
    the candidates of one of its sensors as B. together: the edges of each step, in any order, already lie next to each
    other in one task, as where they come from rows dealt by step; then they aren't shuffled, nor sorted but within
    steps. Their edge_seq is then a number without nulls."""
    e = e.select("grp", "step", "sensor", F.col("t_us").cast("long"), "edge_seq").where("grp is not null and step is not null and sensor is not null and t_us is not null")
    f = {x.name: x.dataType for x in e.schema}
    kinds = {"grp": f["grp"], "a": f["sensor"], "b": f["sensor"], "step": f["step"], "ta_us": f["t_us"], "tb_us": f["t_us"], "seq": f["edge_seq"], "class_id": IntegerType()}
    dealt = e if together else e.repartition("grp", "step").sortWithinPartitions("grp", "step", "t_us", "edge_seq")
    return dealt.mapInArrow(_run(pairing, max_delay_us, classes, together), StructType([StructField(k, v) for k, v in kinds.items()]))


def squeeze(v: np.ndarray) -> bytes:
    """Whole numbers, compressed: the different ones and their places among them if 65,536 at most differ."""
    values, code = np.unique(v, return_inverse=True)
    few = len(values) <= 1 << 16
    code = code.astype("u1" if len(values) <= 256 else "<u2") if few else v.astype("<i8")
    # Byte by byte: all first bytes, then all second ones.
    planes = code.reshape(-1, 1).view("u1").T.tobytes()
    raw = np.array([len(v), len(values) if few else 0], "<i8").tobytes() + (values.astype("<i8").tobytes() if few else b"") + planes
    return len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def unsqueeze(data: bytes) -> np.ndarray:
    raw = pa.decompress(data[8:], int.from_bytes(data[:8], "little"), codec="zstd", asbytes=True)
    n, k = np.frombuffer(raw, "<i8", 2)
    values, planes = np.frombuffer(raw, "<i8", k, 16), np.frombuffer(raw, "u1", offset=16 + 8 * k)
    kind = np.dtype("u1" if 0 < k <= 256 else "<u2" if k else "<i8")
    code = np.ascontiguousarray(planes.reshape(kind.itemsize, n).T).reshape(-1).view(kind)
    return values[code] if k else code


def pack(tb: np.ndarray, ta: np.ndarray, seq: np.ndarray) -> list[bytes]:
    """Times and numbers of a class's delays, sorted."""
    return [squeeze(np.diff(tb, prepend=0)), squeeze(tb - ta), squeeze(np.diff(seq, prepend=0))]


def unpack(b: bytes, delay: bytes, seq: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    tb = np.cumsum(unsqueeze(b))
    return tb, tb - unsqueeze(delay), np.cumsum(unsqueeze(seq))


def _packed(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    def flush(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(held).combine_chunks()
        keys = [t.column(c).combine_chunks().dictionary_encode() for c in ("grp", "a", "b")]
        nth, tb, ta, seq = (t.column(c).to_numpy().astype(np.int64) for c in ("class_id", "tb_us", "ta_us", "seq"))
        of = np.zeros(len(nth), np.int64)
        for k in keys:
            of = of * len(k.dictionary) + np.asarray(k.indices)
        of = of * (int(nth.max()) + 1) + nth
        order = np.argsort(of.astype(np.uint16) if of.max() < 1 << 16 else of, kind="stable")
        first = np.flatnonzero(np.r_[True, np.diff(of[order]) != 0])
        low, data = [], []
        for i, j in zip(first, np.r_[first[1:], len(of)]):
            o = order[i:j]
            if (np.diff(tb[o]) <= 0).any():
                o = o[np.lexsort((seq[o], ta[o], tb[o]))]
            low.append(tb[o[0]])
            data.append(pack(tb[o], ta[o], seq[o]))
        at = pa.array(order[first])
        cols = [t.column(c).combine_chunks().take(at) for c in ("grp", "a", "b", "class_id")]
        return pa.RecordBatch.from_arrays([*cols, pa.array(low, pa.int64()), *(pa.array(x, pa.binary()) for x in zip(*data))], ["grp", "a", "b", "class_id", "low", "tb", "delay", "seq"])

    def packed(batches: Iterator) -> Iterator:
        held, n = [], 0
        for b in run(batches):
            held.append(b)
            n += b.num_rows
            if n >= GATHERED:
                yield flush(held)
                held, n = [], 0
        if n:
            yield flush(held)

    return packed


def packed_steps(e: DataFrame, pairing: str = "last_a", max_delay_us: int | None = None, classes: bool = True) -> DataFrame:
    """The delays of pair_steps(together=True), packed where they are made: (grp, a, b, class_id, low, tb, delay, seq), a row
    for each class of some two million delays of a task, `low` its least tb_us. unpack() has them in order of time, then seq."""
    e = e.select("grp", "step", "sensor", F.col("t_us").cast("long"), F.col("edge_seq").cast("long")).where("grp is not null and step is not null and sensor is not null and t_us is not null")
    f = {x.name: x.dataType for x in e.schema}
    kinds = {"grp": f["grp"], "a": f["sensor"], "b": f["sensor"], "class_id": IntegerType(), "low": LongType(), "tb": BinaryType(), "delay": BinaryType(), "seq": BinaryType()}
    return e.mapInArrow(_packed(_run(pairing, max_delay_us, classes, True)), StructType([StructField(k, v) for k, v in kinds.items()]))
