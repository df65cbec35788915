"""Chat formatting: minimum-cost repair of roles, then rendering."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize

#: States: nothing said yet, then the role that spoke last.
STATES = ("", "system", "user", "assistant")
#: Which role may speak after which.
LEGAL = {"": ("system", "user"), "system": ("user",), "user": ("assistant",), "assistant": ("user",)}
COST = {"keep": 0, "relabel": 2, "merge": 1, "insert": 3}
NEVER = 10**9
#: Turns of one conversation that a task repairs at a time.
CHUNK = 1024
#: Characters of a text that ranges are dealt by.
PREFIX = 256


def moves(state: str, role: str | None) -> list[tuple[int, str, str, str, str]]:
    """(cost, action, state after, role shown, role inserted before or '') for a turn that says it is `role`."""
    out = []
    for shown in STATES[1:]:
        change, action = (0, "keep") if shown == role else (COST["relabel"], "relabel")
        if shown in LEGAL[state]:
            out.append((change, action, shown, shown, ""))
        out += [(COST["insert"] + change, "insert", shown, shown, mid) for mid in LEGAL[state] if shown in LEGAL[mid]]
        if shown == state:
            out.append((COST["merge"] + change, "merge", shown, shown, ""))
    return sorted(out)


MOVES = {(s, r): moves(s, r) for s in STATES for r in (*STATES[1:], None)}


def known(role: str | None) -> str | None:
    return r if (r := (role or "").strip().lower()) in STATES[1:] else None


def step(costs: list[int], role: str | None) -> list[int]:
    """Least cost of each state after one more turn."""
    out = [NEVER] * len(STATES)
    for i, s in enumerate(STATES):
        if costs[i] < NEVER:
            for c, _, after, _, _ in MOVES[s, role]:
                k = STATES.index(after)
                out[k] = min(out[k], costs[i] + c)
    return out


def transfer(roles: list[str | None]) -> list[list[int]]:
    """Least costs from each state to each over these turns: chunks are combined by adding and taking least sums."""
    rows = []
    for i in range(len(STATES)):
        costs = [NEVER] * len(STATES)
        costs[i] = 0
        for r in roles:
            costs = step(costs, r)
        rows.append(costs)
    return rows


def path(roles: list[str | None], start: int = 0, end: int | None = None) -> list[tuple[int, str, str, str, str]]:
    """The moves of least cost from one state to another (None: to the cheapest, the first of equals); ties go to the
    move that sorts first, from the last turn on."""
    costs = [NEVER] * len(STATES)
    costs[start] = 0
    all_costs = [costs]
    for r in roles:
        all_costs.append(costs := step(costs, r))
    out, at = [], costs.index(min(costs)) if end is None else end
    for k in range(len(roles) - 1, -1, -1):
        best = min((all_costs[k][i] + m[0], m, i) for i, s in enumerate(STATES) if all_costs[k][i] < NEVER for m in MOVES[s, roles[k]] if STATES.index(m[2]) == at)
        out.append(best[1])
        at = best[2]
    return out[::-1]


@lru_cache(maxsize=256)
def remembered(roles: tuple[str | None, ...]) -> list[tuple[int, str, str, str, str]]:
    """path() of a whole conversation; many have the same roles in the same order."""
    return path(roles)


def spans(ids: list) -> list[tuple[int, int]]:
    """First row, and the row after the last, of each run of equal ids (nulls are equal, and so are NaNs)."""
    cuts = [k for k in range(1, len(ids)) if ids[k] != ids[k - 1] and (ids[k] == ids[k] or ids[k - 1] == ids[k - 1])]
    return list(zip([0, *cuts], [*cuts, len(ids)]))


def piece(move: tuple[int, str, str, str, str], text: str | None, first: bool) -> str:
    _, action, _, shown, inserted = move
    if action == "merge":
        return "\n" + (text or "")
    return ("" if first else "<|end|>\n") + (f"<|{inserted}|>\n<|end|>\n" if inserted else "") + f"<|{shown}|>\n{text or ''}"


def repair(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """Repaired turns: (conv, turn, seq, role, new_role, action, inserted, cost, piece).

    Legal: an optional system turn, then user and assistant in alternation, user first; a conversation may end with
    either of the two, or with its system turn. Dynamic programming over that automaton finds the cheapest repair:
    keep 0, merge into the turn before 1, relabel 2, insert an empty turn 3 (costs add up). Joining the pieces of
    a conversation in order of seq gives its rendering; the last piece closes it. Turns come in the order of turn
    (null first), role, text. Unknown or null roles fit none and are relabelled; null texts render as empty. Null
    conversation ids are one conversation. Rows are dealt into sorted ranges and chunks cut
    by position there: a chunk has many short conversations or a part of a long one. Those that lie within a chunk are
    repaired there; the first and the last of a chunk may go on in others, so their parts are joined exactly by least
    sums of costs. No task holds a long conversation's texts whole, one the sums of its chunks. Repeated turns are turns
    of their own. No rows, no rows."""
    rows = turns.select(F.col(conv).alias("c"), F.col(turn).cast("long").alias("t"), F.col(role).cast("string").alias("r"), F.col(text).cast("string").alias("x"))
    # Equal short texts are spread over ranges; longer ones that begin alike stay in one, so borders need no whole text.
    short = F.length(F.coalesce("x", F.lit(""))) <= PREFIX
    spread = rows.withColumn("u", F.when(short, F.xxhash64(F.monotonically_increasing_id())).otherwise(0))
    order = [F.col(k).asc_nulls_first() for k in ("c", "t", "r")]
    spread = spread.repartitionByRange(*order, F.substring("x", 1, PREFIX).asc_nulls_first(), short.desc(), "u")
    placed = spread.sortWithinPartitions(*order, F.col("x").asc_nulls_first()).drop("u").withColumn("i", F.monotonically_increasing_id())
    # Written once: borders drawn again could cut elsewhere.
    rows = materialize(placed, "turns").withColumn("chunk", F.expr(f"i div {CHUNK}"))
    kind = rows.schema["c"].dataType.simpleString()

    def sums(b):
        import pyarrow as pa

        b = b.sort_by("i")
        roles, found = [known(r) for r in b["r"].to_pylist()], spans(b["c"].to_pylist())
        open_ = found if len(found) < 2 else [found[0], found[-1]]
        flat = [[c for line in transfer(roles[i:j]) for c in line] for i, j in open_]
        at = [i for i, _ in open_]
        return pa.table({"c": b["c"].take(at), "chunk": b["chunk"].take(at), "place": at, "n": [j - i for i, j in open_], "costs": flat})

    def ends(b):
        import pyarrow as pa

        b, k = b.sort_by("chunk"), len(STATES)
        flats, counts = b["costs"].to_pylist(), b["n"].to_pylist()
        costs = [[0] + [NEVER] * (k - 1)]
        for flat in flats:
            costs.append([min(NEVER, *(costs[-1][i] + flat[i * k + j] for i in range(k))) for j in range(k)])
        leave = [costs[-1].index(min(costs[-1]))]
        for before, flat in zip(costs[-2::-1], flats[::-1]):
            through = [min(NEVER, before[i] + flat[i * k + leave[-1]]) for i in range(k)]
            leave.append(through.index(min(through)))
        leave.reverse()
        done = [0]
        for n in counts:
            done.append(done[-1] + n)
        last = [False] * (len(flats) - 1) + [True]
        return pa.table({"chunk": b["chunk"], "place": b["place"], "enter": leave[:-1], "leave": leave[1:], "before": done[:-1], "last": last})

    def mend(b, states):
        import pyarrow as pa

        b, known_ends = b.sort_by("i"), {e["place"]: e for e in states.to_pylist()}
        roles, texts = [known(r) for r in b["r"].to_pylist()], b["x"].to_pylist()
        found, seq, pieces = [], [], []
        for i, j in spans(b["c"].to_pylist()):
            e = known_ends.get(i)
            whole = e is None or (e["before"] == 0 and e["last"])
            found += remembered(tuple(roles[i:j])) if whole else path(roles[i:j], e["enter"], e["leave"])
            first = 0 if whole else e["before"]
            seq += range(first, first + j - i)
            pieces += [piece(found[k], texts[k], first == 0 and k == i) for k in range(i, j)]
            if whole or e["last"]:
                pieces[-1] += "<|end|>\n"
        cost, action, _, shown, inserted = zip(*found)
        return pa.table({"c": b["c"], "t": b["t"], "seq": seq, "r": b["r"], "new_role": shown, "action": action, "inserted": inserted, "cost": pa.array(cost, pa.int32()), "piece": pieces})

    parts = rows.select("c", "r", "i", "chunk").groupBy("chunk").applyInArrow(sums, f"c {kind}, chunk long, place long, n long, costs array<long>")
    states = parts.groupBy("c").applyInArrow(ends, "chunk long, place long, enter long, leave long, before long, last boolean")
    done = rows.groupBy("chunk").cogroup(states.groupBy("chunk")).applyInArrow(mend, f"c {kind}, t long, seq long, r string, new_role string, action string, inserted string, cost int, piece string")
    return done.select(F.col("c").alias(conv), F.col("t").alias(turn), "seq", F.col("r").alias(role), "new_role", "action", "inserted", "cost", "piece")


def render(repaired: DataFrame, conv: str = "conv_id") -> DataFrame:
    """One row per conversation: (conv, text). For conversations that fit a row; the pieces serve longer ones."""
    parts = F.sort_array(F.collect_list(F.struct("seq", "piece")))
    return repaired.groupBy(conv).agg(F.concat_ws("", F.transform(parts, lambda p: p["piece"])).alias("text"))


def turns_of(rendered: str) -> Iterator[tuple[str, str]]:
    """(role, text) of each turn of a rendering whose texts hold no markers."""
    for part in rendered.split("<|end|>\n")[:-1]:
        head, _, body = part.partition("|>\n")
        yield head.removeprefix("<|"), body
