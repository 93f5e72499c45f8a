"""Chat formatting: least-cost repair of roles, then rendering.

A legal conversation may open with a system turn; user and assistant then take turns,
the user first and the assistant last. Each turn is kept, merged into the one before,
relabelled, or preceded by empty turns, at fixed costs, so that the whole is legal. What
a turn does depends on the role before it alone, so a run of turns is a small table:
the least cost from each role before it to each role after it. Conversations are cut
into blocks of turns; tables of neighbouring blocks are combined, these again, and so on
to one table a conversation, which fixes the role at its ends, and then, level by level
down, at every block edge; blocks choose and render their turns apart. No task holds more
than a block of turns or a group of tables, however long a conversation is.

Blocks are runs of turn numbers. Where many turns bear the same number, or none, a run
holds too many; its turns are counted by number, role and text, ranked in stretches of a
hashed order, and cut into blocks by rank.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from binstrata.llm.common import cut, slices

STATES = ("begin", "system", "user", "assistant")
FOLLOWS = {"begin": ("system", "user"), "system": ("user",), "user": ("assistant",), "assistant": ("user",)}
#: Costs of merging into the turn before, of an empty turn, and of another role.
MERGE, INSERT, RELABEL = 1.0, 1.5, 2.0
BLOCK_TURNS = 64
#: Tables combined at once; turns of a run beyond which it is cut by rank; log2 of the parts of a turn number's hashed order.
GROUP, CROWDED, STRETCH_BITS = 64, 1024, 10
#: Runs whose names are broadcast at most; more are joined by shuffling.
MOST_RUNS = 100_000
END = "<|end|>\n"


@dataclass(frozen=True)
class Step:
    cost: float
    inserted: tuple[str, ...]
    merged: bool
    role: str


@cache
def fillers(state: str, most: int = 2) -> tuple[tuple[str, ...], ...]:
    """Sequences of empty turns that may follow a state."""
    out: list[tuple[str, ...]] = [()]
    for path in out:
        if len(path) < most:
            out += [(*path, r) for r in FOLLOWS[path[-1] if path else state]]
    return tuple(out)


@cache
def steps(role: str) -> dict[tuple[str, str], Step]:
    """The least-cost way to take a turn of `role` from each state to each state.

    Equal costs: fewer empty turns, then a turn of its own before a merge.
    """
    best: dict[tuple[str, str], Step] = {}
    for state in STATES:
        for path in fillers(state):
            at = path[-1] if path else state
            ways = [(0.0, False, r) for r in FOLLOWS[at]] + ([(MERGE, True, at)] if at != "begin" else [])
            for extra, merged, to in ways:
                step = Step(extra + INSERT * len(path) + RELABEL * (to != role), path, merged, to)
                known = best.get((state, to))
                if known is None or (step.cost, len(path), merged) < (known.cost, len(known.inserted), known.merged):
                    best[(state, to)] = step
    return best


@cache
def closing(state: str) -> Step:
    """Empty turns after the last one."""
    if state in ("begin", "assistant"):
        return Step(0.0, (), False, state)
    path = min((p for p in fillers(state) if p and p[-1] == "assistant"), key=len)
    return Step(INSERT * len(path), path, False, "assistant")


@cache
def _costs(role: str) -> np.ndarray:
    out = np.full((4, 4), np.inf)
    for (a, b), step in steps(role).items():
        out[STATES.index(a), STATES.index(b)] = step.cost
    return out


def name_of(role: str | None) -> str:
    """Roles are compared without case and blanks; what is not known must be relabelled."""
    return (role or "").strip().lower()


def table_of(roles: list[str]) -> np.ndarray:
    """Least cost over a run of turns from each state to each state."""
    total = np.where(np.eye(4, dtype=bool), 0.0, np.inf)
    for role in roles:
        total = (total[:, :, None] + _costs(role)[None]).min(axis=1)
    return total


def product(tables: list[np.ndarray]) -> np.ndarray:
    """Least cost over tables in a row from each state to each state."""
    total = tables[0]
    for table in tables[1:]:
        total = (total[:, :, None] + table[None]).min(axis=1)
    return total


def between(tables: list[np.ndarray], enter: int, leave: int) -> list[int]:
    """The states before, between and after tables whose ends are given."""
    best = [np.where(np.arange(4) == enter, 0.0, np.inf)]
    for table in tables:
        best.append((best[-1][:, None] + table).min(axis=0))
    states = [leave]
    for before, table in zip(reversed(best[:-1]), reversed(tables), strict=True):
        states.append(int((before + table[:, states[-1]]).argmin()))
    return states[::-1]


def edges(tables: list[np.ndarray]) -> tuple[float, list[int]]:
    """Cost of the best repair, and the states before, between and after blocks."""
    best = [np.array([0.0, np.inf, np.inf, np.inf])]
    for table in tables:
        best.append((best[-1][:, None] + table).min(axis=0))
    final = best[-1] + np.array([closing(s).cost for s in STATES])
    states = [int(final.argmin())]
    for before, table in zip(reversed(best[:-1]), reversed(tables), strict=True):
        states.append(int((before + table[:, states[-1]]).argmin()))
    return float(final.min()), states[::-1]


def choose(roles: list[str], enter: int, leave: int) -> list[Step]:
    """The steps of a block between two given states; ties go to the state first in STATES."""
    best = [np.where(np.arange(4) == enter, 0.0, np.inf)]
    for role in roles:
        best.append((best[-1][:, None] + _costs(role)).min(axis=0))
    out, state = [], leave
    for before, role in zip(reversed(best[:-1]), reversed(roles), strict=True):
        came = int((before + _costs(role)[:, state]).argmin())
        out.append(steps(role)[(STATES[came], STATES[state])])
        state = came
    return out[::-1]


def render(turns: list[tuple[str, str]], chosen: list[Step], opens: bool, last: Step | None) -> str:
    """Text of a block; a turn is closed where the next one starts or the conversation ends."""
    out, open_ = [], not opens
    for (_, text), step in zip(turns, chosen, strict=True):
        for role in step.inserted:
            out.append((END if open_ else "") + f"<|{role}|>\n")
            open_ = True
        if step.merged:
            out.append("\n\n" + text)
        else:
            out.append((END if open_ else "") + f"<|{step.role}|>\n" + text)
        open_ = True
    if last is not None:
        out += [END + f"<|{role}|>\n" for role in last.inserted] + [END]
    return "".join(out)


def _runs(df: DataFrame, id_col: str, turn_col: str, role_col: str, text_col: str, block_turns: int) -> DataFrame:
    """Rows (conv, first, a, b, turns): blocks of turns (mark, role, text) in order of (first descending, a, b).

    `a` numbers the runs of turn numbers, `b` the blocks inside a crowded one; `first`
    holds for turns without a number.
    """
    turn = df[turn_col].cast("long")
    role, text = (F.coalesce(df[c].cast("string"), F.lit("")) for c in (role_col, text_col))
    rows = df.select(df[id_col].alias("conv"), turn.isNull().alias("first"), F.coalesce(F.floor(turn / block_turns), F.lit(0)).cast("long").alias("a"), F.coalesce(turn, F.lit(0)).alias("turn"), F.xxhash64(role, text).alias("mark"), role.alias("role"), text.alias("text"))
    name = ["conv", "first", "a"]
    # written once: few runs, if any, are crowded
    crowded = cut(rows.groupBy(*name).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > CROWDED).select(F.col("conv").alias("cc"), F.col("first").alias("cf"), F.col("a").alias("ca")))
    runs = crowded.count()
    in_order = lambda c: F.transform(F.sort_array(c), lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text")))
    plain = lambda x: x.groupBy(*name).agg(F.collect_list(F.struct("turn", "mark", "role", "text")).alias("turns")).select(*name, F.lit(0).cast("long").alias("b"), in_order("turns").alias("turns"))
    if not runs:
        return plain(rows)
    known = F.broadcast(crowded) if runs <= MOST_RUNS else crowded
    same = F.col("conv").eqNullSafe(F.col("cc")) & (F.col("first") == F.col("cf")) & (F.col("a") == F.col("ca"))
    # equal turns are one row with their number, so copies are counted before they move
    each = cut(rows.join(known, same, "left_semi").groupBy(*name, "turn", "mark", "role", "text").agg(F.count(F.lit(1)).alias("n")).withColumn("stretch", F.shiftright("mark", 64 - STRETCH_BITS)))
    upto = Window.partitionBy(*name).orderBy("turn", "stretch").rowsBetween(Window.unboundedPreceding, 0)
    ahead = each.groupBy(*name, "turn", "stretch").agg(F.sum("n").alias("held")).withColumn("ahead", F.sum("held").over(upto) - F.col("held"))
    ahead = ahead.select(F.col("conv").alias("ac"), F.col("first").alias("af"), F.col("a").alias("aa"), F.col("turn").alias("at"), F.col("stretch").alias("as_"), "ahead")
    inside = Window.partitionBy(*name, "turn", "stretch").orderBy("mark", "role", "text").rowsBetween(Window.unboundedPreceding, 0)
    placed = each.withColumn("within", F.sum("n").over(inside) - F.col("n")).join(ahead, F.col("conv").eqNullSafe(F.col("ac")) & (F.col("first") == F.col("af")) & (F.col("a") == F.col("aa")) & (F.col("turn") == F.col("at")) & (F.col("stretch") == F.col("as_")))
    placed = placed.withColumn("at", F.col("ahead") + F.col("within")).withColumn("b", F.explode(F.sequence(F.expr(f"at div {block_turns}"), F.expr(f"(at + n - 1) div {block_turns}"))))
    times = (F.least(F.col("at") + F.col("n"), (F.col("b") + 1) * block_turns) - F.greatest("at", F.col("b") * block_turns)).cast("int")
    placed = placed.groupBy(*name, "b").agg(F.sort_array(F.collect_list(F.struct("at", "role", "text", times.alias("times")))).alias("some"))  # block_turns rows at most
    repeated = F.flatten(F.transform("some", lambda t: F.array_repeat(F.struct(t["role"].alias("role"), t["text"].alias("text")), t["times"])))
    return plain(rows.join(known, same, "left_anti")).unionByName(placed.select(*name, "b", repeated.alias("turns")))


def repair(df: DataFrame, id_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text", block_turns: int = BLOCK_TURNS) -> DataFrame:
    """Rows (conv, block, blocks, turns, merged, relabelled, inserted, cost, rendered).

    One row for each block of turns; `rendered` of a conversation's blocks, joined in order
    of `block`, is the repaired conversation, and `cost` is that of the whole conversation.
    A block is a run of `block_turns` turn numbers, or of ranks where turns crowd on a few
    numbers. Turns are ordered by number, null first; equal numbers by a hash of role and
    text; repeated rows count as turns. Null texts are empty; null or unknown roles are
    relabelled. Rows with a null conversation id are one conversation. An empty table
    gives no rows.
    """
    kind = dict(df.dtypes)[id_col]
    place = f"conv {kind}, first boolean, a long, b long"
    blocks = cut(_runs(df, id_col, turn_col, role_col, text_col, block_turns))
    names = ["conv", "first", "a", "b"]
    order = F.struct((~F.col("first")).alias("later"), "a", "b")

    def tabulate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            tables = [table_of([name_of(r) for r in roles]).ravel().tolist() for roles in part.column(4).to_pylist()]
            yield pa.record_batch([*(part.column(i) for i in range(4)), pa.array(tables, pa.list_(pa.float64())), pa.array([1] * part.num_rows, pa.int64())], names=[*names, "costs", "held"])

    def combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            made = [product([np.array(t).reshape(4, 4) for t in ts]).ravel().tolist() for ts in part.column(4).to_pylist()]
            yield pa.record_batch([*(part.column(i) for i in range(4)), pa.array(made, pa.list_(pa.float64())), part.column(5)], names=[*names, "costs", "held"])

    # levels of tables: blocks of a run first, then runs, until one or two are left for each conversation
    level = cut(blocks.select(*names, F.transform("turns", lambda t: t["role"]).alias("roles")).mapInArrow(tabulate, f"{place}, costs array<double>, held long"))
    levels, up = [level], []
    most = level.agg(F.coalesce(F.max("b"), F.lit(0)), F.coalesce(F.max(F.when(F.col("a") < 0, -F.col("a") - 1).otherwise(F.col("a"))), F.lit(0))).first()
    for column, size in zip(("b", "a"), most, strict=True):
        while size > 0:
            above = F.expr(f"floor({column} / {GROUP})").cast("long")
            up.append({column: above})
            keyed = level.withColumns({f"{c}_": F.col(c) for c in ("a", "b")}).withColumn(column, above)
            lists = keyed.groupBy(*names).agg(F.sort_array(F.collect_list(F.struct("a_", "b_", "costs", "held"))).alias("xs"))
            level = cut(lists.select(*names, F.transform("xs", lambda x: x["costs"]).alias("ts"), F.aggregate("xs", F.lit(0).cast("long"), lambda n, x: n + x["held"]).alias("held")).mapInArrow(combine, f"{place}, costs array<double>, held long"))
            levels.append(level)
            size //= GROUP

    def trace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            found = [edges([np.array(t).reshape(4, 4) for t in ts]) for ts in part.column(1).to_pylist()]
            yield pa.record_batch([part.column(0), pa.array([c for c, _ in found], pa.float64()), pa.array([s for _, s in found], pa.list_(pa.int32())), part.column(2)], names=["conv", "cost", "states", "xs"])

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            found = [between([np.array(t).reshape(4, 4) for t in ts], a, b) for ts, a, b in zip(*(part.column(i).to_pylist() for i in (1, 3, 4)), strict=True)]
            yield pa.record_batch([part.column(0), part.column(2), pa.array(found, pa.list_(pa.int32())), *(part.column(i) for i in (5, 6, 7))], names=["conv", "xs", "states", "cost", "blocks", "start"])

    shape = "xs array<struct<first:boolean,a:long,b:long,held:long>>"
    facts = lambda: F.transform("ts", lambda x: F.struct((~x["k"]["later"]).alias("first"), x["k"]["a"].alias("a"), x["k"]["b"].alias("b"), x["held"].alias("held"))).alias("xs")
    costs = lambda: F.transform("ts", lambda x: x["costs"]).alias("costs")
    held = F.aggregate("xs", F.lit(0).cast("long"), lambda n, x: n + x["held"])
    before = lambda: F.aggregate(F.slice("xs", 1, F.col("pos")), F.lit(0).cast("long"), lambda n, x: n + x["held"])

    def opened(df: DataFrame, *more: str) -> DataFrame:
        """One row for each table of a group: its names, the states at its ends and the blocks before it."""
        each = df.select("*", F.posexplode("xs").alias("pos", "x"))
        return each.select(F.col("conv").alias("kc"), F.col("x.first").alias("kf"), F.col("x.a").alias("ka"), F.col("x.b").alias("kb"), F.element_at("states", F.col("pos") + 1).alias("enter"), F.element_at("states", F.col("pos") + 2).alias("leave"), (F.col("start") + before()).alias("start"), *more)

    is_it = lambda: F.col("conv").eqNullSafe(F.col("kc")) & (F.col("first") == F.col("kf")) & (F.col("a") == F.col("ka")) & (F.col("b") == F.col("kb"))
    top = level.groupBy("conv").agg(F.sort_array(F.collect_list(F.struct(order.alias("k"), "costs", "held"))).alias("ts"))  # three tables at most
    top = top.select("conv", costs(), facts()).mapInArrow(trace, f"conv {kind}, cost double, states array<int>, {shape}")
    known = opened(top.select("*", held.alias("blocks"), F.lit(0).cast("long").alias("start")), "cost", "blocks")
    for lower, step in zip(reversed(levels[:-1]), reversed(up), strict=True):
        keyed = lower.withColumn("k", order).withColumns(step)
        groups = keyed.groupBy(*names).agg(F.sort_array(F.collect_list(F.struct("k", "costs", "held"))).alias("ts"))
        joined = groups.join(known, is_it()).select("conv", costs(), facts(), "enter", "leave", "cost", "blocks", "start")
        known = cut(opened(joined.mapInArrow(spread, f"conv {kind}, {shape}, states array<int>, cost double, blocks long, start long"), "cost", "blocks"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            out: list[list] = [[] for _ in range(5)]
            for row in part.select(["turns", "blocks", "start", "enter", "leave"]).to_pylist():
                turns = [(name_of(t["role"]), t["text"]) for t in row["turns"]]
                chosen = choose([r for r, _ in turns], row["enter"], row["leave"])
                last = closing(STATES[row["leave"]]) if row["start"] == row["blocks"] - 1 else None
                added = sum(len(s.inserted) for s in chosen) + (len(last.inserted) if last else 0)
                values = (len(turns), sum(s.merged for s in chosen), sum(s.role != r for s, (r, _) in zip(chosen, turns, strict=True)), added, render(turns, chosen, row["start"] == 0, last))
                for column, value in zip(out, values, strict=True):
                    column.append(value)
            arrays = [pa.array(c, k) for c, k in zip(out, (*[pa.int32()] * 4, pa.string()), strict=True)]
            yield pa.record_batch([part.column("conv"), part.column("start"), part.column("blocks"), *arrays[:4], part.column("cost"), arrays[4]], names=["conv", "block", "blocks", "turns", "merged", "relabelled", "inserted", "cost", "rendered"])

    picked = blocks.join(known, is_it()).select("conv", "start", "blocks", "turns", "cost", "enter", "leave")
    out = picked.mapInArrow(write, f"conv {kind}, block long, blocks long, turns int, merged int, relabelled int, inserted int, cost double, rendered string")
    return out.withColumnRenamed("conv", id_col)
