"""Operator 6: chat formatting with role repair of least cost.

A legal conversation may open with one system turn and then alternates user and
assistant, from user to assistant. For each turn the repair keeps its role,
relabels it, or merges it into the turn before, and may first insert one empty
turn; an empty assistant turn may be added at the end. Costs are fixed values
below; among repairs of equal cost, the first in the order of the choices wins,
from the first turn on (where a run of RUN rows ends and others follow, the
first state in which it may end).

The automaton has few states, so a run of turns is a small matrix of least
costs between states, and matrices of consecutive runs multiply (sum and
minimum). Turns are sorted by range over conversation and turn, and each task
cuts its own into runs of RUN rows at most. Each run makes its matrix; those of
a conversation within one task's range are multiplied, then those of its ranges
are put in sequence, and the states so found go back to the ranges, to the runs
and to the turns. A run has RUN rows at most, a range as many runs as a task has
made, and a conversation as many ranges as there are tasks, whatever share of
all rows, or of equal rows, it has. Many runs are dealt to one call.

Inputs: a null or unknown role costs a relabelling; a null text is empty; a
null turn number comes first; turns with equal numbers follow by role and text;
rows without a conversation are one conversation. Empty tables give empty ones.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: What a repair costs.
KEEP, RELABEL, MERGE, INSERT = 0, 3, 1, 2
RUN = 512
#: Rows that one call gets, about.
BIN_ROWS = 4000
ROLES = ("system", "user", "assistant")
#: Before any turn, and after a system, a user and an assistant turn.
START, AFTER_SYSTEM, AFTER_USER, AFTER_ASSISTANT = range(4)
_LEGAL = {START: ((0, AFTER_SYSTEM), (1, AFTER_USER)), AFTER_SYSTEM: ((1, AFTER_USER),), AFTER_USER: ((2, AFTER_ASSISTANT),), AFTER_ASSISTANT: ((1, AFTER_USER),)}
#: The role of the turn that a state follows.
_LAST = {AFTER_SYSTEM: 0, AFTER_USER: 1, AFTER_ASSISTANT: 2}
FAR = 1 << 40


def _choices(state: int) -> list[tuple[int, int, int, int, bool]]:
    """(fixed cost, role of an inserted turn or -1, role that the turn takes, next state, merged) from a state, plain ones first."""
    out = [(KEEP, -1, role, to, False) for role, to in _LEGAL[state]]
    if state in _LAST:
        out.append((MERGE, -1, _LAST[state], state, True))
    for filler, between in _LEGAL[state]:
        out += [(INSERT, filler, role, to, False) for role, to in _LEGAL[between]]
    return out


CHOICES = [_choices(s) for s in range(4)]
#: What it costs to end in a state: an empty assistant turn after a user's; a user's and an assistant's after a system's alone.
END = {START: 0, AFTER_SYSTEM: 2 * INSERT, AFTER_USER: INSERT, AFTER_ASSISTANT: 0}
END_TURNS = {START: (), AFTER_SYSTEM: (1, 2), AFTER_USER: (2,), AFTER_ASSISTANT: ()}


def _step_costs(role: int) -> np.ndarray:
    out = np.full((4, 4), FAR, dtype=np.int64)
    for s in range(4):
        for fixed, _, takes, to, _ in CHOICES[s]:
            out[s, to] = min(out[s, to], fixed + (0 if takes == role else RELABEL))
    return out


STEP = {role: _step_costs(role) for role in (-1, 0, 1, 2)}


def product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least costs of two runs in sequence."""
    return np.minimum((a[:, :, None] + b[None, :, :]).min(axis=1), FAR)


def run_costs(roles: list[int]) -> np.ndarray:
    out = np.where(np.eye(4, dtype=bool), 0, FAR)
    for r in roles:
        out = product(out, STEP[r])
    return out


def repair_run(roles: list[int], state: int, rest: list[int]) -> tuple[list[tuple[int, int, bool]], int]:
    """Per turn (inserted role or -1, role, merged) from a state on, where rest gives the cost of going on from each state; and the state reached."""
    after = [np.array(rest, dtype=np.int64)]
    for r in reversed(roles):
        after.append((STEP[r] + after[-1][None, :]).min(axis=1))
    after.reverse()
    out = []
    for i, r in enumerate(roles):
        best = None
        for fixed, filler, takes, to, merged in CHOICES[state]:
            cost = fixed + (0 if takes == r else RELABEL) + int(after[i + 1][to])
            if best is None or cost < best[0]:
                best = cost, filler, takes, to, merged
        out.append((best[1], best[2], best[4]))
        state = best[3]
    return out, state


def role_code(role: str | None) -> int:
    name = (role or "").strip().lower()
    return ROLES.index(name) if name in ROLES else -1


def open_turn(role: int, text: str) -> str:
    return f"<|{ROLES[role]}|>\n{text}"


CLOSE = "<|end|>\n"


def render(turns: list[tuple[int, int, bool]], texts: list[str], final: tuple[int, ...], first: bool = True) -> list[str]:
    """What each turn adds to the conversation's string. A turn is closed by the next that isn't merged, or at the end."""
    out = []
    for (filler, role, merged), text in zip(turns, texts):
        if merged:
            out.append("\n" + text)
        else:
            out.append(("" if first else CLOSE) + (open_turn(filler, "") + CLOSE if filler >= 0 else "") + open_turn(role, text))
        first = False
    if out and final is not None:
        out[-1] += CLOSE + "".join(open_turn(r, "") + CLOSE for r in final)
    return out


def sequence(mats: list[np.ndarray], state: int, end: list[int] | np.ndarray) -> tuple[list[int], list[list[int]], list[int]]:
    """Of runs in sequence, from a state on and with the cost of each state at the end: the state before each, the cost of going on after each from each state, and the state after each."""
    rest = [np.array(end, dtype=np.int64)]
    for m in reversed(mats):
        rest.append((m + rest[-1][None, :]).min(axis=1))
    rest.reverse()
    before, after = [], []
    for m, r in zip(mats, rest[1:]):
        before.append(state)
        state = int(np.argmin(m[state] + r))
        after.append(state)
    return before, [r.tolist() for r in rest[1:]], after


def bases(runs: list[dict], base: int = 0) -> list[int]:
    """How many rows before each run have its first turn number; each run has first, last, tail (rows at its end with the last number) and whole (one number only)."""
    out, carried = [], base
    for i, r in enumerate(runs):
        same = i == 0 or runs[i - 1]["last"] == r["first"]
        out.append(carried if same else 0)
        carried = r["tail"] + (out[-1] if r["whole"] else 0)
    return out


def _matrix(costs: list[int]) -> np.ndarray:
    return np.array(costs, dtype=np.int64).reshape(4, 4)


def _groups(table: pa.Table, keys: list[str]):
    """Rows of a table by key, as lists of dictionaries, in order of key and run."""
    held: dict[tuple, list[dict]] = {}
    for row in table.to_pylist():
        held.setdefault(tuple(row[k] for k in keys), []).append(row)
    for rows in held.values():
        rows.sort(key=lambda r: r.get("run", r["part"] if "part" in r else 0))
    return held


def _merged(rows: list[dict]) -> dict:
    """Runs in sequence as one."""
    costs = np.where(np.eye(4, dtype=bool), 0, FAR)
    for r in rows:
        costs = product(costs, _matrix(r["costs"]))
    last = rows[-1]
    whole = all(r["whole"] and r["first"] == last["last"] for r in rows)
    tail = 0
    for r in reversed(rows):
        tail += r["tail"] if r["last"] == last["last"] else 0
        if not (r["whole"] and r["last"] == last["last"]):
            break
    return {"first": rows[0]["first"], "last": last["last"], "tail": tail, "whole": whole, "costs": costs.ravel().tolist()}


_COSTS = "first long, last long, tail long, whole boolean, costs array<long>"
_PLAN = "state int, rest array<long>, next_state int, base long, total long, ends boolean"
_ARROW = {"long": pa.int64(), "int": pa.int32(), "boolean": pa.bool_(), "string": pa.string(), "array<long>": pa.list_(pa.int64())}


def _table(rows: list[dict], ddl: str) -> pa.Table:
    return pa.Table.from_pylist(rows, schema=pa.schema([(n, _ARROW[t]) for n, t in (c.split(" ") for c in ddl.split(", "))]))


def _numbered(c: DataFrame) -> DataFrame:
    """Rows with run: the task's number and that of the run of RUN rows within it, in sorted order. Equal rows may part."""
    schema = pa.schema([("conv_id", pa.int64()), ("turn", pa.int64()), ("role", pa.string()), ("text", pa.string()), ("run", pa.int64())])
    keys = ["conv_id", "turn", "role", "text", "_part"]

    def number(bs):
        from pyspark import TaskContext

        at, last, rows = TaskContext.get().partitionId() << 32, object(), 0
        for b in common.tidied(bs):
            runs = []
            for conv in b.column(0).to_pylist():
                if conv != last or rows == RUN:
                    at, last, rows = at + 1, conv, 0
                rows += 1
                runs.append(at)
            yield pa.RecordBatch.from_arrays([*(b.column(i).cast(schema[i].type) for i in range(4)), pa.array(runs, pa.int64())], schema=schema)

    dealt = c.withColumn("_part", F.rand(6)).repartitionByRange(*keys).sortWithinPartitions(*keys).drop("_part")
    return common.stored(dealt.mapInArrow(number, "conv_id long, turn long, role string, text string, run long"), "turns")


def repair(conversations: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """Per turn: conv_id, turn, place (its place among rows of one number), role_in, role_out, merged, inserted (role of the empty turn before it), rendered, conversation_cost.

    The rendered strings of a conversation, in order of turn and place, make up its text.
    """
    spark = conversations.sparkSession
    common.prepare(spark)
    c = conversations.select(F.col(conv_col).cast("long").alias("conv_id"), F.col(turn_col).cast("long").alias("turn"), F.col(role_col).cast("string").alias("role"), F.col(text_col).cast("string").alias("text"))
    turns = _numbered(c)
    bins = max(int(spark.conf.get("spark.sql.shuffle.partitions")), turns.count() // BIN_ROWS)

    def dealt(df: DataFrame, *keys: str):
        return df.withColumn("_bin", F.pmod(F.xxhash64(*keys), F.lit(bins)).cast("int")).groupBy("_bin")

    def costs(table: pa.Table) -> pa.Table:
        out = []
        for (run,), rows in _groups(table, ["run"]).items():
            rows.sort(key=_order)
            last = rows[-1]["turn"]
            tail = sum(r["turn"] == last for r in rows)
            out.append({"conv_id": rows[0]["conv_id"], "part": run >> 32, "run": run, "first": rows[0]["turn"], "last": last, "tail": tail, "whole": tail == len(rows), "costs": run_costs([role_code(r["role"]) for r in rows]).ravel().tolist()})
        return _table(out, f"conv_id long, part long, run long, {_COSTS}")

    runs = common.stored(dealt(turns.drop("text"), "run").applyInArrow(costs, f"conv_id long, part long, run long, {_COSTS}"), "runs")

    def merge(table: pa.Table) -> pa.Table:
        return _table([{"conv_id": conv, "part": part} | _merged(rows) for (conv, part), rows in _groups(table, ["conv_id", "part"]).items()], f"conv_id long, part long, {_COSTS}")

    def chain(table: pa.Table) -> pa.Table:
        out = []
        for (conv,), rows in _groups(table, ["conv_id"]).items():
            mats = [_matrix(r["costs"]) for r in rows]
            end = [END[s] for s in range(4)]
            before, rest, after = sequence(mats, START, end)
            total = int((mats[0][START] + np.array(rest[0])).min())
            out += [{"conv_id": conv, "part": r["part"], "state": b, "rest": x, "next_state": a, "base": n, "total": total, "ends": r is rows[-1]} for r, b, x, a, n in zip(rows, before, rest, after, bases(rows))]
        return _table(out, f"conv_id long, part long, {_PLAN}")

    ranges = dealt(runs, "conv_id", "part").applyInArrow(merge, f"conv_id long, part long, {_COSTS}")
    ranges = common.stored(dealt(ranges, "conv_id").applyInArrow(chain, f"conv_id long, part long, {_PLAN}"), "ranges")

    def spread(left: pa.Table, right: pa.Table) -> pa.Table:
        plans = {(r["conv_id"], r["part"]): r for r in right.to_pylist()}
        out = []
        for key, rows in _groups(left, ["conv_id", "part"]).items():
            p = plans[key]
            goal = [x if p["ends"] or s == p["next_state"] else FAR for s, x in enumerate(p["rest"])]
            before, rest, after = sequence([_matrix(r["costs"]) for r in rows], p["state"], goal)
            out += [{"run": r["run"], "state": b, "rest": x, "next_state": a, "base": n, "total": p["total"], "ends": p["ends"] and r is rows[-1]} for r, b, x, a, n in zip(rows, before, rest, after, bases(rows, p["base"]))]
        return _table(out, f"run long, {_PLAN}")

    plan = common.stored(dealt(runs, "conv_id", "part").cogroup(dealt(ranges, "conv_id", "part")).applyInArrow(spread, f"run long, {_PLAN}"), "plans")
    kind = "conv_id long, turn long, place long, role_in string, role_out string, merged boolean, inserted string, rendered string, conversation_cost long"

    def fix(left: pa.Table, right: pa.Table) -> pa.Table:
        plans = {r["run"]: r for r in right.to_pylist()}
        out = []
        for (run,), rows in _groups(left, ["run"]).items():
            rows.sort(key=_order)
            p = plans[run]
            goal = [x if p["ends"] or s == p["next_state"] else FAR for s, x in enumerate(p["rest"])]
            repaired, state = repair_run([role_code(r["role"]) for r in rows], p["state"], goal)
            texts = render(repaired, [r["text"] or "" for r in rows], END_TURNS[state] if p["ends"] else None, first=p["state"] == START)
            place, last = p["base"] - 1, rows[0]["turn"]
            for r, (filler, role, merged), text in zip(rows, repaired, texts):
                place, last = (place + 1 if r["turn"] == last else 0), r["turn"]
                out.append({"conv_id": r["conv_id"], "turn": r["turn"], "place": place, "role_in": r["role"], "role_out": ROLES[role], "merged": merged, "inserted": ROLES[filler] if filler >= 0 else None, "rendered": text, "conversation_cost": p["total"]})
        return _table(out, kind)

    return dealt(turns, "run").cogroup(dealt(plan, "run")).applyInArrow(fix, kind)


def _order(row: dict) -> tuple:
    return tuple((row.get(c) is not None, row[c] if row.get(c) is not None else 0) for c in ("turn", "role", "text"))
