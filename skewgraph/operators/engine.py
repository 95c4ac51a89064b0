"""Three ways to run vertex-programs over placed graphs.

run_sync: supersteps with a barrier after each phase. run_async: ticks; each
tick a scheduler admits some active vertices of each part, and those in flight
go one phase further, reading whatever is committed, so stale reads happen.
run_async_serial: ticks in which only vertices that hold precedence over all
hungry neighbours run, all phases at once, so runs of neighbours never overlap.

Edges stay where they were placed, in a table bucketed by part: each superstep
ships states to the parts that hold replicas of their vertices, joins them there,
sums locally per part and then per vertex. No plan moves an edge.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import count

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .graph import Dir
from .placement import HOME, PlacedGraph, home_of, md5_32
from .program import ALGEBRA, VertexProgram, access, prefixed
from .storage import bucketed, discard, stored


@dataclass
class RunLog:
    """One dictionary a superstep or tick: user operations and counts."""

    rows: list[dict] = field(default_factory=list)

    def total(self, name: str) -> int:
        return sum(r.get(name, 0) for r in self.rows)


@dataclass
class RunResult:
    vertices: DataFrame
    edges: DataFrame
    log: RunLog
    converged: bool
    cache: DataFrame | None = None
    runs: DataFrame | None = None
    active: DataFrame | None = None


class _Stage:
    """The phases of a program over one placed graph. Edges are bucketed by HOME and stay there: states go to the parts that hold edges of their vertices, sums and signals go back."""

    def __init__(self, placed: PlacedGraph, program: VertexProgram) -> None:
        program.check()
        self.placed, self.program = placed, program
        home = home_of(placed.graph.edges.sparkSession, placed.p)
        edges = placed.graph.edges
        self.edges = edges if HOME in edges.columns else edges.withColumn(HOME, home)
        self.edge_columns = [c for c in self.edges.columns if c not in ("src", "dst", "part", HOME)]
        self.routing = placed.routing.select("id", home.alias(HOME))

    def half(self, edges: DataFrame, direction: Dir) -> DataFrame:
        """One row for each edge that a centre sees; both directions come from one scan."""
        rest = [HOME, F.col("src").alias("ed_src"), F.col("dst").alias("ed_dst"), *[F.col(c).alias(f"ed_{c}") for c in self.edge_columns]]
        inward, outward = ([F.col(a).alias("id"), F.col(b).alias("nbr")] for a, b in (("dst", "src"), ("src", "dst")))
        if direction is not Dir.ALL:
            return edges.select(*(inward if direction is Dir.IN else outward), *rest)
        return edges.select(F.explode(F.array(F.struct(*inward), F.struct(*outward))).alias("_ends"), *rest).select("_ends.id", "_ends.nbr", "*").drop("_ends")

    def shipped(self, state: DataFrame, prefix: str, key: str) -> DataFrame:
        """A state's rows at every part that holds a replica, by HOME."""
        return prefixed(state, prefix, "id").join(self.routing, "id").repartition(self.placed.p, HOME).withColumnRenamed("id", key)

    def gathered(self, edges: DataFrame, state: DataFrame, centres: DataFrame | None = None) -> DataFrame:
        """id, accumulator columns, gather calls of the centres (all, if None) that have neighbours: local sums per part, then one sum per vertex.

        State is shipped only for the sides that the gather function reads.
        """
        p = self.program
        values = p.gather(access("me_"), access("ed_"), access("nb_"))
        reads = " ".join(str(v) for v in values.values())
        seen = self.half(edges, p.gather_nbrs)
        if "me_" in reads:
            seen = seen.join(self.shipped(state if centres is None else state.join(centres.select("id"), "id", "left_semi"), "me_", "id"), [HOME, "id"])
        elif centres is not None:
            seen = seen.join(self.shipped(centres.select("id"), "", "id"), [HOME, "id"], "left_semi")
        if "nb_" in reads:
            seen = seen.join(self.shipped(state, "nb_", "nbr"), [HOME, "nbr"])
        local = seen.select("id", HOME, *[v.alias(c) for c, v in values.items()]).groupBy(HOME, "id").agg(*[ALGEBRA[a][0](c).alias(c) for c, a in p.combine.items()], F.count("*").alias("_calls"))
        return local.groupBy("id").agg(*[ALGEBRA[a][1](c).alias(c) for c, a in p.combine.items()], F.sum("_calls").alias("_calls"))

    def applied(self, state: DataFrame, acc: DataFrame | None, centres: DataFrame | None = None) -> DataFrame:
        """id, the whole new state, _ran (true for the centres; for all, if None) and _calls."""
        p = self.program
        df = prefixed(state, "me_", "id")
        ran = F.lit(True)
        if centres is not None:
            df = df.join(centres.select("id", F.lit(True).alias("_ran")), "id", "left")
            ran = F.coalesce("_ran", F.lit(False))
        calls = F.lit(0).cast("long")
        if acc is not None:
            df = df.join(prefixed(acc.select("id", *p.combine, *([c for c in acc.columns if c == "_calls"])), "ac_", "id"), "id", "left")
            calls = F.coalesce("ac__calls", calls) if "_calls" in acc.columns else calls
        new = p.apply(access("me_"), access("ac_"))
        after = [(F.when(ran, new[c]).otherwise(F.col(f"me_{c}")) if centres is not None else new[c]) if c in new else F.col(f"me_{c}") for c in state.columns if c != "id"]
        return df.select("id", *[x.alias(c) for x, c in zip(after, [c for c in state.columns if c != "id"])], ran.alias("_ran"), calls.alias("_calls"))

    def scattered(self, edges: DataFrame, old: DataFrame, new: DataFrame, nbrs: DataFrame):
        """(rows HOME, id, nbr, ed_src, ed_dst, _activate, _wake_me, deltas, edge values) for every scatter edge of the centres in new, and what scatter gave."""
        p = self.program
        s = p.scatter(access("me_"), access("old_"), access("ed_"), access("nb_"))
        if isinstance(s.delta, str):
            s.delta = p.derived_delta(s.delta)
        columns = ["id", "nbr", HOME, "ed_src", "ed_dst", (s.activate if s.activate is not None else F.lit(False)).alias("_activate"), (s.activate_me if s.activate_me is not None else F.lit(False)).alias("_wake_me")]
        values = [v.alias(f"_edge_{c}") for c, v in s.edge.items()] + [v.alias(f"_delta_{c}") for c, v in (s.delta or {}).items()]
        reads = " ".join(str(v) for v in [*columns[5:], *values])
        centres = prefixed(new, "me_", "id")
        if "old_" in reads:
            centres = centres.join(prefixed(old, "old_", "id"), "id")
        seen = self.half(edges, p.scatter_nbrs).join(self.shipped(centres, "", "id"), [HOME, "id"])
        if "nb_" in reads:
            seen = seen.join(self.shipped(nbrs, "nb_", "nbr"), [HOME, "nbr"])
        return seen.select(*columns, *values), s

    def signalled(self, rows: DataFrame, s) -> DataFrame:
        """What scatter rows tell each vertex: id, _woken, _heard (edges), _all (no delta is missing) and the deltas' sums: per part, then per vertex."""
        names = list(self.program.combine) if s.delta else []
        whole = F.lit(bool(names))
        for c in names:
            whole = whole & F.col(f"_delta_{c}").isNotNull()
        told = rows.select(HOME, F.col("nbr").alias("id"), "_activate", F.lit(1).alias("_n"), whole.alias("_whole"), *[f"_delta_{c}" for c in names])
        if s.activate_me is not None:
            both = F.array(F.struct(F.col("nbr").alias("id"), "_activate", F.lit(1).alias("_n"), whole.alias("_whole"), *[f"_delta_{c}" for c in names]), F.struct("id", F.col("_wake_me").alias("_activate"), F.lit(0).alias("_n"), F.lit(True).alias("_whole"), *[F.expr(f"if(false, _delta_{c}, null)").alias(f"_delta_{c}") for c in names]))
            told = rows.select(HOME, F.explode(both).alias("_t")).select(HOME, "_t.*")
        kinds = [(f"_delta_{c}", ALGEBRA[self.program.combine[c]]) for c in names]
        local = told.groupBy(HOME, "id").agg(F.bool_or("_activate").alias("_woken"), F.sum("_n").alias("_heard"), F.bool_and("_whole").alias("_all"), *[k[0](c).alias(c) for c, k in kinds])
        return local.groupBy("id").agg(F.bool_or("_woken").alias("_woken"), F.sum("_heard").alias("_heard"), F.bool_and("_all").alias("_all"), *[k[1](c).alias(c) for c, k in kinds])

    def with_edges(self, edges: DataFrame, rows: DataFrame, names: list[str]) -> DataFrame:
        """Edges with the columns that scatter wrote, laid out as they were; the greatest value wins if both ends wrote."""
        w = rows.groupBy(HOME, "ed_src", "ed_dst").agg(*[F.max(f"_edge_{c}").alias(f"_edge_{c}") for c in names]).withColumnsRenamed({"ed_src": "src", "ed_dst": "dst"})
        new = edges.join(w, [HOME, "src", "dst"], "left").select(*[F.coalesce(F.col(f"_edge_{c}"), F.col(c)).alias(c) if c in names else F.col(c) for c in edges.columns])
        return bucketed(new, self.placed.p, HOME, "edges", there=True)


def initial_state(placed: PlacedGraph, program: VertexProgram) -> DataFrame:
    v = prefixed(placed.graph.vertices, "", "id")
    values = program.init(lambda c: F.col(c))
    return v.select(*[c for c in v.columns if c not in values], *[x.alias(c) for c, x in values.items()])


def _plain(state: DataFrame) -> DataFrame:
    return state.drop("_ran", "_calls")


def run_sync(placed: PlacedGraph, program: VertexProgram, start: DataFrame | None = None, max_supersteps: int | None = 50, cache: bool = False, log_operations: bool = True) -> RunResult:
    """Supersteps until no vertex is active; max_supersteps may be None.

    With cache, the accumulator of a vertex is kept and gather skipped while it
    lasts; deltas are added to kept ones (all to a neighbour must be there, a
    missing one clears it), and those that aren't kept stay empty.

    A superstep writes the state and what scatter tells each vertex, both of
    vertex size; tables of steps before the last are deleted.
    """
    stage = _Stage(placed, program)
    state, edges = stored(initial_state(placed, program), "state"), stage.edges
    active = stored((start if start is not None else state).select("id").distinct(), "active")
    kept: DataFrame | None = None
    log, spent = RunLog(), []
    gathers, scatters = program.gather_nbrs is not Dir.NONE, program.scatter_nbrs is not Dir.NONE
    for step in count() if max_supersteps is None else range(max_supersteps):
        n_active = active.count()
        if not n_active:
            discard(*spent)
            return RunResult(_plain(state), edges, log, True, kept)
        acc = fresh = None
        if gathers:
            missing = active if kept is None else active.join(kept, "id", "left_anti")
            fresh = acc = stage.gathered(edges, _plain(state), missing)
            if cache:
                fresh = acc = stored(fresh, "acc")
            if kept is not None:
                acc = fresh.unionByName(kept.join(active, "id", "left_semi").withColumn("_calls", F.lit(0).cast("long")))
        before, state = state, stored(stage.applied(_plain(state), acc, active), "state")
        calls = (state.agg(F.sum("_calls")).first()[0] or 0) if log_operations and gathers else 0
        row = {"step": step, "active": n_active, "gather": calls, "apply": n_active, "scatter": 0}
        log.rows.append(row)
        discard(*spent)
        if not scatters:
            spent, active = [before], active.limit(0)
            continue
        rows, s = stage.scattered(edges, _plain(before), _plain(state.where("_ran")), _plain(state))
        signals = stored(stage.signalled(rows, s), "signals")
        if log_operations:
            row["scatter"] = signals.agg(F.sum("_heard")).first()[0] or 0
        if s.edge:
            edges = stage.with_edges(edges, rows, list(s.edge))
        spent = [before, active]
        if cache and gathers:
            whole = fresh.drop("_calls") if kept is None else kept.unionByName(fresh.drop("_calls"))
            spent += [kept, fresh]
            kept = stored(_after_deltas(whole, signals, program), "cache")
        active = signals.where("_woken").select("id")
        active._stored_at = signals._stored_at
    done = active.isEmpty()
    return RunResult(_plain(state), edges, log, done, kept, active=active)


def _after_deltas(kept: DataFrame, signals: DataFrame, program: VertexProgram) -> DataFrame:
    """Kept accumulators with the deltas of those that heard from a neighbour, less those that missed one."""
    names = list(program.combine)
    told = signals.where("_heard > 0")
    if f"_delta_{names[0]}" not in signals.columns:
        return kept.join(told.select("id"), "id", "left_anti")
    j = kept.join(told.select("id", "_all", *[f"_delta_{c}" for c in names]), "id", "left").where("_all is null or _all")
    return j.select("id", *[F.when(F.col("_all"), ALGEBRA[program.combine[c]][2](F.col(c), F.col(f"_delta_{c}"))).otherwise(F.col(c)).alias(c) for c in names])


def audit_cache(placed: PlacedGraph, program: VertexProgram, result: RunResult, digits: int = 9) -> DataFrame:
    """Kept accumulators that a fresh gather contradicts."""
    stage = _Stage(placed, program)
    fresh = stage.gathered(result.edges, result.vertices, result.cache).drop("_calls")

    def rounded(df: DataFrame) -> DataFrame:
        return df.select("id", *[F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes if c != "id"])

    return rounded(result.cache).exceptAll(rounded(fresh))


def _masters(placed: PlacedGraph) -> DataFrame:
    return placed.routing.where("is_master").select("id", "part")


IDLE, GATHER, APPLY, SCATTER = 0, 1, 2, 3
#: Ticks after which the record of runs is written, so that plans stay small.
RECORDED = 8


def _priority(policy: str | Callable, seed: int, tick: int) -> list:
    """The local scheduler's order: random (anew each tick), fixed (one random order), id, fifo (wanted for longest first), or a function of the state, greatest first."""
    if callable(policy):
        return [F.desc("_rank"), F.col("id")]
    if policy == "fifo":
        return [F.col("since"), F.col("id")]
    if policy == "id":
        return [F.col("id")]
    return [md5_32(F.concat_ws("|", "id", F.lit(f"{seed}:{tick}" if policy == "random" else str(seed)))), F.col("id")]


def run_async(placed: PlacedGraph, program: VertexProgram, start: DataFrame | None = None, width: int = 8, seed: int = 0, max_ticks: int | None = 200, policy: str | Callable = "random", observe: Callable[[DataFrame], dict] | None = None, waits: bool = False, cache: bool = False) -> RunResult:
    """Asynchronous ticks: at most `width` vertices of each part start in a tick, by the policy's order.

    A vertex gathers in one tick, applies in the next and scatters in a third;
    what others commit meanwhile is seen or missed as it falls. One that is
    activated while it runs, runs again. observe adds measures of the state to
    each tick's log. With waits, a vertex sits out half of the ticks by a hash,
    so that neighbours don't stay in step for ever. Without max_ticks, ticks
    go on until no vertex is wanted. With cache, accumulators are kept and
    deltas added as in run_sync: those of a tick go to accumulators that stood
    before it, as the sums gathered in it have seen the change already.
    """
    stage = _Stage(placed, program)
    state, edges = stored(initial_state(placed, program), "state"), stage.edges
    names = list(program.combine)
    begin = (start if start is not None else state).select("id").distinct().withColumn("_s", F.lit(True))
    control = state.select("id").join(_masters(placed), "id", "left").select("id", F.coalesce("part", F.lit(0)).alias("part")).join(begin, "id", "left")
    control = stored(control.select("id", "part", F.lit(IDLE).alias("phase"), F.coalesce("_s", F.lit(False)).alias("wanted"), F.lit(0).alias("since")), "control")
    held = None  # accumulators and states before apply of vertices in flight
    before = kept = None
    log, runs, unrecorded = RunLog(), None, []
    for tick in count() if max_ticks is None else range(max_ticks):
        ready = (F.col("phase") == IDLE) & F.col("wanted")
        if waits:
            ready = ready & (md5_32(F.concat_ws("|", "id", F.lit(f"{seed}:{tick}:waits"))) % 2 == 0)
        ranked = control.withColumn("_ready", ready)
        if callable(policy):
            ranked = ranked.join(prefixed(state, "me_", "id").select("id", policy(access("me_")).alias("_rank")), "id")
        rank = F.row_number().over(Window.partitionBy("part", "_ready").orderBy(*_priority(policy, seed, tick)))
        starts = F.col("_ready") & (F.col("_r") <= width)
        old_control, control = control, stored(ranked.withColumn("_r", rank).select("id", "part", F.when(starts, GATHER).otherwise(F.col("phase")).alias("phase"), F.when(starts, False).otherwise(F.col("wanted")).alias("wanted"), "since"), "control")
        counts = {r["phase"]: r["n"] for r in control.groupBy("phase").agg(F.count("*").alias("n")).collect()}
        if not any(counts.get(k) for k in (GATHER, APPLY, SCATTER)) and not (waits and control.where("wanted").count()):
            return RunResult(state, edges, log, True, kept, runs)
        in_phase = {k: control.where(F.col("phase") == k).select("id") for k in (GATHER, APPLY, SCATTER)}
        row = {"tick": tick, "apply": counts.get(APPLY, 0), "gather": 0, "scatter": 0, "started": counts.get(GATHER, 0)}
        woken, spent = None, [old_control, held, before]
        unrecorded.append(control)
        if counts.get(SCATTER) and program.scatter_nbrs is not Dir.NONE:
            moved = state.join(in_phase[SCATTER], "id", "left_semi")
            rows, s = stage.scattered(edges, before.join(in_phase[SCATTER], "id", "left_semi"), moved, state)
            signals = stored(stage.signalled(rows, s), "signals")
            row["scatter"] = signals.agg(F.sum("_heard")).first()[0] or 0
            if s.edge:
                edges = stage.with_edges(edges, rows, list(s.edge))
            if kept is not None:
                spent.append(kept)
                kept = stored(_after_deltas(kept, signals, program), "cache")
            woken = signals.where("_woken").select("id", F.lit(True).alias("_w"))
            spent.append(signals)
        next_before, new_state = None, state
        if counts.get(APPLY):
            next_before = stored(state.join(in_phase[APPLY], "id", "left_semi"), "before")
            new_state = stored(_plain(stage.applied(state, held if names else None, in_phase[APPLY])), "state")
            spent.append(state)
        next_held = None
        if counts.get(GATHER) and names:
            missing = in_phase[GATHER] if kept is None else in_phase[GATHER].join(kept, "id", "left_anti")
            fresh = stored(stage.gathered(edges, state, missing), "acc")
            row["gather"] = fresh.agg(F.sum("_calls")).first()[0] or 0
            next_held = fresh.drop("_calls")
            next_held._stored_at = fresh._stored_at
            if cache:
                known = kept.join(in_phase[GATHER], "id", "left_semi") if kept is not None else next_held.limit(0)
                held_now = stored(next_held.unionByName(known), "held")
                spent += [kept, fresh]
                kept = stored(next_held if kept is None else kept.unionByName(next_held), "cache")
                next_held = held_now
        log_rows = in_phase[GATHER].withColumn("tick", F.lit(tick))
        runs = log_rows if runs is None else runs.unionByName(log_rows)
        state, before = new_state, next_before if next_before is not None else state.limit(0)
        held = next_held if next_held is not None else (state.limit(0).select("id", *[F.lit(None).alias(c) for c in names]) if names else None)
        after = control.select("id", "part", F.when(F.col("phase") == SCATTER, IDLE).when(F.col("phase") > IDLE, F.col("phase") + 1).otherwise(IDLE).alias("phase"), "wanted", "since")
        if woken is not None:
            after = after.join(woken, "id", "left").select("id", "part", "phase", (F.col("wanted") | F.coalesce("_w", F.lit(False))).alias("wanted"), F.when(~F.col("wanted") & F.col("_w"), tick + 1).otherwise(F.col("since")).alias("since"))
        control = stored(after, "control")
        if len(unrecorded) == RECORDED:
            runs = stored(runs, "runs")
            spent, unrecorded = spent + unrecorded, []
        discard(*[t for t in spent if t is not state and t is not before and t is not held and t is not kept])
        log.rows.append(row | (observe(state) if observe else {}))
    return RunResult(state, edges, log, False, kept, runs)


def run_async_serial(placed: PlacedGraph, program: VertexProgram, start: DataFrame | None = None, width: int = 64, seed: int = 0, max_ticks: int | None = 400, protocol: str = "all_forks", observe: Callable[[DataFrame], dict] | None = None) -> RunResult:
    """Serializable ticks. Each edge has a fork, which one end holds the claim to.

    all_forks: a hungry vertex asks for all its forks at once and runs if every
    neighbour is idle or has the weaker claim; each part answers for its own
    edges, and the vertex runs if all its parts agree. After a run its claims
    pass to the neighbours, so each gets its turn. ordered: a hungry vertex
    takes one more fork a tick, in a total order, so hubs wait longest.
    """
    stage = _Stage(placed, program)
    state, edges = stored(initial_state(placed, program), "state"), stage.edges
    forks = stored(edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), "part").where("a <> b").dropDuplicates(["a", "b"]).withColumn("claim", F.col("a")), "forks")
    control = state.select("id").join(_masters(placed), "id", "left").select("id", F.coalesce("part", F.lit(0)).alias("part"))
    control = stored(control, "control")
    active = stored((start if start is not None else state).select("id").distinct(), "active")
    got = stored(active.limit(0).select("id", F.lit(0).alias("taken")), "taken")
    log, runs = RunLog(), None
    names = list(program.combine)
    for tick in count() if max_ticks is None else range(max_ticks):
        n_active = active.count()
        if not n_active:
            return RunResult(state, edges, log, True, None, runs)
        rank = F.row_number().over(Window.partitionBy("part").orderBy(md5_32(F.concat_ws("|", "id", F.lit(str(seed)))), "id"))
        hungry = stored(active.join(control, "id").withColumn("_r", rank).where(F.col("_r") <= width).select("id", F.lit(True).alias("h")), "hungry")
        both = forks.join(hungry.withColumnsRenamed({"id": "a", "h": "ha"}), "a", "left").join(hungry.withColumnsRenamed({"id": "b", "h": "hb"}), "b", "left")
        sides = both.select(F.explode(F.array(F.struct(F.col("a").alias("id"), F.col("b").alias("other"), F.col("ha").alias("me"), F.col("hb").alias("they")), F.struct(F.col("b").alias("id"), F.col("a").alias("other"), F.col("hb").alias("me"), F.col("ha").alias("they")))).alias("x"), "part", "claim").select("x.*", "part", "claim").where("me")
        wins = F.coalesce(F.col("they"), F.lit(False)) == F.lit(False)
        local = sides.groupBy("part", "id").agg(F.bool_and(wins | (F.col("claim") == F.col("id"))).alias("ok"), F.count("*").alias("d"))
        agreed = local.groupBy("id").agg(F.bool_and("ok").alias("ok"), F.sum("d").alias("d"))
        if protocol == "ordered":
            # one fork a tick: a vertex is ready only after as many ticks as it has neighbours
            waited = hungry.join(got, "id", "left").select("id", (F.coalesce("taken", F.lit(0)) + 1).alias("taken"))
            got = stored(waited, "taken")
            ready = hungry.join(agreed, "id", "left").join(got, "id").where("coalesce(ok, true) and taken >= coalesce(d, 0)")
        else:
            ready = hungry.join(agreed, "id", "left").where("coalesce(ok, true)")
        eaters = stored(ready.select("id"), "eaters")
        n_run = eaters.count()
        row = {"tick": tick, "active": n_active, "apply": n_run, "gather": 0, "scatter": 0}
        acc = acc_table = None
        if names:
            acc = acc_table = stored(stage.gathered(edges, state, eaters), "acc")
            row["gather"] = acc.agg(F.sum("_calls")).first()[0] or 0
        before, state = state, stored(_plain(stage.applied(state, acc, eaters)), "state")
        left = active.join(eaters, "id", "left_anti")
        spent = [before, active, hungry, acc_table]
        if program.scatter_nbrs is not Dir.NONE:
            rows, s = stage.scattered(edges, before.join(eaters, "id", "left_semi"), state.join(eaters, "id", "left_semi"), state)
            signals = stored(stage.signalled(rows, s), "signals")
            row["scatter"] = signals.agg(F.sum("_heard")).first()[0] or 0
            if s.edge:
                edges = stage.with_edges(edges, rows, list(s.edge))
            left = left.unionByName(signals.where("_woken").select("id")).distinct()
            spent.append(signals)
        active = stored(left, "active")
        ran = eaters.withColumn("_x", F.lit(True))
        spent.append(forks)
        forks = stored(forks.join(ran.withColumnsRenamed({"id": "a", "_x": "xa"}), "a", "left").join(ran.withColumnsRenamed({"id": "b", "_x": "xb"}), "b", "left").select("a", "b", "part", F.when(F.col("xa"), F.col("b")).when(F.col("xb"), F.col("a")).otherwise(F.col("claim")).alias("claim")), "forks")
        if protocol == "ordered":
            got = stored(got.join(eaters, "id", "left_anti"), "taken")
        step = eaters.withColumn("tick", F.lit(tick))
        runs = step if runs is None else runs.unionByName(step)
        if tick % RECORDED == RECORDED - 1:
            runs = stored(runs, "runs")
        discard(*spent)
        log.rows.append(row | (observe(state) if observe else {}))
    return RunResult(state, edges, log, False, None, runs)


def overlapping_neighbours(runs: DataFrame, edges: DataFrame, ticks: int = 1) -> DataFrame:
    """Pairs of neighbours whose runs (of so many ticks) overlap: none under a serializable engine."""
    r1, r2 = runs.alias("r1"), runs.alias("r2")
    e = edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    return e.join(r1, F.expr("a = r1.id")).join(r2, F.expr(f"b = r2.id and abs(r1.tick - r2.tick) < {ticks}")).select("a", "b", F.col("r1.tick").alias("tick_a"), F.col("r2.tick").alias("tick_b"))


def run(placed: PlacedGraph, program: VertexProgram, engine: str = "auto", **options) -> RunResult:
    """auto: synchronous for sums and minima, serializable where the accumulator is a set."""
    if engine == "auto":
        engine = "async_serial" if any(a == "union_set" for a in program.combine.values()) else "sync"
    return {"sync": run_sync, "async": run_async, "async_serial": run_async_serial}[engine](placed, program, **options)
