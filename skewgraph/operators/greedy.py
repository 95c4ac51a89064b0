"""Greedy vertex-cuts: edge by edge, each to the machine that adds the fewest replicas.

A Loader keeps, for each vertex it has met, the machines that hold it as the
bits of a number, and every machine's load. It prefers a machine that has both
ends, then one of the end with more edges to come, then any that has one end,
then any at all, and takes the least loaded of those. One loader over all edges
is the sequential method; loaders that know nothing of each other are the
oblivious one; loaders that exchange what they know after every batch are the
coordinated one. A cap on loads (slack times the mean) may be enforced; the
edge then goes to the machine with most room. Loaders that share machines share
the room that is left: each gets whole places in proportion to its edges, which
add up to the room, so no batch can overfill a machine.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from .graph import PropertyGraph
from .storage import stored


class Loader:
    #: Sets of machines whose members are kept at most.
    SETS = 1 << 16

    def __init__(self, p: int, limits: list[float] | None = None, step: float = 1) -> None:
        """limits: the load that each machine may reach here; step: by how much an edge lessens what its ends have to come."""
        self.p, self.limits, self.step = p, limits, step
        #: Of each vertex the bits of its machines, and the edges to come (less those met, where degrees are unknown).
        self.known: dict[object, list] = {}
        self.loads = [0] * p
        self._sets: dict[int, tuple[int, ...]] = {}

    def _members(self, machines: int) -> tuple[int, ...]:
        out = tuple(m for m in range(self.p) if machines >> m & 1)
        if len(self._sets) < self.SETS:
            self._sets[machines] = out
        return out

    def put(self, src: object, dst: object, left_src: float, left_dst: float) -> int:
        for v, left in ((src, left_src), (dst, left_dst)):
            self.known.setdefault(v, [0, 0])[1] = left
        return self.take((src,), (dst,))[0]

    def take(self, sources: Iterable, targets: Iterable) -> list[int]:
        """Machines of edges, one after the other."""
        known, sets, loads, limits, step, every = self.known, self._sets, self.loads, self.limits, self.step, (1 << self.p) - 1
        load, out = loads.__getitem__, []
        for src, dst in zip(sources, targets):
            if (x := known.get(src)) is None:
                x = known[src] = [0, 0]
            if (y := known.get(dst)) is None:
                y = known[dst] = [0, 0]
            a, b = x[0], y[0]
            wanted = a & b
            if not wanted:
                wanted = (a if x[1] >= y[1] else b) if a and b else a or b or every
            if wanted & wanted - 1:
                best = min(sets.get(wanted) or self._members(wanted), key=load)
            else:
                best = wanted.bit_length() - 1
            if limits is not None and loads[best] + 1 > limits[best]:
                best = max(range(self.p), key=lambda m: limits[m] - loads[m])
            bit = 1 << best
            x[0], y[0] = a | bit, b | bit
            x[1] -= step
            y[1] -= step
            loads[best] += 1
            out.append(best)
        return out


def edge_order(seed: int = 0) -> list[Column]:
    """A shuffled order that depends on the edges alone."""
    return [F.xxhash64(F.lit(seed), "src", "dst"), F.col("src"), F.col("dst")]


def _values(column) -> list:
    """Of an Arrow column; to_pylist() takes ten times as long."""
    return column.to_pylist() if column.null_count else column.to_numpy(zero_copy_only=False).tolist()


def dealt_to(edges: DataFrame, loaders: int, by: Column | None = None) -> DataFrame:
    return edges.withColumn("_loader", F.pmod(by if by is not None else F.xxhash64(F.lit(7), "src", "dst"), F.lit(loaders)).cast("int"))


def _touched(edges: DataFrame, *by: str) -> DataFrame:
    """(by, id, n): the vertices that each group's edges touch, and by how many ends."""
    return edges.select(*by, F.explode(F.array("src", "dst")).alias("id")).groupBy(*by, "id").agg(F.count("*").alias("n"))


def _with_state(touched: DataFrame, state: DataFrame) -> DataFrame:
    """Null is an id like others."""
    s = state.withColumnRenamed("id", "_id")
    return touched.join(s, touched["id"].eqNullSafe(s["_id"]), "left").drop("_id")


def _loaded(edges: DataFrame, vertices: DataFrame | None, p: int, loaders: int, loads: list[int], limits: Callable[[int], list[float]] | None, step: float, order: list[Column] | None) -> DataFrame:
    """Edges (with _loader) with part. vertices: _loader, id, _bits, _left of those that the loader's edges touch.

    A loader reads its vertices first and then its edges, so that no edge is joined with what is known of its ends.
    Numbers of bits come as a string: a column of arrays takes several times as long to Python and back, even if all are null.
    """
    columns = edges.columns
    out = StructType([*edges.drop("_loader").schema.fields, StructField("part", IntegerType())])
    rows = edges.withColumns({"_k": F.lit(1), "_bits": F.lit(None).cast("string"), "_left": F.lit(None).cast("double")})
    if vertices is not None:
        types = dict(edges.dtypes)
        rows = rows.unionByName(vertices.select(*[F.col("id").alias(c) if c == "src" else F.col(c) if c == "_loader" else F.lit(None).cast(types[c]).alias(c) for c in columns], F.lit(0).alias("_k"), F.array_join(F.col("_bits").cast("array<string>"), " ").alias("_bits"), "_left"))
    held = list(loads)

    def run(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        loader = Loader(p, None if limits is None else limits(TaskContext.get().partitionId()), step)
        loader.loads = list(held)
        for b in bs:
            n = _values(b.column("_k")).count(0)
            if n:
                for v, words, left in zip(_values(b.column("src").slice(0, n)), b.column("_bits").slice(0, n).to_pylist(), _values(b.column("_left").slice(0, n))):
                    loader.known[v] = [sum(int(w) << 62 * i for i, w in enumerate(words.split())) if words else 0, left]
            if n < b.num_rows:
                t = pa.Table.from_batches([b.slice(n)]).select(out.names[:-1])
                yield from t.append_column("part", pa.array(loader.take(_values(b.column("src").slice(n)), _values(b.column("dst").slice(n))), pa.int32())).to_batches()

    if order is None:
        # the hash leads, or every comparison would compute it anew
        first, *rest = edge_order()
        order = [F.when(F.col("_k") == 0, -(1 << 63)).otherwise(first), F.col("_k"), *rest]
    else:
        order = [F.col("_k"), *order]
    return rows.repartitionById(loaders, "_loader").sortWithinPartitions(*order).drop("_loader").mapInArrow(run, out)


def vertex_cut_greedy(graph: PropertyGraph, p: int, mode: str = "remaining", order: list[Column] | None = None, slack: float | None = None) -> PropertyGraph:
    """Sequential greedy: one loader, so one task; the reference for small graphs."""
    return vertex_cut_oblivious(graph, p, 1, mode, order, slack)


def vertex_cut_oblivious(graph: PropertyGraph, p: int, loaders: int = 8, mode: str = "remaining", order: list[Column] | None = None, slack: float | None = None, by: Column | None = None) -> PropertyGraph:
    """Each loader places its own share of the edges by its own knowledge: one pass, no exchange. `remaining`: edges still to come by the degrees; `seen`: fewer met so far count as more to come."""
    e = dealt_to(graph.edges, loaders, by)
    limits = vertices = None
    if slack is not None:
        per = {r["_loader"]: r["n"] for r in e.groupBy("_loader").agg(F.count("*").alias("n")).collect()}
        shares = room_shares([most(sum(per.values()), p, slack)] * p, [per.get(k, 0) for k in range(loaders)])
        limits = shares.__getitem__
    if mode == "remaining":
        touched = stored(_touched(e, "_loader"), "touched")
        degree = touched.groupBy("id").agg(F.sum("n").cast("double").alias("_left"))
        vertices = _with_state(touched.drop("n"), degree).withColumn("_bits", F.lit(None).cast("array<long>"))
    placed = _loaded(e, vertices, p, loaders, [0] * p, limits, loaders if mode == "remaining" else 1, order)
    return PropertyGraph(graph.vertices, placed.select(*graph.edges.columns, "part"))


def machine_bits(placed: DataFrame, p: int, known: DataFrame | None = None) -> DataFrame:
    """id, machines (of each vertex, as the bits of numbers of 62 each) and seen (its edges placed), added to what is known."""
    words = -(-p // 62)
    bit = [F.when(F.floor(F.col("part") / 62) == i, F.expr("shiftleft(1L, cast(part % 62 as int))")).otherwise(F.lit(0).cast("long")) for i in range(words)]
    ends = placed.select(F.explode(F.array("src", "dst")).alias("id"), "part").groupBy("id").agg(*[F.bit_or(b).alias(f"w{i}") for i, b in enumerate(bit)], F.count("*").alias("seen"))
    ends = ends.select("id", F.array(*[f"w{i}" for i in range(words)]).alias("machines"), "seen")
    if known is None:
        return ends
    both = ends.unionByName(known).groupBy("id").agg(*[F.bit_or(F.col("machines")[i]).alias(f"w{i}") for i in range(words)], F.sum("seen").alias("seen"))
    return both.select("id", F.array(*[f"w{i}" for i in range(words)]).alias("machines"), "seen")


def most(n: int, p: int, slack: float) -> int:
    """Edges that a machine may hold: slack times the mean, and never so few that n don't fit."""
    return max(-(-n // p), int(slack * n / p))


def room_shares(room: list[int], counts: list[int]) -> list[list[int]]:
    """For each loader the places that it gets on each machine: in proportion to its edges, whole, and adding up to the machine's room."""
    total, at, out = max(1, sum(counts)), 0, []
    for n in counts:
        # machines round at evenly spread offsets, so that a loader's places add up to its share as well
        out.append([int(r * (at + n) / total + m / len(room)) - int(r * at / total + m / len(room)) for m, r in enumerate(room)])
        at += n
    return out


def loads_of(placed: DataFrame, p: int) -> list[int]:
    loads = [0] * p
    for row in placed.groupBy("part").count().collect():
        loads[row["part"]] = row["count"]
    return loads


def place_batch(batch: DataFrame, p: int, known: DataFrame | None, loads: list[int], degree: DataFrame | None = None, cap: float | None = None, touched: DataFrame | None = None) -> DataFrame:
    """Place edges (src, dst, _loader and others) by loaders that start from the shared table; stored. degree: id, degree, by which edges to come are counted; without it, fewer met count as more to come.

    A loader gets the machines of the vertices that its edges touch, and no more.
    """
    per = {r["_loader"]: r["n"] for r in batch.groupBy("_loader").agg(F.count("*").alias("n")).collect()}
    n_loaders = int(max(per, default=0) + 1)
    shares = None if cap is None else room_shares([max(0, int(cap) - x) for x in loads], [per.get(k, 0) for k in range(n_loaders)])
    vertices = None
    if known is not None or degree is not None:
        vertices = touched if touched is not None else _touched(batch, "_loader").drop("n")
        if degree is not None:
            vertices = _with_state(vertices, degree)
        if known is not None:
            vertices = _with_state(vertices, known)
        met = F.coalesce("seen", F.lit(0)) if known is not None else F.lit(0)
        left = F.col("degree") - met if degree is not None else -met / n_loaders
        vertices = vertices.select("_loader", "id", (F.col("machines") if known is not None else F.lit(None).cast("array<long>")).alias("_bits"), left.cast("double").alias("_left"))
    limits = None if shares is None else lambda k: [a + b for a, b in zip(loads, shares[k])]
    return stored(_loaded(batch, vertices, p, n_loaders, loads, limits, n_loaders if degree is not None else 1, None), "batch")


def vertex_cut_coordinated(graph: PropertyGraph, p: int, loaders: int = 8, batches: int = 4, mode: str = "remaining", slack: float | None = None) -> PropertyGraph:
    """Loaders share a table of the machines of each vertex, refreshed after every batch.

    With one batch this is the oblivious method; with one loader, one edge after
    the other, the sequential.
    """
    given = graph.edges if hasattr(graph.edges, "_stored_at") else stored(graph.edges, "edges")
    e = dealt_to(given.withColumn("_batch", F.pmod(F.xxhash64(F.lit(11), "src", "dst"), F.lit(batches)).cast("int")), loaders)
    cap = None if slack is None else most(e.count(), p, slack)
    touched = stored(_touched(e, "_batch", "_loader"), "touched")
    degree = stored(touched.groupBy("id").agg(F.sum("n").alias("degree")), "degree") if mode == "remaining" else None
    known, placed, loads = None, None, [0] * p
    for k in range(batches):
        here = F.col("_batch") == k
        done = place_batch(e.where(here).drop("_batch"), p, known, loads, degree, cap, touched.where(here).select("_loader", "id")).select(*graph.edges.columns, "part")
        placed = done if placed is None else placed.unionByName(done)
        if k + 1 < batches:
            loads = [a + b for a, b in zip(loads, loads_of(done, p))]
            known = stored(machine_bits(done, p, known), "machines")
    return PropertyGraph(graph.vertices, placed)
