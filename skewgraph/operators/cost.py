"""What the three abstractions cost: network rows and bytes, work per machine, traces of runs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .engine import RunResult
from .graph import PropertyGraph
from .placement import PlacedGraph, ghosts, hashed, replication_factor, with_owners

#: Default record sizes in bytes: an 8-byte value and an 8-byte id.
BYTES = 16


def comm_rows(graph: PropertyGraph, owners: DataFrame, placed_edges: DataFrame) -> DataFrame:
    """abstraction, n_rows of one iteration in which every vertex is active.

    Messages: one for each machine and remote target with the combiner, one for
    each cut edge without. Scope: a refresh of every ghost. Edge-factored: one
    accumulator and one vertex record for every mirror.
    """
    e = with_owners(graph.edges, owners).where("src_owner <> dst_owner")
    messages = e.select("src_owner", "dst").distinct().agg(F.count("*").alias("n_rows")).withColumn("abstraction", F.lit("messaging"))
    plain = e.agg(F.count("*").alias("n_rows")).withColumn("abstraction", F.lit("messaging without combiner"))
    scope = ghosts(graph.edges, owners).agg(F.count("*").alias("n_rows")).withColumn("abstraction", F.lit("scope"))
    gas = replication_factor(placed_edges).select((2 * (F.col("n_replicas") - F.col("n_vertices"))).alias("n_rows")).withColumn("abstraction", F.lit("gas"))
    return messages.unionByName(plain).unionByName(scope).unionByName(gas).select("abstraction", "n_rows")


def comm_bytes(rows: DataFrame, vertex: int = BYTES, message: int = BYTES, accumulator: int = BYTES) -> DataFrame:
    size = F.when(F.col("abstraction").startswith("messaging"), message).when(F.col("abstraction") == "scope", vertex).otherwise((vertex + accumulator) / 2)
    return rows.withColumn("n_bytes", (F.col("n_rows") * size).cast("long"))


def work_by_machine(graph: PropertyGraph, owners: DataFrame, placed_edges: DataFrame, p: int) -> DataFrame:
    """abstraction, machine, work: out-edges of owned vertices, in-edges of owned vertices, or placed edges."""
    e = with_owners(graph.edges, owners)
    every = graph.edges.sparkSession.range(p).select(F.col("id").cast("int").alias("machine"))
    parts = (("messaging", e.select(F.col("src_owner").alias("machine"))), ("scope", e.select(F.col("dst_owner").alias("machine"))), ("gas", placed_edges.select(F.col("part").alias("machine"))))
    out = None
    for name, rows in parts:
        t = every.join(rows.groupBy("machine").agg(F.count("*").alias("work")), "machine", "left").select(F.lit(name).alias("abstraction"), "machine", F.coalesce("work", F.lit(0).cast("long")).alias("work"))
        out = t if out is None else out.unionByName(t)
    return out


def work_imbalance(work: DataFrame) -> DataFrame:
    return work.groupBy("abstraction").agg(F.stddev_pop("work").alias("work_stddev"), F.max("work").alias("max_work"), F.sum("work").alias("total_work"))


def sequential_path(graph: PropertyGraph, placed_edges: DataFrame) -> DataFrame:
    """The most edges that one task must take for one vertex: what splitting hubs avoids."""
    out = graph.edges.groupBy("src").count().agg(F.max("count").alias("messaging"))
    into = graph.edges.groupBy("dst").count().agg(F.max("count").alias("scope"))
    ends = placed_edges.select(F.col("src").alias("id"), "part").unionByName(placed_edges.select(F.col("dst").alias("id"), "part"))
    gas = ends.groupBy("id", "part").count().agg(F.max("count").alias("gas"))
    return out.join(into).join(gas)


def three_ways(graph: PropertyGraph, p: int, family: str = "md5") -> tuple[DataFrame, DataFrame]:
    """Owners (id, owner) by hash and edges placed by hash."""
    owners = graph.vertices.select("id", hashed(F.col("id"), p, family).alias("owner"))
    placed = graph.edges.withColumn("part", hashed(F.concat_ws("|", "src", "dst"), p, family))
    return owners, placed


def timed(f: Callable[[], object]) -> tuple[object, float]:
    began = time.perf_counter()
    return f(), time.perf_counter() - began


def fit_line(points: DataFrame, x: str, y: str) -> DataFrame:
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))


def break_even(load_extra: float, saving: float) -> float:
    """Iterations after which a slower placement has paid for itself."""
    return float("inf") if saving <= 0 else load_extra / saving


def cache_gain(plain: RunResult, cached: RunResult) -> float:
    """Share of gather calls that caching saved."""
    n = plain.log.total("gather")
    return 0.0 if not n else 1 - cached.log.total("gather") / n


def operations(result: RunResult) -> dict[str, int]:
    return {k: result.log.total(k) for k in ("gather", "apply", "scatter")}


def operations_ratio(a: RunResult, b: RunResult) -> float:
    """User operations of one run over those of another."""
    return sum(operations(a).values()) / max(1, sum(operations(b).values()))


def parallelism(result: RunResult) -> list[int]:
    return [r.get("apply", 0) for r in result.log.rows]


def tail_share(ticks: list[float], healthy: list[float], from_share: float = 0.99) -> float:
    """Share of the run's time spent on the last part of the edges, from the first moment that this share is healthy."""
    if not ticks:
        return 0.0
    reached = next((t for t, h in zip(ticks, healthy) if h >= from_share), ticks[-1])
    return (ticks[-1] - reached) / (ticks[-1] - ticks[0]) if ticks[-1] > ticks[0] else 0.0


def coloring_health(edges: DataFrame, colors: DataFrame) -> DataFrame:
    """Share of edges whose ends differ in colour."""
    c = colors.select("id", "color")
    e = edges.where("src <> dst").join(c.withColumnsRenamed({"id": "src", "color": "cs"}), "src").join(c.withColumnsRenamed({"id": "dst", "color": "cd"}), "dst")
    return e.agg(F.avg((F.col("cs") != F.col("cd")).cast("double")).alias("healthy"))


def rank_error(ranks: DataFrame, exact: DataFrame) -> DataFrame:
    j = ranks.select("id", "rank").join(exact.select("id", F.col("rank").alias("exact")), "id")
    d = F.abs(F.col("rank") - F.col("exact"))
    return j.agg(F.sum(d).alias("l1"), F.max(d).alias("linf"))


def theory_gap(placed_edges: DataFrame, p: int) -> DataFrame:
    """Observed replication of a placement beside what random placement is expected to give for the same degrees."""
    from .graph import degrees
    from .placement import expected_replication

    return replication_factor(placed_edges).join(expected_replication(degrees(placed_edges), p)).select("replication", "expected", (F.col("replication") / F.col("expected")).alias("ratio"))


def mirrors_of(placed: PlacedGraph) -> DataFrame:
    return placed.routing.where("not is_master").agg(F.count("*").alias("n_mirrors"))
