"""Connected components by alternating star contractions, natively distributed.

Each half-round sends every vertex to the least vertex it sees: first the
larger neighbours of each vertex, then the vertex and its smaller neighbours.
Edges never grow in number, hubs are pre-aggregated by the partial minimum, and
no group is gathered in one place. Rounds end in a table of the shared folder.
A caller may give a number of edges up to which one task does the whole, without
rounds.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import discard, stored


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    moved = edges.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def least_reachable(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct ends of edges, and the least end that each reaches."""
    ids, at = np.unique(np.concatenate((u, v)), return_inverse=True)
    label, a, b = np.arange(len(ids)), at[: len(u)], at[len(u) :]
    while len(a):
        # the greater root of an edge goes below the lesser, so roots that have edges at least halve
        x, y = label[a], label[b]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while not np.array_equal(label, up := label[label]):
            label = up
        apart = label[a] != label[b]
        a, b = a[apart], b[apart]
    return ids, ids[label]


def _in_one_task(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in bs if b.num_rows]
    if held:
        ids, least = least_reachable(*(np.concatenate(x) for x in zip(*held)))
        for i in range(0, len(ids), 10_000):
            yield pa.RecordBatch.from_pydict({"id": ids[i : i + 10_000], "component": least[i : i + 10_000]})


def connected_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int | None = None, local_edges: int = 0) -> DataFrame:
    """id, component (least id reachable) of every vertex that has an edge to another.

    Loops and edges with a null end link nothing. An empty table gives an empty one.
    Rounds go on until nothing changes; a given max_rounds that is too small raises an error.
    Up to local_edges edges (repeated ones count again) take one task, of about 100 bytes an edge, and no rounds.
    """
    greater, lesser = F.greatest(src, dst).cast("long"), F.least(src, dst).cast("long")
    linking = edges.where(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col(src) != F.col(dst))).select(greater.alias("u"), lesser.alias("v"))
    if local_edges and linking.count() <= local_edges:
        return linking.coalesce(1).mapInArrow(_in_one_task, "id long, component long")
    current = stored(linking.distinct(), "edges")
    before = None
    for done in count():
        mark = current.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if before == mark:
            break
        if done == max_rounds:
            raise RuntimeError(f"components have not converged in {max_rounds} rounds")
        before = mark
        spent, current = current, stored(_small_star(_large_star(current)), "edges")
        discard(spent)
    labelled = current.select(F.col("u").alias("id"), F.col("v").alias("component"))
    roots = labelled.select(F.col("component").alias("id"), "component").distinct()
    return labelled.unionByName(roots)
