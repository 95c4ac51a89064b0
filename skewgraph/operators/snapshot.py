"""Snapshots of a running program: versioned Parquet folders and a manifest, and resuming from the last."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession

from .engine import RunResult, run_sync
from .graph import PropertyGraph
from .placement import PlacedGraph
from .program import VertexProgram


def save_snapshot(folder: str, step: int, vertices: DataFrame, edges: DataFrame, active: DataFrame | None = None) -> None:
    """Write one version; the manifest row is last, so a version without it is not whole."""
    vertices.write.mode("overwrite").parquet(f"{folder}/step={step}/vertices")
    edges.write.mode("overwrite").parquet(f"{folder}/step={step}/edges")
    if active is not None:
        active.write.mode("overwrite").parquet(f"{folder}/step={step}/active")
    spark = vertices.sparkSession
    row = json.dumps({"step": step, "active": active is not None})
    spark.createDataFrame([(row,)], "value string").coalesce(1).write.mode("append").text(f"{folder}/manifest")


def last_snapshot(spark: SparkSession, folder: str) -> tuple[int, DataFrame, DataFrame, DataFrame | None] | None:
    """(step, vertices, edges, active) of the latest whole version."""
    try:
        rows = [json.loads(r.value) for r in spark.read.text(f"{folder}/manifest").collect()]
    except Exception as e:  # the folder doesn't exist yet
        if "PATH_NOT_FOUND" in str(e):
            return None
        raise
    if not rows:
        return None
    row = max(rows, key=lambda r: r["step"])
    at = f"{folder}/step={row['step']}"
    return row["step"], spark.read.parquet(f"{at}/vertices"), spark.read.parquet(f"{at}/edges"), spark.read.parquet(f"{at}/active") if row["active"] else None


def run_with_snapshots(placed: PlacedGraph, program: VertexProgram, folder: str, max_supersteps: int, every: int = 5, start: DataFrame | None = None, stop_after: int | None = None) -> RunResult:
    """run_sync in legs of `every` supersteps with a snapshot after each; a second call goes on from the last. stop_after ends early, as a failure would."""
    spark = placed.graph.edges.sparkSession
    found = last_snapshot(spark, folder)
    done, vertices, edges, active = (0, placed.graph.vertices, placed.graph.edges, start) if found is None else found
    resumed = found is not None
    while True:
        first_init = program.init
        leg = VertexProgram(**{**program.__dict__, "init": (lambda v: {}) if resumed else first_init})
        at = PlacedGraph(PropertyGraph(vertices, edges), placed.routing, placed.p)
        n = min(every, max_supersteps - done)
        result = run_sync(at, leg, start=active, max_supersteps=max(n, 0), log_operations=False)
        done += n
        if result.converged or done >= max_supersteps:
            return result
        save_snapshot(folder, done, result.vertices, result.edges, result.active)
        done, vertices, edges, active = last_snapshot(spark, folder)
        resumed = True
        if stop_after is not None and done >= stop_after:
            return result
