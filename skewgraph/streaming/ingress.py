"""Streaming ingress: placement of edge streams, windows over events, keyed state."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..operators.greedy import Loader
from ..operators.placement import hashed


def event_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def star_edges(events: DataFrame) -> DataFrame:
    """Edges user to event type of an event stream or table, with the event time."""
    return events.select(F.concat(F.lit("U:"), F.col("user_id").cast("string")).alias("src"), F.concat(F.lit("E:"), F.col("event_type")).alias("dst"), "ts")


def place_random(edges: DataFrame, p: int, family: str = "md5") -> DataFrame:
    """Random placement needs no state, so a stream is placed by one projection."""
    return edges.withColumn("part", hashed(F.concat_ws("|", "src", "dst"), p, family))


def distinct_edges(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    return edges.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["src", "dst"])


def degree_windows(edges: DataFrame, length: str = "1 hour", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Edges of each source in tumbling (or sliding) windows."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    out = edges.withWatermark("ts", delay).groupBy(w.alias("w"), "src").agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "src", "n")


def sessions(edges: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    out = edges.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "src").agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "src", "n")


def join_vertices(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Stream-static join: the source's columns beside each edge."""
    return edges.join(vertices.withColumnRenamed("id", "src"), "src")


def followed_within(left: DataFrame, right: DataFrame, minutes: int = 60, delay: str = "1 hour") -> DataFrame:
    """Stream-stream join: events of right by the same user within so many minutes after one of left."""
    a = left.withWatermark("ts", delay).select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("e1"))
    b = right.withWatermark("ts", delay).select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("e2"))
    return a.join(b, F.expr(f"u1 = u2 and t2 > t1 and t2 <= t1 + interval {minutes} minutes"))


class GreedyLoader(StatefulProcessor):
    """Oblivious greedy placement of a stream: one state for each loader, kept over batches."""

    def __init__(self, p: int) -> None:
        self.p = p

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.machines = handle.getMapState("machines", "id string", "bits string, seen long")
        self.loads = handle.getValueState("loads", "loads array<long>")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        loader = Loader(self.p)
        if self.loads.exists():
            loader.loads = list(self.loads.get()[0])
        for df in rows:
            out = []
            for src, dst in zip(df["src"], df["dst"]):
                for v in (src, dst):
                    if v not in loader.known and self.machines.containsKey((v,)):
                        bits, seen = self.machines.getValue((v,))
                        loader.known[v] = [int(bits), -int(seen)]
                out += loader.take((src,), (dst,))
            yield df.assign(part=out)[["src", "dst", "part"]]
        for v, (bits, left) in loader.known.items():
            self.machines.updateValue((v,), (str(bits), -left))
        self.loads.update((loader.loads,))

    def close(self) -> None:
        pass


def place_greedy(edges: DataFrame, p: int, loaders: int = 4) -> DataFrame:
    """Greedy placement of an edge stream (or table) by keyed state: src, dst, part."""
    keyed = edges.select("src", "dst", F.pmod(F.xxhash64(F.lit(7), "src", "dst"), F.lit(loaders)).cast("int").alias("loader"))
    return keyed.groupBy("loader").transformWithStateInPandas(GreedyLoader(p), "src string, dst string, part int", "append", "none")


class RunningSum(StatefulProcessor):
    """A cached accumulator as keyed state: adds the values of each batch and emits the new sum."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.total = handle.getValueState("total", "total double, n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        total, n = self.total.get() if self.total.exists() else (0.0, 0)
        for df in rows:
            total, n = total + float(df["value"].sum()), n + len(df)
        self.total.update((total, n))
        yield pd.DataFrame({"id": [str(key[0])], "total": [total], "n": [n]})

    def close(self) -> None:
        pass


def running_sums(values: DataFrame) -> DataFrame:
    """values: id, value. Output mode update."""
    return values.groupBy("id").transformWithStateInPandas(RunningSum(), "id string, total double, n long", "update", "none")


def run_to_parquet(df: DataFrame, path: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Run what is available and stop; a restart with the same checkpoint goes on after it."""
    q = df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def coordinated_batches(edges: DataFrame, p: int, path: str, checkpoint: str, loaders: int = 4) -> StreamingQuery:
    """Coordinated greedy over micro-batches: loaders start each batch from the machines that all earlier ones gave.

    A batch owns the folder of its number and overwrites it, so one that is
    played again leaves its edges once. After a restart, the loaders' table is
    made again from what earlier batches have written.
    """
    from ..operators import greedy
    from ..operators.storage import stored

    held: dict[str, object] = {"after": None}

    def place(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        if held["after"] != number - 1:
            written = spark.read.parquet(path).where(F.col("batch") < number) if number else None
            held["known"] = None if written is None else stored(greedy.machine_bits(written, p), "machines")
            held["loads"] = [0] * p if written is None else greedy.loads_of(written, p)
        fresh = batch.select("src", "dst").distinct()
        done = greedy.place_batch(greedy.dealt_to(fresh, loaders), p, held["known"], held["loads"]).select("src", "dst", "part")
        done.write.mode("overwrite").parquet(f"{path}/batch={number}")
        held["known"] = stored(greedy.machine_bits(done, p, held["known"]), "machines")
        held["loads"] = [a + b for a, b in zip(held["loads"], greedy.loads_of(done, p))]
        held["after"] = number

    q = edges.writeStream.foreachBatch(place).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q
