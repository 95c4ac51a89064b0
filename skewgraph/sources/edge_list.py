"""Reading edge lists and writing placed graphs; format("edge_list") as a Python data source."""

from __future__ import annotations

import io
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.graph import PropertyGraph


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, src: str = "src", dst: str = "dst", separator: str = "\t") -> DataFrame:
    """Edges from parquet, orc, json, csv or text (two or three columns apart by the separator; lines that begin with # are left out)."""
    if fmt == "text":
        parts = F.split("value", separator)
        lines = spark.read.text(path).where("not startswith(value, '#') and value <> ''")
        df = lines.select(parts[0].alias("src"), parts[1].alias("dst"), F.try_element_at(parts, F.lit(3)).try_cast("double").alias("weight"))
        return df.where("dst is not null")
    reader = spark.read.format(fmt)
    if schema:
        reader = reader.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True).option("sep", separator if separator != "\t" else ",")
    return reader.load(path).withColumnsRenamed({src: "src", dst: "dst"})


def write_placed(edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    """One folder for each part."""
    edges.repartition("part").write.partitionBy("part").format(fmt).mode("overwrite").save(path)


def read_placed(spark: SparkSession, path: str, parts: list[int] | None = None) -> DataFrame:
    """Placed edges; with parts, only those folders are read."""
    df = spark.read.parquet(path).withColumn("part", F.col("part").cast("int"))
    return df if parts is None else df.where(F.col("part").isin(parts))


def ingest(spark: SparkSession, path: str, out: str, p: int, strategy: str = "random", fmt: str = "parquet", **options) -> DataFrame:
    """Place edges while they are loaded, and write them by part."""
    from ..operators import greedy
    from ..operators.placement import vertex_cut_grid, vertex_cut_random

    graph = PropertyGraph.from_edges(read_edges(spark, path, fmt, **options)).simple()
    f = {"random": vertex_cut_random, "grid": vertex_cut_grid, "oblivious": greedy.vertex_cut_oblivious, "coordinated": greedy.vertex_cut_coordinated, "sequential": greedy.vertex_cut_greedy}[strategy]
    write_placed(f(graph, p).edges, out)
    return read_placed(spark, out)


class _Split(InputPartition):
    def __init__(self, path: str, lo: int, hi: int) -> None:
        super().__init__(lo)
        self.path, self.lo, self.hi = path, lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.path, self.separator, self.split = options["path"], options.get("separator", "\t"), int(options.get("split_bytes", 64 << 20))

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        system, base = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        info = system.get_file_info(base)
        files = [info] if info.is_file else [f for f in system.get_file_info(fs.FileSelector(base)) if f.is_file and not f.base_name.startswith((".", "_"))]
        prefix = self.path[: len(self.path) - len(base)] if "://" in self.path else ""
        return [_Split(prefix + f.path, lo, min(lo + self.split, f.size)) for f in files for lo in range(0, f.size, self.split)]

    def read(self, part: _Split) -> Iterator[tuple]:
        """Lines that begin in [lo, hi)."""
        from pyarrow import fs

        system, base = fs.FileSystem.from_uri(part.path) if "://" in part.path else (fs.LocalFileSystem(), part.path)
        with system.open_input_file(base) as raw:
            f = io.BufferedReader(_Raw(raw), 1 << 20)
            f.seek(max(0, part.lo - 1))
            if part.lo:
                f.readline()
            while f.tell() < part.hi:
                line = f.readline()
                if not line:
                    break
                fields = line.decode().rstrip("\r\n").split(self.separator)
                if len(fields) > 1 and not fields[0].startswith("#"):
                    yield fields[0], fields[1], float(fields[2]) if len(fields) > 2 and fields[2] else None


class _Raw(io.RawIOBase):
    """A file of a pyarrow file system for BufferedReader."""

    def __init__(self, f) -> None:
        self.f = f

    def readable(self) -> bool:
        return True

    def seekable(self) -> bool:
        return True

    def seek(self, at: int, whence: int = 0) -> int:
        self.f.seek(at, whence)
        return self.f.tell()

    def tell(self) -> int:
        return self.f.tell()

    def readinto(self, buffer) -> int:
        data = self.f.read(len(buffer))
        buffer[: len(data)] = data
        return len(data)


class EdgeListSource(DataSource):
    """spark.read.format("edge_list").option("separator", ...).load(path)"""

    @classmethod
    def name(cls) -> str:
        return "edge_list"

    def schema(self) -> str:
        return "src string, dst string, weight double"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeListSource)
