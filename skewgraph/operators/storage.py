"""Tables in the shared folder: where lineage is cut, so that lost executors cost one step at most."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_root(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; on a single machine without one, a folder below /tmp."""
    return (spark.conf.get("spark.checkpoint.dir", None) or "file:///tmp/checkpoints/skewgraph").rstrip("/")


#: Whether a query's shuffles are deleted when it ends.
TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def stored(df: DataFrame, name: str, tidy: bool = False) -> DataFrame:
    """Write df as Parquet and read it back with its own schema. tidy: the shuffles that made it are deleted when it is written, not when the driver next collects garbage."""
    path = f"{shared_root(df.sparkSession)}/{name}-{uuid.uuid4().hex[:12]}"
    conf = df.sparkSession.conf
    before = conf.get(TIDY, "false")
    conf.set(TIDY, "true" if tidy else before)
    try:
        df.write.parquet(path)
    finally:
        conf.set(TIDY, before)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def discard(*tables: DataFrame | None) -> None:
    """Delete tables that stored() wrote and nothing will read again; others are left alone."""
    for t in tables:
        if (path := getattr(t, "_stored_at", None)) is not None:
            spark = t.sparkSession
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
            t._stored_at = None


def bucketed(df: DataFrame, n: int, column: str, name: str, there: bool = False) -> DataFrame:
    """Write df in n buckets by an integer column, one file each, and read it back: joins and sums by that column and others move no row of it. there: rows are dealt so already."""
    spark = df.sparkSession
    # a join may cluster by some of its keys, here by the bucket column alone
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    table = f"skewgraph_{name}_{uuid.uuid4().hex[:12]}"
    (df if there else df.repartition(n, column)).write.bucketBy(n, column).option("path", f"{shared_root(spark)}/{table}").saveAsTable(table)
    return spark.table(table)


_homes: dict[int, list[int]] = {}


def homes(spark: SparkSession, n: int) -> list[int]:
    """For each of n buckets the least number from 0 that Spark's hash puts there, so that n machines fill n buckets evenly."""
    if n not in _homes:
        found: dict[int, int] = {}
        at = 0
        while len(found) < n:
            rows = spark.range(at, at + 64 * n).select(F.col("id").cast("int").alias("k")).groupBy(F.pmod(F.hash("k"), F.lit(n)).alias("b")).agg(F.min("k").alias("k")).collect()
            for r in rows:
                found[r["b"]] = min(found.get(r["b"], r["k"]), r["k"])
            at += 64 * n
        _homes[n] = [found[b] for b in range(n)]
    return _homes[n]


def lead_by_range(df: DataFrame, order: list[str], columns: list[str]) -> DataFrame:
    """Each row with next_<c> of the row that follows in the order, without a global window.

    Rows are dealt by range; a window over each range finds followers, and the
    first row of the next range, one row for each range, follows its last row.
    """
    from pyspark.sql import Window

    ranged = stored(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()), "ranged")
    w = Window.partitionBy("_range").orderBy(*order)
    inner = ranged.withColumns({f"next_{c}": F.lead(c).over(w) for c in columns}).withColumn("_last", F.lead(F.lit(False), 1, True).over(w))
    heads = ranged.groupBy("_range").agg(F.min(F.struct(*order, *[c for c in columns if c not in order])).alias("head"))
    following = heads.select((F.lag("_range").over(Window.orderBy("_range"))).alias("_before"), "head")
    out = inner.join(following, (inner["_range"] == following["_before"]) & inner["_last"], "left")
    return out.select(*df.columns, *[F.when(F.col("_last"), F.col(f"head.{c}")).otherwise(F.col(f"next_{c}")).alias(f"next_{c}") for c in columns])
