"""Operator 4: a two-pass external shuffle into shards.

Pass one scatters rows into buckets by a seeded hash; there are as many as keep
a bucket at BUCKET_BYTES on average, so one fits in a task's memory at any size
of the corpus. Pass two puts each bucket in a fixed order, shuffles it by
Fisher and Yates with a generator seeded by the bucket, and writes it. Buckets
one after the other are a permutation of all rows; a row's shard follows from
its place there, so shards differ by one row at most (law `rows`).

The order is a function of the seed and the rows alone: a bucket is sorted by
identifier, text and a hash of all other columns before it is shuffled, so a
task that is run again after a lost executor gives the same bucket. Rows that
agree in all columns are one and the same to any order. Those of which there
are more than HOT_COPIES are counted and made again copy by copy, each with its
number, which spreads them over all buckets.

Inputs: a null text has the size and CRC of no bytes; nulls in the identifier
and repeated rows are kept; an empty table gives an empty table. Columns of the
names that are added are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from . import common

BUCKET_BYTES = 16 << 20
ROW_BYTES = 8
#: Equal rows beyond so many don't share a bucket.
HOT_COPIES = 4096
#: Buckets whose first places are broadcast (24 bytes each); more are joined by a shuffle.
BROADCAST_BUCKETS = 1_000_000


def fisher_yates(n: int, seed: int) -> np.ndarray:
    """A uniform permutation of 0..n-1: each place, from the last, swaps with one not after it."""
    order = np.arange(n)
    swaps = (np.random.Generator(np.random.PCG64(seed)).random(n) * np.arange(1, n + 1)).astype(np.int64)
    held = order.tolist()
    for i in range(n - 1, 0, -1):
        j = swaps[i]
        held[i], held[j] = held[j], held[i]
    return np.array(held, dtype=np.int64)


def _numbered(df: DataFrame, keys: list[Column]) -> DataFrame:
    """Rows with _copy: 0, but 0 to n - 1 for rows of which there are n equal ones, if n is over HOT_COPIES."""
    names = [f"_k{i}" for i in range(len(keys))]
    rows = df.withColumns(dict(zip(names, keys)))
    hot = common.stored(rows.groupBy(*names).agg(F.count("*").alias("_n")).where(F.col("_n") > HOT_COPIES), "hot_rows")
    if hot.isEmpty():
        return df.withColumn("_copy", F.lit(0).cast("long"))
    hot = F.broadcast(hot)  # at most one row for HOT_COPIES rows
    one = rows.join(hot, names).groupBy(*names).agg(F.first(F.struct(*df.columns)).alias("_row"), F.max("_n").alias("_n"))
    copies = one.withColumn("_copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_n") - 1))).select("_row.*", "_copy")
    return rows.join(hot, names, "left_anti").select(*df.columns, F.lit(0).cast("long").alias("_copy")).unionByName(copies)


def shuffle_rows(df: DataFrame, seed: int = 17, bucket_bytes: int = BUCKET_BYTES, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, int]:
    """All rows with _bucket, _slot (place in its bucket) and _size, written to the shared folder bucket by bucket, and the number of buckets."""
    spark = df.sparkSession
    common.prepare(spark)
    df = df.drop("_size", "_bucket", "_slot", "_copy", "_tie")
    whole = [F.to_json(f.name) if "map<" in f.dataType.simpleString() else F.col(f.name) for f in df.schema.fields]
    tie = F.xxhash64(*whole)
    size = F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long") + ROW_BYTES
    total = df.agg(F.sum(size).alias("s")).first()["s"] or 0
    n = max(1, -(-total // bucket_bytes))
    sized = _numbered(df, [tie, F.xxhash64(F.lit(seed), *whole)]).withColumn("_size", size)
    keyed = sized.withColumn("_bucket", F.pmod(F.xxhash64(F.lit(seed), F.col(id_col), F.col(text_col), F.col("_copy")), F.lit(n)).cast("int")).drop("_copy").withColumn("_tie", tie)
    columns = keyed.columns
    names = [f.name for f in df.schema.fields]

    def mix(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(bs)
        if not held:
            return
        table = pa.Table.from_batches(held)
        table = table.sort_by([(c, "ascending") for c in dict.fromkeys(("_bucket", id_col, text_col, "_tie"))])
        buckets = table.column("_bucket").to_numpy()
        starts = np.flatnonzero(np.concatenate(([True], buckets[1:] != buckets[:-1]))).tolist()
        for lo, hi in zip(starts, [*starts[1:], len(buckets)]):
            order = fisher_yates(hi - lo, seed * 1_000_003 + int(buckets[lo]))
            part = table.slice(lo, hi - lo).take(pa.array(order)).append_column("_slot", pa.array(np.arange(hi - lo), type=pa.int64()))
            yield from part.to_batches(max_chunksize=common.BATCH_ROWS)

    schema = StructType([*keyed.schema.fields, StructField("_slot", LongType())])
    mixed = keyed.select(columns).repartitionById(int(n), "_bucket").mapInArrow(mix, schema)
    return common.stored(mixed.select(*names, "_size", "_bucket", "_slot"), "shuffled"), int(n)


def shards(df: DataFrame, n_shards: int = 24, seed: int = 17, bucket_bytes: int = BUCKET_BYTES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Shuffled rows with shard and slot (place in the shard)."""
    df = df.drop("shard", "slot", "_base", "_all", "_at")
    mixed, n_buckets = shuffle_rows(df, seed, bucket_bytes, id_col, text_col)
    counts = mixed.groupBy("_bucket").agg(F.count("*").alias("n"))
    earlier = Window.orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select("_bucket", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("_base"), F.sum("n").over(Window.orderBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("_all"))
    if n_buckets <= BROADCAST_BUCKETS:  # so texts are not shuffled again
        bases = F.broadcast(bases)
    at = mixed.join(bases, "_bucket").withColumn("_at", F.col("_base") + F.col("_slot"))
    # the first `extra` shards have one row more
    small, extra = F.floor(F.col("_all") / n_shards), F.col("_all") % n_shards
    edge = extra * (small + 1)
    first = F.col("_at") < edge
    shard = F.when(first, F.floor(F.col("_at") / (small + 1))).otherwise(extra + F.floor((F.col("_at") - edge) / F.greatest(small, F.lit(1))))
    slot = F.when(first, F.col("_at") % (small + 1)).otherwise((F.col("_at") - edge) % F.greatest(small, F.lit(1)))
    return at.withColumn("shard", shard.cast("int")).withColumn("slot", slot.cast("long")).drop("_bucket", "_slot", "_base", "_all", "_at")
