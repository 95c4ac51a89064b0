"""Graphs on the given tables. Identifiers carry a letter for their kind."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.graph import PropertyGraph
from ..operators.storage import lead_by_range, stored


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _id(letter: str, column: str):
    return F.concat(F.lit(f"{letter}:"), F.col(column).cast("string"))


def _weighted(df: DataFrame, src, dst, weight) -> DataFrame:
    return df.groupBy(src.alias("src"), dst.alias("dst")).agg(weight.alias("weight"))


def g_ps(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Part to supplier, weight the quantity sold."""
    li = table(spark, sf_dir, "lineitem")
    return PropertyGraph.from_edges(_weighted(li, _id("P", "l_partkey"), _id("S", "l_suppkey"), F.sum("l_quantity")))


def _sold(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey"))


def g_cp(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Customer to part, weight the quantity bought: ratings."""
    return PropertyGraph.from_edges(_weighted(_sold(spark, sf_dir), _id("C", "o_custkey"), _id("P", "l_partkey"), F.sum("l_quantity")))


def g_cs(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    return PropertyGraph.from_edges(_weighted(_sold(spark, sf_dir), _id("C", "o_custkey"), _id("S", "l_suppkey"), F.sum("l_quantity")))


def g_trade(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    e = g_ps(spark, sf_dir).edges.unionByName(g_cp(spark, sf_dir).edges).unionByName(g_cs(spark, sf_dir).edges)
    return PropertyGraph.from_edges(e)


def trade_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst: neighbours in G_trade as numbers, which compare by kind and then by key. Repeats are kept, and pairs without an end are not."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    j = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey").join(o, F.col("l_orderkey") == F.col("o_orderkey"), "left")

    def number(kind: int, column: str):
        key = F.col(column).cast("long")
        return F.when(F.abs(key) >= 1 << 59, F.raise_error(F.lit(f"{column} is too large for a number of its kind"))).otherwise(key + (kind << 60))

    c, p, s = number(0, "o_custkey"), number(1, "l_partkey"), number(2, "l_suppkey")
    pairs = F.array(*[F.struct(a.alias("src"), b.alias("dst")) for a, b in ((c, p), (c, s), (p, s))])
    return j.select(F.explode(pairs).alias("e")).select("e.*").where("src is not null and dst is not null")


def tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, term: every run of ASCII letters of the lowered text."""
    d = table(spark, sf_dir, "documents").select("doc_id", "text")
    return d.select("doc_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("term"))


def g_doc(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Document to term, weight the count."""
    return PropertyGraph.from_edges(_weighted(tokens(spark, sf_dir), _id("D", "doc_id"), _id("T", "term"), F.count("*").cast("double")))


def g_link(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Page to link target."""
    p = table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("target"))
    return PropertyGraph.from_edges(_weighted(p, _id("P", "page_id"), _id("L", "target"), F.count("*").cast("double")))


def user_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst, weight of consecutive events, loops and repeats kept."""
    e = table(spark, sf_dir, "events").select("ts", "event_id", "user_id", "value")
    followed = lead_by_range(e, ["ts", "event_id"], ["user_id"]).where("next_user_id is not null")
    return followed.select(_id("U", "user_id").alias("src"), _id("U", "next_user_id").alias("dst"), F.col("value").alias("weight"))


def g_user(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """User to the user of the next event, loop-free, weight the least value."""
    s = user_steps(spark, sf_dir).where("src <> dst")
    return PropertyGraph.from_edges(s.groupBy("src", "dst").agg(F.min("weight").alias("weight")))


def g_star(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    e = table(spark, sf_dir, "events")
    return PropertyGraph.from_edges(_weighted(e, _id("U", "user_id"), _id("E", "event_type"), F.count("*").cast("double")))


def g_nation(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Nation of the customer to nation of the supplier, weight the revenue."""
    li = table(spark, sf_dir, "lineitem")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    c = table(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").alias("cn"))
    s = table(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").alias("sn"))
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return PropertyGraph.from_edges(_weighted(j, _id("N", "cn"), _id("N", "sn"), F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount")))))


def g_conv(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Turn to the next turn of its conversation."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn")
    e = c.select(F.concat_ws(":", F.lit("V"), "conv_id", "turn").alias("src"), F.concat_ws(":", F.lit("V"), "conv_id", F.col("turn") + 1).alias("dst"))
    v = c.select(F.concat_ws(":", F.lit("V"), "conv_id", "turn").alias("id")).distinct()
    return PropertyGraph(v, e.join(v.withColumnRenamed("id", "dst"), "dst", "left_semi").distinct().withColumn("weight", F.lit(1.0)))


#: Vectors in a block: a product of two blocks takes 8 MB.
KNN_BLOCK = 1024
#: Blocks that are broadcast at most, half a MB each at 64 dimensions.
KNN_BROADCAST = 64


def _unit_blocks(batches):
    """One row for each block of vectors: their ids in order and their unit vectors; nulls and zero vectors have no cosine."""
    import numpy as np
    import pyarrow as pa

    for b in batches:
        for at in range(0, b.num_rows, KNN_BLOCK):
            part = b.slice(at, KNN_BLOCK)
            ids = np.asarray(part.column(0), dtype="<i8")
            x = np.array(part.column(1).to_pylist(), dtype="<f8")
            norm = np.sqrt((x * x).sum(axis=1))
            ids, x = ids[norm > 0], x[norm > 0] / norm[norm > 0, None]
            order = np.argsort(ids, kind="stable")
            if len(ids):
                yield pa.RecordBatch.from_pydict({"ids": pa.array([ids[order].tobytes()], pa.binary()), "x": pa.array([x[order].tobytes()], pa.binary())})


def _k_best(w, ids, k: int):
    """The k greatest of each row and their ids, the least ids among equals; columns are in the order of ids."""
    import numpy as np

    if w.shape[1] > k:
        least = np.partition(w, -k, axis=1)[:, -k, None]
        above, equal = w > least, w == least
        chosen = above | (equal & (np.cumsum(equal, axis=1) <= k - above.sum(axis=1, keepdims=True)))
        at = np.nonzero(chosen)[1].reshape(len(w), k)
    else:
        at = np.broadcast_to(np.arange(w.shape[1]), w.shape)
    return np.take_along_axis(w, at, axis=1), ids[at]


def _nearest(k: int):
    """Of pairs of blocks: the k nearest of each vector of the first among those of the second, merged while the first stays the same."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        def rows(ids, w, near):
            there = w > -np.inf
            return pa.RecordBatch.from_pydict({"s": np.repeat(ids, there.sum(axis=1)), "d": near[there], "weight": w[there]})

        key = None
        for b in batches:
            for raw_ids, raw_x, other_ids, other_x in zip(*[c.to_pylist() for c in b.columns]):
                if raw_ids != key:
                    if key is not None:
                        yield rows(ids, w, near)
                    key, ids = raw_ids, np.frombuffer(raw_ids, dtype="<i8")
                    x = np.frombuffer(raw_x, dtype="<f8").reshape(len(ids), -1)
                    w, near = np.empty((len(ids), 0)), np.empty((len(ids), 0), dtype="<i8")
                others = np.frombuffer(other_ids, dtype="<i8")
                # rounded, so that copies of a vector tie whatever the order of the sums
                cosines = np.round(x @ np.frombuffer(other_x, dtype="<f8").reshape(len(others), -1).T, 12)
                cosines[ids[:, None] == others] = -np.inf
                found, at = _k_best(cosines, others, k)
                w, near = np.concatenate([w, found], axis=1), np.concatenate([near, at], axis=1)
                order = np.lexsort((near, -w), axis=1)[:, :k]
                w, near = np.take_along_axis(w, order, axis=1), np.take_along_axis(near, order, axis=1)
        if key is not None:
            yield rows(ids, w, near)

    return run


def g_knn(spark: SparkSession, sf_dir: str, k: int = 5) -> PropertyGraph:
    """The k nearest by cosine, exactly: every block of vectors is multiplied with every block. Among equals the least id is nearer."""
    from pyspark.sql import Window

    e = table(spark, sf_dir, "embeddings").where("embedding is not null").select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("x"))
    n = -(-e.count() // KNN_BLOCK)
    blocks = stored(e.repartition(max(n, 1)).mapInArrow(_unit_blocks, "ids binary, x binary"), "blocks")
    others = blocks.select(F.col("ids").alias("other_ids"), F.col("x").alias("other_x"))
    pairs = blocks.repartition(max(n, 1)).crossJoin(F.broadcast(others) if n <= KNN_BROADCAST else others)
    found = pairs.mapInArrow(_nearest(k), "s long, d long, weight double")
    best = found.withColumn("r", F.row_number().over(Window.partitionBy("s").orderBy(F.desc("weight"), "d"))).where(F.col("r") <= k)
    return PropertyGraph.from_edges(best.select(_id("V", "s").alias("src"), _id("V", "d").alias("dst"), "weight"))


GRAPHS = {"G_ps": g_ps, "G_cp": g_cp, "G_cs": g_cs, "G_trade": g_trade, "G_doc": g_doc, "G_link": g_link, "G_user": g_user, "G_star": g_star, "G_nation": g_nation, "G_conv": g_conv}
