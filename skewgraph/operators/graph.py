"""Property graphs as two DataFrames, their half-edge view and degree statistics."""

from __future__ import annotations

from dataclasses import dataclass, replace
from enum import Enum

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


class Dir(Enum):
    """Which neighbours a phase sees: none, sources of in-edges, targets of out-edges, or both."""

    NONE = "none"
    IN = "in"
    OUT = "out"
    ALL = "all"


@dataclass(frozen=True)
class PropertyGraph:
    """vertices: id and any columns; edges: src, dst and any columns (part, once placed)."""

    vertices: DataFrame
    edges: DataFrame

    @staticmethod
    def from_edges(edges: DataFrame) -> PropertyGraph:
        ids = edges.select(F.col("src").alias("id")).unionByName(edges.select(F.col("dst").alias("id"))).distinct()
        return PropertyGraph(ids, edges)

    def validate(self) -> PropertyGraph:
        for name, table, need in (("vertices", self.vertices, {"id"}), ("edges", self.edges, {"src", "dst"})):
            if missing := need - set(table.columns):
                raise ValueError(f"{name} lack the columns {sorted(missing)}")
        if dict(self.edges.dtypes)["src"] != dict(self.vertices.dtypes)["id"]:
            raise ValueError("edge ends and vertex ids differ in type")
        return self

    def simple(self) -> PropertyGraph:
        """Without loops and parallel edges (the first by the other columns' least values stays)."""
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        e = self.edges.where("src is not null and dst is not null and src <> dst")
        e = e.groupBy("src", "dst").agg(F.min(F.struct(*rest)).alias("_r")).select("src", "dst", "_r.*") if rest else e.distinct()
        return replace(self, edges=e)

    def undirected(self) -> PropertyGraph:
        """Each pair of neighbours once, the lesser end first."""
        e = self.edges.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
        return replace(self, edges=e)

    def invert(self) -> PropertyGraph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return replace(self, edges=self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))

    def half_edges(self, direction: Dir) -> DataFrame:
        """One row for each edge that a centre sees: id (centre), nbr, and the edge's columns."""
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        inward = self.edges.select(F.col("dst").alias("id"), F.col("src").alias("nbr"), *rest)
        outward = self.edges.select(F.col("src").alias("id"), F.col("dst").alias("nbr"), *rest)
        if direction is Dir.IN:
            return inward
        if direction is Dir.OUT:
            return outward
        if direction is Dir.ALL:
            return inward.unionByName(outward)
        return inward.where(F.lit(False))


def degrees(edges: DataFrame) -> DataFrame:
    """id, in_degree, out_degree, degree."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("e")).select("e.*")
    return ends.groupBy("id").agg(F.sum("i").alias("in_degree"), F.sum("o").alias("out_degree"), F.count("*").alias("degree"))


def degree_histogram(edges: DataFrame, column: str = "degree") -> DataFrame:
    return degrees(edges).groupBy(F.col(column).alias("degree")).agg(F.count("*").alias("n_vertices"))


def density(graph: PropertyGraph) -> DataFrame:
    v = graph.vertices.agg(F.count("*").alias("n_vertices"))
    return graph.edges.agg(F.count("*").alias("n_edges")).join(v).withColumn("density", F.col("n_edges") / F.col("n_vertices"))


def top_share(edges: DataFrame, share: float = 0.01) -> DataFrame:
    """Share of edges that touch one of the top vertices by degree (ties by id)."""
    ranked = degrees(edges)
    k = ranked.agg(F.greatest(F.lit(1), F.ceil(F.count("*") * share)).alias("k")).first()["k"]
    top = ranked.orderBy(F.desc("degree"), "id").limit(int(k)).select("id")
    hit = edges.join(top.withColumnRenamed("id", "src"), "src", "left_semi").select("src", "dst").unionByName(edges.join(top.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst")).distinct()
    return hit.agg(F.count("*").alias("n_hit")).join(edges.agg(F.count("*").alias("n_edges"))).select("n_hit", "n_edges", (F.col("n_hit") / F.col("n_edges")).alias("share"))


def alpha_ols(edges: DataFrame, column: str = "degree") -> DataFrame:
    """Power-law exponent as minus the slope of log count over log degree."""
    h = degree_histogram(edges, column).where("degree > 0")
    return h.agg((-F.regr_slope(F.log("n_vertices"), F.log("degree"))).alias("alpha"), F.count("*").alias("n_points"))


def alpha_mle(edges: DataFrame, d_min: int = 1, column: str = "degree") -> DataFrame:
    """Continuous approximation of the maximum-likelihood exponent for degrees of d_min or more."""
    d = degrees(edges).where(F.col(column) >= d_min)
    return d.agg((1 + F.count("*") / F.sum(F.log(F.col(column) / (d_min - 0.5)))).alias("alpha"), F.count("*").alias("n_vertices"))


def build_id_map(ids: DataFrame, column: str = "id") -> DataFrame:
    """Dense numbers from 0 in order of the ids, by ranges instead of one global window."""
    from .storage import stored

    ranged = stored(ids.select(F.col(column).alias("id")).where("id is not null").distinct().repartitionByRange("id").withColumn("_range", F.spark_partition_id()), "ids")
    sizes = ranged.groupBy("_range").agg(F.count("*").alias("n"))
    base = sizes.select("_range", F.coalesce(F.sum("n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    at = F.row_number().over(Window.partitionBy("_range").orderBy("id")) - 1
    return ranged.withColumn("_at", at).join(base, "_range").select("id", (F.col("base") + F.col("_at")).cast("long").alias("number"))


def sample_edges(edges: DataFrame, share: float, seed: int = 0) -> DataFrame:
    """About this share of the edges, by a hash of their ends: the same sample whatever the partitions."""
    return edges.where(F.pmod(F.xxhash64(F.lit(seed), "src", "dst"), F.lit(1 << 30)) < int(share * (1 << 30)))


def hub_sets(edges: DataFrame, k: int) -> DataFrame:
    return degrees(edges).orderBy(F.desc("degree"), "id").limit(k)


def as_column(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x
