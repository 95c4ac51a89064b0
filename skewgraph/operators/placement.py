"""Placing graphs on p logical machines: edge-cuts, vertex-cuts, routing, expected costs and measures."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .graph import PropertyGraph, degrees
from .storage import bucketed, homes, stored


@dataclass(frozen=True)
class PlacedGraph:
    """A graph whose edges have `part` (and, laid out by place(), HOME, which stands for the part in a bucketed table), and routing: id, part, is_master, one row for each replica."""

    graph: PropertyGraph
    routing: DataFrame
    p: int


#: The column by which edges are bucketed; programs and measures don't see it.
HOME = "_home"


def home_of(spark: SparkSession, p: int) -> Column:
    return F.array(*[F.lit(k).cast("int") for k in homes(spark, p)])[F.col("part")]


def lay_out(edges: DataFrame, p: int) -> DataFrame:
    """Edges with part as a table with a bucket for each part."""
    return bucketed(edges.withColumn(HOME, home_of(edges.sparkSession, p)), p, HOME, "edges")


def md5_32(x: Column) -> Column:
    """The first 32 bits of MD5 as a number; the same in any SQL dialect."""
    return F.conv(F.substring(F.md5(x.cast("string")), 1, 8), 16, 10).cast("long")


def hashed(x: Column, p: int, family: str = "md5") -> Column:
    """Machine of a key: md5 (portable) or xxhash (fast)."""
    h = md5_32(x) if family == "md5" else F.xxhash64(x)
    return F.pmod(h, F.lit(p)).cast("int")


# -- edge-cuts -----------------------------------------------------------


def edge_cut_random(graph: PropertyGraph, p: int, family: str = "md5") -> PropertyGraph:
    """Vertices with `owner`."""
    return PropertyGraph(graph.vertices.withColumn("owner", hashed(F.col("id"), p, family)), graph.edges)


def with_owners(edges: DataFrame, owners: DataFrame) -> DataFrame:
    """Edges with src_owner and dst_owner; owners: id, owner."""
    o = owners.select("id", "owner")
    return edges.join(o.withColumnsRenamed({"id": "src", "owner": "src_owner"}), "src").join(o.withColumnsRenamed({"id": "dst", "owner": "dst_owner"}), "dst")


def cut_fraction(edges: DataFrame, owners: DataFrame) -> DataFrame:
    e = with_owners(edges, owners)
    return e.agg(F.count("*").alias("n_edges"), F.sum((F.col("src_owner") != F.col("dst_owner")).cast("long")).alias("n_cut")).withColumn("fraction", F.col("n_cut") / F.col("n_edges"))


def ghosts(edges: DataFrame, owners: DataFrame) -> DataFrame:
    """(id, part): vertices that another machine needs a copy of, as a neighbour lives there."""
    e = with_owners(edges, owners).where("src_owner <> dst_owner")
    return e.select(F.col("src").alias("id"), F.col("dst_owner").alias("part")).unionByName(e.select(F.col("dst").alias("id"), F.col("src_owner").alias("part"))).distinct()


# -- vertex-cuts ---------------------------------------------------------


def vertex_cut_random(graph: PropertyGraph, p: int, family: str = "md5") -> PropertyGraph:
    """Edges with `part` by a hash of both ends: one projection, no shuffle."""
    return PropertyGraph(graph.vertices, graph.edges.withColumn("part", hashed(F.concat_ws("|", "src", "dst"), p, family)))


def vertex_cut_grid(graph: PropertyGraph, p: int, family: str = "md5") -> PropertyGraph:
    """Two-dimensional cut: rows by source, columns by target; a vertex spans a row and a column at most."""
    rows = max(r for r in range(1, int(p**0.5) + 1) if p % r == 0)
    part = hashed(F.col("src"), rows, family) * (p // rows) + hashed(F.concat(F.lit("c"), F.col("dst").cast("string")), p // rows, family)
    return PropertyGraph(graph.vertices, graph.edges.withColumn("part", part.cast("int")))


def replicas(edges: DataFrame) -> DataFrame:
    """(id, part) of every machine that a vertex has an edge on."""
    return edges.select(F.col("src").alias("id"), "part").unionByName(edges.select(F.col("dst").alias("id"), "part")).distinct()


def build_routing(edges: DataFrame, seed: int = 0) -> DataFrame:
    """Replicas with is_master: of each vertex one, picked by a hash."""
    r = replicas(edges)
    master = r.groupBy("id").agg(F.min_by("part", F.struct(md5_32(F.concat_ws("|", "id", "part", F.lit(seed))), "part")).alias("master"))
    return r.join(master, "id").select("id", "part", (F.col("part") == F.col("master")).alias("is_master"))


def place(graph: PropertyGraph, p: int, strategy: str = "random", **options) -> PlacedGraph:
    """Place, lay out by part, and nominate masters. Strategies: random, grid, oblivious, coordinated, sequential."""
    from . import greedy

    if strategy in ("random", "grid"):
        placed = (vertex_cut_random if strategy == "random" else vertex_cut_grid)(graph, p, **options)
    else:
        placed = {"oblivious": greedy.vertex_cut_oblivious, "coordinated": greedy.vertex_cut_coordinated, "sequential": greedy.vertex_cut_greedy}[strategy](graph, p, **options)
    laid = lay_out(placed.edges, p)
    return PlacedGraph(PropertyGraph(graph.vertices, laid), stored(build_routing(laid), "routing"), p)


def turned(placed: PlacedGraph, vertices: DataFrame) -> PlacedGraph:
    """The graph with all edges turned round and these vertices; each edge stays where it was placed, so replicas and masters are the same."""
    return PlacedGraph(PropertyGraph(vertices, PropertyGraph(vertices, placed.graph.edges).invert().edges), placed.routing, placed.p)


def vertex_cut_from_edge_cut(graph: PropertyGraph, owners: DataFrame) -> PropertyGraph:
    """A vertex-cut with fewer mirrors than the edge-cut has ghosts.

    Edges within a machine stay. A cut edge goes to the machine of its end of
    lower (degree, id), so the other end is mirrored there, which the edge-cut
    had to do as well; the least vertex of the cut is never mirrored.
    """
    d = degrees(graph.edges).select("id", "degree")
    e = with_owners(graph.edges, owners).join(d.withColumnsRenamed({"id": "src", "degree": "_ds"}), "src").join(d.withColumnsRenamed({"id": "dst", "degree": "_dd"}), "dst")
    lower = F.struct(F.col("_ds"), F.col("src")) < F.struct(F.col("_dd"), F.col("dst"))
    return PropertyGraph(graph.vertices, e.withColumn("part", F.when(lower, F.col("src_owner")).otherwise(F.col("dst_owner"))).select(*graph.edges.columns, "part"))


# -- measures ------------------------------------------------------------


def replication_factor(edges: DataFrame) -> DataFrame:
    """Replicas, vertices with edges, and their ratio."""
    r = replicas(edges)
    return r.groupBy("id").agg(F.count("*").alias("n")).agg(F.sum("n").alias("n_replicas"), F.count("*").alias("n_vertices")).withColumn("replication", F.col("n_replicas") / F.col("n_vertices"))


def mirrors(edges: DataFrame) -> DataFrame:
    return replication_factor(edges).select((F.col("n_replicas") - F.col("n_vertices")).alias("n_mirrors"))


def part_loads(edges: DataFrame, p: int) -> DataFrame:
    """part, n_edges of every machine, those without edges too."""
    every = edges.sparkSession.range(p).select(F.col("id").cast("int").alias("part"))
    return every.join(edges.groupBy("part").agg(F.count("*").alias("n_edges")), "part", "left").select("part", F.coalesce("n_edges", F.lit(0).cast("long")).alias("n_edges"))


def imbalance(edges: DataFrame, p: int) -> DataFrame:
    return part_loads(edges, p).agg(F.max("n_edges").alias("max_load"), F.sum("n_edges").alias("n_edges")).withColumn("imbalance", F.col("max_load") * p / F.col("n_edges"))


def meets_balance(edges: DataFrame, p: int, slack: float) -> bool:
    row = imbalance(edges, p).first()
    return row.n_edges is None or row.max_load <= slack * row.n_edges / p


def hub_report(edges: DataFrame, k: int) -> DataFrame:
    """The k vertices of most edges and the machines that each spans."""
    spans = replicas(edges).groupBy("id").agg(F.count("*").alias("span"))
    return degrees(edges).select("id", "degree").join(spans, "id").orderBy(F.desc("degree"), "id").limit(k)


def storage_records(edges_cut: DataFrame, owners: DataFrame, edges_placed: DataFrame) -> DataFrame:
    """Vertex and edge records that each layout stores."""
    v = owners.agg(F.count("*").alias("v"))
    c = cut_fraction(edges_cut, owners).select("n_edges", "n_cut")
    g = ghosts(edges_cut, owners).agg(F.count("*").alias("g"))
    r = replication_factor(edges_placed).select("n_replicas")
    one = v.join(c).join(g).join(r)
    rows = F.array(
        F.struct(F.lit("messaging").alias("layout"), F.col("v").alias("vertex_records"), (F.col("n_edges") + F.col("n_cut")).alias("edge_records")),
        F.struct(F.lit("scope").alias("layout"), (F.col("v") + F.col("g")).alias("vertex_records"), (F.col("n_edges") + F.col("n_cut")).alias("edge_records")),
        F.struct(F.lit("gas").alias("layout"), F.col("n_replicas").alias("vertex_records"), F.col("n_edges").alias("edge_records")),
    )
    return one.select(F.explode(rows).alias("r")).select("r.*")


# -- expected costs ------------------------------------------------------


def expected_replicas(degree: Column, p: int | Column) -> Column:
    """Machines that a vertex of this degree spans, when each edge goes to a machine at random."""
    n = F.lit(p).cast("double") if isinstance(p, int) else p.cast("double")
    return n * (1 - F.pow(1 - 1 / n, degree))


def expected_replication(degree_table: DataFrame, p: int) -> DataFrame:
    return degree_table.agg(F.avg(expected_replicas(F.col("degree"), p)).alias("expected"))


#: Degrees up to which sums over a Zipf law are taken term by term; beyond it they follow the integral.
ZIPF_HEAD = 10_000


def _zipf_tail(exponent: Column, n: int, last: int) -> Column:
    """Sum of d^-exponent for d from n + 1 to last by Euler-Maclaurin; 0 where n reaches last."""
    if last <= n:
        return F.lit(0.0)
    lo, hi = F.lit(float(n)), F.lit(float(last))
    area = F.when(exponent == 1, F.log(hi / lo)).otherwise((F.pow(hi, 1 - exponent) - F.pow(lo, 1 - exponent)) / (1 - exponent))
    return area + (F.pow(hi, -exponent) - F.pow(lo, -exponent)) / 2 - exponent * (F.pow(hi, -exponent - 1) - F.pow(lo, -exponent - 1)) / 12


def zipf_norms(spark: SparkSession, alphas: list[float], v: int) -> DataFrame:
    """alpha, h: sum of d^-alpha below v, and h1: that of d^(1 - alpha)."""
    n = min(v - 1, ZIPF_HEAD)
    a = spark.createDataFrame([(float(x),) for x in alphas], "alpha double")
    d = spark.range(1, n + 1).select(F.col("id").cast("double").alias("d"))
    head = d.join(F.broadcast(a)).groupBy("alpha").agg(F.sum(F.pow("d", -F.col("alpha"))).alias("h"), F.sum(F.pow("d", 1 - F.col("alpha"))).alias("h1"))
    return head.select("alpha", (F.col("h") + _zipf_tail(F.col("alpha"), n, v - 1)).alias("h"), (F.col("h1") + _zipf_tail(F.col("alpha") - 1, n, v - 1)).alias("h1"))


def replication_curve(spark: SparkSession, ps: list[int], alphas: list[float], v: int) -> DataFrame:
    """alpha, p, replication (expected machines of a vertex under a Zipf law), cut_per_vertex (expected cut edges of a hashed edge-cut) and their ratio.

    A vertex of more than 40 p edges misses a machine with a chance below 1e-17, so the sum of chances ends there.
    """
    m = min(v - 1, max(ZIPF_HEAD, 40 * max(ps)))
    n = spark.createDataFrame([(x,) for x in ps], "p int")
    a = spark.createDataFrame([(float(x),) for x in alphas], "alpha double")
    d = spark.range(1, m + 1).select(F.col("id").cast("double").alias("d"))
    miss = d.join(F.broadcast(a.join(n))).groupBy("alpha", "p").agg(F.sum(F.pow(1 - 1 / F.col("p"), "d") * F.pow("d", -F.col("alpha"))).alias("miss"))
    g = miss.join(F.broadcast(zipf_norms(spark, alphas, v)), "alpha")
    return g.select("alpha", "p", (F.col("p") * (1 - F.col("miss") / F.col("h"))).alias("replication"), ((1 - 1 / F.col("p")) * F.col("h1") / F.col("h")).alias("cut_per_vertex")).withColumn("ratio", F.col("cut_per_vertex") / F.col("replication"))


def expected_cut_fraction(p: int) -> float:
    return 1 - 1 / p


