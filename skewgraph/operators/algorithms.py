"""Algorithms as vertex-programs, and the relational forms of some."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .components import connected_components
from .engine import RunResult, run, run_sync
from .graph import Dir, PropertyGraph, degrees
from .placement import PlacedGraph
from .program import Scatter, VertexProgram
from .storage import discard, stored

#: Fixed values of the rank equation.
BASE, DAMPING = 0.15, 0.85


def with_out_degree(placed: PlacedGraph) -> PlacedGraph:
    """Vertices with out_deg (0 for those without out-edges); those that have it stay."""
    if "out_deg" in placed.graph.vertices.columns:
        return placed
    d = placed.graph.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("out_deg"))
    v = placed.graph.vertices.join(d, "id", "left").withColumn("out_deg", F.coalesce("out_deg", F.lit(0)).cast("double"))
    return PlacedGraph(PropertyGraph(stored(v, "vertices"), placed.graph.edges), placed.routing, placed.p)


def pagerank_program(eps: float | None = None, source: object = None) -> VertexProgram:
    """Ranks not normalised, base 0.15. A neighbour is activated where the change it sees exceeds eps (always, if None). With source, the base goes to it alone."""
    base = F.lit(BASE) if source is None else F.when(F.col("me_id_") == F.lit(source), BASE).otherwise(0.0)

    def apply(me, acc):
        rank = base + DAMPING * F.coalesce(acc("total"), F.lit(0.0))
        return {"rank": rank, "change": F.when(me("out_deg") > 0, (rank - me("rank")) / me("out_deg")).otherwise(0.0)}

    def scatter(me, old, edge, nbr):
        return Scatter(activate=F.lit(True) if eps is None else F.abs(me("change")) > eps, delta={"total": me("change")})

    return VertexProgram(
        "pagerank", init=lambda v: {"rank": F.lit(1.0), "change": F.lit(0.0)} | ({} if source is None else {"id_": v("id")}),
        gather_nbrs=Dir.IN, gather=lambda me, edge, nbr: {"total": nbr("rank") / nbr("out_deg")}, combine={"total": "sum"},
        apply=apply, scatter_nbrs=Dir.OUT, scatter=scatter,
    )


def pagerank(placed: PlacedGraph, iterations: int = 10, cache: bool = False, log_operations: bool = False) -> RunResult:
    """A fixed number of iterations of all vertices."""
    ready = with_out_degree(placed)
    program = pagerank_program()
    program.scatter = lambda me, old, edge, nbr: Scatter(activate=F.lit(True), delta="group")
    if cache:
        return run_sync(ready, program, max_supersteps=iterations, cache=True, log_operations=log_operations)
    return _all_active(ready, program, iterations)


def _all_active(placed: PlacedGraph, program: VertexProgram, iterations: int) -> RunResult:
    """All vertices run in each superstep, so nothing needs scattering: gather and apply. The state is written in each, as two branches of the next read it."""
    from .engine import RunLog, _plain, _Stage, initial_state

    stage = _Stage(placed, program)
    state = initial_state(placed, program)
    for _ in range(iterations):
        before, state = state, stored(_plain(stage.applied(state, stage.gathered(stage.edges, state))), "state")
        discard(before)
    return RunResult(state, stage.edges, RunLog(), False)


def pagerank_normalised(placed: PlacedGraph, iterations: int = 10, dangling: str = "drop") -> DataFrame:
    """Ranks that sum to one: base 0.15 / V; with dangling="spread", the rank of vertices without out-edges is shared by all."""
    ready = with_out_degree(placed)
    n = ready.graph.vertices.count()
    edges = ready.graph.edges
    ranks = ready.graph.vertices.select("id", "out_deg", F.lit(1.0 / n).alias("rank"))
    for _ in range(iterations):
        local = edges.join(ranks.withColumnRenamed("id", "src"), "src").groupBy("part", F.col("dst").alias("id")).agg(F.sum(F.col("rank") / F.col("out_deg")).alias("t"))
        shares = local.groupBy("id").agg(F.sum("t").alias("total"))
        lost = (ranks.where("out_deg = 0").agg(F.sum("rank")).first()[0] or 0.0) if dangling == "spread" else 0.0
        ranks = stored(ranks.drop("rank").join(shares, "id", "left").select("id", "out_deg", (BASE / n + DAMPING * (F.coalesce("total", F.lit(0.0)) + lost / n)).alias("rank")), "ranks")
    return ranks.select("id", "rank")


def _whole(result: RunResult, what: str) -> RunResult:
    if not result.converged:
        raise RuntimeError(f"{what} has not converged within the given steps")
    return result


def pagerank_dynamic(placed: PlacedGraph, eps: float = 1e-3, cache: bool = False, engine: str = "sync", **options) -> RunResult:
    """Ranks until no change exceeds eps; a given max_supersteps that is too small raises an error. The other engines report converged."""
    ready = with_out_degree(placed)
    if engine == "sync":
        return _whole(run_sync(ready, pagerank_program(eps), cache=cache, **{"max_supersteps": None} | options), "pagerank_dynamic")
    return run(ready, pagerank_program(eps), engine, **options)


def coloring_program() -> VertexProgram:
    """Least colour that no neighbour has; a clash wakes the neighbour. Sets have no inverse, so nothing is cached."""
    return VertexProgram(
        "coloring", init=lambda v: {"color": F.lit(0)}, gather_nbrs=Dir.ALL, gather=lambda me, edge, nbr: {"taken": nbr("color")}, combine={"taken": "union_set"},
        apply=lambda me, acc: {"color": least_absent(F.coalesce(acc("taken"), F.array().cast("array<int>")))},
        scatter_nbrs=Dir.ALL, scatter=lambda me, old, edge, nbr: Scatter(activate=me("color") == nbr("color"), delta=None),
    )


def least_absent(taken):
    """The least number from 0 that isn't in an array."""
    return F.array_min(F.array_except(F.sequence(F.lit(0), F.size(taken)), taken))


def greedy_coloring(placed: PlacedGraph, engine: str = "async_serial", **options) -> RunResult:
    loop_free = PlacedGraph(PropertyGraph(placed.graph.vertices, placed.graph.edges.where("src <> dst")), placed.routing, placed.p)
    return run(loop_free, coloring_program(), engine, **options)


def coloring_clashes(edges: DataFrame, colors: DataFrame) -> DataFrame:
    c = colors.select("id", "color")
    e = edges.where("src <> dst").join(c.withColumnsRenamed({"id": "src", "color": "cs"}), "src").join(c.withColumnsRenamed({"id": "dst", "color": "cd"}), "dst")
    return e.agg(F.coalesce(F.sum((F.col("cs") == F.col("cd")).cast("long")), F.lit(0)).alias("n_clashes"))


def sssp_program(source: object, direction: str = "directed", weighted: bool = True) -> VertexProgram:
    """Least distances. A vertex whose distance grew would clear its neighbours' accumulators; distances only fall here."""
    length = (lambda edge: edge("weight")) if weighted else (lambda edge: F.lit(1.0))
    gather_dir, scatter_dir = (Dir.IN, Dir.OUT) if direction == "directed" else (Dir.ALL, Dir.ALL)
    far = F.lit(float("inf"))
    sources = list(source) if isinstance(source, (list, tuple, set)) else [source]

    def scatter(me, old, edge, nbr):
        return Scatter(activate=(me("dist") < old("dist")) & (me("dist") + length(edge) < nbr("dist")), delta="monotone")

    return VertexProgram(
        "sssp", init=lambda v: {"dist": F.when(v("id").isin(sources), 0.0).otherwise(far)},
        gather_nbrs=gather_dir, gather=lambda me, edge, nbr: {"dist": nbr("dist") + length(edge)}, combine={"dist": "min"},
        apply=lambda me, acc: {"dist": F.least(me("dist"), F.coalesce(acc("dist"), far))},
        scatter_nbrs=scatter_dir, scatter=scatter,
    )


def sssp(placed: PlacedGraph, source: object, direction: str = "directed", weighted: bool = True, cache: bool = False, engine: str = "sync", **options) -> RunResult:
    """Distances from the source (or several), found from the source's neighbours on; a given bound on steps that is too small raises an error."""
    program = sssp_program(source, direction, weighted)
    sources = list(source) if isinstance(source, (list, tuple, set)) else [source]
    e = placed.graph.edges
    start = e.where(F.col("src").isin(sources)).select(F.col("dst").alias("id"))
    if direction != "directed":
        start = start.unionByName(e.where(F.col("dst").isin(sources)).select(F.col("src").alias("id")))
    options = {"max_supersteps": None, "cache": cache} | options if engine in ("sync", "auto") else {"max_ticks": None} | options
    return _whole(run(placed, program, engine, start=start.distinct(), **options), "sssp")


def components(edges: DataFrame) -> DataFrame:
    """Components of a graph with any ids: by stars over numbered ids, least id as the label."""
    from .graph import build_id_map

    ends = edges.select(F.col("src").alias("id")).unionByName(edges.select(F.col("dst").alias("id")))
    numbers = stored(build_id_map(ends), "numbers")
    e = edges.join(numbers.withColumnsRenamed({"id": "src", "number": "a"}), "src").join(numbers.withColumnsRenamed({"id": "dst", "number": "b"}), "dst")
    found = connected_components(e.select("a", "b"), "a", "b")
    labelled = numbers.join(found.withColumnRenamed("id", "number"), "number", "left").select("id", F.coalesce("component", "number").alias("n"))
    return labelled.join(numbers.withColumnsRenamed({"id": "component", "number": "n"}), "n").select("id", "component")


def components_program() -> VertexProgram:
    return VertexProgram(
        "components", init=lambda v: {"label": v("id")}, gather_nbrs=Dir.ALL, gather=lambda me, edge, nbr: {"label": nbr("label")}, combine={"label": "min"},
        apply=lambda me, acc: {"label": F.least(me("label"), acc("label"))},
        scatter_nbrs=Dir.ALL, scatter=lambda me, old, edge, nbr: Scatter(activate=me("label") < nbr("label"), delta={"label": me("label")}),
    )


def kcore(edges: DataFrame, k: int, max_rounds: int | None = None) -> DataFrame:
    """Vertices of the k-core, by removing those of fewer neighbours until none is left to remove; a given max_rounds that is too small raises an error."""
    e = stored(edges.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct(), "edges")
    for done in count():
        d = degrees(e).select("id", "degree")
        weak = stored(d.where(F.col("degree") < k).select("id"), "weak")
        if weak.isEmpty():
            break
        if done == max_rounds:
            raise RuntimeError(f"kcore has not converged in {max_rounds} rounds")
        e = stored(e.join(weak.withColumnRenamed("id", "src"), "src", "left_anti").join(weak.withColumnRenamed("id", "dst"), "dst", "left_anti").select("src", "dst"), "edges")
    return degrees(e).select("id", F.col("degree").alias("core_degree"))


def label_propagation(placed: PlacedGraph, rounds: int = 5) -> DataFrame:
    """Each vertex takes the commonest label of its neighbours, the least among equals."""
    e = placed.graph.edges
    both = e.select(F.col("src").alias("id"), F.col("dst").alias("nbr")).unionByName(e.select(F.col("dst").alias("id"), F.col("src").alias("nbr"))).where("id <> nbr")
    labels = placed.graph.vertices.select("id", F.col("id").alias("label"))
    for k in range(rounds):
        votes = both.join(labels.withColumnRenamed("id", "nbr"), "nbr").groupBy("id", "label").agg(F.count("*").alias("n"))
        best = votes.groupBy("id").agg(F.min_by("label", F.struct(-F.col("n"), "label")).alias("_new"))
        labels = stored(labels.join(best, "id", "left").select("id", F.coalesce("_new", "label").alias("label")), "labels")
    return labels


def khop(edges: DataFrame, source: object, hops: int) -> DataFrame:
    """Vertices within so many directed hops of the source, and how many it takes."""
    reached = edges.sparkSession.createDataFrame([(source, 0)], f"id {dict(edges.dtypes)['src']}, hops int")
    front = reached
    for k in range(1, hops + 1):
        nxt = edges.join(front.select(F.col("id").alias("src")), "src").select(F.col("dst").alias("id")).distinct().join(reached, "id", "left_anti")
        front = stored(nxt.select("id", F.lit(k).alias("hops")), "front")
        reached = reached.unionByName(front)
    return reached


# -- triangles -----------------------------------------------------------


#: Arcs of the middle vertices that share a part; a task holds the lists of a few parts (8 MB each for numbers).
PART_ARCS = 1_000_000
#: Degrees that are broadcast at most; beyond it edges meet them by shuffles.
LOCAL_DEGREES = 4_000_000


def _by_id(edges: DataFrame) -> DataFrame:
    return edges.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))


def _lists(arcs: DataFrame, name: str) -> DataFrame:
    """id, out: what each source points to, each target once."""
    return stored(arcs.repartition("src").groupBy(F.col("src").alias("id")).agg(F.collect_set("dst").alias("out")), name, tidy=True)


def _oriented(lists: DataFrame, d: DataFrame) -> DataFrame:
    """Arcs of lists from the end of lower (degree, id) to the other; d: id, degree."""
    d = F.broadcast(d) if d.count() <= LOCAL_DEGREES else d
    e = lists.select(F.col("id").alias("a"), F.explode("out").alias("b"))
    j = e.join(d.withColumnsRenamed({"id": "a", "degree": "da"}), "a").join(d.withColumnsRenamed({"id": "b", "degree": "db"}), "b")
    forward = F.struct(F.col("da"), F.col("a")) < F.struct(F.col("db"), F.col("b"))
    return j.select(F.when(forward, F.col("a")).otherwise(F.col("b")).alias("src"), F.when(forward, F.col("b")).otherwise(F.col("a")).alias("dst"))


def _oriented_lists(edges: DataFrame) -> DataFrame:
    """id, out of each undirected edge once, from its end of lower (degree, id) to the other: lists stay below the root of twice the edges."""
    near = _lists(_by_id(edges), "near")
    ends = near.select("id", F.size("out").cast("long").alias("n")).unionByName(near.select(F.explode("out").alias("id"), F.lit(1).cast("long").alias("n")))
    d = stored(ends.groupBy("id").agg(F.sum("n").alias("degree")), "degree", tidy=True)
    out = _lists(_oriented(near, d), "oriented")
    discard(near, d)
    return out


def _closed(lists: DataFrame) -> DataFrame:
    """x, y, third (what both point to) of each arc x to y of an orientation without cycles.

    Lists move, paths don't: vertices are dealt to parts, and a list goes once to
    each part that holds one of its members. Numbers that are close share a part,
    so lists of close numbers go to few; others go to as many as they have members
    at most. There a list meets the lists of its members.
    """
    spark = lists.sparkSession
    # the join clusters by its parts alone
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    v, arcs = lists.agg(F.count("*"), F.coalesce(F.sum(F.size("out")), F.lit(0))).first()
    n = max(1, -(-arcs // PART_ARCS), min(spark.sparkContext.defaultParallelism, arcs // 10_000))
    whole = dict(lists.dtypes)["id"] in ("tinyint", "smallint", "int", "bigint")
    part = (lambda y: f"cast(pmod({y} div {-(-v // n) or 1}L, {n}L) as int)") if whole else (lambda y: f"cast(pmod(xxhash64({y}), {n}L) as int)")
    sent = lists.where("size(out) > 1").select("id", "out", F.explode(F.expr(f"array_distinct(transform(out, y -> {part('y')}))")).alias("part")).repartition(n, "part")
    held = lists.select(F.expr(part("id")).alias("part"), F.col("id").alias("y"), F.col("out").alias("far")).repartition(n, "part")
    arcs_there = sent.select("part", F.col("id").alias("x"), "out", F.explode("out").alias("y")).where(f"part = {part('y')}")
    return arcs_there.join(held.hint("shuffle_hash"), ["part", "y"]).select("x", "y", F.array_intersect("out", "far").alias("third"))


def _counted(lists: DataFrame) -> DataFrame:
    n = stored(_closed(lists).agg(F.coalesce(F.sum(F.size("third")), F.lit(0)).cast("long").alias("n_triangles")), "triangles", tidy=True)
    discard(lists)
    return n


def oriented(edges: DataFrame) -> DataFrame:
    """Each undirected edge once, from its end of lower (degree, id) to the other: out-degrees stay below the root of twice the edges."""
    return _oriented_lists(edges).select(F.col("id").alias("src"), F.explode("out").alias("dst"))


def triangle_rows(edges: DataFrame) -> DataFrame:
    """x, y, z of each triangle once."""
    return _closed(_oriented_lists(edges)).select("x", "y", F.explode("third").alias("z"))


def triangle_count(edges: DataFrame, per: str = "graph") -> DataFrame:
    if per == "graph":
        return _counted(_oriented_lists(edges))
    t = triangle_rows(edges)
    if per == "vertex":
        return t.select(F.explode(F.array("x", "y", "z")).alias("id")).groupBy("id").agg(F.count("*").alias("n_triangles"))
    pairs = F.array(*[F.struct(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")) for a, b in (("x", "y"), ("y", "z"), ("x", "z"))])
    return t.select(F.explode(pairs).alias("e")).groupBy("e.src", "e.dst").agg(F.count("*").alias("n_triangles"))


def triangles_naive(edges: DataFrame) -> DataFrame:
    """All two-edge paths without regard to degrees, closed by a third edge."""
    return _counted(_lists(_by_id(edges), "near"))


def triangles_by_gas(placed: PlacedGraph) -> DataFrame:
    """Gather the set of neighbours, intersect on each edge: the vertex-program form, whose accumulator is a set."""
    program = VertexProgram(
        "neighbours", init=lambda v: {"nbrs": F.array().cast("array<string>")}, gather_nbrs=Dir.ALL, gather=lambda me, edge, nbr: {"nbrs": nbr("id_")}, combine={"nbrs": "union_set"},
        apply=lambda me, acc: {"nbrs": F.coalesce(acc("nbrs"), F.array().cast("array<string>"))},
    )
    v = placed.graph.vertices.withColumn("id_", F.col("id").cast("string"))
    res = run_sync(PlacedGraph(PropertyGraph(v, placed.graph.edges.where("src <> dst")), placed.routing, placed.p), program, max_supersteps=1, log_operations=False)
    n = res.vertices.select("id", "nbrs")
    e = placed.graph.edges.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
    j = e.join(n.withColumnsRenamed({"id": "src", "nbrs": "ns"}), "src").join(n.withColumnsRenamed({"id": "dst", "nbrs": "nd"}), "dst")
    return j.agg((F.sum(F.size(F.array_intersect("ns", "nd"))) / 3).cast("long").alias("n_triangles"))


def clustering(edges: DataFrame) -> DataFrame:
    """id, degree, n_triangles, coefficient (0 below two neighbours)."""
    e = edges.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
    d = degrees(e).select("id", "degree")
    t = d.join(triangle_count(e, "vertex"), "id", "left").withColumn("n_triangles", F.coalesce("n_triangles", F.lit(0).cast("long")))
    return t.withColumn("coefficient", F.when(F.col("degree") > 1, 2 * F.col("n_triangles") / (F.col("degree") * (F.col("degree") - 1))).otherwise(0.0))


def sql_bfs(spark: SparkSession, edges: DataFrame, source: str, hops: int) -> DataFrame:
    """Levels by a recursive query of the SQL surface; for small graphs."""
    edges.createOrReplaceTempView("bfs_edges")
    return spark.sql(f"""
        with recursive level(id, hops) as (
            select '{source}', 0
            union all
            select e.dst, l.hops + 1 from level l join bfs_edges e on e.src = l.id where l.hops < {hops}
        )
        select id, min(hops) as hops from level group by id""")
