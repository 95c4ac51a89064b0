"""The experiment workloads on the given tables and on synthetic graphs.

Each returns a table of measures. Times are wall-clock seconds of this session;
compare their shapes, not their values.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import algorithms as A
from ..operators import baselines as B
from ..operators import cost as C
from ..operators import engine as E
from ..operators import greedy as G
from ..operators import learning as L
from ..operators import placement as P
from ..operators.graph import PropertyGraph, degree_histogram, top_share
from ..operators.storage import discard, shared_root, stored
from ..sources import synthetic, tables
from . import sql as S
from .registry import ALPHAS, graph, placed, query, rounded

FIVE = ("G_doc", "G_trade", "G_link", "G_user", "G_ps")


def union(rows: list[DataFrame]) -> DataFrame:
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def table(spark, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def seconds(f: Callable[[], DataFrame]) -> float:
    """Of all supersteps: f runs them before it returns."""
    return C.timed(lambda: f().write.format("noop").mode("overwrite").save())[1]


def _sides(name: str) -> str:
    return f"select '{name}' as graph, side, degree, count(*) as n_vertices from ({S.graph(name)} select 'in' as side, in_degree as degree from dg union all select 'out', out_degree from dg) group by side, degree"


@query("w01_degree_distributions", " union all ".join(f"({_sides(n)})" for n in ("G_user", "G_doc", "G_link")))
def w01(spark, sf_dir):
    rows = []
    for name in ("G_user", "G_doc", "G_link"):
        e = graph(spark, sf_dir, name).edges
        rows += [degree_histogram(e, f"{side}_degree").select(F.lit(name).alias("graph"), F.lit(side).alias("side"), "degree", "n_vertices") for side in ("in", "out")]
    return union(rows)


@query("w02_top_share")
def w02(spark, sf_dir):
    rows = [top_share(graph(spark, sf_dir, n).edges).select(F.lit(n).alias("graph"), "share") for n in ("G_doc", "G_link")]
    rows.append(top_share(stored(synthetic.zipf_fanout(spark, 10_000, 1.8).edges, "zipf")).select(F.lit("S_out").alias("graph"), "share"))
    return rounded(union(rows))


@query("w05_placements_five_graphs")
def w05(spark, sf_dir):
    """Replication and imbalance of random, oblivious and coordinated placement at 32 machines."""
    rows = []
    for name in FIVE:
        g = graph(spark, sf_dir, name)
        for kind, cut in (("random", lambda g: P.vertex_cut_random(g, 32)), ("oblivious", lambda g: G.vertex_cut_oblivious(g, 32, 8)), ("coordinated", lambda g: G.vertex_cut_coordinated(g, 32, 8, 3))):
            e = stored(cut(g).edges, "placed")
            rows.append(P.replication_factor(e).join(P.imbalance(e, 32).select("imbalance")).select(F.lit(name).alias("graph"), F.lit(kind).alias("placement"), "replication", "imbalance"))
    return rounded(union(rows))


@query("w06_runtime_by_placement")
def w06(spark, sf_dir):
    """Seconds of algorithms under three placements, beside the replication factor and the slope of a line through each algorithm's points."""
    rows = []
    for kind, options in (("random", {}), ("oblivious", {"loaders": 4}), ("coordinated", {"loaders": 4, "batches": 2})):
        pg = placed(spark, sf_dir, "G_user", 8, kind, **options)
        r = P.replication_factor(pg.graph.edges).first().replication
        runs = {"pagerank": lambda pg=pg: A.pagerank(pg, 3).vertices, "sssp": lambda pg=pg: A.sssp(pg, "U:0", log_operations=False).vertices, "triangles": lambda pg=pg: A.triangles_by_gas(pg)}
        rows += [(kind, name, round(r, 4), round(C.timed(lambda f=f: f().count())[1], 3)) for name, f in runs.items()]
    t = table(spark, rows, "placement string, algorithm string, replication double, seconds double")
    return t.join(t.groupBy("algorithm").agg(F.round(F.regr_slope("seconds", "replication"), 4).alias("slope")), "algorithm")


@query("w07_replication_and_load_time")
def w07(spark, sf_dir):
    rows = []
    g = graph(spark, sf_dir, "G_doc")
    for p in (8, 16, 32, 48, 64):
        for kind, cut in (("random", lambda: P.vertex_cut_random(g, p)), ("oblivious", lambda: G.vertex_cut_oblivious(g, p, 4)), ("coordinated", lambda: G.vertex_cut_coordinated(g, p, 4, 2))):
            e, s = C.timed(lambda cut=cut: stored(cut().edges, "placed"))
            rows.append((p, kind, round(P.replication_factor(e).first().replication, 4), round(s, 3)))
    return table(spark, rows, "p int, placement string, replication double, seconds double")


def _synthetic(spark, sf_dir, alphas=ALPHAS):
    """Fan-out and fan-in graphs of each exponent, with a vertex for each order of the table."""
    v = spark.read.parquet(f"{sf_dir}/orders.parquet").count()
    for alpha in alphas:
        g = synthetic.zipf_fanout(spark, v, alpha)
        g = PropertyGraph(g.vertices, stored(g.edges, "zipf"))
        yield alpha, "out", g
        yield alpha, "in", g.invert()


@query("w09_work_imbalance_synthetic")
def w09(spark, sf_dir):
    """Work deviation over 64 workers: messaging on fan-out, scope on fan-in, edge-factored on neither."""
    rows = []
    for alpha, side, g in _synthetic(spark, sf_dir):
        owners, e = C.three_ways(g, 64)
        rows.append(C.work_imbalance(C.work_by_machine(g, owners, e, 64)).select(F.lit(alpha).alias("alpha"), F.lit(side).alias("fan"), "abstraction", "work_stddev"))
    return rounded(union(rows))


@query("w10_communication_synthetic")
def w10(spark, sf_dir):
    rows = []
    for alpha, side, g in _synthetic(spark, sf_dir):
        owners, e = C.three_ways(g, 8)
        rows.append(C.comm_bytes(C.comm_rows(g, owners, e)).select(F.lit(alpha).alias("alpha"), F.lit(side).alias("fan"), "abstraction", "n_bytes"))
    return union(rows)


@query("w11_runtime_three_ways")
def w11(spark, sf_dir):
    """Seconds per iteration of the three abstractions, random and greedy placement.

    Fan-in graphs are the fan-out graphs turned round, and so are their placements. Out-degrees are counted before the iterations.
    """
    rows, laid = [], {}
    for alpha, side, g in _synthetic(spark, sf_dir, (1.8, 2.2)):
        g = B.ready(g)
        cut = P.edge_cut_random(g, 8)
        if side == "out":
            laid = {"gas": P.place(g, 8), "gas greedy": P.place(g, 8, "coordinated", loaders=4, batches=2)}
        else:
            laid = {name: P.turned(pg, g.vertices) for name, pg in laid.items()}
        runs = {"messaging": lambda: B.messaging_pagerank(cut, 2), "scope": lambda: B.scope_pagerank(cut, 2)} | {name: lambda pg=pg: A.pagerank(pg, 2).vertices for name, pg in laid.items()}
        rows += [(alpha, side, name, round(seconds(f) / 2, 4)) for name, f in runs.items()]
    return table(spark, rows, "alpha double, fan string, abstraction string, seconds double")


@query("w12_iteration_by_machines")
def w12(spark, sf_dir):
    """Seconds of placing and of an iteration by machines and placement, and the iterations after which a slower placement has paid for itself."""
    rows = []
    g = graph(spark, sf_dir, "G_doc")
    for p in (4, 8, 16):
        loads, steps = {}, {}
        for kind, options in (("random", {}), ("oblivious", {"loaders": 4}), ("coordinated", {"loaders": 4, "batches": 2})):
            pg, loads[kind] = C.timed(lambda kind=kind, options=options: P.place(g, p, kind, **options))
            steps[kind] = C.timed(lambda pg=pg: A.pagerank(pg, 1).vertices.count())[1]
            gain = C.break_even(max(0.0, loads[kind] - loads["random"]), steps["random"] - steps[kind])
            rows.append((p, kind, round(loads[kind], 3), round(steps[kind], 3), 0.0 if kind == "random" else round(gain, 1)))
    return table(spark, rows, "p int, placement string, load_seconds double, seconds double, break_even double")


@query("w13_cache_per_iteration")
def w13(spark, sf_dir):
    """Gather calls of each superstep with and without delta caching."""
    pg = placed(spark, sf_dir, "G_user")
    rows = []
    for cache in (False, True):
        r = A.pagerank_dynamic(pg, 1e-2, cache=cache)
        rows += [(cache, x["step"], x["active"], int(x["gather"]), int(x["scatter"])) for x in r.log.rows]
    return table(spark, rows, "cache boolean, step int, active long, gather long, scatter long")


@query("w14_sssp_weak_scaling")
def w14(spark, sf_dir):
    rows = []
    for machines in (1, 2, 4):
        g = synthetic.power_law_symmetric(spark, 500, machines)
        e = stored(g.edges.withColumn("weight", F.lit(1.0)), "zipf")
        pg = P.place(PropertyGraph(g.vertices, e), machines)
        r, s = C.timed(lambda pg=pg: A.sssp(pg, 0, direction="all", log_operations=False))
        rows.append((machines, e.count(), r.vertices.where(F.col("dist") < float("inf")).count(), round(s, 3)))
    return table(spark, rows, "machines int, n_edges long, n_reached long, seconds double")


@query("w15_async_throughput")
def w15(spark, sf_dir):
    """User operations of asynchronous PageRank per tick, with and without kept accumulators, until no vertex is wanted."""
    rows = []
    for machines in (2,):
        pg = placed(spark, sf_dir, "G_star", machines)
        width = pg.graph.vertices.count()
        for cache in (False, True):
            r, s = C.timed(lambda pg=pg, cache=cache, width=width: A.pagerank_dynamic(pg, 1e-2, engine="async", width=width, max_ticks=None, cache=cache))
            rows += [(machines, cache, x["tick"], int(x["gather"]), int(x["apply"]), int(x["scatter"]), r.converged, round(sum(C.operations(r).values()) / s, 1)) for x in r.log.rows]
    return table(spark, rows, "machines int, cache boolean, tick int, gather long, apply long, scatter long, converged boolean, operations_per_second double")


@query("als_engines")
def als_engines(spark, sf_dir):
    """Error and operations of least squares on the asynchronous and the serializable engine in their first six ticks, for several numbers of dimensions."""
    pg = placed(spark, sf_dir, "G_star", 2)
    width, rows = pg.graph.vertices.count(), []
    for d in (2, 5):
        for name in ("async", "async_serial"):
            r, s = C.timed(lambda d=d, name=name: E.run(pg, L.als_program(d, 0.1, 0.1), name, width=width, max_ticks=6))
            n = C.operations(r)
            rows.append((d, name, len(r.log.rows), r.converged, sum(n.values()), round(sum(n.values()) / s, 1), round(L.als_rmse(pg.graph.edges, r.vertices, r.vertices).first().rmse, 6)))
    return table(spark, rows, "d int, engine string, ticks int, converged boolean, operations long, operations_per_second double, rmse double")


@query("w16_coloring_engines")
def w16(spark, sf_dir):
    """Asynchronous beside serializable colouring as the graph grows with the machines: ticks, operations, clashes left."""
    rows = []
    for machines in (1, 2):
        g = synthetic.power_law_symmetric(spark, 60, machines)
        pg = P.place(PropertyGraph(g.vertices, stored(g.edges, "zipf")), machines)
        for name, options in (("async", {"width": 8, "max_ticks": 14}), ("async_serial", {"width": 200, "max_ticks": 30})):
            r = A.greedy_coloring(pg, name, **options)
            rows.append((machines, name, len(r.log.rows), r.converged, sum(C.operations(r).values()), A.coloring_clashes(pg.graph.edges, r.vertices).first()[0], r.vertices.select("color").distinct().count()))
    return table(spark, rows, "machines int, engine string, ticks int, converged boolean, operations long, n_clashes long, n_colors long")


@query("w17_conflict_free_share")
def w17(spark, sf_dir):
    """Share of edges without a clash after each tick, and the tail that each engine spends on the last edges; null where the run did not end."""
    g = synthetic.power_law_symmetric(spark, 60, 1)
    pg = P.place(PropertyGraph(g.vertices, stored(g.edges, "zipf")), 2)
    rows = []
    for name, options in (("async", {"width": 8, "max_ticks": 10}), ("async_serial", {"width": 200, "max_ticks": 10})):
        r = A.greedy_coloring(pg, name, observe=lambda state: {"healthy": C.coloring_health(pg.graph.edges, state).first()[0]}, **options)
        shares = [x["healthy"] for x in r.log.rows]
        tail = round(C.tail_share(list(range(len(shares))), shares), 6) if r.converged else None
        rows += [(name, r.converged, k, round(h, 6), int(x["apply"]), tail) for k, (h, x) in enumerate(zip(shares, r.log.rows))]
    return table(spark, rows, "engine string, converged boolean, tick int, healthy double, applied long, tail_share double")


@query("w18_als_dimensions")
def w18(spark, sf_dir):
    """Training error per sweep for several numbers of dimensions."""
    e = graph(spark, sf_dir, "G_cp").edges
    rows = []
    for d in (2, 5, 8):
        f, s = C.timed(lambda d=d: L.als(e, d, 0.1, 2, trace=True))
        rows += [(d, k + 1, round(x, 6), round(s, 3)) for k, x in enumerate(f.trace)]
    return table(spark, rows, "d int, sweep int, rmse double, seconds double")


@query("w19_pagerank_systems")
def w19(spark, sf_dir):
    g = graph(spark, sf_dir, "G_trade")
    pg = P.place(g, 8)
    rows = [(name, round(C.timed(lambda f=f: f().count())[1] / 3, 4)) for name, f in {"gas": lambda: A.pagerank(pg, 3).vertices, "plain": lambda: B.pagerank_plain(g, 3)}.items()]
    return table(spark, rows, "system string, seconds_per_iteration double")


@query("w20_triangle_systems")
def w20(spark, sf_dir):
    e = stored(tables.trade_pairs(spark, sf_dir), "G_trade", tidy=True)
    rows = [(name, r.first()[0], round(s, 3)) for name, (r, s) in {"oriented": C.timed(lambda: A.triangle_count(e)), "naive": C.timed(lambda: A.triangles_naive(e))}.items()]
    discard(e)
    return table(spark, rows, "method string, n_triangles long, seconds double")


@query("w21_lda_throughput")
def w21(spark, sf_dir):
    t = stored(tables.tokens(spark, sf_dir).select(F.col("doc_id").alias("doc"), "term"), "tokens")
    r, s = C.timed(lambda: L.lda_gibbs(t, 20, sweeps=1))
    n = r.tokens.agg(F.sum(F.size("topics"))).first()[0]
    return table(spark, [(20, n, round(n / s, 1))], "k int, n_tokens long, tokens_per_second double")


@query("w22_snapshot")
def w22(spark, sf_dir):
    """Ranks after a stop and a resume from the last snapshot, beside an undisturbed run."""
    import uuid

    from ..operators.snapshot import run_with_snapshots

    pg = A.with_out_degree(placed(spark, sf_dir, "G_user"))
    folder = f"{shared_root(spark)}/snapshots-{uuid.uuid4().hex[:8]}"
    program = A.pagerank_program()
    run_with_snapshots(pg, program, folder, 4, every=2, stop_after=2)
    resumed, s = C.timed(lambda: run_with_snapshots(pg, program, folder, 4, every=2))
    whole = E.run_sync(pg, program, max_supersteps=4, log_operations=False)
    return rounded(C.rank_error(resumed.vertices, whole.vertices)).withColumn("seconds", F.lit(round(s, 3)))


@query("w23_regular_graph", S.graph("G_ps", 32) + """, x as (select eo.src, eo.dst, case when a.degree < b.degree or (a.degree = b.degree and a.id < b.id) then so else d_o end as part from eo join dg a on a.id = eo.src join dg b on b.id = eo.dst),
    r as (select src as id, part from x union select dst, part from x) select (select count(*) from gh) as n_ghosts, (select count(*) from r) - (select count(*) from v) as n_mirrors""")
def w23(spark, sf_dir):
    g = graph(spark, sf_dir, "G_ps")
    owners = P.edge_cut_random(g, 32).vertices
    return P.ghosts(g.edges, owners).agg(F.count("*").alias("n_ghosts")).join(P.mirrors(P.vertex_cut_from_edge_cut(g, owners).edges))


@query("knn_graph")
def knn_graph(spark, sf_dir):
    return tables.g_knn(spark, sf_dir).edges.agg(F.count("*").alias("n_edges"), F.countDistinct("src").alias("n_vertices"), F.round(F.avg("weight"), 6).alias("mean_cosine"))

