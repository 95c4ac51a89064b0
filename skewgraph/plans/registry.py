"""The queries of the library's own methods, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import algorithms as A
from ..operators import baselines as B
from ..operators import cost as C
from ..operators import greedy as G
from ..operators import learning as L
from ..operators import placement as P
from ..operators.graph import PropertyGraph, alpha_ols, degree_histogram, degrees, density, top_share
from ..operators.storage import stored
from ..sources import synthetic, tables
from . import sql as S

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}

K, RANKED = 10, "G_user"
PS, ALPHAS, V = [8, 16, 32, 48, 64], [1.8, 1.9, 2.0, 2.1, 2.2], 10_000


def query(name: str, oracle: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if oracle is not None:
            ORACLE[name] = oracle
        return f

    return add


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLE)


def rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select(*[F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def graph(spark: SparkSession, sf_dir: str, name: str) -> PropertyGraph:
    """A graph whose edges are computed once."""
    g = tables.GRAPHS[name](spark, sf_dir)
    e = stored(g.edges, name)
    return PropertyGraph.from_edges(e) if name != "G_conv" else PropertyGraph(g.vertices, e)


def parts(spark: SparkSession) -> int:
    return 8


def placed(spark: SparkSession, sf_dir: str, name: str, p: int = 4, strategy: str = "random", **options) -> P.PlacedGraph:
    return P.place(graph(spark, sf_dir, name), p, strategy, **options)


# -- graphs --------------------------------------------------------------

_SIZES = " union all ".join(f"select '{n}' as graph, count(*) as n_edges, count(distinct src) as n_sources, count(distinct dst) as n_targets from ({e})" for n, e in S.EDGES.items())


@query("graph_sizes", _SIZES)
def graph_sizes(spark, sf_dir):
    out = None
    for name, build in tables.GRAPHS.items():
        row = build(spark, sf_dir).edges.agg(F.count("*").alias("n_edges"), F.countDistinct("src").alias("n_sources"), F.countDistinct("dst").alias("n_targets")).select(F.lit(name).alias("graph"), "n_edges", "n_sources", "n_targets")
        out = row if out is None else out.unionByName(row)
    return out


@query("degrees", S.graph("G_trade") + " select id, in_degree, out_degree, degree from dg")
def q_degrees(spark, sf_dir):
    return degrees(tables.g_trade(spark, sf_dir).edges)


@query("degree_histogram", S.graph("G_doc") + " select degree, count(*) as n_vertices from dg group by degree")
def q_histogram(spark, sf_dir):
    return degree_histogram(tables.g_doc(spark, sf_dir).edges)


@query("graph_density", S.graph("G_doc") + " select (select count(*) from e) as n_edges, (select count(*) from v) as n_vertices, round((select count(*) from e) / (select count(*) from v)::double, 6) as density")
def q_density(spark, sf_dir):
    return rounded(density(graph(spark, sf_dir, "G_doc")))


@query("top1pct_edge_share", S.graph("G_doc") + """, top as (select id from dg order by degree desc, id limit (select greatest(1, ceil(count(*) * 0.01))::bigint from dg))
    select count(*) filter (where src in (from top) or dst in (from top)) as n_hit, count(*) as n_edges, round(count(*) filter (where src in (from top) or dst in (from top)) / count(*)::double, 6) as share from e""")
def q_top_share(spark, sf_dir):
    return rounded(top_share(graph(spark, sf_dir, "G_doc").edges))


@query("alpha_ols", S.graph("G_doc") + ", h as (select degree, count(*) as n from dg group by degree) select round(-regr_slope(ln(n), ln(degree)), 6) as alpha, count(*) as n_points from h")
def q_alpha(spark, sf_dir):
    return rounded(alpha_ols(tables.g_doc(spark, sf_dir).edges))


# -- edge-cuts and vertex-cuts --------------------------------------------


@query("edge_cut_random", S.graph("G_user", 8) + " select id, owner::int as owner from o")
def q_edge_cut(spark, sf_dir):
    return P.edge_cut_random(graph(spark, sf_dir, "G_user"), 8).vertices.select("id", "owner")


@query("cut_fraction_observed_vs_expected", S.graph("G_trade", 8) + " select count(*) as n_edges, sum((so <> d_o)::bigint)::bigint as n_cut, round(avg((so <> d_o)::int), 6) as fraction, round(1 - 1 / 8.0::double, 6) as expected from eo")
def q_cut(spark, sf_dir):
    g = graph(spark, sf_dir, "G_trade")
    return rounded(P.cut_fraction(g.edges, P.edge_cut_random(g, 8).vertices).withColumn("expected", F.lit(P.expected_cut_fraction(8))))


@query("ghost_count", S.graph("G_doc", 8) + " select part::int as part, count(*) as n_ghosts from gh group by part")
def q_ghosts(spark, sf_dir):
    g = graph(spark, sf_dir, "G_doc")
    return P.ghosts(g.edges, P.edge_cut_random(g, 8).vertices).groupBy("part").agg(F.count("*").alias("n_ghosts"))


@query("vertex_cut_random", S.graph("G_link", 8) + " select src, dst, part::int as part from placed")
def q_vertex_cut(spark, sf_dir):
    return P.vertex_cut_random(tables.g_link(spark, sf_dir), 8).edges.select("src", "dst", "part")


def _five(p: int, select: str) -> str:
    return " union all ".join(f"(select '{n}' as graph, {p} as p, x.* from ({S.graph(n, p)} {select}) x)" for n in ("G_doc", "G_trade", "G_link", "G_user", "G_ps"))


def five(spark, sf_dir, p: int, f) -> DataFrame:
    out = None
    for name in ("G_doc", "G_trade", "G_link", "G_user", "G_ps"):
        g = graph(spark, sf_dir, name)
        row = f(PropertyGraph(g.vertices, P.vertex_cut_random(g, p).edges)).select(F.lit(name).alias("graph"), F.lit(p).alias("p"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("replication_factor", _five(32, "select (select count(*) from reps) as n_replicas, (select count(*) from v) as n_vertices, round((select count(*) from reps) / (select count(*) from v)::double, 6) as replication"))
def q_replication(spark, sf_dir):
    return rounded(five(spark, sf_dir, 32, lambda g: P.replication_factor(g.edges)))


@query("replication_observed_vs_expected", _five(8, "select round((select count(*) from reps) / (select count(*) from v)::double, 6) as replication, (select round(avg(8 * (1 - pow(1 - 1 / 8.0::double, degree))), 6) from dg) as expected"))
def q_theory_gap(spark, sf_dir):
    return rounded(five(spark, sf_dir, 8, lambda g: C.theory_gap(g.edges, 8).select("replication", "expected")))


@query("edge_balance", S.graph("G_doc", 32) + ", l as (select part, count(*) as n from placed group by part) select max(n) as max_load, sum(n)::bigint as n_edges, round(max(n) * 32 / sum(n)::double, 6) as imbalance from l")
def q_balance(spark, sf_dir):
    return rounded(P.imbalance(P.vertex_cut_random(graph(spark, sf_dir, "G_doc"), 32).edges, 32))


@query("mirror_count", _five(8, "select (select count(*) from reps) - (select count(*) from v) as n_mirrors"))
def q_mirrors(spark, sf_dir):
    return five(spark, sf_dir, 8, lambda g: P.mirrors(g.edges))


@query("routing_masters", S.graph("G_link", 8) + f", m as (select id, min_by(part, struct_pack(h := {S.md5_32('id || chr(124) || part || chr(124) || 0')}, p := part)) as master from reps group by id) select reps.id, reps.part::int as part, reps.part = m.master as is_master from reps join m on m.id = reps.id")
def q_routing(spark, sf_dir):
    return P.build_routing(P.vertex_cut_random(graph(spark, sf_dir, "G_link"), 8).edges)


@query("hub_spans_topk", S.graph("G_doc", 32) + " select dg.id, dg.degree, s.span from dg join (select id, count(*) as span from reps group by id) s on s.id = dg.id order by dg.degree desc, dg.id limit 20")
def q_hubs(spark, sf_dir):
    return P.hub_report(P.vertex_cut_random(graph(spark, sf_dir, "G_doc"), 32).edges, 20)


@query("edge_cut_to_vertex_cut", _five(8, """, x as (select eo.src, eo.dst, case when a.degree < b.degree or (a.degree = b.degree and a.id < b.id) then so else d_o end as part from eo join dg a on a.id = eo.src join dg b on b.id = eo.dst),
    r as (select src as id, part from x union select dst, part from x) select (select count(*) from gh) as n_ghosts, (select count(*) from r) - (select count(*) from v) as n_mirrors""".lstrip()))
def q_convert(spark, sf_dir):
    out = None
    for name in ("G_doc", "G_trade", "G_link", "G_user", "G_ps"):
        g = graph(spark, sf_dir, name)
        owners = P.edge_cut_random(g, 8).vertices
        m = P.mirrors(P.vertex_cut_from_edge_cut(g, owners).edges)
        row = P.ghosts(g.edges, owners).agg(F.count("*").alias("n_ghosts")).join(m).select(F.lit(name).alias("graph"), F.lit(8).alias("p"), "n_ghosts", "n_mirrors")
        out = row if out is None else out.unionByName(row)
    return out


# -- expected costs --------------------------------------------------------


@query("theory_zipf_norm", S.zipf([8], ALPHAS, V) + " select alpha, round(h, 6) as h, round(h1, 6) as h1 from g")
def q_norm(spark, sf_dir):
    return rounded(P.zipf_norms(spark, ALPHAS, V))


@query("theory_replication_curve", S.zipf(PS, ALPHAS, V) + " select alpha, p, round(p * (1 - miss / h), 6) as replication from g")
def q_curve(spark, sf_dir):
    return rounded(P.replication_curve(spark, PS, ALPHAS, V).select("alpha", "p", "replication"))


@query("theory_edge_cut_curve", S.zipf(PS, ALPHAS, V) + " select alpha, p, round((1 - 1.0::double / p) * h1 / h, 6) as cut_per_vertex from g")
def q_cut_curve(spark, sf_dir):
    return rounded(P.replication_curve(spark, PS, ALPHAS, V).select("alpha", "p", "cut_per_vertex"))


@query("theory_cost_ratio", S.zipf(PS, ALPHAS, V) + " select alpha, p, round((1 - 1.0::double / p) * h1 / h / (p * (1 - miss / h)), 6) as ratio from g")
def q_ratio(spark, sf_dir):
    return rounded(P.replication_curve(spark, PS, ALPHAS, V).select("alpha", "p", "ratio"))


V_LARGE = 10_000_000


@query("w03_w04_large_curves", S.zipf_large(PS, ALPHAS, V_LARGE) + " select alpha, p, round(p * (1 - miss / h), 5) as replication, round((1 - 1.0::double / p) * h1 / h, 5) as cut_per_vertex, round((1 - 1.0::double / p) * h1 / h / (p * (1 - miss / h)), 5) as ratio from g join n using (alpha)")
def q_large_curves(spark, sf_dir):
    """Expected replication of hashed vertex-cuts and cost of hashed edge-cuts on the largest synthetic graphs' degree laws."""
    return rounded(P.replication_curve(spark, PS, ALPHAS, V_LARGE), 5)


@query("theory_replication_from_degrees", S.graph("G_trade") + ", p as (select unnest([8, 16, 32, 48, 64]) as p) select p, round(avg(p * (1 - pow(1 - 1.0::double / p, degree))), 6) as expected from dg, p group by p")
def q_from_degrees(spark, sf_dir):
    d = stored(degrees(graph(spark, sf_dir, "G_trade").edges), "degrees")
    p = spark.createDataFrame([(x,) for x in PS], "p int")
    return rounded(d.join(F.broadcast(p)).groupBy("p").agg(F.avg(P.expected_replicas(F.col("degree"), F.col("p"))).alias("expected")))


@query("expected_replicas_by_degree", S.graph("G_link") + " select distinct degree, round(32 * (1 - pow(1 - 1 / 32.0::double, degree)), 6) as expected from dg")
def q_by_degree(spark, sf_dir):
    d = degrees(tables.g_link(spark, sf_dir).edges).select("degree").distinct()
    return rounded(d.select("degree", P.expected_replicas(F.col("degree"), 32).alias("expected")))


# -- greedy ----------------------------------------------------------------


def _greedy_report(spark, sf_dir, cut, names=("G_user", "G_link"), p: int = 32) -> DataFrame:
    out = None
    for name in names:
        g = graph(spark, sf_dir, name)
        e = stored(cut(g, p).edges, "placed")
        row = P.replication_factor(e).join(P.imbalance(e, p).select("imbalance")).join(P.replication_factor(P.vertex_cut_random(g, p).edges).select(F.col("replication").alias("random_replication"))).select(F.lit(name).alias("graph"), "replication", "imbalance", "random_replication")
        out = row if out is None else out.unionByName(row)
    return rounded(out)


@query("greedy_sequential_replication")
def q_sequential(spark, sf_dir):
    return _greedy_report(spark, sf_dir, lambda g, p: G.vertex_cut_greedy(g, p))


@query("greedy_oblivious_replication")
def q_oblivious(spark, sf_dir):
    return _greedy_report(spark, sf_dir, lambda g, p: G.vertex_cut_oblivious(g, p, 4))


@query("greedy_coordinated_replication")
def q_coordinated(spark, sf_dir):
    return _greedy_report(spark, sf_dir, lambda g, p: G.vertex_cut_coordinated(g, p, 4, 4))


@query("greedy_capped_replication")
def q_capped(spark, sf_dir):
    return _greedy_report(spark, sf_dir, lambda g, p: G.vertex_cut_oblivious(g, p, 4, slack=1.1))


@query("greedy_edge_conservation", S.graph("G_doc") + " select count(*) as n_edges, count(distinct src) as n_sources, count(distinct dst) as n_targets from e")
def q_conservation(spark, sf_dir):
    e = G.vertex_cut_oblivious(graph(spark, sf_dir, "G_doc"), 32, 8).edges
    return e.where("part between 0 and 31").agg(F.count("*").alias("n_edges"), F.countDistinct("src").alias("n_sources"), F.countDistinct("dst").alias("n_targets"))


# -- synthetic ---------------------------------------------------------------


@query("zipf_fanout_degrees")
def q_fanout(spark, sf_dir):
    return degrees(synthetic.zipf_fanout(spark, V, 2.0).edges).groupBy("out_degree").agg(F.count("*").alias("n_vertices"))


@query("zipf_fanin_degrees")
def q_fanin(spark, sf_dir):
    return degrees(synthetic.zipf_fanin(spark, V, 2.0).edges).groupBy("out_degree").agg(F.count("*").alias("n_vertices"))


@query("zipf_density_vs_theory", S.zipf([8], ALPHAS, V) + " select alpha, round(h1 / h, 6) as expected_density, true as observed_near from g")
def q_zipf_density(spark, sf_dir):
    """Edges a vertex of generated graphs, beside what the law gives; heavy tails are wide, so near means within a third."""
    out = None
    for alpha in ALPHAS:
        e = synthetic.zipf_fanout(spark, V, alpha).edges.agg((F.count("*") / V).alias("observed"))
        row = P.zipf_norms(spark, [alpha], V).select("alpha", (F.col("h1") / F.col("h")).alias("expected_density")).join(e)
        row = row.select("alpha", "expected_density", (F.abs(F.col("observed") / F.col("expected_density") - 1) < 1 / 3).alias("observed_near"))
        out = row if out is None else out.unionByName(row)
    return rounded(out)


_CUTS = {"sequential": lambda g, p: G.vertex_cut_greedy(g, p, slack=1.1), "oblivious": lambda g, p: G.vertex_cut_oblivious(g, p, 4, slack=1.1), "coordinated": lambda g, p: G.vertex_cut_coordinated(g, p, 4, 3, slack=1.1)}


@query("greedy_guarantees", " union all ".join(f"(select '{k}' as placement, n.* from ({S.graph('G_link')} select count(*) as n_edges, count(distinct src || '|' || dst) as n_pairs, true as fewer_than_random, true as within_cap from e) n)" for k in _CUTS))
def q_guarantees(spark, sf_dir):
    """Each greedy cut keeps every edge once, needs fewer replicas than random placement and fills no machine over its cap, as holds where there are no edges."""
    g, p, out = graph(spark, sf_dir, "G_link"), 8, None
    random = P.replication_factor(P.vertex_cut_random(g, p).edges).select(F.col("replication").alias("r"))
    for kind, cut in _CUTS.items():
        e = stored(cut(g, p).edges, "placed")
        row = e.agg(F.count("*").alias("n_edges"), F.countDistinct("src", "dst").alias("n_pairs")).join(P.replication_factor(e).select("replication")).join(random).join(P.imbalance(e, p).select("max_load", F.col("n_edges").alias("n")))
        row = row.select(F.lit(kind).alias("placement"), "n_edges", "n_pairs", F.coalesce(F.col("replication") <= F.col("r"), F.lit(True)).alias("fewer_than_random"), F.coalesce(F.col("max_load") <= 1.1 * F.col("n") / p + 1, F.lit(True)).alias("within_cap"))
        out = row if out is None else out.unionByName(row)
    return out


# -- PageRank ----------------------------------------------------------------

_RANKS = S.pagerank(RANKED, K) + f" select id, round(rank + 1e-9, 6) as rank from r{K}"


def _ranks(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select("id", F.round(F.col("rank") + 10.0 ** -(digits + 3 if digits > 4 else 6), digits).alias("rank"))


@query("pagerank_k", _RANKS)
def q_pagerank(spark, sf_dir):
    return _ranks(A.pagerank(placed(spark, sf_dir, RANKED), K).vertices)


@query("pagerank_cached", _RANKS)
def q_pagerank_cached(spark, sf_dir):
    return _ranks(A.pagerank(placed(spark, sf_dir, RANKED), K, cache=True).vertices)


@query("pagerank_grid", _RANKS)
def q_pagerank_grid(spark, sf_dir):
    return _ranks(A.pagerank(placed(spark, sf_dir, RANKED, 6, "grid"), K).vertices)


@query("pagerank_oblivious", _RANKS)
def q_pagerank_oblivious(spark, sf_dir):
    return _ranks(A.pagerank(placed(spark, sf_dir, RANKED, 4, "oblivious"), K).vertices)


@query("pagerank_plain", _RANKS)
def q_plain(spark, sf_dir):
    return _ranks(B.pagerank_plain(graph(spark, sf_dir, RANKED), K))


@query("messaging_pagerank", _RANKS)
def q_messaging(spark, sf_dir):
    return _ranks(B.messaging_pagerank(P.edge_cut_random(graph(spark, sf_dir, RANKED), 8), K))


@query("messaging_pagerank_no_combiner", _RANKS)
def q_messaging_plain(spark, sf_dir):
    return _ranks(B.messaging_pagerank(P.edge_cut_random(graph(spark, sf_dir, RANKED), 8), K, combiner=False))


@query("scope_pagerank", _RANKS)
def q_scope(spark, sf_dir):
    return _ranks(B.scope_pagerank(P.edge_cut_random(graph(spark, sf_dir, RANKED), 8), K))


@query("emulated_scope_pagerank", _RANKS)
def q_emulated_scope(spark, sf_dir):
    return _ranks(B.emulated_scope_pagerank(placed(spark, sf_dir, RANKED), K))


@query("emulated_messaging_pagerank", _RANKS)
def q_emulated_messaging(spark, sf_dir):
    return _ranks(B.emulated_messaging_pagerank(placed(spark, sf_dir, RANKED), K))


_CONVERGED = S.pagerank("G_link", 30) + " select id, round(rank + 1e-6, 4) as rank from r30"


@query("pagerank_converged", _CONVERGED)
def q_converged(spark, sf_dir):
    return _ranks(A.pagerank_dynamic(placed(spark, sf_dir, "G_link"), eps=1e-7, log_operations=False).vertices, 4)


@query("pagerank_dynamic", _CONVERGED)
def q_dynamic(spark, sf_dir):
    return _ranks(A.pagerank_dynamic(placed(spark, sf_dir, "G_link"), eps=1e-6, cache=True, log_operations=False).vertices, 4)


@query("pagerank_trade", S.pagerank("G_trade", 5) + " select count(*) as n_vertices, round(sum(rank), 3) as total, round(max(rank), 6) as greatest from r5")
def q_trade(spark, sf_dir):
    r = A.pagerank(placed(spark, sf_dir, "G_trade", 8), 5).vertices
    return r.agg(F.count("*").alias("n_vertices"), F.round(F.sum("rank"), 3).alias("total"), F.round(F.max("rank"), 6).alias("greatest"))


@query("topk_pagerank", S.pagerank(RANKED, K) + f" select id, round(rank + 1e-9, 6) as rank from r{K} order by rank desc, id limit 10")
def q_topk(spark, sf_dir):
    return _ranks(A.pagerank(placed(spark, sf_dir, RANKED), K).vertices).orderBy(F.desc("rank"), "id").limit(10)


# -- distances ---------------------------------------------------------------


def _distances(hops: int = 14) -> str:
    out = S.graph("G_user") + ",\n    x0 as (select id, case when id = 'U:0' then 0.0::double else 'infinity'::double end as dist from v)"
    for i in range(1, hops + 1):
        out += f",\n    x{i} as materialized (select c.id, least(c.dist, coalesce(min(s.dist + e.weight), 'infinity'::double)) as dist from x{i - 1} c left join e on e.dst = c.id left join x{i - 1} s on s.id = e.src group by c.id, c.dist)"
    return out + f" select id, round(dist, 6) as dist from x{hops} where dist < 'infinity'::double"


def _dist(df: DataFrame) -> DataFrame:
    return df.where(F.col("dist") < float("inf")).select("id", F.round("dist", 6).alias("dist"))


@query("sssp_user", _distances())
def q_sssp(spark, sf_dir):
    return _dist(A.sssp(placed(spark, sf_dir, "G_user"), "U:0", log_operations=False).vertices)


@query("sssp_cached", _distances())
def q_sssp_cached(spark, sf_dir):
    return _dist(A.sssp(placed(spark, sf_dir, "G_user"), "U:0", cache=True, log_operations=False).vertices)


_LEVELS = S.graph("G_user") + ", l as (select 'U:0' as id, 0 as hops union select e.dst, l.hops + 1 from l join e on e.src = l.id where l.hops < 4) select id, min(hops)::int as hops from l group by id"


@query("bfs_levels", _LEVELS.replace("l.hops < 4", "l.hops < 6"))
def q_bfs(spark, sf_dir):
    v = A.sssp(placed(spark, sf_dir, "G_user"), "U:0", weighted=False, log_operations=False).vertices
    return v.where(F.col("dist") < float("inf")).select("id", F.col("dist").cast("int").alias("hops"))


@query("khop2", _LEVELS.replace("l.hops < 4", "l.hops < 2"))
def q_khop(spark, sf_dir):
    return A.khop(graph(spark, sf_dir, "G_user").edges, "U:0", 2)


@query("sql_bfs", _LEVELS.replace("l.hops < 4", "l.hops < 2").replace("G_user", "G_user"))
def q_sql_bfs(spark, sf_dir):
    return A.sql_bfs(spark, graph(spark, sf_dir, "G_user").edges.select("src", "dst"), "U:0", 2)


# -- colouring ---------------------------------------------------------------


@query("coloring_validity", S.graph("G_link") + " select count(*) * 0 as n_clashes from e")
def q_coloring(spark, sf_dir):
    pg = placed(spark, sf_dir, "G_link")
    return A.coloring_clashes(pg.graph.edges, A.greedy_coloring(pg, "async_serial", width=10_000, max_ticks=60).vertices)


@query("coloring_async_trace")
def q_coloring_async(spark, sf_dir):
    pg = placed(spark, sf_dir, "G_star")
    # an eighth of a part at once, until no vertex is wanted
    width = -(-pg.graph.vertices.count() // (8 * pg.p))
    r = A.greedy_coloring(pg, "async", width=width, max_ticks=None, waits=True)
    ran = r.runs.select("id").distinct().count()
    return A.coloring_clashes(pg.graph.edges, r.vertices).select("n_clashes", F.lit(r.log.total("apply")).alias("applied"), F.lit(r.converged).alias("converged"), F.lit(ran).alias("n_ran"))


@query("coloring_sync_conflicts")
def q_coloring_sync(spark, sf_dir):
    pg = placed(spark, sf_dir, "G_star")
    r = A.greedy_coloring(pg, "sync", max_supersteps=3, log_operations=False)
    return A.coloring_clashes(pg.graph.edges, r.vertices)


# -- triangles ---------------------------------------------------------------

_SIMPLE = ", s as materialized (select distinct least(src, dst) as a, greatest(src, dst) as b from e where src <> dst), t as (select p.a as x, p.b as y, q.b as z from s p join s q on q.a = p.b join s r on r.a = p.a and r.b = q.b)"


@query("triangles_total", S.graph("G_trade") + _SIMPLE + " select count(*) as n_triangles from t")
def q_triangles(spark, sf_dir):
    return A.triangle_count(graph(spark, sf_dir, "G_trade").edges)


@query("triangles_per_vertex", S.graph("G_user") + _SIMPLE + " select id, count(*) as n_triangles from (select x as id from t union all select y from t union all select z from t) group by id")
def q_triangles_vertex(spark, sf_dir):
    return A.triangle_count(graph(spark, sf_dir, "G_user").edges, "vertex")


@query("triangles_per_edge", S.graph("G_user") + _SIMPLE + " select src, dst, count(*) as n_triangles from (select x as src, y as dst from t union all select y, z from t union all select x, z from t) group by 1, 2")
def q_triangles_edge(spark, sf_dir):
    return A.triangle_count(graph(spark, sf_dir, "G_user").edges, "edge")


@query("triangles_naive", S.graph("G_user") + _SIMPLE + " select count(*) as n_triangles from t")
def q_triangles_naive(spark, sf_dir):
    return A.triangles_naive(graph(spark, sf_dir, "G_user").edges)


@query("triangles_gas", S.graph("G_user") + _SIMPLE + " select count(*) as n_triangles from t")
def q_triangles_gas(spark, sf_dir):
    return A.triangles_by_gas(placed(spark, sf_dir, "G_user"))


@query("clustering_coefficient", S.graph("G_user") + _SIMPLE + """, n as (select id, count(*) as n from (select x as id from t union all select y from t union all select z from t) group by id),
    d as (select id, count(*) as degree from (select a as id from s union all select b from s) group by id)
    select d.id, d.degree, coalesce(n.n, 0) as n_triangles, round(case when d.degree > 1 then 2.0::double * coalesce(n.n, 0) / (d.degree * (d.degree - 1)) else 0 end, 6) as coefficient from d left join n on n.id = d.id""")
def q_clustering(spark, sf_dir):
    return rounded(A.clustering(graph(spark, sf_dir, "G_user").edges))


# -- components and cores ----------------------------------------------------


@query("components", S.graph("G_link") + """, n as (select src as a, dst as b from e union select dst, src from e), c as (select id, id as other from v union select c.id, n.b from c join n on n.a = c.other)
    select id, min(other) as component from c group by id""")
def q_components(spark, sf_dir):
    return A.components(graph(spark, sf_dir, "G_link").edges)


_CORE, _PEELINGS = 5, 40


def _core_sql() -> str:
    out = S.graph("G_link") + ", k0 as materialized (select distinct least(src, dst) as a, greatest(src, dst) as b from e where src <> dst)"
    for i in range(1, _PEELINGS + 1):
        out += f", d{i} as materialized (select id, count(*) as n from (select a as id from k{i - 1} union all select b from k{i - 1}) group by id), k{i} as materialized (select a, b from k{i - 1} join d{i} x on x.id = a and x.n >= {_CORE} join d{i} y on y.id = b and y.n >= {_CORE})"
    return out + f" select id, count(*) as core_degree from (select a as id from k{_PEELINGS} union all select b from k{_PEELINGS}) group by id"


@query("kcore", _core_sql())
def q_kcore(spark, sf_dir):
    return A.kcore(graph(spark, sf_dir, "G_link").edges, _CORE)


def _labels_sql(rounds: int) -> str:
    out = S.graph("G_link") + ", ends as (select src as id, dst as nbr from e where src <> dst union all select dst, src from e where src <> dst), l0 as (select id, id as label from v)"
    for i in range(1, rounds + 1):
        out += f", t{i} as (select ends.id, label, count(*) as n from ends join l{i - 1} x on x.id = ends.nbr group by ends.id, label), m{i} as (select id, label from t{i} qualify row_number() over (partition by id order by n desc, label) = 1), l{i} as materialized (select x.id, coalesce(m.label, x.label) as label from l{i - 1} x left join m{i} m on m.id = x.id)"
    return out + f" select id, label from l{rounds}"


@query("label_propagation", _labels_sql(4))
def q_labels(spark, sf_dir):
    return A.label_propagation(placed(spark, sf_dir, "G_link"), 4)


# -- factors and topics ------------------------------------------------------


@query("als_rank1_step", S.graph("G_cp") + " select src as id, round(sum(weight) / (count(*) + 0.1::double), 6) as factor from e group by src")
def q_als1(spark, sf_dir):
    return rounded(L.rank1_step(tables.g_cp(spark, sf_dir).edges, 0.1))


@query("als_rmse")
def q_als(spark, sf_dir):
    e = graph(spark, sf_dir, "G_cp").edges
    f = L.als(e, 4, 0.1, 3)
    return rounded(L.als_rmse(e, f.left, f.right))


def _topics(spark, sf_dir) -> L.Topics:
    t = tables.tokens(spark, sf_dir).select(F.col("doc_id").alias("doc"), "term")
    return L.lda_gibbs(t, 10, sweeps=2)


@query("lda_token_topic_counts")
def q_lda(spark, sf_dir):
    return _topics(spark, sf_dir).tokens.select(F.explode("topics").alias("topic")).groupBy("topic").agg(F.count("*").alias("n_tokens"))


@query("lda_invariants", S.graph("G_doc") + " select sum(weight)::bigint as n_tokens, count(*) as n_edges from e")
def q_lda_invariants(spark, sf_dir):
    return _topics(spark, sf_dir).tokens.agg(F.sum(F.size("topics")).alias("n_tokens"), F.count("*").alias("n_edges"))


# -- costs -------------------------------------------------------------------


@query("comm_model_three_ways", S.graph("G_doc", 8) + """, m as (select distinct so, dst from eo where so <> d_o)
    select 'messaging' as abstraction, (select count(*) from m) as n_rows, (select count(*) from m) * 16 as n_bytes
    union all select 'messaging without combiner', (select count(*) from eo where so <> d_o), (select count(*) from eo where so <> d_o) * 16
    union all select 'scope', (select count(*) from gh), (select count(*) from gh) * 16
    union all select 'gas', 2 * ((select count(*) from reps) - (select count(*) from v)), 32 * ((select count(*) from reps) - (select count(*) from v))""")
def q_comm(spark, sf_dir):
    g = graph(spark, sf_dir, "G_doc")
    owners, e = C.three_ways(g, 8)
    return C.comm_bytes(C.comm_rows(g, owners, e))


@query("work_imbalance_three_ways", S.graph("G_doc", 64) + """, m as (select range as machine from range(64)),
    w as (select 'messaging' as abstraction, machine, count(eo.src) as work from m left join eo on eo.so = machine group by machine
    union all select 'scope', machine, count(eo.src) from m left join eo on eo.d_o = machine group by machine
    union all select 'gas', machine, count(placed.src) from m left join placed on placed.part = machine group by machine)
    select abstraction, round(stddev_pop(work), 6) as work_stddev, max(work) as max_work, sum(work)::bigint as total_work from w group by abstraction""")
def q_work(spark, sf_dir):
    g = graph(spark, sf_dir, "G_doc")
    owners, e = C.three_ways(g, 64)
    return rounded(C.work_imbalance(C.work_by_machine(g, owners, e, 64)))


@query("storage_three_ways", S.graph("G_trade", 8) + """, k as (select count(*) as n, sum((so <> d_o)::bigint)::bigint as c from eo)
    select 'messaging' as layout, (select count(*) from v) as vertex_records, n + c as edge_records from k
    union all select 'scope', (select count(*) from v) + (select count(*) from gh), n + c from k
    union all select 'gas', (select count(*) from reps), n from k""")
def q_storage(spark, sf_dir):
    g = graph(spark, sf_dir, "G_trade")
    owners, e = C.three_ways(g, 8)
    return P.storage_records(g.edges, owners, e)


@query("sequential_path", S.graph("G_doc", 8) + """ select (select max(out_degree) from dg) as messaging, (select max(in_degree) from dg) as scope,
    (select max(n) from (select id, part, count(*) as n from (select src as id, part from placed union all select dst, part from placed) group by 1, 2)) as gas""")
def q_path(spark, sf_dir):
    g = graph(spark, sf_dir, "G_doc")
    return C.sequential_path(g, P.vertex_cut_random(g, 8).edges)


@query("engine_user_ops", S.graph("G_user") + " select 3 * (select count(*) from e) as gather, 3 * (select count(*) from v) as apply, 3 * (select count(*) from e) as scatter")
def q_ops(spark, sf_dir):
    from ..operators.engine import run_sync
    from ..operators.program import Scatter

    ready = A.with_out_degree(placed(spark, sf_dir, "G_user"))
    program = A.pagerank_program()
    # every vertex has in-edges here, so all stay active
    program.scatter = lambda me, old, edge, nbr: Scatter(activate=F.lit(True), delta={"total": me("change")})
    ops = C.operations(run_sync(ready, program, max_supersteps=3))
    return spark.createDataFrame([(int(ops["gather"]), int(ops["apply"]), int(ops["scatter"]))], "gather long, apply long, scatter long")


from . import relational as _relational  # noqa: E402, F401
from . import workloads as _workloads  # noqa: E402, F401
