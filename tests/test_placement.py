import random

import pytest
from pyspark.sql import functions as F

from skewgraph.operators import greedy, placement
from skewgraph.operators.graph import PropertyGraph, degrees


def graph(spark, pairs):
    return PropertyGraph.from_edges(spark.createDataFrame([(str(a), str(b)) for a, b in pairs], "src string, dst string"))


def random_graph(spark, n=60, m=400, seed=1):
    r = random.Random(seed)
    return graph(spark, {(min(a, b), max(a, b)) for a, b in (((int(n * r.random() ** 2)), r.randrange(n)) for _ in range(m)) if a != b})


def test_illustration_of_ghosts_and_mirrors(spark):
    e = spark.createDataFrame([("1", "3", 0), ("2", "3", 1), ("3", "4", 2)], "src string, dst string, part int")
    owners = spark.createDataFrame([("1", 0), ("2", 0), ("3", 1), ("4", 2)], "id string, owner int")
    assert placement.ghosts(e, owners).count() == 5
    assert placement.mirrors(e).first()[0] == 2


def test_star(spark):
    g = graph(spark, [(0, i) for i in range(1, 101)])
    e = placement.vertex_cut_random(g, 4).edges
    spans = {r.id: r["count"] for r in placement.replicas(e).groupBy("id").count().collect()}
    assert spans["0"] == 4 and all(spans[str(i)] == 1 for i in range(1, 101))
    assert placement.imbalance(e, 4).first().n_edges == 100
    assert placement.meets_balance(e, 4, 4.0) and not placement.meets_balance(e, 4, 1.0)


@pytest.mark.parametrize("alpha, replication, cut, ratio", [(1.8, 2.364, 12.608, 5.33), (2.0, 1.978, 5.207, 2.63), (2.2, 1.718, 2.817, 1.64)])
def test_expected_costs_at_8(spark, alpha, replication, cut, ratio):
    r = placement.replication_curve(spark, [8], [alpha], 10_000).first()
    assert round(r.replication, 3) == replication and round(r.cut_per_vertex, 3) == cut and round(r.ratio, 2) == ratio


def test_conversion_has_fewer_mirrors_than_ghosts(spark):
    for seed in (1, 2):
        g = random_graph(spark, seed=seed)
        owners = placement.edge_cut_random(g, 5).vertices
        n = placement.ghosts(g.edges, owners).count()
        e = placement.vertex_cut_from_edge_cut(g, owners).edges
        assert e.count() == g.edges.count()
        assert placement.mirrors(e).first()[0] < n
    whole = graph(spark, [(1, 2)])
    same = whole.vertices.withColumn("owner", F.lit(0))
    assert placement.ghosts(whole.edges, same).count() == 0 == placement.mirrors(placement.vertex_cut_from_edge_cut(whole, same).edges).first()[0]


def test_routing_has_one_master(spark):
    e = placement.vertex_cut_random(random_graph(spark), 6).edges
    r = placement.build_routing(e)
    assert r.groupBy("id").agg(F.sum(F.col("is_master").cast("int")).alias("n")).where("n <> 1").isEmpty()
    assert r.count() == placement.replicas(e).count()


def test_observed_replication_is_near_the_expected(spark):
    g = random_graph(spark, 200, 3000)
    e = placement.vertex_cut_random(g, 8).edges
    want = placement.expected_replication(degrees(g.edges), 8).first()[0]
    assert abs(placement.replication_factor(e).first().replication / want - 1) < 0.05


def test_grid_spans_a_row_and_a_column(spark):
    e = placement.vertex_cut_grid(random_graph(spark, 100, 2000), 16).edges
    assert placement.replicas(e).groupBy("id").count().agg(F.max("count")).first()[0] <= 8


def parts(g):
    return sorted((r.src, r.dst, r.part) for r in g.edges.collect())


def test_greedy_ends_meet(spark):
    g = random_graph(spark)
    sequential = parts(greedy.vertex_cut_greedy(g, 6))
    assert parts(greedy.vertex_cut_oblivious(g, 6, loaders=1)) == sequential
    assert parts(greedy.vertex_cut_coordinated(g, 6, loaders=1, batches=1)) == sequential
    assert parts(greedy.vertex_cut_coordinated(g, 6, loaders=3, batches=1)) == parts(greedy.vertex_cut_oblivious(g, 6, loaders=3))


def test_greedy_replicates_less_and_keeps_all_edges(spark):
    g = random_graph(spark, 200, 1500)
    base = placement.replication_factor(placement.vertex_cut_random(g, 16).edges).first().replication
    for cut in (greedy.vertex_cut_greedy(g, 16), greedy.vertex_cut_coordinated(g, 16, 3, 3)):
        assert cut.edges.count() == g.edges.count()
        assert placement.replication_factor(cut.edges).first().replication < base


def test_more_than_62_machines(spark):
    g = random_graph(spark, 200, 1500)
    e = greedy.vertex_cut_coordinated(g, 100, 2, 2).edges
    assert e.count() == g.edges.count() and e.agg(F.max("part")).first()[0] <= 99


def test_cap_on_loads(spark):
    g = random_graph(spark, 100, 1200)
    e = greedy.vertex_cut_greedy(g, 8, order=[F.col("src"), F.col("dst")], slack=1.1).edges
    assert placement.imbalance(e, 8).first().imbalance <= 1.1 + 8 / g.edges.count()


@pytest.mark.parametrize("loaders", [1, 4, 16])
def test_cap_is_shared_by_loaders(spark, loaders):
    g = random_graph(spark, 300, 6000)
    n, p, slack = g.edges.count(), 16, 1.05
    e = greedy.vertex_cut_coordinated(g, p, loaders, 3, slack=slack).edges
    assert e.count() == n and placement.imbalance(e, p).first().imbalance <= slack + p / n


def test_room_shares_add_up():
    for room, counts in (([7, 0, 5, 100], [3, 9, 0, 1]), ([10] * 32, [20] * 16), ([1, 2], [0])):
        shares = greedy.room_shares(room, counts)
        assert sum(counts) == 0 or [sum(x[m] for x in shares) for m in range(len(room))] == room
        assert all(abs(sum(x) - sum(room) * n / max(1, sum(counts))) <= 2 for x, n in zip(shares, counts))


def test_loaders_remember_what_earlier_batches_placed(spark):
    """machine_bits carries the edges seen, so that remaining ones are counted over all batches."""
    g = random_graph(spark, 60, 400)
    e = placement.vertex_cut_random(g, 4).edges
    first, second = e.where("part < 2"), e.where("part >= 2")
    both = greedy.machine_bits(second, 4, greedy.machine_bits(first, 4))
    want = {r.id: r.degree for r in degrees(e).collect()}
    assert {r.id: r.seen for r in both.collect()} == want


def test_four_cases_of_a_loader():
    x = greedy.Loader(4)
    assert x.put("a", "b", 1, 1) == 0  # neither is known: the least loaded
    assert x.put("c", "d", 1, 1) == 1
    assert x.put("a", "e", 5, 1) == 0  # one is known
    assert x.put("a", "c", 5, 1) == 0  # both, apart: where the busier end is
    assert x.put("a", "c", 1, 5) == 0  # both on machine 0 now


def test_sums_over_large_zipf_laws_equal_those_term_by_term(spark):
    import numpy as np

    v, p = 300_000, 64
    d = np.arange(1, v, dtype=float)
    for alpha in (1.0, 1.8, 2.2):
        h, h1, miss = (d**-alpha).sum(), (d ** (1 - alpha)).sum(), ((1 - 1 / p) ** d * d**-alpha).sum()
        r = placement.zipf_norms(spark, [alpha], v).first()
        assert abs(r.h / h - 1) < 1e-9 and abs(r.h1 / h1 - 1) < 1e-9
        c = placement.replication_curve(spark, [p], [alpha], v).first()
        assert abs(c.replication / (p * (1 - miss / h)) - 1) < 1e-9 and abs(c.cut_per_vertex / ((1 - 1 / p) * h1 / h) - 1) < 1e-9


def test_sql_functions_sum_large_zipf_laws(spark):
    import numpy as np

    from skewgraph.functions.register import register

    register(spark)
    d = np.arange(1, 300_000, dtype=float)
    r = spark.sql("select zipf_norm(300000, 1.0) a, zipf_norm(300000, 1.8) b, zipf_norm(10000, 1.8) c").first()
    assert abs(r.a / (1 / d).sum() - 1) < 1e-9 and abs(r.b / (d**-1.8).sum() - 1) < 1e-9 and abs(r.c / (d[:9999] ** -1.8).sum() - 1) < 1e-9
    t = spark.sql("select * from expected_replication_table(8, 8, 1.8, 300000)").first()
    assert abs(t.replication / (8 * (1 - ((7 / 8) ** d * d**-1.8).sum() / (d**-1.8).sum())) - 1) < 1e-9


@pytest.mark.parametrize("cut", [greedy.vertex_cut_greedy, lambda g, p: greedy.vertex_cut_oblivious(g, p, 3), lambda g, p: greedy.vertex_cut_coordinated(g, p, 3, 2)])
def test_greedy_keeps_edges_with_a_null_end(spark, cut):
    e = spark.createDataFrame([(None, "a"), ("b", "a"), (None, "c"), ("d", None)], "src string, dst string")
    placed = cut(PropertyGraph.from_edges(e), 4).edges
    assert sorted(map(str, placed.drop("part").collect())) == sorted(map(str, e.collect())) and placed.where("part between 0 and 3").count() == 4


def test_greedy_joins_vertices_and_no_edges(spark):
    """What a loader knows of its vertices comes to it as rows of their own; no column of arrays goes to Python, which takes several times as long."""
    g = random_graph(spark)
    edges = g.edges.withColumn("weight", F.lit(1.0))
    plan = greedy.vertex_cut_oblivious(PropertyGraph(g.vertices, edges), 6, 3).edges._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join ") == 1 and "array<" not in plan


def test_greedy_guarantees_equal_their_sql_on_odd_pages(spark, tmp_path):
    """Without links, and with a page that has no id."""
    import duckdb

    from skewgraph.plans import registry

    for name, rows in (("none", [(1, "<p>")]), ("null", [(None, '<a href="/x">'), (1, '<a href="/x"> <a href="/y">'), (2, '<a href="/x">')])):
        spark.createDataFrame(rows, "page_id long, html string").write.parquet(f"{tmp_path}/{name}/pages.parquet")
        db = duckdb.connect()
        db.execute(f"create view pages as select * from '{tmp_path}/{name}/pages.parquet/*.parquet'")
        want = db.execute(registry.oracle_sql()["greedy_guarantees"]).fetchall()
        assert sorted(map(tuple, registry.queries()["greedy_guarantees"](spark, f"{tmp_path}/{name}").collect())) == sorted(want)
