from skewgraph.operators import algorithms as A
from skewgraph.operators import baselines as B
from skewgraph.operators import placement as P
from skewgraph.operators.graph import PropertyGraph
from skewgraph.operators.storage import stored
from skewgraph.plans import registry, workloads
from skewgraph.sources import synthetic


def small(spark):
    g = synthetic.zipf_fanout(spark, 60, 1.8)
    return PropertyGraph(g.vertices, stored(g.edges, "zipf"))


def ranks(vertices):
    return {r.id: round(r.rank, 9) for r in vertices.collect()}


def test_a_turned_placement_is_one_of_the_turned_graph(spark):
    g = small(spark)
    back = g.invert()
    turned = P.turned(P.place(B.ready(g), 4, "coordinated", loaders=2, batches=2), B.ready(back).vertices)
    assert sorted((r.src, r.dst) for r in turned.graph.edges.collect()) == sorted((r.src, r.dst) for r in back.edges.collect())
    assert {(r.id, r.part) for r in turned.routing.collect()} == {(r.id, r.part) for r in P.replicas(turned.graph.edges).collect()}
    assert ranks(A.pagerank(turned, 2).vertices) == ranks(A.pagerank(P.place(back, 4), 2).vertices) == ranks(B.messaging_pagerank(P.edge_cut_random(back, 4), 2))


def test_each_graph_is_placed_once_each_way(spark, monkeypatch):
    g, calls, place = small(spark), [], P.place
    monkeypatch.setattr(workloads, "_synthetic", lambda *_: iter([(1.8, "out", g), (1.8, "in", g.invert())]))
    monkeypatch.setattr(P, "place", lambda graph, p, strategy="random", **o: calls.append(strategy) or place(graph, p, strategy, **o))
    rows = registry.queries()["w11_runtime_three_ways"](spark, "").collect()
    assert calls == ["random", "coordinated"]
    assert [(r.alpha, r.fan, r.abstraction) for r in rows] == [(1.8, f, a) for f in ("out", "in") for a in ("messaging", "scope", "gas", "gas greedy")]
