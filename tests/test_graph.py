import pandas as pd

from skewgraph.operators.algorithms import components, kcore, label_propagation, triangle_count, triangles_naive
from skewgraph.operators.components import connected_components
from skewgraph.operators.graph import PropertyGraph, build_id_map, degrees, top_share
from skewgraph.operators.placement import place
from skewgraph.operators.storage import lead_by_range
from skewgraph.sources import synthetic


def edges(spark, pairs, kind="string"):
    return spark.createDataFrame([(str(a), str(b)) if kind == "string" else (a, b) for a, b in pairs], f"src {kind}, dst {kind}")


def test_degrees_and_simple(spark):
    e = edges(spark, [(1, 2), (1, 2), (2, 2), (2, 3)])
    d = {r.id: (r.in_degree, r.out_degree, r.degree) for r in degrees(e).collect()}
    assert d == {"1": (0, 2, 2), "2": (3, 2, 5), "3": (1, 0, 1)}
    g = PropertyGraph.from_edges(e)
    assert sorted(map(tuple, g.simple().edges.collect())) == [("1", "2"), ("2", "3")]
    assert g.undirected().edges.count() == 2
    assert sorted(map(tuple, g.invert().edges.collect()))[0] == ("2", "1")


def test_empty_graph(spark):
    e = edges(spark, []).limit(0)
    assert degrees(e).count() == 0 and triangle_count(e).first()[0] == 0
    assert connected_components(edges(spark, [], "long"), "src", "dst").count() == 0


def test_id_map_is_dense_and_ordered(spark):
    ids = spark.createDataFrame([(f"k{i:03d}",) for i in range(100)] * 2, "id string")
    rows = sorted((r.number, r.id) for r in build_id_map(ids).collect())
    assert rows == [(i, f"k{i:03d}") for i in range(100)]


def test_lead_by_range(spark):
    df = spark.createDataFrame([(i * 7 % 101, i % 5) for i in range(101)], "k long, v long")
    got = {r.k: r.next_v for r in lead_by_range(df, ["k"], ["v"]).collect()}
    p = df.toPandas().sort_values("k")
    want = dict(zip(p.k, [None if pd.isna(x) else int(x) for x in p.v.shift(-1)]))
    assert got == want


def test_components(spark):
    pairs = [(i, i + 1) for i in range(1, 40)] + [(100, 101), (101, 102), (200, 200)]
    found = {r.id: r.component for r in connected_components(edges(spark, pairs, "long"), "src", "dst").collect()}
    assert all(found[i] == 1 for i in range(1, 41)) and {found[i] for i in (100, 101, 102)} == {100} and 200 not in found
    labels = {r.id: r.component for r in components(edges(spark, [("a", "b"), ("c", "b"), ("x", "y")])).collect()}
    assert labels == {"a": "a", "b": "a", "c": "a", "x": "x", "y": "x"}


def test_triangles_of_k5_and_shared_edge(spark):
    k5 = edges(spark, [(a, b) for a in range(5) for b in range(a + 1, 5)])
    assert triangle_count(k5).first()[0] == 10 == triangles_naive(k5).first()[0]
    assert {r.n_triangles for r in triangle_count(k5, "vertex").collect()} == {6}
    assert triangle_count(edges(spark, [(1, 2), (2, 3), (1, 3), (2, 4), (3, 4)])).first()[0] == 2


def test_kcore_and_labels(spark):
    e = edges(spark, [(a, b) for a in range(4) for b in range(a + 1, 4)] + [(3, 9), (9, 10)])
    assert sorted(r.id for r in kcore(e, 3).collect()) == ["0", "1", "2", "3"]
    labels = label_propagation(place(PropertyGraph.from_edges(e), 2), 3)
    assert labels.count() == 6


def test_zipf_fanout_has_even_in_degrees(spark):
    g = synthetic.zipf_fanout(spark, 1000, 1.8)
    d = degrees(g.edges).toPandas()
    assert d.in_degree.max() - d.in_degree.min() <= 3
    assert g.edges.count() == g.edges.distinct().count()
    assert d.out_degree.max() > 10 * d.out_degree.median()
    assert top_share(g.edges, 0.01).first().share > 0.1
    assert degrees(synthetic.zipf_fanin(spark, 1000, 1.8).edges).toPandas().out_degree.max() <= d.in_degree.max()
