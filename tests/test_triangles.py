import random
from itertools import combinations

import pytest

from skewgraph.operators import algorithms as A
from skewgraph.plans import registry, workloads  # noqa: F401
from skewgraph.sources import tables


def some_edges(seed=5, n=40, m=260):
    """With loops, repeats, both directions, a hub and null ends."""
    r = random.Random(seed)
    e = [(r.randrange(n) - 7, r.randrange(n) - 7) for _ in range(m)] + [(-7, k - 7) for k in range(n)]
    return e + [(b, a) for a, b in e[:50]] + [(1, None), (None, 2), (None, None)]


def brute(e):
    pairs = {(min(x), max(x)) for x in e if None not in x and x[0] != x[1]}
    ids = sorted({v for x in pairs for v in x})
    return {t for t in combinations(ids, 3) if all(p in pairs for p in combinations(t, 2))}


@pytest.mark.parametrize("arcs, degrees", [(1_000_000, 4_000_000), (16, 4_000_000), (16, 0)])
@pytest.mark.parametrize("kind", ["long", "int", "string"])
def test_triangles_are_those_of_brute_force(spark, monkeypatch, kind, arcs, degrees):
    monkeypatch.setattr(A, "PART_ARCS", arcs)
    monkeypatch.setattr(A, "LOCAL_DEGREES", degrees)
    rows = some_edges() if kind != "string" else [tuple(None if v is None else f"v{v}" for v in x) for x in some_edges()]
    e = spark.createDataFrame(rows, f"src {kind}, dst {kind}")
    want = brute(rows)
    got = [tuple(sorted(r)) for r in A.triangle_rows(e).collect()]
    assert len(want) > 50 and len(got) == len(want) and set(got) == want
    assert A.triangle_count(e).first()[0] == A.triangles_naive(e).first()[0] == len(want)


def test_paths_of_two_edges_are_not_dealt(spark):
    e = spark.createDataFrame(some_edges(), "src long, dst long")
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        plan = A.triangle_rows(e)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
    # lists are dealt on either side of one join, and nothing above it
    assert plan.count("Join") == 1 and plan.count("Exchange") == 2
    assert plan.index("Join") < plan.index("Exchange")


def test_numbered_pairs_are_those_of_the_trade_graph(spark, sf_dir):
    def named(v):
        return "CPS"[v >> 60] + f":{v & (1 << 60) - 1}"

    got = {(named(r.src), named(r.dst)) for r in tables.trade_pairs(spark, sf_dir).collect()}
    want = {(min(r.src, r.dst), max(r.src, r.dst)) for r in tables.g_trade(spark, sf_dir).edges.collect()}
    assert got == want


def test_both_systems_count_what_the_trade_graph_has(spark, sf_dir):
    n = registry.queries()["triangles_total"](spark, sf_dir).first()[0]
    assert [(r.method, r.n_triangles) for r in registry.queries()["w20_triangle_systems"](spark, sf_dir).collect()] == [("oriented", n), ("naive", n)]
