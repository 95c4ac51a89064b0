import pytest
from pyspark.sql import functions as F

from skewgraph.operators import algorithms as A
from skewgraph.operators import baselines as B
from skewgraph.operators import cost, engine
from skewgraph.operators.graph import Dir, PropertyGraph
from skewgraph.operators.placement import edge_cut_random, place
from skewgraph.operators.program import Scatter, VertexProgram, check_combine
from skewgraph.operators.snapshot import run_with_snapshots

PAIRS = [("a", "b"), ("a", "c"), ("b", "c"), ("c", "a"), ("d", "c"), ("e", "d"), ("b", "e")]


@pytest.fixture(scope="module")
def placed(spark):
    g = PropertyGraph.from_edges(spark.createDataFrame([(a, b, float(i % 3 + 1)) for i, (a, b) in enumerate(PAIRS)], "src string, dst string, weight double"))
    return place(g, 3)


def exact_ranks(k):
    ids = sorted({x for p in PAIRS for x in p})
    out = {i: sum(1 for a, _ in PAIRS if a == i) for i in ids}
    rank = dict.fromkeys(ids, 1.0)
    for _ in range(k):
        rank = {i: 0.15 + 0.85 * sum(rank[a] / out[a] for a, b in PAIRS if b == i) for i in ids}
    return rank


def ranks(df):
    return {r.id: round(r["rank"], 9) for r in df.select("id", "rank").collect()}


def test_all_forms_of_pagerank_agree(spark, placed):
    want = {k: round(v, 9) for k, v in exact_ranks(4).items()}
    g = edge_cut_random(placed.graph, 3)
    assert ranks(A.pagerank(placed, 4).vertices) == want
    assert ranks(A.pagerank(placed, 4, cache=True).vertices) == want
    assert ranks(B.pagerank_plain(placed.graph, 4)) == want
    assert ranks(B.messaging_pagerank(g, 4)) == want == ranks(B.messaging_pagerank(g, 4, combiner=False))
    assert ranks(B.scope_pagerank(g, 4)) == want
    assert ranks(B.emulated_scope_pagerank(placed, 4)) == want
    assert ranks(B.emulated_messaging_pagerank(placed, 4)) == want


def test_sync_is_the_same_for_any_number_of_machines(spark, placed):
    assert ranks(A.pagerank(place(placed.graph, 1), 3).vertices) == ranks(A.pagerank(place(placed.graph, 7), 3).vertices)


def test_cache_saves_gathers_and_stays_true(spark, placed):
    plain = A.pagerank_dynamic(placed, 1e-4)
    cached = A.pagerank_dynamic(placed, 1e-4, cache=True)
    assert plain.converged and cached.converged
    assert {k: round(v, 5) for k, v in ranks(plain.vertices).items()} == {k: round(v, 5) for k, v in ranks(cached.vertices).items()}
    assert cost.cache_gain(plain, cached) > 0.3
    program = A.pagerank_program(1e-4)
    assert engine.audit_cache(A.with_out_degree(placed), program, cached).isEmpty()


def test_edges_do_not_move(spark, placed):
    """With broadcasts off, no exchange stands above the scan of the edges; states and sums are exchanged."""
    held = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        ready = A.with_out_degree(placed)
        for program in (A.pagerank_program(1e-3), A.sssp_program("e"), A.components_program(), A.coloring_program()):
            stage = engine._Stage(ready, program)
            state = engine.stored(engine.initial_state(ready, program), "state")
            rows, s = stage.scattered(stage.edges, state, state, state)
            for df in (stage.gathered(stage.edges, state), stage.gathered(stage.edges, state, state.select("id")), stage.signalled(rows, s)):
                lines = df._jdf.queryExecution().executedPlan().toString().split("\n")
                depth = [len(x) - len(x.lstrip(" :+-")) for x in lines]
                scans = [i for i, x in enumerate(lines) if "Scan" in x and "Bucketed: true" in x]
                assert scans and not any("skewgraph_edges" in x and "Bucketed: false" in x for x in lines)
                for i in scans:
                    over, at = [], depth[i]
                    for j in range(i - 1, -1, -1):
                        if depth[j] < at:
                            over.append(lines[j])
                            at = depth[j]
                    moved = [x for x in over if "Exchange" in x]
                    # the one exchange is that of the parts' sums, above a sum by part
                    assert len(moved) == 1 and "hashpartitioning(id" in moved[0] and any("_home" in x and "Aggregate" in x for x in over[: over.index(moved[0])])
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", held)


def test_deltas_derived_from_gather(spark, placed):
    for eps in (1e-5,):
        program = A.pagerank_program(eps)
        program.scatter = lambda me, old, edge, nbr: Scatter(activate=F.abs(me("change")) > eps, delta="group")
        r = engine.run_sync(A.with_out_degree(placed), program, max_supersteps=None, cache=True)
        assert r.converged and engine.audit_cache(A.with_out_degree(placed), program, r, digits=3).isEmpty()
        assert {k: round(v, 3) for k, v in ranks(r.vertices).items()} == {k: round(v, 3) for k, v in exact_ranks(80).items()}
    bad = A.coloring_program()
    bad.scatter = lambda me, old, edge, nbr: Scatter(delta="group")
    with pytest.raises(ValueError):
        engine.run_sync(placed, bad, max_supersteps=1, cache=True)


def test_a_vertex_activates_itself(spark, placed):
    """Three rounds without a word to the neighbours."""
    program = VertexProgram(
        "count", init=lambda v: {"x": F.lit(0)}, apply=lambda me, acc: {"x": me("x") + 1}, scatter_nbrs=Dir.ALL,
        scatter=lambda me, old, edge, nbr: Scatter(activate_me=me("x") < 3),
    )
    start = spark.createDataFrame([("a",), ("d",)], "id string")
    for run in (engine.run_sync, engine.run_async, engine.run_async_serial):
        r = run(placed, program, start=start)
        assert r.converged and {x.id: x.x for x in r.vertices.collect()} == {"a": 3, "b": 0, "c": 0, "d": 3, "e": 0}


@pytest.mark.parametrize("policy", ["fifo", lambda me: F.abs(me("change"))])
def test_asynchronous_caching(spark, placed, policy):
    """Kept accumulators change with the deltas, and calls of gather are saved."""
    ready, program = A.with_out_degree(placed), A.pagerank_program(0.03)
    plain = engine.run_async(ready, program, width=1, max_ticks=None, policy=policy)
    cached = engine.run_async(ready, program, width=1, max_ticks=None, policy=policy, cache=True)
    want = exact_ranks(100)
    for r in (plain, cached):
        assert r.converged and all(abs(v - want[k]) < 0.3 for k, v in ranks(r.vertices).items())
    assert cost.cache_gain(plain, cached) > 0.1 and engine.audit_cache(ready, program, cached, digits=6).isEmpty()


def test_missing_delta_clears_the_cache(spark, placed):
    program = A.pagerank_program(1e-9)
    program.scatter = lambda me, old, edge, nbr: Scatter(activate=F.lit(True), delta={"total": F.when(F.col("id") != "a", me("change"))})
    r = engine.run_sync(A.with_out_degree(placed), program, max_supersteps=1, cache=True)
    assert sorted(x.id for x in r.cache.collect()) == ["a", "d", "e"]  # b and c hear from a


def test_distances(spark, placed):
    for cache in (False, True):
        r = A.sssp(placed, "e", cache=cache)
        assert {x.id: x.dist for x in r.vertices.collect()} == {"e": 0.0, "d": 3.0, "c": 5.0, "a": 6.0, "b": 7.0} and r.converged
    undirected = A.sssp(placed, "e", direction="all", weighted=False)
    assert {x.id: x.dist for x in undirected.vertices.collect()} == {"e": 0.0, "d": 1.0, "b": 1.0, "a": 2.0, "c": 2.0}


def test_components_program_and_self_contained_directions(spark, placed):
    r = engine.run(placed, A.components_program())
    assert {x.label for x in r.vertices.collect()} == {"a"}
    init = VertexProgram("mark", init=lambda v: {"x": F.lit(1)}, apply=lambda me, acc: {"x": me("x") + 1})
    assert {x.x for x in engine.run_sync(placed, init).vertices.collect()} == {2}
    with pytest.raises(ValueError):
        VertexProgram("bad", init=lambda v: {}, apply=lambda me, acc: {}, gather_nbrs=Dir.IN).check()
    assert A.coloring_program().check() and A.pagerank_program().fan_profile() == {"fan_in": True, "fan_out": True}


def test_synchronous_colouring_never_settles(spark):
    pair = place(PropertyGraph.from_edges(spark.createDataFrame([("a", "b")], "src string, dst string")), 2)
    r = A.greedy_coloring(pair, "sync", max_supersteps=5)
    assert not r.converged and A.coloring_clashes(pair.graph.edges, r.vertices).first()[0] == 1
    s = A.greedy_coloring(pair, "async_serial")
    assert s.converged and {x.color for x in s.vertices.collect()} == {0, 1}


@pytest.mark.parametrize("protocol", ["all_forks", "ordered"])
def test_serial_colouring(spark, placed, protocol):
    r = engine.run_async_serial(placed, A.coloring_program(), protocol=protocol)
    assert r.converged and A.coloring_clashes(placed.graph.edges, r.vertices).first()[0] == 0
    assert engine.overlapping_neighbours(r.runs, placed.graph.edges).isEmpty()
    assert r.runs.select("id").distinct().count() == 5
    assert cost.coloring_health(placed.graph.edges, r.vertices).first()[0] == 1.0


def test_asynchronous_distances_reach_the_same_end(spark, placed):
    r = A.sssp(placed, "e", engine="async", width=2, max_ticks=60)
    assert r.converged and {x.id: x.dist for x in r.vertices.collect()} == {"e": 0.0, "d": 3.0, "c": 5.0, "a": 6.0, "b": 7.0}
    assert cost.operations(r)["apply"] >= 4 and max(cost.parallelism(r)) >= 1


def test_combine_is_associative(spark, placed):
    values = spark.createDataFrame([(i % 3, float(i), [i % 4]) for i in range(30)], "g int, total double, taken array<int>")
    assert check_combine(A.pagerank_program(), values.select("g", "total"), "g")
    assert check_combine(A.coloring_program(), values.select("g", "taken").withColumn("taken", F.col("taken")[0]), "g")


def test_snapshot_and_resume(spark, placed, tmp_path):
    ready = A.with_out_degree(placed)
    program = A.pagerank_program()
    folder = f"file://{tmp_path}/snap"
    whole = engine.run_sync(ready, program, max_supersteps=6)
    run_with_snapshots(ready, program, folder, 6, every=2, stop_after=2)
    resumed = run_with_snapshots(ready, program, folder, 6, every=2)
    assert ranks(resumed.vertices) == ranks(whole.vertices)


def test_costs(spark, placed):
    owners, e = cost.three_ways(placed.graph, 3)
    rows = {r.abstraction: r.n_rows for r in cost.comm_rows(placed.graph, owners, e).collect()}
    assert rows["messaging"] <= rows["messaging without combiner"] and set(rows) == {"messaging", "messaging without combiner", "scope", "gas"}
    back = {r.abstraction: r.n_rows for r in cost.comm_rows(placed.graph.invert(), owners, e).collect()}
    assert back["scope"] == rows["scope"] and back["gas"] == rows["gas"]
    work = cost.work_imbalance(cost.work_by_machine(placed.graph, owners, e, 3)).collect()
    assert {r.total_work for r in work} == {7}
    assert cost.break_even(120.0, 6.0) == 20 and cost.break_even(1, 0) == float("inf")
    assert cost.tail_share([0, 1, 2, 3, 4], [0.1, 0.5, 0.99, 0.995, 1.0]) == 0.5
