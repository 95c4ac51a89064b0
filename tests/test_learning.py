import random

from pyspark.sql import functions as F

from skewgraph.operators import learning as L


def test_als_error_falls_and_one_step_is_closed_form(spark):
    r = random.Random(3)
    left, right = [[r.random() for _ in range(2)] for _ in range(12)], [[r.random() for _ in range(2)] for _ in range(9)]
    rows = [(f"u{i}", f"v{j}", sum(a * b for a, b in zip(left[i], right[j]))) for i in range(12) for j in range(9) if r.random() < 0.8]
    e = spark.createDataFrame(rows, "src string, dst string, weight double")
    f = L.als(e, d=2, ridge=1e-4, sweeps=10, trace=True)
    assert f.trace[-1] < f.trace[0] and f.trace[-1] < 0.06
    one = {x.id: x.factor for x in L.rank1_step(e, 0.1).collect()}
    w = [x[2] for x in rows if x[0] == "u0"]
    assert abs(one["u0"] - sum(w) / (len(w) + 0.1)) < 1e-9


def test_lda_keeps_tokens_and_finds_planted_topics(spark):
    r = random.Random(1)
    vocab = [[f"x{i}" for i in range(8)], [f"y{i}" for i in range(8)]]
    tokens = spark.createDataFrame([(d, r.choice(vocab[d % 2])) for d in range(20) for _ in range(40)], "doc long, term string")
    t = L.lda_gibbs(tokens, k=2, alpha=0.1, beta=0.05, sweeps=12, seed=5, trace=True)
    one = t.tokens.select("doc", "term", F.explode("topics").alias("t"))
    assert one.count() == 800
    assert t.log_likelihood[-1] > t.log_likelihood[0]
    by = {(x.k, x.t): x["count"] for x in one.groupBy(F.substring("term", 1, 1).alias("k"), "t").count().collect()}
    best = {k: max(by.get((k, 0), 0), by.get((k, 1), 0)) for k in "xy"}
    assert sum(best.values()) > 0.8 * 800


def test_als_on_the_engines(spark):
    """One vertex's least squares as a vertex-program: a superstep of all vertices is a step from the factors before it, and the asynchronous engines come to a like error."""
    import numpy as np

    from skewgraph.operators import engine
    from skewgraph.operators.graph import PropertyGraph
    from skewgraph.operators.placement import place

    r = np.random.default_rng(3)
    rows = [(f"u{i}", f"v{j}", float(r.integers(1, 6))) for i in range(6) for j in range(5) if r.random() < 0.8]
    g = PropertyGraph.from_edges(spark.createDataFrame(rows, "src string, dst string, weight double"))
    pg, program = place(g, 2), L.als_program(2, 0.1, 0.05)
    start = {x.id: np.array(x.factor) for x in engine.initial_state(pg, program).collect()}
    once = {x.id: np.array(x.factor) for x in engine.run_sync(pg, program, max_supersteps=1).vertices.collect()}
    for v in start:
        f = np.array([start[b if a == v else a] for a, b, _ in rows if v in (a, b)])
        y = np.array([w for a, b, w in rows if v in (a, b)])
        assert np.allclose(once[v], np.linalg.solve(f.T @ f + 0.1 * np.eye(2), f.T @ y))

    def error(result):
        x = result.vertices
        return L.als_rmse(g.edges, x, x).first().rmse

    serial = engine.run_async_serial(pg, program, max_ticks=60)
    assert error(serial) < 1.3


def test_topics_drawn_at_once_equal_those_drawn_one_by_one():
    import numpy as np
    import xxhash

    from skewgraph.operators.learning import _drawn

    r, k, alpha, beta, v = np.random.default_rng(3), 5, 0.1, 0.01, 40
    sizes = [1, 1, 2, 7, 0, 30, 1]
    topics = [r.integers(0, k, n) for n in sizes]
    nds, nts = ([np.bincount(t, minlength=k) + r.integers(0, 9, k) for t in topics] for _ in range(2))
    total, want = np.full(k, 99.0), []
    for e, old in enumerate(topics):
        nd, nt, nn, new = nds[e].astype(float), nts[e].astype(float), total.copy(), []
        for i, t in enumerate(old):
            for c in (nd, nt, nn):
                c[t] -= 1
            acc = np.cumsum((nd + alpha) * (nt + beta) / (nn + v * beta))
            t = min(int(np.searchsorted(acc, (xxhash.xxh3_64_intdigest(f"{e}|w{e}|{i}|2") >> 11) / float(1 << 53) * acc[-1], side="right")), k - 1)
            for c in (nd, nt, nn):
                c[t] += 1
            new.append(t)
        want.append(new)
    assert _drawn(range(len(sizes)), [f"w{e}" for e in range(len(sizes))], topics, nds, nts, k, alpha, beta, v, total, 2) == want
    assert _drawn([], [], [], [], [], k, alpha, beta, v, total, 2) == []
