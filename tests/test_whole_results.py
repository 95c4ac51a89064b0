import inspect

import numpy as np
import pytest

from skewgraph.operators import algorithms as A
from skewgraph.operators.graph import PropertyGraph
from skewgraph.operators.placement import place
from skewgraph.plans import registry
from skewgraph.sources import tables


@pytest.mark.parametrize("block, broadcast", [(1024, 64), (90, 64), (90, 0)])
def test_nearest_vectors_are_those_of_brute_force(spark, sf_dir, tmp_path, monkeypatch, block, broadcast):
    monkeypatch.setattr(tables, "KNN_BLOCK", block)
    monkeypatch.setattr(tables, "KNN_BROADCAST", broadcast)
    e = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    copies = e.where("vec_id < 8").selectExpr("vec_id + 100000 as vec_id", "embedding")  # ties
    odd = spark.createDataFrame([(-1, None), (-2, [0.0] * 64)], "vec_id long, embedding array<float>")
    e.select("vec_id", "embedding").unionByName(copies).unionByName(odd).write.parquet(f"{tmp_path}/embeddings.parquet")
    rows = [r for r in spark.read.parquet(f"{tmp_path}/embeddings.parquet").collect() if r.vec_id >= 0]
    x = np.array([r.embedding for r in rows])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    cosines = np.round(x @ x.T, 12)
    want = set()
    for i, r in enumerate(rows):
        near = sorted((-cosines[i, j], o.vec_id) for j, o in enumerate(rows) if j != i)[:5]
        want |= {(f"V:{r.vec_id}", f"V:{d}") for _, d in near}
    got = [(r.src, r.dst) for r in tables.g_knn(spark, str(tmp_path)).edges.collect()]
    assert len(got) == 5 * len(rows) and set(got) == want


def test_asynchronous_colouring_runs_every_vertex_to_the_end(spark, monkeypatch):
    star = PropertyGraph.from_edges(spark.createDataFrame([(f"u{i}", "hub") for i in range(320)], "src string, dst string"))
    monkeypatch.setattr(registry, "placed", lambda *_: place(star, 4))
    r = registry.queries()["coloring_async_trace"](spark, "").first()
    assert r.n_clashes == 0 and r.converged and r.n_ran == 321  # 24 ticks of 3 vertices a part start 288 at most


def test_too_few_rounds_are_an_error(spark):
    chain = spark.createDataFrame([(i, i + 1, 1.0) for i in range(8)], "src long, dst long, weight double")
    placed = place(PropertyGraph.from_edges(chain), 2)
    with pytest.raises(RuntimeError):
        A.kcore(chain, 2, max_rounds=1)
    with pytest.raises(RuntimeError):
        A.sssp(placed, 0, max_supersteps=1)
    with pytest.raises(RuntimeError):
        A.pagerank_dynamic(placed, 1e-6, max_supersteps=1)
    assert A.kcore(chain, 2).isEmpty()
    assert inspect.signature(A.kcore).parameters["max_rounds"].default is None
