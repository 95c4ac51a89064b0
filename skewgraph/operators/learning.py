"""Alternating least squares and topic models on bipartite graphs."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import stored


@dataclass
class Factors:
    left: DataFrame
    right: DataFrame
    trace: list[float]


def _start(ids: DataFrame, d: int, seed: int) -> DataFrame:
    """Reproducible start vectors from hashes of the ids."""
    return ids.select("id", _start_vector(F.col("id"), d, seed).alias("factor"))


def _start_vector(key, d: int, seed: int):
    return F.array(*[(F.pmod(F.xxhash64(key, F.lit(seed), F.lit(k)), F.lit(1 << 20)) / float(1 << 20) - 0.5) * 0.2 + 0.5 for k in range(d)])


def normal_equations(ratings: DataFrame, fixed: DataFrame, d: int) -> DataFrame:
    """For each centre: sums of the neighbours' outer products (upper triangle), of value times factor, and the count: one row of plain sums, so hubs are summed in parts."""
    j = ratings.join(fixed.select(F.col("id").alias("nbr"), F.col("factor").alias("f")), "nbr")
    terms = [F.sum(F.col("f")[i] * F.col("f")[k]).alias(f"a{i}_{k}") for i in range(d) for k in range(i, d)]
    terms += [F.sum(F.col("f")[i] * F.col("value")).alias(f"b{i}") for i in range(d)]
    return j.groupBy("id").agg(*terms, F.count("*").alias("n"))


def _solver(d: int, ridge: float, by_degree: bool):
    """(A + ridge I) x = b for each row of sums, a batch at a time."""
    upper = [(i, k) for i in range(d) for k in range(i, d)]

    @F.pandas_udf("array<double>")
    def solved(*cols):
        import pandas as pd

        m = np.stack([c.to_numpy(dtype=float) for c in cols], axis=1) if len(cols[0]) else np.zeros((0, len(cols)))
        a = np.zeros((len(m), d, d))
        for at, (i, k) in enumerate(upper):
            a[:, i, k] = a[:, k, i] = m[:, at]
        a += (ridge * (m[:, -1] if by_degree else np.ones(len(m))))[:, None, None] * np.eye(d)
        b = m[:, len(upper) : len(upper) + d]
        x = np.linalg.solve(a, b[:, :, None])[:, :, 0] if len(m) else b
        return pd.Series(list(x))

    return solved


def solve(sums: DataFrame, d: int, ridge: float, by_degree: bool = False) -> DataFrame:
    """id, factor of each row of normal equations."""
    columns = [f"a{i}_{k}" for i in range(d) for k in range(i, d)] + [f"b{i}" for i in range(d)] + ["n"]
    return sums.select("id", _solver(d, ridge, by_degree)(*columns).alias("factor"))


def als(edges: DataFrame, d: int = 4, ridge: float = 0.1, sweeps: int = 5, seed: int = 1, by_degree: bool = False, trace: bool = False) -> Factors:
    """Factors of a rating graph (src, dst, weight); one sweep solves all sources, then all targets."""
    to_left = stored(edges.select(F.col("src").alias("id"), F.col("dst").alias("nbr"), F.col("weight").cast("double").alias("value")), "ratings")
    to_right = to_left.select(F.col("nbr").alias("id"), F.col("id").alias("nbr"), "value")
    right = stored(_start(to_right.select("id").distinct(), d, seed), "factors")
    left, errors = None, []
    for _ in range(sweeps):
        left = stored(solve(normal_equations(to_left, right, d), d, ridge, by_degree), "factors")
        right = stored(solve(normal_equations(to_right, left, d), d, ridge, by_degree), "factors")
        if trace:
            errors.append(als_rmse(edges, left, right).first()["rmse"])
    return Factors(left, right, errors)


def als_program(d: int, ridge: float = 0.1, eps: float = 1e-2, seed: int = 1):
    """One vertex's least squares given its neighbours' factors, for any engine: gather sums outer products, apply solves, and a neighbour is activated while the factor moves by over eps."""
    from .graph import Dir
    from .program import Scatter, VertexProgram

    upper = [(i, k) for i in range(d) for k in range(i, d)]
    sums = [f"a{i}_{k}" for i, k in upper] + [f"b{i}" for i in range(d)] + ["n"]

    def gather(me, edge, nbr):
        f = nbr("factor")
        return {f"a{i}_{k}": f[i] * f[k] for i, k in upper} | {f"b{i}": f[i] * edge("weight") for i in range(d)} | {"n": F.lit(1.0)}

    def moved(me, old):
        return F.aggregate(F.zip_with(me("factor"), old("factor"), lambda a, b: F.abs(a - b)), F.lit(0.0), lambda t, x: F.greatest(t, x))

    return VertexProgram(
        "als", init=lambda v: {"factor": _start_vector(v("id"), d, seed)}, gather_nbrs=Dir.ALL, gather=gather, combine=dict.fromkeys(sums, "sum"),
        apply=lambda me, acc: {"factor": F.when(acc("n") > 0, _solver(d, ridge, False)(*[F.coalesce(acc(c), F.lit(0.0)) for c in sums])).otherwise(me("factor"))},
        scatter_nbrs=Dir.ALL, scatter=lambda me, old, edge, nbr: Scatter(activate=moved(me, old) > eps),
    )


def predictions(edges: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    j = edges.join(left.withColumnsRenamed({"id": "src", "factor": "fl"}), "src").join(right.withColumnsRenamed({"id": "dst", "factor": "fr"}), "dst")
    return j.withColumn("predicted", F.aggregate(F.zip_with("fl", "fr", lambda a, b: a * b), F.lit(0.0), lambda t, v: t + v))


def als_rmse(edges: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    e = predictions(edges, left, right)
    return e.agg(F.sqrt(F.avg(F.pow(F.col("predicted") - F.col("weight"), 2))).alias("rmse"), F.count("*").alias("n_edges"))


def rank1_step(edges: DataFrame, ridge: float = 0.1) -> DataFrame:
    """One half-sweep with a single dimension from factors of 1: closed form."""
    return edges.groupBy(F.col("src").alias("id")).agg((F.sum("weight") / (F.count("*") + ridge)).alias("factor"))


# -- topics --------------------------------------------------------------


@dataclass
class Topics:
    tokens: DataFrame
    k: int
    log_likelihood: list[float]


def lda_gibbs(tokens: DataFrame, k: int = 10, alpha: float = 0.1, beta: float = 0.01, sweeps: int = 5, seed: int = 0, trace: bool = False) -> Topics:
    """Collapsed Gibbs sampling over tokens (doc, term, n).

    An edge holds the topics of its tokens. A sweep sums them to counts of
    documents, terms and topics, ships the counts to the edges, and draws the
    tokens of each edge in turn, less the edge's own old topic; counts are those
    of the sweep's start elsewhere. Uniforms are hashes of the token and sweep,
    so a repeated task draws the same.
    """
    edges = tokens.groupBy("doc", "term").agg(F.count("*").alias("n"))
    first = F.transform(F.sequence(F.lit(1), F.col("n").cast("int")), lambda i: F.pmod(F.xxhash64("doc", "term", i, F.lit(seed)), F.lit(k)).cast("int"))
    state = stored(edges.select("doc", "term", first.alias("topics")), "topics")
    n_terms = state.select("term").distinct().count()
    errors = []
    for sweep in range(sweeps):
        one = state.select("doc", "term", F.explode("topics").alias("t"))
        doc = _counts(one, "doc", k, "nd")
        term = _counts(one, "term", k, "nt")
        total = np.zeros(k)
        for r in one.groupBy("t").agg(F.count("*").alias("n")).collect():
            total[r.t] = r.n
        draw = _draw(k, alpha, beta, n_terms, total, sweep + 1 + 1000 * seed)
        state = stored(state.join(doc, "doc").join(term, "term").select("doc", "term", draw("doc", "term", "topics", "nd", "nt").alias("topics")), "topics")
        if trace:
            errors.append(log_likelihood(state, k, alpha, beta))
    return Topics(state, k, errors)


def _counts(one: DataFrame, by: str, k: int, name: str) -> DataFrame:
    return one.groupBy(by).agg(F.array(*[F.sum((F.col("t") == i).cast("int")).cast("int") for i in range(k)]).alias(name))


def _drawn(docs, terms, topics, nds, nts, k: int, alpha: float, beta: float, n_terms: int, total: np.ndarray, sweep: int) -> list[list[int]]:
    """New topics of each edge's tokens. An edge sees no other edge's draws of the sweep, so the first tokens of all edges are drawn at once, then the second ones, and so on."""
    import xxhash

    sizes = np.array([len(x) for x in topics], dtype=int)
    if not len(sizes):
        return []
    nd, nt = np.array(list(nds), dtype=float).reshape(-1, k), np.array(list(nts), dtype=float).reshape(-1, k)
    nn = np.repeat(np.asarray(total, dtype=float)[None], len(sizes), axis=0)
    docs, terms, topics, out = list(docs), list(terms), list(topics), [[] for _ in sizes]
    for i in range(sizes.max()):
        rows = np.nonzero(sizes > i)[0]
        old = np.array([topics[r][i] for r in rows])
        for counts in (nd, nt, nn):
            counts[rows, old] -= 1
        acc = np.cumsum((nd[rows] + alpha) * (nt[rows] + beta) / (nn[rows] + n_terms * beta), axis=1)
        u = np.array([xxhash.xxh3_64_intdigest(f"{docs[r]}|{terms[r]}|{i}|{sweep}") >> 11 for r in rows]) / float(1 << 53)
        new = np.minimum((acc <= (u * acc[:, -1])[:, None]).sum(axis=1), k - 1)
        for counts in (nd, nt, nn):
            counts[rows, new] += 1
        for r, t in zip(rows.tolist(), new.tolist()):
            out[r].append(t)
    return out


def _draw(k: int, alpha: float, beta: float, n_terms: int, total: np.ndarray, sweep: int):
    @F.pandas_udf("array<int>")
    def draw(docs, terms, topics, nds, nts):
        import pandas as pd

        return pd.Series(_drawn(docs, terms, topics, nds, nts, k, alpha, beta, n_terms, total, sweep), dtype=object)

    return draw


def log_likelihood(state: DataFrame, k: int, alpha: float, beta: float) -> float:
    """Mean log chance of a token under the smoothed counts."""
    one = state.select("doc", "term", F.explode("topics").alias("t"))
    dt = one.groupBy("doc", "t").agg(F.count("*").alias("ndt"))
    d = one.groupBy("doc").agg(F.count("*").alias("nd"))
    tt = one.groupBy("term", "t").agg(F.count("*").alias("ntt"))
    n = one.groupBy("t").agg(F.count("*").alias("nt"))
    v = state.select("term").distinct().count()
    j = one.join(dt, ["doc", "t"]).join(d, "doc").join(tt, ["term", "t"]).join(n, "t")
    p = (F.col("ndt") + alpha) / (F.col("nd") + k * alpha) * (F.col("ntt") + beta) / (F.col("nt") + v * beta)
    return j.agg(F.avg(F.log(p))).first()[0]
