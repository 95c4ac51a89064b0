"""Registers scalar SQL functions (as SQL text, so they stay in generated code) and Python table functions."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..operators.placement import ZIPF_HEAD

_AREA = f"if(alpha = 1, ln((v - 1) / {ZIPF_HEAD}), (power(v - 1, 1 - alpha) - power({ZIPF_HEAD}, 1 - alpha)) / (1 - alpha))"

#: name, arguments, result type, body.
SCALARS = (
    ("expected_replicas", "deg double, p double", "double", "p * (1 - power(1 - 1 / p, deg))"),
    ("edge_part", "src string, dst string, p int", "int", "cast(pmod(cast(conv(substr(md5(concat_ws('|', src, dst)), 1, 8), 16, 10) as bigint), p) as int)"),
    ("least_absent", "taken array<int>", "int", "array_min(array_except(sequence(0, size(taken)), taken))"),
    ("zipf_norm", "v int, alpha double", "double", f"aggregate(sequence(1, least(v - 1, {ZIPF_HEAD})), cast(0 as double), (a, d) -> a + power(d, -alpha)) + if(v - 1 <= {ZIPF_HEAD}, 0, {_AREA} + (power(v - 1, -alpha) - power({ZIPF_HEAD}, -alpha)) / 2 - alpha * (power(v - 1, -alpha - 1) - power({ZIPF_HEAD}, -alpha - 1)) / 12)"),
)


@udtf(returnType="p int, alpha double, replication double")
class ExpectedReplicationTable:
    """Expected machines of a vertex for p from p_min to p_max, doubling, under a Zipf law of v vertices."""

    def eval(self, p_min: int, p_max: int, alpha: float, v: int) -> Iterator[tuple]:
        alpha = float(alpha)  # literals come as decimals
        from ..sources.synthetic import zipf_norm

        h = zipf_norm(v, alpha)
        p = p_min
        while p <= p_max:
            yield p, alpha, p * (1 - sum((1 - 1 / p) ** d * d**-alpha for d in range(1, min(v, max(ZIPF_HEAD, 40 * p)))) / h)
            p *= 2


@udtf(returnType="src long, dst long")
class ZipfEdges:
    """A small Zipf fan-out graph, for SQL; large ones come from sources.synthetic."""

    def eval(self, v: int, alpha: float, seed: int) -> Iterator[tuple]:
        import bisect
        import math
        import random

        alpha = float(alpha)
        rng, acc, cdf = random.Random(seed), 0.0, []
        for d in range(1, v):
            acc += d**-alpha
            cdf.append(acc)
        n = 0
        step = next(s for s in range(max(1, int(v * 0.618)), 2 * v + 2) if math.gcd(s, v) == 1)
        for i in range(v):
            for _ in range(bisect.bisect_left(cdf, rng.random() * acc) + 1):
                j = (n * step + seed) % v
                n += 1
                if i != j:
                    yield i, j


@udtf(returnType="id string, degree long")
class GraphDegrees:
    """Degrees over TABLE(edges) PARTITION BY its first column: rows of one end each."""

    def __init__(self) -> None:
        self.id, self.n = None, 0

    def eval(self, row) -> None:
        self.id, self.n = row[0], self.n + 1

    def terminate(self) -> Iterator[tuple]:
        if self.n:
            yield str(self.id), self.n


def register(spark: SparkSession) -> None:
    for name, arguments, result, body in SCALARS:
        spark.sql(f"create or replace temporary function {name}({arguments}) returns {result} return {body}")
    spark.udtf.register("expected_replication_table", ExpectedReplicationTable)
    spark.udtf.register("zipf_edges", ZipfEdges)
    spark.udtf.register("graph_degrees", GraphDegrees)
