import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = ["degrees", "edge_cut_to_vertex_cut", "pagerank_k", "pagerank_cached", "triangles_per_edge", "comm_model_three_ways", "join_asof_last_event", "window_session_events", "routing_masters", "theory_cost_ratio"]


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_keys():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) > 80


@pytest.mark.parametrize("name", CHECKED)
def test_oracle(spark, sf_dir, name):
    con = duckdb.connect()
    con.sql("set TimeZone = 'UTC'")
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    got = entry.queries()[name](spark, sf_dir).toPandas()
    want = con.sql(entry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)

    def rows(df):
        return sorted(tuple(f"{x:.5f}" if isinstance(x, float) else str(x) for x in r) for r in df[sorted(df.columns)].itertuples(index=False))

    assert rows(got) == rows(want)
