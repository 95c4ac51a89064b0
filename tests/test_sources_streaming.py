from pyspark.sql import functions as F

from skewgraph.functions import register
from skewgraph.operators.placement import vertex_cut_random
from skewgraph.operators.graph import PropertyGraph
from skewgraph.sources import edge_list, tables
from skewgraph.streaming import ingress as S


def test_edge_list_formats(spark, tmp_path):
    lines = ["# comment", *[f"{i}\t{i + 1}\t{i / 2}" for i in range(500)]]
    (tmp_path / "e").mkdir()
    (tmp_path / "e" / "a.tsv").write_text("\n".join(lines) + "\n")
    text = edge_list.read_edges(spark, f"file://{tmp_path}/e", "text")
    edge_list.register(spark)
    split = spark.read.format("edge_list").option("split_bytes", "700").load(f"{tmp_path}/e")
    assert text.count() == 500 == split.count()
    assert sorted(map(tuple, text.collect())) == sorted(map(tuple, split.collect()))
    text.write.parquet(f"file://{tmp_path}/p")
    out = edge_list.ingest(spark, f"file://{tmp_path}/p", f"file://{tmp_path}/placed", 4)
    assert out.count() == 500 and edge_list.read_placed(spark, f"file://{tmp_path}/placed", [1]).select("part").distinct().count() == 1


def test_sql_functions(spark):
    register(spark)
    r = spark.sql("select round(expected_replicas(1, 8), 6) a, least_absent(array(0, 1, 3)) b, round(zipf_norm(4, 1.0), 6) c").first()
    assert (r.a, r.b, r.c) == (1.0, 2, 1.833333)
    t = spark.sql("select p, round(replication, 3) r from expected_replication_table(8, 16, 2.0, 10000)").collect()
    assert [(x.p, x.r) for x in t] == [(8, 1.978), (16, 2.357)]
    assert spark.sql("select count(*) n from zipf_edges(50, 2.0, 1)").first().n > 50


def stream(spark, sf_dir, tmp_path):
    e = tables.table(spark, sf_dir, "events")
    e.repartition(3).write.mode("overwrite").parquet(f"file://{tmp_path}/events")
    return e, S.event_stream(spark, f"file://{tmp_path}/events", e.schema)


def test_stream_placement_equals_batch(spark, sf_dir, tmp_path):
    e, s = stream(spark, sf_dir, tmp_path)
    S.run_to_parquet(S.place_random(S.star_edges(s), 8), f"file://{tmp_path}/out", f"file://{tmp_path}/cp")
    got = spark.read.parquet(f"file://{tmp_path}/out").groupBy("src", "dst", "part").count()
    want = S.place_random(S.star_edges(e), 8).groupBy("src", "dst", "part").count()
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()
    # a restart finds nothing new
    S.run_to_parquet(S.place_random(S.star_edges(s), 8), f"file://{tmp_path}/out", f"file://{tmp_path}/cp")
    assert spark.read.parquet(f"file://{tmp_path}/out").count() == e.count()
    same = vertex_cut_random(PropertyGraph.from_edges(S.star_edges(e).select("src", "dst").distinct()), 8).edges
    assert got.select("src", "dst", "part").exceptAll(same.select("src", "dst", "part")).isEmpty()


def test_windows_in_batch_form(spark, sf_dir):
    e = S.star_edges(tables.table(spark, sf_dir, "events"))
    assert S.degree_windows(e, "1 day").agg(F.sum("n")).first()[0] == e.count()
    assert S.degree_windows(e, "2 days", "1 day").agg(F.sum("n")).first()[0] == 2 * e.count()
    assert S.sessions(e, "6 hours").agg(F.sum("n")).first()[0] == e.count()
    ev = tables.table(spark, sf_dir, "events")
    pairs = S.followed_within(ev.where("event_type = 'click'"), ev.where("event_type = 'purchase'"), 600)
    assert pairs.where("t2 <= t1").isEmpty()


def test_coordinated_batches_place_every_edge(spark, sf_dir, tmp_path):
    e, s = stream(spark, sf_dir, tmp_path)
    S.coordinated_batches(S.star_edges(s), 4, f"file://{tmp_path}/placed", f"file://{tmp_path}/cp2", 2)
    got = spark.read.parquet(f"file://{tmp_path}/placed")
    assert got.select("src", "dst").distinct().count() == S.star_edges(e).select("src", "dst").distinct().count()
    # an edge that comes again goes where it went: both ends are known there
    assert got.groupBy("src", "dst").agg(F.countDistinct("part").alias("n")).agg(F.avg("n")).first()[0] < 1.5


def test_keyed_state(spark, sf_dir, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    e, s = stream(spark, sf_dir, tmp_path)
    S.run_to_parquet(S.place_greedy(S.star_edges(s), 4, 2), f"file://{tmp_path}/greedy", f"file://{tmp_path}/cp3")
    got = spark.read.parquet(f"file://{tmp_path}/greedy")
    assert got.count() == e.count() and got.agg(F.min("part"), F.max("part")).first()[1] <= 3
    values = s.select(F.col("user_id").cast("string").alias("id"), "value")
    q = S.running_sums(values).writeStream.format("memory").queryName("sums").outputMode("update").trigger(availableNow=True).option("checkpointLocation", f"file://{tmp_path}/cp4").start()
    q.awaitTermination()
    last = {r.id: r.n for r in spark.table("sums").groupBy("id").agg(F.max("n").alias("n")).collect()}
    assert last == {str(r.user_id): r["count"] for r in e.groupBy("user_id").count().collect()}
