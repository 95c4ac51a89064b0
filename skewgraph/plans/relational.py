"""Relational, scalar and window queries around the methods, with their SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import placement as P
from ..operators.graph import degrees
from ..sources import tables
from . import sql as S
from .registry import query, rounded


@query("filter_orders_band", "select o_orderkey, o_custkey, o_totalprice from orders where o_totalprice between 100000 and 150000 and o_orderstatus in ('F', 'O') and o_orderpriority like '%-%'")
def filter_orders_band(spark, sf_dir):
    o = tables.table(spark, sf_dir, "orders")
    return o.where(F.col("o_totalprice").between(100000, 150000) & F.col("o_orderstatus").isin("F", "O") & F.col("o_orderpriority").like("%-%")).select("o_orderkey", "o_custkey", "o_totalprice")


@query("join_semi_active", "select c_custkey, c_name from customer where exists (select 1 from orders where o_custkey = c_custkey and o_orderstatus = 'O')")
def join_semi_active(spark, sf_dir):
    o = tables.table(spark, sf_dir, "orders").where("o_orderstatus = 'O'").select(F.col("o_custkey").alias("c_custkey"))
    return tables.table(spark, sf_dir, "customer").join(o, "c_custkey", "left_semi").select("c_custkey", "c_name")


@query("join_anti_isolated", "select c_custkey, c_name from customer where not exists (select 1 from orders where o_custkey = c_custkey)")
def join_anti_isolated(spark, sf_dir):
    o = tables.table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return tables.table(spark, sf_dir, "customer").join(o, "c_custkey", "left_anti").select("c_custkey", "c_name")


@query("join_range_degree_band", S.graph("G_link") + ", b as (select * from (values (1, 5, 'low'), (6, 20, 'middle'), (21, 1000000000, 'high')) t(lo, hi, band)) select band, count(*) as n_vertices from dg join b on degree between lo and hi group by band")
def join_range_degree_band(spark, sf_dir):
    b = spark.createDataFrame([(1, 5, "low"), (6, 20, "middle"), (21, 1000000000, "high")], "lo long, hi long, band string")
    d = degrees(tables.g_link(spark, sf_dir).edges)
    return d.join(F.broadcast(b), F.col("degree").between(F.col("lo"), F.col("hi"))).groupBy("band").agg(F.count("*").alias("n_vertices"))


@query("join_asof_last_event", """with m as (select user_id, date_trunc('day', min(ts)) + interval 3 day as at from events group by user_id)
    select m.user_id, max_by(e.event_id, (e.ts, e.event_id)) as last_event from m join events e on e.user_id = m.user_id and e.ts <= m.at group by m.user_id""")
def join_asof_last_event(spark, sf_dir):
    """The latest event of each user at a moment: events and moments in one order, the last event carried on."""
    e = tables.table(spark, sf_dir, "events").select("user_id", "ts", "event_id")
    m = e.groupBy("user_id").agg((F.date_trunc("day", F.min("ts")) + F.expr("interval 3 days")).alias("ts"))
    both = e.withColumn("k", F.lit(0)).unionByName(m.select("user_id", "ts", F.lit(None).cast("long").alias("event_id"), F.lit(1).alias("k")))
    w = Window.partitionBy("user_id").orderBy("ts", "k", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last_event", F.last("event_id", ignorenulls=True).over(w)).where("k = 1 and last_event is not null").select("user_id", "last_event")


@query("join_full_outer_cache", "with a as (select l_suppkey as k, count(*) as n from lineitem where l_returnflag = 'R' group by 1), b as (select s_suppkey as k, s_acctbal as v from supplier where s_acctbal > 5000) select coalesce(a.k, b.k) as k, coalesce(n, 0) as n, round(coalesce(v, 0), 2) as v from a full outer join b on a.k = b.k")
def join_full_outer_cache(spark, sf_dir):
    a = tables.table(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").groupBy(F.col("l_suppkey").alias("k")).agg(F.count("*").alias("n"))
    b = tables.table(spark, sf_dir, "supplier").where("s_acctbal > 5000").select(F.col("s_suppkey").alias("k"), F.col("s_acctbal").alias("v"))
    return a.join(b, "k", "full_outer").select("k", F.coalesce("n", F.lit(0)).alias("n"), F.round(F.coalesce("v", F.lit(0.0)), 2).alias("v"))


@query("join_left_acc", "select c_custkey, coalesce(count(o_orderkey), 0) as n_orders from customer left join orders on o_custkey = c_custkey group by c_custkey")
def join_left_acc(spark, sf_dir):
    acc = tables.table(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("n_orders"))
    return tables.table(spark, sf_dir, "customer").select("c_custkey").join(acc, "c_custkey", "left").select("c_custkey", F.coalesce("n_orders", F.lit(0)).alias("n_orders"))


@query("cube_edge_load", S.graph("G_link", 4) + " select coalesce(part::varchar, 'all') as part, coalesce(weight::int::varchar, 'all') as weight, count(*) as n from placed group by cube (part, weight)")
def cube_edge_load(spark, sf_dir):
    e = P.vertex_cut_random(tables.g_link(spark, sf_dir), 4).edges
    return e.select("part", F.col("weight").cast("int").alias("weight")).cube("part", "weight").agg(F.count("*").alias("n")).select(*[F.coalesce(F.col(c).cast("string"), F.lit("all")).alias(c) for c in ("part", "weight")], "n")


@query("rollup_trade", "select coalesce(l_returnflag, 'all') as l_returnflag, coalesce(l_linestatus, 'all') as l_linestatus, count(*) as n, sum(l_quantity) as quantity from lineitem group by rollup (l_returnflag, l_linestatus)")
def rollup_trade(spark, sf_dir):
    return tables.table(spark, sf_dir, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity")).select(*[F.coalesce(c, F.lit("all")).alias(c) for c in ("l_returnflag", "l_linestatus")], "n", "quantity")


@query("grouping_sets_degree", "select coalesce(c_mktsegment, 'all') as c_mktsegment, coalesce(c_nationkey::varchar, 'all') as c_nationkey, count(*) as n from customer group by grouping sets ((c_mktsegment), (c_nationkey), ())")
def grouping_sets_degree(spark, sf_dir):
    c = tables.table(spark, sf_dir, "customer")
    return c.groupingSets([["c_mktsegment"], ["c_nationkey"], []], "c_mktsegment", "c_nationkey").agg(F.count("*").alias("n")).select(*[F.coalesce(F.col(c).cast("string"), F.lit("all")).alias(c) for c in ("c_mktsegment", "c_nationkey")], "n")


@query("pivot_event_types", "select user_id, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'view') as view, count(*) filter (where event_type = 'purchase') as purchase from events group by user_id")
def pivot_event_types(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", ["click", "view", "purchase"]).count()
    return e.select("user_id", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("click", "view", "purchase")])


@query("agg_distinct_nbrs", S.graph("G_trade") + " select src as id, count(distinct dst) as n_nbrs, count(*) as n_edges from e group by src")
def agg_distinct_nbrs(spark, sf_dir):
    return tables.g_trade(spark, sf_dir).edges.groupBy(F.col("src").alias("id")).agg(F.countDistinct("dst").alias("n_nbrs"), F.count("*").alias("n_edges"))


@query("window_rank_hubs", S.graph("G_link") + " select id, degree, rank() over (partition by substr(id, 1, 1) order by degree desc)::int as r, dense_rank() over (partition by substr(id, 1, 1) order by degree desc)::int as dr from dg")
def window_rank_hubs(spark, sf_dir):
    w = Window.partitionBy(F.substring("id", 1, 1)).orderBy(F.desc("degree"))
    return degrees(tables.g_link(spark, sf_dir).edges).select("id", "degree", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"))


@query("window_running_cdf", S.graph("G_doc") + ", h as (select degree, count(*) as n from dg group by degree) select degree, sum(n) over (order by degree)::bigint as at_most from h")
def window_running_cdf(spark, sf_dir):
    h = degrees(tables.g_doc(spark, sf_dir).edges).groupBy("degree").agg(F.count("*").alias("n"))
    return h.select("degree", F.sum("n").over(Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, 0)).alias("at_most"))


@query("window_lead_transitions", "select event_type, next_type, count(*) as n from (select event_type, lead(event_type) over (partition by user_id order by ts, event_id) as next_type from events) where next_type is not null group by 1, 2")
def window_lead_transitions(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = tables.table(spark, sf_dir, "events").select("event_type", F.lead("event_type").over(w).alias("next_type"))
    return e.where("next_type is not null").groupBy("event_type", "next_type").agg(F.count("*").alias("n"))


@query("window_ntile_degree", S.graph("G_user") + " select tile, count(*) as n, min(degree) as lo, max(degree) as hi from (select degree, ntile(4) over (order by degree, id)::int as tile from dg) group by tile")
def window_ntile_degree(spark, sf_dir):
    d = degrees(tables.g_user(spark, sf_dir).edges).select("degree", F.ntile(4).over(Window.orderBy("degree", "id")).alias("tile"))
    return d.groupBy("tile").agg(F.count("*").alias("n"), F.min("degree").alias("lo"), F.max("degree").alias("hi"))


@query("topk_per_part", S.graph("G_doc", 8) + ", d as (select part, src as id, count(*) as n from placed group by 1, 2) select part::int as part, id, n, r::int as r from (select *, row_number() over (partition by part order by n desc, id) as r from d) where r <= 3")
def topk_per_part(spark, sf_dir):
    d = P.vertex_cut_random(tables.g_doc(spark, sf_dir), 8).edges.groupBy("part", F.col("src").alias("id")).agg(F.count("*").alias("n"))
    return d.withColumn("r", F.row_number().over(Window.partitionBy("part").orderBy(F.desc("n"), "id"))).where("r <= 3")


@query("set_union_endpoints", S.graph("G_ps") + " select id from v")
def set_union_endpoints(spark, sf_dir):
    e = tables.g_ps(spark, sf_dir).edges
    return e.select(F.col("src").alias("id")).union(e.select("dst")).distinct()


@query("set_intersect_nbrs", f"select dst from ({S.EDGES['G_ps']}) intersect select dst from ({S.EDGES['G_cs']})")
def set_intersect_nbrs(spark, sf_dir):
    return tables.g_ps(spark, sf_dir).edges.select("dst").intersect(tables.g_cs(spark, sf_dir).edges.select("dst"))


@query("set_except_sources", f"select 'C:' || c_custkey as src from customer except select src from ({S.EDGES['G_cp']})")
def set_except_sources(spark, sf_dir):
    c = tables.table(spark, sf_dir, "customer").select(F.concat(F.lit("C:"), F.col("c_custkey").cast("string")).alias("src"))
    return c.exceptAll(tables.g_cp(spark, sf_dir).edges.select("src").distinct())


@query("scalar_string_links", "select page_id, len(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) as n_links, lower(substr(url, 1, 8)) as head, md5(url) as digest, length(url) as n from pages")
def scalar_string_links(spark, sf_dir):
    p = tables.table(spark, sf_dir, "pages")
    return p.select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).cast("long").alias("n_links"), F.lower(F.substring("url", 1, 8)).alias("head"), F.md5("url").alias("digest"), F.length("url").cast("long").alias("n"))


@query("scalar_array_nbr_ops", S.graph("G_star") + ", n as (select src, list_sort(list(distinct dst)) as nbrs from e group by src) select src, array_to_string(nbrs, ',') as nbrs, len(nbrs) as n, nbrs[1] as first_nbr from n")
def scalar_array_nbr_ops(spark, sf_dir):
    n = tables.g_star(spark, sf_dir).edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("a"))
    return n.select("src", F.array_join("a", ",").alias("nbrs"), F.size("a").cast("long").alias("n"), F.element_at("a", 1).alias("first_nbr"))


@query("scalar_map_term_freq", "select doc_id, count(*) as n_tokens, count(distinct term) as n_terms, max(term) as last_term from (select doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) as term from documents) group by doc_id")
def scalar_map_term_freq(spark, sf_dir):
    t = tables.tokens(spark, sf_dir).groupBy("doc_id", "term").agg(F.count("*").alias("n"))
    m = t.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("term", "n"))).alias("m"))
    return m.select("doc_id", F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("n_tokens"), F.size("m").cast("long").alias("n_terms"), F.array_max(F.map_keys("m")).alias("last_term"))


@query("scalar_json_props", "select event_type, sum(cast(json_extract_string(props, '$.k') as bigint))::bigint as total from events group by event_type")
def scalar_json_props(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events").select("event_type", F.from_json("props", "k long").alias("p"))
    return e.groupBy("event_type").agg(F.sum("p.k").alias("total"))


@query("scalar_date_buckets", "select date_trunc('month', o_orderdate) as month, count(*) as n, max(datediff('day', timestamp '1992-01-01', o_orderdate)) as last_day from orders group by 1")
def scalar_date_buckets(spark, sf_dir):
    o = tables.table(spark, sf_dir, "orders")
    days = F.datediff("o_orderdate", F.to_date(F.lit("1992-01-01"))).cast("long")
    return o.groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n"), F.max(days).alias("last_day"))


@query("window_tumbling_events", "select time_bucket(interval 1 day, ts) as start, event_type, count(*) as n, round(sum(value), 4) as total from events group by 1, 2")
def window_tumbling_events(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return e.select(F.col("w.start").alias("start"), "event_type", "n", "total")


@query("window_sliding_events", "select time_bucket(interval 1 hour, ts) - to_hours(k) as start, count(*) as n from events, (select unnest([0, 1]) as k) group by 1")
def window_sliding_events(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events").groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return e.select(F.col("w.start").alias("start"), "n")


@query("window_session_events", """with g as (select user_id, ts, case when ts - lag(ts) over w < interval 6 hour then 0 else 1 end as fresh from events window w as (partition by user_id order by ts, event_id)),
    s as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g)
    select user_id, min(ts) as start, count(*) as n from s group by user_id, k""")
def window_session_events(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return e.select("user_id", F.col("w.start").alias("start"), "n")


@query("nation_revenue", S.graph("G_nation") + " select src, dst, round(weight, 0) as weight from e")
def nation_revenue(spark, sf_dir):
    return rounded(tables.g_nation(spark, sf_dir).edges, 0)


@query("conversation_paths", S.graph("G_conv") + " select src, dst, weight from e")
def conversation_paths(spark, sf_dir):
    return tables.g_conv(spark, sf_dir).edges


@query("sql_functions", S.graph("G_link", 8) + " select part::int as part, count(*) as n, round(8 * (1 - pow(1 - 1 / 8.0::double, 3)), 6) as expected from placed group by part")
def sql_functions(spark, sf_dir):
    from ..functions import register

    register(spark)
    tables.g_link(spark, sf_dir).edges.createOrReplaceTempView("link_edges")
    return spark.sql("select part, n, round(expected, 6) as expected from (select part, n, expected_replicas(3, 8) as expected from (select part, count(*) as n from (select edge_part(src, dst, 8) as part from link_edges) group by part))")
