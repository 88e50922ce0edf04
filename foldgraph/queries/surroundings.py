"""Queries of sources and sinks, streams and Python functions."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..catalog import EDGES_SQL, Graph
from ..functions import udfs
from ..registry import query
from ..sources import tables
from ..storage import ship
from ..streaming import events as ev


def n_rows():
    return F.count(F.lit(1))

NATION = "SELECT n_nationkey, n_name, n_regionkey FROM nation"
NATION_SCHEMA = "n_nationkey int, n_name string, n_regionkey int"


@query("src_parquet_scan", "SELECT o_orderkey, o_custkey FROM orders WHERE o_custkey < 100")
def _(spark, d):
    return tables.read_table(spark, f"{d}/orders.parquet").where("o_custkey < 100").select("o_orderkey", "o_custkey")


def _roundtrip(fmt, **options):
    def run(spark, d):
        path = tables.write_table(Graph(spark, d).table("nation"), fmt, **options)
        return tables.read_table(spark, path, fmt, NATION_SCHEMA, **options)

    return run


query("src_csv_roundtrip", NATION)(_roundtrip("csv", header="true"))
query("src_json_roundtrip", NATION)(_roundtrip("json"))
query("src_orc_roundtrip", NATION)(_roundtrip("orc"))


@query("src_partitioned_prune", "SELECT o_orderkey FROM orders WHERE o_orderstatus = 'F'")
def _(spark, d):
    path = tables.write_table(Graph(spark, d).table("orders").select("o_orderkey", "o_orderstatus"), partition_by=["o_orderstatus"])
    return tables.read_table(spark, path).where("o_orderstatus = 'F'").select("o_orderkey")


@query("src_bucketed_scan", EDGES_SQL + "SELECT p.src c, t.dst p FROM placed p JOIN has_tag t ON t.src = p.dst")
def _(spark, d):
    g = Graph(spark, d)
    tail = uuid.uuid4().hex[:8]
    a = tables.bucketed(g.edges("PLACED").select(F.col("src").alias("c"), F.col("dst").alias("o")), f"placed_{tail}", "o", 8)
    b = tables.bucketed(g.edges("HAS_TAG").select(F.col("src").alias("o"), F.col("dst").alias("p")), f"tags_{tail}", "o", 8)
    return a.join(b, "o").select("c", "p")


@query("src_sql_view", "SELECT n_name, count(*) n FROM nation JOIN customer ON c_nationkey = n_nationkey GROUP BY 1")
def _(spark, d):
    g = Graph(spark, d)
    return spark.sql("SELECT n_name, count(*) AS n FROM {nation} JOIN {customer} ON c_nationkey = n_nationkey GROUP BY n_name", nation=g.table("nation"), customer=g.table("customer"))


@query("src_graph_catalog", EDGES_SQL + " ".join(f"{'UNION ALL ' if i else ''}SELECT '{e}' AS label, count(*) n FROM {e.lower()}" for i, e in enumerate(("IN_REGION", "PLACED", "CONTAINS", "HAS_TAG", "REPLY_TO", "CONTAINER_OF", "HAS_MEMBER", "LIKES", "INTERESTED_IN", "KNOWS", "FOLLOWS", "LINKS_TO"))))
def _(spark, d):
    g = Graph(spark, d)
    out = None
    for label in ("IN_REGION", "PLACED", "CONTAINS", "HAS_TAG", "REPLY_TO", "CONTAINER_OF", "HAS_MEMBER", "LIKES", "INTERESTED_IN", "KNOWS", "FOLLOWS", "LINKS_TO"):
        one = g.edges(label).agg(n_rows().alias("n")).select(F.lit(label).alias("label"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("src_ring_source", "SELECT range::BIGINT AS src, ((range + 1) % 1000)::BIGINT AS dst FROM range(1000)")
def _(spark, d):
    ship(spark)
    spark.dataSource.register(tables.RingSource)
    return spark.read.format("ring_edges").option("n", 1000).load()


@query("src_json_rows", "SELECT count(*) n FROM nation")
def _(spark, d):
    return tables.to_json_rows(Graph(spark, d).table("nation")).where(F.get_json_object("json", "$.n_name").isNotNull()).agg(n_rows().alias("n"))


# Streams

DAY = "date_trunc('day', ts)"


@query("stream_tumbling", f"SELECT {DAY}::DATE AS day, event_type, count(*) n FROM events GROUP BY 1, 2")
def _(spark, d):
    return ev.drain(ev.tumbling(ev.events_stream(spark, d)), "complete").select(F.to_date("start").alias("day"), "event_type", "n")


@query("stream_sliding", f"SELECT day, sum(n)::BIGINT n FROM (SELECT {DAY}::DATE AS day, count(*) n FROM events GROUP BY 1 UNION ALL SELECT ({DAY} - INTERVAL 1 DAY)::DATE, count(*) FROM events GROUP BY 1) GROUP BY 1")
def _(spark, d):
    return ev.drain(ev.sliding(ev.events_stream(spark, d)), "complete").select(F.to_date("start").alias("day"), "n")


@query("stream_session", "WITH g AS (SELECT user_id, ts, (coalesce(ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR, true))::INT new FROM events), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, new DESC ROWS UNBOUNDED PRECEDING) k FROM g) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start_s, count(*) n FROM s GROUP BY user_id, k")
def _(spark, d):
    return ev.drain(ev.sessions(ev.events_stream(spark, d)), "complete").select("user_id", F.unix_timestamp("start").alias("start_s"), "n")


@query("stream_watermark", f"SELECT {DAY}::DATE AS day, event_type, count(*) n FROM events WHERE {DAY} + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR GROUP BY 1, 2")
def _(spark, d):
    """Append mode: a window comes out once the watermark has passed it; those still open at the end do not."""
    return ev.drain(ev.tumbling(ev.events_stream(spark, d).withWatermark("ts", "1 hour"))).select(F.to_date("start").alias("day"), "event_type", "n")


@query("stream_dedup", "SELECT count(DISTINCT event_id) n FROM events")
def _(spark, d):
    s = ev.events_stream(spark, d)
    return ev.drain(ev.deduplicated(s.unionByName(s)).select("event_id")).agg(n_rows().alias("n"))


@query("stream_static_join", "SELECT event_id, c_nationkey FROM events JOIN customer ON c_custkey = user_id")
def _(spark, d):
    c = Graph(spark, d).table("customer").select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    return ev.drain(ev.events_stream(spark, d).join(c, "user_id").select("event_id", "c_nationkey"))


@query("stream_stream_join", "SELECT v.event_id view_id, p.event_id purchase_id, v.user_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts BETWEEN v.ts AND v.ts + INTERVAL 1 HOUR")
def _(spark, d):
    return ev.drain(ev.view_then_purchase(ev.events_stream(spark, d)))


@query("stream_degree_state", "SELECT user_id, count(*) n FROM events GROUP BY 1")
def _(spark, d):
    return ev.drain(ev.degrees(ev.events_stream(spark, d)), "update").groupBy("user_id").agg(F.max("n").alias("n"))


@query("stream_adjacency", EDGES_SQL + "SELECT src, count(*) deg, array_to_string(list_sort(list(dst)), ',') dst FROM likes GROUP BY 1")
def _(spark, d):
    return ev.keep_adjacency(ev.events_stream(spark, d)).select("src", F.size("dst").cast("long").alias("deg"), F.array_join(F.col("dst").cast("array<string>"), ",").alias("dst"))


# Python functions


@query("udf_scalar", "SELECT o_orderkey, list_sum(list_transform(string_split(o_orderkey::VARCHAR, ''), lambda x: x::INT))::BIGINT s FROM orders")
def _(spark, d):
    ship(spark)
    return Graph(spark, d).table("orders").select("o_orderkey", udfs.digit_sum("o_orderkey").alias("s"))


@query("udf_pandas", "SELECT p_partkey, round(p_size * 1.1::DOUBLE, 4) v FROM part")
def _(spark, d):
    ship(spark)
    return Graph(spark, d).table("part").select("p_partkey", udfs.scaled(F.col("p_size").cast("double")).alias("v"))


@query("udf_arrow", "SELECT o_orderkey, o_custkey + 1 v FROM orders")
def _(spark, d):
    ship(spark)
    return Graph(spark, d).table("orders").select("o_orderkey", udfs.arrow_plus()("o_custkey").alias("v"))


@query("udaf_geo_mean", "SELECT p_type, round(exp(avg(ln(p_size))), 6) g FROM part GROUP BY 1")
def _(spark, d):
    ship(spark)
    return Graph(spark, d).table("part").groupBy("p_type").agg(udfs.geo_mean(F.col("p_size").cast("double")).alias("g")).select("p_type", F.round("g", 6).alias("g"))


@query("udf_grouped_map", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")
def _(spark, d):
    ship(spark)
    return Graph(spark, d).table("orders").select("o_custkey", "o_orderkey", "o_totalprice").groupBy("o_custkey").applyInPandas(udfs.top_two, "o_custkey long, o_orderkey long")


@query("udf_cogroup", "SELECT k, coalesce(a, 0) n_orders, coalesce(b, 0) n_events FROM (SELECT o_custkey k, count(*) a FROM orders GROUP BY 1) FULL JOIN (SELECT user_id k, count(*) b FROM events GROUP BY 1) USING (k)")
def _(spark, d):
    ship(spark)
    g = Graph(spark, d)
    a = g.table("orders").select(F.col("o_custkey").alias("k"), "o_orderkey").groupBy("k")
    return a.cogroup(g.table("events").select(F.col("user_id").alias("k"), "event_id").groupBy("k")).applyInPandas(udfs.count_both, "k long, n_orders long, n_events long")


@query("udf_map_arrow", "SELECT o_orderkey FROM orders WHERE o_orderkey % 2 = 0")
def _(spark, d):
    ship(spark)
    return Graph(spark, d).table("orders").select("o_orderkey").mapInArrow(udfs.even_rows, "o_orderkey long")


@query("udtf_neighbors", "SELECT n_nationkey, unnest(range(1, n_regionkey + 1))::BIGINT n FROM nation")
def _(spark, d):
    ship(spark)
    udfs.register(spark)
    return spark.sql("SELECT n_nationkey, n FROM {t}, LATERAL countdown(n_regionkey)", t=Graph(spark, d).table("nation"))


@query("udf_sql", "SELECT n_nationkey, (n_nationkey // 10 + n_nationkey % 10)::BIGINT s FROM nation")
def _(spark, d):
    ship(spark)
    udfs.register(spark)
    return spark.sql("SELECT n_nationkey, digit_sum(n_nationkey) AS s FROM {t}", t=Graph(spark, d).table("nation"))
