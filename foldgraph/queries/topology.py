"""Queries of the storage forms, neighbour traversal and edge tests."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import EDGES_SQL, Graph
from ..operators import adjacency as a
from ..operators import neighbors as nb
from ..operators import vec as v
from ..registry import query, starts


def n_orders(g):
    return g.table("orders").count()


def n_customers(g):
    return g.table("customer").count()


def batch(g):
    """Input ids with repeats, vertices without edges among them: the order of every event."""
    return g.table("events").select(F.col("event_id").alias("pos"), F.when(F.col("event_id") % 5 == 0, F.col("event_id")).otherwise(F.floor(F.col("event_id") / 4)).cast("long").alias("val"))


BATCH = "batch AS (SELECT event_id pos, CASE WHEN event_id % 5 = 0 THEN event_id ELSE event_id // 4 END val FROM events)"
TAGS = EDGES_SQL + ", " + BATCH


@query("graph_vertex_props", "SELECT o_orderkey id, c_name, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_totalprice > 300000")
def _(spark, d):
    g = Graph(spark, d)
    ids = g.table("orders").where("o_totalprice > 300000").select(F.col("o_orderkey").alias("id"), "o_custkey")
    return ids.join(g.vertices("Customer").select(F.col("id").alias("o_custkey"), "c_name", "c_mktsegment"), "o_custkey").select("id", "c_name", "c_mktsegment")


@query("graph_edge_props", EDGES_SQL + "SELECT src, dst, sum(qty)::BIGINT qty, count(*) n FROM contains WHERE qty >= 25 GROUP BY 1, 2")
def _(spark, d):
    return Graph(spark, d).edges("CONTAINS").where("qty >= 25").groupBy("src", "dst").agg(F.sum("qty").cast("long").alias("qty"), F.count(F.lit(1)).alias("n"))


@query("adj_edges", EDGES_SQL + "SELECT src, dst, eid FROM contains")
def _(spark, d):
    return Graph(spark, d).edges("CONTAINS").select("src", "dst", "eid")


@query("adj_offsets", EDGES_SQL + "SELECT o_orderkey pos, (coalesce(sum(n) OVER (ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS start, (sum(n) OVER (ORDER BY o_orderkey))::BIGINT AS stop FROM (SELECT o_orderkey, count(dst) n FROM orders LEFT JOIN has_tag ON src = o_orderkey GROUP BY 1)")
def _(spark, d):
    g = Graph(spark, d)
    return a.to_offsets(g.edges("HAS_TAG"), n_orders(g))


@query("adj_clustered_src", EDGES_SQL + "SELECT src, count(*) deg, array_to_string(list_sort(list(dst)), ',') dst FROM has_tag GROUP BY src")
def _(spark, d):
    return a.cluster(Graph(spark, d).edges("HAS_TAG")).withColumn("dst", F.array_join(F.col("dst").cast("array<string>"), ","))


@query("adj_clustered_dst", EDGES_SQL + "SELECT dst src, count(*) deg, array_to_string(list_sort(list(src)), ',') dst FROM has_tag GROUP BY dst")
def _(spark, d):
    return a.cluster(Graph(spark, d).edges("HAS_TAG"), by="dst").withColumn("dst", F.array_join(F.col("dst").cast("array<string>"), ","))


@query("adj_chunked", EDGES_SQL + "SELECT src, (k // 16)::INT chunk, count(*) deg, array_to_string(list_sort(list(dst)), ',') dst FROM (SELECT dst src, src dst, row_number() OVER (PARTITION BY dst ORDER BY src) - 1 k FROM has_tag) GROUP BY 1, 2")
def _(spark, d):
    return a.cluster(Graph(spark, d).edges("HAS_TAG"), by="dst", chunk=16).withColumn("dst", F.array_join(F.col("dst").cast("array<string>"), ","))


@query("adj_dense_degree", EDGES_SQL + "SELECT o_orderkey pos, count(dst) val FROM orders LEFT JOIN has_tag ON src = o_orderkey GROUP BY 1")
def _(spark, d):
    g = Graph(spark, d)
    return a.degrees(g.edges("HAS_TAG"), n_orders(g))


@query("adj_dense_blocks", EDGES_SQL + "SELECT o_orderkey // 1024 blk, count(dst) n_dst, 1025::INT n_off FROM orders LEFT JOIN has_tag ON src = o_orderkey GROUP BY 1")
def _(spark, d):
    g = Graph(spark, d)
    return a.dense_blocks(g.edges("HAS_TAG"), n_orders(g)).select("blk", F.size("dst").cast("long").alias("n_dst"), F.size("off").alias("n_off"))


@query("adj_roundtrip_clustered", EDGES_SQL + "SELECT src, dst, count(*) n FROM contains GROUP BY 1, 2")
def _(spark, d):
    return a.to_edges(a.cluster(Graph(spark, d).edges("CONTAINS"))).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"))


@query("adj_offsets_to_clustered", EDGES_SQL + "SELECT src, count(*) deg, array_to_string(list_sort(list(dst)), ',') dst FROM has_tag GROUP BY src")
def _(spark, d):
    g = Graph(spark, d)
    edges = g.edges("HAS_TAG")
    targets = v.densify(edges, "src", "dst").select("pos", F.col("dst").alias("val"))
    return a.offsets_to_clustered(a.to_offsets(edges, n_orders(g)), targets).withColumn("dst", F.array_join(F.col("dst").cast("array<string>"), ","))


@query("adj_roundtrip_dense", EDGES_SQL + "SELECT src, dst, count(*) n FROM contains GROUP BY 1, 2")
def _(spark, d):
    g = Graph(spark, d)
    return a.blocks_to_edges(a.dense_blocks(g.edges("CONTAINS"), n_orders(g))).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"))


@query("adj_matrix_small", EDGES_SQL + "SELECT n_nationkey::BIGINT src, r_regionkey::BIGINT dst, n_regionkey = r_regionkey edge FROM nation, region")
def _(spark, d):
    g = Graph(spark, d)
    return a.to_matrix(g.edges("IN_REGION"), g.vertices("Nation"), g.vertices("Region"))


NBR = TAGS + "SELECT pos, (row_number() OVER (PARTITION BY pos ORDER BY dst) - 1)::INT ord, dst nbr FROM batch JOIN has_tag ON src = val"
CNT = TAGS + "SELECT pos, count(dst) n FROM batch LEFT JOIN has_tag ON src = val GROUP BY pos"


@query("nbr_counts_keyed", CNT)
def _(spark, d):
    g = Graph(spark, d)
    return nb.counts(batch(g), a.cluster(g.edges("HAS_TAG")))


@query("nbr_list_keyed", NBR)
def _(spark, d):
    g = Graph(spark, d)
    return nb.neighbors(batch(g), a.cluster(g.edges("HAS_TAG")))


@query("nbr_counts_dense", CNT)
def _(spark, d):
    g = Graph(spark, d)
    return nb.counts_dense(batch(g), a.dense_blocks(g.edges("HAS_TAG"), n_orders(g)))


@query("nbr_list_dense", NBR)
def _(spark, d):
    g = Graph(spark, d)
    return nb.neighbors_dense(batch(g), a.dense_blocks(g.edges("HAS_TAG"), n_orders(g)))


@query("nbr_via_offsets", NBR)
def _(spark, d):
    g = Graph(spark, d)
    return nb.neighbors_by_offsets(batch(g), g.edges("HAS_TAG"), n_orders(g))


@starts("nbr_reverse", EDGES_SQL + "SELECT p_partkey pos, (row_number() OVER (PARTITION BY p_partkey ORDER BY src) - 1)::INT ord, src nbr FROM part JOIN has_tag ON dst = p_partkey WHERE p_partkey % 7 = 0", "pos", "ord", "nbr")
def _(spark, d, part):
    g = Graph(spark, d)
    ids = g.table("part").where(part("p_partkey % 7 = 0")).select(F.col("p_partkey").alias("pos"), F.col("p_partkey").alias("val"))
    return nb.neighbors(ids, a.cluster(g.edges("HAS_TAG"), by="dst"))


@starts("nbr_both", EDGES_SQL + ", both_ways AS (SELECT src, dst FROM reply_to UNION ALL SELECT dst, src FROM reply_to) SELECT src pos, (row_number() OVER (PARTITION BY src ORDER BY dst) - 1)::INT ord, dst nbr FROM both_ways WHERE src % 5 = 0", "pos", "ord", "nbr")
def _(spark, d, part):
    g = Graph(spark, d)
    e = g.edges("REPLY_TO").select("src", "dst")
    both = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    ids = g.table("orders").where(part("o_orderkey % 5 = 0")).select(F.col("o_orderkey").alias("pos"), F.col("o_orderkey").alias("val"))
    return nb.neighbors(ids, a.cluster(both))


@query("nbr_spread_positions", TAGS + ", deg AS (SELECT o_orderkey v, count(dst) k FROM orders LEFT JOIN has_tag ON src = o_orderkey GROUP BY 1), st AS (SELECT v, k, (coalesce(sum(k) OVER (ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT s FROM deg) SELECT pos, unnest(range(0, k)) ord, s + unnest(range(0, k)) AS at FROM batch JOIN st ON v = val")
def _(spark, d):
    g = Graph(spark, d)
    return nb.spread_positions(batch(g), a.degrees(g.edges("HAS_TAG"), n_orders(g)))


def pairs(g):
    """Pairs of customers of consecutive orders, and some known ones."""
    o = g.table("orders").select(F.col("o_orderkey").alias("pos"), F.col("o_custkey").alias("u"))
    return o.join(o.select((F.col("pos") - 1).alias("pos"), F.col("u").alias("v")), "pos")


EXISTS = EDGES_SQL + "SELECT a.o_orderkey pos, a.o_custkey u, b.o_custkey v, EXISTS (SELECT 1 FROM knows WHERE src = a.o_custkey AND dst = b.o_custkey) hit FROM orders a JOIN orders b ON b.o_orderkey = a.o_orderkey + 1"
for _how in ("key", "cluster", "pair"):
    query(f"edge_exists_{_how}", EXISTS)(lambda spark, d, how=_how: nb.edge_exists(pairs(Graph(spark, d)), Graph(spark, d).edges("KNOWS"), how))


def keyed(spark, d, ascending, **more):
    o = Graph(spark, d).table("orders").select("o_orderkey", F.col("o_custkey").alias("a"), F.year("o_orderdate").alias("b"))
    return nb.composite_key(o, ["a", "b"], ascending, **more)


KEYS = "SELECT o_orderkey, o_custkey a, year(o_orderdate) b, year(o_orderdate) - (SELECT min(year(o_orderdate)) FROM orders) + 1 cb, o_custkey - (SELECT min(o_custkey) FROM orders) + 1 ca, (SELECT max(o_custkey) - min(o_custkey) + 2 FROM orders) sa, (SELECT max(year(o_orderdate)) - min(year(o_orderdate)) + 2 FROM orders) sb FROM orders"


@query("key_asc", f"SELECT o_orderkey, (ca + sa * cb)::BIGINT AS key FROM ({KEYS})")
def _(spark, d):
    return keyed(spark, d, [True, True]).select("o_orderkey", "key")


@query("key_mixed", f"SELECT o_orderkey, (ca + sa * (sb - 1 - cb))::BIGINT AS key FROM ({KEYS})")
def _(spark, d):
    return keyed(spark, d, [True, False]).select("o_orderkey", "key")


@query("key_recode", "SELECT o_orderkey, (dense_rank() OVER (ORDER BY o_custkey) - 1 + (SELECT count(DISTINCT o_custkey) FROM orders) * dense_rank() OVER (ORDER BY year(o_orderdate)))::BIGINT AS key FROM orders")
def _(spark, d):
    return keyed(spark, d, [True, True], limit=2).select("o_orderkey", "key")


@query("key_recode_many", "SELECT rank() OVER (ORDER BY l_shipdate, l_extendedprice, l_suppkey, l_partkey, l_orderkey) AS place, l_orderkey, l_linenumber FROM lineitem")
def _(spark, d):
    """Five columns, whose ranges pass 63 bits together: the key so far is coded anew on the way."""
    lines = Graph(spark, d).table("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.round(F.col("l_extendedprice") * 100).cast("long").alias("price"), F.unix_timestamp(F.col("l_shipdate").cast("timestamp")).alias("day"))
    rows = nb.composite_key(lines, ["l_orderkey", "l_partkey", "l_suppkey", "price", "day"])
    keys = v.densify(rows.groupBy("key").agg(F.count(F.lit(1)).alias("val")), "key")
    before = v.prefix_sum(keys.select("pos", "val"), exclusive=True).join(keys.select("pos", "key"), "pos")
    return rows.join(before, "key").select((F.col("val") + 1).cast("long").alias("place"), "l_orderkey", "l_linenumber")


@query("key_sort_equiv", "SELECT rank() OVER (ORDER BY year(o_orderdate) DESC, o_custkey) AS place, o_orderkey FROM orders")
def _(spark, d):
    """Ranks of all rows: the rows of smaller keys, summed over blocks of the keys' places."""
    rows = keyed(spark, d, [True, False])
    keys = v.densify(rows.groupBy("key").agg(F.count(F.lit(1)).alias("val")), "key")
    before = v.prefix_sum(keys.select("pos", "val"), exclusive=True).join(keys.select("pos", "key"), "pos")
    return rows.join(before, "key").select((F.col("val") + 1).cast("long").alias("place"), "o_orderkey")


@query("key_groupby_equiv", "SELECT min(o_custkey) a, min(year(o_orderdate)) b, count(*) n FROM orders GROUP BY o_custkey, year(o_orderdate)")
def _(spark, d):
    return keyed(spark, d, [True, True]).groupBy("key").agg(F.min("a").alias("a"), F.min("b").cast("long").alias("b"), F.count(F.lit(1)).alias("n")).drop("key")
