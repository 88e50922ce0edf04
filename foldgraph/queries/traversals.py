"""Queries of the traversal workloads."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..catalog import EDGES_SQL, Graph
from ..operators import traversal as t
from ..registry import query, starts

N = "(SELECT count(*) FROM customer)"


def _bfs(starts: str, depth: int = 100) -> str:
    return EDGES_SQL + f""", starts AS ({starts}),
k AS MATERIALIZED (SELECT src, dst FROM knows),
walk AS (SELECT start, start AS vertex, 0 AS level FROM starts UNION SELECT w.start, k.dst, w.level + 1 FROM walk w JOIN k ON k.src = w.vertex WHERE w.level < {depth}),
reached AS (SELECT start, vertex, min(level)::INT AS level FROM walk GROUP BY 1, 2)
"""


SEVERAL = f"SELECT DISTINCT range * 7919 % {N} AS start FROM range(30)"


def customers(g):
    return g.table("customer").count()


@query("trav_bfs_levels", _bfs("SELECT 0 AS start", 8) + "SELECT level, count(*) n FROM reached GROUP BY 1")
def _(spark, d):
    g = Graph(spark, d)
    return t.bfs(g.edges("KNOWS"), spark.range(1).select(F.col("id").alias("start"))).groupBy("level").agg(F.count(F.lit(1)).alias("n"))


@query("trav_bfs_multi", _bfs(SEVERAL, 8) + "SELECT start, vertex, level FROM reached")
def _(spark, d):
    g = Graph(spark, d)
    return t.bfs(g.edges("KNOWS"), t.pick_starts(g.vertices("Customer"), 30, customers(g)))


@query("trav_bfs_depth", _bfs(SEVERAL, 8) + "SELECT start, max(level) AS depth FROM reached GROUP BY 1")
def _(spark, d):
    g = Graph(spark, d)
    return t.bfs(g.edges("KNOWS"), t.pick_starts(g.vertices("Customer"), 30, customers(g))).groupBy("start").agg(F.max("level").alias("depth"))


@query("trav_distance", _bfs(SEVERAL, 3) + "SELECT start, vertex, level FROM reached")
def _(spark, d):
    g = Graph(spark, d)
    return t.bfs(g.edges("KNOWS"), t.pick_starts(g.vertices("Customer"), 30, customers(g)), max_depth=3)


@query("trav_bfs_mask", _bfs("SELECT 0 AS start", 8) + "SELECT c_custkey pos, coalesce(level, -1)::INT val FROM customer LEFT JOIN reached ON vertex = c_custkey")
def _(spark, d):
    g = Graph(spark, d)
    return t.bfs_mask(g.edges("KNOWS"), 0, customers(g))


@starts("trav_dfs_forest", EDGES_SQL + """, down AS MATERIALIZED (SELECT dst src, src dst FROM reply_to),
starts AS (SELECT o_orderkey AS start FROM orders WHERE o_orderkey NOT IN (SELECT src FROM reply_to) AND o_orderkey % 10 = 0),
walk AS (SELECT start, start AS vertex, [start] AS path FROM starts UNION ALL SELECT w.start, k.dst, list_append(w.path, k.dst) FROM walk w JOIN down k ON k.src = w.vertex)
SELECT start, vertex, (row_number() OVER (PARTITION BY start ORDER BY path) - 1)::INT AS ord FROM walk""", "start", "vertex", "ord")
def _(spark, d, part):
    g = Graph(spark, d)
    down = g.edges("REPLY_TO").select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    roots = g.vertices("Order").select(F.col("id").alias("start")).where(part("start % 10 = 0")).join(g.edges("REPLY_TO").select(F.col("src").alias("start")), "start", "left_anti")
    return t.dfs(down, roots)


@query("trav_dfs_knows")
def _(spark, d):
    g = Graph(spark, d)
    return t.dfs(g.edges("KNOWS"), t.pick_starts(g.vertices("Customer"), 30, customers(g)))


ROOTS = ", up AS MATERIALIZED (SELECT src, dst FROM reply_to), climb AS (SELECT o_orderkey AS id, o_orderkey AS root, 0 AS depth FROM orders UNION ALL SELECT id, up.dst, depth + 1 FROM climb JOIN up ON up.src = root)"


@query("pat_thread_root", EDGES_SQL + ROOTS + " SELECT id, max_by(root, depth) root, max(depth)::INT AS depth FROM climb GROUP BY id")
def _(spark, d):
    g = Graph(spark, d)
    return t.thread_roots(g.edges("REPLY_TO"), g.vertices("Order").select("id"))


@starts("pat_reach_star", EDGES_SQL + ROOTS + " SELECT id AS start, root AS vertex, depth::INT hops FROM climb WHERE depth BETWEEN 1 AND 4 AND id % 10 = 0", "start", "vertex", "hops")
def _(spark, d, part):
    g = Graph(spark, d)
    return t.reach_star(g.edges("REPLY_TO"), g.vertices("Order").where(part("id % 10 = 0")).select(F.col("id").alias("start")), 1, 4)


@query("base_bfs_cte", _bfs("SELECT 0 AS start", 6) + "SELECT vertex, level FROM reached")
def _(spark, d):
    """The baseline: a recursive query; it keeps no visited set, so its depth is bounded.

    Its rows are not: Spark's limit on the rows of a recursion is lifted in a session of the query's own.
    """
    own = SparkSession(spark.sparkContext, spark._jsparkSession.cloneSession())
    own.conf.set("spark.sql.cteRecursionRowLimit", "-1")
    Graph(own, d).edges("KNOWS").select("src", "dst").createOrReplaceTempView("knows_edges")
    return own.sql("""WITH RECURSIVE hops (vertex, level) AS (
        SELECT 0L, 0 UNION ALL SELECT DISTINCT k.dst, h.level + 1 FROM hops h JOIN knows_edges k ON k.src = h.vertex WHERE h.level < 6)
        SELECT vertex, min(level) AS level FROM hops GROUP BY vertex""")
