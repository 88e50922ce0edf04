"""Queries of the single operations on folded paths and trees."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import EDGES_SQL, Graph
from ..operators import folded as fo
from ..operators.folded import Folded
from ..operators.vec import densify
from ..plans.pattern import Pattern, count, match
from ..registry import query, starts

E = EDGES_SQL
ORDERS = "o_totalprice > 300000"


def path(spark, d):
    """Customer -> order -> part for expensive orders: three levels."""
    g = Graph(spark, d)
    dear = g.table("orders").where(ORDERS).select(F.col("o_custkey").alias("src"), F.col("o_orderkey").alias("dst"), "o_totalprice")
    return Folded.start(g, "Customer", "c").expand("c", dear, "o", props=("o_totalprice",)).expand("o", "HAS_TAG", "p")


PATH = E + f", path AS (SELECT c_custkey c, o_orderkey o, o_totalprice, t.dst p FROM customer JOIN orders ON o_custkey = c_custkey JOIN has_tag t ON t.src = o_orderkey WHERE {ORDERS})"


@query("fold_expand", E + f"SELECT o_custkey c, count(*) n FROM orders WHERE {ORDERS} GROUP BY 1")
def _(spark, d):
    f = path(spark, d)
    return f.align("c", "o").groupBy("c").agg(F.count(F.lit(1)).alias("n"))


@query("fold_levels", PATH + f" SELECT 'c' alias, (SELECT count(*) FROM customer) AS rows_ UNION ALL SELECT 'o', (SELECT count(*) FROM orders WHERE {ORDERS}) UNION ALL SELECT 'p', (SELECT count(*) FROM path)")
def _(spark, d):
    return spark.createDataFrame([(a, n) for a, _, n in path(spark, d).levels()], "alias string, rows_ long")


@query("fold_align", PATH + " SELECT c, p FROM path")
def _(spark, d):
    return path(spark, d).align("c", "p").select("c", "p")


@query("fold_unfold_path", PATH + " SELECT c, o, p FROM path")
def _(spark, d):
    return path(spark, d).unfold("c", "o", "p")


@query("fold_filter_leaf", PATH + " SELECT c, o, p FROM path WHERE p % 3 = 0")
def _(spark, d):
    return path(spark, d).where("p % 3 = 0", "p").unfold("c", "o", "p")


@query("fold_filter_inner", PATH + " SELECT c, o, p FROM path WHERE o % 3 = 0")
def _(spark, d):
    return path(spark, d).where("o % 3 = 0", "o").unfold("c", "o", "p")


@query("fold_filter_cross", PATH + " SELECT c, o, p FROM path WHERE (c + p) % 4 = 1")
def _(spark, d):
    return path(spark, d).where("(c + p) % 4 = 1", "c", "p").unfold("c", "o", "p")


@query("fold_project", PATH + " SELECT c, o FROM path")
def _(spark, d):
    return path(spark, d).select("c", "o").unfold("c", "o")


@query("fold_count", PATH + " SELECT count(*) n FROM path")
def _(spark, d):
    return path(spark, d).count()


@query("fold_group_one", PATH + " SELECT c, count(*) n FROM path GROUP BY c")
def _(spark, d):
    return path(spark, d).aggregate(["c"], n=("count", None))


@query("fold_group_multi", PATH + " SELECT c, p, count(*) n FROM path GROUP BY c, p")
def _(spark, d):
    return path(spark, d).aggregate(["c", "p"], n=("count", None))


@query("fold_sum_avg", PATH + " SELECT c, sum(o_totalprice::DECIMAL(18,2))::DOUBLE total, sum(o_totalprice::DECIMAL(18,2))::DOUBLE / count(*) mean FROM path GROUP BY c")
def _(spark, d):
    f = path(spark, d)
    f.node("o").table = f.node("o").table.withColumn("o_o_totalprice", F.col("o_o_totalprice").cast("decimal(18,2)"))
    total = F.col("total").cast("double")
    return f.aggregate(["c"], total=("sum", "o_o_totalprice"), n=("count", None)).select("c", total.alias("total"), (total / F.col("n")).alias("mean"))


@query("fold_min_max", PATH + " SELECT c, min(p) least, max(p) most FROM path GROUP BY c")
def _(spark, d):
    return path(spark, d).aggregate(["c"], least=("min", "p"), most=("max", "p"))


@query("fold_count_distinct", PATH + " SELECT c, count(DISTINCT p) n FROM path GROUP BY c")
def _(spark, d):
    return path(spark, d).aggregate(["c"], n=("count_distinct", "p"))


@query("fold_topk", PATH + " SELECT p, count(*) n FROM path GROUP BY p ORDER BY n DESC, p LIMIT 10")
def _(spark, d):
    return path(spark, d).aggregate(["p"], n=("count", None)).orderBy(F.desc("n"), "p").limit(10)


def _vectors(spark, d, levels):
    """Fan-outs region > nation > customer > order, numbered level by level in order."""
    g = Graph(spark, d)
    n = g.table("nation").select(F.col("n_regionkey").alias("r"), F.col("n_nationkey").alias("n"))
    rn = n.join(g.table("region").select(F.col("r_regionkey").alias("r")), "r", "right").groupBy(F.col("r").cast("long").alias("pos")).agg(F.count("n").alias("val"))
    nations = densify(n, "r", "n", name="npos")
    c = g.table("customer").select(F.col("c_nationkey").alias("n"), "c_custkey")
    nc = nations.join(c, "n", "left").groupBy(F.col("npos").alias("pos")).agg(F.count("c_custkey").alias("val"))
    customers = densify(nations.join(c, "n").select("npos", "c_custkey"), "npos", "c_custkey", name="cpos")
    co = customers.join(g.table("orders").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey"), "c_custkey", "left").groupBy(F.col("cpos").alias("pos")).agg(F.count("o_orderkey").alias("val"))
    return [rn, nc, co][:levels]


@query("fold_reduce2", "SELECT r_regionkey::BIGINT pos, count(c_custkey) val FROM region LEFT JOIN nation ON n_regionkey = r_regionkey LEFT JOIN customer ON c_nationkey = n_nationkey GROUP BY 1")
def _(spark, d):
    return fo.reduce_fanouts(_vectors(spark, d, 2))


@query("fold_reduce3", "SELECT r_regionkey::BIGINT pos, count(o_orderkey) val FROM region LEFT JOIN nation ON n_regionkey = r_regionkey LEFT JOIN customer ON c_nationkey = n_nationkey LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def _(spark, d):
    return fo.reduce_fanouts(_vectors(spark, d, 3))


@query("fold_compact_count", E + "SELECT t.dst p, count(*) mult FROM reply_to r JOIN has_tag t ON t.src = r.src GROUP BY 1")
def _(spark, d):
    g = Graph(spark, d)
    return Folded.start(g, "Order", "o").expand("o", "REPLY_TO", "r", reverse=True).expand("r", "HAS_TAG", "p").compact("p").nodes[0].table.select("p", "mult")


def nested(spark, d):
    """One row for each order, its replies an array of structs, each with the array of its parts."""
    g = Graph(spark, d)
    parts = g.edges("HAS_TAG").groupBy(F.col("src").alias("r")).agg(F.collect_list("dst").alias("parts"))
    replies = g.edges("REPLY_TO").select(F.col("src").alias("r"), F.col("dst").alias("o")).join(parts, "r")
    return replies.groupBy("o").agg(F.collect_list(F.struct("r", "parts")).alias("replies"))


NESTED = E + "SELECT r.dst o, r.src r, t.dst p FROM reply_to r JOIN has_tag t ON t.src = r.src"


@query("fold_nested_unfold", NESTED)
def _(spark, d):
    return nested(spark, d).selectExpr("o", "inline(replies)").select("o", "r", F.explode("parts").alias("p"))


@query("fold_nested_count", E + "SELECT r.dst o, count(*) n FROM reply_to r JOIN has_tag t ON t.src = r.src GROUP BY 1")
def _(spark, d):
    return nested(spark, d).select("o", F.aggregate("replies", F.lit(0).cast("long"), lambda n, r: n + F.size(r["parts"])).alias("n"))


# Trees


def tree(spark, d, part):
    """An order with its parts, likers and replies."""
    g = Graph(spark, d)
    return Folded.start(g, "Order", "o", part("o_orderkey % 20 = 0")).expand("o", "HAS_TAG", "p").expand("o", "LIKES", "l", reverse=True).expand("o", "REPLY_TO", "r", reverse=True)


def star(where="o_orderkey % 20 = 0"):
    return E + f", star AS (SELECT o_orderkey o, t.dst p, l.src l, r.src r FROM orders JOIN has_tag t ON t.src = o_orderkey JOIN likes l ON l.dst = o_orderkey JOIN reply_to r ON r.dst = o_orderkey WHERE {where})"


@starts("tree_expand_star", star() + " SELECT * FROM star", "o", "p", "l", "r")
def _(spark, d, part):
    return tree(spark, d, part).unfold("o", "p", "l", "r")


@starts("tree_expand_old", E + "SELECT c_custkey c, o.dst o, t.dst p, n.dst k FROM customer JOIN placed o ON o.src = c_custkey JOIN has_tag t ON t.src = o.dst JOIN knows n ON n.src = c_custkey WHERE c_custkey % 50 = 0", "c", "o", "p", "k")
def _(spark, d, part):
    g = Graph(spark, d)
    return Folded.start(g, "Customer", "c", part("c_custkey % 50 = 0")).expand("c", "PLACED", "o").expand("o", "HAS_TAG", "p").expand("c", "KNOWS", "k").unfold("c", "o", "p", "k")


@starts("tree_push_down", E + "SELECT o_orderkey o, r.src r, t.dst p FROM orders JOIN reply_to r ON r.dst = o_orderkey JOIN has_tag t ON t.src = r.src WHERE o_orderkey % 20 = 0", "o", "r", "p")
def _(spark, d, part):
    g = Graph(spark, d)
    f = Folded.start(g, "Order", "o", part("o_orderkey % 20 = 0")).expand("o", "REPLY_TO", "r", reverse=True).expand("r", "HAS_TAG", "p").push_down("o", "p")
    return f.unfold("o", "r", "p")


def siblings(spark, d, part):
    g = Graph(spark, d)
    from pyspark.sql import Window

    def side(label, key, other):
        w = Window.partitionBy(key).orderBy(other)
        return g.edges(label).where(part(f"{key} % 20 = 0")).select(F.col(key).alias("prid"), F.col(other).alias("id"), (F.row_number().over(w) - 1).alias("ord"))

    return side("HAS_TAG", "src", "dst"), side("REPLY_TO", "dst", "src")


SIB = E + ", a AS (SELECT src prid, dst id, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 k FROM has_tag WHERE src % 20 = 0), b AS (SELECT dst prid, src id, row_number() OVER (PARTITION BY dst ORDER BY src) - 1 k FROM reply_to WHERE dst % 20 = 0)"


@starts("tree_unfold_element", SIB + " SELECT a.prid, a.k::INT i, b.k::INT j, a.id FROM a JOIN b USING (prid)", "prid", "i", "j", "id")
def _(spark, d, part):
    return fo.sibling_repeat(*siblings(spark, d, part))


@starts("tree_unfold_cluster", SIB + " SELECT a.prid, a.k::INT i, b.k::INT j, b.id FROM a JOIN b USING (prid)", "prid", "i", "j", "id")
def _(spark, d, part):
    return fo.sibling_cycle(*siblings(spark, d, part))


@starts("tree_merge_two", E + "SELECT o_orderkey o, t.dst p, r.src r FROM orders JOIN has_tag t ON t.src = o_orderkey JOIN reply_to r ON r.dst = o_orderkey WHERE o_orderkey % 20 = 0", "o", "p", "r")
def _(spark, d, part):
    g = Graph(spark, d)
    f = Folded.start(g, "Order", "o", part("o_orderkey % 20 = 0")).expand("o", "HAS_TAG", "p").expand("o", "REPLY_TO", "r", reverse=True)
    f.merge_siblings(f.node("p"), f.node("r"))
    return f.unfold("o", "p", "r")


@starts("tree_case_star", star() + " SELECT * FROM star", "o", "p", "l", "r")
def _(spark, d, part):
    f = tree(spark, d, part)
    f.contract(f.nodes[0])
    return f.nodes[0].table.select("o", "p", "l", "r")


@starts("tree_case_chain", E + "SELECT o_orderkey o, r.src r, t.dst p FROM orders JOIN reply_to r ON r.dst = o_orderkey JOIN has_tag t ON t.src = r.src WHERE o_orderkey % 20 = 0", "o", "r", "p")
def _(spark, d, part):
    g = Graph(spark, d)
    f = Folded.start(g, "Order", "o", part("o_orderkey % 20 = 0")).expand("o", "REPLY_TO", "r", reverse=True).expand("r", "HAS_TAG", "p")
    f.contract(f.nodes[0])
    return f.nodes[0].table.select("o", "r", "p")


GENERAL = E + "SELECT c_custkey c, o.dst o, t.dst p, r.src r, n.dst k FROM customer JOIN placed o ON o.src = c_custkey JOIN has_tag t ON t.src = o.dst JOIN reply_to r ON r.dst = o.dst JOIN knows n ON n.src = c_custkey WHERE c_custkey % 100 = 0"


def general(spark, d, part):
    g = Graph(spark, d)
    return Folded.start(g, "Customer", "c", part("c_custkey % 100 = 0")).expand("c", "PLACED", "o").expand("o", "HAS_TAG", "p").expand("o", "REPLY_TO", "r", reverse=True).expand("c", "KNOWS", "k")


@starts("tree_case_general", GENERAL, "c", "o", "p", "r", "k")
def _(spark, d, part):
    f = general(spark, d, part)
    f.contract(f.nodes[0])
    return f.nodes[0].table.select("c", "o", "p", "r", "k")


@starts("tree_filter", star() + " SELECT * FROM star WHERE (p + r) % 2 = 0", "o", "p", "l", "r")
def _(spark, d, part):
    return tree(spark, d, part).where("(p + r) % 2 = 0", "p", "r").unfold("o", "p", "l", "r")


@starts("tree_group", GENERAL.replace("SELECT c_custkey c, o.dst o, t.dst p, r.src r, n.dst k", "SELECT c_custkey c, t.dst p, count(*) n") + " GROUP BY 1, 2")
def _(spark, d, part):
    return general(spark, d, part).aggregate(["c", "p"], n=("count", None))


@starts("tree_count_nounfold", GENERAL.replace("SELECT c_custkey c, o.dst o, t.dst p, r.src r, n.dst k", "SELECT count(*) n"))
def _(spark, d, part):
    return general(spark, d, part).count()


# Patterns


@query("pat_cycle4", E + "SELECT a.src o1, a.dst o2, p.src c1, q.src c2 FROM reply_to a JOIN placed p ON p.dst = a.src JOIN placed q ON q.dst = a.dst WHERE EXISTS (SELECT 1 FROM knows WHERE src = p.src AND dst = q.src)")
def _(spark, d):
    g = Graph(spark, d)
    p = Pattern().e("o1", "REPLY_TO", "o2").e("c1", "PLACED", "o1").e("c2", "PLACED", "o2").e("c1", "KNOWS", "c2")
    return match(g, p, root="o1").unfold("o1", "o2", "c1", "c2")


@query("pat_triangle", E + "SELECT a.src a, a.dst b, b.dst c FROM knows a JOIN knows b ON b.src = a.dst JOIN knows c ON c.src = b.dst AND c.dst = a.src WHERE a.src < a.dst AND b.src < b.dst")
def _(spark, d):
    g = Graph(spark, d)
    up = g.edges("KNOWS").where("src < dst")
    return Folded.start(g, "Customer", "a").expand("a", up, "b").expand("b", up, "c").close_edge("a", "KNOWS", "c").unfold("a", "b", "c")


@starts("pat_negative", E + "SELECT a.src a, b.dst c FROM knows a JOIN knows b ON b.src = a.dst WHERE a.src % 25 = 0 AND a.src <> b.dst AND NOT EXISTS (SELECT 1 FROM knows x WHERE x.src = a.src AND x.dst = b.dst)", "a", "c")
def _(spark, d, part):
    g = Graph(spark, d)
    return Folded.start(g, "Customer", "a", part("c_custkey % 25 = 0")).expand("a", "KNOWS", "b").expand("b", "KNOWS", "c").where("a <> c", "a", "c").forbid_edge("a", "KNOWS", "c").unfold("a", "c")


@starts("pat_optional", E + "SELECT o_orderkey o, r.src r FROM orders LEFT JOIN reply_to r ON r.dst = o_orderkey WHERE o_orderkey % 10 = 0", "o", "r")
def _(spark, d, part):
    return Folded.start(Graph(spark, d), "Order", "o", part("o_orderkey % 10 = 0")).expand("o", "REPLY_TO", "r", reverse=True, optional=True).unfold("o", "r")


@starts("pat_optional_chain", E + "SELECT o_orderkey o, r.src r, l.src l FROM orders LEFT JOIN reply_to r ON r.dst = o_orderkey LEFT JOIN likes l ON l.dst = r.src WHERE o_orderkey % 10 = 0", "o", "r", "l")
def _(spark, d, part):
    return Folded.start(Graph(spark, d), "Order", "o", part("o_orderkey % 10 = 0")).expand("o", "REPLY_TO", "r", reverse=True, optional=True).expand("r", "LIKES", "l", reverse=True, optional=True).unfold("o", "r", "l")


@starts("pat_path3", E + "SELECT k.src a, k.dst b, p.dst o FROM knows k JOIN placed p ON p.src = k.dst WHERE k.src % 25 = 0", "a", "b", "o")
def _(spark, d, part):
    p = Pattern().v("a", "Customer", part("c_custkey % 25 = 0")).e("a", "KNOWS", "b").e("b", "PLACED", "o")
    return match(Graph(spark, d), p).unfold("a", "b", "o")


@starts("pat_tree", GENERAL, "c", "o", "p", "r", "k")
def _(spark, d, part):
    p = Pattern().v("c", "Customer", part("c_custkey % 100 = 0")).e("c", "PLACED", "o").e("o", "HAS_TAG", "p").e("r", "REPLY_TO", "o").e("c", "KNOWS", "k")
    return match(Graph(spark, d), p).unfold("c", "o", "p", "r", "k")


@starts("pat_edge_pred", E + "SELECT k.src a, k.dst b, c.dst p, c.eid FROM knows k JOIN placed o ON o.src = k.dst JOIN contains c ON c.src = o.dst WHERE k.since < 1996 * 12 AND k.src % 25 = 0 AND c.qty >= 40", "a", "b", "p", "eid")
def _(spark, d, part):
    g = Graph(spark, d)
    f = Folded.start(g, "Customer", "a", part("c_custkey % 25 = 0")).expand("a", g.edges("KNOWS").where("since < 1996 * 12"), "b")
    f.expand("b", "PLACED", "o").expand("o", g.edges("CONTAINS").where("qty >= 40"), "p", props=("eid",))
    return f.unfold("a", "b", "p", "p_eid").withColumnRenamed("p_eid", "eid")


@query("pat_close_multiplicity", E + "SELECT count(*) n FROM orders JOIN has_tag t ON t.src = o_orderkey JOIN contains c ON c.src = t.src AND c.dst = t.dst")
def _(spark, d):
    return Folded.start(Graph(spark, d), "Order", "o").expand("o", "HAS_TAG", "p").close_edge("o", "CONTAINS", "p", multiplicity=True).count()


@starts("pat_complement", E + "SELECT count(*) FILTER (WHERE k) AS joined, count(*) FILTER (WHERE NOT k) AS apart, count(*) AS total FROM (SELECT EXISTS (SELECT 1 FROM knows x WHERE x.src = a.src AND x.dst = b.dst) k FROM knows a JOIN knows b ON b.src = a.dst WHERE a.src % 25 = 0 AND a.src <> b.dst)")
def _(spark, d, part):
    def hops():
        return Folded.start(Graph(spark, d), "Customer", "a", part("c_custkey % 25 = 0")).expand("a", "KNOWS", "b").expand("b", "KNOWS", "c").where("a <> c", "a", "c")

    one = lambda f, name: count(f).withColumnRenamed("n", name)
    return one(hops().close_edge("a", "KNOWS", "c"), "joined").crossJoin(one(hops().forbid_edge("a", "KNOWS", "c"), "apart")).crossJoin(one(hops(), "total"))
