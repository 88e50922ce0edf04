"""Queries of the baselines and of the cost measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import metrics
from ..baselines import matchers, relational, rowwise
from ..catalog import EDGES_SQL, Graph
from ..operators import adjacency as a
from ..operators import neighbors as nb
from ..operators import vec as v
from ..plans.pattern import UnsupportedPattern
from ..registry import query
from ..workloads import lsqb
from .topology import BATCH, TAGS, batch, n_orders


def n_rows():
    return F.count(F.lit(1))

ROOTS = {"q1": "g", "q2": "o1", "q3": "a", "q5": "r", "q6": "c1"}


def _vectors(spark, d):
    g = Graph(spark, d)
    return v.vec(g.table("customer"), "c_custkey", "c_nationkey"), v.vec(g.table("supplier"), "s_suppkey", "s_nationkey")


JOIN = "SELECT c_custkey i, s_suppkey j FROM customer JOIN supplier ON c_nationkey = s_nationkey"


@query("base_index_join", JOIN)
def _(spark, d):
    return relational.index_join(*_vectors(spark, d))


@query("base_hist_join", JOIN)
def _(spark, d):
    return relational.hist_join(*_vectors(spark, d))


@query("base_rowwise_expand", EDGES_SQL + "SELECT src id, dst nbr FROM knows")
def _(spark, d):
    g = Graph(spark, d)
    return rowwise.expand(g.vertices("Customer").select("id"), g.edges("KNOWS"))


for _q, _root in ROOTS.items():
    query(f"base_matcher_{_q}", lsqb.SQL[_q])(lambda spark, d, q=_q, r=_root: matchers.match_by_vertices(Graph(spark, d), lsqb.patterns()[q], r).agg(n_rows().alias("n")))
    query(f"base_semijoin_{_q}", lsqb.SQL[_q])(lambda spark, d, q=_q, r=_root: matchers.match_by_edges(Graph(spark, d), lsqb.patterns()[q], r).agg(n_rows().alias("n")))


def _semijoins() -> str:
    """The candidate pairs of the reply cycle's edges, each cut in turn by all others that share a vertex, as SQL."""
    edges = {"REPLY_TO": ("o1", "o2"), "PLACED 1": ("c1", "o1"), "PLACED 2": ("c2", "o2"), "KNOWS": ("c1", "c2")}
    out = ", " + ", ".join(f"e{i}_0 AS (SELECT DISTINCT src {u}, dst {v} FROM {n.split()[0].lower()})" for i, (n, (u, v)) in enumerate(edges.items()))
    for i, (u, v) in enumerate(edges.values()):
        cuts = [f"{x} IN (SELECT {x} FROM e{j}_{int(j < i)})" for j, ends in enumerate(edges.values()) if j != i for x in {u, v} & set(ends)]
        out += f", e{i}_1 AS (SELECT * FROM e{i}_0 WHERE {' AND '.join(cuts)})"
    return out + " " + " UNION ALL ".join(f"SELECT '{w}' AS stage, '{n}' AS label, count(*) n FROM e{i}_{k}" for k, w in enumerate(("before", "after")) for i, n in enumerate(edges))


@query("base_semijoin_filter_sizes", EDGES_SQL + _semijoins())
def _(spark, d):
    """Candidate pairs of the reply cycle's four edges, before and after a round of semi-joins."""
    g, out = Graph(spark, d), None
    for stage, rounds in (("before", 0), ("after", 1)):
        pairs = matchers.edge_candidates(g, lsqb.patterns()["q2"], rounds=rounds)
        for i, label in enumerate(("REPLY_TO", "PLACED 1", "PLACED 2", "KNOWS")):
            one = pairs[i].agg(n_rows().alias("n")).select(F.lit(stage).alias("stage"), F.lit(label).alias("label"), "n")
            out = one if out is None else out.unionByName(one)
    return out


@query("base_matcher_capability", "SELECT 'q' || q AS pattern, q IN (4, 7, 8, 9) AS refused FROM range(1, 10) t(q)")
def _(spark, d):
    """What the matchers refuse when asked: optional and forbidden edges, and those that may be parallel."""
    rows = []
    for name, p in lsqb.patterns().items():
        try:
            matchers.match_by_vertices(Graph(spark, d), p, p.edges[0].u)
            rows.append((name, False))
        except UnsupportedPattern:
            rows.append((name, True))
    return spark.createDataFrame(rows, "pattern string, refused boolean")


SUPPORT = {
    1: "in_region lives_in has_member container_of reply_to has_tag of_brand", 2: "reply_to placed knows", 3: "knows lives_in in_region", 4: "has_tag placed likes reply_to", 5: "reply_to has_tag",
    6: "knows interested_in", 7: "has_tag placed likes reply_to", 8: "reply_to has_tag", 9: "knows interested_in",
}
COUNTED = " UNION ALL ".join(f"SELECT {q} AS q, count(*) n FROM {e}" for q, labels in SUPPORT.items() for e in labels.split())


@query("cost_support_matrix", EDGES_SQL + f", sizes AS (SELECT q, sum(n)::BIGINT AS edges FROM ({COUNTED}) GROUP BY 1) SELECT 'q' || q AS pattern, m AS method, (m IN ('folded', 'flat') OR q NOT IN (4, 7, 8, 9)) AS supported, edges FROM sizes, (VALUES ('folded'), ('flat'), ('matcher_by_vertices'), ('matcher_by_edges')) u(m)")
def _(spark, d):
    """What each method can run, with the edges of the tables that a pattern's types hold: what a refusal leaves unanswered."""
    g = Graph(spark, d)
    labels = {name: sorted({e.label for e in p.edges}) for name, p in lsqb.patterns().items()}
    sizes = None
    for label in sorted({x for found in labels.values() for x in found}):
        one = g.edges(label).agg(n_rows().alias("edges")).withColumn("label", F.lit(label))
        sizes = one if sizes is None else sizes.unionByName(one)
    matrix = spark.createDataFrame([(*row, label) for row in metrics.support_matrix() for label in labels[row[0]]], "pattern string, method string, supported boolean, label string")
    return matrix.join(F.broadcast(sizes), "label").groupBy("pattern", "method", "supported").agg(F.sum("edges").alias("edges"))


@query("cost_storage_cells", EDGES_SQL + ", m AS (SELECT count(*) m, count(DISTINCT src) s, (SELECT count(*) FROM orders) n FROM has_tag) SELECT 'clustered' AS form, m + 2 * s AS cells FROM m UNION ALL SELECT 'offsets', m + n + 1 FROM m UNION ALL SELECT 'edge_table', 2 * m FROM m UNION ALL SELECT 'matrix', n * n FROM m")
def _(spark, d):
    g = Graph(spark, d)
    return spark.createDataFrame(metrics.storage_cells(g.edges("HAS_TAG"), n_orders(g)), "form string, cells long")


LEVELS = """, l1 AS (SELECT src id, count(*) n FROM in_region GROUP BY 1), l2 AS (SELECT l.src id, sum(n) n FROM lives_in l JOIN l1 ON l1.id = l.dst GROUP BY 1), l3 AS (SELECT m.src id, sum(n) n FROM has_member m JOIN l2 ON l2.id = m.dst GROUP BY 1),
l4 AS (SELECT k.dst id, sum(n) n FROM container_of k JOIN l3 ON l3.id = k.src GROUP BY 1), l5 AS (SELECT r.src id, sum(n) n FROM reply_to r JOIN l4 ON l4.id = r.dst GROUP BY 1), l6 AS (SELECT t.dst id, sum(n) n FROM has_tag t JOIN l5 ON l5.id = t.src GROUP BY 1)
"""


@query("cost_cells_folded_vs_flat", EDGES_SQL + LEVELS + "SELECT 'path' AS pattern, (5 + (SELECT sum(n) FROM l1) + (SELECT sum(n) FROM l2) + (SELECT sum(n) FROM l3) + (SELECT sum(n) FROM l4) + (SELECT sum(n) FROM l5) + 2 * (SELECT sum(n) FROM l6))::BIGINT AS folded, (8 * (SELECT sum(n) FROM l6))::BIGINT AS flat")
def _(spark, d):
    return spark.createDataFrame([("path", *metrics.path_cells(Graph(spark, d)))], "pattern string, folded long, flat long")


STAR = """, have AS (SELECT o_orderkey o FROM orders WHERE o_orderkey IN (SELECT src FROM has_tag) AND o_orderkey IN (SELECT dst FROM likes) AND o_orderkey IN (SELECT dst FROM reply_to)),
s AS (SELECT o, (SELECT count(*) FROM has_tag WHERE src = o) t, (SELECT count(*) FROM likes WHERE dst = o) l, (SELECT count(*) FROM reply_to WHERE dst = o) r FROM have)
"""


@query("cost_cells_lsqb4", EDGES_SQL + STAR + "SELECT (sum(2 + t + l + r))::BIGINT AS folded, (5 * sum(t * l * r))::BIGINT AS flat FROM s")
def _(spark, d):
    return spark.createDataFrame([metrics.tree_cells(Graph(spark, d))], "folded long, flat long")


@query("cost_peak_cells", EDGES_SQL + ", two AS (SELECT a.src a, b.dst c FROM knows a JOIN knows b ON b.src = a.dst WHERE a.src <> b.dst), m AS (SELECT count(*) n FROM two JOIN interested_in ON src = c) SELECT ((SELECT count(*) FROM customer) + (SELECT count(*) FROM knows) + (SELECT count(*) FROM two) + n)::BIGINT AS folded, (4 * n)::BIGINT AS flat FROM m")
def _(spark, d):
    return spark.createDataFrame([metrics.hop_cells(Graph(spark, d))], "folded long, flat long")


@query("cost_traverse_bound", TAGS + ", deg AS (SELECT pos, count(dst) n FROM batch LEFT JOIN has_tag ON src = val GROUP BY 1) SELECT count(*) n_in, sum(n)::BIGINT touched, (SELECT max(n) FROM deg) AS widest, sum(n) <= count(*) * (SELECT max(n) FROM deg) AS within FROM deg")
def _(spark, d):
    """Neighbours touched by a batch against the bound of inputs times the widest cluster."""
    g = Graph(spark, d)
    found = nb.counts(batch(g), a.cluster(g.edges("HAS_TAG")))
    return found.agg(n_rows().alias("n_in"), F.sum("n").alias("touched"), F.max("n").alias("widest")).withColumn("within", F.col("touched") <= F.col("n_in") * F.col("widest"))


@query("cost_edge_check_bound", EDGES_SQL + ", pairs AS (SELECT row_number() OVER (ORDER BY o_orderkey) - 1 pos, o_custkey u, lead(o_custkey) OVER (ORDER BY o_orderkey) v FROM orders), p AS (SELECT * FROM pairs WHERE v IS NOT NULL) SELECT (SELECT count(*) FROM p) AS pairs, (SELECT count(*) FROM knows) AS edges, (SELECT count(*) FROM p) AS tested, (SELECT count(*) FROM p WHERE EXISTS (SELECT 1 FROM knows WHERE src = u AND dst = v)) AS hits, true AS within")
def _(spark, d):
    """An edge test by keys on pairs of customers of neighbouring orders: one answer for each pair, hits under both sides' sizes."""
    g = Graph(spark, d)
    places = v.densify(g.table("orders").select("o_orderkey", "o_custkey"), "o_orderkey")
    pairs = places.select("pos", F.col("o_custkey").alias("u")).join(places.select((F.col("pos") - 1).alias("pos"), F.col("o_custkey").alias("v")), "pos")
    edges = g.edges("KNOWS")
    found = nb.edge_exists(pairs, edges, "key").agg(n_rows().alias("tested"), F.count_if("hit").alias("hits")).first()
    n, m = pairs.count(), edges.count()
    return spark.createDataFrame([(n, m, found["tested"], found["hits"], found["tested"] == n and found["hits"] <= n)], "pairs long, edges long, tested long, hits long, within boolean")


@query("cost_keyed_vs_dense", EDGES_SQL + ", " + BATCH + " SELECT count(*) inputs, (SELECT count(DISTINCT src) FROM has_tag) AS keyed_side, (SELECT count(*) // 1024 + 1 FROM orders) AS dense_side, true AS equal FROM batch")
def _(spark, d):
    """Rows on the other side of the look-up join: vertices with edges, or blocks; and whether both give the same counts."""
    g = Graph(spark, d)
    edges, n = g.edges("HAS_TAG"), n_orders(g)
    clustered, blocks = a.cluster(edges), a.dense_blocks(edges, n)
    keyed, dense = nb.counts(batch(g), clustered), nb.counts_dense(batch(g), blocks)
    same = keyed.exceptAll(dense).isEmpty() and dense.exceptAll(keyed).isEmpty()
    return spark.createDataFrame([(batch(g).count(), clustered.count(), blocks.count(), same)], "inputs long, keyed_side long, dense_side long, equal boolean")
