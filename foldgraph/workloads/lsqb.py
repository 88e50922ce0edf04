"""The nine subgraph-count patterns of the micro benchmark, and their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import EDGES_SQL, Graph
from ..operators.folded import Folded
from ..plans import fold
from ..plans.pattern import Pattern, count_path

Q1_STEPS = [("IN_REGION", True), ("LIVES_IN", True), ("HAS_MEMBER", True), ("CONTAINER_OF", False), ("REPLY_TO", True), ("HAS_TAG", False), ("OF_BRAND", False)]


def patterns() -> dict[str, Pattern]:
    star = lambda kind: Pattern().e("o", "HAS_TAG", "p").e("c", "PLACED", "o").e("l", "LIKES", "o", kind).e("r", "REPLY_TO", "o", kind)
    two = lambda: Pattern().e("r", "REPLY_TO", "o").e("o", "HAS_TAG", "p1").e("r", "HAS_TAG", "p2").where("p1 <> p2", "p1", "p2")
    hop = lambda: Pattern().e("c1", "KNOWS", "c2").e("c2", "KNOWS", "c3").where("c1 <> c3", "c1", "c3").e("c3", "INTERESTED_IN", "p")
    return {
        "q1": Pattern().e("n", "IN_REGION", "g").e("c", "LIVES_IN", "n").e("s", "HAS_MEMBER", "c").e("s", "CONTAINER_OF", "o").e("r", "REPLY_TO", "o").e("r", "HAS_TAG", "p").e("p", "OF_BRAND", "b"),
        "q2": Pattern().e("o1", "REPLY_TO", "o2").e("c1", "PLACED", "o1").e("c2", "PLACED", "o2").e("c1", "KNOWS", "c2"),
        "q3": Pattern().e("a", "KNOWS", "b").e("a", "LIVES_IN", "n1").e("n1", "IN_REGION", "g").e("b", "LIVES_IN", "n2").e("n2", "IN_REGION", "g").e("b", "KNOWS", "c").e("c", "KNOWS", "a").e("c", "LIVES_IN", "n3").e("n3", "IN_REGION", "g"),
        "q4": star("required"), "q5": two(), "q6": hop(), "q7": star("optional"),
        "q8": two().e("r", "HAS_TAG", "p1", "forbidden"), "q9": hop().e("c1", "KNOWS", "c3", "forbidden"),
    }


def folded_count(graph: Graph, q: str):
    """Counts by the folded engine."""
    return fold.count(graph, patterns()[q])


def formula_count(graph: Graph, q: str):
    """The same counts by formulas made by hand for each pattern: what a planner could reach at best."""
    if q == "q1":
        return count_path(graph, "Region", Q1_STEPS)[-1].agg(F.coalesce(F.sum("mult"), F.lit(0)).cast("long").alias("n"))
    if q in ("q4", "q7"):
        return star_count(graph, optional=q == "q7")
    if q in ("q5", "q8"):
        return two_tag_count(graph, negative=q == "q8")
    if q in ("q6", "q9"):
        return hop_count(graph, negative=q == "q9")
    return reply_cycle_count(graph) if q == "q2" else region_triangle_count(graph)


def reply_cycle_count(graph: Graph):
    """Both creators are columns of the reply edge's own level (each order has one), so closing the cycle is one semi-join."""
    owner = graph.edges("PLACED")
    rows = graph.edges("REPLY_TO").join(owner.select(F.col("dst").alias("src"), F.col("src").alias("c1")), "src").join(owner.select(F.col("dst"), F.col("src").alias("c2")), "dst")
    known = graph.edges("KNOWS").select(F.col("src").alias("c1"), F.col("dst").alias("c2"))
    return rows.join(known, ["c1", "c2"], "left_semi").agg(F.count(F.lit(1)).alias("n"))


def region_triangle_count(graph: Graph):
    """KNOWS goes both ways, so each triangle is found once, in the order of its ids, and stands for six."""
    nation = graph.edges("LIVES_IN").select(F.col("src").alias("c"), F.col("dst").alias("n"))
    place = nation.join(F.broadcast(graph.edges("IN_REGION").select(F.col("src").alias("n"), F.col("dst").alias("g"))), "n").select("c", "g")  # 25 nations
    up = graph.edges("KNOWS").where("src < dst").select("src", "dst")
    up = up.join(place.toDF("src", "g"), "src").join(place.toDF("dst", "h"), "dst").where("g = h").select("src", "dst")
    two = up.toDF("a", "b").join(up.toDF("b", "c"), "b")
    return two.join(up.toDF("a", "c"), ["a", "c"], "left_semi").agg((6 * F.count(F.lit(1))).alias("n"))


def star_count(graph: Graph, optional: bool):
    """An order's parts x likers x replies from the three degrees; an optional branch without rows counts once."""
    degree = lambda label, key: graph.edges(label).groupBy(F.col(key).alias("o")).agg(F.count(F.lit(1)).alias(f"n_{label}"))
    how = "left" if optional else "inner"
    rows = degree("HAS_TAG", "src").join(degree("LIKES", "dst"), "o", how).join(degree("REPLY_TO", "dst"), "o", how)
    one = F.lit(1).cast("long")
    return rows.agg(F.coalesce(F.sum(F.col("n_HAS_TAG") * F.coalesce("n_LIKES", one) * F.coalesce("n_REPLY_TO", one)), F.lit(0)).cast("long").alias("n"))


def two_tag_count(graph: Graph, negative: bool):
    """Per reply edge: parts x parts less those that both orders carry; negative, only p1 that the reply lacks count."""
    e, t = graph.edges("REPLY_TO").select(F.col("src").alias("r"), F.col("dst").alias("o")), graph.edges("HAS_TAG")
    deg = t.groupBy(F.col("src").alias("o")).agg(F.count(F.lit(1)).alias("n"))
    both = e.join(t.select(F.col("src").alias("o"), F.col("dst").alias("p")), "o").join(t.select(F.col("src").alias("r"), F.col("dst").alias("p")), ["r", "p"]).groupBy("r", "o").agg(F.count(F.lit(1)).alias("shared"))
    rows = e.join(deg, "o").withColumnRenamed("n", "no").join(deg.select(F.col("o").alias("r"), F.col("n").alias("nr")), "r").join(both, ["r", "o"], "left")
    shared = F.coalesce("shared", F.lit(0))
    # p1 <> p2 drops one pair for each shared part; with p1 not on the reply it can't equal any p2.
    value = (F.col("no") - shared) * F.col("nr") if negative else F.col("no") * F.col("nr") - shared
    return rows.agg(F.coalesce(F.sum(value), F.lit(0)).cast("long").alias("n"))


def hop_count(graph: Graph, negative: bool):
    """Two hops weighted by the last customer's interests, so parts are never listed.

    Without the negative edge no pair of customers is listed either: what reaches the middle one times what it reaches,
    less the walks that come back.
    """
    k = graph.edges("KNOWS").select("src", "dst")
    interest = graph.edges("INTERESTED_IN").groupBy(F.col("src").alias("c3")).agg(F.count(F.lit(1)).alias("n"))
    if negative:
        ends = k.select(F.col("src").alias("c2"), F.col("dst").alias("c3")).join(interest, "c3")
        rows = k.select(F.col("src").alias("c1"), F.col("dst").alias("c2")).join(ends, "c2").where("c1 <> c3")
        rows = rows.join(k.select(F.col("src").alias("c1"), F.col("dst").alias("c3")), ["c1", "c3"], "left_anti")
        return rows.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n"))
    coming = k.groupBy(F.col("dst").alias("c2")).agg(F.count(F.lit(1)).alias("into"))
    weighed = k.select(F.col("src").alias("c2"), F.col("dst").alias("c3")).join(interest, "c3")
    back = k.select(F.col("dst").alias("c2"), F.col("src").alias("c3"), F.lit(1).alias("back"))
    going = weighed.join(back, ["c2", "c3"], "left").groupBy("c2").agg(F.sum("n").alias("out"), F.sum(F.when(F.col("back") == 1, F.col("n")).otherwise(0)).alias("returned"))
    return coming.join(going, "c2").agg(F.coalesce(F.sum(F.col("into") * F.col("out") - F.col("returned")), F.lit(0)).cast("long").alias("n"))


def nested_count(graph: Graph, q: str):
    """One row for each root with its branches as arrays; counts come from their sizes, and nothing is exploded."""
    t, k = graph.edges("HAS_TAG"), graph.edges("KNOWS")
    arrays = lambda e, key, value, name: e.groupBy(F.col(key).alias("o")).agg(F.collect_list(value).alias(name))
    total = lambda rows, value: rows.agg(F.coalesce(F.sum(value), F.lit(0)).cast("long").alias("n"))
    if q in ("q4", "q7"):
        how = "inner" if q == "q4" else "left"
        rows = arrays(t, "src", "dst", "parts").join(arrays(graph.edges("LIKES"), "dst", "src", "likers"), "o", how).join(arrays(graph.edges("REPLY_TO"), "dst", "src", "replies"), "o", how)
        size = lambda c: F.when(F.col(c).isNull(), 1).otherwise(F.size(c)).cast("long")
        return total(rows, size("parts") * size("likers") * size("replies"))
    if q in ("q5", "q8"):
        parts = arrays(t, "src", "dst", "parts")
        rows = graph.edges("REPLY_TO").select(F.col("src").alias("r"), F.col("dst").alias("o")).join(parts, "o").join(parts.toDF("r", "own"), "r")
        shared = F.size(F.array_intersect("parts", "own")).cast("long")
        a, b = F.size("parts").cast("long"), F.size("own").cast("long")
        return total(rows, a * b - shared if q == "q5" else (a - shared) * b)
    if q in ("q6", "q9"):
        interest = graph.edges("INTERESTED_IN").groupBy(F.col("src").alias("dst")).agg(F.count(F.lit(1)).alias("n"))
        reach = k.join(interest, "dst").groupBy(F.col("src").alias("c2")).agg(F.collect_list(F.struct(F.col("dst").alias("c"), "n")).alias("ends"))
        rows = k.select(F.col("src").alias("c1"), F.col("dst").alias("c2")).join(reach, "c2")
        if q == "q9":
            rows = rows.join(k.groupBy(F.col("src").alias("c1")).agg(F.collect_set("dst").alias("near")), "c1")
            fits = lambda e: (e["c"] != F.col("c1")) & ~F.array_contains(F.col("near"), e["c"])
        else:
            fits = lambda e: e["c"] != F.col("c1")
        return total(rows, F.aggregate(F.filter("ends", fits), F.lit(0).cast("long"), lambda n, e: n + e["n"]))
    raise ValueError(f"{q} has no nested form here")


def q4_tree(graph: Graph) -> Folded:
    """The star folded: roots with all three branches, the creator in the root's node."""
    have = graph.table("orders").select(F.col("o_orderkey").alias("o"))
    for label, key in (("HAS_TAG", "src"), ("LIKES", "dst"), ("REPLY_TO", "dst")):
        have = have.join(graph.edges(label).select(F.col(key).alias("o")), "o", "left_semi")
    f = Folded.of(graph, have, ["o"]).attach("o", "PLACED", "c", reverse=True)
    return f.expand("o", "HAS_TAG", "p").expand("o", "LIKES", "l", reverse=True).expand("o", "REPLY_TO", "r", reverse=True)


SQL = {
    "q1": "SELECT count(*) n FROM in_region a JOIN lives_in b ON b.dst = a.src JOIN has_member m ON m.dst = b.src JOIN container_of k ON k.src = m.src JOIN reply_to r ON r.dst = k.dst JOIN has_tag t ON t.src = r.src JOIN of_brand f ON f.src = t.dst",
    "q2": "SELECT count(*) n FROM reply_to r JOIN placed a ON a.dst = r.src JOIN placed b ON b.dst = r.dst JOIN knows k ON k.src = a.src AND k.dst = b.src",
    "q3": "SELECT count(*) n FROM knows a JOIN knows b ON b.src = a.dst JOIN knows c ON c.src = b.dst AND c.dst = a.src JOIN lives_in x ON x.src = a.src JOIN in_region u ON u.src = x.dst JOIN lives_in y ON y.src = b.src JOIN in_region v ON v.src = y.dst AND v.dst = u.dst JOIN lives_in z ON z.src = c.src JOIN in_region w ON w.src = z.dst AND w.dst = u.dst",
    "q4": "SELECT count(*) n FROM has_tag t JOIN placed p ON p.dst = t.src JOIN likes l ON l.dst = t.src JOIN reply_to r ON r.dst = t.src",
    "q5": "SELECT count(*) n FROM reply_to r JOIN has_tag a ON a.src = r.dst JOIN has_tag b ON b.src = r.src WHERE a.dst <> b.dst",
    "q6": "SELECT count(*) n FROM knows a JOIN knows b ON b.src = a.dst JOIN interested_in i ON i.src = b.dst WHERE a.src <> b.dst",
    "q7": "SELECT count(*) n FROM has_tag t JOIN placed p ON p.dst = t.src LEFT JOIN likes l ON l.dst = t.src LEFT JOIN reply_to r ON r.dst = t.src",
    "q8": "SELECT count(*) n FROM reply_to r JOIN has_tag a ON a.src = r.dst JOIN has_tag b ON b.src = r.src WHERE a.dst <> b.dst AND NOT EXISTS (SELECT 1 FROM has_tag x WHERE x.src = r.src AND x.dst = a.dst)",
    "q9": "SELECT count(*) n FROM knows a JOIN knows b ON b.src = a.dst JOIN interested_in i ON i.src = b.dst WHERE a.src <> b.dst AND NOT EXISTS (SELECT 1 FROM knows x WHERE x.src = a.src AND x.dst = b.dst)",
}
SQL = {q: EDGES_SQL + s for q, s in SQL.items()}
