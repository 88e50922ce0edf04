"""The macro benchmark: sixteen analytic graph queries in twenty variants, as patterns folded onto the vertices they report.

Each variant states its patterns; the engine folds away every vertex that is not asked for, so no match that is
only counted is listed.  What is left, a few columns and a count for each row, is joined and ordered as the question wants.
``SQL`` has the same questions for a database.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..baselines.relational import flat
from ..catalog import EDGES_SQL, Graph, months
from ..plans import fold as folded
from ..plans.pattern import Pattern


def zero() -> Column:
    return F.lit(0).cast("long")


def fold(g: Graph, p: Pattern, keep: tuple[str, ...] = ()) -> DataFrame:
    """(kept vertices, mult) by the method of the graph."""
    return (folded.fold if g.method == "folded" else flat)(g, p, keep)


def rows_as(rows: DataFrame, *names: str) -> DataFrame:
    return rows.toDF(*names)


def among(column: str, ids: list) -> str:
    return f"{column} IN ({', '.join(map(str, ids))})" if ids else "false"


def first_by(rows: DataFrame, *order: str | Column, n: int = 100) -> DataFrame:
    return rows.orderBy(*order).limit(n)


def dated(start: str, stop: str) -> str:
    return f"o_orderdate >= timestamp_ntz'{start}' AND o_orderdate < timestamp_ntz'{stop}'"


def popular(g: Graph) -> str:
    """The condition that a part is the one on most orders, among those on orders with replies; ties to the smaller key."""
    if "popular" not in g.notes:
        p = Pattern().e("o", "HAS_TAG", "p").e("x", "HAS_TAG", "p", "exists").e("r", "REPLY_TO", "x", "exists")
        g.notes["popular"] = among("p_partkey", [r["p"] for r in first_by(fold(g, p, ("p",)), F.desc("mult"), "p", n=1).collect()])
    return g.notes["popular"]


def carrying(g: Graph, where: str | None = None) -> Pattern:
    """Orders o with the popular part, and their creators c."""
    return Pattern().v("p", "Part", popular(g)).v("o", "Order", where).e("o", "HAS_TAG", "p").e("c", "PLACED", "o")


def q1(g: Graph) -> DataFrame:
    orders = fold(g, Pattern().v("o", "Order", "o_orderdate < timestamp_ntz'2000-01-01'").e("c", "PLACED", "o"), ("o",)).select("o")
    replies = fold(g, Pattern().e("o", "REPLY_TO", "x"), ("o",)).select("o", F.lit(True).alias("is_reply"))
    price = F.col("o_totalprice")
    rows = orders.join(g.table("orders"), F.col("o") == F.col("o_orderkey")).join(replies, "o", "left").select(
        F.year("o_orderdate").alias("year"), F.coalesce("is_reply", F.lit(False)).alias("is_reply"),
        F.when(price < 50000, 0).when(price < 150000, 1).when(price < 300000, 2).otherwise(3).alias("price_class"), price.cast("decimal(18,2)").alias("p"))
    by = rows.groupBy("year", "is_reply", "price_class").agg(F.count(F.lit(1)).alias("n"), F.sum("p").alias("s"))
    total = by.agg(F.sum("n").alias("all"))  # one row
    return by.join(F.broadcast(total)).select("year", "is_reply", "price_class", "n", (F.col("s").cast("double") / F.col("n")).alias("avg_price"), F.col("s").cast("double").alias("sum_price"), F.round(100.0 * F.col("n") / F.col("all"), 6).alias("pct_of_all"))


def q2(g: Graph, parts: str) -> DataFrame:
    out = g.vertices("Part").where(parts).select(F.col("id").alias("part"))
    for name, low, high in (("n1", 0, 99), ("n2", 100, 199)):
        p = Pattern().v("p", "Part", parts).v("o", "Order", f"datediff(o_orderdate, DATE'1997-06-01') BETWEEN {low} AND {high}").e("o", "HAS_TAG", "p")
        out = out.join(rows_as(fold(g, p, ("p",)), "part", name), "part", "left").withColumn(name, F.coalesce(name, zero()))
    return first_by(out.withColumn("diff", F.abs(F.col("n1") - F.col("n2"))), F.desc("diff"), "part")


def q3(g: Graph) -> DataFrame:
    p = (Pattern().v("g", "Region", "r_regionkey = 1").v("b", "Brand", "id = 7").e("s", "BASED_IN", "n").e("n", "IN_REGION", "g")
         .e("s", "CONTAINER_OF", "r").e("o", "IN_THREAD", "r").e("o", "HAS_TAG", "p", "exists").e("p", "OF_BRAND", "b", "exists"))
    return first_by(rows_as(fold(g, p, ("s",)), "supplier", "n_orders"), F.desc("n_orders"), "supplier", n=20)


def q4(g: Graph) -> DataFrame:
    joined = Pattern().e("s", "HAS_MEMBER", "c", where="joined >= timestamp_ntz'1996-01-01'").e("c", "LIVES_IN", "n")
    top = fold(g, joined, ("s", "n")).groupBy("s").agg(F.max("mult").alias("n"))
    some = among("s_suppkey", [r["s"] for r in first_by(top, F.desc("n"), "s", n=5).collect()])
    people = fold(g, Pattern().v("s", "Supplier", some).e("s", "HAS_MEMBER", "c"), ("c",)).select(F.col("c").alias("customer"))
    inside = fold(g, Pattern().v("s", "Supplier", some).e("s", "CONTAINER_OF", "r").e("o", "IN_THREAD", "r").e("c", "PLACED", "o"), ("c",))
    out = people.join(rows_as(inside, "customer", "n"), "customer", "left").select("customer", F.coalesce("n", zero()).alias("n_orders"))
    return first_by(out, F.desc("n_orders"), "customer")


def q5(g: Graph) -> DataFrame:
    out = rows_as(fold(g, carrying(g), ("c",)), "customer", "orders")
    for name, p in (("replies", carrying(g).e("r", "REPLY_TO", "o")), ("likes", carrying(g).e("l", "LIKES", "o"))):
        out = out.join(rows_as(fold(g, p, ("c",)), "customer", name), "customer", "left").withColumn(name, F.coalesce(name, zero()))
    return first_by(out.withColumn("score", F.col("orders") + 2 * F.col("replies") + 10 * F.col("likes")), F.desc("score"), "customer")


def q6(g: Graph) -> DataFrame:
    likers = fold(g, carrying(g).e("l", "LIKES", "o"), ("c", "l")).select("c", "l")
    famous = fold(g, Pattern().e("x", "LIKES", "o").e("l", "PLACED", "o"), ("l",))
    out = likers.join(famous, "l", "left").groupBy(F.col("c").alias("customer")).agg(F.sum(F.coalesce("mult", zero())).alias("authority"))
    return first_by(out, F.desc("authority"), "customer")


def q7(g: Graph) -> DataFrame:
    p = Pattern().v("p", "Part", popular(g)).e("o", "HAS_TAG", "p").e("r", "REPLY_TO", "o").e("r", "HAS_TAG", "t").e("r", "HAS_TAG", "p", "forbidden")
    return first_by(rows_as(fold(g, p, ("t",)), "part", "n_replies"), F.desc("n_replies"), "part")


def q8(g: Graph, start: str, stop: str) -> DataFrame:
    made, part = carrying(g, dated(start, stop)), popular(g)

    def scored(friend: str) -> DataFrame:
        """Own points of each customer, or those of the customer's friends: 100 for an interest, 1 for an order."""
        fans = Pattern().v("p", "Part", part).e("c", "INTERESTED_IN", "p")
        both = [(fans, 100), (Pattern(dict(made.vertices), list(made.edges)), 1)]
        out = None
        for p, points in both:
            rows = fold(g, p.e("k", "KNOWS", "c") if friend else p, ("k" if friend else "c",)).toDF("customer", "n").select("customer", (F.col("n") * points).alias("v"))
            out = rows if out is None else out.unionByName(rows)
        return out.groupBy("customer").agg(F.sum("v").alias(friend or "own_score"))

    out = scored("").join(scored("friends_score"), "customer", "left").withColumn("friends_score", F.coalesce("friends_score", zero()))
    return first_by(out.select("customer", "own_score", "friends_score"), F.desc(F.col("own_score") + F.col("friends_score")), "customer")


def q9(g: Graph) -> DataFrame:
    year = "year(o_orderdate) = 1997"
    begun = lambda kind: Pattern().v("r", "Order", year).v("o", "Order", year).e("c", "PLACED", "r").e("o", "IN_THREAD", "r", kind)
    threads, inside = (rows_as(fold(g, begun(k), ("c",)), "customer", n) for k, n in (("exists", "threads"), ("required", "orders_in_threads")))
    return first_by(threads.join(inside, "customer"), F.desc("orders_in_threads"), "customer")


def q11(g: Graph) -> DataFrame:
    met = f"src < dst AND since BETWEEN {1995 * 12 + 1} AND {1999 * 12 + 12}"
    p = Pattern().e("a", "KNOWS", "b", where=met).e("b", "KNOWS", "c", where=met).e("a", "KNOWS", "c", where=met)
    for x in "abc":
        p.v(f"g{x}", "Region", "r_regionkey = 2").e(x, "LIVES_IN", f"n{x}").e(f"n{x}", "IN_REGION", f"g{x}")
    return rows_as(fold(g, p), "triangles")


def q12(g: Graph) -> DataFrame:
    p = (Pattern().v("x", "Order", "o_totalprice < 100000 AND o_orderdate > timestamp_ntz'1997-01-01'").v("r", "Order", "o_orderpriority IN ('1-URGENT', '2-HIGH')")
         .e("x", "IN_THREAD", "r").e("c", "PLACED", "x"))
    per = fold(g, p, ("c",))
    all_ = g.vertices("Customer").select(F.col("id").alias("c")).join(per, "c", "left")
    return all_.groupBy(F.coalesce("mult", zero()).alias("n_orders")).agg(F.count(F.lit(1)).alias("n_customers"))


def q13(g: Graph) -> DataFrame:
    here, stop = "c_nationkey = 3", "timestamp_ntz'2001-01-01'"
    made = fold(g, Pattern().v("c", "Customer", here).v("o", "Order", f"o_orderdate < {stop}").e("c", "PLACED", "o"), ("c", "o"))
    life = made.join(g.vertices("Order").select(F.col("id").alias("o"), "o_orderdate"), "o").groupBy("c").agg(F.sum("mult").alias("n"), (F.lit(2001 * 12 + 1) - months(F.min("o_orderdate"))).alias("m"))
    quiet = life.where("n * 8 < m").select("c")
    likes = fold(g, Pattern().v("c", "Customer", here).e("l", "LIKES", "o", where=f"ts < {stop}").e("c", "PLACED", "o"), ("c", "l")).join(quiet, "c", "left_semi")
    marked = likes.join(quiet.select(F.col("c").alias("l"), F.lit(True).alias("q")), "l", "left").groupBy("c").agg(F.sum(F.when(F.col("q"), F.col("mult")).otherwise(zero())).alias("low"), F.sum("mult").alias("likes"))
    out = quiet.join(marked, "c", "left").select(F.col("c").alias("customer"), F.coalesce("low", zero()).alias("low_likes"), F.coalesce("likes", zero()).alias("likes"))
    ratio = F.when(F.col("likes") > 0, F.col("low_likes") / F.col("likes")).otherwise(0.0)
    return first_by(out.withColumn("ratio", F.round(ratio, 6)), F.desc("ratio"), "customer")


def q14(g: Graph, kind: str, first: str) -> DataFrame:
    """Best pair for each nation of the first place, by replies both ways, likes both ways and the time they know each other."""
    p = (Pattern().v("g1" if kind == "Region" else "n1", kind, first).v("g2", "Region", "r_regionkey = 3").e("c1", "KNOWS", "c2")
         .e("c1", "LIVES_IN", "n1").e("n1", "IN_REGION", "g1").e("c2", "LIVES_IN", "n2").e("n2", "IN_REGION", "g2"))
    rows = fold(g, p, ("c1", "c2", "n1")).select("c1", "c2", F.col("n1").alias("nation"))
    replied = fold(g, Pattern().e("x", "REPLY_TO", "y").e("u", "PLACED", "x").e("v", "PLACED", "y"), ("u", "v")).select("u", "v")
    liked = fold(g, Pattern().e("u", "LIKES", "y").e("v", "PLACED", "y"), ("u", "v")).select("u", "v")
    score = F.lit(0)
    for k, (pairs, u, v, points) in enumerate(((replied, "c1", "c2", 4), (replied, "c2", "c1", 1), (liked, "c1", "c2", 10), (liked, "c2", "c1", 1))):
        name = f"points{k}"
        rows = rows.join(pairs.toDF(u, v).withColumn(name, F.lit(points)), [u, v], "left")
        score = score + F.coalesce(name, F.lit(0))
    rank = F.row_number().over(Window.partitionBy("nation").orderBy(F.desc("score"), "c1", "c2"))
    return rows.withColumn("score", score.cast("long")).withColumn("k", rank).where("k = 1").select("c1", "c2", "nation", "score")


def q16(g: Graph, start: str, stop: str) -> DataFrame:
    def branded(p: Pattern, brand: int, kind: str, who: str) -> Pattern:
        """Customers ``who`` with an order in the time that carries a part of the brand."""
        return p.v("b", "Brand", f"id = {brand}").v("o", "Order", dated(start, stop)).e(who, "PLACED", "o", kind).e("o", "HAS_TAG", "p", "exists").e("p", "OF_BRAND", "b", "exists")

    def active(brand: int, name: str) -> DataFrame:
        per = rows_as(fold(g, branded(Pattern(), brand, "required", "c"), ("c",)), "customer", name)
        friends = rows_as(fold(g, branded(Pattern().e("c", "KNOWS", "f"), brand, "exists", "f"), ("c",)), "customer", "friends")
        return per.join(friends, "customer", "left").where("coalesce(friends, 0) <= 4").drop("friends")

    return first_by(active(7, "n_a").join(active(3, "n_b"), "customer"), F.desc(F.col("n_a") + F.col("n_b")), "customer", n=20)


def q17(g: Graph, supplier: int = 3, days: int = 30) -> DataFrame:
    """Order 1 of a supplier's thread by one customer; within some days order 2 by another member in another supplier's thread,
    answered by a third member; the first is no member there, and both orders carry one part of a kind."""
    ours = f"s_suppkey = {supplier}"
    thread = lambda where: Pattern().v("s", "Supplier", where).v("p", "Part", "p_type = 'ECONOMY'").e("s", "CONTAINER_OF", "r").e("o", "IN_THREAD", "r").e("o", "HAS_TAG", "p").e("c", "PLACED", "o")
    member = lambda p, c: p.v("m", "Supplier", ours).e("m", "HAS_MEMBER", c)
    day = g.vertices("Order").select(F.col("id").alias("o"), F.datediff(F.to_date("o_orderdate"), F.lit("1970-01-01").cast("date")).alias("day"))
    one = fold(g, thread(ours), ("p", "o", "c")).join(day, "o").select("p", F.col("c").alias("c1"), F.col("day").alias("d1")).distinct()
    two = fold(g, member(thread(f"s_suppkey <> {supplier}"), "c"), ("p", "o", "c", "s")).join(day, "o").select("p", F.col("o").alias("o2"), F.col("c").alias("c2"), F.col("day").alias("d2"), F.col("s").alias("s2"))
    three = fold(g, member(Pattern().e("x", "REPLY_TO", "o2").e("c3", "PLACED", "x"), "c3"), ("o2", "c3")).select("o2", "c3")
    # Days are dealt into spans of the window's length, so a part that is on very many orders meets only orders of its time.
    span = lambda d: F.floor(F.col(d) / days)
    near = one.withColumn("span", F.explode(F.array(span("d1"), span("d1") + 1))).join(two.withColumn("span", span("d2")), ["p", "span"])
    rows = near.where(f"d2 > d1 AND d2 - d1 <= {days} AND c1 <> c2").join(three, "o2").where("c3 <> c2 AND c3 <> c1")
    there = fold(g, Pattern().e("s2", "HAS_MEMBER", "c1"), ("s2", "c1"))
    out = rows.join(there, ["s2", "c1"], "left_anti").groupBy(F.col("c1").alias("customer")).agg(F.count_distinct("o2").alias("n_orders"))
    return first_by(out, F.desc("n_orders"), "customer", n=10)


def q18(g: Graph) -> DataFrame:
    p = Pattern().e("c1", "KNOWS", "m").e("c2", "KNOWS", "m").where("c1 <> c2", "c1", "c2").e("c1", "KNOWS", "c2", "forbidden")
    for x in ("c1", "c2"):
        p.v(f"b_{x}", "Brand", "id = 7").e(x, "INTERESTED_IN", f"p_{x}", "exists").e(f"p_{x}", "OF_BRAND", f"b_{x}", "exists")
    return first_by(rows_as(fold(g, p, ("c1", "c2")), "c1", "c2", "n_mutual"), F.desc("n_mutual"), "c1", "c2", n=20)


VARIANTS = {
    "bi_q1": q1, "bi_q2a": lambda g: q2(g, "p_type = 'ECONOMY'"), "bi_q2b": lambda g: q2(g, "p_brand = 'Brand#7'"), "bi_q3": q3, "bi_q4": q4, "bi_q5": q5, "bi_q6": q6, "bi_q7": q7,
    "bi_q8a": lambda g: q8(g, "1996-01-01", "2000-01-01"), "bi_q8b": lambda g: q8(g, "1998-01-01", "1998-07-01"), "bi_q9": q9, "bi_q11": q11, "bi_q12": q12, "bi_q13": q13,
    "bi_q14a": lambda g: q14(g, "Region", "r_regionkey = 0"), "bi_q14b": lambda g: q14(g, "Nation", "n_nationkey = 0"),
    "bi_q16a": lambda g: q16(g, "1997-01-01", "1999-01-01"), "bi_q16b": lambda g: q16(g, "1998-01-01", "1998-07-01"),
    "bi_q17": q17, "bi_q18": q18,
}

_P = """, popular AS (SELECT dst part FROM has_tag WHERE dst IN (SELECT dst FROM has_tag WHERE src IN (SELECT dst FROM reply_to)) GROUP BY dst ORDER BY count(*) DESC, dst LIMIT 1),
wp AS (SELECT t.src o, p.src c FROM has_tag t JOIN popular ON t.dst = part JOIN placed p ON p.dst = t.src)"""
_T = """, up AS MATERIALIZED (SELECT src, dst FROM reply_to), climb AS (SELECT o_orderkey AS id, o_orderkey AS root, 0 AS depth FROM orders UNION ALL SELECT id, up.dst, depth + 1 FROM climb JOIN up ON up.src = root),
roots AS (SELECT id o, max_by(root, depth) root FROM climb GROUP BY id), inside AS (SELECT o, root, k.src s FROM roots JOIN container_of k ON k.dst = root)"""
_C = ", cr AS (SELECT l.src c, l.dst nation, r.dst region FROM lives_in l JOIN in_region r ON r.src = l.dst)"


def _q2(where: str) -> str:
    return f"""SELECT p_partkey part, count(*) FILTER (WHERE d < 100) n1, count(*) FILTER (WHERE d >= 100) n2, abs(count(*) FILTER (WHERE d < 100) - count(*) FILTER (WHERE d >= 100)) diff
FROM part LEFT JOIN (SELECT t.dst p, datediff('day', DATE '1997-06-01', o_orderdate::DATE) d FROM has_tag t JOIN orders ON o_orderkey = t.src WHERE datediff('day', DATE '1997-06-01', o_orderdate::DATE) BETWEEN 0 AND 199) ON p = p_partkey
WHERE {where} GROUP BY 1 ORDER BY diff DESC, part LIMIT 100"""


def _q8(a: str, b: str) -> str:
    return _P + f""", own AS (SELECT c, sum(v)::BIGINT v FROM (SELECT src c, 100 v FROM interested_in JOIN popular ON dst = part UNION ALL SELECT c, count(*) FROM wp JOIN orders ON o_orderkey = o WHERE o_orderdate >= '{a}' AND o_orderdate < '{b}' GROUP BY c) GROUP BY c)
SELECT own.c customer, own.v own_score, coalesce(sum(f.v), 0)::BIGINT friends_score FROM own LEFT JOIN knows k ON k.src = own.c LEFT JOIN own f ON f.c = k.dst GROUP BY 1, 2 ORDER BY own_score + friends_score DESC, customer LIMIT 100"""


def _q14(first: str, second: str) -> str:
    return _C + f""", replied AS (SELECT DISTINCT p.src u, q.src v FROM reply_to r JOIN placed p ON p.dst = r.src JOIN placed q ON q.dst = r.dst), liked AS (SELECT DISTINCT l.src u, p.src v FROM likes l JOIN placed p ON p.dst = l.dst),
s AS (SELECT k.src c1, k.dst c2, a.nation, (4 * ((k.src, k.dst) IN (SELECT (u, v) FROM replied))::INT + ((k.dst, k.src) IN (SELECT (u, v) FROM replied))::INT + 10 * ((k.src, k.dst) IN (SELECT (u, v) FROM liked))::INT + ((k.dst, k.src) IN (SELECT (u, v) FROM liked))::INT)::BIGINT score
  FROM knows k JOIN cr a ON a.c = k.src JOIN cr b ON b.c = k.dst WHERE a.{first} AND b.{second})
SELECT c1, c2, nation, score FROM s QUALIFY row_number() OVER (PARTITION BY nation ORDER BY score DESC, c1, c2) = 1"""


def _q16(a: str, b: str) -> str:
    def one(k: str, brand: int) -> str:
        return f""", per{k} AS (SELECT o_custkey c, count(*) n FROM orders WHERE o_orderdate >= '{a}' AND o_orderdate < '{b}' AND o_orderkey IN (SELECT t.src FROM has_tag t JOIN of_brand f ON f.src = t.dst WHERE f.dst = {brand}) GROUP BY 1),
act{k} AS (SELECT c, n FROM per{k} WHERE (SELECT count(*) FROM knows WHERE src = c AND dst IN (SELECT c FROM per{k})) <= 4)"""

    return one("a", 7) + one("b", 3) + " SELECT a.c customer, a.n n_a, b.n n_b FROM acta a JOIN actb b ON a.c = b.c ORDER BY n_a + n_b DESC, customer LIMIT 20"


SQL = {
    "bi_q1": """SELECT year(o_orderdate) AS year, o_orderkey IN (SELECT src FROM reply_to) is_reply, CASE WHEN o_totalprice < 50000 THEN 0 WHEN o_totalprice < 150000 THEN 1 WHEN o_totalprice < 300000 THEN 2 ELSE 3 END price_class, count(*) n,
sum(o_totalprice::DECIMAL(18,2))::DOUBLE / count(*) avg_price, sum(o_totalprice::DECIMAL(18,2))::DOUBLE sum_price, round(100.0::DOUBLE * count(*) / (SELECT count(*) FROM orders WHERE o_orderdate < '2000-01-01'), 6) pct_of_all FROM orders WHERE o_orderdate < '2000-01-01' GROUP BY 1, 2, 3""",
    "bi_q2a": _q2("p_type = 'ECONOMY'"), "bi_q2b": _q2("p_brand = 'Brand#7'"),
    "bi_q3": _T + " SELECT s supplier, count(*) n_orders FROM inside JOIN based_in b ON b.src = s JOIN in_region r ON r.src = b.dst AND r.dst = 1 WHERE o IN (SELECT t.src FROM has_tag t JOIN of_brand f ON f.src = t.dst WHERE f.dst = 7) GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 20",
    "bi_q4": _T + """, top AS (SELECT s FROM (SELECT m.src s, l.dst, count(*) n FROM has_member m JOIN lives_in l ON l.src = m.dst WHERE joined >= '1996-01-01' GROUP BY 1, 2) GROUP BY s ORDER BY max(n) DESC, s LIMIT 5),
n AS (SELECT p.src c, count(*) n FROM inside JOIN placed p ON p.dst = o WHERE s IN (SELECT s FROM top) GROUP BY 1)
SELECT c customer, coalesce(n, 0) n_orders FROM (SELECT DISTINCT dst c FROM has_member WHERE src IN (SELECT s FROM top)) LEFT JOIN n USING (c) ORDER BY 2 DESC, 1 LIMIT 100""",
    "bi_q5": _P + " SELECT c customer, sum(r)::BIGINT replies, sum(l)::BIGINT likes, count(*) orders, (count(*) + 2 * sum(r) + 10 * sum(l))::BIGINT score FROM (SELECT c, (SELECT count(*) FROM reply_to WHERE dst = o) r, (SELECT count(*) FROM likes WHERE dst = o) l FROM wp) GROUP BY 1 ORDER BY score DESC, 1 LIMIT 100",
    "bi_q6": _P + " SELECT c customer, sum(n)::BIGINT authority FROM (SELECT DISTINCT c, l.src l FROM wp JOIN likes l ON l.dst = o) JOIN (SELECT c_custkey k, (SELECT count(*) FROM likes x JOIN placed p ON p.dst = x.dst WHERE p.src = c_custkey) n FROM customer) ON k = l GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 100",
    "bi_q7": _P + " SELECT t.dst part, count(*) n_replies FROM reply_to r JOIN wp ON wp.o = r.dst JOIN has_tag t ON t.src = r.src WHERE r.src NOT IN (SELECT o FROM wp) GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 100",
    "bi_q8a": _q8("1996-01-01", "2000-01-01"), "bi_q8b": _q8("1998-01-01", "1998-07-01"),
    "bi_q9": _T + ", y AS (SELECT o_orderkey o FROM orders WHERE year(o_orderdate) = 1997) SELECT p.src customer, count(*) threads, sum(n)::BIGINT orders_in_threads FROM (SELECT root, count(*) n FROM roots JOIN y USING (o) GROUP BY 1) JOIN y ON y.o = root JOIN placed p ON p.dst = root WHERE root NOT IN (SELECT src FROM reply_to) GROUP BY 1 ORDER BY 3 DESC, 1 LIMIT 100",
    "bi_q11": _C + f", k AS (SELECT src, dst FROM knows JOIN cr a ON a.c = src JOIN cr b ON b.c = dst WHERE src < dst AND a.region = 2 AND b.region = 2 AND since BETWEEN {1995 * 12 + 1} AND {1999 * 12 + 12}) SELECT count(*) triangles FROM k a JOIN k b ON b.src = a.dst JOIN k c ON c.src = a.src AND c.dst = b.dst",
    "bi_q12": _T + " SELECT n_orders, count(*) n_customers FROM (SELECT c_custkey, count(id) n_orders FROM customer LEFT JOIN (SELECT x.o_orderkey id, x.o_custkey c FROM orders x JOIN roots ON roots.o = x.o_orderkey JOIN orders z ON z.o_orderkey = root WHERE x.o_totalprice < 100000 AND x.o_orderdate > '1997-01-01' AND z.o_orderpriority IN ('1-URGENT', '2-HIGH')) ON c = c_custkey GROUP BY 1) GROUP BY 1",
    "bi_q13": """, quiet AS (SELECT c_custkey c FROM customer JOIN orders ON o_custkey = c_custkey WHERE c_nationkey = 3 AND o_orderdate < '2001-01-01' GROUP BY 1 HAVING count(*) * 8 < 2001 * 12 + 1 - (year(min(o_orderdate)) * 12 + month(min(o_orderdate)))),
n AS (SELECT p.src c, count(*) likes, count(*) FILTER (WHERE l.src IN (SELECT c FROM quiet)) low FROM likes l JOIN placed p ON p.dst = l.dst WHERE ts < '2001-01-01' GROUP BY 1)
SELECT c customer, coalesce(low, 0) low_likes, coalesce(likes, 0) likes, round(CASE WHEN likes > 0 THEN low / likes ELSE 0 END, 6)::DOUBLE ratio FROM quiet LEFT JOIN n USING (c) ORDER BY ratio DESC, customer LIMIT 100""",
    "bi_q14a": _q14("region = 0", "region = 3"), "bi_q14b": _q14("nation = 0", "region = 3"),
    "bi_q16a": _q16("1997-01-01", "1999-01-01"), "bi_q16b": _q16("1998-01-01", "1998-07-01"),
    "bi_q17": _T + """, tg AS (SELECT t.src o, t.dst p, o_custkey c, o_orderdate::DATE d FROM has_tag t JOIN part ON p_partkey = t.dst JOIN orders ON o_orderkey = t.src WHERE p_type = 'ECONOMY'), ours AS (SELECT dst c FROM has_member WHERE src = 3),
one AS (SELECT DISTINCT p, c, d FROM tg JOIN inside USING (o) WHERE s = 3), two AS (SELECT p, o, c, d, s FROM tg JOIN inside USING (o) WHERE s <> 3 AND c IN (SELECT c FROM ours)),
three AS (SELECT r.dst o, o_custkey c FROM reply_to r JOIN orders ON o_orderkey = r.src WHERE o_custkey IN (SELECT c FROM ours))
SELECT one.c customer, count(DISTINCT two.o) n_orders FROM one JOIN two ON one.p = two.p AND two.d > one.d AND two.d - one.d <= 30 AND one.c <> two.c JOIN three ON three.o = two.o
WHERE three.c <> two.c AND three.c <> one.c AND NOT EXISTS (SELECT 1 FROM has_member m WHERE m.src = two.s AND m.dst = one.c) GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10""",
    "bi_q18": ", fans AS (SELECT DISTINCT i.src c FROM interested_in i JOIN of_brand f ON f.src = i.dst WHERE f.dst = 7) SELECT a.src c1, b.src c2, count(*) n_mutual FROM knows a JOIN knows b ON b.dst = a.dst AND b.src <> a.src WHERE a.src IN (SELECT c FROM fans) AND b.src IN (SELECT c FROM fans) AND NOT EXISTS (SELECT 1 FROM knows k WHERE k.src = a.src AND k.dst = b.src) GROUP BY 1, 2 ORDER BY 3 DESC, 1, 2 LIMIT 20",
}
SQL = {q: EDGES_SQL + s for q, s in SQL.items()}
