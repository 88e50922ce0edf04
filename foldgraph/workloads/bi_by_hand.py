"""The macro benchmark planned by hand: each variant as the joins and counts that suit it, without a pattern matcher.

``workloads.bi`` answers the same questions from patterns; this is what a planner could reach at best.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..catalog import Graph, brand_of, months
from ..operators.traversal import thread_roots


def n_rows():
    return F.count(F.lit(1))


def popular_part(g: Graph) -> DataFrame:
    """One row: of the parts on orders with replies the one on most orders, ties to the smaller key."""
    tags = g.edges("HAS_TAG")
    replied = g.edges("REPLY_TO").select(F.col("dst").alias("src")).distinct()
    some = tags.join(replied, "src", "left_semi").select("dst").distinct()
    return tags.join(some, "dst", "left_semi").groupBy("dst").agg(n_rows().alias("n")).orderBy(F.desc("n"), "dst").limit(1).select(F.col("dst").alias("part"))


def with_part(g: Graph) -> DataFrame:
    """(o, c): orders that carry the popular part, and their creators; the part is one row."""
    tags = g.edges("HAS_TAG").join(F.broadcast(popular_part(g)), F.col("dst") == F.col("part")).select(F.col("src").alias("o"))
    return tags.join(g.edges("PLACED").select(F.col("dst").alias("o"), F.col("src").alias("c")), "o")


def customer_region(g: Graph) -> DataFrame:
    return g.edges("LIVES_IN").select(F.col("src").alias("c"), F.col("dst").alias("nation")).join(F.broadcast(g.edges("IN_REGION")).select(F.col("src").alias("nation"), F.col("dst").alias("region")), "nation")


def q1(g: Graph) -> DataFrame:
    o = g.table("orders").where("o_orderdate < timestamp_ntz'2000-01-01'")
    replies = g.edges("REPLY_TO").select(F.col("src").alias("o_orderkey"), F.lit(True).alias("is_reply"))
    price = F.col("o_totalprice")
    rows = o.join(replies, "o_orderkey", "left").select(
        F.year("o_orderdate").alias("year"), F.coalesce("is_reply", F.lit(False)).alias("is_reply"),
        F.when(price < 50000, 0).when(price < 150000, 1).when(price < 300000, 2).otherwise(3).alias("price_class"), price.cast("decimal(18,2)").alias("p"))
    by = rows.groupBy("year", "is_reply", "price_class").agg(n_rows().alias("n"), F.sum("p").alias("s"))
    total = by.agg(F.sum("n").alias("all"))  # one row
    return by.join(F.broadcast(total)).select("year", "is_reply", "price_class", "n", (F.col("s").cast("double") / F.col("n")).alias("avg_price"), F.col("s").cast("double").alias("sum_price"), F.round(100.0 * F.col("n") / F.col("all"), 6).alias("pct_of_all"))


def q2(g: Graph, parts: str) -> DataFrame:
    chosen = g.table("part").where(parts).select(F.col("p_partkey").alias("dst"))
    day = F.datediff("o_orderdate", F.lit("1997-06-01").cast("date"))
    orders = g.table("orders").select(F.col("o_orderkey").alias("src"), day.alias("day")).where("day >= 0 AND day < 200")
    hits = g.edges("HAS_TAG").join(chosen, "dst", "left_semi").join(orders, "src").groupBy("dst").agg(F.count_if(F.col("day") < 100).alias("n1"), F.count_if(F.col("day") >= 100).alias("n2"))
    out = chosen.join(hits, "dst", "left").select(F.col("dst").alias("part"), F.coalesce("n1", F.lit(0)).alias("n1"), F.coalesce("n2", F.lit(0)).alias("n2"))
    return out.withColumn("diff", F.abs(F.col("n1") - F.col("n2"))).orderBy(F.desc("diff"), "part").limit(100)


def roots(g: Graph) -> DataFrame:
    return thread_roots(g.edges("REPLY_TO"), g.vertices("Order").select("id"))


def containers(g: Graph) -> DataFrame:
    """(o, root, s): every order in a supplier's threads."""
    return roots(g).join(g.edges("CONTAINER_OF").select(F.col("src").alias("s"), F.col("dst").alias("root")), "root").select(F.col("id").alias("o"), "root", "s")


def q3(g: Graph) -> DataFrame:
    here = g.edges("BASED_IN").join(F.broadcast(g.edges("IN_REGION").where("dst = 1").select(F.col("src").alias("dst"))), "dst", "left_semi").select(F.col("src").alias("s"))
    branded = g.edges("HAS_TAG").join(g.table("part").where(brand_of("p_brand") == 7).select(F.col("p_partkey").alias("dst")), "dst", "left_semi").select(F.col("src").alias("o")).distinct()
    out = containers(g).join(here, "s", "left_semi").join(branded, "o", "left_semi").groupBy(F.col("s").alias("supplier")).agg(n_rows().alias("n_orders"))
    return out.orderBy(F.desc("n_orders"), "supplier").limit(20)


def q4(g: Graph) -> DataFrame:
    members = g.edges("HAS_MEMBER").where("joined >= timestamp_ntz'1996-01-01'").select(F.col("src").alias("s"), F.col("dst").alias("c"))
    nations = members.join(g.edges("LIVES_IN").select(F.col("src").alias("c"), F.col("dst").alias("nation")), "c").groupBy("s", "nation").agg(n_rows().alias("n"))
    top = nations.groupBy("s").agg(F.max("n").alias("n")).orderBy(F.desc("n"), "s").limit(5).select("s")
    people = g.edges("HAS_MEMBER").join(F.broadcast(top.withColumnRenamed("s", "src")), "src", "left_semi").select(F.col("dst").alias("c")).distinct()
    inside = containers(g).join(F.broadcast(top), "s", "left_semi").join(g.edges("PLACED").select(F.col("dst").alias("o"), F.col("src").alias("c")), "o").groupBy("c").agg(n_rows().alias("n"))
    out = people.join(inside, "c", "left").select(F.col("c").alias("customer"), F.coalesce("n", F.lit(0)).alias("n_orders"))
    return out.orderBy(F.desc("n_orders"), "customer").limit(100)


def popularity(g: Graph, label: str) -> DataFrame:
    return g.edges(label).groupBy(F.col("dst").alias("o")).agg(n_rows().alias(label.lower()))


def q5(g: Graph) -> DataFrame:
    rows = with_part(g).join(popularity(g, "REPLY_TO"), "o", "left").join(popularity(g, "LIKES"), "o", "left")
    zero = F.lit(0).cast("long")
    out = rows.groupBy(F.col("c").alias("customer")).agg(F.sum(F.coalesce("reply_to", zero)).alias("replies"), F.sum(F.coalesce("likes", zero)).alias("likes"), n_rows().alias("orders"))
    return out.withColumn("score", F.col("orders") + 2 * F.col("replies") + 10 * F.col("likes")).orderBy(F.desc("score"), "customer").limit(100)


def q6(g: Graph) -> DataFrame:
    likers = with_part(g).join(g.edges("LIKES").select(F.col("dst").alias("o"), F.col("src").alias("l")), "o").select("c", "l").distinct()
    famous = g.edges("LIKES").select(F.col("dst").alias("o")).join(g.edges("PLACED").select(F.col("dst").alias("o"), F.col("src").alias("l")), "o").groupBy("l").agg(n_rows().alias("n"))
    out = likers.join(famous, "l", "left").groupBy(F.col("c").alias("customer")).agg(F.sum(F.coalesce("n", F.lit(0))).alias("authority"))
    return out.orderBy(F.desc("authority"), "customer").limit(100)


def q7(g: Graph) -> DataFrame:
    carrying = with_part(g).select("o")
    replies = g.edges("REPLY_TO").select(F.col("dst").alias("o"), F.col("src").alias("r")).join(carrying, "o", "left_semi").select("r").join(carrying.withColumnRenamed("o", "r"), "r", "left_anti")
    out = g.edges("HAS_TAG").join(replies.withColumnRenamed("r", "src"), "src", "left_semi").groupBy(F.col("dst").alias("part")).agg(n_rows().alias("n_replies"))
    return out.orderBy(F.desc("n_replies"), "part").limit(100)


def q8(g: Graph, start: str, stop: str) -> DataFrame:
    interest = g.edges("INTERESTED_IN").join(F.broadcast(popular_part(g)), F.col("dst") == F.col("part")).select(F.col("src").alias("c"), F.lit(100).cast("long").alias("v"))
    dates = g.table("orders").where(f"o_orderdate >= timestamp_ntz'{start}' AND o_orderdate < timestamp_ntz'{stop}'").select(F.col("o_orderkey").alias("o"))
    made = with_part(g).join(dates, "o", "left_semi").groupBy("c").agg(n_rows().alias("v"))
    own = interest.unionByName(made).groupBy("c").agg(F.sum("v").alias("v"))
    friends = g.edges("KNOWS").select(F.col("src").alias("c"), F.col("dst").alias("f")).join(own.select(F.col("c").alias("f"), F.col("v").alias("fv")), "f").join(own.select("c"), "c", "left_semi").groupBy("c").agg(F.sum("fv").alias("fv"))
    out = own.join(friends, "c", "left").select(F.col("c").alias("customer"), F.col("v").alias("own_score"), F.coalesce("fv", F.lit(0).cast("long")).alias("friends_score"))
    return out.orderBy(F.desc(F.col("own_score") + F.col("friends_score")), "customer").limit(100)


def q9(g: Graph) -> DataFrame:
    year = g.table("orders").where(F.year("o_orderdate") == 1997).select(F.col("o_orderkey").alias("o"))
    inside = roots(g).withColumnRenamed("id", "o").join(year, "o", "left_semi").groupBy("root").agg(n_rows().alias("n"))
    begun = year.join(g.edges("REPLY_TO").select(F.col("src").alias("o")), "o", "left_anti").withColumnRenamed("o", "root")
    owner = g.edges("PLACED").select(F.col("dst").alias("root"), F.col("src").alias("c"))
    out = begun.join(inside, "root").join(owner, "root").groupBy(F.col("c").alias("customer")).agg(n_rows().alias("threads"), F.sum("n").alias("orders_in_threads"))
    return out.orderBy(F.desc("orders_in_threads"), "customer").limit(100)


def q11(g: Graph) -> DataFrame:
    here = customer_region(g).where("region = 2").select("c")
    k = g.edges("KNOWS").where(f"src < dst AND since BETWEEN {1995 * 12 + 1} AND {1999 * 12 + 12}").select("src", "dst")
    k = k.join(here.withColumnRenamed("c", "src"), "src", "left_semi").join(here.withColumnRenamed("c", "dst"), "dst", "left_semi")
    ab, bc, ac = k.toDF("a", "b"), k.toDF("b", "c"), k.toDF("a", "c")
    return ab.join(bc, "b").join(ac, ["a", "c"], "left_semi").agg(n_rows().alias("triangles"))


def q12(g: Graph) -> DataFrame:
    good = g.table("orders").where("o_orderpriority IN ('1-URGENT', '2-HIGH')").select(F.col("o_orderkey").alias("root"))
    cheap = g.table("orders").where("o_totalprice < 100000 AND o_orderdate > timestamp_ntz'1997-01-01'").select(F.col("o_orderkey").alias("id"), "o_custkey")
    per = roots(g).join(good, "root", "left_semi").join(cheap, "id").groupBy("o_custkey").agg(n_rows().alias("n"))
    all_ = g.table("customer").select(F.col("c_custkey").alias("o_custkey")).join(per, "o_custkey", "left")
    return all_.groupBy(F.coalesce("n", F.lit(0)).alias("n_orders")).agg(n_rows().alias("n_customers"))


def q13(g: Graph) -> DataFrame:
    o = g.table("orders").where("o_orderdate < timestamp_ntz'2001-01-01'")
    here = g.table("customer").where("c_nationkey = 3").select(F.col("c_custkey").alias("o_custkey"))
    life = o.join(here, "o_custkey", "left_semi").groupBy("o_custkey").agg(n_rows().alias("n"), (F.lit(2001 * 12 + 1) - months(F.min("o_orderdate"))).alias("m"))
    quiet = life.where("n * 8 < m").select(F.col("o_custkey").alias("c"))
    likes = g.edges("LIKES").where("ts < timestamp_ntz'2001-01-01'").select(F.col("src").alias("l"), F.col("dst").alias("o")).join(g.edges("PLACED").select(F.col("dst").alias("o"), F.col("src").alias("c")), "o").join(quiet, "c", "left_semi")
    marked = likes.join(quiet.select(F.col("c").alias("l"), F.lit(1).alias("q")), "l", "left").groupBy("c").agg(F.count("q").alias("low"), n_rows().alias("likes"))
    out = quiet.join(marked, "c", "left").select(F.col("c").alias("customer"), F.coalesce("low", F.lit(0)).alias("low_likes"), F.coalesce("likes", F.lit(0)).alias("likes"))
    ratio = F.when(F.col("likes") > 0, F.col("low_likes") / F.col("likes")).otherwise(0.0)
    return out.withColumn("ratio", F.round(ratio, 6)).orderBy(F.desc("ratio"), "customer").limit(100)


def q14(g: Graph, first: str, second: str) -> DataFrame:
    """Best pair for each nation of the first place, by replies both ways, likes both ways and the time they know each other."""
    where = customer_region(g)
    a = where.where(first).select(F.col("c").alias("c1"), "nation")
    b = where.where(second).select(F.col("c").alias("c2"))
    pairs = g.edges("KNOWS").select(F.col("src").alias("c1"), F.col("dst").alias("c2")).join(a, "c1").join(b, "c2", "left_semi")
    placed = g.edges("PLACED")
    replied = g.edges("REPLY_TO").select("src", F.col("dst").alias("t")).join(placed.select(F.col("dst").alias("src"), F.col("src").alias("u")), "src").join(placed.select(F.col("dst").alias("t"), F.col("src").alias("v")), "t").select("u", "v").distinct()
    liked = g.edges("LIKES").select(F.col("src").alias("u"), F.col("dst").alias("t")).join(placed.select(F.col("dst").alias("t"), F.col("src").alias("v")), "t").select("u", "v").distinct()

    def flag(rows: DataFrame, pairs_: DataFrame, u: str, v: str, name: str) -> DataFrame:
        return rows.join(pairs_.toDF(u, v).withColumn(name, F.lit(1)), [u, v], "left")

    rows = flag(flag(flag(flag(pairs, replied, "c1", "c2", "r1"), replied, "c2", "c1", "r2"), liked, "c1", "c2", "l1"), liked, "c2", "c1", "l2")
    score = sum((w * F.coalesce(F.col(x), F.lit(0)) for x, w in (("r1", 4), ("r2", 1), ("l1", 10), ("l2", 1))), F.lit(0))
    rank = F.row_number().over(Window.partitionBy("nation").orderBy(F.desc("score"), "c1", "c2"))
    return rows.withColumn("score", score.cast("long")).withColumn("k", rank).where("k = 1").select("c1", "c2", "nation", "score")


def q16(g: Graph, first: tuple[int, str, str], second: tuple[int, str, str]) -> DataFrame:
    def active(brand: int, start: str, stop: str) -> DataFrame:
        parts = g.table("part").where(brand_of("p_brand") == brand).select(F.col("p_partkey").alias("dst"))
        dates = g.table("orders").where(f"o_orderdate >= timestamp_ntz'{start}' AND o_orderdate < timestamp_ntz'{stop}'").select(F.col("o_orderkey").alias("src"), F.col("o_custkey").alias("c"))
        per = g.edges("HAS_TAG").join(parts, "dst", "left_semi").select("src").distinct().join(dates, "src").groupBy("c").agg(n_rows().alias("n"))
        friends = g.edges("KNOWS").select(F.col("src").alias("c"), F.col("dst").alias("f")).join(per.select(F.col("c").alias("f")), "f", "left_semi").groupBy("c").agg(n_rows().alias("friends"))
        return per.join(friends, "c", "left").where("coalesce(friends, 0) <= 4").select("c", "n")

    out = active(*first).withColumnRenamed("n", "n_a").join(active(*second).withColumnRenamed("n", "n_b"), "c").withColumnRenamed("c", "customer")
    return out.orderBy(F.desc(F.col("n_a") + F.col("n_b")), "customer").limit(20)


def q17(g: Graph, supplier: int = 3, days: int = 30) -> DataFrame:
    """Order 1 of a supplier's thread by one customer; within some days order 2 by another member in another supplier's thread,
    answered by a third member; the first is no member there, and both orders carry one part of a kind."""
    kind = g.table("part").where("p_type = 'ECONOMY'").select(F.col("p_partkey").alias("p"))
    tags = g.edges("HAS_TAG").select(F.col("src").alias("o"), F.col("dst").alias("p")).join(kind, "p", "left_semi")
    facts = g.table("orders").select(F.col("o_orderkey").alias("o"), F.col("o_custkey").alias("c"), F.to_date("o_orderdate").alias("day"))
    tagged = tags.join(facts, "o")
    inside = containers(g).select("o", "s")
    member = g.edges("HAS_MEMBER").select(F.col("src").alias("s"), F.col("dst").alias("c"))
    ours = member.where(F.col("s") == supplier).select("c")
    one = tagged.join(inside.where(F.col("s") == supplier), "o").select("p", F.col("c").alias("c1"), F.col("day").alias("d1")).distinct()
    two = tagged.join(inside.where(F.col("s") != supplier), "o").join(ours, "c", "left_semi").select("p", F.col("o").alias("o2"), F.col("c").alias("c2"), F.col("day").alias("d2"), F.col("s").alias("s2"))
    three = g.edges("REPLY_TO").select(F.col("src").alias("o"), F.col("dst").alias("o2")).join(facts, "o").join(ours, "c", "left_semi").select("o2", F.col("c").alias("c3"))
    rows = one.join(two, "p").where(f"d2 > d1 AND datediff(d2, d1) <= {days} AND c1 <> c2").join(three, "o2").where("c3 <> c2 AND c3 <> c1")
    rows = rows.join(member.select(F.col("s").alias("s2"), F.col("c").alias("c1")), ["s2", "c1"], "left_anti")
    return rows.groupBy(F.col("c1").alias("customer")).agg(F.count_distinct("o2").alias("n_orders")).orderBy(F.desc("n_orders"), "customer").limit(10)


def q18(g: Graph) -> DataFrame:
    branded = g.table("part").where(brand_of("p_brand") == 7).select(F.col("p_partkey").alias("dst"))
    fans = g.edges("INTERESTED_IN").join(branded, "dst", "left_semi").select(F.col("src").alias("c")).distinct()
    k = g.edges("KNOWS").select("src", "dst")
    mine = k.join(fans.withColumnRenamed("c", "src"), "src", "left_semi")
    pairs = mine.toDF("c1", "m").join(mine.select(F.col("src").alias("c2"), F.col("dst").alias("m")), "m").where("c1 <> c2").join(k.toDF("c1", "c2"), ["c1", "c2"], "left_anti")
    return pairs.groupBy("c1", "c2").agg(n_rows().alias("n_mutual")).orderBy(F.desc("n_mutual"), "c1", "c2").limit(20)


VARIANTS = {
    "fast_bi_q1": q1, "fast_bi_q2a": lambda g: q2(g, "p_type = 'ECONOMY'"), "fast_bi_q2b": lambda g: q2(g, "p_brand = 'Brand#7'"), "fast_bi_q3": q3, "fast_bi_q4": q4, "fast_bi_q5": q5, "fast_bi_q6": q6, "fast_bi_q7": q7,
    "fast_bi_q8a": lambda g: q8(g, "1996-01-01", "2000-01-01"), "fast_bi_q8b": lambda g: q8(g, "1998-01-01", "1998-07-01"), "fast_bi_q9": q9, "fast_bi_q11": q11, "fast_bi_q12": q12, "fast_bi_q13": q13,
    "fast_bi_q14a": lambda g: q14(g, "region = 0", "region = 3"), "fast_bi_q14b": lambda g: q14(g, "nation = 0", "region = 3"),
    "fast_bi_q16a": lambda g: q16(g, (7, "1997-01-01", "1999-01-01"), (3, "1997-01-01", "1999-01-01")), "fast_bi_q16b": lambda g: q16(g, (7, "1998-01-01", "1998-07-01"), (3, "1998-01-01", "1998-07-01")),
    "fast_bi_q17": q17, "fast_bi_q18": q18,
}
