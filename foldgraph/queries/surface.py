"""Relational operations around the graph methods, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..catalog import Graph
from ..operators.vec import densify
from ..registry import query, starts


def n_rows():
    return F.count(F.lit(1))


def t(spark, d, name):
    return Graph(spark, d).table(name)


def op(name: str, sql: str | None):
    def add(f):
        return query(name, sql)(lambda spark, d: f(lambda table: t(spark, d, table)))

    return add


op("op_project", "SELECT o_orderkey, o_orderstatus AS status FROM orders")(lambda r: r("orders").select("o_orderkey", F.col("o_orderstatus").alias("status")))
op("op_project_expr", "SELECT l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) net FROM lineitem")(lambda r: r("lineitem").select("l_orderkey", "l_linenumber", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net")))
op("op_filter_cmp", "SELECT o_orderkey FROM orders WHERE o_totalprice > 250000 AND NOT o_orderstatus = 'F'")(lambda r: r("orders").where((F.col("o_totalprice") > 250000) & ~(F.col("o_orderstatus") == "F")).select("o_orderkey"))
op("op_filter_range", "SELECT o_orderkey FROM orders WHERE o_orderdate BETWEEN '1996-01-01' AND '1996-12-31'")(lambda r: r("orders").where(F.col("o_orderdate").between(F.lit("1996-01-01").cast("timestamp_ntz"), F.lit("1996-12-31").cast("timestamp_ntz"))).select("o_orderkey"))
op("op_filter_in", "SELECT p_partkey FROM part WHERE p_brand IN ('Brand#7', 'Brand#3')")(lambda r: r("part").where(F.col("p_brand").isin("Brand#7", "Brand#3")).select("p_partkey"))
op("op_filter_like", "SELECT c_custkey FROM customer WHERE c_name LIKE '%7' OR regexp_matches(c_name, '1[0-3]$')")(lambda r: r("customer").where(F.col("c_name").like("%7") | F.col("c_name").rlike("1[0-3]$")).select("c_custkey"))
op("op_filter_null", "SELECT o_orderkey FROM orders LEFT JOIN events ON event_id = o_orderkey * 3 WHERE event_id IS NULL")(lambda r: r("orders").join(r("events").select((F.col("event_id")).alias("e")), F.col("o_orderkey") * 3 == F.col("e"), "left").where(F.col("e").isNull()).select("o_orderkey"))
op("op_case", "SELECT o_orderkey, CASE WHEN o_totalprice < 100000 THEN 'low' WHEN o_totalprice < 300000 THEN 'mid' ELSE 'high' END band FROM orders")(lambda r: r("orders").select("o_orderkey", F.when(F.col("o_totalprice") < 100000, "low").when(F.col("o_totalprice") < 300000, "mid").otherwise("high").alias("band")))


def _join(how, hint=None):
    def run(r):
        c = r("customer").where("c_custkey % 3 > 0").select("c_custkey", "c_nationkey")
        o = r("orders").where("o_custkey % 2 = 0").select("o_orderkey", "o_custkey")
        c = F.broadcast(c) if hint == "broadcast" else c.hint(hint) if hint else c  # the broadcast variant is of a dimension table
        return o.join(c, o.o_custkey == c.c_custkey, how).select("o_orderkey", "o_custkey", "c_custkey", "c_nationkey")

    return run


def _join_sql(how):
    return f"SELECT o_orderkey, o_custkey, c_custkey, c_nationkey FROM (SELECT * FROM orders WHERE o_custkey % 2 = 0) {how} JOIN (SELECT * FROM customer WHERE c_custkey % 3 > 0) ON o_custkey = c_custkey"


for _k, _how, _hint in (("inner", "inner", None), ("left", "left", None), ("right", "right", None), ("full", "full", None), ("broadcast", "inner", "broadcast"), ("shash", "inner", "shuffle_hash"), ("smj", "inner", "merge")):
    op(f"op_join_{_k}", _join_sql(_how.upper()))(_join(_how, _hint))
op("op_join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")(lambda r: r("customer").join(r("orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"))
op("op_join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")(lambda r: r("customer").join(r("orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"))
op("op_exists", "SELECT c_custkey, c_custkey IN (SELECT user_id FROM events) AS active FROM customer")(lambda r: r("customer").join(r("events").select(F.col("user_id").alias("c_custkey"), F.lit(True).alias("a")).distinct(), "c_custkey", "left").select("c_custkey", F.coalesce("a", F.lit(False)).alias("active")))


@op("op_join_range", "SELECT e.event_id, o.o_orderkey FROM events e JOIN orders o ON o.o_custkey = e.user_id AND o.o_orderdate >= e.ts - INTERVAL 30 DAY AND o.o_orderdate < e.ts + INTERVAL 30 DAY")
def _(r):
    """A band of dates, met by an equal key of 60-day buckets; each event looks into the buckets that its band touches."""
    days = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / 86400 / 60).cast("long")
    e = r("events").select("event_id", "user_id", (F.col("ts") - F.expr("INTERVAL 30 DAYS")).alias("lo"), (F.col("ts") + F.expr("INTERVAL 30 DAYS")).alias("hi"))
    e = e.withColumn("b", F.explode(F.sequence(days("lo"), days("hi"))))
    o = r("orders").select("o_orderkey", "o_custkey", "o_orderdate", days("o_orderdate").alias("b"))
    return e.join(o, (e.user_id == o.o_custkey) & (e.b == o.b) & (o.o_orderdate >= e.lo) & (o.o_orderdate < e.hi)).select("event_id", "o_orderkey")


op("op_join_theta", "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_regionkey < r_regionkey")(lambda r: r("nation").join(F.broadcast(r("region")), F.col("n_regionkey") < F.col("r_regionkey")).select("n_nationkey", "r_regionkey"))
op("op_cross", "SELECT n_nationkey, r_regionkey FROM nation, region")(lambda r: r("nation").crossJoin(F.broadcast(r("region"))).select("n_nationkey", "r_regionkey"))


@op("op_join_asof", "SELECT o_orderkey, (SELECT max_by(event_id, (ts, event_id)) FROM events WHERE user_id = o_custkey AND ts <= o_orderdate) AS event_id FROM orders")
def _(r):
    """The customer's last event up to the order: one sorted pass over both tables."""
    both = r("orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), "o_orderkey", F.lit(None).cast("long").alias("e"), F.lit(1).alias("kind")).unionByName(
        r("events").select(F.col("user_id").alias("k"), "ts", F.lit(None).cast("long").alias("o_orderkey"), F.col("event_id").alias("e"), F.lit(0).alias("kind")))
    last = F.last("e", ignorenulls=True).over(Window.partitionBy("k").orderBy("ts", "kind", "e"))
    return both.withColumn("event_id", last).where("kind = 1").select("o_orderkey", "event_id")


@starts("op_join_interval", "WITH s AS (SELECT o_custkey c, c_nationkey n, min(o_orderdate) lo, max(o_orderdate) hi FROM orders JOIN customer ON c_custkey = o_custkey WHERE o_orderkey % 40 = 0 GROUP BY 1, 2) SELECT a.c a, b.c b FROM s a JOIN s b ON a.n = b.n AND a.c < b.c AND a.lo <= b.hi AND b.lo <= a.hi", "a", "b")
def _(spark, d, part):
    s = t(spark, d, "orders").where(part("o_orderkey % 40 = 0")).join(t(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("o_custkey", "c_nationkey").agg(F.min("o_orderdate").alias("lo"), F.max("o_orderdate").alias("hi"))
    a, b = s.toDF("a", "n", "alo", "ahi"), s.toDF("b", "n", "blo", "bhi")
    return a.join(b, "n").where("a < b AND alo <= bhi AND blo <= ahi").select("a", "b")


@op("op_lateral", "SELECT c_custkey, o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2)")
def _(r):
    o = r("orders")
    return r("customer").lateralJoin(o.where(F.col("o_custkey") == F.col("c_custkey").outer()).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(2)).select("c_custkey", "o_orderkey")


op("op_scalar_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.8 FROM orders)")(lambda r: r("orders").where(F.col("o_totalprice") > r("orders").select(F.avg("o_totalprice") * 1.8).scalar()).select("o_orderkey"))

op("op_agg_basic", "SELECT o_orderstatus, count(*) n, sum(o_custkey)::BIGINT s, min(o_totalprice) lo, max(o_totalprice) hi, avg(o_custkey) m FROM orders GROUP BY 1")(lambda r: r("orders").groupBy("o_orderstatus").agg(n_rows().alias("n"), F.sum("o_custkey").alias("s"), F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi"), F.avg("o_custkey").alias("m")))
op("op_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) parts, count(DISTINCT l_suppkey) supps FROM lineitem GROUP BY 1")(lambda r: r("lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("supps")))
op("op_agg_multi_key", "SELECT l_returnflag, l_linestatus, count(*) n, sum(l_quantity)::BIGINT q FROM lineitem GROUP BY 1, 2")(lambda r: r("lineitem").groupBy("l_returnflag", "l_linestatus").agg(n_rows().alias("n"), F.sum("l_quantity").cast("long").alias("q")))
op("op_agg_stats", "SELECT p_type, round(stddev_samp(p_size), 6) sd, round(var_pop(p_size), 6) vp FROM part GROUP BY 1")(lambda r: r("part").groupBy("p_type").agg(F.round(F.stddev("p_size"), 6).alias("sd"), F.round(F.var_pop("p_size"), 6).alias("vp")))
op("op_agg_percentile", "SELECT p_type, quantile_cont(p_size, 0.5) med, quantile_cont(p_size, 0.9) p90 FROM part GROUP BY 1")(lambda r: r("part").groupBy("p_type").agg(F.median("p_size").alias("med"), F.percentile("p_size", 0.9).alias("p90")))
op("op_agg_maxby", "SELECT o_custkey, max_by(o_orderkey, (o_totalprice, o_orderkey)) best FROM orders GROUP BY 1")(lambda r: r("orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best")))
op("op_agg_bool", "SELECT o_custkey, bool_and(o_totalprice > 50000) a, bool_or(o_totalprice > 400000) o FROM orders GROUP BY 1")(lambda r: r("orders").groupBy("o_custkey").agg(F.bool_and(F.col("o_totalprice") > 50000).alias("a"), F.bool_or(F.col("o_totalprice") > 400000).alias("o")))
op("op_agg_collect", "SELECT n_regionkey, array_to_string(list_sort(list(n_nationkey)), ',') AS nations FROM nation GROUP BY 1")(lambda r: r("nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_nationkey")).cast("array<string>"), ",").alias("nations")))
op("op_agg_filter", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') f, count(*) n FROM orders GROUP BY 1")(lambda r: r("orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("f"), n_rows().alias("n")))
op("op_having", "SELECT o_custkey, count(*) n FROM orders GROUP BY 1 HAVING count(*) > 12")(lambda r: r("orders").groupBy("o_custkey").agg(n_rows().alias("n")).where("n > 12"))
op("op_rollup", "SELECT l_returnflag, l_linestatus, count(*) n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")(lambda r: r("lineitem").rollup("l_returnflag", "l_linestatus").agg(n_rows().alias("n")))
op("op_cube", "SELECT l_returnflag, l_linestatus, count(*) n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")(lambda r: r("lineitem").cube("l_returnflag", "l_linestatus").agg(n_rows().alias("n")))
op("op_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")(lambda r: r("orders").groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")]], "o_orderstatus", "o_orderpriority").agg(n_rows().alias("n")))
op("op_pivot", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o FROM orders GROUP BY 1")(lambda r: r("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(n_rows()).select("o_orderpriority", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o")))
op("op_unpivot", "SELECT p_partkey, k, v FROM (SELECT p_partkey, p_size::DOUBLE size, p_retailprice price FROM part) UNPIVOT (v FOR k IN (size, price))")(lambda r: r("part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "k", "v"))
op("op_approx_distinct", None)(lambda r: r("lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts")))
op("op_approx_percentile", None)(lambda r: r("orders").groupBy("o_orderstatus").agg(F.percentile_approx("o_totalprice", 0.5).alias("med")))


def by_date():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


def _win(name, sql, **columns):
    op(name, f"SELECT o_orderkey, {sql} FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), y AS (PARTITION BY o_custkey ORDER BY year(o_orderdate))")(lambda r: r("orders").select("o_orderkey", *[c().alias(k) for k, c in columns.items()]))


def by_year():
    return Window.partitionBy("o_custkey").orderBy(F.year("o_orderdate"))


_win("op_win_rownum", "row_number() OVER w AS k", k=lambda: F.row_number().over(by_date()))
_win("op_win_rank", "rank() OVER y AS k", k=lambda: F.rank().over(by_year()))
_win("op_win_dense", "dense_rank() OVER y AS k", k=lambda: F.dense_rank().over(by_year()))
_win("op_win_ntile", "ntile(4) OVER w AS k", k=lambda: F.ntile(4).over(by_date()))
_win("op_win_dist", "round(percent_rank() OVER y, 9) AS p, round(cume_dist() OVER y, 9) AS c", p=lambda: F.round(F.percent_rank().over(by_year()), 9), c=lambda: F.round(F.cume_dist().over(by_year()), 9))
_win("op_win_lag", "lag(o_orderkey) OVER w AS before, lead(o_orderkey, 2) OVER w AS after", before=lambda: F.lag("o_orderkey").over(by_date()), after=lambda: F.lead("o_orderkey", 2).over(by_date()))
_win("op_win_first_last", "first_value(o_orderkey) OVER w AS f, nth_value(o_orderkey, 2) OVER w AS s", f=lambda: F.first("o_orderkey").over(by_date()), s=lambda: F.nth_value("o_orderkey", 2).over(by_date()))
_win("op_win_rows", "sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS s", s=lambda: F.sum("o_orderkey").over(by_date().rowsBetween(-2, 0)))
_win("op_win_running", "sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING)::BIGINT AS s", s=lambda: F.sum("o_orderkey").over(by_date().rowsBetween(Window.unboundedPreceding, 0)))
_win("op_win_range", "count(*) OVER (PARTITION BY o_custkey ORDER BY year(o_orderdate) * 12 + month(o_orderdate) RANGE BETWEEN 11 PRECEDING AND CURRENT ROW) AS n", n=lambda: n_rows().over(Window.partitionBy("o_custkey").orderBy(F.year("o_orderdate") * 12 + F.month("o_orderdate")).rangeBetween(-11, 0)))

op("op_sort_multi", "SELECT row_number() OVER (ORDER BY o_orderstatus DESC, o_totalprice, o_orderkey) AS k, o_orderkey FROM orders")(lambda r: densify(r("orders"), F.desc("o_orderstatus"), "o_totalprice", "o_orderkey").select((F.col("pos") + 1).alias("k"), "o_orderkey"))
op("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")(lambda r: r("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice"))
op("op_limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 40")(lambda r: r("orders").orderBy("o_orderkey").offset(40).limit(10).select("o_orderkey"))
op("op_topk_group", "SELECT c_nationkey, c_custkey FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3")(lambda r: r("customer").withColumn("k", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).where("k <= 3").select("c_nationkey", "c_custkey"))

A, B = "SELECT o_custkey k FROM orders", "SELECT user_id k FROM events"


def _set(name, word, f):
    op(name, f"{A} {word} {B}")(lambda r: f(r("orders").select(F.col("o_custkey").alias("k")), r("events").select(F.col("user_id").alias("k"))))


_set("op_union_all", "UNION ALL", lambda a, b: a.unionAll(b))
_set("op_union", "UNION", lambda a, b: a.union(b).distinct())
_set("op_intersect", "INTERSECT", lambda a, b: a.intersect(b))
_set("op_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b))
_set("op_except", "EXCEPT", lambda a, b: a.subtract(b))
_set("op_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))
op("op_distinct", "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")(lambda r: r("lineitem").select("l_returnflag", "l_linestatus").distinct())
op("op_sample_mod", "SELECT o_orderkey FROM orders WHERE (o_orderkey * 7919) % 100 < 5")(lambda r: r("orders").where((F.col("o_orderkey") * 7919) % 100 < 5).select("o_orderkey"))

# Scalar functions

op("fn_string", "SELECT c_custkey, upper(c_name) u, lower(trim('  ' || c_name || ' ')) l, substr(c_name, 3, 4) s, concat_ws('-', c_name, c_mktsegment) w, replace(c_name, 'Customer', 'C') r, length(c_name) n, lpad(c_custkey::VARCHAR, 8, '0') p, instr(c_name, '#')::INT i, reverse(c_name) v, levenshtein(c_name, c_mktsegment)::INT d FROM customer")(
    lambda r: r("customer").select("c_custkey", F.upper("c_name").alias("u"), F.lower(F.trim(F.concat(F.lit("  "), "c_name", F.lit(" ")))).alias("l"), F.substring("c_name", 3, 4).alias("s"), F.concat_ws("-", "c_name", "c_mktsegment").alias("w"), F.replace("c_name", F.lit("Customer"), F.lit("C")).alias("r"), F.length("c_name").alias("n"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("p"), F.instr("c_name", "#").alias("i"), F.reverse("c_name").alias("v"), F.levenshtein("c_name", "c_mktsegment").alias("d")))
op("fn_regex", r"SELECT page_id, regexp_extract(url, '^(https?)://([^/?#]*)', 2) host, regexp_replace(url, '[0-9]+', 'N', 'g') shape FROM pages")(lambda r: r("pages").select("page_id", F.regexp_extract("url", r"^(https?)://([^/?#]*)", 2).alias("host"), F.regexp_replace("url", "[0-9]+", "N").alias("shape")))
op("fn_href_links", "SELECT page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::INT n FROM pages")(lambda r: r("pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("n")))
op("fn_date", "SELECT o_orderkey, year(o_orderdate)::INT y, month(o_orderdate)::INT m, day(o_orderdate)::INT d, date_trunc('month', o_orderdate)::DATE t, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INT n, strftime(o_orderdate, '%Y/%m') f FROM orders")(
    lambda r: r("orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.day("o_orderdate").alias("d"), F.trunc("o_orderdate", "month").alias("t"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).alias("n"), F.date_format("o_orderdate", "yyyy/MM").alias("f")))
op("fn_interval", "SELECT o_orderkey, (o_orderdate + INTERVAL 3 MONTH)::DATE a, (o_orderdate - INTERVAL 10 DAY)::DATE b FROM orders")(lambda r: r("orders").select("o_orderkey", F.to_date(F.col("o_orderdate") + F.expr("INTERVAL 3 MONTHS")).alias("a"), F.to_date(F.col("o_orderdate") - F.expr("INTERVAL 10 DAYS")).alias("b")))
op("fn_math", "SELECT p_partkey, abs(p_size - 25)::INT a, round(p_retailprice, 1) r, floor(p_retailprice)::BIGINT f, ceil(p_retailprice)::BIGINT c, (p_size % 7)::INT m, round(sqrt(p_size), 9) q, greatest(p_size, 20) g, least(p_size, 20) l, p_retailprice / nullif(p_size % 3, 0) d FROM part")(
    lambda r: r("part").select("p_partkey", F.abs(F.col("p_size") - 25).alias("a"), F.round("p_retailprice", 1).alias("r"), F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), F.pmod("p_size", F.lit(7)).alias("m"), F.round(F.sqrt("p_size"), 9).alias("q"), F.greatest("p_size", F.lit(20)).alias("g"), F.least("p_size", F.lit(20)).alias("l"), F.try_divide("p_retailprice", F.col("p_size") % 3).alias("d")))
starts("fn_array_hof", "SELECT doc_id, list_sum(list_transform(string_split(text, ' '), lambda x: length(x)))::BIGINT total, len(list_filter(string_split(text, ' '), lambda x: length(x) > 8))::INT long_words FROM documents WHERE doc_id % 10 = 0")(
    lambda spark, d, part: t(spark, d, "documents").where(part("doc_id % 10 = 0")).select("doc_id", F.aggregate(F.transform(F.split("text", " "), F.length), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.filter(F.split("text", " "), lambda x: F.length(x) > 8)).alias("long_words")))
op("fn_array_set", "SELECT a.n_regionkey r, len(list_intersect(list(a.n_nationkey), [1, 2, 3, 4]))::INT i, len(list_distinct(list(a.n_nationkey % 3)))::INT d, list_contains(list(a.n_nationkey), 7) c FROM nation a GROUP BY 1")(
    lambda r: r("nation").groupBy(F.col("n_regionkey").alias("r")).agg(F.collect_list("n_nationkey").alias("x")).select("r", F.size(F.array_intersect("x", F.array(*map(F.lit, (1, 2, 3, 4))))).alias("i"), F.size(F.array_distinct(F.transform("x", lambda v: v % 3))).alias("d"), F.array_contains("x", 7).alias("c")))
op("fn_explode", "SELECT item_id, unnest(string_split(text, ' ')) w, unnest(range(0, len(string_split(text, ' '))))::INT k FROM benchmark")(lambda r: r("benchmark").select("item_id", F.posexplode(F.split("text", " ")).alias("k", "w")))
op("fn_map", "SELECT n_regionkey r, count(*) n, min(n_name) lo FROM nation GROUP BY 1")(lambda r: r("nation").groupBy(F.col("n_regionkey").alias("r")).agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m")).select("r", F.size(F.map_keys("m")).cast("long").alias("n"), F.array_min(F.map_values("m")).alias("lo")))
op("fn_struct", "SELECT c_custkey, c_name AS n, c_acctbal > 0 AS p FROM customer")(lambda r: r("customer").select("c_custkey", F.struct(F.col("c_name").alias("n"), (F.col("c_acctbal") > 0).alias("p")).alias("s")).select("c_custkey", "s.n", "s.p"))
op("fn_json", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT k FROM events")(lambda r: r("events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k")))
op("fn_json_roundtrip", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT k FROM events")(lambda r: r("events").select("event_id", F.from_json(F.to_json(F.from_json("props", "k long")), "k long").alias("j")).select("event_id", F.col("j.k").alias("k")))
op("fn_vector_dot", "SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]), 6) q FROM embeddings")(lambda r: r("embeddings").select("vec_id", F.round(F.aggregate(F.zip_with(F.col("embedding").cast("array<double>"), F.col("embedding").cast("array<double>"), lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x), 6).alias("q")))
op("fn_null", "SELECT event_id, coalesce(nullif(event_type, 'view'), 'none') k FROM events")(lambda r: r("events").select("event_id", F.coalesce(F.nullif("event_type", F.lit("view")), F.lit("none")).alias("k")))
op("fn_cast", "SELECT o_orderkey, o_totalprice::DECIMAL(18,1)::DOUBLE d, try_cast(o_orderpriority AS INT) x, o_custkey::VARCHAR s FROM orders")(lambda r: r("orders").select("o_orderkey", F.col("o_totalprice").cast("decimal(18,1)").cast("double").alias("d"), F.col("o_orderpriority").try_cast("int").alias("x"), F.col("o_custkey").cast("string").alias("s")))
op("fn_hash", None)(lambda r: r("orders").select("o_orderkey", F.xxhash64("o_custkey", "o_orderstatus").alias("h")))
