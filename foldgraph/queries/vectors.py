"""Queries of the tensor operators."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import Graph
from ..operators import vec as v
from ..registry import query


def customers(spark, d, val="c_nationkey"):
    return v.vec(Graph(spark, d).table("customer"), "c_custkey", val)


def orders(spark, d, val="o_custkey"):
    return v.vec(Graph(spark, d).table("orders"), "o_orderkey", val)


def mask(spark, d):
    t = Graph(spark, d).table("orders")
    return t.select(F.col("o_orderkey").alias("pos"), (F.col("o_totalprice") > 200000).alias("val"))


@query("vec_gather", "SELECT o_orderkey pos, c_nationkey val FROM orders JOIN customer ON o_custkey = c_custkey")
def _(spark, d):
    return v.gather(customers(spark, d), orders(spark, d))


@query("vec_mask_select", "SELECT row_number() OVER (ORDER BY o_orderkey) - 1 pos, o_custkey val FROM orders WHERE o_totalprice > 200000")
def _(spark, d):
    return v.mask_select(orders(spark, d), mask(spark, d))


@query("vec_put", "SELECT c_custkey pos, coalesce(b, c_nationkey)::BIGINT val FROM customer LEFT JOIN (SELECT o_custkey, max_by(o_orderkey, o_orderkey) b FROM orders GROUP BY 1) ON o_custkey = c_custkey")
def _(spark, d):
    own = orders(spark, d)
    return v.put(v.vec(Graph(spark, d).table("customer").withColumn("k", F.col("c_nationkey").cast("long")), "c_custkey", "k"), own, own.select("pos", F.col("pos").alias("val")))


@query("vec_mask_fill", "SELECT o_orderkey pos, CASE WHEN o_totalprice > 200000 THEN 1000000 + sum((o_totalprice > 200000)::INT) OVER (ORDER BY o_orderkey) - 1 ELSE o_custkey END::BIGINT val FROM orders")
def _(spark, d):
    t = orders(spark, d)
    return v.mask_fill(t, mask(spark, d), t.select("pos", (F.col("pos") + 1000000).alias("val")))


@query("vec_mask_fill_scalar", "SELECT o_orderkey pos, CASE WHEN o_totalprice > 200000 THEN -1 ELSE o_custkey END::BIGINT val FROM orders")
def _(spark, d):
    return v.mask_fill(orders(spark, d), mask(spark, d), -1)


@query("vec_sort", "SELECT row_number() OVER (ORDER BY o_custkey DESC, o_orderkey) - 1 pos, o_custkey val, o_orderkey was FROM orders")
def _(spark, d):
    return v.sort_with_index(orders(spark, d), asc=False)


@query("vec_unique", "SELECT row_number() OVER (ORDER BY o_custkey) - 1 pos, o_custkey val FROM (SELECT DISTINCT o_custkey FROM orders)")
def _(spark, d):
    return v.unique(orders(spark, d)).select("pos", "val")


@query("vec_unique_counts", "SELECT row_number() OVER (ORDER BY o_custkey) - 1 pos, o_custkey val, count(*) n FROM orders GROUP BY o_custkey")
def _(spark, d):
    return v.unique(orders(spark, d))


@query("vec_unique_inverse", "SELECT o_orderkey pos, dense_rank() OVER (ORDER BY o_custkey) - 1 val FROM orders")
def _(spark, d):
    return v.unique_inverse(orders(spark, d))


@query("vec_bincount", "SELECT r.range pos, count(o_custkey) val FROM (SELECT unnest(range(0, (SELECT max(o_custkey) + 1 FROM orders))) AS range) r LEFT JOIN orders ON o_custkey = r.range GROUP BY 1")
def _(spark, d):
    return v.bincount(orders(spark, d))


@query("vec_member", "SELECT c_custkey pos, c_custkey IN (SELECT user_id FROM events) val FROM customer")
def _(spark, d):
    return v.member(customers(spark, d, "c_custkey"), v.vec(Graph(spark, d).table("events"), "event_id", "user_id"))


@query("vec_prefix_sum", "SELECT o_orderkey pos, sum(o_custkey) OVER (ORDER BY o_orderkey)::BIGINT val FROM orders")
def _(spark, d):
    return v.prefix_sum(orders(spark, d), block=1000)


@query("vec_repeat", "SELECT row_number() OVER (ORDER BY c_custkey, k) - 1 pos, c_nationkey val, c_custkey was FROM (SELECT c_custkey, c_nationkey, unnest(range(0, c_custkey % 4)) k FROM customer)")
def _(spark, d):
    t = customers(spark, d)
    return v.repeat(t, t.select("pos", (F.col("pos") % 4).alias("val")))


_FOLD = "SELECT c_custkey pos, coalesce(x, 0) val FROM customer LEFT JOIN (SELECT o_custkey, {} x FROM orders GROUP BY 1) ON o_custkey = c_custkey"


def _fold(how):
    def run(spark, d):
        t = orders(spark, d, "o_orderkey")
        out = v.scatter_fold(t, orders(spark, d), how, Graph(spark, d).table("customer").count())
        return out.withColumn("val", F.round("val", 6)) if how == "mean" else out

    return run


for _how, _sql in (("sum", "sum(o_orderkey)::BIGINT"), ("mean", "round(avg(o_orderkey), 6)"), ("max", "max(o_orderkey)"), ("min", "min(o_orderkey)")):
    query(f"vec_scatter_{_how}", _FOLD.format(_sql))(_fold(_how))


@query("vec_concat", "SELECT c_custkey pos, c_nationkey::BIGINT val FROM customer UNION ALL SELECT o_orderkey + (SELECT count(*) FROM customer), o_custkey FROM orders")
def _(spark, d):
    return v.concat(customers(spark, d).withColumn("val", F.col("val").cast("long")), orders(spark, d))


@query("vec_slice", "SELECT o_orderkey - 100 pos, o_custkey val FROM orders WHERE o_orderkey BETWEEN 100 AND 299")
def _(spark, d):
    return v.piece(orders(spark, d), 100, 300)


@query("vec_mul", "SELECT o_orderkey pos, o_custkey * o_orderkey val FROM orders")
def _(spark, d):
    return v.map2(orders(spark, d), orders(spark, d, "o_orderkey"), lambda a, b: a * b)
