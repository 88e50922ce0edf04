"""Operator 3: Merkle fixity audit of web-archive records held in two replicas.

Each page is a WARC record; the manifest replica gives every record a byte offset in the order of its id.  Records
are hashed, records in one range of offsets are hashed together, and ``FANOUT`` neighbouring ranges make a node of the next level, up
to one root.  Roots are compared first; below, only children of mismatching nodes are looked at, down to the records.

Nulls and odd rows: null urls and pages are empty strings; records without an id are not audited; records with one id
are one unit, hashed by their number and the sums of their digests' words, which needs no group in memory; a record
that the replica lacks is ``missing``, one that only the replica has is ``extra`` and lies outside the manifest's ranges
(range_no -1; they are dealt by a hash over as many ranges below zero as their number asks for); equal replicas, or empty
ones, give no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import durable, table

RANGE, FANOUT = 1 << 16, 16
#: Records that only the replica has, in one range of theirs, about.
EXTRAS = 512


def record(page_id: Column, url: Column, html: Column) -> Column:
    """The record's bytes as text, its header with CRLF lines."""
    html = F.coalesce(html, F.lit(""))
    return F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: resource\r\nWARC-Record-ID: <urn:page:"), page_id.cast("string"),
        F.lit(">\r\nWARC-Target-URI: "), F.coalesce(url, F.lit("")),
        F.lit("\r\nContent-Length: "), F.octet_length(html).cast("string"), F.lit("\r\n\r\n"), html, F.lit("\r\n\r\n"),
    )


def units(pages: DataFrame) -> DataFrame:
    """Stored rows (id, length, digest), one for each record id."""
    text = record(F.col("page_id"), F.col("url"), F.col("html"))
    each = pages.where(F.col("page_id").isNotNull()).select(F.col("page_id").alias("id"), F.octet_length(text).cast("long").alias("length"), F.sha2(text, 256).alias("digest"))
    words = [F.sum(F.conv(F.substring("digest", 1 + 16 * k, 16), 16, 10).cast("decimal(38,0)")) for k in range(4)]
    many = F.sha2(F.concat_ws(",", F.count(F.lit(1)).cast("string"), *[w.cast("string") for w in words]), 256)
    return durable(each.groupBy("id").agg(F.sum("length").alias("length"), F.when(F.count(F.lit(1)) == 1, F.min("digest")).otherwise(many).alias("digest")))


def manifest(found: DataFrame) -> DataFrame:
    """``found`` with each record's offset and range.

    Lengths are added up within sorted partitions, and the partitions' sums put in front of them, a row each.
    """
    dealt = durable(found.repartitionByRange("id").sortWithinPartitions("id").withColumn("deal", F.spark_partition_id()))
    sums = sorted(dealt.groupBy("deal").agg(F.sum("length").alias("n")).collect())  # a row for each partition
    base, at = [], 0
    for r in sums:
        base.append((r["deal"], at))
        at += r["n"]
    starts = found.sparkSession.createDataFrame(base, "deal int, base long")
    before = F.sum("length").over(Window.partitionBy("deal").orderBy("id").rowsBetween(Window.unboundedPreceding, -1))
    out = dealt.join(F.broadcast(starts), "deal").withColumn("offset", F.col("base") + F.coalesce(before, F.lit(0)))
    return durable(out.select("id", "length", "digest", "offset", F.floor(F.col("offset") / RANGE).cast("long").alias("range")))


def level(children: DataFrame, node: Column, order: str) -> DataFrame:
    """Digests of nodes (node, digest) over their children in order."""
    return children.groupBy(node.alias("node")).agg(F.sha2(F.concat_ws("", F.transform(F.sort_array(F.collect_list(F.struct(order, "digest"))), lambda x: F.concat(x[order].cast("string"), F.lit(":"), x["digest"]))), 256).alias("digest"))


def tree(placed: DataFrame, ranges: int) -> list[DataFrame]:
    """Levels from the ranges to the root, for rows (id, digest, range)."""
    levels = [durable(level(placed, F.col("range"), "id"))]
    while ranges > 1:
        ranges = -(-ranges // FANOUT)
        levels.append(durable(level(levels[-1], F.floor(F.col("node") / FANOUT).cast("long"), "node")))
    return levels


def differing(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """Keys whose digests differ, or that only one side has."""
    both = a.select(key, F.col("digest").alias("expected")).join(b.select(key, F.col("digest").alias("found")), key, "full")
    return both.where(~F.col("expected").eqNullSafe(F.col("found")))


def audit(pages: DataFrame, replica: DataFrame) -> DataFrame:
    """A row for each record of ``replica`` (page_id, url, html) that is not as in ``pages``, with its place."""
    first = manifest(units(pages))
    second = durable(units(replica).join(first.select("id", "offset", "range"), "id", "left").select("id", "length", "digest", "offset", "range"))
    own = -(-second.where("range IS NULL").count() // EXTRAS)
    if own:
        below = -1 - F.pmod(F.xxhash64("id"), F.lit(own))
        second = durable(second.withColumn("range", F.coalesce("range", below)))
    ranges = (first.agg(F.max("range")).first()[0] or 0) + 1
    trees = tree(first, ranges), tree(second, ranges)
    wrong = None
    for a, b in zip(*map(reversed, trees), strict=True):
        if wrong is not None:
            parent = F.floor(F.col("node") / FANOUT).cast("long") == F.col("up")
            up = wrong.select(F.col("node").alias("up"))
            a, b = (x.join(up, parent, "left_semi") for x in (a, b))
        wrong = durable(differing(a, b, "node").select("node"))
        if wrong.isEmpty():
            break
    inside = wrong.select(F.col("node").alias("range"))
    a, b = (x.join(inside, "range", "left_semi") for x in (first, second))
    out = differing(a, b, "id").join(a.select("id", "offset", "length", F.col("range")), "id", "left")
    status = F.when(F.col("found").isNull(), "missing").when(F.col("expected").isNull(), "extra").otherwise("altered")
    return out.select(F.col("id").alias("page_id"), status.alias("status"), "offset", "length", F.coalesce("range", F.lit(-1).cast("long")).alias("range_no"), F.col("expected").alias("expected_sha256"), F.col("found").alias("found_sha256"))


def decayed(pages: DataFrame) -> DataFrame:
    """A second replica for the workload: some records lost a letter's case, some are gone, some were never in the first."""
    k = F.col("page_id")
    html = F.when(k % 61 == 7, F.concat(F.lit("<!doctype html>"), F.substr("html", F.lit(16)))).otherwise(F.col("html"))
    held = pages.where(k % 499 != 11).select("page_id", "url", html.alias("html"))
    return held.unionByName(pages.where(k % 997 == 3).select((-1 - k).alias("page_id"), "url", "html"))


def op3_warc_fixity(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select(F.col("page_id").cast("long"), "url", "html")
    return audit(pages, decayed(pages))


SQL = r"""
WITH crlf AS (SELECT chr(13) || chr(10) e),
b AS (SELECT page_id, url, CASE WHEN page_id % 61 = 7 THEN '<!doctype html>' || substr(html, 16) ELSE html END html FROM pages WHERE page_id % 499 <> 11
  UNION ALL SELECT -1 - page_id, url, html FROM pages WHERE page_id % 997 = 3),
r AS (SELECT 'a' side, * FROM (SELECT page_id, url, html FROM pages) UNION ALL SELECT 'b', * FROM b),
t AS (SELECT side, page_id, 'WARC/1.1' || e || 'WARC-Type: resource' || e || 'WARC-Record-ID: <urn:page:' || page_id || '>' || e || 'WARC-Target-URI: ' || coalesce(url, '') || e
  || 'Content-Length: ' || strlen(coalesce(html, '')) || e || e || coalesce(html, '') || e || e t FROM r, crlf),
x AS (SELECT page_id, strlen(t)::BIGINT length, sha256(t) d, (coalesce(sum(strlen(t)) OVER (ORDER BY page_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS "offset" FROM t WHERE side = 'a'),
y AS (SELECT page_id, sha256(t) d FROM t WHERE side = 'b')
SELECT coalesce(x.page_id, y.page_id) page_id, CASE WHEN y.d IS NULL THEN 'missing' WHEN x.d IS NULL THEN 'extra' ELSE 'altered' END status,
  x."offset", x.length, coalesce(x."offset" // 65536, -1)::BIGINT range_no, x.d expected_sha256, y.d found_sha256
FROM x FULL JOIN y ON x.page_id = y.page_id WHERE x.d IS DISTINCT FROM y.d
"""
