"""Topology in four forms and the ways between them: edge table, offsets, clustered by one end, dense blocks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import scratch
from .vec import prefix_sum

#: Neighbours in one array, at most; vertices with more have several rows.
CHUNK = 65_536
BLOCK = 1024


def cluster(edges: DataFrame, by: str = "src", chunk: int | None = None) -> DataFrame:
    """(src, deg, dst): each vertex with edges once, with its neighbours in order; ``chunk`` cuts the arrays of hubs.

    By ``dst`` the ends change places.  Chunked rows also have ``chunk``, and ``deg`` is that of the row.
    """
    if by == "dst":
        edges = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    pairs = edges.select("src", "dst")
    if chunk is None:
        return pairs.groupBy("src").agg(F.count(F.lit(1)).alias("deg"), F.sort_array(F.collect_list("dst")).alias("dst"))
    nth = F.row_number().over(Window.partitionBy("src").orderBy("dst")) - 1
    return pairs.withColumn("chunk", F.floor(nth / chunk).cast("int")).groupBy("src", "chunk").agg(F.count(F.lit(1)).alias("deg"), F.sort_array(F.collect_list("dst")).alias("dst"))


def to_edges(clustered: DataFrame) -> DataFrame:
    return clustered.select("src", F.explode("dst").alias("dst"))


def degrees(edges: DataFrame, n: int) -> DataFrame:
    """(pos, val): the degree of every vertex 0..n-1, zeros too."""
    found = edges.groupBy(F.col("src").alias("pos")).agg(F.count(F.lit(1)).alias("val"))
    return edges.sparkSession.range(n).select(F.col("id").alias("pos")).join(found, "pos", "left").select("pos", F.coalesce("val", F.lit(0)).alias("val"))


def to_offsets(edges: DataFrame, n: int) -> DataFrame:
    """(pos, start, stop): where each vertex's neighbours lie among all, sorted by (src, dst)."""
    deg = degrees(edges, n)
    return prefix_sum(deg, exclusive=True).withColumnRenamed("val", "start").join(deg, "pos").select("pos", "start", (F.col("start") + F.col("val")).alias("stop"))


def offsets_to_clustered(offsets: DataFrame, targets: DataFrame) -> DataFrame:
    """Clusters from offsets and the sorted targets (pos, val)."""
    places = offsets.where("stop > start").select(F.col("pos").alias("src"), F.explode(F.sequence("start", F.col("stop") - 1)).alias("pos"))
    return cluster(places.join(targets.select("pos", F.col("val").alias("dst")), "pos"))


def dense_blocks(edges: DataFrame, n: int, block: int = BLOCK) -> DataFrame:
    """(blk, off, dst): blocks of ``block`` consecutive vertices; off has block + 1 entries, so degree 0 needs no row of its own."""
    own = edges.select(F.floor(F.col("src") / block).cast("long").alias("blk"), (F.col("src") % block).cast("int").alias("i"), "dst")
    rows = own.groupBy("blk", "i").agg(F.sort_array(F.collect_list("dst")).alias("d")).groupBy("blk").agg(F.sort_array(F.collect_list(F.struct("i", "d"))).alias("rows"))
    blocks = edges.sparkSession.range(-(-n // block)).select(F.col("id").alias("blk")).join(rows, "blk", "left")
    sizes = F.transform(F.col("rows"), lambda r: F.struct(r["i"].alias("i"), F.size(r["d"]).alias("k")))
    start = F.array(F.struct(F.lit(0).alias("at"), F.array(F.lit(0)).alias("off")))
    filled = F.aggregate(
        F.coalesce(sizes, F.array().cast("array<struct<i:int,k:int>>")), start[0],
        lambda acc, r: F.struct((r["i"] + 1).alias("at"), F.concat(acc["off"], F.array_repeat(F.element_at(acc["off"], -1), r["i"] - acc["at"]), F.array(F.element_at(acc["off"], -1) + r["k"])).alias("off")),
        lambda acc: F.concat(acc["off"], F.array_repeat(F.element_at(acc["off"], -1), F.lit(block) - acc["at"])),
    )
    return blocks.select("blk", filled.alias("off"), F.coalesce(F.flatten(F.transform("rows", lambda r: r["d"])), F.array().cast("array<bigint>")).alias("dst"))


def blocks_to_edges(blocks: DataFrame, block: int = BLOCK) -> DataFrame:
    rows = blocks.select("blk", "off", "dst", F.explode(F.sequence(F.lit(0), F.lit(block - 1))).alias("i"))
    own = F.slice("dst", F.get("off", F.col("i")) + 1, F.get("off", F.col("i") + 1) - F.get("off", F.col("i")))
    return rows.select((F.col("blk") * block + F.col("i")).alias("src"), F.explode(own).alias("dst"))


def to_matrix(edges: DataFrame, rows: DataFrame, columns: DataFrame, most: int = 1_000_000) -> DataFrame:
    """Every pair of two small vertex sets and whether it is an edge; refused beyond ``most`` cells."""
    if rows.count() * columns.count() > most:
        raise ValueError("an adjacency matrix of this size is refused")
    have = edges.select("src", "dst").distinct().withColumn("hit", F.lit(True))
    return rows.select(F.col("id").alias("src")).crossJoin(columns.select(F.col("id").alias("dst"))).join(have, ["src", "dst"], "left").select("src", "dst", F.coalesce("hit", F.lit(False)).alias("edge"))


def save(clustered: DataFrame, name: str, buckets: int = 8) -> str:
    """A bucketed table sorted by vertex, for joins that need no shuffle of the topology."""
    clustered.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").option("path", f"{scratch(clustered.sparkSession)}/graph/{name}").saveAsTable(name)
    return name
