"""Breadth-first and depth-first traversal, roots of threads and bounded reach."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..storage import few, ship, stored
from . import depth_first
from .vec import densify


#: Starts whose searches share one row: a bit of a long for each.
WORD_BITS = 62
#: Vertices reached by the starts of one group of depth-first searches, where starts are many.
GROUP_ROWS = 8_000_000


def bfs(edges: DataFrame, starts: DataFrame, max_depth: int | None = None) -> DataFrame:
    """Rows (start, vertex, level) of all vertices reached from ``starts`` (start), unpacked from stored levels.

    Starts are searched together, ``WORD_BITS`` of them in a word: a row (word, vertex, mask, seen) says which of the word's
    starts the vertex is new to and which have seen it.  Each level is one join of the new rows with the edges and one sum
    of what they reach with what has been seen; masks are joined by or before they are shuffled, so a level moves a row
    for each word and vertex, not for each start.  The search ends with a level that is new to none.
    """
    e = edges.select(F.col("src").alias("vertex"), "dst")
    codes = stored(densify(starts.select("start").distinct(), "start", "start", name="nth").select("start", F.floor(F.col("nth") / WORD_BITS).cast("long").alias("word"), (F.col("nth") % WORD_BITS).cast("int").alias("bit")))
    none = F.lit(0).cast("long")
    own = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))
    state = stored(codes.groupBy("word", F.col("start").alias("vertex")).agg(F.bit_or(own).alias("mask")).select("word", "vertex", "mask", F.col("mask").alias("seen")))
    levels, depth, new = state.select("word", "vertex", "mask", F.lit(0).alias("level")), 0, 1
    while (max_depth is None or depth < max_depth) and new:
        depth += 1
        reached = state.where("mask <> 0").join(e, "vertex").select("word", F.col("dst").alias("vertex"), "mask", none.alias("seen"))
        both = reached.unionByName(state.withColumn("mask", none)).groupBy("word", "vertex").agg(F.bit_or("mask").alias("hit"), F.bit_or("seen").alias("old"))
        merged = both.select("word", "vertex", F.col("hit").bitwiseAND(F.bitwise_not("old")).alias("mask"), F.col("hit").bitwiseOR(F.col("old")).alias("seen"))
        found = Observation()
        state = stored(merged.observe(found, F.count_if(F.col("mask") != 0).alias("new")))
        new = found.get.get("new", 0)
        levels = levels.unionByName(state.where("mask <> 0").select("word", "vertex", "mask", F.lit(depth).alias("level")))
    bits = F.filter(F.sequence(F.lit(0), F.lit(WORD_BITS - 1)), lambda i: F.getbit(F.col("mask"), i) == 1)
    return levels.select("word", "vertex", "level", F.explode(bits).alias("bit")).join(F.broadcast(codes) if few(codes) else codes, ["word", "bit"]).select("start", "vertex", "level")


def bfs_mask(edges: DataFrame, start: int, n: int) -> DataFrame:
    """(pos, val): the level of every vertex 0..n-1 from one start, -1 where it is not reached; the visited mask is a dense vector."""
    levels = stored(edges.sparkSession.range(n).select(F.col("id").alias("pos"), F.when(F.col("id") == start, 0).otherwise(-1).alias("val")))
    depth = 0
    while True:
        near = levels.where(F.col("val") == depth).select(F.col("pos").alias("src")).join(edges.select("src", "dst"), "src").select(F.col("dst").alias("pos")).distinct().withColumn("hit", F.lit(True))
        new = stored(levels.join(near, "pos", "left").select("pos", F.when(F.col("hit") & (F.col("val") < 0), depth + 1).otherwise(F.col("val")).alias("val")))
        depth += 1
        if new.where(F.col("val") == depth).isEmpty():
            return new
        levels = new


def dfs(edges: DataFrame, starts: DataFrame, max_edges: int | None = None) -> DataFrame:
    """(start, vertex, ord): depth-first order from each start, smaller neighbours first.

    A search is sequential, but searches run beside each other in groups that none of them leaves.  Where every vertex has
    one edge into it at most, a group is a tree, and each edge is sent to one task.  Else starts are dealt into groups,
    and a group is what its starts reach; its edges are sent once for all of them.  A task keeps arrays over the
    vertices of a large group and its edges in a file, so the number of edges has no bound, unless ``max_edges`` of a
    start is given: more are refused.
    """
    spark = edges.sparkSession
    ship(spark)
    e = edges.select("src", "dst").where("src IS NOT NULL AND dst IS NOT NULL")
    starts = stored(starts.select("start").where("start IS NOT NULL").distinct())
    if max_edges is not None:
        sizes = bfs(e, starts).select("start", F.col("vertex").alias("src")).join(e, "src").groupBy("start").count()
        if not sizes.where(F.col("count") > max_edges).isEmpty():
            raise ValueError(f"a start reaches more than {max_edges} edges; depth-first search is refused")
    lists = stored(e.groupBy(F.col("src").alias("vertex")).agg(F.sort_array(F.collect_list("dst")).alias("near")))
    first = starts.select(F.col("start").alias("vertex"), F.lit(True).alias("first"))
    single = e.groupBy("dst").count().where("count > 1").isEmpty()
    trees = thread_roots(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")), lists.select(F.col("vertex").alias("id")), cycles=False) if single else None
    if trees is not None:
        nodes = lists.join(trees.select(F.col("id").alias("vertex"), F.col("root").alias("grp")), "vertex").join(first, "vertex", "full")
        rows = nodes.select(F.coalesce("grp", "vertex").alias("grp"), "vertex", F.coalesce("first", F.lit(False)).alias("first"), "near")
    else:
        reach = bfs(e, starts).select("start", "vertex")
        groups = max(1, min(starts.count(), max(spark.sparkContext.defaultParallelism, reach.count() // GROUP_ROWS)))
        dealt = densify(starts, "start", "start", name="nth").select("start", (F.col("nth") % groups).alias("grp"))
        nodes = reach.join(dealt, "start").groupBy("grp", "vertex").agg(F.bool_or(F.col("start") == F.col("vertex")).alias("first"))
        rows = nodes.join(lists, "vertex", "left").select("grp", "vertex", "first", "near")
    return rows.repartition("grp").sortWithinPartitions("grp", "vertex").mapInArrow(depth_first.search, "start long, vertex long, ord int")


def thread_roots(edges: DataFrame, vertices: DataFrame, cycles: bool = True) -> DataFrame | None:
    """(id, root, depth): the end of each vertex's chain of parents (edges src -> dst, one at most), by pointer doubling.

    A cycle has no end; ``cycles`` false: there may be some, and then the result is None.
    """
    none = F.lit(0) if cycles else F.lit(0).cast("long")  # depths double around a cycle
    now = stored(vertices.join(edges.select(F.col("src").alias("id"), F.col("dst").alias("root")), "id", "left").select("id", F.coalesce("root", "id").alias("root"), F.when(F.col("root").isNull(), none).otherwise(none + 1).alias("depth")))
    far, n = 1, now.count() if not cycles else None
    while True:
        up = now.select(F.col("id").alias("root"), F.col("root").alias("far"), F.col("depth").alias("more"))
        new = stored(now.join(up, "root").select("id", F.col("far").alias("root"), (F.col("depth") + F.col("more")).alias("depth"), (F.col("more") > 0).alias("moved")))
        now = new.drop("moved")
        if new.where("moved").isEmpty():
            return now
        far *= 2
        if n is not None and far > 2 * n:
            return None


def reach_star(edges: DataFrame, starts: DataFrame, low: int, high: int) -> DataFrame:
    """(start, vertex, hops): walks of low..high edges."""
    level = starts.select("start", F.col("start").alias("vertex"))
    out = level.withColumn("hops", F.lit(0)) if low == 0 else None
    e = edges.select(F.col("src").alias("vertex"), "dst")
    for hops in range(1, high + 1):
        level = level.join(e, "vertex").select("start", F.col("dst").alias("vertex"))
        if hops >= low:
            found = level.withColumn("hops", F.lit(hops))
            out = found if out is None else out.unionByName(found)
    return out


def pick_starts(vertices: DataFrame, k: int, n: int) -> DataFrame:
    """k starts spread over 0..n-1 by a fixed stride, so that a database can repeat them."""
    return vertices.sparkSession.range(k).select((F.col("id") * 7919 % n).alias("start")).distinct()
