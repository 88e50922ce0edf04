"""Neighbour traversal for a batch of ids, repeats allowed, in input order; and edge tests for a batch of pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import stored
from .adjacency import BLOCK, to_offsets
from .vec import prefix_sum, unique_inverse


def counts(ids: DataFrame, clustered: DataFrame) -> DataFrame:
    """(pos, n): neighbours of each input id; ids without edges, or outside the graph, have none."""
    return ids.join(clustered.select(F.col("src").alias("val"), "deg"), "val", "left").select("pos", F.coalesce("deg", F.lit(0).cast("long")).alias("n"))


def neighbors(ids: DataFrame, clustered: DataFrame) -> DataFrame:
    """(pos, ord, nbr): each input's neighbours in order, keyed look-up among the vertices with edges."""
    return ids.join(clustered.select(F.col("src").alias("val"), "dst"), "val").select("pos", F.posexplode("dst").alias("ord", "nbr"))


def _block_row(ids: DataFrame, blocks: DataFrame, block: int):
    keyed = ids.withColumn("blk", F.floor(F.col("val") / block).cast("long")).join(blocks, "blk", "left")
    i = F.pmod("val", F.lit(block)).cast("int")
    return keyed, F.get("off", i), F.get("off", i + 1)


def counts_dense(ids: DataFrame, blocks: DataFrame, block: int = BLOCK) -> DataFrame:
    """As ``counts``, by block and place within it: no search among vertices, and no sort."""
    keyed, start, stop = _block_row(ids, blocks, block)
    return keyed.select("pos", F.coalesce(stop - start, F.lit(0)).cast("long").alias("n"))


def neighbors_dense(ids: DataFrame, blocks: DataFrame, block: int = BLOCK) -> DataFrame:
    keyed, start, stop = _block_row(ids, blocks, block)
    return keyed.where("off IS NOT NULL").select("pos", F.posexplode(F.slice("dst", start + 1, stop - start)).alias("ord", "nbr"))


def spread_positions(idx: DataFrame, deg: DataFrame) -> DataFrame:
    """(pos, ord, at): for chosen clusters the places of their elements among all elements."""
    starts = prefix_sum(deg, exclusive=True).select(F.col("pos").alias("val"), F.col("val").alias("start"))
    own = idx.join(starts, "val").join(deg.select(F.col("pos").alias("val"), F.col("val").alias("k")), "val").where("k > 0")
    return own.select("pos", "start", F.explode(F.sequence(F.lit(0).cast("long"), F.col("k") - 1)).alias("ord")).select("pos", "ord", (F.col("start") + F.col("ord")).alias("at"))


def neighbors_by_offsets(ids: DataFrame, edges: DataFrame, n: int) -> DataFrame:
    """The rejected form: offsets built anew, then element places joined to the sorted targets."""
    from .vec import densify

    offsets = to_offsets(edges, n)
    targets = densify(edges.select("src", "dst").withColumn("_", F.monotonically_increasing_id()), "src", "dst", "_").select(F.col("pos").alias("at"), F.col("dst").alias("nbr"))
    own = ids.join(offsets.select(F.col("pos").alias("val"), "start", "stop"), "val").where("stop > start")
    return own.select("pos", "start", F.explode(F.sequence("start", F.col("stop") - 1)).alias("at")).join(targets, "at").select("pos", (F.col("at") - F.col("start")).cast("int").alias("ord"), "nbr")


def composite_key(df: DataFrame, columns: list[str], ascending: list[bool] | None = None, limit: int = 1 << 31) -> DataFrame:
    """``df`` with ``key``, one integer that orders and equates rows as the tuple of columns does; the first column is the least.

    Null is below every value.  A column whose range is over ``limit`` is coded anew by the ranks of its values, and so is the
    key so far when its range is over ``limit``, so any number of columns fits.  Ranks are under the number of rows, so
    with a limit that rows may pass, their product is refused rather than let run over.
    """
    ascending = ascending or [True] * len(columns)
    df = df.select("*", *[F.col(c).cast("long").alias(f"_k{i}") for i, c in enumerate(columns)])
    span = df.agg(*[f(f"_k{i}").alias(f"{n}{i}") for i in range(len(columns)) for f, n in ((F.min, "lo"), (F.max, "hi"))]).first()

    def ranked(rows: DataFrame, column: str) -> tuple[DataFrame, int]:
        """The column replaced by its ranks from 0 on, null staying null, and how many there are."""
        values = rows.where(F.col(column).isNotNull()).select(F.col(column).alias("pos"), F.col(column).alias("val")).distinct()
        ranks = stored(unique_inverse(values).select(F.col("pos").alias(column), F.col("val").alias("_rank")))
        top = ranks.agg(F.max("_rank")).first()[0]
        return rows.join(ranks, column, "left").drop(column).withColumnRenamed("_rank", column), 0 if top is None else top + 1

    df, product = df.withColumn("key", F.lit(0).cast("long")), 1
    for i, up in enumerate(ascending):
        lo, hi = (span[f"lo{i}"] or 0), (span[f"hi{i}"] or 0)
        if hi - lo + 2 > limit:
            df, n = ranked(df, f"_k{i}")
            lo, hi = 0, max(0, n - 1)
        size = hi - lo + 2
        if product > limit or (product > 1 and product * size >= 1 << 63):
            df, product = ranked(df, "key")
        if product * size >= 1 << 63:
            raise OverflowError("the ranks of the columns pass 63 bits together; compare tuples instead")
        value = F.coalesce(F.col(f"_k{i}") - lo + 1, F.lit(0))
        df = df.withColumn("key", (F.col("key") + (value if up else size - 1 - value) * F.lit(product)).cast("long"))
        product *= size
    return df.drop(*[c for c in df.columns if c[:2] == "_k" and c[2:].isdigit()])


def edge_exists(pairs: DataFrame, edges: DataFrame, how: str = "pair") -> DataFrame:
    """``pairs`` (pos, u, v) with ``hit``: whether u-v is an edge; null ends never are."""
    if how == "cluster":
        near = edges.groupBy(F.col("src").alias("u")).agg(F.collect_set("dst").alias("_near"))
        return pairs.join(near, "u", "left").select("pos", "u", "v", F.coalesce(F.array_contains("_near", F.col("v")), F.lit(False)).alias("hit"))
    if how == "key":
        both = pairs.select("pos", "u", "v").unionByName(edges.select(F.lit(None).cast("long").alias("pos"), F.col("src").alias("u"), F.col("dst").alias("v")))
        keyed = composite_key(both, ["u", "v"])
        have = keyed.where("pos IS NULL").select("key").distinct().withColumn("_hit", F.lit(True))
        return keyed.where("pos IS NOT NULL").join(have, "key", "left").select("pos", "u", "v", (F.coalesce("_hit", F.lit(False)) & F.col("u").isNotNull() & F.col("v").isNotNull()).alias("hit"))
    have = edges.select(F.col("src").alias("u"), F.col("dst").alias("v")).distinct().withColumn("_hit", F.lit(True))
    return pairs.join(have, ["u", "v"], "left").select("pos", "u", "v", F.coalesce("_hit", F.lit(False)).alias("hit"))
