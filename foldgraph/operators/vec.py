"""Tensor operators on vectors: DataFrames (pos, val) with pos 0..n-1.

These are the reference semantics of the engine's steps.  Prefix sums and ranks go through sums of blocks or of range partitions,
so that no window has all rows in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..storage import few, stored

BLOCK = 1 << 16


def vec(df: DataFrame, pos: str, val: str) -> DataFrame:
    return df.select(F.col(pos).cast("long").alias("pos"), F.col(val).alias("val"))


def densify(df: DataFrame, *order: str, name: str = "pos") -> DataFrame:
    """``df`` with ranks 0..n-1 in the given order, which must be total.

    Rows are range-partitioned and stored; partition sizes, a row each, are put in front of the ranks within.
    """
    dealt = stored(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_deal", F.spark_partition_id()))
    base, at = [], 0
    for deal, n in sorted(map(tuple, dealt.groupBy("_deal").count().collect())):
        base.append((deal, at))
        at += n
    starts = df.sparkSession.createDataFrame(base, "_deal int, _base long")
    own = F.row_number().over(Window.partitionBy("_deal").orderBy(*order))
    return dealt.join(F.broadcast(starts), "_deal").withColumn(name, F.col("_base") + own - 1).drop("_deal", "_base")


def arange(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("pos"), F.col("id").alias("val"))


def zeros(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("pos"), F.lit(0).cast("long").alias("val"))


def length(t: DataFrame) -> int:
    return (t.agg(F.max("pos")).first()[0] + 1) if not t.isEmpty() else 0


def gather(t: DataFrame, idx: DataFrame) -> DataFrame:
    """t[idx]: values at given places, repeats allowed."""
    return idx.select("pos", F.col("val").alias("at")).join(t.select(F.col("pos").alias("at"), "val"), "at").select("pos", "val")


def mask_select(t: DataFrame, mask: DataFrame) -> DataFrame:
    """Values where the mask holds, packed together."""
    kept = t.join(mask.where("val").select("pos"), "pos", "left_semi")
    return densify(kept.withColumnRenamed("pos", "was"), "was").select("pos", "val")


def put(t: DataFrame, idx: DataFrame, b: DataFrame) -> DataFrame:
    """t with b written at idx; of several values for one place the last counts."""
    last = idx.select("pos", F.col("val").alias("at")).join(b.select("pos", F.col("val").alias("new")), "pos").groupBy("at").agg(F.max_by("new", "pos").alias("new"))
    return t.join(last.withColumnRenamed("at", "pos"), "pos", "left").select("pos", F.coalesce("new", "val").alias("val"))


def mask_fill(t: DataFrame, mask: DataFrame, b) -> DataFrame:
    """t where the mask fails; where it holds a scalar, or for the k-th true place the k-th value of b."""
    both = t.join(mask.select("pos", F.col("val").alias("hit")), "pos")
    if not isinstance(b, DataFrame):
        return both.select("pos", F.when(F.col("hit"), F.lit(b)).otherwise(F.col("val")).alias("val"))
    order = prefix_sum(mask.select("pos", F.col("val").cast("long").alias("val")), exclusive=True).select("pos", F.col("val").alias("k"))
    new = b.select(F.col("pos").alias("k"), F.col("val").alias("new"))
    return both.join(order, "pos").join(new, "k", "left").select("pos", F.when(F.col("hit"), F.col("new")).otherwise(F.col("val")).alias("val"))


def sort_with_index(t: DataFrame, asc: bool = True) -> DataFrame:
    """(pos, val, was): values in order and the places they had; equal values keep their order."""
    key = t.select(F.col("pos").alias("was"), "val", (F.col("val") if asc else -F.col("val")).alias("_key"))
    return densify(key, "_key", "was").select("pos", "val", "was")


def unique(t: DataFrame) -> DataFrame:
    """(pos, val, n): the distinct values in order, and how often each comes."""
    return densify(t.groupBy("val").agg(F.count(F.lit(1)).alias("n")), "val").select("pos", "val", "n")


def unique_inverse(t: DataFrame) -> DataFrame:
    """For each place the number of its value among the distinct ones."""
    codes = unique(t).select(F.col("pos").alias("code"), F.col("val"))
    return t.join(codes, "val").select("pos", F.col("code").alias("val"))


def bincount(t: DataFrame) -> DataFrame:
    """How often 0..max comes, empty bins too."""
    top = t.agg(F.max("val")).first()[0]
    counts = t.groupBy("val").agg(F.count(F.lit(1)).alias("n"))
    return t.sparkSession.range((top if top is not None else -1) + 1).select(F.col("id").alias("pos")).join(counts.withColumnRenamed("val", "pos"), "pos", "left").select("pos", F.coalesce("n", F.lit(0).cast("long")).alias("val"))


def member(a: DataFrame, b: DataFrame) -> DataFrame:
    """Whether each value of a is among b's."""
    have = b.select("val").distinct().withColumn("hit", F.lit(True))
    return a.join(have, "val", "left").select("pos", F.coalesce("hit", F.lit(False)).alias("val"))


def prefix_sum(t: DataFrame, exclusive: bool = False, block: int = BLOCK) -> DataFrame:
    """Running sums over pos: within blocks, plus the running sum of the blocks' sums, which is taken the same way."""
    rows = t.withColumn("_block", F.floor(F.col("pos") / block).cast("long"))
    sums = rows.groupBy("_block").agg(F.sum("val").alias("val"))
    if few(sums, block):
        before = sums.withColumn("_before", F.coalesce(F.sum("val").over(Window.partitionBy(F.lit(0)).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    else:
        before = prefix_sum(sums.withColumnRenamed("_block", "pos"), True, block).select(F.col("pos").alias("_block"), F.col("val").alias("_before"))
    w = Window.partitionBy("_block").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1 if exclusive else 0)
    return rows.join(before.select("_block", "_before"), "_block").select("pos", (F.col("_before") + F.coalesce(F.sum("val").over(w), F.lit(0))).alias("val"))


def repeat(t: DataFrame, r) -> DataFrame:
    """Each value r times in its place; r is a number or a vector."""
    each = t.withColumn("r", F.lit(r)) if not isinstance(r, DataFrame) else t.join(r.select("pos", F.col("val").alias("r")), "pos")
    grown = each.where("r > 0").select(F.col("pos").alias("was"), "val", F.explode(F.sequence(F.lit(1).cast("long"), F.col("r").cast("long"))).alias("k"))
    return densify(grown, "was", "k").select("pos", "val", "was")


def scatter_fold(t: DataFrame, idx: DataFrame, how: str, n: int) -> DataFrame:
    """Values folded by target place (sum, mean, max or min) into a vector of length n; untouched places are 0."""
    fold = {"sum": F.sum, "mean": F.avg, "max": F.max, "min": F.min}[how]
    folded = t.join(idx.select("pos", F.col("val").alias("at")), "pos").groupBy("at").agg(fold("val").alias("val"))
    return t.sparkSession.range(n).select(F.col("id").alias("pos")).join(folded.withColumnRenamed("at", "pos"), "pos", "left").select("pos", F.coalesce("val", F.lit(0)).alias("val"))


def concat(a: DataFrame, b: DataFrame) -> DataFrame:
    n = length(a)
    return a.unionByName(b.withColumn("pos", F.col("pos") + n))


def piece(t: DataFrame, start: int, stop: int) -> DataFrame:
    return t.where((F.col("pos") >= start) & (F.col("pos") < stop)).withColumn("pos", F.col("pos") - start)


def map2(a: DataFrame, b: DataFrame, f) -> DataFrame:
    return a.join(b.select("pos", F.col("val").alias("_b")), "pos").select("pos", f(F.col("val"), F.col("_b")).alias("val"))
