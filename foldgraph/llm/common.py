"""Helpers shared by the training-data operators: scratch tables, checked broadcasts, code shipping."""

from __future__ import annotations

import os
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import scratch as scratch_root
from ..storage import ship

__all__ = ["WORD", "boxed", "durable", "forget", "lean", "lookup", "relieve", "scratch_root", "ship", "small", "table", "unboxed"]

#: Words are maximal runs of anything but the ASCII space and the five ASCII control blanks (fixed values).
WORD = r"[^\x20\x09-\x0D]+"

#: A side of a join is broadcast only if a count shows that it has at most this many rows.
BROADCAST_ROWS = 200_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def durable(df: DataFrame) -> DataFrame:
    """``df`` written as a table in the shared folder and read again: short lineage, and it survives lost executors."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/tables/{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def forget(*tables: DataFrame) -> None:
    """Deletes tables made by ``durable`` that no later plan reads."""
    for df in tables:
        spark = df.sparkSession
        for f in {os.path.dirname(f) for f in df.inputFiles()}:
            path = spark._jvm.org.apache.hadoop.fs.Path(f)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def small(df: DataFrame, most: int = BROADCAST_ROWS) -> bool:
    """Whether ``df`` has at most ``most`` rows; call it on stored tables, as it counts."""
    return df.count() <= most


def lookup(rows: DataFrame, found: DataFrame, keys: list[str], salts: int = 32) -> DataFrame:
    """Left join of many rows to a stored table with one row a key.

    A table of checked size is broadcast.  A larger one is repeated ``salts`` times and joined on the key and a
    salt, so that a key that holds a third of all rows is spread over that many tasks.
    """
    if small(found):
        return rows.join(F.broadcast(found), keys, "left")
    salted = found.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    spread = rows.withColumn("_salt", F.pmod(F.xxhash64(*rows.columns[:1]), F.lit(salts)).cast("int"))
    return spread.join(salted, [*keys, "_salt"], "left").drop("_salt")


def boxed(keep: list[str]) -> Column:
    """The columns to keep in one struct, out of the way of an operator's own names."""
    return F.struct(*[F.col(f"`{c}`") for c in keep]).alias("_kept")


def unboxed(df: DataFrame, outputs: list[str]) -> DataFrame:
    """The kept columns and the operator's; a kept column with the name of one of the operator's gets ``_in`` behind it."""
    names = df.schema["_kept"].dataType.names
    return df.select(*[F.col("_kept").getField(n).alias(f"{n}_in" if n in outputs else n) for n in names], *outputs)


def relieve() -> None:
    """Gives memory of earlier tasks in this Python worker back to the system, kept tokenizers too."""
    import ctypes
    import gc
    import sys

    import pyarrow as pa

    if "tokenizers" in sys.modules:
        sys.modules["tokenizers"].__dict__.pop("_kept_encoders", None)
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass


def lean(run):
    """A function for mapInArrow that starts and ends with ``relieve``: one worker serves many stages of a job."""

    def leanly(batches):
        relieve()
        yield from run(batches)
        relieve()

    return leanly

