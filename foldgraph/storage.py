"""Where intermediate tables live: the folder that the cluster shares, or a local one only where none is named."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import zipfile
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

#: A side is broadcast only if a count shows that it has at most so many rows.
BROADCAST_ROWS = 500_000


def scratch(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``.  On a cluster it must be set, as executors share no local folder."""
    sc = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None)
    if not root:
        found = sc._jsc.sc().getCheckpointDir()
        root = found.get() if found.isDefined() else None
    if not root:
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        root = f"file://{tempfile.mkdtemp(prefix='scratch-')}"
        sc.setCheckpointDir(root)
    return root.rstrip("/")


def own_folder(spark: SparkSession) -> str:
    """Where this application's tables lie, apart from those of others."""
    return f"{scratch(spark)}/graph/{spark.sparkContext.applicationId}"


def clear(spark: SparkSession) -> None:
    """Deletes all tables that this application has stored; results that still read them must have been written before."""
    path = spark._jvm.org.apache.hadoop.fs.Path(own_folder(spark))
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    for key in [k for k in _KEPT if k[0] == spark.sparkContext.applicationId]:
        del _KEPT[key]


def stored(df: DataFrame) -> DataFrame:
    """``df`` written to the shared folder and read again: its row ids can't change, and its lineage is one scan."""
    spark = df.sparkSession
    path = f"{own_folder(spark)}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Tables made once in an application: (application, folder, name, stamp of the tables they come from) to (path, schema).
_KEPT: dict[tuple, tuple] = {}


def stamp(spark: SparkSession, paths: list[str]) -> tuple:
    """Names, sizes and times of the files of some tables: it changes when they do."""
    out = []
    for p in paths:
        path = spark._jvm.org.apache.hadoop.fs.Path(p)
        fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        out += [(f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in fs.listStatus(path)]
    return tuple(sorted(out))


def kept(spark: SparkSession, sf_dir: str, tables: tuple[str, ...], name: str, make: Callable[[], DataFrame]) -> DataFrame:
    """``make()``, derived from some tables of a folder: written on its first use in an application, and only read after."""
    key = (spark.sparkContext.applicationId, sf_dir, name, stamp(spark, [f"{sf_dir}/{t}.parquet" for t in tables]))
    if key not in _KEPT:
        df = make()
        path = f"{own_folder(spark)}/{uuid.uuid4().hex}"
        df.write.parquet(path)
        _KEPT[key] = path, df.schema
    path, schema = _KEPT[key]
    return spark.read.schema(schema).parquet(path)


def few(df: DataFrame, most: int = BROADCAST_ROWS) -> bool:
    """Whether ``df`` has at most ``most`` rows; call it on stored tables, as it counts."""
    return df.count() <= most


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors, once for each application, where their path lacks it."""
    root = Path(__file__).resolve().parents[1]
    sc = spark.sparkContext
    if str(root) in os.environ.get("PYTHONPATH", "").split(os.pathsep) or getattr(sc, "_foldgraph_sent", False):
        return
    sc._foldgraph_sent = True
    out = f"{tempfile.mkdtemp(prefix='code-')}/foldgraph_package.zip"
    with zipfile.ZipFile(out, "w") as z:
        for p in (root / "foldgraph").rglob("*.py"):
            z.write(p, str(p.relative_to(root)))
    sc.addPyFile(out)
