"""Tuple-at-a-time expansion, standing for the stores that walk a graph row by row: a Python table function a vertex."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import LongType, StructType

from ..storage import ship


@udtf(returnType=StructType().add("nbr", LongType()))
class Walk:
    def eval(self, near):
        for x in near or []:
            yield (x,)


def expand(ids: DataFrame, edges: DataFrame) -> DataFrame:
    """(id, nbr) for a batch of ids, one call of the function for each."""
    spark = ids.sparkSession
    ship(spark)
    spark.udtf.register("walk_neighbours", Walk)
    near = edges.groupBy(F.col("src").alias("id")).agg(F.collect_list("dst").alias("near"))
    ids.join(near, "id").createOrReplaceTempView("walk_input")
    return spark.sql("SELECT id, nbr FROM walk_input, LATERAL walk_neighbours(near)")
