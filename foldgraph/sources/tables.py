"""Reading and writing tables: Parquet, CSV and JSON with given schemas, ORC, partitioned and bucketed layouts, edge lists."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..storage import scratch


def read_table(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """A table of any supported format; text formats take a schema and never infer one unless asked to."""
    reader = spark.read.format(fmt).options(**options)
    if schema:
        reader = reader.schema(schema)
    elif fmt in ("csv", "json") and options.get("inferSchema") != "true":
        raise ValueError(f"{fmt} needs a schema")
    return reader.load(path)


def write_table(df: DataFrame, fmt: str = "parquet", path: str | None = None, partition_by: list[str] | None = None, **options) -> str:
    """Writes ``df`` and returns its path; by default into the shared scratch folder."""
    path = path or f"{scratch(df.sparkSession)}/out/{uuid.uuid4().hex}"
    writer = df.write.format(fmt).options(**options)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)
    return path


def bucketed(df: DataFrame, name: str, by: str, buckets: int) -> DataFrame:
    """A managed table bucketed and sorted by a key, so that joins on the key need no shuffle of it."""
    spark = df.sparkSession
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    df.write.bucketBy(buckets, by).sortBy(by).option("path", f"{scratch(spark)}/tables/{name}-{uuid.uuid4().hex}").saveAsTable(name)
    return spark.table(name)


class EdgeRange(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class RingReader(DataSourceReader):
    def __init__(self, n: int, parts: int):
        self.n, self.parts = n, parts

    def partitions(self):
        step = -(-self.n // self.parts) or 1
        return [EdgeRange(a, min(a + step, self.n)) for a in range(0, self.n, step)]

    def read(self, partition):
        for v in range(partition.start, partition.stop):
            yield (v, (v + 1) % self.n)


class RingSource(DataSource):
    """A generated edge list, a ring of ``n`` vertices: a small example of a source of edges with partitions of its own."""

    @classmethod
    def name(cls):
        return "ring_edges"

    def schema(self):
        return "src long, dst long"

    def reader(self, schema):
        return RingReader(int(self.options.get("n", 10)), int(self.options.get("parts", 4)))


def to_json_rows(df: DataFrame) -> DataFrame:
    """Each row as one JSON text, the form in which answers leave the engine."""
    from pyspark.sql import functions as F

    return df.select(F.to_json(F.struct(*df.columns)).alias("json"))
