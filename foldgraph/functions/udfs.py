"""Python functions of every kind that Spark runs; the built-in functions are preferred wherever they can say the same."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql.functions import pandas_udf, udf, udtf
from pyspark.sql.types import DoubleType, LongType, StructType


@udf(LongType())
def digit_sum(x):
    return None if x is None else sum(map(int, str(abs(x))))


@pandas_udf(DoubleType())
def scaled(v: pd.Series) -> pd.Series:
    return (v * 1.1).round(4)


@pandas_udf(DoubleType())
def geo_mean(v: pd.Series) -> float:
    import numpy as np

    return float(np.exp(np.log(v).mean())) if len(v) else None


def top_two(part: pd.DataFrame) -> pd.DataFrame:
    return part.sort_values(["o_totalprice", "o_orderkey"], ascending=[False, True]).head(2)[["o_custkey", "o_orderkey"]]


def count_both(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame({"k": [key[0]], "n_orders": [len(a)], "n_events": [len(b)]})


def even_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    import pyarrow.compute as pc

    for b in batches:
        yield b.filter(pc.equal(pc.bit_wise_and(b.column("o_orderkey"), 1), 0))


def arrow_plus():
    """An Arrow-native scalar function, where this Spark has them."""
    from pyspark.sql.functions import arrow_udf

    @arrow_udf("long")
    def plus_one(v: pa.Array) -> pa.Array:
        import pyarrow.compute as pc

        return pc.add(v, 1)

    return plus_one


@udtf(returnType=StructType().add("n", LongType()))
class Countdown:
    def eval(self, k: int):
        for x in range(k or 0, 0, -1):
            yield (x,)


def register(spark) -> None:
    spark.udtf.register("countdown", Countdown)
    spark.udf.register("digit_sum", digit_sum)


__all__ = ["Countdown", "arrow_plus", "count_both", "digit_sum", "even_rows", "geo_mean", "register", "scaled", "top_two"]
