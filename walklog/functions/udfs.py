"""Python functions for what expressions can't say: Arrow-batched scalars and aggregates, a table function of neighbours."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType


@F.pandas_udf(LongType())
def third(keys: pd.Series) -> pd.Series:
    """The parent of a part key."""
    return keys // 3


@F.pandas_udf(DoubleType())
def spread(values: pd.Series) -> float:
    """Largest minus smallest."""
    return float(values.max() - values.min()) if len(values) else 0.0


@F.udtf(returnType=StructType([StructField("child", LongType())]))
class Children:
    """The keys whose third a key is."""

    def eval(self, key: int) -> Iterator[tuple[int]]:
        for k in range(3 * key, 3 * key + 3):
            if k > 0:
                yield (k,)


def register_udfs(spark: SparkSession) -> None:
    spark.udf.register("third", third)
    spark.udtf.register("children", Children)
