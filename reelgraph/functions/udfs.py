"""Python functions for SQL: a table function for splits, an aggregate on groups."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import LongType


@udtf(returnType="chunk_id: bigint, first_pts: bigint, frames: bigint")
class SplitPlan:
    def eval(self, n: int, fps: int, seconds: int):
        size = fps * seconds
        for chunk in range(-(-n // size)):
            yield chunk, chunk * size, min(size, n - chunk * size)


def splits_udtf(spark: SparkSession) -> None:
    spark.udtf.register("split_plan", SplitPlan)


@pandas_udf(LongType())
def bits_of_groups(bits: pd.Series) -> int:
    """Coded size of a group of pictures from its frames' sizes."""
    return int(bits.sum())
