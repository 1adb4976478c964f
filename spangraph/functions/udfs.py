"""Python functions for use from DataFrames and SQL, where built-in ones won't do."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """SQL names: presence_ratio, cover_len and explode_ticks."""

    @F.pandas_udf("double")
    def presence_ratio(s: pd.Series, f: pd.Series, lo: pd.Series, hi: pd.Series) -> pd.Series:
        ticks = (f.clip(upper=hi) - s.clip(lower=lo) + 1).clip(lower=0)
        return ticks / (hi - lo + 1)

    @F.pandas_udf("long")
    def cover_len(lo: pd.Series, hi: pd.Series) -> int:
        reach, total = None, 0
        for a, b in sorted(zip(lo, hi)):
            if reach is None or a > reach:
                total, reach = total + b - a + 1, b
            elif b > reach:
                total, reach = total + b - reach, b
        return total

    @F.udtf(returnType="tick bigint")
    class ExplodeTicks:
        def eval(self, s: int, f: int) -> Iterator[tuple[int]]:
            for t in range(s, f + 1):
                yield (t,)

    spark.udf.register("presence_ratio", presence_ratio)
    spark.udf.register("cover_len", cover_len)
    spark.udtf.register("explode_ticks", ExplodeTicks)
