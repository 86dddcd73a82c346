"""The user-function surface: Arrow and pandas functions with native twins; natives stay the default."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@pandas_udf(T.LongType())
def overlap_days(a0: pd.Series, a1: pd.Series, b0: pd.Series, b1: pd.Series) -> pd.Series:
    """Whole days that two intervals share, at least 0; intervals are given as days since the epoch."""
    return (pd.concat([a1, b1], axis=1).min(axis=1) - pd.concat([a0, b0], axis=1).max(axis=1)).clip(lower=0).astype("int64")


@pandas_udf(T.LongType())
def span_union_days(start: pd.Series, end: pd.Series) -> int:
    """Aggregate: days covered by at least one interval, ends in days since the epoch."""
    total, reach = 0, None
    for s, e in sorted(zip(start, end)):
        s = s if reach is None else max(s, reach)
        if e > s:
            total += e - s
        reach = e if reach is None else max(reach, e)
    return int(total)


@udtf(returnType=T.StructType([T.StructField("piece", T.IntegerType()), T.StructField("day_from", T.LongType()), T.StructField("day_to", T.LongType())]))
class CutInterval:
    """The pieces of an interval of days at yearly boundaries given as a comma-separated list of days."""

    def eval(self, start: int, end: int, boundaries: str) -> Iterator[tuple[int, int, int]]:
        cuts = [start, *sorted(b for b in map(int, boundaries.split(",")) if start < b < end), end]
        for i, (s, e) in enumerate(zip(cuts, cuts[1:])):
            yield i, s, e


def coalesce_group(pdf: pd.DataFrame) -> pd.DataFrame:
    """Grouped map: one key's intervals merged where they overlap or meet."""
    pdf = pdf.sort_values(["value", "day_from", "day_to"])
    out: list[list] = []
    for key, value, s, e in pdf[["key", "value", "day_from", "day_to"]].itertuples(index=False):
        if out and out[-1][1] == value and s <= out[-1][3]:
            out[-1][3] = max(out[-1][3], e)
        else:
            out.append([key, value, s, e])
    return pd.DataFrame(out, columns=["key", "value", "day_from", "day_to"])


def epoch_days(c: str):
    return F.datediff(c, F.lit("1970-01-01")).cast("long")


def in_days(ledger: DataFrame) -> DataFrame:
    return ledger.withColumn("day_from", epoch_days("sys_from")).withColumn("day_to", epoch_days("sys_to")).drop("sys_from", "sys_to")


def register(spark: SparkSession) -> None:
    spark.udf.register("overlap_days", overlap_days)
    spark.udf.register("span_union_days", span_union_days)
    spark.udtf.register("cut_interval", CutInterval)
