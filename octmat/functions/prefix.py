"""Running totals that no single task has to make alone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def prefix_sum(df: DataFrame, group: list[str], bucket: list[str], order: list[Column], value: str, out: str) -> DataFrame:
    """Adds ``out``: the sum of ``value`` up to and with each row, within ``group``.

    Rows stand in the order of the ``bucket`` columns, then of ``order``. Buckets are
    summed first (with map-side combine), their sums are added up over one row a bucket,
    and only rows of one bucket meet in a task. All columns of ``group`` and ``bucket``
    must be non-null; ``value`` is a long, so the totals are exact in any order.
    """
    keys = [*group, *bucket]
    before = Window.partitionBy(*group).orderBy(*bucket).rowsBetween(Window.unboundedPreceding, -1)
    sums = df.groupBy(*keys).agg(F.sum(value).alias("__sum"))
    sums = sums.select(*keys, F.coalesce(F.sum("__sum").over(before), F.lit(0)).alias("__before"))
    here = Window.partitionBy(*keys).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.join(sums, keys).withColumn(out, F.col("__before") + F.sum(value).over(here)).drop("__before")
