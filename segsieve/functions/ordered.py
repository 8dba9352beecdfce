"""Running totals over a whole table without one task that sees all rows."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def running(df: DataFrame, bucket: Column, order: list[str], totals: dict[str, str]) -> DataFrame:
    """df with, for each new column in `totals`, the sum of another over the rows before and the row itself.

    `bucket` must not fall along `order`: rows meet within a bucket, and only one sum a bucket meets the others.
    """
    marked = df.withColumn("_bucket", bucket)
    sums = marked.groupBy("_bucket").agg(*[F.sum(v).alias(f"_sum_{k}") for k, v in totals.items()])
    before = Window.orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select("_bucket", *[F.coalesce(F.sum(f"_sum_{k}").over(before), F.lit(0)).alias(f"_start_{k}") for k in totals])
    inner = Window.partitionBy("_bucket").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    out = marked.join(starts, "_bucket").withColumns({k: F.col(f"_start_{k}") + F.sum(v).over(inner) for k, v in totals.items()})
    return out.drop("_bucket", *[f"_start_{k}" for k in totals])


def hex_bucket(digest: str, digits: int = 2) -> Column:
    """The first hexadecimal digits of a digest, in its order."""
    return F.substring(digest, 1, digits)


def value_bucket(value: str, buckets: int = 256) -> Column:
    """0 to buckets, never falling as a number rises; finest around zero."""
    return F.floor((F.atan(F.col(value).cast("double")) / math.pi + 0.5) * buckets).cast("int")
