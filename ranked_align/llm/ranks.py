"""Running sums over huge strata without a window over a whole stratum.

A stratum's order is cut into buckets by a prefix of its sort key. Sums of the buckets are small and
are run over; the running sum inside a bucket is a window over that bucket alone. So a stratum with
a third of all rows is spread over its buckets.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def running(df: DataFrame, narrow: DataFrame, strata: list[str], bucket: str, order: list[Column], value: Column, before: str, total: str) -> DataFrame:
    """df with `before`, the sum of value over earlier rows of its stratum, and `total`, over all its rows.

    narrow: the rows of df again (or a projection of it) with strata, bucket and what value needs,
    for the sums of the buckets. Strata and bucket must not be null.
    """
    sums = narrow.groupBy(*strata, bucket).agg(F.sum(value).alias("_sum"))
    over = Window.partitionBy(*strata)
    ahead = over.orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select(*strata, bucket, F.coalesce(F.sum("_sum").over(ahead), F.lit(0)).alias("_base"), F.sum("_sum").over(over).alias(total))
    inside = Window.partitionBy(*strata, bucket).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    joined = df.join(sums, [*strata, bucket])
    return joined.withColumn(before, F.col("_base") + F.coalesce(F.sum(value).over(inside), F.lit(0))).drop("_base")
