"""Row numbers and running sums over a whole frame, without gathering it in one task.

Rows are dealt by ranges of the order, numbered within their range, and each range is moved on by the
sizes of the ranges before it; only one number a range is gathered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.scratch import written


def numbered(df: DataFrame, order: list[Column], number: str, running: dict[str, str] | None = None) -> DataFrame:
    """``df`` with its row numbers from 1 in ``order``, and running sums: new column -> column summed.

    Rows that ``order`` leaves equal are numbered in any order.
    """
    running = running or {}
    dealt = written(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()), "ranges")
    sizes = dealt.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"), *[F.sum(c).alias(f"_sum_{k}") for k, c in running.items()])
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    past = lambda c: F.coalesce(F.sum(c).over(before), F.lit(0))
    moved = sizes.select("_range", past("_n").alias("_n"), *[past(f"_sum_{k}").alias(f"_sum_{k}") for k in running])
    within = Window.partitionBy("_range").orderBy(*order)
    upto = within.rowsBetween(Window.unboundedPreceding, 0)
    local = dealt.withColumn(number, F.row_number().over(within)).select("*", *[F.sum(c).over(upto).alias(k) for k, c in running.items()])
    whole = local.join(F.broadcast(moved), "_range")
    return whole.select(*df.columns, (F.col(number) + F.col("_n")).cast("long").alias(number), *[(F.col(k) + F.col(f"_sum_{k}")).alias(k) for k in running])
