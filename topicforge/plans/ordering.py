"""Global orders without a window over all rows: rows are sorted in ranges, and what lies before a range is added to each of its rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from topicforge.plans.lineage import cut


def numbered(df: DataFrame, order: list[Column], sums: tuple[str, ...] = ()) -> DataFrame:
    """df with `row`, the number of a row in the order, from 0, and `upto_<column>`, the sum of each of `sums` up to and with the row.

    The order should tell all rows apart, so that ranges are even.  Only a row a
    range is ever summed in one task.
    """
    ranges = cut(df.orderBy(*order).withColumn("_range", F.spark_partition_id()))
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    totals = ranges.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"), *[F.sum(c).alias(f"_s{i}") for i, c in enumerate(sums)])
    base = totals.select(
        F.col("_range").alias("_of"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_n"),
        *[F.coalesce(F.sum(f"_s{i}").over(before), F.lit(0)).alias(f"_s{i}") for i in range(len(sums))],
    )
    inside = Window.partitionBy("_range").orderBy(*order)
    upto = inside.rowsBetween(Window.unboundedPreceding, 0)
    placed = ranges.withColumn("_at", F.row_number().over(inside) - 1)
    for i, c in enumerate(sums):
        placed = placed.withColumn(f"_u{i}", F.sum(c).over(upto))
    joined = placed.join(F.broadcast(base), F.col("_range") == F.col("_of"))  # a row a range
    return joined.select(*df.columns, (F.col("_n") + F.col("_at")).alias("row"), *[(F.col(f"_s{i}") + F.col(f"_u{i}")).alias(f"upto_{c}") for i, c in enumerate(sums)])


def spread(df: DataFrame) -> DataFrame:
    """df in as many partitions as there are cores, if it is smaller than one split a core would be; else as it is."""
    spark = df.sparkSession
    cores = spark.sparkContext.defaultParallelism
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return df.repartition(cores) if size < cores * (1 << 27) else df
