"""Dense ranks and running sums over a whole table without a window over one partition."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strandex.plans.scratch import written


def running_total(df: DataFrame, order: list[Column], value: Column, name: str) -> DataFrame:
    """df with the sum of value over its rows up to each one, in the given total order.

    Rows are range-partitioned and summed inside their partition; one sum a partition goes to the driver and comes back as a
    table of offsets that is broadcast: a row a partition.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    parts = df.withColumn("_v", value.cast("long")).repartitionByRange(n, *order).withColumn("_part", F.spark_partition_id())
    parts = written(parts, "ranked")
    sums = sorted((r[0], r[1] or 0) for r in parts.groupBy("_part").agg(F.sum("_v")).collect())
    offset, offsets = 0, []
    for part, total in sums:
        offsets.append((part, offset))
        offset += total
    before = spark.createDataFrame(offsets, "_part int, _before long")
    inside = F.sum("_v").over(Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))
    out = parts.withColumn("_inside", inside).join(F.broadcast(before), "_part")
    return out.withColumn(name, F.col("_inside") + F.col("_before")).select(*df.columns, name)


def global_rank(df: DataFrame, order: list[Column], name: str, keep: list[str | Column] | None = None) -> DataFrame:
    """df, or its columns or expressions `keep`, with its place, from 1, in the given total order.

    Rows are range-partitioned and sorted once; what is written has no columns that only the order needs."""
    spark, keep = df.sparkSession, keep or df.columns
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    inside = F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1) + 1
    parts = df.repartitionByRange(n, *order).sortWithinPartitions(*order).select(*keep, F.spark_partition_id().alias("_part"), inside.alias("_inside"))
    parts = written(parts, "ranked")
    offset, offsets = 0, []
    for part, size in sorted(parts.groupBy("_part").agg(F.max("_inside")).collect()):
        offsets.append((part, offset))
        offset += size
    before = spark.createDataFrame(offsets, "_part int, _before long")
    return parts.join(F.broadcast(before), "_part").select(*parts.columns[:-2], (F.col("_inside") + F.col("_before")).alias(name))
