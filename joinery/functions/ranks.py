"""Global ranks without a single-partition sort."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from joinery.functions.storage import settled


def global_rank(df: DataFrame, order: list[Column | str], name: str = "rank", keys: list[str] | None = None) -> DataFrame:
    """df with its 1-based rank by `order`, over all rows or among those of equal keys.

    Rows are dealt to ranges of (keys, order), which also splits the rows of a hot key or of one value, as long as `order` tells
    them apart. They are written once with their range's number, so that ranks stay the same if a task runs again; then
    rows are ranked within their range and shifted by the counts of earlier ranges.
    """
    keys, spark = keys or [], df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = settled(df.repartitionByRange(n, *keys, *order).withColumn("_range", F.spark_partition_id()), "ranges")
    counts = rows.groupBy(*keys, "_range").agg(F.count("*").alias("_n"))  # a row a range, and one more for each key in it
    before = Window.partitionBy(*keys).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    shifts = counts.select(*keys, "_range", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_shift"))
    within = F.row_number().over(Window.partitionBy(*keys, "_range").orderBy(*order))
    ranked = rows.withColumn("_within", within).join(shifts if keys else F.broadcast(shifts), [*keys, "_range"])
    return ranked.withColumn(name, (F.col("_shift") + F.col("_within")).cast("long")).drop("_range", "_within", "_shift")
