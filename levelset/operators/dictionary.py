"""Arbitrary keys to dense ids (M27), without a global window: ranges are numbered locally and shifted by their offsets."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from levelset.checkpoints import cut


def vertex_dictionary(df: DataFrame, column: str) -> DataFrame:
    """(column, id): distinct non-null values in their order, numbered from 0."""
    values = df.select(column).where(F.col(column).isNotNull()).distinct()
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = cut(values.repartitionByRange(parts, column).sortWithinPartitions(column).withColumn("_at", F.monotonically_increasing_id()))
    part, local = F.shiftright("_at", 33), F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = placed.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))  # a row per range
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    return placed.withColumn("_part", part).join(F.broadcast(offsets), "_part").select(column, (F.col("_offset") + local).alias("id"))
