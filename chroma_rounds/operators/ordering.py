"""Positions and prefix sums without a window over all rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chroma_rounds.plans.store import stored


def _dealt(df: DataFrame, order: list) -> DataFrame:
    """Rows range-partitioned and stored with their partition: range bounds are sampled, so they must not be drawn twice."""
    keys = [F.col(c) if isinstance(c, str) else c for c in order]
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return stored(df.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_part", F.spark_partition_id()), "ordered")


def prefix_sums(df: DataFrame, order: list, value: str, out: str) -> DataFrame:
    """``out``: the sum of ``value`` over the rows before each by ``order``.

    Each partition adds up its own rows; only one sum a partition meets the others.
    """
    keys: list[Column] = [F.col(c) if isinstance(c, str) else c for c in order]
    dealt = _dealt(df, order)
    sums = dealt.groupBy("_part").agg(F.sum(value).alias("_sum"))
    before = sums.select("_part", F.coalesce(F.sum("_sum").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    own = F.sum(value).over(Window.partitionBy("_part").orderBy(*keys).rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col(value)
    return dealt.withColumn("_own", own).join(F.broadcast(before), "_part").withColumn(out, F.col("_own") + F.col("_before")).drop("_part", "_own", "_before")


def positions(df: DataFrame, order: list, out: str) -> DataFrame:
    """``out``: the number of rows before each by ``order``."""
    return prefix_sums(df.withColumn("_one", F.lit(1).cast("long")), order, "_one", out).drop("_one")
