"""Sorting in two passes, and how even its ranges are."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def sorted_by_bounds(df: DataFrame, keys: list[Column], order: list[Column], ranges: int, desc: bool = False, per_range: int = 100) -> DataFrame:
    """The two passes made explicit: quantiles of the first key from a sample, then rows dealt to ranges and sorted there.

    The sample has `per_range` keys a range, taken at random, and its bounds are a list of `ranges` values, of any type that has an order.
    Partitions follow each other in the order of the key, so files written from them do too. Null keys are in the first range, or the last one if descending.
    """
    first = keys[0]
    picked = df.select(first.alias("k")).where("k is not null").orderBy(F.rand(17)).limit(ranges * per_range)
    sample = [r[0] for r in picked.orderBy("k").collect()]
    bounds = sorted({sample[len(sample) * k // ranges] for k in range(1, ranges)}) if sample else []
    place = F.lit(0)
    for b in bounds:
        place = place + F.when(first > F.lit(b), 1).otherwise(0)
    return df.withColumn("__range", -place if desc else place).repartitionByRange(ranges, "__range").sortWithinPartitions("__range", *order).drop("__range")


def range_balance(df: DataFrame, keys: list[str], ranges: int) -> float:
    """Rows of the fullest range over the mean, after a range partitioning."""
    dealt = df.repartitionByRange(ranges, *keys).groupBy(F.spark_partition_id().alias("p")).count()
    r = dealt.agg(F.max("count"), F.sum("count")).first()
    return float(r[0]) * ranges / float(r[1]) if r[1] else 0.0


def single_reducer_sort(df: DataFrame, keys: list[str]) -> DataFrame:
    """Baseline: one task sorts everything."""
    return df.coalesce(1).sortWithinPartitions(*keys)
