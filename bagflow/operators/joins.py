"""Joins that equality alone doesn't express, without nested loops over all pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def range_join(points: DataFrame, bands: DataFrame, value: str, low: str, high: str, width: int) -> DataFrame:
    """points whose value lies in [low, high): bands are cut into cells of `width`, cells are joined by equality, the rest is checked."""
    cells = F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))
    cut = bands.withColumn("__cell", F.explode(cells))
    found = points.withColumn("__cell", F.floor(F.col(value) / width)).join(cut, "__cell")
    return found.where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("__cell")


def interval_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs of one key at most `seconds` apart: time is cut into cells as long, and each right row visits the cells beside its own."""
    at = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    near = right.withColumn("__cell", F.explode(F.sequence(at(right_time) - 1, at(right_time) + 1)))
    found = left.withColumn("__cell", at(left_time)).join(near, [key, "__cell"]).drop("__cell")
    gap = F.abs(F.unix_micros(F.col(left_time).cast("timestamp")) - F.unix_micros(F.col(right_time).cast("timestamp")))
    return found.where(gap <= seconds * 1_000_000)


def as_of_join(left: DataFrame, right: DataFrame, key: str, time: str, tie: str, value: str, name: str) -> DataFrame:
    """left with the value of the key's latest earlier right row: one union, one sort, one window; no join.

    Earlier means a smaller (time, tie). Both need key, time and tie.
    """
    both = left.withColumn("__v", F.lit(None).cast(right.schema[value].dataType)).withColumn("__left", F.lit(True)).unionByName(
        right.select(key, time, tie, F.col(value).alias("__v")).withColumn("__left", F.lit(False)), allowMissingColumns=True
    )
    w = Window.partitionBy(key).orderBy(time, tie, F.col("__left").desc()).rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn(name, F.last("__v", ignorenulls=True).over(w)).where("__left").drop("__v", "__left")
