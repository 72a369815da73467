"""Distribution of revenue over search results, per query: with the co-group's bags at hand, before any cross product.

The top slot's cents go to the first result, the side slots' in equal shares to all, remaining cents to the first ones.
A query without results gives nothing, one without revenue gives zeros.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.lower import tagged_union
from ..plans.nodes import Keyed


def distribute_revenue(results: Keyed, revenue: Keyed) -> DataFrame:
    """(query_key, url, position, cents). One tagged union, one exchange; no bag is built and nothing is joined.

    results: (url, position), positions from 1 without gaps. revenue: (ad_slot, cents).
    """
    rows = tagged_union((results, revenue))
    w = Window.partitionBy("__k0")
    item = F.col("__b1")
    sums = rows.select(
        F.col("__k0").alias("query_key"), F.col("__b0").alias("result"),
        F.sum(F.when(item.ad_slot == "top", item.cents).otherwise(0)).over(w).alias("top"),
        F.sum(F.when(item.ad_slot == "side", item.cents).otherwise(0)).over(w).alias("side"),
        F.count("__b0").over(w).alias("n"),
    ).where("result is not null")
    place = F.col("result.position")
    share = F.floor(F.col("side") / F.col("n")) + F.when(place <= F.col("side") % F.col("n"), 1).otherwise(0) + F.when(place == 1, F.col("top")).otherwise(0)
    return sums.select("query_key", "result.url", place.alias("position"), share.cast("long").alias("cents"))


def distribute_bags(key: tuple, bags: list[list[dict]]):
    """The same as a user function of two bags, for `cogroup_apply`."""
    results, revenue = bags
    n = len(results)
    top = sum(r["cents"] for r in revenue if r["ad_slot"] == "top")
    side = sum(r["cents"] for r in revenue if r["ad_slot"] == "side")
    for r in results:
        yield key[0], r["url"], r["position"], side // n + (r["position"] <= side % n) + top * (r["position"] == 1)
