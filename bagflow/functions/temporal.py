"""Comparison of two periods by co-group, and sessions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def period_change(counts: DataFrame) -> DataFrame:
    """What changed between two periods, per row of (.., n_before, n_after): growth, the change of its rank by count, its part of the distance of the two
    distributions (as an integer cross difference), and the total variation distance of the whole.

    Ranks come from the counts of counts: a window over the distinct counts, of which there are few, and a join by count.
    """
    totals = counts.agg(F.sum("n_before").alias("t_before"), F.sum("n_after").alias("t_after"))
    rows = counts.crossJoin(F.broadcast(totals))  # totals are one row
    rows = rows.withColumn("cross_shift", F.abs(F.col("n_before") * F.col("t_after") - F.col("n_after") * F.col("t_before")))
    whole = rows.agg(F.round(F.sum("cross_shift") / F.max(2 * F.col("t_before") * F.col("t_after")), 9).alias("distance"))

    def ranks(of: str, name: str) -> DataFrame:
        above = Window.orderBy(F.desc(of)).rowsBetween(Window.unboundedPreceding, -1)
        return counts.groupBy(of).agg(F.count("*").alias("__c")).select(of, (1 + F.coalesce(F.sum("__c").over(above), F.lit(0))).alias(name))

    out = rows.join(ranks("n_before", "r_before"), "n_before").join(ranks("n_after", "r_after"), "n_after").crossJoin(F.broadcast(whole))
    kept = [c for c in counts.columns if c not in ("n_before", "n_after")]
    return out.select(*kept, "n_before", "n_after", (F.col("n_after") - F.col("n_before")).alias("growth"), (F.col("r_before") - F.col("r_after")).alias("rank_change"), "cross_shift", "distance")


def sessions(events: DataFrame, user: str, time: str, tie: str, gap_seconds: int) -> DataFrame:
    """events with their session's number: a session ends where the gap to the next event is greater than the limit.

    One exchange and one sort per user; both windows share them.
    """
    w = Window.partitionBy(user).orderBy(time, tie)
    us = F.unix_micros(F.col(time).cast("timestamp"))
    new = F.when(us - F.lag(us).over(w) > gap_seconds * 1_000_000, 1).otherwise(0)
    return events.withColumn("__new", new).withColumn("session", F.sum("__new").over(w)).drop("__new")


def session_lengths(events: DataFrame, user: str, time: str, tie: str, gap_seconds: int) -> DataFrame:
    numbered = sessions(events, user, time, tie, gap_seconds)
    us = F.unix_micros(F.col(time).cast("timestamp"))
    return numbered.groupBy(user, "session").agg(F.count("*").alias("n_events"), (F.max(us) - F.min(us)).alias("micros"), F.count_if(F.col("event_type") == "click").alias("clicks"))
