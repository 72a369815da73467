"""Streams of events: the per-tuple steps as they are, grouped aggregates with watermarks, windows and sessions.

Sorting, cross products and bags of everything are refused on streams: they never end.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..exprs import BuildError
from ..plans import nodes as n
from ..relation import Relation, from_frame
from ..sources.scratch import scratch


def stream_bag(spark: SparkSession, path: str, schema: str, format: str = "parquet", name: str = "stream", files_per_batch: int = 0) -> Relation:
    """A bag that grows with the files of a folder."""
    reader = spark.readStream.format(format).schema(schema)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return from_frame(reader.load(path), name)


def checked(rel: Relation) -> DataFrame:
    for node in n.walk(rel.node):
        if isinstance(node, (n.Sort, n.Cross, n.Top)) or isinstance(node, n.Gather) and node.whole:
            raise BuildError(f"{type(node).__name__.lower()} never ends on a stream")
    return rel.to_frame()


def _timed(events: DataFrame, time: str, delay: str) -> DataFrame:
    """Watermarks need a timestamp with time zone; the tables' times are UTC."""
    return events.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, delay)


def windowed_counts(events: DataFrame, time: str, key: str, width: str, slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Counts per key and tumbling or sliding window; rows later than the watermark are dropped and counted (`late_rows`)."""
    w = F.window(time, width, slide) if slide else F.window(time, width)
    return _timed(events, time, delay).groupBy(w, key).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), key, "n")


def session_counts(events: DataFrame, time: str, key: str, gap: str, delay: str = "1 hour") -> DataFrame:
    """Events per session of a key: a session ends when no event comes within the gap."""
    return _timed(events, time, delay).groupBy(F.session_window(time, gap), key).agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), key, "n")


def joined_streams(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, within: str, delay: str = "1 hour") -> DataFrame:
    """Pairs of one key whose times are close; both sides have watermarks, so state is given up in time."""
    a = _timed(left, left_time, delay).alias("a")
    b = _timed(right, right_time, delay).alias("b")
    near = F.expr(f"b.{right_time} between a.{left_time} - interval {within} and a.{left_time} + interval {within}")
    return a.join(b, (F.col(f"a.{key}") == F.col(f"b.{key}")) & near)


def running_totals(events: DataFrame, key: str, value: str) -> DataFrame:
    """A custom stateful operator: the running count and sum per key, one row per key and batch with new events."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(k, frames, state):
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f[value].sum())
        state.update((n, total))
        yield pd.DataFrame({key: [k[0]], "n": [n], "total": [total]})

    kind = events.schema[key].dataType.simpleString()
    return events.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, n long, total double", "n long, total double", "update", GroupStateTimeout.NoTimeout)


def run_available(df: DataFrame, name: str, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """Runs a streaming query over what is there and gives its result table (in memory: for tests and small results)."""
    writer = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    writer.start().awaitTermination()
    return df.sparkSession.table(name)


def run_to_table(df: DataFrame, mode: str = "append") -> tuple[DataFrame, list]:
    """Runs a streaming query over what is there, its result as a table in the shared folder; and the query's progress reports.

    "append" and "update" keep the rows of all batches, "complete" those of the last one. A batch that is run again replaces its own files.
    """
    spark = df.sparkSession
    path, state = scratch(spark, "stream"), scratch(spark, "stream-state")

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(path if mode == "complete" else f"{path}/batch={number}")

    query = df.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).start()
    query.awaitTermination()
    made = spark.read.schema(df.schema).parquet(path)
    return made.select(*df.columns), query.recentProgress


def late_rows(progress: list) -> int:
    """Rows that came later than the watermark allowed and were dropped, as the state's metrics count them (after partial aggregation)."""
    return sum(op["numRowsDroppedByWatermark"] for p in progress for op in p["stateOperators"])
