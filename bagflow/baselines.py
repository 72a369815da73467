"""What the methods are compared with, runnable: each gives the same answers as the method it stands against."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.groups import map_reduce
from .operators.ordering import single_reducer_sort
from .plans.program import Program
from .relation import Relation, from_frame
from .sources.scratch import scratch

__all__ = ["first_normal_form", "import_then_query", "join_then_undo", "materialize_each_stage", "materialized_groups", "opaque_map_reduce", "renest", "run_prefixes", "single_reducer_sort", "sort_inside_fn", "sql_block"]


def sql_block(spark: SparkSession, views: dict[str, DataFrame], text: str) -> DataFrame:
    """One declarative block instead of steps."""
    return spark.sql(text.format(**{k: "{" + k + "}" for k in views}), **views)


def opaque_map_reduce(rel: Relation, mapper, reducer, schema: str, **kinds) -> Relation:
    """Hand-written map-reduce: all rows go through Python twice and are shuffled whole; nothing is pruned or pushed down."""
    return map_reduce(rel, mapper, reducer, schema, **kinds)


def join_then_undo(results: DataFrame, revenue: DataFrame) -> DataFrame:
    """Revenue distribution after a join: the cross product per query is built, and the function has to see through it."""
    r = revenue.withColumn("__id", F.monotonically_increasing_id())
    left = results.withColumnRenamed("query_key", "k")
    pairs = left.join(r, left.k == r.query_key, "left")
    n = results.groupBy(F.col("query_key").alias("nk")).agg(F.count("*").alias("n"))
    sums = pairs.groupBy("k", "url", "position").agg(
        F.coalesce(F.sum(F.when(F.col("ad_slot") == "top", F.col("cents"))), F.lit(0)).alias("top"),
        F.coalesce(F.sum(F.when(F.col("ad_slot") == "side", F.col("cents"))), F.lit(0)).alias("side"),
    )
    out = sums.join(n, F.col("k") == F.col("nk"))
    share = F.floor(F.col("side") / F.col("n")) + F.when(F.col("position") <= F.col("side") % F.col("n"), 1).otherwise(0) + F.when(F.col("position") == 1, F.col("top")).otherwise(0)
    return out.select(F.col("k").alias("query_key"), "url", "position", share.cast("long").alias("cents"))


def first_normal_form(tokens: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Term occurrences as a flat pair of tables: (term, doc_id) and (term, doc_id, pos)."""
    return tokens.select("term", "doc_id").distinct(), tokens.select("term", "doc_id", "pos")


def renest(info: DataFrame, positions: DataFrame) -> DataFrame:
    """The nested index again: one join and one grouping more than storing it nested."""
    return info.join(positions, ["term", "doc_id"]).groupBy("term", "doc_id").agg(F.array_sort(F.collect_list("pos")).alias("positions"))


def materialized_groups(df: DataFrame, key: str, value: str) -> DataFrame:
    """Group bags built as arrays, then aggregated in row: all rows are shuffled and the largest group must fit in a row."""
    bags = df.groupBy(key).agg(F.collect_list(value).alias("bag"))
    return bags.select(key, F.size("bag").cast("long").alias("n"), F.aggregate("bag", F.lit(0.0), lambda a, x: a + x).alias("total"))


def materialize_each_stage(spark: SparkSession, program: Program) -> DataFrame:
    """Every step's bag written and read again: the next step is built on what was read."""
    env = dict(program.sources)
    df = None
    for name, build in program.steps.items():
        path = scratch(spark, name)
        build(env).named(name).to_frame().write.parquet(path)
        df = spark.read.parquet(path)
        env[name] = from_frame(df, name)
    return df


def sort_inside_fn(df: DataFrame, key: str, order: list[str], schema: str) -> DataFrame:
    """Groups sorted inside a user function: each group in Python memory. Its tuples come with their `place`, from 1."""

    def run(group):
        out = group.sort_values(order)
        out["place"] = range(1, len(out) + 1)
        return out

    return df.groupBy(key).applyInPandas(lambda g: run(g)[[f.split()[0] for f in schema.split(", ")]], schema)


def run_prefixes(relations: dict[str, Relation]) -> dict[str, int]:
    """The cycle of running and debugging on full data: every prefix of the program runs, its rows are counted."""
    return {name: r.to_frame().count() for name, r in relations.items()}


def import_then_query(spark: SparkSession, df: DataFrame, name: str, query) -> DataFrame:
    """Loaded into a managed table first, then queried."""
    df.write.mode("overwrite").saveAsTable(name)
    return query(from_frame(spark.table(name), name))
