"""Programs as text: Spark SQL's pipe syntax over named relations."""

from __future__ import annotations

from pyspark.sql import SparkSession

from .relation import Relation, from_frame


def from_pipe_sql(spark: SparkSession, text: str, inputs: dict[str, Relation]) -> Relation:
    """A relation from `FROM input |> ... |> ...`; inputs are handed in, not looked up in a catalogue."""
    return from_frame(spark.sql(text.format(**{k: "{" + k + "}" for k in inputs}), **{k: r.to_frame() for k, r in inputs.items()}), "piped")
