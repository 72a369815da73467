"""Reading bags from files in place: tab-separated text by default, user deserializers, nested and other formats."""

from __future__ import annotations

from collections.abc import Callable, Iterable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType, _parse_datatype_string

from ..exprs import BuildError
from ..functions.registry import _arrow
from ..relation import Relation, from_frame


def _schema(fields: str) -> StructType:
    """"a, b:double, c": names with optional types, strings without."""
    out = []
    for part in fields.split(","):
        name, _, kind = part.strip().partition(":")
        out.append(StructField(name.strip(), _parse_datatype_string(kind.strip()) if kind else StringType()))
    return StructType(out)


def read_bag(spark: SparkSession, path: str, fields: str | None = None, using: Callable[[str], Iterable[tuple]] | None = None, format: str = "tsv", ragged: str = "pad", name: str = "input") -> Relation:
    """A bag from files. Nothing is read before a sink asks, but for the first line where no fields are given.

    fields: names and optional types on the fly; without, all fields are strings `_0`, `_1`, ...
    using: a user deserializer, from one line (or one file's bytes, format "binary") to tuples of the given fields.
    ragged: short lines are padded with nulls ("pad") or each line becomes an array of variants ("variant").
    """
    if using is not None:
        return from_frame(_parsed(spark, path, fields, using, format), name)
    if format == "nested":
        format = "parquet"
    if format == "tsv":
        if ragged == "variant":
            parts = F.transform(F.split("value", "\t"), lambda x: F.to_variant_object(F.array(x)))
            return from_frame(spark.read.text(path).select(parts.alias("tuple")), name)
        reader = spark.read.option("sep", "\t").option("mode", "PERMISSIVE")
        if fields:
            return from_frame(reader.schema(_schema(fields)).csv(path), name)
        df = reader.csv(path)
        return from_frame(df.toDF(*[f"_{i}" for i in range(len(df.columns))]), name)
    if format == "binary":
        format = "binaryFile"
    df = spark.read.format(format).load(path)
    return from_frame(df.toDF(*[f.name for f in _schema(fields)]) if fields else df, name)


def _parsed(spark: SparkSession, path: str, fields: str | None, using, format: str) -> DataFrame:
    if not fields:
        raise BuildError("a user deserializer needs the fields that it gives")
    schema = _schema(fields)
    kinds = pa.schema([pa.field(f.name, _arrow(f.dataType)) for f in schema])
    raw = spark.read.format("binaryFile").load(path).select("content") if format == "binary" else spark.read.text(path)

    def run(batches):
        for b in batches:
            rows = [t for x in b.column(0) for t in using(x.as_py())]
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], f.type) for j, f in enumerate(kinds)], schema=kinds)

    return raw.mapInArrow(run, schema)
