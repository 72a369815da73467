"""Writing bags: tab-separated text by default, user serializers, nested and other formats. Existing data are never changed."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, MapType, StructType, VariantType

from ..exprs import BuildError


def write(df: DataFrame, path: str, using: Callable[[dict], str] | None = None, format: str = "tsv", mode: str = "errorifexists", flatten: str | None = None) -> None:
    """The only place where a program runs. using: a user serializer from a tuple (as dict) to one line."""
    if using is not None:
        def run(batches):
            for b in batches:
                yield pa.RecordBatch.from_arrays([pa.array([using(r) for r in b.to_pylist()], pa.string())], ["value"])

        df.mapInArrow(run, "value string").write.mode(mode).text(path)
        return
    if format == "nested":
        df.write.mode(mode).parquet(path)
    elif format == "tsv":
        nested = [f.name for f in df.schema if isinstance(f.dataType, (ArrayType, MapType, StructType, VariantType))]
        if nested and flatten != "json":
            raise BuildError(f"tab-separated text holds no nested fields {nested}; use format='nested', or flatten='json'")
        df = df.withColumns({c: F.to_json(c) for c in nested}) if nested else df
        df.write.mode(mode).option("sep", "\t").csv(path)
    else:
        df.write.mode(mode).format(format).save(path)
