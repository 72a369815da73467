"""Functions over whole groups, and map-reduce, for what no built-in operator expresses."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.nodes import Keyed
from ..plans.lower import tagged_union
from ..relation import Relation, from_frame


def group_apply(df: DataFrame, keys: list[str], fn: Callable[[tuple, Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """A function on each group as a stream of batches, so that a group never needs to fit in memory."""

    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from fn(key, batches)

    return df.groupBy(*keys).applyInArrow(run, schema)


def cogroup_apply(keyed: list[Keyed], fn: Callable[[tuple, list[list[dict]]], Iterable[tuple]], schema: str) -> Relation:
    """A user function from k bags of one key to a bag of tuples. One exchange: inputs travel as one tagged bag.

    The bags of one key must fit in a task's memory.
    """
    from pyspark.sql.types import _parse_datatype_string

    from ..functions.registry import _arrow

    k, n = len(keyed), len(keyed[0].keys)
    rows = tagged_union(tuple(keyed))
    fields = _parse_datatype_string(schema).fields
    kinds = pa.schema([pa.field(f.name, _arrow(f.dataType)) for f in fields])

    keys = [f"__k{i}" for i in range(n)]

    def run(batches):
        """Rows come sorted by key; the bags of one key are held at a time."""
        from itertools import groupby

        tuples = (tuple(r.values()) for b in batches for r in b.to_pylist())
        out: list[tuple] = []

        def told():
            return pa.RecordBatch.from_arrays([pa.array([r[j] for r in out], f.type) for j, f in enumerate(kinds)], schema=kinds)

        for key, own in groupby(tuples, key=lambda t: t[:n]):
            bags: list[list[dict]] = [[] for _ in range(k)]
            for t in own:
                for i, item in enumerate(t[n:]):
                    if item is not None:
                        bags[i].append(item)
            out.extend(fn(key, bags))
            if len(out) >= 10_000:
                yield told()
                out = []
        yield told()

    dealt = rows.select(*keys, *[f"__b{i}" for i in range(k)]).repartition(*keys).sortWithinPartitions(*keys)
    return from_frame(dealt.mapInArrow(run, schema), "result")


def sorted_apply(df: DataFrame, keys: list[str], order: list[str], fn: Callable[[tuple, Iterator[tuple]], Iterable[tuple]], schema: str, distinct: bool = False) -> DataFrame:
    """A function on each group's bag in an order, as a stream of its tuples: (key, tuples without the key) to tuples of the schema.

    The bag is never held: groups are sorted by the platform's external sort, which spills, and pass by. With `distinct` duplicates are
    eliminated first, before the exchange and after it, so a bag of many equal tuples shrinks on the way.
    """
    from itertools import groupby

    from pyspark.sql.types import _parse_datatype_string

    from ..functions.registry import _arrow

    kinds = pa.schema([pa.field(f.name, _arrow(f.dataType)) for f in _parse_datatype_string(schema).fields])
    n = len(keys)
    rows = df.select(*keys, *[c for c in df.columns if c not in keys])
    if distinct:
        rows = rows.distinct()

    def run(batches):
        tuples = (t for b in batches for t in zip(*(c.to_pylist() for c in b.columns), strict=True))
        out: list[tuple] = []

        def told():
            return pa.RecordBatch.from_arrays([pa.array([r[j] for r in out], f.type) for j, f in enumerate(kinds)], schema=kinds)

        for key, own in groupby(tuples, key=lambda t: t[:n]):
            for row in fn(key, (t[n:] for t in own)):
                out.append(row)
                if len(out) >= 10_000:
                    yield told()
                    out = []
        yield told()

    return rows.repartition(*keys).sortWithinPartitions(*keys, *order).mapInArrow(run, schema)


COMBINED = 100_000  # keys whose values a map task holds combined; beyond, they are handed on


def map_reduce(rel: Relation, mapper, reducer, schema: str, key_type: str = "string", value_type: str = "long", combiner=None, fields: list[str] | None = None) -> Relation:
    """Map-reduce as a special case of the steps: spread the mapper's bag, group by the first field, reduce each group.

    mapper(tuple as dict) gives (key, value) pairs, reducer(key, iterator of values) gives tuples of the schema. With a
    combiner(value, value), values of a key are combined before the exchange, over a task's whole input as far as keys fit. fields: those the mapper reads (None: all).
    """
    from pyspark.sql.types import _parse_datatype_string

    from ..functions.registry import _arrow

    out_kinds = pa.schema([pa.field(f.name, _arrow(f.dataType)) for f in _parse_datatype_string(schema).fields])
    pair = pa.schema([("key", _arrow(_parse_datatype_string(key_type))), ("value", _arrow(_parse_datatype_string(value_type)))])

    def told_pairs(keys, values):
        return pa.RecordBatch.from_arrays([pa.array(keys, pair.field(0).type), pa.array(values, pair.field(1).type)], schema=pair)

    def mapped(batches):
        held: dict = {}
        for b in batches:
            if not combiner:
                pairs = [p for row in b.to_pylist() for p in mapper(row)]
                yield told_pairs([p[0] for p in pairs], [p[1] for p in pairs])
                continue
            for row in b.to_pylist():
                for key, v in mapper(row):
                    held[key] = combiner(held[key], v) if key in held else v
                if len(held) > COMBINED:
                    yield told_pairs(list(held), list(held.values()))
                    held = {}
        if held:
            yield told_pairs(list(held), list(held.values()))

    def reduced(batches):
        """Pairs come sorted by key: a key's values pass by as a stream, over batches too."""
        from itertools import groupby

        pairs = (p for b in batches for p in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True))
        rows: list[tuple] = []

        def told():
            return pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], f.type) for j, f in enumerate(out_kinds)], schema=out_kinds)

        for key, own in groupby(pairs, key=lambda p: p[0]):
            for row in reducer(key, (v for _, v in own)):
                rows.append(row)
                if len(rows) >= 10_000:
                    yield told()
                    rows = []
        yield told()

    rows = rel.to_frame().select(*fields) if fields else rel.to_frame()
    pairs = rows.mapInArrow(mapped, f"key {key_type}, value {value_type}")
    return from_frame(pairs.repartition("key").sortWithinPartitions("key").mapInArrow(reduced, schema), "reduced")


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Sums per key in two steps, for keys so hot that even their partial results should be spread."""
    part = df.groupBy(key, F.pmod(F.xxhash64(value), F.lit(salts)).alias("__salt")).agg(F.sum(value).alias("total"))
    return part.groupBy(key).agg(F.sum("total").alias("total"))
