"""User functions: one kind for filtering, grouping, joining and generating, with nested arguments and results.

cost: "native" (a function of Spark columns, which Catalyst sees through), "vector" (pandas series in Arrow batches) or
"row" (plain Python, last resort). `deterministic` and `raises` tell the rules whether calls may be moved.
"""

from __future__ import annotations

import json
import subprocess
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import _parse_datatype_string


@dataclass(frozen=True)
class UserFn:
    name: str
    body: Callable
    returns: str
    cost: str = "native"
    deterministic: bool = True
    raises: bool = True

    def column(self, *args: Column) -> Column:
        if self.cost == "native":
            return self.body(*args)
        made = F.pandas_udf(self.body, self.returns) if self.cost == "vector" else F.udf(self.body, self.returns)
        return (made if self.deterministic else made.asNondeterministic())(*args)

    def __call__(self, *args):
        from ..exprs import call

        return call(self, *args)


def fn(returns: str = "string", cost: str = "row", deterministic: bool = True, raises: bool = True):
    """Decorator that makes a user function of a Python function."""
    return lambda body: UserFn(body.__name__, body, returns, cost, deterministic, raises)


_known: dict[str, UserFn] = {}


def add(name: str, f: UserFn) -> UserFn:
    """Share a function under a name; another one of that name is refused."""
    if _known.setdefault(name, f) is not f:
        raise ValueError(f"{name!r} is taken")
    return f


def get(name: str) -> UserFn:
    return _known[name]


def linked(spark: SparkSession) -> list[str]:
    """Makes the shared row functions callable from SQL text."""
    for name, f in _known.items():
        if f.cost == "row":
            spark.udf.register(name, f.body, f.returns)
    return sorted(n for n, f in _known.items() if f.cost == "row")


@dataclass(frozen=True)
class Algebraic:
    """An aggregate with leaf, intermediate and final parts, evaluated in two tiers.

    initial and final work on Python values, combine on two states; zero is the state of an empty bag. Partial states are
    made per partition before the shuffle; a key's states, one per partition at most, meet afterwards.
    """

    zero: Callable
    initial: Callable
    combine: Callable
    final: Callable
    state_schema: str
    returns: str

    def over(self, df: DataFrame, key: str, value: str, name: str = "value") -> DataFrame:
        kind = df.schema[key].dataType.simpleString()
        states = df.select(F.col(key).alias("key"), F.col(value).alias("value")).mapInArrow(self._partial, f"key {kind}, state string")
        dealt = states.repartition("key").sortWithinPartitions("key")
        value = _arrow(_parse_datatype_string(self.returns))
        return dealt.mapInArrow(lambda batches: self._merged(batches, value), f"key {kind}, value {self.returns}").select(F.col("key").alias(key), F.col("value").alias(name))

    def _partial(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        most = 100_000  # states held at once; beyond, they are handed on early and combined later
        states: dict = {}

        def told():
            return pa.RecordBatch.from_arrays([pa.array(list(states), kind), pa.array([json.dumps(s) for s in states.values()])], ["key", "state"])

        kind = None
        for b in batches:
            kind = b.schema.field(0).type
            for k, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                old = states.get(k)
                states[k] = self.initial(v) if old is None else self.combine(old, self.initial(v))
            if len(states) > most:
                yield told()
                states.clear()
        if states:
            yield told()

    def _merged(self, batches: Iterator[pa.RecordBatch], value: pa.DataType) -> Iterator[pa.RecordBatch]:
        """States come sorted by key, and a key's states pass by as a stream."""
        from itertools import groupby

        kind = None
        out: list[tuple] = []

        def pairs():
            nonlocal kind
            for b in batches:
                kind = b.schema.field(0).type
                yield from zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)

        def told():
            return pa.RecordBatch.from_arrays([pa.array([k for k, _ in out], kind), pa.array([v for _, v in out], value)], ["key", "value"])

        for k, own in groupby(pairs(), key=lambda p: p[0]):
            state = self.zero()
            for _, s in own:
                state = self.combine(state, json.loads(s))
            out.append((k, self.final(state)))
            if len(out) >= 10_000:
                yield told()
                out = []
        if out:
            yield told()


@dataclass(frozen=True)
class AlgebraicColumns:
    """An algebraic aggregate in columns: leaves are built-in aggregates of the value, by name, and final combines them.

    The platform evaluates the leaves partially before the exchange and merges them after it, in compiled code.
    """

    leaves: Callable[[Column], dict[str, Column]]
    final: Callable[..., Column]

    def over(self, df: DataFrame, key: str, value: str, name: str = "value") -> DataFrame:
        leaves = self.leaves(F.col(value))
        grouped = df.groupBy(key).agg(*[c.alias(f"__{k}") for k, c in leaves.items()])
        return grouped.select(key, self.final(**{k: F.col(f"__{k}") for k in leaves}).alias(name))


def external_fn(command: list[str], df: DataFrame, schema: str, ok: tuple[int, ...] = (0,)) -> DataFrame:
    """df through an external process, one per partition: JSON lines in, JSON lines of the schema out, both streamed.

    A partition whose process ends with a status not in `ok` fails.
    """
    out_type = pa.schema([pa.field(f.name, _arrow(f.dataType)) for f in _parse_datatype_string(schema)])

    def run(batches):
        from threading import Thread

        process = subprocess.Popen(command, stdin=subprocess.PIPE, stdout=subprocess.PIPE, text=True)
        failed: list[BaseException] = []

        def feed():
            try:
                with process.stdin as to:
                    for b in batches:
                        to.writelines(json.dumps(r, default=str) + "\n" for r in b.to_pylist())
            except BrokenPipeError:  # it has read enough
                pass
            except BaseException as e:
                failed.append(e)

        feeder = Thread(target=feed)
        feeder.start()
        part = []
        for line in process.stdout:
            part.append(json.loads(line))
            if len(part) == 10_000:
                yield pa.RecordBatch.from_pylist(part, out_type)
                part = []
        feeder.join()
        if failed:
            raise failed[0]
        if process.wait() not in ok:
            raise RuntimeError(f"{command[0]} ended with status {process.returncode}")
        if part:
            yield pa.RecordBatch.from_pylist(part, out_type)

    return df.mapInArrow(run, schema)


def _arrow(t):
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(t)
