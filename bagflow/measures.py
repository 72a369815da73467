"""Cost measures: boundaries, exchanges, shuffled rows and bytes, combiner reduction, blow-up of joins, group sizes, balance, calls."""

from __future__ import annotations

import re
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions.registry import UserFn
from .operators.ordering import range_balance
from .plans import nodes as n
from .plans.lower import to_df
from .plans.rules import rewrite
from .plans.stages import BOUNDARIES, boundaries

__all__ = ["boundaries", "calls", "combiner_ratio", "crossings", "exchanges", "group_sizes", "join_blowup", "range_balance", "ran", "shuffle_bytes", "shuffle_rows", "spill_bytes", "tag_overhead"]


def crossings(node: n.Node) -> int:
    """Tuples that cross the boundaries of a plan: the map halves of its jobs run, and what they hand on is counted."""
    return sum(to_df(rewrite(i)).count() for x in n.walk(node) if isinstance(x, (n.Sort, *BOUNDARIES)) for i in x.inputs())


def exchanges(df: DataFrame) -> int:
    """Exchange nodes of the plan before it runs; broadcasts are not counted."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|Single|Round)", text))


def ran(df: DataFrame) -> tuple[int, int]:
    """(exchange nodes of the plan that ran, tuples it gave): df runs; broadcasts and exchanges used again are not counted."""
    plan = df._jdf.queryExecution().executedPlan()
    tuples = plan.execute().count()
    return sum(x.nodeName() == "Exchange" for x in _nodes(plan)), tuples


def _nodes(plan):
    yield plan
    name = plan.getClass().getSimpleName()
    if name == "AdaptiveSparkPlanExec":
        yield from _nodes(plan.executedPlan())
        return
    if name.endswith("QueryStageExec"):
        yield from _nodes(plan.plan())
        return
    if name == "ReusedExchangeExec":
        return
    children = plan.children()
    for i in range(children.size()):
        yield from _nodes(children.apply(i))


def _metrics(df: DataFrame) -> list[tuple[str, dict[str, int]]]:
    """(operator, metrics) of a run of df, from the final adaptive plan."""
    out = []
    spent = df._jdf.queryExecution().executedPlan()
    df._jdf.collectToPython() if df.isStreaming else spent.execute().count()
    for node in _nodes(spent):
        found = {}
        it = node.metrics().iterator()
        while it.hasNext():
            pair = it.next()
            found[pair._1()] = pair._2().value()
        out.append((node.nodeName(), found))
    return out


def shuffle_bytes(df: DataFrame) -> int:
    """Bytes written to shuffles when df runs."""
    return sum(m.get("shuffleBytesWritten", 0) for name, m in _metrics(df) if name == "Exchange")


def shuffle_rows(df: DataFrame) -> int:
    return sum(m.get("shuffleRecordsWritten", 0) for name, m in _metrics(df) if name == "Exchange")


def spill_bytes(df: DataFrame) -> int:
    return sum(m.get("spillSize", 0) for _, m in _metrics(df))


def combiner_ratio(df: DataFrame, rows_in: int) -> float:
    """Rows into the exchanges over rows scanned: how much the partial aggregation leaves."""
    return shuffle_rows(df) / rows_in if rows_in else 0.0


def tag_overhead(tagged: DataFrame, plain: list[DataFrame]) -> float:
    """Bytes a row that the origin tag adds to what is shuffled."""
    rows = max(1, shuffle_rows(tagged))
    return (shuffle_bytes(tagged) - sum(shuffle_bytes(p) for p in plain)) / rows


def join_blowup(a: DataFrame, b: DataFrame, key: str) -> float:
    """Rows of the join on key over the rows of both inputs, from counts per key; the join isn't run."""
    n, m = (d.groupBy(key).count() for d in (a, b))
    joined = n.withColumnRenamed("count", "n").join(m.withColumnRenamed("count", "m"), key).agg(F.sum(F.col("n") * F.col("m"))).first()[0]
    return (joined or 0) / max(1, a.count() + b.count())


def group_sizes(df: DataFrame, key: str) -> tuple[int, float, int]:
    """(tuples of the largest group, 99th percentile, bytes of the largest group as text): whether a bag would fit in memory."""
    per = df.groupBy(key).agg(F.count("*").alias("n"), F.sum(F.octet_length(F.to_json(F.struct(*[c for c in df.columns if c != key] or [key])))).alias("bytes"))
    r = per.agg(F.max("n"), F.approx_percentile("n", 0.99), F.max("bytes")).first()
    return r[0] or 0, float(r[1] or 0), r[2] or 0


def calls(df: DataFrame, fn: UserFn):
    """(the function counting its calls, the counter). For tests: a task that runs again counts again."""
    counter = df.sparkSession.sparkContext.accumulator(0)
    body = fn.body

    def counted(*args):
        counter.add(1)
        return body(*args)

    return replace(fn, body=counted), counter
