"""Steps with the source tuples that each of their tuples comes from, as far as steps keep tuples apart."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..exprs import Alias, Scope, Spread, compiled
from ..plans import nodes as n
from ..plans.lower import _label

MARK = "__src_"


def traced(node: n.Node) -> DataFrame | None:
    """The step's tuples with a field `__src_<source>` per source they come from; None above groupings and the like."""
    match node:
        case n.Scan(df, name):
            return df.withColumn(MARK + name, F.struct(*[F.col(f"`{c}`") for c in df.columns]))
        case n.Keep(child, pred):
            base = traced(child)
            return None if base is None else base.where(compiled(pred, _scope(base)))
        case n.Each(child, exprs):
            base = traced(child)
            if base is None or any(isinstance(e.of if isinstance(e, Alias) else e, Spread) for e in exprs):
                return None
            s = _scope(base)
            marks = [c for c in base.columns if c.startswith(MARK)]
            return base.select(*[compiled(e.of if isinstance(e, Alias) else e, s).alias(_label(e, k)) for k, e in enumerate(exprs)], *marks)
        case n.Equi(keyed):
            sides = [traced(k.node) for k in keyed]
            if any(x is None for x in sides):
                return None
            out, seen = None, set()
            for i, (side, k) in enumerate(zip(sides, keyed, strict=True)):
                keys = [compiled(e, _scope(side)).alias(f"__k{i}_{j}") for j, e in enumerate(k.keys)]
                side = side.select(*[F.col(f"`{c}`").alias(c if c not in seen else f"{k.name}_{c}") for c in side.columns], *keys)
                seen |= set(side.columns)
                if out is None:
                    out = side
                else:
                    out = out.join(side, reduce(lambda x, y: x & y, [out[f"__k0_{j}"] == side[f"__k{i}_{j}"] for j in range(len(k.keys))]))
            return out.drop(*[c for c in out.columns if c.startswith("__k")])
    return None


def _scope(df: DataFrame) -> Scope:
    s = Scope.of(df)
    s.fields = [f for f in s.fields if not f[0].startswith(MARK)]
    return s


def sources_in(df: DataFrame) -> list[str]:
    return [c[len(MARK):] for c in df.columns if c.startswith(MARK)]


def source_rows(df: DataFrame, limit: int) -> dict[str, list[dict]]:
    """The source tuples of up to `limit` tuples."""
    names = sources_in(df)
    rows = df.select(*[MARK + x for x in names]).limit(limit).collect()
    return {x: [r[MARK + x].asDict() for r in rows if r[MARK + x] is not None] for x in names}
