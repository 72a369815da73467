"""From logical steps to DataFrames: the only module that knows the platform."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, MapType, StructType, VariantType
from pyspark.sql.window import Window

from ..exprs import Alias, At, BuildError, Expr, Named, Proj, Scope, Spread, compiled
from ..operators.ordering import sorted_by_bounds
from ..sources.scratch import checkpoint_dir
from .nodes import Aggregate, Barrier, Cross, Custom, Dedup, Each, Equi, Fused, Gather, Keep, Keyed, Node, Sort, Scan, Top, TopPerGroup, Union, aliases
from .rules import _AllButGroup


def to_df(node: Node) -> DataFrame:
    """The DataFrame of a step. Steps never change, so each is lowered once; a barrier is written once."""
    made = node.__dict__.get("_df")
    if made is None:
        made = _lowered(node)
        object.__setattr__(node, "_df", made)
    return made


def _lowered(node: Node) -> DataFrame:
    match node:
        case Scan(df, _):
            return df
        case Each(child, exprs):
            return _each(to_df(child), exprs, aliases(child))
        case Keep(child, pred):
            df = to_df(child)
            return df.where(compiled(pred, Scope.of(df, aliases(child))))
        case Dedup(child):
            return distinct(to_df(child))
        case Sort(child, keys, desc, explicit):
            df = to_df(child)
            order = _order(df, keys, desc, aliases(child))
            return sorted_by_bounds(df, [compiled(k, Scope.of(df, aliases(child))) for k in keys], order, explicit, bool(desc and desc[0])) if explicit else df.orderBy(*order)
        case Top(child, k, keys, desc):
            df = to_df(child)
            return df.orderBy(*_order(df, keys, desc, aliases(child))).limit(k)
        case Barrier(child):
            df = to_df(child)
            checkpoint_dir(df.sparkSession)
            return df.checkpoint()
        case Gather():
            return gathered(node)
        case Aggregate():
            return _aggregated(node)
        case TopPerGroup():
            return _ranked(node)
        case Equi():
            return _joined(node)
        case Union(nodes, ragged):
            return united([to_df(n) for n in nodes], ragged)
        case Cross(nodes):
            return reduce(lambda a, b: a.crossJoin(b), _apart([to_df(n) for n in nodes]))
        case Custom(child, make):
            return make(to_df(child))
    raise BuildError(f"unknown step {node!r}")


def _order(df: DataFrame, keys, desc, names) -> list[Column]:
    s = Scope.of(df, names)
    desc = desc or (False,) * len(keys)
    return [compiled(k, s).desc() if d else compiled(k, s).asc() for k, d in zip(keys, desc, strict=True)]


def _label(e: Expr, k: int) -> str:
    if isinstance(e, (Alias, Named)):
        return e.name
    if isinstance(e, Proj) and len(e.fields) == 1 and isinstance(e.fields[0], str):
        return e.fields[0]
    return f"_{k}"


def _each(df: DataFrame, exprs, names) -> DataFrame:
    """Generated fields; bags that are spread are exploded one after the other, which gives their cross product."""
    s = Scope.of(df, names)
    plain: list[tuple[str, Column]] = []
    spreads: dict[str, object] = {}
    outputs: list[tuple[str, str]] = []
    for k, e in enumerate(exprs):
        base = e.of if isinstance(e, Alias) else e
        if isinstance(base, Spread):
            slot = f"__s{k}"
            kind = s.type_of(base.of)
            plain.append((slot, compiled(base.of, s)))
            spreads[slot] = kind
            outputs.append((slot, "spread all" if isinstance(base, _AllButGroup) else e.name if isinstance(e, Alias) else "spread"))
        else:
            slot = f"__f{k}"
            plain.append((slot, compiled(e.of if isinstance(e, Alias) else e, s)))
            outputs.append((slot, _label(e, k) if not isinstance(e, At) else s.fields[e.place][0]))
    out = df.select(*[c.alias(n) for n, c in plain])
    for slot, kind in spreads.items():
        if isinstance(kind, ArrayType):
            out = out.select(*[c for c in out.columns if c != slot], F.explode(slot).alias(slot))
        elif isinstance(kind, MapType):
            out = out.select(*[c for c in out.columns if c != slot], F.explode(slot)).withColumn(slot, F.struct("key", "value")).drop("key", "value")
    final = []
    made: set[str] = set()

    def free(name: str, bag: str) -> str:
        name = name if name not in made else f"{bag}_{name}"
        made.add(name)
        return name

    for (slot, label), e in zip(outputs, exprs, strict=True):
        base = e.of if isinstance(e, Alias) else e
        bag = base.of.name if isinstance(base, Spread) and isinstance(base.of, Named) else slot[2:]
        kind = spreads.get(slot)
        item = kind.elementType if isinstance(kind, ArrayType) else kind
        if isinstance(kind, MapType):
            final += [F.col(slot).getField(n).alias(n) for n in ("key", "value")]
        elif isinstance(item, StructType):
            final += [F.col(slot).getField(f).alias(free(f, bag)) for f in item.names]
        else:
            final.append(F.col(slot).alias(free(label if label not in ("spread", "spread all") else f"_{len(final)}", bag)))
    return out.select(*final)


def distinct(df: DataFrame) -> DataFrame:
    """Grouping by all fields. Variants have no equality, so they are grouped by their text; maps group as they are."""
    made = {f.name: F.to_json(f.name) if isinstance(f.dataType, VariantType) else F.col(f"`{f.name}`") for f in df.schema}
    out = df.select(*[c.alias(n) for n, c in made.items()]).groupBy(*[F.col(f"`{n}`") for n in made]).agg(F.lit(1).alias("__one")).drop("__one")
    return out.select(*[(F.parse_json(f.name) if isinstance(f.dataType, VariantType) else F.col(f"`{f.name}`")).alias(f.name) for f in df.schema])


def united(dfs: list[DataFrame], ragged: str) -> DataFrame:
    """Bags one after the other, duplicates kept. ragged: "error", "pad" (by name, nulls) or "variant" (each tuple as one)."""
    if ragged == "variant":
        dfs = [d.select(F.parse_json(F.to_json(F.struct("*"))).alias("tuple")) for d in dfs]
    elif ragged == "error":
        for d in dfs[1:]:
            if len(d.columns) != len(dfs[0].columns):
                raise BuildError("unlike arity; say ragged='pad' or ragged='variant'")
        dfs = [dfs[0], *(d.toDF(*dfs[0].columns) for d in dfs[1:])]
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=ragged == "pad"), dfs)


def _apart(dfs: list[DataFrame], names: list[str] | None = None) -> list[DataFrame]:
    """Fields that several inputs share get the input's number behind, all but the first."""
    seen: set[str] = set()
    out = []
    for i, d in enumerate(dfs):
        new = [c if c not in seen else f"{(names or [])[i] if names else i}_{c}" for c in d.columns]
        seen.update(new)
        out.append(d.toDF(*new))
    return out


def _keys(k: Keyed, df: DataFrame) -> list[Column]:
    s = Scope.of(df, aliases(k.node))
    return [compiled(e, s).alias(f"__k{i}") for i, e in enumerate(k.keys)]


def _group_column(k: Keyed) -> Column:
    if len(k.keys) == 1:
        return F.col("__k0").alias("group")
    names = [e.name if isinstance(e, (Named, Alias)) else f"_{i}" for i, e in enumerate(k.keys)]
    return F.struct(*[F.col(f"__k{i}").alias(n) for i, n in enumerate(names)]).alias("group")


def tagged_union(keyed: tuple[Keyed, ...], only=()) -> DataFrame:
    """All inputs in one bag: the key, and one tuple column per input, null but in the rows of that input (its tag)."""
    parts = []
    for i, k in enumerate(keyed):
        df = to_df(k.node)
        fields = only[i] if only and only[i] is not None else df.columns
        item = F.struct(*[F.col(f"`{c}`") for c in df.columns if c in fields] or [F.lit(True).alias("__is")])
        parts.append(df.select(*_keys(k, df), item.alias(f"__b{i}")))
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)


def gathered(g: Gather) -> DataFrame:
    """One exchange for any number of inputs. A bag must fit in memory: use aggregates, spreads or group functions for large ones."""
    rows = tagged_union(g.keyed, g.only)
    bags = [F.collect_list(f"__b{i}").alias(k.name) for i, k in enumerate(g.keyed)]
    if g.whole:
        return rows.agg(*bags).select(F.lit("all").alias("group"), *[k.name for k in g.keyed])
    n = len(g.keyed[0].keys)
    out = rows.groupBy(*[f"__k{i}" for i in range(n)]).agg(*bags).select(_group_column(g.keyed[0]), *[k.name for k in g.keyed])
    for k, need in zip(g.keyed, g.inner or (), strict=False):
        if need:
            out = out.where(F.size(k.name) > 0)
    return out


def _aggregated(a: Aggregate) -> DataFrame:
    """Aggregates with partial results before the exchange, conditions inside them; no bag is built."""
    if len(a.keyed) == 1:
        k = a.keyed[0]
        base = to_df(k.node)
        scope = Scope.of(base, aliases(k.node))
        rows = base.withColumns({f"__k{i}": compiled(e, scope) for i, e in enumerate(k.keys)}) if k.keys else base
        inside = [(Scope.of(base), F.lit(True))]
    else:
        rows = tagged_union(a.keyed, [_read_by(a, i) for i in range(len(a.keyed))])
        inside = [(Scope(None, [(f.name, f.dataType) for f in rows.schema[f"__b{i}"].dataType], {}, F.col(f"__b{i}")), F.col(f"__b{i}").isNotNull()) for i in range(len(a.keyed))]
    aggs = [_aggregate(f, *inside[f.bag], single=len(a.keyed) == 1) for f in a.aggs]
    needs = [F.count(F.when(inside[i][1], True)).alias(f"__n{i}") for i, need in enumerate(a.inner) if need]
    n = len(a.keyed[0].keys)
    if a.whole:
        return rows.agg(*aggs, *needs, F.count("*").alias("__any")).where("__any > 0").select(F.lit("all").alias("group"), *[f.name for f in a.aggs])
    grouped = rows.groupBy(*[f"__k{i}" for i in range(n)]).agg(*[*aggs, *needs] or [F.count("*").alias("__any")])
    for i, need in enumerate(a.inner):
        if need:
            grouped = grouped.where(F.col(f"__n{i}") > 0)
    return grouped.select(_group_column(a.keyed[0]), *[f.name for f in a.aggs])


def _read_by(a: Aggregate, bag: int) -> tuple[str, ...]:
    from ..exprs import names_in

    own = [f for f in a.aggs if f.bag == bag]
    return tuple({n for f in own for n in ([f.field] if f.field else []) + [x for p in f.preds for x in names_in(p)]})


def _aggregate(f: Fused, scope: Scope, present: Column, single: bool) -> Column:
    cond = reduce(lambda x, y: x & y, [compiled(p, scope) for p in f.preds], present)
    value = scope.find(f.field) if f.field else F.lit(True)
    if f.preds or not single:
        value = F.when(cond, value)
    made = {
        "count": lambda v: F.count_distinct(v) if f.distinct else F.count(v), "sum": F.sum, "min": F.min, "max": F.max, "avg": F.avg,
        "var_pop": F.var_pop, "var_samp": F.var_samp, "median": F.median,
    }[f.fn]
    if f.fn == "count" and f.distinct:
        # a null tuple of one field is a tuple of the bag too, so it counts once
        null_seen = F.max(F.when(cond & scope.find(f.field).isNull(), 1).otherwise(0))
        return (F.count_distinct(value) + null_seen).cast("long").alias(f.name)
    return made(value).alias(f.name)


def _ranked(t: TopPerGroup) -> DataFrame:
    df = to_df(t.keyed.node)
    key = compiled(t.keyed.keys[0], Scope.of(df, aliases(t.keyed.node)))
    order = [F.col(f"`{b}`").desc() if t.desc else F.col(f"`{b}`").asc() for b in t.by]
    rows = df.select(key.alias("group"), F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("__tuple"), *[F.col(f"`{b}`").alias(f"__o{i}") for i, b in enumerate(t.by)])
    order = [F.col(f"__o{i}").desc() if t.desc else F.col(f"__o{i}").asc() for i in range(len(t.by))]
    w = Window.partitionBy("group").orderBy(*order)
    return rows.withColumn("__r", F.row_number().over(w)).where(F.col("__r") <= t.k).select("group", "__tuple")


def _joined(e: Equi) -> DataFrame:
    """A chain of inner joins; Catalyst chooses how. Both key fields stay."""
    sides = []
    for i, k in enumerate(e.keyed):
        df = to_df(k.node)
        sides.append((df.withColumns({f"__j{i}_{n}": compiled(x, Scope.of(df, aliases(k.node))) for n, x in enumerate(k.keys)}), df.columns))
    names = [k.name for k in e.keyed]
    seen: set[str] = set()
    out, keep = None, []
    for i, (df, columns) in enumerate(sides):
        new = [c if c not in seen else f"{names[i]}_{c}" for c in columns]
        seen.update(new)
        df = df.toDF(*new, *[c for c in df.columns if c.startswith("__j")])
        keep += new
        if out is None:
            out = df
            continue
        if e.hint:
            df = df.hint(e.hint)
        pairs = [(out[f"__j0_{n}"], df[f"__j{i}_{n}"]) for n in range(len(e.keyed[0].keys))]
        cond = reduce(lambda x, y: x & y, [a.eqNullSafe(b) if e.null_safe else a == b for a, b in pairs])
        out = out.join(df, cond, "inner")
    return out.select(*[F.col(f"`{c}`") for c in keep])
