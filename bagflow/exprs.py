"""Expressions of steps: small immutable trees that become Spark columns where they are used.

An expression is compiled in a scope: the tuples of a relation, or the tuples of one of its bags. Fields are found by
name or by position. Bag expressions (project, keep, sort, dedup, top, aggregates over them) compile to functions on arrays; the
rules of `plans.rules` lift them to aggregates and windows where the bag comes from a grouping.

Null semantics are SQL's: a missing map key is null, comparisons with null are null, aggregates skip nulls, the count of
an empty bag is 0 and its other aggregates are null. Spreading an empty bag gives no tuple.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DataType, MapType, StructType


class BuildError(ValueError):
    """A step refers to what its inputs don't have."""


@dataclass(frozen=True, eq=False)
class Expr:
    def alias(self, name: str) -> Expr:
        return Alias(self, name)

    def children(self) -> tuple[Expr, ...]:
        return ()

    def rebuilt(self, f: Callable[[Expr], Expr]) -> Expr:
        """The same with f applied to each child."""
        return self

    # predicates and arithmetic
    def __and__(self, o):
        return Op("and", (self, wrap(o)))

    def __or__(self, o):
        return Op("or", (self, wrap(o)))

    def __invert__(self):
        return Op("not", (self,))

    def __gt__(self, o):
        return Op(">", (self, wrap(o)))

    def __ge__(self, o):
        return Op(">=", (self, wrap(o)))

    def __lt__(self, o):
        return Op("<", (self, wrap(o)))

    def __le__(self, o):
        return Op("<=", (self, wrap(o)))

    def __eq__(self, o):
        return Op("=", (self, wrap(o)))

    def __ne__(self, o):
        return Op("<>", (self, wrap(o)))

    __hash__ = object.__hash__

    def __add__(self, o):
        return Op("+", (self, wrap(o)))

    def __sub__(self, o):
        return Op("-", (self, wrap(o)))

    def __mul__(self, o):
        return Op("*", (self, wrap(o)))

    def __truediv__(self, o):
        return Op("/", (self, wrap(o)))

    def __mod__(self, o):
        return Op("%", (self, wrap(o)))

    # bags
    def keep(self, pred: Callable[[Item], Expr]) -> Expr:
        return BagKeep(self, pred(Item()))

    def sort(self, *keys, desc: bool = False) -> Expr:
        return BagSort(self, tuple(keys), desc)

    def dedup(self) -> Expr:
        return BagDedup(self)

    def project(self, *fields) -> Expr:
        return Proj(self, tuple(fields))

    def top(self, k: int, *by, desc: bool = True) -> Expr:
        return BagTop(self, k, tuple(by), desc)


class Item:
    """The tuple at hand inside a bag: its fields are attributes or positions."""

    def __getattr__(self, name: str) -> Expr:
        if name.startswith("__"):
            raise AttributeError(name)
        return Named(name)

    def __getitem__(self, k) -> Expr:
        return At(k) if isinstance(k, int) else Named(k)


@dataclass(frozen=True, eq=False)
class Const(Expr):
    value: Any


@dataclass(frozen=True, eq=False)
class At(Expr):
    place: int


@dataclass(frozen=True, eq=False)
class Named(Expr):
    name: str


@dataclass(frozen=True, eq=False)
class Native(Expr):
    """A Spark column over the relation's fields, for what has no node of its own."""

    make: Callable[[Callable[[str], Column]], Column]
    pushable: bool = False


@dataclass(frozen=True, eq=False)
class _One(Expr):
    of: Expr

    def children(self):
        return (self.of,)

    def rebuilt(self, f):
        return replace(self, of=f(self.of))


@dataclass(frozen=True, eq=False)
class Alias(_One):
    name: str = ""


@dataclass(frozen=True, eq=False)
class Proj(_One):
    fields: tuple = ()


@dataclass(frozen=True, eq=False)
class Entry(_One):
    key: Any = None


@dataclass(frozen=True, eq=False)
class Spread(_One):
    pass


@dataclass(frozen=True, eq=False)
class BagKeep(_One):
    pred: Expr = None


@dataclass(frozen=True, eq=False)
class BagSort(_One):
    keys: tuple = ()
    desc: bool = False


@dataclass(frozen=True, eq=False)
class BagDedup(_One):
    pass


@dataclass(frozen=True, eq=False)
class BagTop(_One):
    k: int = 1
    by: tuple = ()
    desc: bool = True


@dataclass(frozen=True, eq=False)
class BagAgg(_One):
    fn: str = "count"


@dataclass(frozen=True, eq=False)
class Everything(Expr):
    pass


@dataclass(frozen=True, eq=False)
class Op(Expr):
    op: str
    args: tuple[Expr, ...]

    def children(self):
        return self.args

    def rebuilt(self, f):
        return replace(self, args=tuple(f(a) for a in self.args))


@dataclass(frozen=True, eq=False)
class Call(Expr):
    fn: Any
    args: tuple[Expr, ...]

    def children(self):
        return self.args

    def rebuilt(self, f):
        return replace(self, args=tuple(f(a) for a in self.args))


def wrap(x) -> Expr:
    return x if isinstance(x, Expr) else Const(x)


def field_of(x) -> Expr:
    """Fields may be given by name or position without a wrapper."""
    return x if isinstance(x, Expr) else At(x) if isinstance(x, int) else Named(x)


const, at, named = Const, At, Named


def proj(bag, *fields) -> Expr:
    return Proj(field_of(bag), fields)


def entry(m, key) -> Expr:
    return Entry(field_of(m), key)


def spread(x) -> Expr:
    return Spread(field_of(x))


def everything() -> Expr:
    return Everything()


def choose(cond: Expr, yes, no) -> Expr:
    return Op("choose", (cond, wrap(yes), wrap(no)))


def call(fn, *args) -> Expr:
    return Call(fn, tuple(field_of(a) for a in args))


def _compare(op: str, kind: str):
    def make(a, b):
        return Op(op, (Op(kind, (wrap(a),)), Op(kind, (wrap(b),))))

    return make


num_eq, num_ne = _compare("=", "number"), _compare("<>", "number")
str_eq, str_ne = _compare("=", "text"), _compare("<>", "text")


def gt(a, b):
    return wrap(a) > b


def ge(a, b):
    return wrap(a) >= b


def lt(a, b):
    return wrap(a) < b


def le(a, b):
    return wrap(a) <= b


def all_of(*ps: Expr) -> Expr:
    return Op("and", ps)


def any_of(*ps: Expr) -> Expr:
    return Op("or", ps)


def negate(p: Expr) -> Expr:
    return ~p


def _aggregate(fn: str):
    return lambda bag: BagAgg(field_of(bag), fn)


bcount, bsum, bmin, bmax, bavg = map(_aggregate, ("count", "sum", "min", "max", "avg"))
bvar_pop, bvar_samp, bmedian = map(_aggregate, ("var_pop", "var_samp", "median"))
#: Aggregates with partial results; the median has none, but needs no bag either.
ALGEBRAIC = ("count", "sum", "min", "max", "avg", "var_pop", "var_samp")


@dataclass
class Scope:
    """Where names are looked up: a relation's tuples, or one bag's."""

    df: DataFrame | None
    fields: list[tuple[str, DataType]]
    aliases: dict[str, Expr] = field(default_factory=dict)
    item: Column | None = None

    @staticmethod
    def of(df: DataFrame, aliases: dict[str, Expr] | None = None) -> Scope:
        return Scope(df, [(f.name, f.dataType) for f in df.schema], aliases or {})

    def inner(self, item: Column, kind: StructType) -> Scope:
        return Scope(self.df, [(f.name, f.dataType) for f in kind], {}, item)

    def column(self, name: str) -> Column:
        return self.item.getField(name) if self.item is not None else F.col(f"`{name}`")

    def find(self, name: str) -> Column:
        if any(n == name for n, _ in self.fields):
            return self.column(name)
        if name in self.aliases:
            return compiled(self.aliases[name], self)
        raise BuildError(f"no field {name!r}; there are {[n for n, _ in self.fields]}")

    def place(self, k: int) -> Column:
        if not -len(self.fields) <= k < len(self.fields):
            raise BuildError(f"no field at {k}; there are {len(self.fields)}")
        return self.column(self.fields[k][0])

    def type_of(self, e: Expr) -> DataType:
        base = e.of if isinstance(e, Alias) else e
        if isinstance(base, Named) and (t := dict(self.fields).get(base.name)):
            return t
        if isinstance(base, At):
            return self.fields[base.place][1]
        if isinstance(base, (BagKeep, BagSort, BagDedup, BagTop)):
            return self.type_of(base.of)
        if self.item is not None or self.df is None:
            raise BuildError("give the fields of nested bags by name")
        return self.df.select(compiled(e, self).alias("x")).schema["x"].dataType

    def bag_type(self, e: Expr) -> StructType:
        t = self.type_of(e)
        if not isinstance(t, ArrayType):
            raise BuildError(f"not a bag: {t.simpleString()}")
        return t.elementType


def _members(kind: DataType, fields) -> list[str]:
    if not isinstance(kind, StructType):
        raise BuildError("a bag of atoms has no fields to project")
    out = []
    for f in fields:
        if isinstance(f, int):
            if not 0 <= f < len(kind):
                raise BuildError(f"no field at {f} in the bag")
            out.append(kind[f].name)
        elif f in kind.names:
            out.append(f)
        else:
            raise BuildError(f"no field {f!r} in the bag; there are {kind.names}")
    return out


def _atoms_of(e: Expr, s: Scope) -> Column:
    """The values that an aggregate over a bag expression reads: an array of atoms."""
    if isinstance(e, Proj) and len(e.fields) == 1:
        name = _members(s.bag_type(e.of), e.fields)[0]
        return F.transform(compiled(e.of, s), lambda x: x.getField(name))
    kind = s.bag_type(e)
    if isinstance(kind, StructType) and len(kind) == 1:
        return F.transform(compiled(e, s), lambda x: x.getField(kind[0].name))
    if isinstance(kind, StructType):
        raise BuildError("project a bag to one field before this aggregate")
    return compiled(e, s)


def _in_row(fn: str, e: Expr, s: Scope) -> Column:
    if fn == "count":
        return F.size(compiled(e, s)).cast("long")
    values = F.filter(_atoms_of(e, s), lambda x: x.isNotNull())
    if fn in ("min", "max"):
        return F.array_min(values) if fn == "min" else F.array_max(values)
    n = F.size(values)
    as_double = F.transform(values, lambda x: x.cast("double"))
    total = F.aggregate(as_double, F.lit(0.0), lambda a, x: a + x)
    if fn == "sum":
        kind = s.df.select(values.alias("x")).schema["x"].dataType.elementType.simpleString() if s.item is None else "double"
        if kind in ("tinyint", "smallint", "int", "bigint"):
            total = F.aggregate(F.transform(values, lambda x: x.cast("long")), F.lit(0).cast("long"), lambda a, x: a + x)
        elif kind.startswith("decimal"):
            total = F.aggregate(values, F.lit(0).cast("decimal(38,2)"), lambda a, x: (a + x).cast("decimal(38,2)"))
        return F.when(n > 0, total)
    if fn == "avg":
        return F.when(n > 0, total / n)
    if fn == "median":
        ordered = F.array_sort(as_double)
        mid = lambda k: F.try_element_at(ordered, k.cast("int"))
        return F.when(n > 0, (mid(F.floor((n + 1) / 2)) + mid(F.ceil((n + 1) / 2))) / 2)
    mean = total / n
    squares = F.aggregate(as_double, F.lit(0.0), lambda a, x: a + (x - mean) * (x - mean))
    return F.when(n > 0, squares / n) if fn == "var_pop" else F.when(n > 1, squares / (n - 1))


def _ordered(bag: Column, kind: StructType, keys, desc: bool) -> Column:
    names = _members(kind, keys) if keys else kind.names

    def compare(a, b):
        out = F.lit(0)
        for k in reversed(names):
            x, y = (b.getField(k), a.getField(k)) if desc else (a.getField(k), b.getField(k))
            # nulls first when ascending, last when descending
            out = F.when(x.eqNullSafe(y), out).when(x.isNull(), -1).when(y.isNull(), 1).when(x < y, -1).otherwise(1)
        return out

    return F.array_sort(bag, compare)


def compiled(e: Expr, s: Scope) -> Column:
    """The Spark column of an expression in a scope."""
    match e:
        case Const(v):
            return F.lit(v)
        case At(k):
            return s.place(k)
        case Named(n):
            return s.find(n)
        case Native(make):
            return make(s.find)
        case Alias(of, name):
            return compiled(of, s).alias(name)
        case Everything():
            return F.struct(*[s.column(n) for n, _ in s.fields])
        case Entry(of, key):
            kind = s.type_of(of)
            return F.try_element_at(compiled(of, s), F.lit(key)) if isinstance(kind, MapType) else F.try_variant_get(compiled(of, s), f"$.{key}", "string")
        case Proj(of, fields):
            kind = s.type_of(of)
            if isinstance(kind, StructType):
                names = _members(kind, fields)
                return compiled(of, s).getField(names[0]) if len(names) == 1 else F.struct(*[compiled(of, s).getField(n) for n in names])
            names = _members(kind.elementType, fields)
            return F.transform(compiled(of, s), lambda x: F.struct(*[x.getField(n).alias(n) for n in names]))
        case BagKeep(of, pred):
            kind = s.bag_type(of)
            return F.filter(compiled(of, s), lambda x: compiled(pred, s.inner(x, kind)))
        case BagSort(of, keys, desc):
            return _ordered(compiled(of, s), s.bag_type(of), keys, desc)
        case BagDedup(of):
            return F.array_distinct(compiled(of, s))
        case BagTop(of, k, by, desc):
            return F.slice(_ordered(compiled(of, s), s.bag_type(of), by, desc), 1, k)
        case BagAgg(of, fn):
            return _in_row(fn, of, s)
        case Call(fn, args):
            return fn.column(*[compiled(a, s) for a in args])
        case Spread(_):
            raise BuildError("spread stands only at the top of a generated field")
        case Op(op, args):
            return _op(op, [compiled(a, s) for a in args])
    raise BuildError(f"unknown expression {e!r}")


def _op(op: str, a: list[Column]) -> Column:
    from functools import reduce

    match op:
        case "and":
            return reduce(lambda x, y: x & y, a)
        case "or":
            return reduce(lambda x, y: x | y, a)
        case "not":
            return ~a[0]
        case "choose":
            return F.when(a[0], a[1]).otherwise(a[2])
        case "number":
            return a[0].try_cast("double")
        case "text":
            return a[0].cast("string")
        case "=":
            return a[0] == a[1]
        case "<>":
            return a[0] != a[1]
        case "/":
            return F.try_divide(a[0], a[1])
    return {">": a[0].__gt__, ">=": a[0].__ge__, "<": a[0].__lt__, "<=": a[0].__le__, "+": a[0].__add__, "-": a[0].__sub__, "*": a[0].__mul__, "%": a[0].__mod__}[op](a[1])


def walk(e: Expr):
    yield e
    for c in e.children():
        yield from walk(c)


def names_in(e: Expr) -> set[str]:
    return {x.name for x in walk(e) if isinstance(x, Named)}
