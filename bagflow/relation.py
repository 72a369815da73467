"""The handle that users build programs with. A relation is a plan; nothing runs before a sink asks for it."""

from __future__ import annotations

from collections.abc import Callable
from contextvars import ContextVar

from pyspark.sql import DataFrame

from .exprs import Alias, BuildError, Expr, Item, Scope, Spread, compiled, field_of
from .plans import nodes as n
from .plans.lower import to_df
from .plans.rules import rewrite


#: False while a program whose steps have been checked is built again over other data.
CHECKED: ContextVar[bool] = ContextVar("checked", default=True)


class Relation:
    def __init__(self, node: n.Node, name: str = "input", mode: str = "safe"):
        self.node, self.name, self.mode = node, name, mode

    # ---- plumbing
    def _then(self, node: n.Node) -> Relation:
        return Relation(node, self.name, self.mode)

    def named(self, name: str) -> Relation:
        """The name under which its bag appears in a co-group."""
        return Relation(self.node, name, self.mode)

    def optimize(self, mode: str) -> Relation:
        """"off": steps run as written; "safe" (default); "all"."""
        return Relation(self.node, self.name, mode)

    def to_frame(self) -> DataFrame:
        return to_df(rewrite(self.node, self.mode))

    def schema_text(self) -> str:
        """The schema of this step, nested; no job runs."""
        return to_df(self.node).schema.treeString()

    def collect_rows(self) -> list:
        return self.to_frame().collect()

    def write_bag(self, path: str, using=None, format: str = "tsv", mode: str = "errorifexists", flatten: str | None = None) -> None:
        from .sources.writers import write

        write(self.to_frame(), path, using, format, mode, flatten)

    def _check(self, *exprs: Expr) -> None:
        """Fields that don't exist are refused when the step is built."""
        if not CHECKED.get():
            return
        df = to_df(self.node)
        scope = Scope.of(df, n.aliases(self.node))
        for e in exprs:
            base = e.of if isinstance(e, Alias) else e
            compiled(base.of if isinstance(base, Spread) else base, scope)

    # ---- per tuple
    def each(self, *exprs, **named_exprs) -> Relation:
        """A tuple of generated fields for every tuple; `spread` fields open bags and tuples."""
        out = tuple(field_of(e) for e in exprs) + tuple(Alias(field_of(e), k) for k, e in named_exprs.items())
        if not out:
            raise BuildError("nothing to generate")
        self._check(*out)
        return self._then(n.Each(self.node, out))

    def each_nested(self, build: Callable[[Item], list[Expr]]) -> Relation:
        """As `each`, from a function that gets the tuple: its bags can be kept, sorted and deduplicated first."""
        return self.each(*build(Item()))

    def keep(self, pred: Expr) -> Relation:
        self._check(pred)
        return self._then(n.Keep(self.node, pred))

    # ---- groups
    def by(self, *keys) -> n.Keyed:
        if not keys:
            raise BuildError("a grouping needs a key; use bundle_all for one group")
        own = tuple(field_of(k) for k in keys)
        self._check(*own)
        return n.Keyed(self.node, own, self.name)

    def bundle(self, *keys) -> Relation:
        """Per key one tuple: `group`, and the bag of tuples under the relation's name."""
        return gather(self.by(*keys), mode=self.mode)

    def bundle_all(self, allow_giant: bool = False) -> Relation:
        """Everything in one group. Its bag is only built on request; aggregates of it need no bag."""
        return Whole(n.Gather(keyed=(n.Keyed(self.node, (), self.name),), whole=True), self.name, self.mode, allow_giant)

    # ---- others
    def sort(self, *keys, desc=(), explicit_ranges: int = 0) -> Relation:
        own = tuple(field_of(k) for k in keys)
        self._check(*own)
        down = tuple(desc) if isinstance(desc, (tuple, list)) else (bool(desc),) * len(own)
        return self._then(n.Sort(self.node, own, down or (False,) * len(own), explicit_ranges))

    def top(self, k: int, *keys, desc=()) -> Relation:
        own = tuple(field_of(x) for x in keys)
        self._check(*own)
        down = tuple(desc) if isinstance(desc, (tuple, list)) else (bool(desc),) * len(own)
        return self._then(n.Top(self.node, k, own, down or (False,) * len(own)))

    def dedup(self) -> Relation:
        return self._then(n.Dedup(self.node))

    def barrier(self) -> Relation:
        return self._then(n.Barrier(self.node))

    def apply(self, make: Callable[[DataFrame], DataFrame], label: str = "custom", boundaries: int = 0) -> Relation:
        """A step that is a function on DataFrames."""
        return self._then(n.Custom(self.node, make, label, boundaries))


class Whole(Relation):
    """One group of everything: refuses to build its bag unless allowed."""

    def __init__(self, node, name, mode, allow_giant):
        super().__init__(node, name, mode)
        self.allow_giant = allow_giant

    def to_frame(self) -> DataFrame:
        if not self.allow_giant:
            raise BuildError("the bag of everything would be one tuple; aggregate it, or say allow_giant=True")
        return super().to_frame()


def from_frame(df: DataFrame, name: str = "input") -> Relation:
    return Relation(n.Scan(df, name), name)


def gather(*keyed: n.Keyed, inner: tuple[bool, ...] = (), mode: str = "safe") -> Relation:
    """Co-group of k inputs: per key the group and k bags, empty where an input lacks the key, unless `inner` asks for it.

    Null keys form a group of their own.
    """
    if len({len(k.keys) for k in keyed}) != 1:
        raise BuildError("all inputs need as many keys")
    if len({k.name for k in keyed}) != len(keyed):
        raise BuildError("inputs of a co-group need names of their own; use named()")
    return Relation(n.Gather(keyed=tuple(keyed), inner=tuple(inner)), "groups", mode)


def equi(*keyed: n.Keyed, hint: str | None = None) -> Relation:
    """Equi-join: the co-group with all bags spread. Null keys meet nothing."""
    return Relation(n.Equi(keyed=tuple(keyed), hint=hint), "joined")


def union_all(*rels: Relation, ragged: str = "error") -> Relation:
    return Relation(n.Union(tuple(r.node for r in rels), ragged), "union")


def cross(*rels: Relation) -> Relation:
    return Relation(n.Cross(tuple(r.node for r in rels)), "crossed")
