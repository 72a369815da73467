"""Logical steps: immutable nodes over their inputs. Building one starts no job."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame

from ..exprs import Alias, At, Expr, Named


@dataclass(frozen=True, eq=False)
class Node:
    def inputs(self) -> tuple[Node, ...]:
        return ()

    def over(self, *inputs: Node) -> Node:
        """The same step over other inputs."""
        return self


@dataclass(frozen=True, eq=False)
class Scan(Node):
    df: DataFrame
    name: str = "input"
    names: tuple[str, ...] = ()  # of a key that the first field holds as `group`


@dataclass(frozen=True, eq=False)
class _Step(Node):
    child: Node

    def inputs(self):
        return (self.child,)

    def over(self, *inputs):
        return replace(self, child=inputs[0])


@dataclass(frozen=True, eq=False)
class Each(_Step):
    exprs: tuple[Expr, ...] = ()


@dataclass(frozen=True, eq=False)
class Keep(_Step):
    pred: Expr = None


@dataclass(frozen=True, eq=False)
class Dedup(_Step):
    pass


@dataclass(frozen=True, eq=False)
class Sort(_Step):
    keys: tuple[Expr, ...] = ()
    desc: tuple[bool, ...] = ()
    explicit: int = 0  # > 0: explicit bounds for so many ranges


@dataclass(frozen=True, eq=False)
class Top(_Step):
    k: int = 1
    keys: tuple[Expr, ...] = ()
    desc: tuple[bool, ...] = ()


@dataclass(frozen=True, eq=False)
class Barrier(_Step):
    """No rule and no optimizer looks through it: what is below is written to the checkpoint folder."""


@dataclass(frozen=True, eq=False)
class Keyed:
    node: Node
    keys: tuple[Expr, ...]
    name: str


@dataclass(frozen=True, eq=False)
class _Many(Node):
    keyed: tuple[Keyed, ...] = ()

    def inputs(self):
        return tuple(k.node for k in self.keyed)

    def over(self, *inputs):
        return replace(self, keyed=tuple(replace(k, node=n) for k, n in zip(self.keyed, inputs, strict=True)))


@dataclass(frozen=True, eq=False)
class Gather(_Many):
    """Per key one tuple: the key, then a bag for each input; a key that an input lacks has an empty bag there."""

    inner: tuple[bool, ...] = ()
    only: tuple[tuple[str, ...] | None, ...] = ()  # fields of each bag that are read above (pruning), None: all
    whole: bool = False  # everything in one group


@dataclass(frozen=True, eq=False)
class Equi(_Many):
    null_safe: bool = False
    hint: str | None = None


@dataclass(frozen=True, eq=False)
class Fused:
    """An aggregate of a bag that is never built: conditions on its tuples, the field, and whether tuples count once."""

    name: str
    fn: str
    bag: int
    preds: tuple[Expr, ...] = ()
    field: str | None = None
    distinct: bool = False


@dataclass(frozen=True, eq=False)
class Aggregate(_Many):
    aggs: tuple[Fused, ...] = ()
    inner: tuple[bool, ...] = ()
    whole: bool = False


@dataclass(frozen=True, eq=False)
class TopPerGroup(Node):
    """The first k tuples of each group in an order, without groups as bags."""

    keyed: Keyed = None
    k: int = 1
    by: tuple = ()
    desc: bool = True

    def inputs(self):
        return (self.keyed.node,)

    def over(self, *inputs):
        return replace(self, keyed=replace(self.keyed, node=inputs[0]))


@dataclass(frozen=True, eq=False)
class Union(Node):
    nodes: tuple[Node, ...] = ()
    ragged: str = "error"

    def inputs(self):
        return self.nodes

    def over(self, *inputs):
        return replace(self, nodes=inputs)


@dataclass(frozen=True, eq=False)
class Cross(Node):
    nodes: tuple[Node, ...] = ()

    def inputs(self):
        return self.nodes

    def over(self, *inputs):
        return replace(self, nodes=inputs)


@dataclass(frozen=True, eq=False)
class Custom(_Step):
    """A step that is a function on DataFrames."""

    make: object = None
    label: str = "custom"
    boundaries: int = field(default=0)


def key_name(e: Expr) -> str | None:
    return e.name if isinstance(e, (Named, Alias)) else None


def aliases(node: Node) -> dict[str, Expr]:
    """Above a grouping, a single key's own name stands for the field `group`."""
    while isinstance(node, (Keep, Sort, Top, Barrier, Dedup)):
        node = node.child
    if isinstance(node, (Gather, Aggregate)) and not node.whole:
        names = {key_name(k.keys[0]) for k in node.keyed if len(k.keys) == 1}
        return {n: At(0) for n in names if n}
    if isinstance(node, Scan):
        return {n: At(0) for n in node.names}
    return {}


def walk(node: Node):
    for i in node.inputs():
        yield from walk(i)
    yield node
