"""Programs: named steps, one transformation each, over named sources; frozen prefixes; a diagram."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame

from ..exprs import BuildError
from ..relation import CHECKED, Relation
from . import nodes as n


class Program:
    def __init__(self, **sources: Relation):
        self.sources = {k: Relation(n.Scan(r.to_frame(), k), k) for k, r in sources.items()}
        self.steps: dict[str, Callable[[dict[str, Relation]], Relation]] = {}
        self.frozen: str | None = None

    def step(self, name: str, build: Callable[[dict[str, Relation]], Relation]) -> Program:
        """build gets all relations so far by name."""
        if name in self.steps or name in self.sources:
            raise BuildError(f"{name!r} is taken")
        self.steps[name] = build
        self.relations()  # refuses what cannot be built; no job runs
        return self

    def freeze(self, name: str) -> Program:
        """The steps up to this one are done: example data of them are kept when steps are appended."""
        if name not in self.steps:
            raise BuildError(f"no step {name!r}")
        self.frozen = name
        return self

    def relations(self, sources: dict[str, DataFrame] | None = None) -> dict[str, Relation]:
        """All relations by name, over the real sources or others of the same shape."""
        env = {k: Relation(n.Scan(sources[k], k), k) if sources else r for k, r in self.sources.items()}
        token = CHECKED.set(sources is None)
        try:
            for name, build in self.steps.items():
                env[name] = build(env).named(name)
        finally:
            CHECKED.reset(token)
        return env

    def result(self) -> Relation:
        return self.relations()[list(self.steps)[-1]]

    def inputs_of(self, name: str) -> list[str]:
        """The sources and steps that a step reads."""
        env = self.relations()
        own = env[name].node
        known = {id(r.node): k for k, r in env.items() if k != name}
        found: list[str] = []

        def visit(node: n.Node, top: bool = False) -> None:
            if not top and id(node) in known:
                found.append(known[id(node)])
                return
            for i in node.inputs():
                visit(i)

        visit(own, True)
        return found

    def to_dot(self) -> str:
        lines = [f'  "{k}" [shape=box];' for k in self.sources] + [f'  "{k}";' for k in self.steps]
        lines += [f'  "{i}" -> "{k}";' for k in self.steps for i in self.inputs_of(k)]
        return "digraph program {\n" + "\n".join(lines) + "\n}"
