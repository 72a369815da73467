"""Example data for every step of a program: samples, completed where they show too little, pruned where they show too much.

1. A small sample of each source: by hash (`uniform`), or of tuples whose join keys fall in the same buckets (`key_bucket`).
2. For every class that no example tuple shows, real tuples are looked for: steps that keep tuples apart are traced to their sources,
   so a condition at a step is a filter on the base data, with a limit. Failing that, a real tuple gets a value that
   fits the step's constant (synthetic, marked as such). Classes that stay open are reported as unreachable.
3. Source tuples that coverage does not need are removed, synthetic ones first, in halves, quarters and so on.

All bags shown are what the steps give on the example sources; `verify` runs them again. Phases 1 and 2 scan base data with
pushed filters and limits, all else touches a few hundred tuples at most.
"""

from __future__ import annotations

import datetime
from collections import Counter
from decimal import Decimal
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..exprs import Alias, Const, Named, Op, Scope, compiled
from ..exprs import walk as walk_expr
from ..plans import nodes as n
from ..plans.lower import to_df
from ..plans.program import Program
from ..views import page_rank, visits
from .classes import keys_of, owned, shown
from .trace import source_rows, traced


def _frozen(v):
    if isinstance(v, dict):
        return tuple(sorted((k, _frozen(x)) for k, x in v.items()))
    if isinstance(v, (list, tuple)):
        return tuple(_frozen(x) for x in v)
    return v


class Sandbox:
    def __init__(self, program: Program, sources: dict[str, list[dict]], synthetic: list[tuple[str, dict]] | None = None):
        self.program = program
        self.sources = sources
        self.synthetic = synthetic or []
        self.unreachable: list[tuple[str, str]] = []
        self.bags: dict[str, list] = {}

    # ---- running
    def frames(self, sources: dict[str, list[dict]] | None = None) -> dict[str, DataFrame]:
        out = {}
        for name, rel in self.program.sources.items():
            real = rel.node.df
            rows = (sources or self.sources)[name]
            out[name] = self._small(real.sparkSession).createDataFrame([tuple(r[c] for c in real.columns) for r in rows], real.schema)
        return out

    def _small(self, spark: SparkSession) -> SparkSession:
        """A session of its own for a few tuples: one partition, and plans that are run as they are, without compiling them."""
        if not hasattr(self.program, "small_session"):
            small = spark.newSession()
            for k, v in {"shuffle.partitions": "1", "adaptive.enabled": "false", "codegen.wholeStage": "false", "codegen.factoryMode": "NO_CODEGEN", "session.timeZone": spark.conf.get("spark.sql.session.timeZone")}.items():
                small.conf.set(f"spark.sql.{k}", v)
            self.program.small_session = small
        return self.program.small_session

    def relations(self, sources=None):
        return self.program.relations(self.frames(sources))

    def coverage(self, sources=None, need: set | None = None) -> dict[tuple[str, str], bool]:
        """Every class of every step, and whether it is shown. With `need`, stops at the first step that lacks one of these."""
        env = self.relations(sources)
        known = {id(r.node) for r in env.values()}
        out = {(name, "a tuple"): bool((sources or self.sources)[name]) for name in self.program.sources}
        for name in self.program.steps:
            for k, node in enumerate(owned(env[name].node, known - {id(env[name].node)})):
                out |= {(name, c if k == 0 else f"{type(node).__name__.lower()}: {c}"): ok for c, ok in shown(node).items()}
            if need and any(not out.get(c) for c in need if c[0] == name):
                break
        return out

    def run(self) -> Sandbox:
        self.bags = {name: r.collect_rows() for name, r in self.relations().items()}
        return self

    def verify(self) -> bool:
        """Each bag is exactly what its step gives on the example sources."""
        again = {name: r.collect_rows() for name, r in self.relations().items()}
        return all(Counter(map(_frozen, again[k])) == Counter(map(_frozen, self.bags[k])) for k in again)

    # ---- showing
    def show(self) -> str:
        env = self.relations()
        parts = []
        for name, rows in self.bags.items():
            columns = env[name].to_frame().columns
            lines = ["| " + " | ".join(columns) + " |", "|" + "---|" * len(columns)]
            lines += ["| " + " | ".join(str(v) for v in r) + " |" for r in rows]
            parts.append(f"### {name}\n{env[name].schema_text()}\n" + "\n".join(lines))
        return "\n\n".join(parts)

    to_markdown = show

    def report(self, spark: SparkSession) -> DataFrame:
        covered = self.coverage()
        rows = [(name, len(self.bags[name]), sum(k[0] == name for k in covered), sum(ok for k, ok in covered.items() if k[0] == name)) for name in self.bags]
        return spark.createDataFrame(rows, "step string, n_tuples long, n_classes long, n_covered long")

    def update(self, program: Program) -> Sandbox:
        """The program has changed: the sources stay, what is missing is completed. Bags of a frozen prefix are kept as they are."""
        kept = {k: v for k, v in self.bags.items() if program.frozen and k in _prefix(program)}
        new = Sandbox(program, {k: list(v) for k, v in self.sources.items()}, list(self.synthetic))
        new = complete(new).run()
        if kept and all(Counter(map(_frozen, new.bags[k])) == Counter(map(_frozen, v)) for k, v in kept.items()):
            new.bags |= kept
        return new

    # ---- scores
    def realism(self) -> float:
        total = sum(len(v) for v in self.sources.values())
        return 1 - len(self.synthetic) / total if total else 1.0

    def value_realism(self) -> float:
        """Share of the values of synthetic tuples that their columns really hold."""
        cells = [(s, c, v) for s, r in self.synthetic for c, v in r.items()]
        if not cells:
            return 1.0
        real = sum(bool(self.program.sources[s].node.df.where(F.col(c).eqNullSafe(F.lit(v))).take(1)) for s, c, v in cells)
        return real / len(cells)

    def conciseness(self) -> float:
        """Classes over example tuples, per step, at most one each."""
        classes = Counter(k[0] for k in self.coverage())
        return sum(min(1.0, classes[k] / max(1, len(v))) for k, v in self.bags.items()) / max(1, len(self.bags))

    def completeness(self) -> float:
        per: dict[str, list[bool]] = {}
        for (step, _), ok in self.coverage().items():
            per.setdefault(step, []).append(ok)
        return sum(sum(v) / len(v) for v in per.values()) / max(1, len(per))

    def consistency(self) -> float:
        again = {name: r.collect_rows() for name, r in self.relations().items()}
        same = [Counter(map(_frozen, again[k])) == Counter(map(_frozen, self.bags[k])) for k in again]
        return sum(same) / max(1, len(same))


def _prefix(program: Program) -> list[str]:
    names = list(program.steps)
    return [*program.sources, *names[: names.index(program.frozen) + 1]]


# ---- phase 1

def seed_sample(df: DataFrame, k: int, seed: int) -> list[dict]:
    """k tuples by a hash of all fields, the same for the same seed."""
    return [r.asDict() for r in df.orderBy(F.xxhash64(F.lit(seed), *df.columns), *df.columns).limit(k).collect()]


def key_bucket_sample(df: DataFrame, keys: list[str], k: int, buckets: int, bucket: int, seed: int) -> list[dict]:
    """Tuples whose keys hash into one bucket: inputs sampled by the same bucket of the same keys meet."""
    return seed_sample(df.where(F.pmod(F.xxhash64(*[F.col(c).cast("string") for c in keys]), F.lit(buckets)) == bucket), k, seed)


def naive_sandbox(program: Program, fraction: float, seed: int) -> Sandbox:
    """Baseline: independent samples of the sources, nothing completed."""
    own = {k: [r.asDict() for r in rel.node.df.sample(fraction, seed=seed + i).collect()] for i, (k, rel) in enumerate(program.sources.items())}
    return Sandbox(program, own).run()


# ---- phase 2

def _merged(sources: dict[str, list[dict]], more: dict[str, list[dict]]) -> dict[str, list[dict]]:
    out = {k: list(v) for k, v in sources.items()}
    for k, rows in more.items():
        have = {_frozen(r) for r in out[k]}
        for r in rows:
            if _frozen(r) not in have:
                out[k].append(r)
                have.add(_frozen(r))
    return out


def _matching(df: DataFrame, keys, values: list[tuple], inside: bool = True) -> DataFrame:
    s = Scope.of(df)
    key = [compiled(e, s) for e in keys]
    if not values:
        return df.limit(0) if inside else df
    one = [reduce(lambda x, y: x & y, [k.eqNullSafe(F.lit(v)) for k, v in zip(key, t, strict=True)]) for t in values]
    hit = reduce(lambda x, y: x | y, one)
    return df.where(hit if inside else ~hit)


def _offers(real: n.Node, example: n.Node, what: str):
    """Real source tuples that may show a class of a step, nearest first."""
    match real:
        case n.Keep(child, pred):
            base = traced(child)
            wanted = what.endswith("passes")
            if base is not None:
                s = Scope.of(base)
                p = compiled(pred, s)
                yield source_rows(base.where(p if wanted else ~F.coalesce(p, F.lit(False))), 1)
                return
            group = next((x for x in n.walk(child) if isinstance(x, (n.Gather, n.Aggregate))), None)
            inner = traced(group.keyed[0].node) if group is not None and len(group.keyed) == 1 else None
            if inner is None:
                return
            groups = to_df(real) if wanted else to_df(child).exceptAll(to_df(real))
            for g in groups.limit(4).collect():  # a passing (failing) group, with more and more of its tuples
                for m in (2, 5, 12, 40, 200):
                    yield source_rows(_matching(inner, group.keyed[0].keys, [(g[0],)]), m)
        case n.Equi(keyed) | n.Gather(keyed) | n.Aggregate(keyed):
            here = [sorted(set(keys_of(k)), key=str)[:20] for k in example.keyed]
            bases = [traced(k.node) for k in keyed]
            if any(b is None for b in bases):
                return
            if "group of two" in what:
                yield source_rows(_matching(bases[0], keyed[0].keys, here[0]), 3)
            elif "two groups" in what:
                yield source_rows(_matching(bases[0], keyed[0].keys, here[0], inside=False), 1)
            elif "match" in what and "un" not in what or "in all inputs" in what:
                for i, b in enumerate(bases):
                    for j in range(len(bases)):
                        if i != j:
                            yield source_rows(_matching(b, keyed[i].keys, here[j]), 2)
            else:
                for b, k in zip(bases, keyed, strict=True):
                    every = sorted({t for h in here for t in h}, key=str)
                    yield source_rows(_matching(b, k.keys, every, inside=False), 1)
        case _:
            for x in real.inputs():
                base = traced(x)
                if base is not None:
                    yield source_rows(base, 2)


def _invented(real: n.Node, what: str):
    """(source, tuple): a real tuple with a value on the other side of the constant that a filter compares with."""
    if not isinstance(real, n.Keep):
        return
    base = traced(real.child)
    if base is None:
        return
    for e in walk_expr(real.pred):
        if not (isinstance(e, Op) and e.op in ("=", "<>", "<", "<=", ">", ">=")):
            continue
        sides = [a.of if isinstance(a, Alias) else a for a in e.args]
        sides = [s.args[0] if isinstance(s, Op) and s.op in ("number", "text") else s for s in sides]
        if not (isinstance(sides[0], Named) and isinstance(sides[1], Const)):
            continue
        v = sides[1].value
        for new in _around(v):
            for name, rows in source_rows(base, 1).items():
                for r in rows:
                    if sides[0].name in r:
                        yield name, r | {sides[0].name: new}


def _around(v):
    if isinstance(v, bool) or v is None:
        return [not v]
    if isinstance(v, (int, float, Decimal)):
        return [v, v + 1, v - 1]
    if isinstance(v, str):
        return [v, v + "x"]
    if isinstance(v, (datetime.date, datetime.datetime)):
        return [v, v + datetime.timedelta(days=1), v - datetime.timedelta(days=1)]
    return []


def complete(box: Sandbox, max_rounds: int = 10) -> Sandbox:
    tried: set[tuple[str, str]] = set()
    for _ in range(max_rounds):
        covered = box.coverage()
        gaps = [k for k, ok in covered.items() if not ok and k not in tried]
        if not gaps:
            break
        step, what = gaps[0]
        real, here = box.program.relations(), box.relations()
        number = _node_number(box, step, what)
        real_node, here_node = (list(owned(env[step].node, {id(r.node) for k, r in env.items() if k != step}))[number] for env in (real, here))
        for more in _offers(real_node, here_node, what):
            trial = _merged(box.sources, more)
            if trial != box.sources and box.coverage(trial, {(step, what)}).get((step, what)):
                box.sources = trial
                break
        else:
            for name, row in _invented(real_node, what):
                trial = _merged(box.sources, {name: [row]})
                if box.coverage(trial).get((step, what)):
                    box.sources = trial
                    box.synthetic.append((name, row))
                    break
            else:
                tried.add((step, what))
    box.unreachable = sorted(tried)
    return box


def _node_number(box: Sandbox, step: str, what: str) -> int:
    if ": " not in what:
        return 0
    kind = what.split(":")[0]
    env = box.relations()
    nodes = list(owned(env[step].node, {id(r.node) for k, r in env.items() if k != step}))
    return next(i for i, x in enumerate(nodes) if i and type(x).__name__.lower() == kind)


# ---- phase 3

def prune(box: Sandbox) -> Sandbox:
    """Removes source tuples in ever smaller portions as long as coverage stays; synthetic ones first."""
    need = {k for k, ok in box.coverage().items() if ok}
    made = {(s, _frozen(r)) for s, r in box.synthetic}
    for name in sorted(box.sources, key=lambda k: -len(box.sources[k])):
        rows = sorted(box.sources[name], key=lambda r: (name, _frozen(r)) not in made)
        size = max(1, len(rows) // 2)
        while rows and size:
            k = 0
            while k < len(rows):
                trial = rows[:k] + rows[k + size :]
                sources = box.sources | {name: trial}
                cov = box.coverage(sources, need)
                if all(cov.get(c) for c in need):
                    rows = trial
                    box.sources = sources
                else:
                    k += size
            size //= 2
    box.synthetic = [(s, r) for s, r in box.synthetic if any(_frozen(r) == _frozen(x) for x in box.sources[s])]
    return box


def sandbox(program: Program, k: int = 5, seed: int = 0, strategy: str = "uniform", max_rounds: int = 10, keys: dict[str, list[str]] | None = None) -> Sandbox:
    if strategy == "key_bucket":
        own = {name: key_bucket_sample(r.node.df, (keys or {}).get(name) or r.node.df.columns[:1], k, 16, seed % 16, seed) for name, r in program.sources.items()}
    else:
        own = {name: seed_sample(r.node.df, k, seed) for name, r in program.sources.items()}
    return prune(complete(Sandbox(program, own), max_rounds)).run()


def surfers(spark: SparkSession, sf_dir: str) -> Program:
    """The program of high-rank surfers, step by step."""
    from ..exprs import bcount, bsum, call, named, proj
    from ..relation import equi
    from ..workloads import _canonical

    p = Program(visits=visits(spark, sf_dir), pages=page_rank(spark, sf_dir))
    p.step("clean", lambda e: e["visits"].each("user", call(_canonical, "url").alias("url"), "page_id"))
    p.step("met", lambda e: equi(e["clean"].by("url", "page_id"), e["pages"].by("url", "page_id")))
    p.step("sums", lambda e: e["met"].bundle("user").each("group", n=bcount("met"), tenths=bsum(proj("met", "rank_tenths"))))
    p.step("high", lambda e: e["sums"].keep(named("tenths") * 2 > named("n") * 10))
    return p
