"""Mixing of sources to target weights by temperature.

1. Tokens (words between white space) are counted per source, over whole texts and all documents; texts are read
   for that once, and a slim table of hashes and counts is all that planning works on.
2. The shares are raised to an exponent between 0 (all sources alike) and 1 (as they are) and normalised. The exponent
   is found by bisection, to meet a target entropy or a limit on how often a source repeats. Every step
   evaluates a grid of exponents in one aggregation over the sources, so that the table of sources, which may be
   long, never goes to the driver, and a few passes give the precision of many halvings.
3. The weights become budgets of tokens, and these are realised as permutations of blocks. A document belongs
   to a block of its source by a keyed hash; a source has about tokens / `block_tokens` blocks. In each epoch the blocks
   of a source are ordered anew, by a keyed hash of epoch and block (`mix_order`; `positions` counts the places). Whole epochs take
   every block once, and the last epoch takes blocks in order until the budget is met. Only the block on which it ends is
   cut, document by document, in the order of a keyed hash.

The cut of a source is one place in its order, so a document needs no more than its source's row to know how often it is used: texts
are never shuffled. Places are found by sums over ranges of the hash, then within one range, so no task holds all
blocks of a source that has a third of all documents.

budget: a number of tokens, or "cover", the least total under which no source loses a document (the source that is
thinned most gets exactly one epoch).

Defined cases: a null source is a source of its own; documents without tokens follow their block but take no budget; a
source without tokens gets one epoch; an empty table gives an empty result; repeated rows are separate documents, and those alike in all
columns are used alike (a cut among them overshoots by their tokens); extra columns stay, whatever their names, but that `mix` replaces those that are
called as its own results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import _shared

GRID = 32
PASSES = 4


def tokens(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def sizes(docs: DataFrame) -> DataFrame:
    """(source, tokens, docs) per source; combined before the shuffle, so a hot source is no burden."""
    return docs.groupBy("source").agg(F.sum("tokens").alias("tokens"), F.count("*").alias("docs"))


def entropy_of(per_source: DataFrame, exponents: list[float], total: float) -> list[float]:
    """The entropy (nats) of the weights under each exponent: one aggregation."""
    share = F.col("tokens") / F.lit(float(total))
    cells = []
    for i, a in enumerate(exponents):
        w = F.pow(share, F.lit(a))
        cells += [F.sum(w).alias(f"z{i}"), F.sum(w * F.log(w)).alias(f"s{i}")]
    r = per_source.where("tokens > 0").agg(*cells).first()
    import math

    return [math.log(r[f"z{i}"]) - r[f"s{i}"] / r[f"z{i}"] for i in range(len(exponents))]


def exponent_for_entropy(per_source: DataFrame, target: float, total: float) -> float:
    """The largest exponent in [0, 1] whose entropy is at least the target; 0 if none is."""
    lo, hi = 0.0, 1.0
    for _ in range(PASSES):
        grid = [lo + (hi - lo) * k / GRID for k in range(GRID + 1)]
        found = entropy_of(per_source, grid, total)
        meets = [k for k, h in enumerate(found) if h >= target]
        if not meets:
            return 0.0
        k = max(meets)
        if k == GRID:
            return grid[GRID]
        lo, hi = grid[k], grid[k + 1]
    return lo


def exponent_for_repeats(per_source: DataFrame, limit: float, budget: float | str, total: float) -> float:
    """The smallest exponent in [0, 1] under which no source repeats more than `limit` times; 1 if none does.

    Epochs of a source are budget * weight / tokens, which is largest for the smallest source.
    """
    r = per_source.where("tokens > 0").agg(F.min("tokens"), F.max("tokens")).first()
    small, large = float(r[0]), float(r[1])

    def repeats(exponents: list[float]) -> list[float]:
        if budget == "cover":
            return [(large / small) ** (1 - a) for a in exponents]
        share = F.col("tokens") / F.lit(float(total))
        z = per_source.where("tokens > 0").agg(*[F.sum(F.pow(share, F.lit(a))).alias(f"z{i}") for i, a in enumerate(exponents)]).first()
        return [budget * (small / total) ** a / z[i] / small for i, a in enumerate(exponents)]

    lo, hi = 0.0, 1.0
    for _ in range(PASSES):
        grid = [lo + (hi - lo) * k / GRID for k in range(GRID + 1)]
        meets = [k for k, x in enumerate(repeats(grid)) if x <= limit]
        if not meets:
            return 1.0
        k = min(meets)
        if k == 0:
            return grid[0]
        lo, hi = grid[k - 1], grid[k]
    return hi


def weights(per_source: DataFrame, exponent: float, budget: float | str, total: float) -> DataFrame:
    """per_source with weight, budget (tokens) and epochs."""
    r = per_source.where("tokens > 0").agg(F.sum(F.pow(F.col("tokens") / F.lit(float(total)), F.lit(exponent))), F.max("tokens")).first()
    z, large = r[0] or 1.0, float(r[1] or 0)
    all_tokens = float(budget) if budget != "cover" else (large / ((large / total) ** exponent / z) if large else 0.0)
    weight = F.when(F.col("tokens") > 0, F.pow(F.col("tokens") / F.lit(float(total)), F.lit(exponent)) / F.lit(z)).otherwise(0.0)
    # a budget within a hair of whole epochs is whole epochs
    epochs = F.when(F.col("tokens") > 0, F.lit(all_tokens) * weight / F.col("tokens")).otherwise(1.0)
    near = F.round(epochs)
    epochs = F.when((F.abs(epochs - near) < 1e-9) & (near >= 1), near).otherwise(epochs)
    return per_source.select("source", "tokens", "docs", weight.alias("weight"), epochs.alias("epochs"))


def _order(seed: int, *cols) -> Column:
    return F.xxhash64(F.lit(seed), *cols)


def _ranged(order: Column) -> Column:
    """One of 4096 ranges of a 64-bit hash, in its order."""
    return F.shiftright(order, 52)


def _same(a: str, b: str) -> Column:
    return F.col(a).eqNullSafe(F.col(b))


def _cuts(slim: DataFrame, planned: DataFrame, seed: int) -> DataFrame:
    """(source, cut_order, cut_block, cut_place, cut_doc): where the last epoch of each source ends; no row where it ends with a whole one.

    slim: (source, doc, tokens, block); planned: (source, tokens, whole, part).
    """
    open_ = planned.where("part >= 1e-12").select(F.col("source").alias("s"), "whole", (F.col("part") * F.col("tokens")).alias("rest"))
    sizes_ = slim.groupBy("source", "block").agg(F.sum("tokens").alias("size"))
    blocks = sizes_.join(open_, _same("source", "s")).drop("s").withColumn("order", _order(seed + 1, F.col("whole") + 1, F.col("block")))
    blocks = _shared.written(blocks.withColumn("range", _ranged(F.col("order"))), "blocks")
    over = Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    ranges = blocks.groupBy("source", "range").agg(F.sum("size").alias("sum"), F.first("rest").alias("rest"))
    ranges = ranges.withColumn("before", F.coalesce(F.sum("sum").over(over), F.lit(0))).where("before <= rest and rest < before + sum")
    met = blocks.join(ranges.select(F.col("source").alias("s"), F.col("range").alias("r"), "before"), _same("source", "s") & (F.col("range") == F.col("r"))).drop("s", "r")
    over = Window.partitionBy("source").orderBy("order", "block").rowsBetween(Window.unboundedPreceding, -1)
    met = met.withColumn("before", F.col("before") + F.coalesce(F.sum("size").over(over), F.lit(0))).where("before <= rest and rest < before + size")
    cut = met.select("source", "order", "block", (F.col("rest") - F.col("before")).alias("room"))
    own = slim.join(cut.select(F.col("source").alias("s"), F.col("block").alias("b"), "room"), _same("source", "s") & (F.col("block") == F.col("b"))).drop("s", "b")
    alike = own.groupBy("source", "doc").agg(F.sum("tokens").alias("tokens"), F.first("room").alias("room")).withColumn("place", _order(seed + 2, F.col("doc")))
    over = Window.partitionBy("source").orderBy("place", "doc").rowsBetween(Window.unboundedPreceding, -1)
    taken = alike.withColumn("before", F.coalesce(F.sum("tokens").over(over), F.lit(0))).where("before < room")
    last = taken.groupBy(F.col("source").alias("s")).agg(F.max(F.struct("place", "doc")).alias("last"))
    return cut.join(last, _same("source", "s"), "left").select(
        "source", F.col("order").alias("cut_order"), F.col("block").alias("cut_block"), F.col("last.place").alias("cut_place"), F.col("last.doc").alias("cut_doc")
    )


def _used(docs: DataFrame, target_entropy, repeat_limit, budget, block_tokens: int, seed: int, text_col: str, source_col: str, with_text: bool, rounds: float = 1.0):
    """(uses, plan). uses: the columns of docs as c0, c1, ... (without the text if asked), source, tokens, block, epoch and order, a row per use."""
    columns = docs.columns
    named = docs.toDF(*[f"c{i}" for i in range(len(columns))])
    at = {c: f"c{i}" for i, c in enumerate(columns)}
    hashed = [f.name for f in named.schema if not any(k in f.dataType.simpleString() for k in ("map<", "variant"))]
    carried = [c for c in named.columns if c != at[text_col]]
    text = F.col(at[text_col])
    rows = named.select(*named.columns, F.col(at[source_col]).alias("source"), tokens(text).alias("tokens"), _order(seed, *hashed).alias("doc"))
    slim = _shared.written(rows.select(*([] if with_text else carried), "source", "tokens", "doc"), "slim")
    per_source = _shared.written(sizes(slim.select("source", "tokens")), "sources")
    total = per_source.agg(F.sum("tokens")).first()[0] or 0
    budget = rounds * total if budget is None else budget
    exponent = 1.0
    if total:
        if target_entropy is not None:
            exponent = exponent_for_entropy(per_source, target_entropy, total)
        if repeat_limit is not None:
            floor = exponent_for_repeats(per_source, repeat_limit, budget, total)
            exponent = max(exponent, floor) if target_entropy is not None else floor
    planned = weights(per_source, exponent, budget, max(total, 1))
    planned = planned.withColumn("whole", F.floor("epochs")).withColumn("part", F.col("epochs") - F.col("whole")).withColumn("blocks", 1 + F.floor(F.col("tokens") / block_tokens))

    def blocked(df: DataFrame) -> DataFrame:
        of = planned.select(F.col("source").alias("s"), "blocks")
        return df.join(of, _same("source", "s"), "left").drop("s").withColumn("block", F.pmod("doc", "blocks"))

    cuts = _cuts(blocked(slim.select("source", "doc", "tokens")), planned, seed).withColumnRenamed("source", "cs")
    plan = _shared.written(planned.join(cuts, _same("source", "cs"), "left").drop("cs"), "plan")
    own = plan.select(F.col("source").alias("s"), "whole", "blocks", "cut_order", "cut_block", "cut_place", "cut_doc")
    placed = (rows if with_text else slim).join(own, _same("source", "s"), "left").drop("s").withColumn("block", F.pmod("doc", "blocks"))
    order, place = _order(seed + 1, F.col("whole") + 1, F.col("block")), _order(seed + 2, F.col("doc"))
    there = (order == F.col("cut_order")) & (F.col("block") == F.col("cut_block"))
    sooner = (order < F.col("cut_order")) | ((order == F.col("cut_order")) & (F.col("block") < F.col("cut_block")))
    first = (place < F.col("cut_place")) | ((place == F.col("cut_place")) & (F.col("doc") <= F.col("cut_doc")))
    extra = F.coalesce(sooner | (there & first), F.lit(False)).cast("int")
    uses = placed.withColumn("uses", (F.col("whole") + extra).cast("int")).where("uses > 0")
    uses = uses.withColumn("epoch", F.explode(F.sequence(F.lit(1), F.col("uses"))))
    uses = uses.withColumn("order", _order(seed + 1, F.col("epoch").cast("long"), F.col("block")))
    return uses.select(*(named.columns if with_text else carried), "source", "tokens", "block", "epoch", "order"), plan


def mix(
    docs: DataFrame,
    target_entropy: float | None = None,
    repeat_limit: float | None = None,
    budget: float | str | None = None,
    block_tokens: int = 100_000,
    seed: int = 17,
    text_col: str = "text",
    source_col: str = "source",
    with_text: bool = True,
    rounds: float = 1.0,
) -> tuple[DataFrame, DataFrame]:
    """(docs with mix_tokens, mix_epoch, mix_block and mix_order, a row per use of a document; the sources with their weights).

    With a target entropy the exponent is the largest that meets it, with a repeat limit it is at least the least
    that keeps to it. budget None: `rounds` times as many tokens as there are. A source's uses, sorted by mix_epoch and mix_order, are its
    permutations of blocks. Without the text nothing is read from docs but once.
    """
    uses, plan = _used(docs, target_entropy, repeat_limit, budget, block_tokens, seed, text_col, source_col, with_text, rounds)
    own = {"mix_tokens": "tokens", "mix_epoch": "epoch", "mix_block": "block", "mix_order": "order"}
    kept = [F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns) if c.lower() not in own and (with_text or c != text_col)]
    return uses.select(*kept, *[F.col(v).alias(k) for k, v in own.items()]), plan


def positions(uses: DataFrame) -> DataFrame:
    """(source, epoch, block, position): the place of each block in its source's permutation of the epoch, from 1.

    Counted per range of the order, then within ranges, so that a source of very many blocks is spread over tasks.
    uses: (source, epoch, block, order).
    """
    blocks = uses.select("source", "epoch", "block", "order").distinct().withColumn("range", _ranged(F.col("order")))
    blocks = _shared.written(blocks, "blocks")
    over = Window.partitionBy("source", "epoch").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    counts = blocks.groupBy("source", "epoch", "range").agg(F.count("*").alias("n")).withColumn("before", F.coalesce(F.sum("n").over(over), F.lit(0)))
    counts = counts.select(F.col("source").alias("s"), F.col("epoch").alias("e"), F.col("range").alias("r"), "before")
    met = blocks.join(counts, _same("source", "s") & (F.col("epoch") == F.col("e")) & (F.col("range") == F.col("r")))
    inside = F.row_number().over(Window.partitionBy("source", "epoch", "range").orderBy("order", "block"))
    return met.select("source", "epoch", "block", (F.col("before") + inside).alias("position"))


def op6_source_mixing(spark, sf_dir: str, repeat_limit: float = 1.05, rounds: float = 1.0, block_tokens: int = 100_000) -> DataFrame:
    """Each use of a document in the mixture, with its block's place in the source's permutation of the epoch.

    Sources move towards even weights as far as none is used more than `repeat_limit` times; the budget is `rounds` times all tokens.
    The defaults leave nearly all documents at one use; the registered query is `several_epochs`.
    """
    docs = _shared.table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    taken, _ = mix(docs, repeat_limit=repeat_limit, block_tokens=block_tokens, with_text=False, rounds=rounds)
    uses = taken.select("doc_id", "source", F.col("mix_tokens").alias("n_tokens"), F.col("mix_epoch").alias("epoch"), F.col("mix_block").alias("block"), F.col("mix_order").alias("order"))
    places = positions(uses).select(F.col("source").alias("s"), F.col("epoch").alias("e"), F.col("block").alias("b"), "position")
    out = uses.join(places, _same("source", "s") & (F.col("epoch") == F.col("e")) & (F.col("block") == F.col("b")), "left")
    return out.select("doc_id", "source", "n_tokens", "epoch", "block", "position")


def several_epochs(spark, sf_dir: str) -> DataFrame:
    """`op6_source_mixing` over 2.5 times all tokens, none used more than 2.625 times, in blocks of 2,000 tokens.

    The limit is as near to the mean as at one epoch, so it binds likewise; whole epochs come before the one that is cut.
    """
    return op6_source_mixing(spark, sf_dir, repeat_limit=2.625, rounds=2.5, block_tokens=2_000)


def mixed(docs: DataFrame, repeat_limit: float = 1.5) -> DataFrame:
    """docs with small sources repeated: every document stays at least once, none comes more than twice."""
    uses, _ = _used(docs, None, repeat_limit, "cover", 100_000, 17, "text", "source", True)
    return uses.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)])
