"""Exact top-k search by inner product: columnar branch-and-bound over dimension blocks.

Candidates are kept in blocks of rows in vertical layout: one contiguous column per dimension. For a batch of queries, partial
scores are accumulated a block of dimensions at a time. What the dimensions still to come can add is bounded by the product
of the two vectors' remaining norms (their remaining mass); a candidate whose partial score plus this bound is below
the k-th best score known is dropped for the query. Candidates that no query of the batch has any more are compacted away before the next
dimensions are read, and once few pairs survive, they alone go on, as a list. A query's threshold starts from the exact scores of the block's
candidates of largest norm, and rises with the blocks that its task has seen before.

Queries meet candidates in units of a query block and a share of the candidate blocks: query blocks are sent to their units, each candidate block to one
unit per query block, in one shuffle, and a unit's candidates pass by as a stream. Each unit hands on what may be among the k best, and a second
pass keeps the best k. Nothing is broadcast.

Scores of integer components are exact: sums stay far below 2^53, and bounds have a margin for their roundings.

Defined cases: a null vector, and one with null or non-finite components, takes no part on either side; vectors of unlike
length don't meet; fewer than k candidates give as many rows as there are; ties go to the smaller id; rows that
repeat an id are separate candidates of equal rank order, but never candidates of a query with their own id; repeated
queries of one id are one query (the vector that sorts first); a null id is neither query nor candidate; an
empty table gives an empty result; extra columns, whatever their names, are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import _shared

DIMENSIONS = 16
QUERY_ROWS = 8192
BATCH_ROWS = 512  # queries that are scored at once
BLOCK_ROWS = 4096
LEAST_UNITS, UNIT_BLOCKS = 16, 16
FEW = 1 / 16  # share of pairs below which the survivors go on as a list
PACK = "part long, length int, ids binary, cells binary"


def _usable(vector):
    return F.coalesce(vector.isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))), F.lit(False))


def _packed(rows: DataFrame, keys: list[str], size: int) -> DataFrame:
    """rows (keys, id, vector) as blocks of up to `size` rows of equal length, in vertical layout."""

    def emit(part, length, ids, m):
        return pa.RecordBatch.from_arrays(
            [pa.array([part], pa.int64()), pa.array([length], pa.int32()), pa.array([ids.tobytes()], pa.binary()), pa.array([np.ascontiguousarray(m.T).tobytes()], pa.binary())],
            ["part", "length", "ids", "cells"],
        )

    def run(batches):
        for b in batches:
            part = b.column(0).to_numpy()
            ids = b.column(1).to_numpy()
            flat, offsets = b.column(2).flatten().to_numpy(zero_copy_only=False), np.append(0, np.cumsum([len(x) for x in b.column(2)])).astype(int)
            lengths = np.diff(offsets)
            kind = part * 65536 + lengths
            for k in np.unique(kind):
                at = np.flatnonzero(kind == k)
                length = int(lengths[at[0]])
                for lo in range(0, len(at), size):
                    own = at[lo : lo + size]
                    m = np.stack([flat[offsets[r] : offsets[r + 1]] for r in own]) if length else np.zeros((len(own), 0))
                    yield emit(int(part[own[0]]), length, ids[own], m.astype(np.float64))

    return rows.select(*keys, "id", "vector").mapInArrow(run, PACK)


def best_of_block(q: np.ndarray, q_ids: np.ndarray, columns: np.ndarray, ids: np.ndarray, k: int, known: np.ndarray | None = None, told: dict | None = None):
    """(query number, candidate number, score) of each query's k best of a block, by branch and bound.

    columns: [dimension, candidate]; q: [query, dimension]. known: a score per query that k candidates are known to reach: candidates below it may be left out.
    told: gets the numbers of pairs, and of those whose last dimensions were read.
    """
    d, n = columns.shape
    order = np.argsort(-np.abs(q).sum(0), kind="stable") if len(q) else np.arange(d)  # dimensions of most mass first
    c = columns[order]
    edges = [*range(0, d, DIMENSIONS), d]
    tail_c = np.sqrt(np.cumsum((c**2)[::-1], axis=0)[::-1])  # remaining norm of candidates from each dimension on
    tail_c = np.vstack([tail_c, np.zeros((1, n))])
    largest = np.argsort(-tail_c[0], kind="stable")[: max(64, 4 * k)]
    whole = np.array_equal(c, np.rint(c))
    out = []
    for at in range(0, len(q), BATCH_ROWS):
        own = q[at : at + BATCH_ROWS, order]
        own_ids = q_ids[at : at + BATCH_ROWS]
        tail_q = np.hstack([np.sqrt(np.cumsum((own**2)[:, ::-1], axis=1)[:, ::-1]), np.zeros((len(own), 1))])
        least = np.full(len(own), -np.inf) if known is None else known[at : at + BATCH_ROWS].copy()
        if len(largest) > k:
            seeds = np.where(ids[largest][None] == own_ids[:, None], -np.inf, own @ c[:, largest])
            least = np.maximum(least, np.partition(seeds, len(largest) - k, axis=1)[:, len(largest) - k])
        alive = np.arange(n)
        score = np.where(ids[None] == own_ids[:, None], -np.inf, np.zeros((len(own), 1)))
        pairs = None
        for lo, hi in zip(edges[:-1], edges[1:], strict=True):
            if pairs is None:
                score += own[:, lo:hi] @ c[lo:hi, alive]
                stay = score + (tail_q[:, hi, None] * tail_c[hi, alive][None] * (1 + 1e-9) + 1e-6) >= least[:, None]
                if stay.mean() < FEW:
                    i, j = np.nonzero(stay)
                    pairs = i, alive[j]
                    score = score[i, j]
                elif not (some := stay.any(0)).all():
                    alive, score = alive[some], score[:, some]
            else:
                i, j = pairs
                score = score + np.einsum("pd,dp->p", own[i, lo:hi], c[lo:hi, j])
                stay = score + (tail_q[i, hi] * tail_c[hi, j] * (1 + 1e-9) + 1e-6) >= least[i]
                pairs, score = (i[stay], j[stay]), score[stay]
            if told is not None and hi == d:
                told["pairs"] = told.get("pairs", 0) + len(own) * n
                told["read"] = told.get("read", 0) + score.size
        if pairs is None:
            i, j = np.nonzero(np.isfinite(score) & (score >= least[:, None])) if d else np.nonzero(np.isfinite(score))
            score, j = score[i, j], alive[j]
        else:
            i, j = pairs
            keep = np.isfinite(score)
            i, j, score = i[keep], j[keep], score[keep]
        score = np.rint(score) if whole else score
        by = np.lexsort((ids[j], -score, i))
        i, j, score = i[by], j[by], score[by]
        place = np.arange(len(i)) - np.searchsorted(i, i)
        top = place < k
        out.append((i[top] + at, j[top], score[top]))
    return [np.concatenate(x) for x in zip(*out, strict=True)] if out else [np.zeros(0, int)] * 3


def _raised(known: np.ndarray, best: np.ndarray, i: np.ndarray, score: np.ndarray) -> None:
    """Merges a block's best scores into those of the queries; the least of a query's k is its threshold."""
    k = best.shape[1]
    place = np.arange(len(i)) - np.searchsorted(i, i)
    new = np.full((len(best), k), -np.inf)
    new[i, place] = score
    best[:] = np.sort(np.hstack([best, new]), axis=1)[:, -k:]
    known[:] = np.maximum(known, best[:, 0])


def search(queries: DataFrame, candidates: DataFrame, k: int = 5) -> DataFrame:
    """(query_id, rank, id, score) of the k best candidates of each query. Both: (id long, vector array<double>)."""
    usable = lambda df: df.select("id", "vector").where(F.col("id").isNotNull() & _usable(F.col("vector")))
    asked = usable(queries).groupBy("id").agg(F.min("vector").alias("vector"))
    asked = _shared.written(asked, "queries")
    parts = max(1, -(-asked.count() // QUERY_ROWS))
    # a candidate block in every unit, UNIT_BLOCKS of them for large inputs, so that a query block is sent along with many
    shares = max(-(-LEAST_UNITS // parts), -(-candidates.count() // (BLOCK_ROWS * UNIT_BLOCKS)))
    numbers = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    dealt = asked.select(F.pmod(F.xxhash64("id"), F.lit(parts)).cast("long").alias("part"), "id", "vector")
    q = _packed(dealt.repartition(parts, "part"), ["part"], 2 * QUERY_ROWS).withColumn("share", numbers(shares)).withColumn("role", F.lit(0))
    c = _packed(usable(candidates).select(F.lit(0).cast("long").alias("part"), "id", "vector"), ["part"], BLOCK_ROWS)
    c = c.withColumn("share", F.pmod(F.xxhash64("ids"), F.lit(shares)).cast("long")).withColumn("part", numbers(parts)).withColumn("role", F.lit(1))
    columns = ["part", "share", "role", "length", "ids", "cells"]
    met = q.select(*columns).union(c.select(*columns)).repartition("part", "share").sortWithinPartitions("part", "share", "role")

    def run(batches):
        """Rows come by unit, its queries first. Holds a query block and one candidate block."""
        unit, held = None, []
        for b in batches:
            for r in range(b.num_rows):
                row = b.slice(r, 1).to_pylist()[0]
                if (row["part"], row["share"]) != unit:
                    unit, held = (row["part"], row["share"]), []
                ids = np.frombuffer(row["ids"], np.int64)
                cells = np.frombuffer(row["cells"]).reshape(row["length"], len(ids))
                if row["role"] == 0:
                    held.append((row["length"], ids, cells.T.copy(), np.full(len(ids), -np.inf), np.full((len(ids), k), -np.inf)))
                    continue
                for length, q_ids, own, known, best in held:
                    if length == row["length"]:
                        i, j, score = best_of_block(own, q_ids, cells, ids, k, known)
                        _raised(known, best, i, score)
                        yield pa.RecordBatch.from_arrays([pa.array(q_ids[i]), pa.array(ids[j]), pa.array(score, pa.float64())], ["query_id", "id", "score"])

    found = met.mapInArrow(run, "query_id long, id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "id", "score")


def op7_topk_search(spark, sf_dir: str) -> DataFrame:
    """The five rows of highest integer inner product for every vector whose id is divisible by 50."""
    rows = _shared.table(spark, sf_dir, "embeddings").select(
        F.col("vec_id").alias("id"), F.transform("embedding", lambda x: F.floor(x.cast("double") * 256).cast("double")).alias("vector"), "embedding"
    )
    rows = rows.where(_usable(F.col("embedding"))).select("id", "vector")
    out = search(rows.where("id % 50 = 0"), rows, 5)
    return out.select("query_id", "rank", F.col("id").alias("vec_id"), F.col("score").cast("long").alias("score"))


OP7_SQL = """
WITH whole AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * CAST(x AS DOUBLE))) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.v, c.v) AS BIGINT) AS score
  FROM whole q JOIN whole c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id AND len(q.v) = len(c.v)),
ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM scored)
SELECT query_id, CAST(r AS INTEGER) AS rank, vec_id, score FROM ranked WHERE r <= 5
"""
