"""Embedding near-dedup as an exact metric range join: pivots partition vectors, the triangle inequality replicates borders.

Cosine of at least `threshold` is Euclidean distance of at most `reach` between unit vectors. Equal vectors collapse to one
class with a count and a number of its own. Every class lives in the cell of its nearest pivot; it is replicated to each other cell whose
border lies within reach, by the triangle inequality and its sharper form for Euclidean space (the distance to the
hyperplane between two pivots is (d_far^2 - d_home^2) / (2 d(pivots))). Cells join independently: within a cell the
home vectors meet all vectors of the cell, so every link of a home vector is found there, and counted there once.
A cell hands on counts and a spanning forest, never all its links.

Pairs are decided on the given components in double precision: dot / (norm * norm) >= threshold.

A cell with more home vectors than `slice_rows` is cut into slices of them; each slice meets the whole cell, which passes
by in batches, so that a task holds one slice and one batch. A vector goes straight to its slices, in one shuffle.

Pivots are taken from a bounded sample (by hash), and broadcast with their distances; all vectors are joined. How many there are is chosen
by the replication that the sample shows: high-dimensional vectors without clusters have borders everywhere, so more cells
than one only make copies of them; the join then is that of one cell, all pairs in slices. Any number of pivots finds the same links.

Defined cases: null vectors, zero vectors, and vectors with null or non-finite components link with nothing: no links,
a component of their own, kept. Vectors of unlike length never link. Repeated rows of one vec_id count as one vector each and
get their shared id's component; a null vec_id is counted as a neighbour but names no component (null for its own
class if no other member has an id). An empty table gives an empty result; extra columns, whatever their names, are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _shared

PIVOTS = (8, 24, 64, 256)
SAMPLE = 1024
SLACK = 1e-6
PAIRS_A_ROW = 750  # pairs that are compared in the time that a row takes through the shuffle


def usable(vector):
    """Neither null, empty nor zero, and all components finite."""
    fine = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return F.coalesce(vector.isNotNull() & fine & F.exists(vector, lambda x: x != 0), F.lit(False))


def classes(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(key, id, n, vector) of the distinct usable vectors; id is the smallest, key a number of the class."""
    rows = vectors.select(F.col(id_col).alias("id"), F.col(vector_col).alias("vector")).where(usable(F.col("vector")))
    return rows.groupBy("vector").agg(F.min("id").alias("id"), F.count("*").alias("n")).withColumn("key", F.monotonically_increasing_id())


def _borders(unit: np.ndarray, p: np.ndarray, between: np.ndarray, reach: float):
    """(number of the home pivot, which cells hold it) of unit vectors."""
    d = np.sqrt(np.maximum(0, 2 - 2 * unit @ p.T))
    home = d.argmin(1)
    at_home = d[np.arange(len(unit)), home][:, None]
    gap = between[home]
    with np.errstate(divide="ignore", invalid="ignore"):
        border = np.where(gap > 0, (d**2 - at_home**2) / (2 * gap), 0)
    near = (border <= reach + SLACK) & (d - at_home <= 2 * reach + SLACK)
    near[np.arange(len(unit)), home] = True
    return home, near


def pivots_of(found: DataFrame, n: int, reach: float, slice_rows: int, counts=PIVOTS) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Per length of vector the pivots and their distances: of a bounded sample, as many as make the least work of n vectors by its replication."""
    sample = found.orderBy(F.xxhash64("vector"), "vector").limit(SAMPLE).select("vector").collect()
    by_length: dict[int, list] = {}
    for r in sample:
        by_length.setdefault(len(r[0]), []).append(r[0])
    out = {}
    for length, rows in sorted(by_length.items()):
        m = np.array(rows, float)
        m /= np.linalg.norm(m, axis=1, keepdims=True)
        chosen = [0]  # farthest first: pivots far apart leave thinner borders
        near = np.linalg.norm(m - m[0], axis=1)
        while len(chosen) < min(max(counts), len(m)) and near.max() > 1e-9:
            chosen.append(int(near.argmax()))
            near = np.minimum(near, np.linalg.norm(m - m[chosen[-1]], axis=1))
        own, best = n * len(m) / len(sample), None
        for k in sorted({1, *(min(c, len(chosen)) for c in counts)}):
            p = m[chosen[:k]]
            between = np.sqrt(np.maximum(0, 2 - 2 * p @ p.T))
            copies = _borders(m, p, between, reach)[1].sum(1).mean()
            work = own * copies * (max(1.0, own / k / slice_rows) + own / k / PAIRS_A_ROW)
            if best is None or work < best[0]:
                best = work, p, between
        out[length] = best[1], best[2]
    return out


def _matrix(column) -> np.ndarray:
    return np.array(column.flatten().to_numpy(zero_copy_only=False), float).reshape(len(column), -1) if len(column) else np.zeros((0, 1))


def _by_length(batch, at: int):
    """Index arrays of a batch's rows with vectors of the same length."""
    lengths = np.array(pa.compute.list_value_length(batch.column(at)).to_numpy(zero_copy_only=False))
    for n in np.unique(lengths):
        yield int(n), np.flatnonzero(lengths == n)


def assigned(found: DataFrame, pivots: dict, reach: float, slice_rows: int) -> DataFrame:
    """(cell, slice, role, key, id, n, vector): each class in its own cell and in those whose border is within reach, in every slice there.

    A class asks in one slice of its home cell (role 0); elsewhere it is there to be found (role 1).
    """
    shipped = found.sparkSession.sparkContext.broadcast(pivots)

    def located(column, rows, length):
        m = _matrix(column.take(pa.array(rows)))
        p = shipped.value.get(length)
        if p is None:  # no pivot of this length: one cell
            return np.zeros(len(m), int), np.ones((len(m), 1), bool)
        return _borders(m / np.linalg.norm(m, axis=1, keepdims=True), *p, reach)

    def homes(batches):
        for b in batches:
            for length, rows in _by_length(b, 0):
                cell, n = np.unique(length * 65536 + located(b.column(0), rows, length)[0], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(cell, pa.int64()), pa.array(n, pa.int64())], ["cell", "n"])

    # cells are as many as pivots and lengths of vectors, both few
    sizes = found.select("vector").mapInArrow(homes, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect()
    slices = found.sparkSession.sparkContext.broadcast({r[0]: -(-r[1] // slice_rows) for r in sizes})

    def run(batches):
        for b in batches:
            for length, rows in _by_length(b, 0):
                home, near = located(b.column(0), rows, length)
                r, c = np.nonzero(near)
                cell = length * 65536 + c.astype(np.int64)
                many = np.array([slices.value.get(int(x), 0) for x in cell], np.int64)  # a cell without home vectors asks nothing
                r, cell, at_home = np.repeat(r, many), np.repeat(cell, many), np.repeat(home[r] == c, many)
                part = np.arange(len(r)) - np.repeat(np.cumsum(many) - many, many)
                key = b.column(1).to_numpy()[rows]
                own = ((key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33))[r] % np.maximum(1, np.repeat(many, many)).astype(np.uint64)
                role = np.where(at_home & (part == own.astype(np.int64)), 0, 1)
                step = max(1, (8 << 20) // (8 * max(1, length)))  # rows of about 8 MB at a time
                for lo in range(0, len(r), step):
                    s = slice(lo, lo + step)
                    at = pa.array(rows[r[s]])
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(cell[s]), pa.array(part[s], pa.int32()), pa.array(role[s], pa.int32()), *(b.column(k).take(at) for k in (1, 2, 3, 0))],
                        ["cell", "slice", "role", "key", "id", "n", "vector"],
                    )

    schema = f"cell long, slice int, role int, key long, id long, n long, vector {found.schema['vector'].dataType.simpleString()}"
    return found.select("vector", "key", "id", "n").mapInArrow(run, schema)


class _Slice:
    """Some home vectors of a cell, which the cell's vectors pass by in batches."""

    def __init__(self, rows: pa.Table, threshold: float):
        self.threshold = threshold
        self.m, self.norm = _normed(rows)
        self.key, self.id = rows.column("key").to_numpy(), np.array(rows.column("id").to_pylist(), object)
        self.links = np.zeros(len(self.m), np.int64)
        self.label = np.arange(len(self.m))

    def root(self, x: int) -> int:
        while self.label[x] != x:
            x = int(self.label[x])
        return x

    def meet(self, rows: pa.Table):
        """Counts the links to these rows; yields links that join what wasn't joined, one at least for each row that has any."""
        m, norm = _normed(rows)
        n, key, ids = rows.column("n").to_numpy(), rows.column("key").to_numpy(), rows.column("id").to_pylist()
        step = max(1, 2_000_000 // len(self.m))
        for lo in range(0, len(m), step):
            hi = min(len(m), lo + step)
            y, x = np.nonzero((m[lo:hi] @ self.m.T) >= (self.threshold - 1e-9) * norm[lo:hi, None] * self.norm[None])
            y += lo
            keep = self.key[x] != key[y]
            x, y = x[keep], y[keep]
            for at in range(0, len(x), 200_000):  # decided one by one, so that a pair's verdict is the same in every block
                p, q = x[at : at + 200_000], y[at : at + 200_000]
                fits = np.einsum("ij,ij->i", self.m[p], m[q]) / (self.norm[p] * norm[q]) >= self.threshold
                p, q = p[fits], q[fits]
                np.add.at(self.links, p, n[q])
                first = np.ones(len(q), bool)
                first[1:] = q[1:] != q[:-1]
                hub = p[np.maximum.accumulate(np.where(first, np.arange(len(q)), 0))] if len(q) else p
                for i, j in zip(p[first].tolist(), q[first].tolist(), strict=True):
                    yield self.id[i], ids[j]
                while not np.array_equal(self.label, up := self.label[self.label]):
                    self.label = up
                new = self.label[p] != self.label[hub]
                for i, h, j in zip(p[new].tolist(), hub[new].tolist(), q[new].tolist(), strict=True):
                    u, v = self.root(i), self.root(h)
                    if u != v:
                        self.label[max(u, v)] = min(u, v)
                        yield self.id[i], ids[j]


def _normed(rows: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    m = _matrix(rows.column("vector").combine_chunks())
    return m, np.linalg.norm(m, axis=1)


def _told(keys=(), links=(), forest=()):
    k, f = len(keys), len(forest)
    columns = [[*keys, *[None] * f], [*links, *[None] * f], [*[None] * k, *(a for a, _ in forest)], [*[None] * k, *(b for _, b in forest)]]
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["key", "links", "a", "b"])


def joined(units: DataFrame, threshold: float) -> DataFrame:
    """(key, links) per home class, and (a, b) of forest links, in one table with nulls for the other kind."""

    def run(batches):
        """Rows come by unit, askers first. Holds one slice of askers and one batch."""
        unit, asking, here = None, [], None
        for b in batches:
            if not b.num_rows:
                continue
            t = pa.Table.from_batches([b])
            marks = np.stack([t.column(c).to_numpy().astype(np.int64) for c in ("cell", "slice", "role")], axis=1)
            starts = np.append(np.append(0, 1 + np.flatnonzero((marks[1:] != marks[:-1]).any(1))), len(t))
            for lo, hi in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
                cell, part, role = marks[lo].tolist()
                rows = t.slice(lo, hi - lo)
                if (cell, part) != unit:
                    yield from finished(here, asking)
                    unit, asking, here = (cell, part), [], None
                if role == 0:
                    asking.append(rows)
                    continue
                if asking:
                    here = opened(asking)
                    yield _told(forest=list(here.meet(pa.concat_tables(asking))))
                    asking = []
                if here is not None:
                    yield _told(forest=list(here.meet(rows)))
        yield from finished(here, asking)

    def opened(asking):
        return _Slice(pa.concat_tables(asking), threshold)

    def finished(here, asking):
        if asking:
            here = opened(asking)
            yield _told(forest=list(here.meet(pa.concat_tables(asking))))
        if here is not None:
            some = here.links > 0
            yield _told(here.key[some].tolist(), here.links[some].tolist())

    dealt = units.repartition("cell", "slice").sortWithinPartitions("cell", "slice", "role")
    return dealt.mapInArrow(run, "key long, links long, a long, b long")


def near_duplicates(vectors: DataFrame, threshold: float = 0.95, id_col: str = "vec_id", vector_col: str = "embedding", slice_rows: int = 8192, counts=PIVOTS) -> DataFrame:
    """(id, n_links, component) per row of vectors."""
    found = _shared.written(classes(vectors, id_col, vector_col), "vectors")
    reach = float(np.sqrt(max(0.0, 2 - 2 * threshold)))
    pivots = pivots_of(found, found.count(), reach, slice_rows, counts)
    out = _shared.written(joined(assigned(found, pivots, reach, slice_rows), threshold), "joined")
    counted = out.where("key is not null").groupBy("key").agg(F.sum("links").alias("links"))
    named = _shared.written(_shared.components(out.select("a", "b")), "components")
    per_class = (
        found.join(counted, "key", "left").join(named, F.col("id") == F.col("node"), "left")
        .select(F.col("vector").alias("of"), (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("class_links"), F.coalesce("component", "id").alias("class_component"))
    )
    vector = F.col(vector_col)
    rows = vectors.select(F.col(id_col).alias("id"), F.when(usable(vector), vector).alias("vector"))
    return rows.join(per_class, F.col("vector") == F.col("of"), "left").select("id", F.coalesce("class_links", F.lit(0)).alias("n_links"), F.coalesce("class_component", "id").alias("component"))


def op5_embedding_dedup(spark, sf_dir: str) -> DataFrame:
    """Links and component of every vector."""
    out = near_duplicates(_shared.table(spark, sf_dir, "embeddings"))
    return out.select(F.col("id").alias("vec_id"), "n_links", F.col("component").alias("component_id"), (F.col("id") == F.col("component")).alias("kept"))
