"""Near-duplicate detection by 64-bit fingerprints of word shingles, pairs pruned by pivot distance tables.

Fingerprint: a bit is set if it is set in more than half of the XXH64 hashes (seed 42) of a text's word shingles.
Two fingerprints link if they differ in `radius` bits at most; linked texts form components.

How pairs are found, exactly and without comparing all pairs:

1. Equal fingerprints collapse to one representative (the smallest id), with a combiner before the shuffle.
2. The bits are cut into blocks so many that two fingerprints within the radius agree on a chosen number of whole
   blocks; each choice of blocks gives one bucket key. The more fingerprints, the longer the keys (see `layout`);
   every layout finds the same links.
3. Each fingerprint carries its row of the pivot table: its Hamming distances to `PIVOTS` reference fingerprints.
   In a bucket, a pair is discarded if any coordinate differs by more than the radius (triangle inequality);
   survivors are verified on their bits. A bucket hands on a spanning forest of its links, never all of them.
4. A bucket of more than `bucket_rows` fingerprints is dealt out as pairs of chunks over many tasks, so that no task
   holds more than two chunks.
5. Components by `_shared.components`.

Pivot coordinates alone can't deal out rows: distances of 64-bit fingerprints to any pivot lie within 32 +- 12, so
cells cut along them would hold nearly all rows. That is why blocks deal out and pivots prune.

Defined cases: a null text counts as empty; a text without words has fingerprint zero, which links like any other;
fewer words than the shingle width make one shingle of all words; a row with a null id gets its fingerprint and the
component of its exact class if that has an id (else null), and links nothing itself; repeated rows stay repeated;
an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _shared, set_join

BITS = 64
PIVOTS = 32


def shingle_bits(text: bytes, width: int) -> int:
    """The fingerprint of one text, in slices so that a very long text needs no array of all its bits."""
    from xxhash import xxh64_intdigest

    words = text.lower().split()  # of bytes: A-Z, and splits at 20, 09-0D
    if not words:
        return 0
    n = max(1, len(words) - width + 1)
    ones = np.zeros(BITS, np.int64)
    for lo in range(0, n, 65536):
        part = words[lo : min(n, lo + 65536) + width - 1]
        shingles = zip(*(part[k:] for k in range(width)), strict=False) if len(words) >= width else [words]
        hashes = np.fromiter((xxh64_intdigest(b" ".join(s), 42) for s in shingles), np.uint64)
        ones += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    set_bits = np.flatnonzero(2 * ones > n)
    return sum(1 << int(k) for k in set_bits)


def fingerprints(docs: DataFrame, width: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp long) of every row; whole texts, one pass, no shuffle."""

    def run(batches):
        for b in batches:
            texts = b.column(1).cast(pa.large_binary()) if b.num_rows else []
            fps = np.array([shingle_bits(t.as_py() or b"", width) for t in texts], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], ["id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(
        _shared.given_back(run), "id long, fp long"
    )


def layout(n: int, radius: int) -> tuple[int, int]:
    """(blocks, blocks that must agree) for n fingerprints: the least work of rows dealt out and pairs compared.

    More agreeing blocks mean more choices of them, and so more rows, but longer keys and smaller buckets.
    """

    def work(agree: int) -> float:
        bits = BITS * agree / (radius + agree)
        return comb(radius + agree, agree) * n * (1 + 0.05 * n / 2**bits)

    agree = min(range(1, 8), key=work)
    return radius + agree, agree


def pivots(n: int = PIVOTS) -> np.ndarray:
    """Reference fingerprints, the same on every machine."""
    return np.random.Generator(np.random.PCG64(64)).integers(0, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.arange(
        n, dtype=np.uint64
    ) % np.uint64(2)


def distance_table(fps: np.ndarray) -> np.ndarray:
    return np.bitwise_count(fps[:, None] ^ pivots()[None, :]).astype(np.int8)


def bucket_rows_of(classes: DataFrame, radius: int, n: int) -> DataFrame:
    """(bucket, id, fp, dist) for every choice of blocks. classes: (id, fp)."""
    blocks, agree = layout(n, radius)
    edge = np.linspace(0, BITS, blocks + 1).astype(int)
    masks = []
    for chosen in combinations(range(blocks), agree):
        m = 0
        for k in chosen:
            m |= ((1 << int(edge[k + 1])) - 1) ^ ((1 << int(edge[k])) - 1)
        masks.append(m)

    def run(batches):
        for b in batches:
            ids = b.column(0).to_numpy()
            fp = b.column(1).to_numpy().view(np.uint64)
            dist = pa.array([x.tobytes() for x in distance_table(fp)], pa.binary())
            for k, m in enumerate(masks):
                mixed = ((fp & np.uint64(m)) ^ np.uint64(k * 0x9E3779B97F4A7C15 % 2**64)) * np.uint64(0xD6E8FEB86659FD93)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(mixed.view(np.int64)), pa.array(ids), pa.array(fp.view(np.int64)), dist], ["bucket", "id", "fp", "dist"]
                )

    return classes.mapInArrow(_shared.given_back(run), "bucket long, id long, fp long, dist binary")


def forest(unit: np.ndarray, fp: np.ndarray, dist: np.ndarray, radius: int, side: np.ndarray | None = None):
    """Index pairs that span the links inside each run of equal `unit`; with `side`, only links between unlike sides.

    Rows at distance 1, 2, ... in the sorted order are compared all at once while any unit is that long: the
    first coordinate of the pivot table, then the others on what is left, then the bits.
    """
    n = len(unit)
    label = np.arange(n)
    out_a, out_b = [], []
    live = np.arange(n)
    lag = 1
    while len(live):
        live = live[live + lag < n]
        live = live[unit[live] == unit[live + lag]]
        i, j = live, live + lag
        if side is not None:
            ok = side[i] != side[j]
            i, j = i[ok], j[ok]
        for c in range(dist.shape[1]):
            if not len(i):
                break
            ok = np.abs(dist[i, c] - dist[j, c]) <= radius
            i, j = i[ok], j[ok]
        ok = np.bitwise_count(fp[i] ^ fp[j]) <= radius
        i, j = i[ok], j[ok]
        new = label[i] != label[j]
        if new.any():
            for x, y in zip(i[new].tolist(), j[new].tolist(), strict=True):
                a, b = int(label[x]), int(label[y])
                while label[a] != a:
                    a = int(label[a])
                while label[b] != b:
                    b = int(label[b])
                if a != b:
                    label[max(a, b)] = min(a, b)
                    out_a.append(x)
                    out_b.append(y)
            while not np.array_equal(label, up := label[label]):
                label = up
        lag += 1
    return np.array(out_a, np.int64), np.array(out_b, np.int64)


def _links_in_runs(batches, key_columns: int, radius: int, sided: bool):
    """Streams rows sorted by their keys; holds one run of equal keys at a time besides the batch at hand."""
    held = None
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([b])
        held = t if held is None else pa.concat_tables([held, t])
        keys = [held.column(k).to_numpy() for k in range(key_columns)]
        change = np.zeros(len(held), bool)
        for k in keys:
            change[1:] |= k[1:] != k[:-1]
        starts = np.flatnonzero(change)
        if not len(starts):
            continue
        yield from _spanned(held.slice(0, int(starts[-1])), change[: starts[-1]], radius, sided)
        held = held.slice(int(starts[-1]))
    if held is not None:
        keys = [held.column(k).to_numpy() for k in range(key_columns)]
        change = np.zeros(len(held), bool)
        for k in keys:
            change[1:] |= k[1:] != k[:-1]
        yield from _spanned(held, change, radius, sided)


def _spanned(t: pa.Table, change: np.ndarray, radius: int, sided: bool):
    unit = np.cumsum(change)
    counts = np.bincount(unit)
    keep = np.flatnonzero(counts[unit] > 1)
    if not len(keep):
        return
    ids = t.column("id").to_numpy()[keep]
    fp = t.column("fp").to_numpy().view(np.uint64)[keep]
    dist = np.frombuffer(b"".join(t.column("dist").take(pa.array(keep)).to_pylist()), np.int8).reshape(len(keep), PIVOTS)
    side = t.column("side").to_numpy()[keep] if sided else None
    a, b = forest(unit[keep], fp, dist, radius, side)
    if len(a):
        yield pa.RecordBatch.from_arrays([pa.array(ids[a]), pa.array(ids[b])], ["a", "b"])


def links(classes: DataFrame, radius: int = 3, bucket_rows: int = 1024) -> DataFrame:
    """Links (a, b) that connect all classes (id, fp; distinct fp, ids not null) within the radius."""
    n = classes.count()
    rows = bucket_rows_of(classes, radius, n)
    sizes = rows.groupBy("bucket").count()
    shared = _shared.written(sizes.where("count > 1"), "buckets")
    rows = rows.join(shared, "bucket")  # most fingerprints are alone in their buckets and go no further
    small = (
        rows.where(F.col("count") <= bucket_rows)
        .select("bucket", "id", "fp", "dist")
        .repartition("bucket")
        .sortWithinPartitions("bucket")
        .mapInArrow(lambda it: _links_in_runs(it, 1, radius, False), "a long, b long")
    )
    if not shared.where(F.col("count") > bucket_rows).take(1):
        return small
    chunks = F.ceil(F.col("count") / bucket_rows).cast("int")
    own = F.pmod(F.xxhash64("fp"), chunks).cast("int")
    big = (
        rows.where(F.col("count") > bucket_rows)
        .select("bucket", "id", "fp", "dist", own.alias("own"), F.explode(F.sequence(F.lit(0), chunks - 1)).alias("other"))
        .select("bucket", F.least("own", "other").alias("c1"), F.greatest("own", "other").alias("c2"), "id", "fp", "dist", "own")
    )
    inside = (
        big.where("c1 = c2").select("bucket", "c1", "id", "fp", "dist").repartition("bucket", "c1").sortWithinPartitions("bucket", "c1")
        .mapInArrow(lambda it: _links_in_runs(it, 2, radius, False), "a long, b long")
    )
    across = (
        big.where("c1 < c2").select("bucket", "c1", "c2", "id", "fp", "dist", F.col("own").alias("side"))
        .repartition("bucket", "c1", "c2").sortWithinPartitions("bucket", "c1", "c2")
        .mapInArrow(lambda it: _links_in_runs(it, 3, radius, True), "a long, b long")
    )
    return small.union(inside).union(across)


def classify(docs: DataFrame, width: int = 3, radius: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp, component) per row of docs."""
    prints = _shared.written(fingerprints(docs, width, id_col, text_col), "prints")
    classes = _shared.written(prints.groupBy("fp").agg(F.min("id").alias("id")), "classes")
    found = components(classes.where("id is not null").select("id", "fp"), radius)
    named = classes.join(found, classes.id == found.node, "left").select(
        F.col("fp").alias("class_fp"), F.coalesce("component", "id").alias("component")
    )
    return prints.join(named, prints.fp == named.class_fp, "left").select("id", "fp", "component")


def components(classes: DataFrame, radius: int) -> DataFrame:
    return _shared.written(_shared.components(links(classes, radius)), "components")


def op10_simhash_dedup(spark, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    out = classify(_shared.table(spark, sf_dir, "documents"))
    return out.select(
        F.col("id").alias("doc_id"), F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), F.col("component").alias("component_id")
    )


def linked_texts(reps: DataFrame, width: int, radius: int = 3) -> DataFrame:
    """Pairs (a, b), a < b, of texts (id, text) whose fingerprints link: each with the first of its fingerprint, and a forest over the fingerprints."""
    prints = _shared.written(fingerprints(reps, width, "id"), "prints")
    classes = _shared.written(prints.groupBy("fp").agg(F.min("id").alias("id")), "classes")
    own = classes.select(F.col("fp").alias("class_fp"), F.col("id").alias("a"))
    same = prints.join(own, prints.fp == own.class_fp).select("a", F.col("id").alias("b"))
    across = links(classes.select("id", "fp"), radius).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    return same.union(across).where("a < b").distinct()


def keep_one(docs: DataFrame, width: int = 5) -> DataFrame:
    """docs without near copies: of each component the row with the smallest id stays, of repeated ids one row.

    Texts that differ are linked by their fingerprints, as `classify` links them, and each link is verified: the texts' shingles must
    have a Jaccard similarity of 0.8 or more. Fingerprints of 64 bits can't tell 0.8 of all pairs, so an exact
    join over the components found completes them (see `set_join`). Only ids are joined back; a row whose id is null stays.
    """
    verdict = _shared.written(set_join.classify(docs, width, seeds=lambda reps: linked_texts(reps, width)), "verdict")
    kept = verdict.where("id = component").select(F.col("id").alias("doc_id")).distinct()
    cols = docs.columns
    one = docs.where("doc_id is not null").join(kept, "doc_id", "left_semi")
    repeated = _shared.written(verdict.where("id = component").groupBy(F.col("id").alias("doc_id")).count().where("count > 1").select("doc_id"), "repeats")
    if repeated.take(1):
        twice = one.join(repeated, "doc_id", "left_semi")
        first = twice.groupBy("doc_id").agg(F.min_by(F.struct(*cols), F.xxhash64(*cols)).alias("r")).select("r.*")
        one = one.join(repeated, "doc_id", "left_anti").unionByName(first)
    return one.select(*cols).unionByName(docs.where("doc_id is null").select(*cols))
