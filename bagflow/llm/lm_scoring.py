r"""Language-model scoring by deleted interpolation: bigram, unigram and uniform estimates mixed by context frequency.

p(w | v) = a_b * c(v w) / c(v) + b_b * c(w) / N + g_b / (V + 1), where b is the bucket of the context's frequency c(v) (its
binary logarithm) and the three weights of a bucket add up to one. They are learned by expectation-maximisation on
held-out counts: one fold of the training documents is scored with the counts of the others. The final
counts are those of all training documents.

Tokens: A-Z lower-cased, words between white space, then one end token per text, which is also the context of its
first word.

How it runs. Nothing that grows with the corpus is broadcast or collected:

1. Texts become blocks: token numbers in a dictionary of the block's own, in compressed arrays. A long text is cut into
   several blocks; each cut carries its context along. `GROUP_BLOCKS` blocks that one task makes are a group, one row of a table.
2. Each group asks for the counts of its distinct words and word pairs, as sorted arrays of 64-bit keys (XXH64), dealt out by
   ranges of the key; what it adds to the counts goes with the question. So a word of any frequency is asked for once per
   group, and no key gathers more than one entry per group.
3. Each part merges the questions and answers every group with arrays of counts in the order of its keys.
4. Groups meet their answers by group number, in one stream: a group, then its answers. Groups of the held-out
   fold come first: their events, summed into cells by bucket and by the logarithms of the three estimates' ratios (quarters of a power of two), are all that
   expectation-maximisation needs, and their number is bounded. Then all blocks are scored.

A task holds the keys of one group, or of a part, which has about as many as `PART_BLOCKS` blocks. So questions are groups times parts, the square of the input over
what a task holds, as segments of any shuffle are. The two numbers fit executors of the check tool's size; a cluster whose tasks hold fifty times that sets both fifty times
higher, and 100 TB are then some 10^5 groups and parts, and questions of some hundreds of keys each.

Keys of words have 63 bits, those of pairs 56. Two different ones that are equal would share their counts; with 10^9 distinct pairs that is expected for
about 7 of them.

Defined cases: a null text is empty: one token, the end; a null id is learned from and scored like any other; repeated
rows are learned from and scored each by itself (a row's number within the read table keeps them apart); without
training documents N and V are 0 and only the uniform estimate is left; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _shared

BLOCK_TOKENS = 700_000
GROUP_BLOCKS = 1
PART_BLOCKS = 4
LEAST_PARTS = 64
BUCKETS = 40
STEPS = 4  # cells per power of two
FLOOR = -400
END = b"\n"  # no word holds white space

TRAIN, HELD, OUT = 1, 2, 0
MIX = 0x9E3779B97F4A7C15


def _packed(a: np.ndarray) -> bytes:
    return zlib.compress(np.ascontiguousarray(a).tobytes(), 1)


def _open(b: bytes, dtype) -> np.ndarray:
    return np.frombuffer(zlib.decompress(b), dtype)


def _sorted_packed(keys: np.ndarray) -> bytes:
    """Sorted keys as differences, byte planes apart: the high planes are nearly all zero, and the shuffle's codec sees it."""
    return np.diff(keys, prepend=np.uint64(0)).astype("<u8").view(np.uint8).reshape(-1, 8).T.tobytes()


def _sorted_open(b: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(b, np.uint8).reshape(8, -1).T.copy().view("<u8").ravel(), dtype=np.uint64)


def _small(n: np.ndarray) -> bytes:
    """Counts in the narrowest type that holds them, its size first."""
    size = next(k for k in (1, 2, 4, 8) if not n.size or n.max() < 1 << (8 * k - (k == 8)))
    return bytes([size]) + zlib.compress(n.astype(f"<u{size}").tobytes(), 1)


def _small_open(b: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(b[1:]), f"<u{b[0]}").astype(np.int64)


def pair_keys(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Keys of word pairs, 56 bits and odd; those of words are even. Fewer bits make the questions smaller."""
    x = (first ^ (second * np.uint64(MIX))) * np.uint64(0xC2B2AE3D27D4EB4F) + second
    return (x ^ (x >> np.uint64(29))) * np.uint64(0x165667B19E3779F9) & ~np.uint64(255) | np.uint64(1)


GROUP_SCHEMA = "grp string, held boolean, blocks array<struct<fold: int, rows: binary, ids: binary, sizes: binary, starts: binary, words: binary, toks: binary>>"
BLOCK_TYPE = pa.struct([("fold", pa.int32()), *((k, pa.binary()) for k in ("rows", "ids", "sizes", "starts", "words", "toks"))])


class _Builder:
    """A block that is being filled. Token 0 is the end; each text's tokens follow the context of its first one."""

    def __init__(self, fold: int):
        self.fold, self.ids, self.n = fold, {END: 0}, 0
        self.rows, self.docs, self.sizes, self.starts, self.toks = [], [], [], [], []

    def add(self, row: int, doc: int, words: list[bytes], before: bytes) -> None:
        ids = self.ids
        got = [ids.setdefault(w, len(ids)) for w in (before, *words)]
        self.rows.append(row), self.docs.append(doc), self.sizes.append(len(words)), self.starts.append(self.n)
        self.toks.append(np.array(got, np.int32))
        self.n += len(got)

    def done(self) -> dict:
        words = zlib.compress(b" ".join(list(self.ids)[1:]), 1)
        longs = {k: _packed(np.array(x, np.int64)) for k, x in (("rows", self.rows), ("ids", self.docs), ("sizes", self.sizes), ("starts", self.starts))}
        return {"fold": self.fold, **longs, "words": words, "toks": _packed(np.concatenate(self.toks))}


NO_ID = -(2**63)


def groups_of(docs: DataFrame) -> DataFrame:
    """docs (row, id, fold, text) as groups of blocks, each block of one fold. row tells the rows of docs apart."""

    def run(batches):
        filling: dict[int, _Builder] = {}
        waiting: dict[bool, list] = {True: [], False: []}  # groups are of the held-out fold or not at all
        first, serial = None, 0

        def told(held: bool) -> pa.RecordBatch:
            nonlocal serial
            serial += 1
            own, waiting[held] = waiting[held], []
            return pa.RecordBatch.from_arrays([pa.array([f"{first}-{serial}"]), pa.array([held]), pa.array([own], pa.list_(BLOCK_TYPE))], ["grp", "held", "blocks"])

        def done(fold: int):
            held = fold == HELD
            waiting[held].append(filling.pop(fold).done())
            if len(waiting[held]) == GROUP_BLOCKS:
                yield told(held)

        for b in batches:
            for row, doc, fold, text in zip(*(b.column(k).to_pylist() for k in range(3)), b.column(3), strict=True):
                first = row if first is None else first
                words = (text.as_py() or "").encode("utf-8", "replace").lower().split()
                words.append(END)
                before = END
                for lo in range(0, len(words), BLOCK_TOKENS):
                    part = words[lo : lo + BLOCK_TOKENS]
                    block = filling.setdefault(fold, _Builder(fold))
                    block.add(row, NO_ID if doc is None else doc, part, before)
                    before = part[-1]
                    if block.n >= BLOCK_TOKENS:
                        yield from done(fold)
        for fold in list(filling):
            yield from done(fold)
        for held in (True, False):
            if waiting[held]:
                yield told(held)

    return docs.mapInArrow(run, GROUP_SCHEMA)


class _Block:
    """An opened block with the keys it asks for: of its words, then of its pairs."""

    def __init__(self, row: dict):
        from xxhash import xxh64_intdigest

        self.fold = row["fold"]
        self.rows, self.docs, self.sizes, self.starts = (_open(row[k], np.int64) for k in ("rows", "ids", "sizes", "starts"))
        words = zlib.decompress(row["words"])
        listed = [END, *words.split(b" ")] if words else [END]
        hashed = np.fromiter(map(xxh64_intdigest, listed), np.uint64, len(listed)) & ~np.uint64(1)
        toks = _open(row["toks"], np.int32)
        at = np.ones(len(toks), bool)
        at[self.starts] = False
        at = np.flatnonzero(at)
        tok, ctx = toks[at], toks[at - 1]
        self.n_words = len(hashed)
        pairs, pair_of, pair_n = np.unique(ctx.astype(np.int64) * self.n_words + tok, return_inverse=True, return_counts=True)
        self.pair_of, self.pair_n = pair_of.astype(np.int32), pair_n.astype(np.int32)
        self.first, self.second = (pairs // self.n_words).astype(np.int32), (pairs % self.n_words).astype(np.int32)
        self.word_n = np.bincount(tok, minlength=self.n_words)
        self.context_n = np.bincount(ctx, minlength=self.n_words)
        self.keys = np.concatenate([hashed, pair_keys(hashed[self.first], hashed[self.second])])

    def counted(self) -> tuple[np.ndarray, np.ndarray]:
        """Its keys with what it adds to the counts, as words or pairs and as contexts; zeros if it isn't learned from."""
        n = np.zeros((2, len(self.keys)), np.int64)
        if self.fold != OUT:
            n[0] = np.concatenate([self.word_n, self.pair_n])
            n[1, : self.n_words] = self.context_n
        return self.keys, n


def _rows(batches):
    for b in batches:
        for k in range(b.num_rows):
            yield b.slice(k, 1).to_pylist()[0]


def _ranges(keys: np.ndarray, n: int):
    """(part, slice of the sorted keys) of each part that has any. A part is a range of keys, so their differences are small."""
    part = (keys >> np.uint64(32)) * np.uint64(n) >> np.uint64(32)
    starts = np.flatnonzero(np.diff(part, prepend=part[:1] + np.uint64(1)) != 0).tolist()
    for lo, hi in zip(starts, [*starts[1:], len(keys)], strict=True):
        yield int(part[lo]), slice(lo, hi)


class _Counts:
    """Sorted keys with counts of several kinds."""

    def __init__(self, kinds: int):
        self.keys = np.zeros(0, np.uint64)
        self.n = np.zeros((kinds, 0), np.int64)
        self.waiting: list = []
        self.size = 0

    def add(self, keys, n):
        self.waiting.append((keys, n))
        self.size += len(keys)
        if self.size > max(1_000_000, 2 * len(self.keys)):
            self.settle()

    def settle(self):
        if not self.waiting:
            return
        keys = np.concatenate([self.keys, *(k for k, _ in self.waiting)])
        n = np.concatenate([self.n, *(x for _, x in self.waiting)], axis=1)
        self.waiting, self.size = [], 0
        order = np.argsort(keys, kind="stable")
        keys, n = keys[order], n[:, order]
        starts = np.flatnonzero(np.diff(keys, prepend=keys[:1] - np.uint64(1)) != 0)
        self.keys, self.n = keys[starts], np.add.reduceat(n, starts, axis=1) if len(starts) else n


def _is_word(keys: np.ndarray) -> np.ndarray:
    return keys & np.uint64(1) == 0


def questions(groups: DataFrame, parts: int) -> DataFrame:
    """(part, grp, held, keys, counts): what each group asks of each part, and what it adds to the counts."""
    types = [pa.int32(), pa.string(), pa.bool_(), pa.binary(), pa.binary()]
    names = ["part", "grp", "held", "keys", "counts"]

    def run(batches):
        for row in _rows(batches):
            counts = _Counts(2)
            for block in row["blocks"]:
                counts.add(*_Block(block).counted())
            counts.settle()
            out = []
            for p, own in _ranges(counts.keys, parts):
                keys, n = counts.keys[own], counts.n[:, own]
                out.append((p, row["grp"], row["held"], _sorted_packed(keys), _small(np.concatenate([n[0], n[1, _is_word(keys)]]))))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names)

    return groups.mapInArrow(run, "part int, grp string, held boolean, keys binary, counts binary")


def _counted(row) -> tuple[np.ndarray, np.ndarray]:
    """A question's keys, and what it adds to the counts: of words and pairs, of contexts, and the same without the held-out fold."""
    keys = _sorted_open(row["keys"])
    flat = _small_open(row["counts"])
    n = np.zeros((4, len(keys)), np.int64)
    n[0] = flat[: len(keys)]
    n[1, _is_word(keys)] = flat[len(keys) :]
    if not row["held"]:
        n[2:] = n[:2]
    return keys, n


def answers(asked: DataFrame, parts: int) -> DataFrame:
    """Per group and part the counts of its keys, in their order; and per part one row without a group that holds its words.

    Two passes over a part's questions: the first sums, the second answers. What a task holds is the part's distinct keys
    with their counts, and the questions' keys as they came.
    """
    names = ["grp", "held", "part", "n", "r", "v", "vr", "total", "total_r"]
    types = [pa.string(), pa.bool_(), pa.int32(), *[pa.binary()] * 2, *[pa.int64()] * 4]

    def one(*values):
        return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(values, types, strict=True)], names)

    def run(batches):
        from itertools import groupby

        for part, own in groupby(_rows(batches), key=lambda r: r["part"]):
            counts, asking = _Counts(4), []
            for r in own:
                counts.add(*_counted(r))
                asking.append((r["grp"], r["held"], r["keys"]))
            counts.settle()
            for group, held, packed in asking:
                keys = _sorted_open(packed)
                n = counts.n[:, np.searchsorted(counts.keys, keys)]
                word = _is_word(keys)
                yield one(group, held, part, _small(np.concatenate([n[0], n[1, word]])), _small(np.concatenate([n[2], n[3, word]])) if held else b"", 0, 0, 0, 0)
            words = counts.n[:, _is_word(counts.keys)]
            yield one(None, None, part, b"", b"", int((words[0] > 0).sum()), int((words[2] > 0).sum()), int(words[0].sum()), int(words[2].sum()))

    return asked.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(
        run, "grp string, held boolean, part int, n binary, r binary, v long, vr long, total long, total_r long"
    )


def _met(groups: DataFrame, replies: DataFrame, counts: str) -> DataFrame:
    """Groups, each before its answers, in one stream; counts: n for those of all training documents, r for those that EM may see."""
    own = replies.where("grp is not null").select("grp", F.lit(1).alias("role"), "part", F.col(counts).alias("n"))
    both = groups.select("grp", "blocks").withColumn("role", F.lit(0)).unionByName(own, allowMissingColumns=True)
    return both.repartition("grp").sortWithinPartitions("grp", "role", "part")


def _answered(batches, parts: int):
    """(block, (c(pair), c(context), c(word)) per distinct pair) of every block. Holds one group's blocks and answers."""

    def told():
        every = np.concatenate([b.keys for b in blocks])
        order = np.argsort(every, kind="stable")
        new = np.diff(every[order], prepend=every[order[:1]] - np.uint64(1)) != 0
        place = np.empty(len(every), np.int32)
        place[order] = np.cumsum(new) - 1
        keys = every[order[new]]
        word = _is_word(keys)
        n, context = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        for part, own in _ranges(keys, parts):
            flat, size = replies[part], own.stop - own.start
            n[own] = flat[:size]
            context[own][word[own]] = flat[size:]
        at = 0
        for b in blocks:
            got, around = n[place[at : at + len(b.keys)]], context[place[at : at + b.n_words]]
            at += len(b.keys)
            yield b, (got[b.n_words :], around[b.first], got[b.second])

    group, blocks, replies = None, [], {}
    for row in _rows(batches):
        if row["grp"] != group:
            if blocks:
                yield from told()
            group, blocks, replies = row["grp"], [], {}
        if row["role"] == 0:
            blocks = [_Block(b) for b in row["blocks"]]
        else:
            replies[row["part"]] = _small_open(row["n"])
    if blocks:
        yield from told()


def _bucket(context: np.ndarray) -> np.ndarray:
    return np.minimum(BUCKETS - 1, np.where(context > 0, 1 + np.log2(np.maximum(context, 1)).astype(np.int64), 0))


def cells(met: DataFrame, total: int, distinct: int, parts: int) -> DataFrame:
    """(bucket, bigram, unigram, n) of the held-out fold: ratios to the uniform estimate in quarters of a power of two."""

    def run(batches):
        for block, (pair, context, word) in _answered(batches, parts):
            with np.errstate(divide="ignore", invalid="ignore"):
                two = np.where(pair > 0, np.round(STEPS * np.log2(pair / np.maximum(context, 1) * (distinct + 1))), FLOOR).astype(np.int64)
                one = np.where(word > 0, np.round(STEPS * np.log2(word / max(total, 1) * (distinct + 1))), FLOOR).astype(np.int64)
            code = (_bucket(context) * 4096 + (two + 2048)) * 4096 + (one + 2048)
            got, at = np.unique(code, return_inverse=True)
            n = np.bincount(at, weights=block.pair_n).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(got // 4096 // 4096), pa.array(got // 4096 % 4096 - 2048), pa.array(got % 4096 - 2048), pa.array(n)], ["bucket", "bigram", "unigram", "n"])

    return met.mapInArrow(run, "bucket long, bigram long, unigram long, n long").groupBy("bucket", "bigram", "unigram").agg(F.sum("n").alias("n"))


def learned(found: list, rounds: int = 60) -> np.ndarray:
    """The weights [bucket, (bigram, unigram, uniform)] by expectation-maximisation over the cells."""
    weights = np.tile(np.array([0.5, 0.4, 0.1]), (BUCKETS, 1))
    weights[0] = [0.0, 0.8, 0.2]  # a context never seen has no bigram estimate
    if not found:
        return weights
    cell = np.array(found, np.float64)
    bucket = cell[:, 0].astype(int)
    ratio = np.stack([np.where(cell[:, k] > FLOOR, 2.0 ** (cell[:, k] / STEPS), 0.0) for k in (1, 2)] + [np.ones(len(cell))], axis=1)
    for _ in range(rounds):
        post = weights[bucket] * ratio
        post *= (cell[:, 3] / post.sum(1))[:, None]
        sums = np.stack([np.bincount(bucket, weights=post[:, k], minlength=BUCKETS) for k in range(3)], axis=1)
        seen = sums.sum(1) > 0
        # a little of the prior keeps every weight of the lower orders above zero
        weights[seen] = (sums[seen] + [0.0, 1e-3, 1e-3]) / (sums[seen].sum(1, keepdims=True) + 2e-3)
    return weights


SCORE_SCHEMA = "row long, id long, n_tokens long, n_known long, base_score double, score double"


def scores(met: DataFrame, total: int, distinct: int, weights: np.ndarray, parts: int) -> DataFrame:
    def run(batches):
        for block, (pair, context, word) in _answered(batches, parts):
            w = weights[_bucket(context)]
            p = w[:, 0] * pair / np.maximum(context, 1) + w[:, 1] * word / max(total, 1) + w[:, 2] / (distinct + 1)
            base = np.log10((word + 1) / (total + distinct + 1))
            starts = np.cumsum(block.sizes) - block.sizes
            of = block.pair_of
            yield pa.RecordBatch.from_arrays(
                [pa.array(block.rows), pa.array(block.docs, mask=block.docs == NO_ID), pa.array(block.sizes), pa.array(np.add.reduceat((word > 0)[of].astype(np.int64), starts)), pa.array(np.add.reduceat(base[of], starts)), pa.array(np.add.reduceat(np.log10(p)[of], starts))],
                ["row", "id", "n_tokens", "n_known", "base_score", "score"],
            )

    return met.mapInArrow(run, SCORE_SCHEMA)


def score(docs: DataFrame, fold, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(row, id, n_tokens, n_known, base_score, score, train_tokens) per row of docs.

    fold: a column that is TRAIN, HELD (training documents whose counts teach the weights) or OUT. Row numbers are made
    once and stay with the blocks; they tell repeated ids, and the pieces of a cut text, apart.
    """
    named = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).cast("long").alias("id"), fold.cast("int").alias("fold"), F.col(text_col).cast("string").alias("text"))
    groups = _shared.written(groups_of(named), "groups")
    parts = max(LEAST_PARTS, groups.count() * GROUP_BLOCKS // PART_BLOCKS)
    replies = _shared.written(answers(questions(groups, parts), parts), "answers")
    r = replies.where("grp is null").agg(*[F.coalesce(F.sum(c), F.lit(0)) for c in ("v", "vr", "total", "total_r")]).first()
    distinct, distinct_r, total, total_r = r
    held = cells(_met(groups.where("held"), replies.where("held"), "r"), total_r, distinct_r, parts)
    weights = learned([tuple(c) for c in held.select("bucket", "bigram", "unigram", "n").collect()])
    pieces = scores(_met(groups, replies, "n"), total, distinct, weights, parts)
    whole = pieces.groupBy("row").agg(F.first("id").alias("id"), *[F.sum(c).alias(c) for c in ("n_tokens", "n_known", "base_score", "score")])
    return whole.withColumn("train_tokens", F.lit(total).cast("long"))


def folds(id_col: str = "doc_id"):
    """Contract: documents whose remainder modulo 7 is 2 are kept out of training; of the others about one in 16 is held out for EM."""
    out = F.coalesce(_shared.fold(id_col, 7) == 2, F.lit(False))
    held = F.coalesce(F.pmod(F.xxhash64(F.col(id_col)), F.lit(16)) == 3, F.lit(False))
    return F.when(out, OUT).when(held, HELD).otherwise(TRAIN)


def op8_lm_scoring(spark, sf_dir: str) -> DataFrame:
    """The model's log10 probability of every document, with the contract's base score beside it."""
    out = score(_shared.table(spark, sf_dir, "documents"), folds())
    held_out = F.coalesce(F.crc32(F.col("id").cast("string").cast("binary")) % 7 == 2, F.lit(False))
    return out.select(F.col("id").alias("doc_id"), held_out.alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
