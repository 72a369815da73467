r"""Byte-level BPE encoding and decoding by recursive queries, one DuckDB database per partition.

Encoding: a text is cut into the matches of the tokenizer's pattern, and each match (a word) is encoded by itself. The
partition's new words become rows of a table of token lists, one token per byte at first. A recursive query unnests
each word's token positions to rows, joins neighbours to the merge table, takes for each word its leftmost pair
of least rank, contracts it, and goes on with the words that had a pair until none is left. It is keyed by word, so only
the latest state of each word is held, and words are handed to it in portions of `BYTES_AT_ONCE`.

A word of more than `WINDOW` bytes goes through the same query as overlapping windows, which are then spliced at a token that two
windows share. That is exact, whatever the ranks: contractions inside a stretch of whole tokens never depend on what
is outside it, so tokens are the encoding of their bytes if each two neighbours are the encoding of theirs, and in a
splice each two neighbours come from one window. Windows without a shared token are tried again with longer ones, up to the whole word.

Decoding: token-position rows join the vocabulary and are concatenated in order of position. Pieces are
held as Latin-1 strings, one character per byte, so tokens that end inside a character are no trouble.

What has been encoded is remembered per partition, in a table of bounded size. The vocabulary reaches the executors by broadcast; its size is checked.

Defined cases: null and empty texts have no tokens, the ids "" and the decoded bytes b""; repeated rows stay; a lone
surrogate can't occur in a table's text; an empty table gives an empty result; other columns are ignored or kept.
"""

from __future__ import annotations

import base64
import hashlib
from array import array
from bisect import bisect_left, bisect_right
from itertools import filterfalse

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType

from . import _shared

WINDOW, OVERLAP = 256, 64
BYTES_AT_ONCE = 1 << 18
KNOWN_WORDS = 200_000
TOKENS_AT_ONCE = 500_000
MAX_VOCABULARY_BYTES = 32 << 20
PLACES = 1 << 32  # more than a word has bytes

ENCODE = f"""
WITH RECURSIVE words(word, toks) USING KEY (word) AS (
  SELECT word, toks FROM fresh
  UNION ALL
  SELECT words.word, words.toks[:spot - 1] || [best_rank] || words.toks[spot + 2:]
  FROM words JOIN (
    SELECT word, (min(code) // {PLACES})::INT AS best_rank, min(code) % {PLACES} AS spot
    FROM (
      SELECT p.word, m.rank * {PLACES} + p.pos AS code
      FROM (SELECT word, unnest(toks[:-2]) AS tok, unnest(toks[2:]) AS nxt, unnest(range(1, len(toks))) AS pos FROM words) p
      JOIN merges m ON m.a = p.tok AND m.b = p.nxt)
    GROUP BY word) best USING (word)
)
SELECT word, array_to_string(toks, ' ') AS ids FROM words
"""

DECODE = "SELECT doc, array_to_string(list(piece ORDER BY pos), '') AS bytes FROM tokens JOIN pieces USING (id) GROUP BY doc"


def read_ranks(path: str) -> bytes:
    with open(path, "rb") as f:
        raw = f.read(MAX_VOCABULARY_BYTES + 1)
    if len(raw) > MAX_VOCABULARY_BYTES:
        raise ValueError("the vocabulary is too large to be sent to every executor")
    return raw


class Codec:
    """One partition's database and memory. One thread, bounded memory, nothing on disk."""

    def __init__(self, raw: bytes, pattern: str, memory_mb: int = 128):
        import duckdb
        import regex

        self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, raw.splitlines())}
        self.pattern = regex.compile(pattern)
        self.db = duckdb.connect(config={"threads": 1, "memory_limit": f"{memory_mb}MB", "temp_directory": ""})
        a, b, rank = [], [], []
        for piece, r in self.ranks.items():
            for i in range(1, len(piece)):
                left, right = self.ranks.get(piece[:i]), self.ranks.get(piece[i:])
                if left is not None and right is not None:
                    a.append(left), b.append(right), rank.append(r)
        self._load("merges", pa.table({"a": pa.array(a, pa.int32()), "b": pa.array(b, pa.int32()), "rank": pa.array(rank, pa.int64())}))
        self._load("pieces", pa.table({"id": pa.array(self.ranks.values(), pa.int32()), "piece": [p.decode("latin-1") for p in self.ranks]}))
        self.first = np.array([self.ranks[bytes([k])] for k in range(256)], np.int32)
        self.size = np.zeros(max(self.ranks.values()) + 1, np.int64)
        self.size[list(self.ranks.values())] = [len(p) for p in self.ranks]
        self.words: dict[str, str] = {}

    def _load(self, name: str, rows: pa.Table) -> None:
        self.db.register("loading", rows)
        self.db.execute(f"CREATE TABLE {name} AS SELECT * FROM loading")
        self.db.unregister("loading")

    def contracted(self, raws: list[bytes]) -> list[str]:
        """The ids, in decimal, of stretches of bytes, each by itself, in order."""
        sizes = np.fromiter(map(len, raws), np.int64, len(raws))
        found = np.empty(len(raws), object)
        lo = 0
        while lo < len(raws):
            ends = np.cumsum(sizes[lo : lo + BYTES_AT_ONCE])
            hi = lo + max(1, int(np.searchsorted(ends, BYTES_AT_ONCE, side="right")))
            toks = self.first[np.frombuffer(b"".join(raws[lo:hi]), np.uint8)]
            offsets = np.append(0, ends[: hi - lo]).astype(np.int32)
            rows = pa.table({"word": pa.array(np.arange(lo, hi, dtype=np.int32)), "toks": pa.ListArray.from_arrays(pa.array(offsets), pa.array(toks))})
            self.db.register("fresh", rows)
            got = self.db.execute(ENCODE).fetchnumpy()
            self.db.unregister("fresh")
            found[np.asarray(got["word"])] = np.asarray(got["ids"], object)
            lo = hi
        return found.tolist()

    def learn(self, fresh: list[str]) -> None:
        """Encode words that aren't known yet."""
        raws = list(map(str.encode, fresh))
        whole = list(map(self.ranks.get, raws))
        short = [k for k, r in enumerate(whole) if r is None and len(raws[k]) <= WINDOW]
        self.words.update((w, str(r)) for w, r in zip(fresh, whole, strict=True) if r is not None)
        self.words.update(zip([fresh[k] for k in short], self.contracted([raws[k] for k in short]), strict=True))
        for w, raw, r in zip(fresh, raws, whole, strict=True):
            if r is None and len(raw) > WINDOW:
                self.words[w] = " ".join(map(str, self.spliced(raw)))

    def spliced(self, raw: bytes) -> array:
        """The tokens of a long word, from those of its windows."""
        starts = range(0, len(raw) - OVERLAP, WINDOW - OVERLAP)
        distinct = list({raw[k : k + WINDOW] for k in starts})
        known = {r: np.fromstring(ids, np.int32, sep=" ") for r, ids in zip(distinct, self.contracted(distinct), strict=True)}
        ids, ends = array("i"), array("q")  # of the word's head so far: its tokens, and where they end
        for start in starts:
            stop, lo = min(len(raw), start + WINDOW), start
            while True:
                window = raw[lo:stop]
                if window not in known:
                    known[window] = np.fromstring(self.contracted([window])[0], np.int32, sep=" ")
                own = known[window]
                till = lo + np.cumsum(self.size[own])
                at = self._shared_token(ends, own, till, lo) if lo else (0, 0)
                if at:
                    mine, other = at
                    del ids[mine:], ends[mine:]
                    ids.frombytes(own[other:].astype(np.int32).tobytes())
                    ends.frombytes(till[other:].astype(np.int64).tobytes())
                    break
                # none: begin at the start of a token, farther back each time
                back = lo if lo == start else max(0, stop - 2 * (stop - lo))
                k = bisect_right(ends, back) - 1
                earlier = ends[k] if k >= 0 else 0
                lo = earlier if earlier < lo else (ends[k - 1] if k > 0 else 0)
        return ids

    @staticmethod
    def _shared_token(ends: array, own: np.ndarray, till: np.ndarray, lo: int):
        """(number in the head, number in the window) after the first token that both have at one place, or None."""
        begin = lo
        for k, end in enumerate(till.tolist()):
            at = bisect_left(ends, end)
            if at == len(ends):
                return None
            if ends[at] == end and (ends[at - 1] if at else 0) == begin:
                return at + 1, k + 1
            begin = end
        return None

    def encode(self, texts: list[str]) -> list[str]:
        """The ids of each text, in decimal, joined by spaces."""
        cut = [self.pattern.findall(t) for t in texts]
        fresh = list(filterfalse(self.words.__contains__, set().union(*cut)))
        if len(self.words) + len(fresh) > KNOWN_WORDS:  # forget all, then learn what these texts need
            self.words.clear()
            fresh = list(set().union(*cut))
        self.learn(fresh)
        known = self.words.__getitem__
        return [" ".join(map(known, row)) for row in cut]

    def decode(self, ids: list[np.ndarray]) -> list[bytes]:
        """The bytes of each sequence of ids."""
        sizes = [len(i) for i in ids]
        doc = np.repeat(np.arange(len(ids), dtype=np.int32), sizes)
        pos = np.arange(len(doc), dtype=np.int32)
        flat = np.concatenate(ids) if ids else np.zeros(0, np.int32)
        out = [b""] * len(ids)
        parts: dict[int, list[str]] = {}
        for lo in range(0, len(flat), TOKENS_AT_ONCE):
            hi = lo + TOKENS_AT_ONCE
            self.db.register("tokens", pa.table({"doc": doc[lo:hi], "pos": pos[lo:hi], "id": flat[lo:hi]}))
            for d, s in self.db.execute(DECODE).fetchall():
                parts.setdefault(d, []).append(s)
            self.db.unregister("tokens")
        for d, s in parts.items():
            out[d] = "".join(s).encode("latin-1")
        return out


def _grouped(texts: list[str], limit: int = 1 << 19):
    """Runs of texts of about `limit` characters; a longer text comes alone."""
    part, size = [], 0
    for t in texts:
        part.append(t)
        size += len(t)
        if size >= limit:
            yield part
            part, size = [], 0
    if part:
        yield part


def round_trip(docs: DataFrame, ranks: bytes, pattern: str, keep: tuple[str, ...] = (), text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """The columns `keep`, then n_tokens, ids_sha256, decoded_sha256 (and ids on request), one pass, no shuffle."""
    shipped = docs.sparkSession.sparkContext.broadcast(ranks)
    schema = docs.select(*keep).schema.add("n_tokens", "long").add("ids_sha256", "string").add("decoded_sha256", "string")
    if with_ids:
        schema = schema.add("ids", ArrayType(IntegerType()))
    width = len(keep)

    def run(batches):
        codec = None
        for b in batches:
            if codec is None and b.num_rows:
                codec = Codec(shipped.value, pattern)
            lo = 0
            for texts in _grouped([t or "" for t in b.column(width).to_pylist()]):
                coded = codec.encode(texts)
                ids = [np.fromstring(s, np.int32, sep=" ") for s in coded]
                back = codec.decode(ids)
                columns = [
                    pa.array([len(i) for i in ids], pa.int64()),
                    pa.array([hashlib.sha256(s.encode()).hexdigest() for s in coded], pa.string()),
                    pa.array([hashlib.sha256(t).hexdigest() for t in back], pa.string()),
                ]
                if with_ids:
                    columns.append(pa.array(ids, pa.list_(pa.int32())))
                own = b.slice(lo, len(texts))
                yield pa.RecordBatch.from_arrays([*own.columns[:width], *columns], schema.names)
                lo += len(texts)

    return docs.select(*keep, F.col(text_col).cast("string").alias("__text")).mapInArrow(_shared.given_back(run), schema)


def public_vocabulary() -> tuple[bytes, str]:
    from bagflow import _tokenizer_assets

    return read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), _tokenizer_assets.PATTERN


def op9_byte_bpe(spark, sf_dir: str) -> DataFrame:
    """Digests of the ids of every document and of what they decode to."""
    return round_trip(_shared.table(spark, sf_dir, "documents"), *public_vocabulary(), keep=("doc_id",))
