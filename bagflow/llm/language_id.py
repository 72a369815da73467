"""Language identification: multinomial naive Bayes over hashed character n-grams.

A text is read as lower-cased letters; every other character is a word border. Its features are the n-grams of one to
three characters that hold a letter, hashed into 2**BUCKET_BITS buckets. The model is one matrix of log-probabilities,
labels x buckets, broadcast to the executors; its size is bounded by the bucket count times `max_labels`. A batch of
texts is scored in numpy as one long array of code points: each n-gram picks its row of the matrix, and the rows
of a text are summed. Long texts are read in slices that share the letters at their borders, so no n-gram is lost.

Fitting reads at most about `rows_per_label` labelled rows of each language, chosen by a hash of the text and id
(a documented bound on a classifier's sample); counts of languages cover all labelled rows.

Defined cases: null text, empty text or a text without letters is `und` with score 0; a null id is scored like any
other, is never held out and may be learned from; ties between languages go to the first by name; rows repeat as they
are; without any labelled row every text is `und`, and `keep_known` keeps those with letters; more labels than `max_labels` (a parameter) are an
error; extra columns, whatever their names, are ignored by `predict` and kept by `keep_known`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _shared

BUCKET_BITS = 16
ORDERS = (1, 2, 3)
SLICE = 1 << 19  # code points that are held as features at once; where a long text is cut bears on memory only

_tables: dict = {}


def letter_table() -> np.ndarray:
    """For each code point its lower-case letter, or 0 where it is no letter. Built once per worker."""
    if "letters" not in _tables:
        t = np.zeros(0x110000, np.uint32)
        for c in range(0x110000):
            ch = chr(c)
            if ch.isalpha():
                low = ch.lower()
                t[c] = ord(low) if len(low) == 1 else c
        _tables["letters"] = t
    return _tables["letters"]


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)


def buckets(letters: np.ndarray) -> list[np.ndarray]:
    """For each order the bucket of the n-gram starting at each place; the bucket after the last is for none.

    letters holds zeros at borders; n-grams of borders only, and those that would run over the end, count as none.
    """
    none = 1 << BUCKET_BITS
    out = []
    mixed = np.zeros(len(letters), np.uint32)
    held = np.zeros(len(letters), bool)
    for k in range(max(ORDERS)):
        nxt = np.zeros(len(letters), np.uint32)
        nxt[: len(letters) - k] = letters[k:]
        mixed = (mixed ^ nxt) * np.uint32(0x85EBCA6B) + np.uint32(k + 1)
        held = held | (nxt != 0)
        if k + 1 in ORDERS:
            b = ((mixed ^ (mixed >> np.uint32(15))) * np.uint32(0x9E3779B1)) >> np.uint32(32 - BUCKET_BITS)
            out.append(np.where(held, b, none).astype(np.int32))
    return out


def _pieces(texts):
    """(row numbers, starts, letters, beyond) of slices of the batch: rows follow each other with borders between them.

    A text longer than a slice counts as several stretches of one row. Each but its last one goes on with the letters that
    n-grams starting in it need; `beyond` has the places of these, where no n-gram is counted twice.
    """
    rows, starts, parts, beyond, size = [], [], [], [], 0
    ahead = max(ORDERS) - 1
    border = np.zeros(max(ORDERS), np.uint32)
    table = letter_table()

    def told():
        return np.array(rows), np.array(starts), np.concatenate(parts), np.array(beyond, np.int64)

    for i, text in enumerate(texts):
        if not text:
            continue
        whole = table[code_points(text)]
        for lo in range(0, len(whole), SLICE):
            part = whole[lo : lo + SLICE + ahead]
            rows.append(i)
            starts.append(size)
            parts += [part, border]
            beyond += range(size + SLICE, size + len(part))
            size += len(part) + len(border)
            if size >= SLICE:
                yield told()
                rows, starts, parts, beyond, size = [], [], [], [], 0
    if rows:
        yield told()


def features(letters: np.ndarray, beyond: np.ndarray) -> list[np.ndarray]:
    """The buckets of a slice; places beyond a cut count as none."""
    out = buckets(letters)
    for own in out:
        own[beyond] = 1 << BUCKET_BITS
    return out


def fit(docs: DataFrame, id_col: str = "doc_id", rows_per_label: int = 2500, max_labels: int = 256) -> tuple[list[str], np.ndarray]:
    """(labels, matrix of log-probabilities [buckets + 1, labels]; the last row is zero) from docs (text, lang)."""
    labelled = docs.where("lang is not null and text is not null")
    # languages are few; a column of more values than the parameter allows is refused, as the matrix would grow with it
    sizes = {r[0]: r[1] for r in labelled.groupBy("lang").count().orderBy("lang").limit(max_labels + 1).collect()}
    if len(sizes) > max_labels:
        raise ValueError(f"more than {max_labels} labels: not a language column, or raise max_labels")
    labels = sorted(sizes)
    if not labels:
        return [], np.zeros(((1 << BUCKET_BITS) + 1, 0), np.float32)
    share = F.create_map(*[x for k in labels for x in (F.lit(k), F.lit(min(1.0, rows_per_label / sizes[k])))])
    unit = F.pmod(F.xxhash64(F.col(id_col).cast("string"), F.crc32(F.col("text").cast("binary"))), F.lit(1 << 20)) / float(1 << 20)
    sample = labelled.where(unit < share[F.col("lang")]).select("lang", "text")

    def count(batches):
        totals = np.zeros((len(labels), (1 << BUCKET_BITS) + 1), np.int64)
        at = {k: i for i, k in enumerate(labels)}
        for b in batches:
            langs = b.column(0).to_pylist()
            for rows, starts, letters, beyond in _pieces(b.column(1).to_pylist()):
                ends = np.append(starts[1:], len(letters))
                for own in features(letters, beyond):
                    for r, lo, hi in zip(rows.tolist(), starts.tolist(), ends.tolist(), strict=True):
                        totals[at[langs[r]]] += np.bincount(own[lo:hi], minlength=totals.shape[1])
        yield pa.RecordBatch.from_arrays(
            [pa.array(range(len(labels)), pa.int32()), pa.array([t.astype("<i8").tobytes() for t in totals], pa.binary())], ["label", "counts"]
        )

    counts = np.zeros((len(labels), (1 << BUCKET_BITS) + 1), np.int64)
    # the sample is bounded, so a few tasks count it, and a few arrays of fixed size reach the driver
    for row in sample.coalesce(8).mapInArrow(_shared.given_back(count), "label int, counts binary").toLocalIterator():
        counts[row[0]] += np.frombuffer(row[1], "<i8")
    counts = counts[:, :-1] + 0.5
    logp = np.log(counts / counts.sum(1, keepdims=True))
    return labels, np.vstack([logp.T, np.zeros((1, len(labels)))]).astype(np.float32)


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray], text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """The columns `keep` of docs with lang_pred and score: the posterior of the language under equal priors."""
    labels, matrix = model
    shipped = docs.sparkSession.sparkContext.broadcast((labels, matrix))
    schema = docs.select(*keep).schema.add("lang_pred", "string").add("score", "double")
    width = len(keep)

    def run(batches):
        names, logp = shipped.value
        columns = [np.ascontiguousarray(logp[:, k]) for k in range(len(names))]
        for b in batches:
            n = b.num_rows
            total = np.zeros((n, len(names)))
            seen = np.zeros(n, np.int64)
            for rows, starts, letters, beyond in _pieces(b.column(width).to_pylist()):
                np.add.at(seen, rows, np.add.reduceat((letters != 0).astype(np.int64), starts))
                grams = features(letters, beyond)
                for k, col in enumerate(columns):
                    per_place = col[grams[0]]
                    for g in grams[1:]:
                        per_place += col[g]
                    np.add.at(total[:, k], rows, np.add.reduceat(per_place, starts, dtype=np.float64))
            if names:
                best = total.argmax(1)
                score = 1 / np.exp(total - total.max(1, keepdims=True)).sum(1)
            known = (seen > 0) & bool(names)
            lang = [names[best[i]] if known[i] else "und" for i in range(n)]
            score = np.where(known, score if names else 0.0, 0.0)
            yield pa.RecordBatch.from_arrays([*b.columns[:width], pa.array(lang, pa.string()), pa.array(score)], schema.names)

    return docs.select(*keep, F.col(text_col).cast("string").alias("__text")).mapInArrow(_shared.given_back(run), schema)


def held_out(id_col: str = "doc_id"):
    return F.coalesce(_shared.fold(id_col, 3) == 1, F.lit(False))


def op2_language_id(spark, sf_dir: str) -> DataFrame:
    """The language of every document, learned from those that are not held out."""
    docs = _shared.table(spark, sf_dir, "documents")
    model = fit(docs.where(~held_out()))
    found = predict(docs.select("doc_id", "text"), model, keep=("doc_id",))
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def keep_known(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """docs without texts that have no letters; a null language becomes the predicted one, if any row tells a language."""
    columns = docs.columns
    # columns go under numbers meanwhile, so that any names will do
    named = docs.toDF(*[f"c{i}" for i in range(len(columns))])
    own = {c: f"c{i}" for i, c in enumerate(columns)}
    slim = named.select(F.col(own[id_col]).alias("doc_id"), F.col(own[text_col]).alias("text"), F.col(own[lang_col]).alias("lang"))
    labels, matrix = fit(slim.where(~held_out()))
    known = bool(labels)
    # without labels one nameless language stands for all, so that texts with letters stay
    model = (labels, matrix) if known else ([""], np.zeros((len(matrix), 1), np.float32))
    found = predict(named, model, own[text_col], keep=tuple(named.columns)).where("lang_pred <> 'und'")
    lang = F.coalesce(own[lang_col], "lang_pred") if known else F.col(own[lang_col])
    return found.select(*[(lang if c == lang_col else F.col(own[c])).alias(c) for c in columns])
