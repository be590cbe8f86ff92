"""Removal of token windows that repeat across documents, by Rabin-Karp hashes.

The rule: a window is `width` consecutive words of one document; each word covered by a
window whose word sequence also starts in a document with a smaller id is removed.

Plan, with little data moved however large the corpus is:

1. Each window is represented by the least hash of its 16-word sub-windows. Equal
   windows have equal representatives and neighbouring windows mostly share one, so a
   document has about one representative for every 18 words.
2. Spark counts the representatives; those held by one document alone are gone.
3. Only windows with a shared representative are hashed whole (96 bits) and reduced to
   the smallest document id of each hash; a join returns the repeated positions.
4. Repeated positions merge into maximal removal intervals per document.

Every exchange is a keyed aggregation with partial sums or a join. The join of the windows
takes its key in another form than the aggregation before it: both its sides are then
exchanges of their own, and Spark may split the partition of a passage that a third of all
documents hold. The join of the representatives, of one row for some 18 words, stays as it is.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K

SUB = 16


def _minima(g: np.ndarray, width: int) -> np.ndarray:
    """The least of every `width` neighbours, by doubling."""
    have, out = 1, g
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[: len(out) - step], out[step:])
        have += step
    return out


def _representatives(w: np.ndarray, width: int, sub: int) -> np.ndarray:
    """One 64-bit value for each window of w."""
    return _minima(K.grams(w, sub, 7), width - sub + 1)


def _words(col, hasher, is_word):
    """(row, word hashes) of every row of a column."""
    for i, _, buf, offs in K.slices(col):
        w, bounds = K.words(buf, offs, hasher, is_word)
        for r in range(len(bounds) - 1):
            yield i + r, w[bounds[r] : bounds[r + 1]]


def _emit_representatives(width, sub):
    def run(batches):
        hasher, is_word = K.Hasher(), K.blank_table()
        for batch in batches:
            ids = batch.column("doc_id")
            keys, docs = [], []
            for r, w in _words(batch.column("text"), hasher, is_word):
                if len(w) >= width:
                    keys.append(np.unique(_representatives(w, width, sub)))
                    docs.append(np.full(len(keys[-1]), ids[r].as_py(), np.int64))
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(K.signed(np.concatenate(keys))), pa.array(np.concatenate(docs))], ["rep", "doc_id"])

    return run


def _emit_windows(width, sub):
    def run(batches):
        hasher, is_word = K.Hasher(), K.blank_table()
        for batch in batches:
            ids, shared, later = batch.column("doc_id"), batch.column("shared"), batch.column("later")
            out, size = [], 0
            for r, w in _words(batch.column("text"), hasher, is_word):
                if len(w) < width:
                    continue
                reps = K.signed(_representatives(w, width, sub))
                known = np.asarray(shared[r].values)
                at = np.flatnonzero(np.isin(reps, known))
                if not len(at):
                    continue
                mine = np.asarray(later[r].values)[np.searchsorted(known, reps[at])] if len(known) else at
                h, g = K.rolling(w, width, 1)[at], K.rolling(w, width, 2)[at]
                out.append((K.signed(h), (g >> np.uint64(32)).astype(np.uint32).view(np.int32), np.full(len(at), ids[r].as_py(), np.int64), at.astype(np.int32), mine.astype(bool)))
                size += len(at)
                if size > 100_000:
                    yield _batch(out)
                    out, size = [], 0
            if out:
                yield _batch(out)

    return run


def _batch(parts):
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*parts, strict=True)], ["h", "g", "doc_id", "pos", "later"])


def _keyed(docs: DataFrame) -> DataFrame:
    """Ids as long and texts; without a cast that is not needed, so that equal scans stay equal plans."""
    whole = dict(docs.dtypes)["doc_id"] == "bigint"
    return docs.select("doc_id" if whole else F.col("doc_id").cast("long").alias("doc_id"), "text")


def _other(key: str):
    """The key under another name that the planner cannot tell from a new one: equal where the key is."""
    return F.col(key).bitwiseXOR(F.lit(1).cast("long"))


def repeated_windows(docs: DataFrame, width: int = 50) -> DataFrame:
    """(doc_id, positions): starts of the windows of a document that also start in one with a smaller id.

    Null or empty texts and texts of fewer than `width` words have no windows. Rows with
    a null id take no part. Ids are taken to be unique; repeated equal rows agree.
    """
    sub = min(SUB, width)
    docs = _keyed(docs).filter("doc_id is not null")
    reps = docs.mapInArrow(_emit_representatives(width, sub), "rep long, doc_id long")
    shared = reps.groupBy("rep").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).filter("low < high").select("rep", "low")
    held = reps.join(shared, "rep").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("rep", (F.col("doc_id") > F.col("low")).alias("later")))).alias("reps"))
    held = held.select("doc_id", F.col("reps.rep").alias("shared"), F.col("reps.later").alias("later"))
    windows = docs.join(held, "doc_id").select("doc_id", "text", "shared", "later").mapInArrow(_emit_windows(width, sub), "h long, g int, doc_id long, pos int, later boolean")
    first = windows.groupBy("h", "g").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).filter("low < high").select("h", "g", "low")
    hits = windows.filter("later").select(_other("h").alias("key"), "g", "doc_id", "pos").join(first.select(_other("h").alias("key"), "g", "low"), ["key", "g"]).filter("doc_id > low")
    return hits.groupBy("doc_id").agg(F.collect_list("pos").alias("positions"))


def _apply(width, with_text):
    def covered(n, positions):
        edge = np.zeros(n + 1, np.int64)
        p = np.unique(positions)
        p = p[p + width <= n]
        edge[p] += 1
        np.subtract.at(edge, p + width, 1)
        return np.cumsum(edge[:-1]) > 0

    def run(batches):
        for batch in batches:
            rows = []
            for text, positions in zip(batch.column("text"), batch.column("positions"), strict=True):
                raw = text.as_buffer().to_pybytes().split() if text.is_valid else []
                kept, spans = raw, []
                if positions.is_valid:
                    cover = covered(len(raw), np.asarray(positions.values, dtype=np.int64))
                    kept = [x for x, gone in zip(raw, cover.tolist(), strict=True) if not gone]
                    spans = np.column_stack(K.runs(cover, np.zeros(1, np.int64))).tolist()
                joined = b" ".join(kept)
                rows.append((len(raw), len(raw) - len(kept), hashlib.sha256(joined).hexdigest(), [{"from": a, "to": b} for a, b in spans], joined.decode() if with_text else None))
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("from", pa.int64()), ("to", pa.int64())])), pa.string()]
            cols = [pa.array(x, t) for x, t in zip(zip(*rows, strict=True), kinds, strict=True)] if rows else [pa.array([], t) for t in kinds]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *cols], ["doc_id", "n_words", "n_removed", "kept_sha256", "removed", "kept_text"])

    return run


def remove_repeats(docs: DataFrame, width: int = 50, with_text: bool = True) -> DataFrame:
    """Every document with its repeated windows removed.

    Returns doc_id, n_words, n_removed, kept_sha256, removed (maximal intervals of word
    positions, end excluded) and, if wanted, kept_text (kept words joined by one space).
    A null text has no words. One row comes back for every row given.
    """
    docs = _keyed(docs)
    # the same filter as in repeated_windows: both joins then read one exchange of the texts
    met = docs.filter("doc_id is not null").join(repeated_windows(docs, width), "doc_id", "left").select("doc_id", "text", "positions")
    rest = docs.filter("doc_id is null").withColumn("positions", F.lit(None).cast("array<int>"))
    out = met.union(rest).mapInArrow(_apply(width, with_text), "doc_id long, n_words long, n_removed long, kept_sha256 string, removed array<struct<from:long,to:long>>, kept_text string")
    return out if with_text else out.drop("kept_text")
