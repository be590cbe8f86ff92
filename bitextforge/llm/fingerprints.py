"""One-permutation MinHash fingerprints with optimal densification and b-bit packing.

A shingle is hashed once; the high part of the hash chooses a bin and the low part
competes for its minimum. Empty bins copy a non-empty one found by a universal hash of
(bin, attempt), which is the densification of least variance and makes the bins of two
sets agree with probability J. Only the low `bits` of each bin are stored; the estimate
takes out the chance agreement of 2**-bits.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .session import labels

BINS, BITS, WIDTH = 256, 8, 5
#: No more blocks than this, so that what the driver knows of them has a fixed size.
MOST_BLOCKS = 1 << 14


def bin_minima(sets: list[np.ndarray], bins: int = BINS) -> np.ndarray:
    """The least hash of each bin after densification; a row of an empty set is all ones."""
    n = len(sets)
    none = np.uint64(0xFFFFFFFFFFFFFFFF)
    least = np.full(n * bins, none, np.uint64)
    sizes = np.array([len(s) for s in sets], np.int64)
    if sizes.sum():
        h = np.concatenate(sets)
        at = np.repeat(np.arange(n), sizes) * bins + ((h >> np.uint64(40)) % np.uint64(bins)).astype(np.int64)
        np.minimum.at(least, at, K.mix(h ^ np.uint64(0x5851F42D4C957F2D)) >> np.uint64(1))
    least = least.reshape(n, bins)
    full = least != none
    out = least.copy()
    rows, cols = np.nonzero(~full & full.any(axis=1)[:, None])
    attempt = 0
    while len(rows):
        attempt += 1
        source = (K.mix(cols.astype(np.uint64) * np.uint64(0x100000001) + np.uint64(attempt << 16)) % np.uint64(bins)).astype(np.int64)
        hit = full[rows, source]
        out[rows[hit], cols[hit]] = least[rows[hit], source[hit]]
        rows, cols = rows[~hit], cols[~hit]
    return out


def pack(minima: np.ndarray, bits: int = BITS) -> list[str]:
    """The low bits of every bin, packed, as hex."""
    low = (K.mix(minima) & np.uint64((1 << bits) - 1)).astype(np.uint8)
    packed = np.packbits(np.unpackbits(low[:, :, None], axis=2)[:, :, 8 - bits :].reshape(len(low), -1), axis=1)
    return [x.tobytes().hex() for x in packed]


def likeness(a: np.ndarray, b: np.ndarray, empty_a: np.ndarray, empty_b: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Estimated similarity of rows of minima, corrected for agreement by chance; two empty sets are alike."""
    mask = np.uint64((1 << bits) - 1)
    agree = ((K.mix(a) & mask) == (K.mix(b) & mask)).mean(axis=1)
    chance = 2.0**-bits
    j = np.clip((agree - chance) / (1 - chance), 0, 1)
    return np.where(empty_a | empty_b, (empty_a & empty_b).astype(float), j)


class Printer:
    """Fingerprints of many texts at once."""

    def __init__(self, width: int = WIDTH, bins: int = BINS):
        self.width, self.bins, self.hasher, self.is_word = width, bins, K.Hasher(), K.blank_table()

    def minima(self, col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(minima, whether the row has no words)."""
        sets = []
        for _, _, buf, offs in K.slices(col):
            sets += K.shingles(*K.words(buf, offs, self.hasher, self.is_word), self.width)
        return bin_minima(sets, self.bins), np.array([not len(s) for s in sets], bool)


def fingerprint(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, fingerprint) of every document; null and empty texts have the fingerprint of the empty set."""

    def run(batches):
        printer = Printer(width)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(pack(printer.minima(batch.column("text"))[0]), pa.string())], ["doc_id", "fingerprint"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, fingerprint string")


def _neighbours(width):
    """Rows come sorted by (block, doc_id, ahead); a row with ahead set only closes its block."""

    def run(batches):
        printer = Printer(width)
        held = None  # the row whose successor is not known yet
        for batch in batches:
            rows = zip(*(batch.column(c).to_pylist() for c in ("block", "doc_id", "ahead", "text")), strict=True)
            ready = []
            for block, doc_id, ahead, text in rows:
                if held is not None and held[0] == block:
                    ready.append((held[1], held[2], text or ""))
                held = None if ahead else (block, doc_id, text or "")
                if len(ready) >= 256:
                    yield _compare(printer, ready)
                    ready = []
            if ready:
                yield _compare(printer, ready)

    return run


def edit(text: str, following: str) -> str:
    """text with its last half replaced by the start of the following one."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _compare(printer, ready):
    edited = [edit(t, n) for _, t, n in ready]
    (a, ea), (b, eb), (c, ec) = (printer.minima(pa.array(x, pa.large_string())) for x in ([t for _, t, _ in ready], edited, [n for _, _, n in ready]))
    cols = [pa.array([d for d, _, _ in ready], pa.int64()), pa.array([len(t) for _, t, _ in ready], pa.int64()), pa.array([hashlib.sha256(x.encode()).hexdigest() for x in edited]), pa.array(pack(a)), pa.array(pack(b)), pa.array(likeness(a, b, ea, eb)), pa.array(likeness(a, c, ea, ec))]
    return pa.RecordBatch.from_arrays(cols, ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])


def with_edits(docs: DataFrame, width: int = WIDTH, per_block: int = 4000) -> DataFrame:
    """Fingerprints of every text, of its edited text, and their likeness.

    The edit needs the next document by id (after the last comes the first). Ids are cut
    into blocks by quantiles, of about `per_block` documents or, beyond MOST_BLOCKS blocks,
    more; the first document of a block is also sent to the block before it, so texts move
    once. Each block is a task of its own, which streams its rows in order. Rows with a
    null id have no place in the order and are left out; null texts count as empty. Ids
    must be unique.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("doc_id is not null")
    n = docs.count()
    blocks = min(MOST_BLOCKS, max(1, -(-n // per_block)))
    splits = docs.agg(F.percentile_approx("doc_id", [i / blocks for i in range(1, blocks)], 20 * blocks)).first()[0] if blocks > 1 else []
    splits = np.array(sorted(set(splits)), np.int64)
    label = np.array(labels(docs.sparkSession, len(splits) + 1), np.int32)

    @F.pandas_udf("int")
    def block_of(ids: pd.Series) -> pd.Series:
        return pd.Series(label[np.searchsorted(splits, ids.to_numpy(), "right")])

    placed = docs.select(block_of("doc_id").alias("block"), "doc_id", "text")
    heads = sorted((r.first, r.block) for r in docs.select(block_of("doc_id").alias("block"), "doc_id").groupBy("block").agg(F.min("doc_id").alias("first")).collect())
    if not heads:
        return placed.select("doc_id", "text").mapInArrow(lambda it: iter(()), "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
    before = {first: heads[i - 1][1] for i, (first, _) in enumerate(heads)}
    spark = docs.sparkSession
    also = F.broadcast(spark.createDataFrame(list(before.items()), "doc_id long, before int"))
    ahead = placed.join(also, "doc_id").select(F.col("before").alias("block"), "doc_id", F.lit(True).alias("ahead"), "text")
    rows = placed.select("block", "doc_id", F.lit(False).alias("ahead"), "text").union(ahead)
    # a block's closing row comes after all of its own, also when it is the first document of all
    rows = rows.repartition(len(label), "block").sortWithinPartitions("block", "ahead", "doc_id")
    return rows.mapInArrow(_neighbours(width), "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
