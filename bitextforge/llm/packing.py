"""Sum-of-squares online packing of documents into fixed windows.

Let N(h) be the number of open windows filled up to level h. A document's rest (what is
left after whole windows are cut off it) goes to the level where it makes the sum of
N(h)**2 smallest, found at once over the whole level array. At the end of a partition, and
whenever more than `max_open` windows are open, windows are consolidated: the emptiest are
cut to fill the fullest. A partition's last piece is cut into powers of two, which need
no padding.
"""

from __future__ import annotations

import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .tokens import Encoder

END = 2


class SumOfSquares:
    """Packs (document, start, ids) pieces; calls emit(pieces) with every finished window."""

    def __init__(self, width: int, emit, max_open: int = 512):
        self.width, self.emit, self.max_open = width, emit, max_open
        self.count = np.zeros(width + 1, np.int64)
        self.at: dict[int, list] = defaultdict(list)
        self.open = 0

    def level(self, size: int) -> int:
        """The level to put a rest of this size on; 0 opens a window."""
        n = self.count
        top = self.width - size
        gain = 2 * n[size:] + 1  # what level h + size adds
        gain[-1] = 0  # a full window counts no more
        gain = gain[: top + 1].copy()
        gain[1:] -= 2 * n[1 : top + 1] - 1
        allowed = n[: top + 1] > 0
        allowed[0] = True
        return int(np.where(allowed, gain, np.iinfo(np.int64).max).argmin())

    def add(self, doc, ids: np.ndarray) -> None:
        whole = len(ids) // self.width * self.width
        for s in range(0, whole, self.width):
            self.emit([(doc, s, ids[s : s + self.width])])
        if whole == len(ids):
            return
        rest = ids[whole:].copy()
        h = self.level(len(rest))
        pieces = []
        if h:
            pieces = self.at[h].pop()
            self.count[h] -= 1
            self.open -= 1
        self._put([*pieces, (doc, whole, rest)], h + len(rest))
        if self.open > self.max_open:
            self.consolidate(self.max_open // 2)

    def _put(self, pieces, filled):
        if filled == self.width:
            self.emit(pieces)
        else:
            self.at[filled].append(pieces)
            self.count[filled] += 1
            self.open += 1

    def consolidate(self, keep: int = 0) -> None:
        """Cuts the emptiest windows to fill the fullest until at most `keep` (or one) are open."""
        windows = [[h, p] for h in sorted(self.at) for p in self.at[h]]
        self.at.clear()
        self.count[:] = 0
        self.open = 0
        low, high = 0, len(windows) - 1
        while low < high and high - low + 1 > keep:
            filled, pieces = windows[high]
            need = self.width - filled
            while need:
                if low == high:
                    break
                doc, s, ids = windows[low][1].pop()
                take = min(need, len(ids))
                pieces.append((doc, s + len(ids) - take, ids[len(ids) - take :]))
                if take < len(ids):
                    windows[low][1].append((doc, s, ids[:-take]))
                windows[low][0] -= take
                need -= take
                if not windows[low][0]:
                    low += 1
            if need:
                windows[high][0] = self.width - need
                break
            self.emit(pieces)
            high -= 1
        for filled, pieces in windows[low : high + 1]:
            if filled:
                self._put(pieces, filled)

    def finish(self) -> None:
        self.consolidate()
        for pieces in [p for h in sorted(self.at) for p in self.at[h]]:
            left = sum(len(ids) for _, _, ids in pieces)
            while left:
                size = 1 << left.bit_length() - 1
                out, need = [], size
                while need:
                    doc, s, ids = pieces.pop(0)
                    out.append((doc, s, ids[:need]))
                    if len(ids) > need:
                        pieces.insert(0, (doc, s + need, ids[need:]))
                    need -= len(out[-1][2])
                self.emit(out)
                left -= size
        self.at.clear()


COLUMNS = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids array<int>"


def _pack(path, width, end, with_ids):
    def run(batches):
        where = path
        if where is None:
            from bitextforge import _tokenizer_assets

            where = _tokenizer_assets.path("word_bpe_49k.json")
        encoder = K.worker_cache(("encoder", where), lambda: Encoder(where))
        rows: list[tuple] = []
        first = TaskContext.get().partitionId() << 36
        made = 0

        def emit(pieces):
            nonlocal made
            offset = 0
            for (doc_id, n), s, ids in pieces:
                rows.append((doc_id, s, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), n, first + made, offset, ids.astype(np.int32) if with_ids else None))
                offset += len(ids)
            made += 1

        packer = SumOfSquares(width, emit)
        kinds = [*[pa.int64()] * 7, pa.list_(pa.int32())]
        names = [x.split()[0] for x in COLUMNS.split(", ")]

        def batch_of():
            out = pa.RecordBatch.from_arrays([pa.array(list(x), t) for x, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)
            rows.clear()
            return out

        for batch in batches:
            for doc_id, ids in zip(batch.column("doc_id").to_pylist(), encoder.encode(batch.column("text")), strict=True):
                ids = np.append(ids, np.uint32(end))
                packer.add((doc_id, len(ids)), ids)
                if len(rows) >= (200 if with_ids else 4000):
                    yield batch_of()
        packer.finish()
        if rows:
            yield batch_of()

    return run


def pack(docs: DataFrame, width: int = 4096, tokenizer: str | None = None, end: int = END, with_ids: bool = True) -> DataFrame:
    """One row per piece of a document in a sequence of at most `width` tokens.

    Columns: doc_id, start (ids of the document before the piece), length, ids_crc32,
    doc_tokens, sequence_id, offset and, if wanted, ids. A null text counts as empty and
    is packed as its end token alone. Each partition packs its own rows in one pass with a
    bounded number of open windows, so nothing is shuffled. `tokenizer` is a path that
    executors can read; by default the installed public vocabulary.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    out = docs.mapInArrow(_pack(tokenizer, width, end, with_ids), COLUMNS)
    return out if with_ids else out.drop("ids")
