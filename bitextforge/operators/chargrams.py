"""Character n-grams of whole Arrow batches: counted or weighed where the text lies, without a row for each gram."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

#: A gram of up to three characters fits a 64-bit number: 21 bits for each code point plus one.
BITS, LONGEST = 21, 3


def _points(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts in a row, and where each text starts (with the end of the last)."""
    texts = texts.cast(pa.large_string())
    offs = np.frombuffer(texts.buffers()[1], np.int64, len(texts) + 1, texts.offset * 8)
    raw = texts.buffers()[2]
    raw = memoryview(raw)[offs[0] : offs[-1]] if raw is not None else b""
    lead = (np.frombuffer(raw, np.uint8) & 0xC0) != 0x80
    before = np.concatenate([[0], np.cumsum(lead)])
    return np.frombuffer(str(raw, "utf-8").encode("utf-32-le"), np.uint32).astype(np.int64), before[offs - offs[0]]


def codes(texts: pa.Array, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, code) of every n-gram of every text; a text shorter than n is one gram."""
    if not len(texts):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    p, at = _points(texts)
    size = np.diff(at)
    row = np.repeat(np.arange(len(size)), size)
    left = np.repeat(at[1:], size) - np.arange(len(p))
    code = np.zeros(len(p), np.int64)
    for i in range(n):
        code = (code << BITS) | np.where(left > i, np.concatenate([p[i:], np.zeros(i, np.int64)])[: len(p)] + 1, 0)
    first = np.arange(len(p)) == np.repeat(at[:-1], size)
    keep = (left >= n) | first
    return row[keep], code[keep]


def spell(code: int, n: int) -> str:
    return "".join(chr(((code >> BITS * i) & ((1 << BITS) - 1)) - 1) for i in range(n - 1, -1, -1) if (code >> BITS * i) & ((1 << BITS) - 1))


def encode(gram: str, n: int) -> int:
    out = 0
    for i in range(n):
        out = (out << BITS) | (ord(gram[i]) + 1 if i < len(gram) else 0)
    return out


def counter(sizes: tuple[int, ...]):
    """For mapInArrow: (lang, text) to partial counts (lang, n, gram, cnt), summed over many batches."""

    def run(batches):
        held: dict[tuple, int] = {}
        for batch in batches:
            langs = batch.column("lang").dictionary_encode()
            names = langs.dictionary.to_pylist()
            kind = np.asarray(langs.indices.fill_null(len(names)))
            names.append(None)
            for k in sizes:
                row, code = codes(batch.column("text"), k)
                of = kind[row]
                for v in np.unique(of).tolist():
                    grams, c = np.unique(code[of == v], return_counts=True)
                    for g, x in zip(grams.tolist(), c.tolist(), strict=True):
                        held[names[v], k, g] = held.get((names[v], k, g), 0) + x
            if len(held) > 200_000:
                yield _counted(held)
                held = {}
        yield _counted(held)

    return run


def _counted(held: dict) -> pa.RecordBatch:
    rows = [(lang, n, spell(code, n), c) for (lang, n, code), c in held.items()]
    cols = zip(*rows, strict=True) if rows else ((), (), (), ())
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, (pa.string(), pa.int32(), pa.string(), pa.int64()), strict=True)], ["lang", "n", "gram", "cnt"])


class Weights:
    """Log-probabilities of grams (rows) in languages (columns), looked up by code."""

    def __init__(self, rows: pa.Table, n: int):
        self.n = n
        self.langs = sorted(set(rows.column("lang").to_pylist()))
        code = np.array([encode(g, n) for g in rows.column("gram").to_pylist()], np.int64)
        self.codes, at = np.unique(code, return_inverse=True)
        place = {lang: i for i, lang in enumerate(self.langs)}
        self.table = np.zeros((len(self.codes), len(self.langs)))
        self.table[at, [place[x] for x in rows.column("lang").to_pylist()]] = rows.column("lp").to_numpy()

    def scores(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Summed log-probabilities (text, language) and the number of known grams of each text."""
        row, code = codes(texts, self.n)
        at = np.minimum(np.searchsorted(self.codes, code), max(len(self.codes) - 1, 0))
        known = self.codes[at] == code if len(self.codes) else np.zeros(len(code), bool)
        row, at = row[known], at[known]
        total = np.column_stack([np.bincount(row, self.table[at, i], len(texts)) for i in range(len(self.langs))]) if self.langs else np.zeros((len(texts), 0))
        return total, np.bincount(row, minlength=len(texts))

    def __call__(self, batches):
        """For mapInArrow: (key, text) to (key, known, scores), one row for each text."""
        for batch in batches:
            total, known = self.scores(batch.column("text"))
            scores = pa.ListArray.from_arrays(pa.array(np.arange(len(total) + 1, dtype=np.int32) * len(self.langs)), pa.array(total.reshape(-1).astype(float), pa.float64()))
            yield pa.RecordBatch.from_arrays([batch.column("key"), pa.array(known.astype(np.int64)), scores], ["key", "known", "scores"])
