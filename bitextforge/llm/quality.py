"""Bradley-Terry quality ranking: pairwise preferences, logistic loss, quantile threshold.

A document's worth is linear in features of its text. Every preference pair (a document
labelled good over one labelled bad) contributes the logistic loss of the difference of
their features; so documents get scores that rank, whatever the share of bad ones. The
threshold is the quantile of the learnt documents' scores at the share of bad ones among all
labelled documents. Every labelled document is learnt from: features are computed where the
texts lie, and each Newton step sums the pairs of all blocks of labelled documents.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources import stage
from . import kernel as K
from .labelled import chosen, class_weights, gathered, scored

NAMES = ("log_words", "capitals", "digits", "signs", "odd_signs", "non_ascii", "word_length", "long_words", "distinct_words", "repeats", "top_word", "line_length", "repeated_lines", "ends", "signed_words", "bars")
WIDTH = len(NAMES)


def _share(per_byte: np.ndarray, offs: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(per_byte)])
    return (total[offs[1:]] - total[offs[:-1]]).astype(float)


def features(col: pa.Array) -> np.ndarray:
    """One row of WIDTH numbers for each text; all 0 for null, empty and blank ones."""
    hasher, is_word = K.Hasher(), K.blank_table()
    letters = np.zeros(256, bool)
    letters[65:91] = letters[97:123] = letters[128:] = True
    capital, digit, odd, sign = (np.zeros(256, bool) for _ in range(4))
    capital[65:91] = True
    digit[48:58] = True
    sign[33:48] = sign[58:65] = sign[91:97] = sign[123:127] = True
    odd[[ord(c) for c in "#$%&*@~^\\<>{}=+_[]"]] = True
    out = []
    for _, _, buf, offs in K.slices(col):
        starts, ends = K.runs(is_word[buf], offs)
        w = hasher(buf, starts, ends)
        at = np.searchsorted(starts, offs)
        n = np.maximum(np.diff(at), 0)
        lens = (ends - starts).astype(float)
        some = np.maximum(n, 1)
        size = np.maximum(_share(is_word[buf], offs), 1)
        total = lambda v: np.concatenate([[0.0], np.cumsum(v)])[at[1:]] - np.concatenate([[0.0], np.cumsum(v)])[at[:-1]]  # noqa: B023, E731
        same = np.zeros(len(w))
        same[1:] = w[1:] == w[:-1]
        last = buf[ends - 1] if len(ends) else np.zeros(0, np.uint8)
        x = np.zeros((len(n), WIDTH))
        x[:, 0] = np.log1p(n)
        for c, t in ((1, capital), (2, digit), (3, sign), (4, odd), (5, np.arange(256) >= 128)):
            x[:, c] = _share(t[buf], offs) / size
        x[:, 6] = total(lens) / some
        x[:, 7] = total(lens > 18) / some
        x[:, 9] = total(same) / some
        x[:, 13] = total(np.isin(last, [46, 33, 63])) / some
        x[:, 14] = total(sign[last]) / some
        x[:, 15] = total((lens == 1) & (last == 124)) / some
        lines = 1 + _share(buf == 10, offs)
        x[:, 11] = np.log1p(n / lines)
        line_starts, line_ends = K.runs(buf != 10, offs)
        lh = hasher(buf, line_starts, line_ends)
        la = np.searchsorted(line_starts, offs)
        for r in np.flatnonzero(n).tolist():
            _, c = np.unique(w[at[r] : at[r + 1]], return_counts=True)
            x[r, 8], x[r, 10] = len(c) / n[r], c.max() / n[r]
            mine = lh[la[r] : la[r + 1]]
            x[r, 12] = 1 - len(np.unique(mine)) / max(len(mine), 1)
        x[n == 0] = 0
        out.append(x)
    return np.concatenate(out) if out else np.zeros((0, WIDTH))


def _sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


#: Labelled documents of a block, pairs drawn for each document of a block, pairs worked on at once.
BLOCK, PAIRS, AT_ONCE = 12_000, 5, 20_000


def _matrix(col: pa.Array) -> np.ndarray:
    return np.asarray(col.flatten(), float).reshape(-1, WIDTH)


def _pairs(y: np.ndarray, block: int):
    """Index arrays (good, bad) in which every document of a block that holds both classes takes part."""
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    if not len(good) or not len(bad):
        return
    n, rng = max(PAIRS * len(y), len(good), len(bad)), np.random.default_rng([8, block])
    a, b = (np.concatenate([rng.permutation(side) for _ in range(-(-n // len(side)))])[:n] for side in (good, bad))
    for k in range(0, n, AT_ONCE):
        yield a[k : k + AT_ONCE], b[k : k + AT_ONCE]


def _sums(rows: DataFrame, part) -> np.ndarray:
    """The sum over all blocks of part(x, y, block), in the order of blocks."""

    def run(batches):
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        t = pa.Table.from_batches(held).sort_by([("block", "ascending"), ("doc_id", "ascending")]).combine_chunks()
        block, y, x = t.column("block").to_numpy(), t.column("label").to_numpy(), _matrix(t.column("x").combine_chunks())
        cut = np.concatenate([[0], np.flatnonzero(np.diff(block)) + 1, [len(block)]])
        for a, b in zip(cut, cut[1:], strict=False):
            s = part(x[a:b], y[a:b], int(block[a]))
            yield pa.RecordBatch.from_arrays([pa.array([int(block[a])], pa.int64()), pa.array([s.tolist()], pa.list_(pa.float64()))], ["block", "s"])

    got = rows.mapInArrow(run, "block long, s array<double>").toArrow().sort_by("block")
    total = 0.0
    for s in got.column("s"):
        total = total + np.asarray(s.values, float)
    return total


class BradleyTerry:
    """Worths from preference pairs; scores in 0..1 whose value `at` lies on the quantile threshold."""

    def __init__(self, x: np.ndarray, y: np.ndarray, pairs: int = 60000, at: float = 0.3, ridge: float = 1e-3, weights=(1.0, 1.0)):
        w = np.where(y == 1, weights[1], weights[0])
        self.known = bool((y == 1).any() and (y == 0).any())
        self.share = float((w * y).sum() / w.sum()) if len(y) else 1.0
        if not self.known:
            return
        self.knots = np.unique(np.quantile(x, [0.02, 0.1, 0.5, 0.9, 0.98], axis=0), axis=0)
        z = self._expand(x)
        self.mean, self.scale = z.mean(axis=0), z.std(axis=0) + 1e-6
        z = (z - self.mean) / self.scale
        rng = np.random.default_rng(8)
        good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
        d = z[rng.choice(good, pairs)] - z[rng.choice(bad, pairs)]
        beta = np.zeros(d.shape[1])
        for _ in range(25):  # Newton steps on the logistic loss of the differences
            p = _sigmoid(d @ beta)
            g = d.T @ (1 - p) / pairs - ridge * beta
            h = (d * (p * (1 - p))[:, None]).T @ d / pairs + ridge * np.eye(len(beta))
            step = np.linalg.solve(h, g)
            beta += step
            if np.abs(step).max() < 1e-6:
                break
        self.beta = beta
        worth = z @ beta
        # the labels' shares set the quantile; with equal weights it is the plain one
        order = np.argsort(worth, kind="stable")
        margin, w = worth[order], w[order]
        upto = np.cumsum(w)
        self.cut = float(np.interp(1 - self.share, (upto - (w + w[0]) / 2) / (upto[-1] - (w[0] + w[-1]) / 2), margin))
        k = min(max(1, int(np.searchsorted(upto, upto[-1] * (1 - self.share), "right"))), len(w) - 1)
        low, high = np.average(margin[:k], weights=w[:k]), np.average(margin[k:], weights=w[k:])
        self.slope = 6 / max(high - low, 1e-6)
        self.shift = float(np.log(at / (1 - at)))

    @classmethod
    def of_all(cls, rows: DataFrame, at: float = 0.3, ridge: float = 1e-3) -> BradleyTerry:
        """The model of all rows (block, doc_id, label, x), staged and dealt out by block.

        In a block every document of the rarer class meets others of the other class and each
        of these it: PAIRS pairs for each document, drawn by its number.
        """
        m = cls.__new__(cls)
        n, good = rows.agg(F.count("*"), F.coalesce(F.sum("label"), F.lit(0))).first()
        m.known, m.share = 0 < good < n, good / n if n else 1.0
        if not m.known:
            return m
        levels = [0.02, 0.1, 0.5, 0.9, 0.98]
        got = rows.agg(*(F.percentile_approx(F.col("x")[i], levels, 10_000) for i in range(WIDTH))).first()
        m.knots = np.unique(np.array(got, float).T, axis=0)
        sums = _sums(rows, lambda x, y, _: np.concatenate([[len(x)], m._expand(x).sum(axis=0)]))
        mean = sums[1:] / sums[0]
        sums = _sums(rows, lambda x, y, _: np.concatenate([[len(x)], ((m._expand(x) - mean) ** 2).sum(axis=0)]))
        m.mean, m.scale = mean, np.sqrt(sums[1:] / sums[0]) + 1e-6
        width = len(m.mean)
        beta = np.zeros(width)
        for _ in range(25):  # Newton steps on the logistic loss of the differences

            def step(x, y, block, beta=beta):
                z = (m._expand(x) - m.mean) / m.scale
                total = np.zeros(1 + width + width * width)
                for a, b in _pairs(y, block):
                    d = z[a] - z[b]
                    p = _sigmoid(d @ beta)
                    total += np.concatenate([[len(d)], d.T @ (1 - p), ((d * (p * (1 - p))[:, None]).T @ d).reshape(-1)])
                return total

            s = _sums(rows, step)
            pairs = max(s[0], 1)
            move = np.linalg.solve(s[1 + width :].reshape(width, width) / pairs + ridge * np.eye(width), s[1 : 1 + width] / pairs - ridge * beta)
            beta = beta + move
            if np.abs(move).max() < 1e-6:
                break
        m.beta = beta

        def worths(batches):
            for batch in batches:
                yield pa.RecordBatch.from_arrays([pa.array(m.worth(_matrix(batch.column("x"))), pa.float64())], ["w"])

        w = rows.select("x").mapInArrow(worths, "w double")
        m.cut = float(w.agg(F.percentile_approx("w", 1 - m.share, 1_000_000)).first()[0])
        low, high = w.agg(F.avg(F.when(F.col("w") < m.cut, F.col("w"))), F.avg(F.when(F.col("w") >= m.cut, F.col("w")))).first()
        low, high = (m.cut if v is None else v for v in (low, high))
        m.slope = 6 / max(high - low, 1e-6)
        m.shift = float(np.log(at / (1 - at)))
        return m

    def _expand(self, x):
        return np.concatenate([x, *(np.maximum(x - k, 0) for k in self.knots)], axis=1)

    def worth(self, x: np.ndarray) -> np.ndarray:
        return (self._expand(x) - self.mean) / self.scale @ self.beta

    def __call__(self, x: np.ndarray) -> np.ndarray:
        if not self.known:
            return np.full(len(x), self.share)
        return _sigmoid(self.slope * (self.worth(x) - self.cut) + self.shift)


def fit(docs: DataFrame, labels: DataFrame, per_class: int | None = None) -> BradleyTerry:
    """Learns from every labelled document (labels: doc_id, quality).

    With `per_class`, from at most so many of each class, weighted to the true shares.
    """
    if per_class is not None:
        return BradleyTerry(*gathered(chosen(docs, labels, "quality", per_class), lambda col, _: features(col), WIDTH), weights=class_weights(labels, "quality", per_class))
    of = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("label")).filter("doc_id is not null and label in (0, 1)")
    n, rare = of.agg(F.count("*"), F.least(F.count_if(F.col("label") == 0), F.count_if(F.col("label") == 1))).first()
    blocks = max(1, min(-(-n // BLOCK), rare // 500))

    def run(batches):
        for batch in batches:
            x = features(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.FixedSizeListArray.from_arrays(pa.array(x.reshape(-1)), WIDTH).cast(pa.list_(pa.float64()))], ["doc_id", "x"])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    rows = texts.mapInArrow(run, "doc_id long, x array<double>").join(of, "doc_id")
    block = F.pmod(F.xxhash64("doc_id"), F.lit(blocks)).cast("long")
    return BradleyTerry.of_all(stage(rows.select(block.alias("block"), "doc_id", "label", "x").repartition(blocks, "block")))


def score(docs: DataFrame, model: BradleyTerry) -> DataFrame:
    """(doc_id, score) of every document; null and empty texts are scored by their all-zero features.

    Without documents of both labels the score is the share of good ones (1 without any).
    """
    return scored(docs, features, model)
