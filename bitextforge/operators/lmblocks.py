"""Modified Kneser-Ney entropies of pairs under models of both domains, in partitions by the word before.

All grams and contexts of two words and more that end alike, in (h1, w) with the same h1, are
counted and weighed in one task; only the first order and the counts of counts are sums over
tasks. These are collected: one row for each word. Texts move as packed blocks of events.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources import collect_garbage, stage
from .translation import SEP, _opened, _runs, _sealed, spread

#: Words whose counts are shipped to the tasks; with more, the models go by joins.
WORDS = 2_000_000
#: Words of a side in a block, and events that a task holds.
TOKENS, EVENTS = 750_000, 1_500_000
FALLBACK = (0.5, 1.0, 1.5)
#: Logarithms are summed in whole numbers of this unit, so their order does not matter.
UNIT = 2.0**-40
BLOCK, PACKED = "block long, body binary, n_src long, n_tgt long", "part long, block long, words binary, events binary"


def _blocks(batches):
    k, held, n = TaskContext.get().partitionId() << 32, [], 0

    def block():
        rows = pa.Table.from_batches(held).combine_chunks()
        sizes = [int(pc.sum(pc.add(pc.list_value_length(rows.column(c)), 1)).as_py() or 0) for c in ("src_tok", "tgt_tok")]
        for c in ("src_tok", "tgt_tok"):  # each word of a block stands in it once
            lists = rows.column(c).combine_chunks()
            lists = pa.ListArray.from_arrays(lists.offsets, lists.values.dictionary_encode(), mask=pc.is_null(lists) if lists.null_count else None)
            rows = rows.set_column(rows.column_names.index(c), c, lists)
        return pa.RecordBatch.from_arrays([pa.array([k]), pa.array([_sealed(rows)], pa.binary()), *(pa.array([x]) for x in sizes)], ["block", "body", "n_src", "n_tgt"])

    for batch in batches:
        size = np.asarray(pc.fill_null(pc.list_value_length(batch.column("src_tok")), 0)).astype(np.int64) + 1
        of = (n + np.cumsum(size) - size) // TOKENS
        cut = np.concatenate([[0], np.flatnonzero(np.diff(of)) + 1, [len(of)]]).tolist()
        for a, b in zip(cut, cut[1:], strict=False):
            if a:
                yield block()
                k, held, n = k + 1, [], 0
            held.append(batch.slice(a, b - a))
            n += int(size[a:b].sum())
    if held:
        yield block()


def _places(rows: pa.Table, tok: str, k: int, bos: str, eos: str):
    """(vocabulary, pair, codes): of each event its pair and the codes of the k - 1 words before it, farthest first, and of its own."""
    lists = rows.column(tok).combine_chunks()
    known = np.asarray(pc.is_valid(lists))
    size = np.asarray(pc.fill_null(pc.list_value_length(lists), 0)).astype(np.int64)
    words = pa.concat_arrays([pa.array([bos, eos]), lists.flatten().cast(pa.string()).fill_null(SEP)]).dictionary_encode()
    of = np.asarray(words.indices).astype(np.int64)[2:]
    n = (size + k) * known  # k - 1 openings, the words, one end
    start, pair = np.cumsum(n) - n, np.repeat(np.arange(len(n)), n)
    at = np.arange(len(pair)) - start[pair]
    padded = np.where(at < k - 1, 0, 1)
    padded[(at >= k - 1) & (at < k - 1 + size[pair])] = of
    event = np.flatnonzero(at >= k - 1)
    return words.dictionary, pair[event], [padded[event - back] for back in range(k - 1, -1, -1)]


def _dealt(tok: str, k: int, parts: int, bos: str, eos: str):
    """The events of each block for each part, the part of the word before."""

    def run(batches):
        for batch in batches:
            for label, body in zip(batch.column("block").to_pylist(), batch.column("body").to_pylist(), strict=True):
                rows = _opened(body)
                words, pair, codes = _places(rows, tok, k, bos, eos)
                part = (np.array([zlib.crc32(w.encode()) for w in words.to_pylist()], np.int64) % parts)[codes[-2]]
                order = np.lexsort((*codes[:-1], part))
                kind = np.asarray(rows.column("_kind")).astype(np.int8)
                for at in np.split(order, np.flatnonzero(np.diff(part[order])) + 1) if len(order) else []:
                    used, code = np.unique(np.concatenate([c[at] for c in codes]), return_inverse=True)
                    code = pa.DictionaryArray.from_arrays(pa.array(code.astype(np.min_scalar_type(len(used)))), words.take(pa.array(used)))
                    own = pair[at]
                    events = pa.table([own.astype(np.min_scalar_type(int(own.max()))), kind[own]], ["pair", "kind"])
                    yield pa.RecordBatch.from_arrays([pa.array([int(part[at[0]])]), pa.array([label]), *(pa.array([_sealed(x)], pa.binary()) for x in (pa.table([code], ["x"]), events))], ["part", "block", "words", "events"])

    return run


class Grams:
    """The grams and contexts of all orders from two of the events of a task, and their counts in each domain (0 and 1)."""

    def __init__(self, batches, k: int, bos: str):
        self.k, words, rows = k, [], []
        self.blocks = []
        for r in (r for batch in batches for r in batch.to_pylist()):
            words.append(_opened(r["words"]).column("x").combine_chunks())
            rows.append(_opened(r["events"]))
            self.blocks.append((r["block"], len(rows[-1])))
        if not words:
            return
        all_ = pa.concat_arrays([x.dictionary for x in words]).dictionary_encode()
        self.words = all_.dictionary
        into = np.split(np.asarray(all_.indices).astype(np.int64), np.cumsum([len(x.dictionary) for x in words])[:-1])
        codes = [i[np.asarray(x.indices)].reshape(k, -1) for i, x in zip(into, words, strict=True)]
        del words
        codes = np.concatenate(codes, axis=1)
        self.pair = np.concatenate([np.asarray(x.column("pair")).astype(np.int64) for x in rows])
        self.kind = np.concatenate([np.asarray(x.column("kind")) for x in rows])
        self.word, v = codes[-1], len(self.words)
        bos_ = pc.index(self.words, pa.scalar(bos)).as_py()
        self.ctx, self.gram, self.of_ctx, self.opens, self.up = {}, {}, {}, {}, {}
        ctx = np.zeros(len(self.word), np.int64)
        for n in range(2, k + 1):
            h = codes[k - n]
            _, ctx = np.unique(ctx * v + h, return_inverse=True)
            _, first, gram = np.unique(ctx * v + self.word, return_index=True, return_inverse=True)
            self.ctx[n], self.gram[n], self.of_ctx[n], self.opens[n] = ctx, gram, ctx[first], h[first] == bos_
            self.up[n] = self.gram[n - 1][first] if n > 2 else self.word[first]  # the gram without its first word

    def counts(self, d: int) -> dict[int, np.ndarray]:
        """The count a of every gram by order in domain d, zero for grams that it lacks; of order 1 by word."""
        out, mine = {}, (self.kind & 5) == d
        for n in range(self.k, 1, -1):
            raw = np.bincount(self.gram[n], mine, len(self.of_ctx[n])).astype(np.int64)
            out[n] = raw if n == self.k else np.where(self.opens[n], raw, np.bincount(self.up[n + 1], above > 0, len(raw)).astype(np.int64))
            above = raw
        out[1] = np.bincount(self.up[2], above > 0, len(self.words)).astype(np.int64)
        return out


def _counted(k: int, bos: str):
    """Of the first order each word's count in both domains; of the others the counts of counts, the word being the count."""

    def run(batches):
        g = Grams(batches, k, bos)
        if g.blocks:
            a = [g.counts(d) for d in (0, 1)]
            met = np.flatnonzero(a[0][1] + a[1][1])
            rows = [(pa.array([1] * len(met), pa.int32()), g.words.take(pa.array(met)), *(pa.array(x[1][met]) for x in a))]
            for n in range(2, k + 1):
                rows.append((pa.array([n] * 4, pa.int32()), pa.array(list("1234")), *(pa.array([int((x[n] == r).sum()) for r in (1, 2, 3, 4)]) for x in a)))
            for r in rows:
                yield pa.RecordBatch.from_arrays(list(r), ["order", "word", "a_0", "a_1"])

    return run


def discounts(n1: int, n2: int, n3: int, n4: int) -> tuple[float, float, float]:
    """The three discounts of an order, as in lm.discounts."""
    if min(n1, n2, n3, n4) > 0:
        y = n1 / (n1 + 2 * n2)
        d = tuple(r - (r + 1) * y * b / a for r, a, b in ((1, n1, n2), (2, n2, n3), (3, n3, n4)))
        if min(d) > 0:
            return d
    return FALLBACK


def _of(a: np.ndarray, d) -> np.ndarray:
    """What is taken off each count."""
    return np.array([0.0, *d])[np.minimum(a, 3)]


def _scored(k: int, bos: str, words: pa.Array, first: list[np.ndarray], unknown: list[float], cuts: list[dict]):
    """For each block the sums of its pairs' logarithms in this task, under both models."""

    def run(batches):
        g = Grams(batches, k, bos)
        if not g.blocks:
            return
        at = np.asarray(pc.fill_null(pc.index_in(g.words, value_set=words), -1)).astype(np.int64)
        wanted = np.flatnonzero(g.kind & 2)
        sums = []
        for d in (0, 1):
            a, p1 = g.counts(d), np.where(at >= 0, first[d][at] if len(words) else 0.0, 0.0)
            lower, lp = p1, np.log2(np.where(p1 > 0, p1, unknown[d]))[g.word[wanted]]
            for n in range(2, k + 1):
                has, ctx, off = a[n] > 0, g.of_ctx[n], _of(a[n], cuts[d][n])
                size = int(ctx.max()) + 1
                s, lost = np.bincount(ctx, a[n], size), np.bincount(ctx, off, size)
                back = np.divide(lost, s, out=np.ones(size), where=s > 0)  # a context not met leaves all to the next order
                p = np.where(has, np.maximum(a[n] - off, 0) / np.maximum(s, 1)[ctx] + back[ctx] * lower[g.up[n]], 0.0)
                mine = g.gram[n][wanted]
                lp = np.where(has[mine], np.log2(np.where(has, p, 1.0))[mine], lp + np.log2(back)[g.ctx[n][wanted]])
                lower = p
            sums.append(np.rint(lp / UNIT).astype(np.int64))
        start = 0
        for label, size in g.blocks:
            a, b = np.searchsorted(wanted, [start, start + size])
            pairs, of = np.unique(g.pair[wanted[a:b]], return_inverse=True)
            cols = [np.zeros(len(pairs), np.int64) for _ in sums]
            for col, x in zip(cols, sums, strict=True):
                np.add.at(col, of, x[a:b])
            start += size
            if len(pairs):
                body = _sealed(pa.table([pairs.astype(np.min_scalar_type(int(pairs[-1]))), *_planes(cols)], ["pair", *(f"x{i}" for i in range(2 * len(cols)))]))
                yield pa.RecordBatch.from_arrays([pa.array([label]), pa.array([body], pa.binary())], ["block", "body"])

    return run


def _planes(cols):
    """Negative whole numbers in 32 and 32 bits, which the packing shortens apart."""
    return [x for c in cols for x in ((-c >> 32).astype(np.int32), (-c & 0xFFFFFFFF).astype(np.uint32))]


def _summed(batches):
    """A block's sums of a side, whole, by pair."""
    for label, rows in _runs(batches, "block"):
        parts = [_opened(r["body"]) for r in rows]
        col = lambda n: np.concatenate([np.asarray(x.column(n)).astype(np.int64) for x in parts])  # noqa: B023, E731
        pair = col("pair")
        sums = [np.zeros(int(pair.max()) + 1, np.int64) for _ in (0, 1)]
        for d, x in enumerate(sums):
            np.add.at(x, pair, (col(f"x{2 * d}") << 32) + col(f"x{2 * d + 1}"))
        yield pa.RecordBatch.from_arrays([pa.array([label]), pa.array([_sealed(pa.table(sums, ["in", "out"]))], pa.binary())], ["block", "body"])


def _named(batches):
    """The blocks without their texts: sizes instead."""
    for batch in batches:
        bodies = []
        for body in batch.column("body").to_pylist():
            rows = _opened(body)
            for c in ("src_tok", "tgt_tok"):
                rows = rows.set_column(rows.column_names.index(c), c, pc.list_value_length(rows.column(c)))
            bodies.append(_sealed(rows))
        yield pa.RecordBatch.from_arrays([batch.column("block"), pa.array([""] * len(bodies)), pa.array(bodies, pa.binary())], ["block", "side", "body"])


def _entropies(extra: list[str]):
    """The scored pairs of a block with their entropies."""

    def run(batches):
        for _, rows in _runs(batches, "block"):
            body = {r["side"]: _opened(r["body"]) for r in rows}
            pairs = body.pop("")
            kept = pc.and_(pa.array((np.asarray(pairs.column("_kind")) & 2) > 0), pc.and_(pc.is_valid(pairs.column("src_tok")), pc.is_valid(pairs.column("tgt_tok"))))
            at = np.flatnonzero(np.asarray(kept))
            if not len(at):
                continue
            cols, out = [pairs.column(c).combine_chunks().take(pa.array(at)) for c in extra], []
            names = []
            for side in ("src", "tgt"):
                n = np.asarray(pairs.column(f"{side}_tok").combine_chunks().take(pa.array(at))).astype(np.int64) + 1
                out += [pa.array(np.asarray(body[side].column(m))[at] * UNIT / n) for m in ("in", "out")] + [pa.array(n)]
                names += [f"h_in_{side}", f"h_out_{side}", f"n_{side}"]
            yield pa.RecordBatch.from_arrays(cols + out, [*extra, *names])

    return run


def kneser_ney_entropy(bt: DataFrame, scored, extra: list[str], k: int = 5) -> DataFrame | None:
    """lm.backoff_entropy of the rows of bt for which the column `scored` holds, under modified Kneser-Ney models; None with too many words.

    The largest task holds the events after the most frequent word.
    """
    from .lm import BOS, EOS

    spark = bt.sparkSession
    # bits: the domain pool, scored, neither domain
    kind = F.when(F.col("domain") == "in", 0).when(F.col("domain") == "pool", 1).otherwise(4) + F.when(scored, 2).otherwise(0)
    bt = bt.select(*extra, "src_tok", "tgt_tok", kind.cast("byte").alias("_kind"))
    blocks = stage(spread(bt).mapInArrow(_blocks, BLOCK))
    total = blocks.agg(F.sum("n_src"), F.sum("n_tgt")).first()
    out = blocks.mapInArrow(_named, "block long, side string, body binary")
    for side, n in zip(("src", "tgt"), total, strict=True):
        parts = int(max(spark.sparkContext.defaultParallelism, (n or 0) // EVENTS + 1))
        # both passes deal the events out anew: that takes less room than keeping them
        events = lambda: blocks.mapInArrow(_dealt(f"{side}_tok", k, parts, BOS, EOS), PACKED).repartition(parts, "part")  # noqa: B023, E731
        got = events().mapInArrow(_counted(k, BOS), "order int, word string, a_0 long, a_1 long").groupBy("order", "word").agg(F.sum("a_0").alias("a_0"), F.sum("a_1").alias("a_1")).limit(WORDS + 4 * k).toArrow()
        collect_garbage(spark)
        if got.num_rows >= WORDS + 4 * k:
            return None
        order = np.asarray(got.column("order"))
        one = got.filter(pa.array(order == 1))
        words, first, unknown, cuts = one.column("word").combine_chunks(), [], [], []
        for d in (0, 1):
            a = np.asarray(one.column(f"a_{d}")).astype(np.int64)
            own = {(r["order"], r["word"]): r[f"a_{d}"] for r in got.filter(pa.array(order > 1)).to_pylist()}
            cuts.append({m: discounts(*(own.get((m, r), 0) for r in "1234")) for m in range(2, k + 1)})
            off = _of(a, discounts(*(int((a == r).sum()) for r in (1, 2, 3, 4))))
            s, v = max(a.sum(), 1), int((a > 0).sum()) + 1
            left = off.sum() / s if a.any() else 1.0
            first.append(np.where(a > 0, np.maximum(a - off, 0) / s + left / v, 0.0))
            unknown.append(left / v)
        sums = events().mapInArrow(_scored(k, BOS, words, first, unknown, cuts), "block long, body binary")
        sums = stage(sums.repartition(parts, "block").sortWithinPartitions("block").mapInArrow(_summed, "block long, body binary"))
        out = out.union(sums.select("block", F.lit(side), "body"))
        del sums
        collect_garbage(spark)
    shape = T.StructType([*bt.select(*extra).schema.fields, *(T.StructField(f"{x}_{s}", T.LongType() if x == "n" else T.DoubleType()) for s in ("src", "tgt") for x in ("h_in", "h_out", "n"))])
    return out.repartition("block").sortWithinPartitions("block").mapInArrow(_entropies(extra), shape)
