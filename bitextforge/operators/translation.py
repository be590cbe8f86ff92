"""Word alignment, phrase extraction and scoring, reordering."""

from __future__ import annotations

import math
import zlib
from collections import Counter
from itertools import accumulate

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources import collect_garbage, stage

NULL = "<null>"


def _cooccurring(bt: DataFrame, src: str, tgt: str) -> DataFrame:
    """(pair_id, j, t, s): every target position with every source word and the empty word."""
    s = F.concat(F.array(F.lit(NULL)), F.col(src))
    return bt.select("pair_id", s.alias("s_all"), F.posexplode(tgt).alias("j", "t")).select("pair_id", "j", "t", F.explode("s_all").alias("s"))


#: Sums of expected counts by source word, shipped to the tasks in lexical_em, up to this number of words.
WORDS = 2_000_000
#: Cells (target position, source word) that one task of lexical_em holds.
CELLS = 2_000_000
SEP = "\u0001"


def _sealed(rows: pa.Table, *coded: str) -> bytes:
    """A table as a compressed stream; the words of columns `coded` stand in it once."""
    for c in coded:
        rows = rows.set_column(rows.column_names.index(c), c, rows.column(c).combine_chunks().dictionary_encode())
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, rows.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
        w.write_table(rows.combine_chunks())
    return sink.getvalue().to_pybytes()


def _opened(body) -> pa.Table:
    return pa.ipc.open_stream(body).read_all()


def _packed(batches, *coded: str):
    """For mapInArrow: rows with `part` as compressed blocks, one for each part and half a million rows."""

    def blocks(held):
        rows = pa.Table.from_batches(held).sort_by("part")
        part = rows.column("part").to_numpy()
        cut = np.concatenate([[0], np.flatnonzero(np.diff(part)) + 1, [len(part)]])
        out = [_sealed(rows.slice(a, b - a).drop_columns(["part"]), *coded) for a, b in zip(cut, cut[1:], strict=False)]
        yield pa.RecordBatch.from_arrays([pa.array(part[cut[:-1]]), pa.array(out, pa.binary())], ["part", "block"])

    held, n = [], 0
    for batch in batches:
        if batch.num_rows:
            held.append(batch)
            n += batch.num_rows
        if n >= 500_000:
            yield from blocks(held)
            held, n = [], 0
    if held:
        yield from blocks(held)


def _runs(batches, key: str):
    """(key, rows) of runs of equal keys, each row as a dictionary."""
    now, held = None, []
    for batch in batches:
        for row in batch.to_pylist():
            if held and row[key] != now:
                yield now, held
                held = []
            now = row[key]
            held.append(row)
    if held:
        yield now, held


class LexicalEM:
    """Expectation maximisation of a word translation table in partitions by target word.

    All cells of a target position share its target word, so shares and expected counts need
    no other partition; only the counts' sums by source word do. These are the state: a task
    replays the iterations before from their sums. The sums of an iteration are one number
    for each source word.
    """

    def __init__(self, bt: DataFrame, iters: int, direction: str, least: float):
        src, tgt = ("src_tok", "tgt_tok") if direction == "st" else ("tgt_tok", "src_tok")
        # the texts as two strings a pair, written once: each pass reads them again
        words = F.array_join(F.concat(F.array(F.lit(NULL)), F.col(src)), SEP)
        bt = stage(spread(bt.filter(F.size(tgt) > 0).select("pair_id", words.alias("s"), F.array_join(tgt, SEP).alias("t"), ((F.size(src) + 1).cast("long") * F.size(tgt)).alias("n"))))
        cells = bt.agg(F.sum("n")).first()[0] or 0
        # no more parts than cores and memory need: a text goes to as many of them as it has words
        parts = max(bt.sparkSession.sparkContext.defaultParallelism, cells // CELLS + 1)
        rows = bt.select("pair_id", "s", F.posexplode(F.split("t", SEP)).alias("j", "t")).filter("s is not null and t is not null")
        packed = rows.withColumn("part", F.crc32(F.col("t").cast("binary")) % parts).mapInArrow(_packed, "part long, block binary")
        self.parts, self.rows = int(parts), stage(packed.repartition(int(parts), "part"))
        self.least, self.sums = least, []
        for _ in range(iters):
            got = self.rows.mapInArrow(self._run("sums"), "s string, c double").groupBy("s").agg(F.sum("c").alias("c")).limit(WORDS + 1).toArrow()
            if got.num_rows > WORDS:
                self.sums = None
                return
            self.sums.append((got.column("s").combine_chunks(), got.column("c").to_numpy()))

    def table(self) -> DataFrame:
        return self.rows.mapInArrow(self._run("table"), "s string, t string, prob double")

    def links(self) -> DataFrame:
        """(pair_id, i, j): for each target position from 1 its likeliest source position, 0 for the empty word."""
        return self.rows.mapInArrow(self._run("links"), "pair_id string, i int, j int")

    def told(self, asked: DataFrame) -> DataFrame:
        """Answers to questions (part, block, body) of Cells: the table's numbers."""
        rows = self.rows.select("part", F.lit(-1).cast("long").alias("block"), F.col("block").alias("body")).union(asked)
        return rows.repartition(self.parts, "part").mapInArrow(self._run("told"), TOLD)

    def _run(self, want: str):
        sums, least = self.sums, self.least

        def run(batches):
            questions = []
            if want == "told":
                held = []
                for r in (r for batch in batches for r in batch.to_pylist()):
                    held.append(_opened(r["body"])) if r["block"] < 0 else questions.append(r)
            else:
                held = [_opened(x) for batch in batches for x in batch.column("block").to_pylist()]
            if not held:
                return
            rows = pa.concat_tables(held).combine_chunks()
            lists = pc.split_pattern(rows.column("s").combine_chunks(), SEP)
            size = np.asarray(pc.list_value_length(lists)).astype(np.int64)
            s, t = (x.dictionary_encode() for x in (lists.flatten(), rows.column("t").combine_chunks()))
            row = np.repeat(np.arange(len(size)), size)
            key = np.asarray(t.indices).astype(np.int64)[row] * len(s.dictionary) + np.asarray(s.indices)
            keys, entry = np.unique(key, return_inverse=True)
            of_s = keys % len(s.dictionary)
            p = np.ones(len(keys))

            def expected():
                x = p[entry]
                whole = np.bincount(row, x, len(size))[row]
                return np.bincount(entry, np.divide(x, whole, out=np.zeros(len(x)), where=whole > 0), len(keys))

            for words, total in sums:
                at = np.asarray(pc.index_in(s.dictionary, value_set=words))
                p = expected() / np.maximum(total[at], 1e-300)[of_s]
                p[p < least] = 0
            if want == "sums":
                yield pa.RecordBatch.from_arrays([s.dictionary, pa.array(np.bincount(of_s, expected(), len(s.dictionary)))], ["s", "c"])
            elif want == "told":
                yield from Known(t.dictionary, s.dictionary, keys, p).told(questions, "t", "s")
            elif want == "table":
                keep = np.flatnonzero(p > 0)
                for k in range(0, len(keep), 100_000):
                    x = keep[k : k + 100_000]
                    yield pa.RecordBatch.from_arrays([s.dictionary.take(pa.array(of_s[x])), t.dictionary.take(pa.array(keys[x] // len(s.dictionary))), pa.array(p[x])], ["s", "t", "prob"])
            else:
                start = np.concatenate([[0], np.cumsum(size)[:-1]])
                i, j = np.arange(len(row)) - start[row], np.asarray(rows.column("j")).astype(np.int64)
                order = np.lexsort((i, np.abs(i - j[row] - 1), -p[entry], row))
                best = order[start]  # the first of each row
                best = best[p[entry[best]] > 0]
                yield pa.RecordBatch.from_arrays([rows.column("pair_id").combine_chunks().take(pa.array(row[best])), pa.array(i[best].astype(np.int32)), pa.array((j[row[best]] + 1).astype(np.int32))], ["pair_id", "i", "j"])

        return run


def lexical_em(bt: DataFrame, iters: int = 5, direction: str = "st", least: float = 1e-7) -> DataFrame:
    """Word translation table (s, t, prob) by expectation maximisation from a uniform start; `ts` swaps the sides."""
    em = LexicalEM(bt, iters, direction, least)
    return em.table() if em.sums is not None else lexical_em_by_join(bt, iters, direction, least)


def lexical_links(bt: DataFrame, iters: int = 5, direction: str = "st", least: float = 1e-7) -> DataFrame:
    """viterbi_links under the table of lexical_em, found where the table lies."""
    em = LexicalEM(bt, iters, direction, least)
    if em.sums is None:
        return viterbi_links(bt, lexical_em_by_join(bt, iters, direction, least), direction)
    a, b = ("i", "j") if direction == "st" else ("j", "i")
    return em.links().filter("i > 0").groupBy("pair_id").agg(F.array_sort(F.collect_list(F.struct(F.col(a).alias("i"), F.col(b).alias("j")))).alias("links"))


def lexical_em_by_join(bt: DataFrame, iters: int = 5, direction: str = "st", least: float = 1e-7, cut_every: int = 2) -> DataFrame:
    """lexical_em for vocabularies of any size.

    An iteration joins the table on (s, t), normalises within each target position and sums
    expected counts, which Spark pre-aggregates before the exchange. Lineage is cut every
    few iterations.
    """
    src, tgt = ("src_tok", "tgt_tok") if direction == "st" else ("tgt_tok", "src_tok")
    pairs = _cooccurring(bt, src, tgt)
    table = None
    for i in range(iters):
        rows = pairs.withColumn("prob", F.lit(1.0)) if table is None else pairs.join(table, ["s", "t"])
        share = F.col("prob") / F.sum("prob").over(Window.partitionBy("pair_id", "j"))
        counts = rows.withColumn("c", share).groupBy("s", "t").agg(F.sum("c").alias("c"))
        table = counts.withColumn("prob", F.col("c") / F.sum("c").over(Window.partitionBy("s"))).filter(F.col("prob") >= least).select("s", "t", "prob")
        if (i + 1) % cut_every == 0 and i + 1 < iters:
            table = stage(table)
    return table


def viterbi_links(bt: DataFrame, table: DataFrame, direction: str = "st") -> DataFrame:
    """(pair_id, links): for each target word its likeliest source word, none for the empty word. Links are (i, j) from 1 in source, target."""
    src, tgt = ("src_tok", "tgt_tok") if direction == "st" else ("tgt_tok", "src_tok")
    s = F.concat(F.array(F.lit(NULL)), F.col(src))
    rows = bt.select("pair_id", s.alias("all"), F.posexplode(tgt).alias("j", "t")).select("pair_id", "j", "t", F.posexplode("all").alias("i", "s")).join(table, ["s", "t"])
    best = rows.groupBy("pair_id", "j").agg(F.max(F.struct("prob", (-F.abs(F.col("i") - F.col("j") - 1)).alias("near"), (-F.col("i")).alias("o"), "i")).alias("m"))
    i, j = F.col("m.i").cast("int"), (F.col("j") + 1).cast("int")
    link = F.struct(i.alias("i"), j.alias("j")) if direction == "st" else F.struct(j.alias("i"), i.alias("j"))
    return best.filter("m.i > 0").groupBy("pair_id").agg(F.array_sort(F.collect_list(link)).alias("links"))


def _blocked(batches):
    """For mapInArrow: pairs as compressed blocks of about CELLS cells (source word, target word) each."""
    k, held, n = TaskContext.get().partitionId() << 32, [], 0
    for batch in batches:
        size = np.asarray(pc.list_value_length(batch.column("src_tok"))).astype(np.int64) * np.asarray(pc.list_value_length(batch.column("tgt_tok")))
        of = (n + np.cumsum(size) - size) // CELLS
        cut = np.concatenate([[0], np.flatnonzero(np.diff(of)) + 1, [len(of)]]).tolist()
        for a, b in zip(cut, cut[1:], strict=False):
            if a:
                yield _block(k, held, n)
                k, held, n = k + 1, [], 0
            held.append(batch.slice(a, b - a))
            n += int(size[a:b].sum())
    if held:
        yield _block(k, held, n)


def _pairs(batches):
    """The pairs of the blocks of _blocked."""
    for batch in batches:
        for body in batch.column("body").to_pylist():
            yield from _opened(body).to_batches()


BLOCK, PAIR = "block long, cells long, body binary", "pair_id string, src_tok array<string>, tgt_tok array<string>"


def _block(k, held, n):
    return pa.RecordBatch.from_arrays([pa.array([k]), pa.array([n]), pa.array([_sealed(pa.Table.from_batches(held))], pa.binary())], ["block", "cells", "body"])


ASKED, TOLD = "part long, block long, body binary", "block long, part long, body binary"


class Cells:
    """The cells of a block of pairs, by target and then source place, and their kinds (source word, target word)."""

    def __init__(self, body: bytes):
        self.pairs = _opened(body)
        sides = [self.pairs.column(c).combine_chunks() for c in ("src_tok", "tgt_tok")]
        self.n, self.m = (np.asarray(pc.list_value_length(x)).astype(np.int64) for x in sides)
        self.s, self.t = (x.flatten().fill_null(SEP).dictionary_encode() for x in sides)  # no word holds SEP, so the table lacks it
        self.size = self.n * self.m
        self.start = np.cumsum(self.size) - self.size
        of = np.repeat(np.arange(len(self.size)), self.size)
        j, i = np.divmod(np.arange(len(of)) - self.start[of], self.n[of])
        s_code, t_code = (np.asarray(x.indices).astype(np.int64) for x in (self.s, self.t))
        s_code, t_code = s_code[(np.cumsum(self.n) - self.n)[of] + i], t_code[(np.cumsum(self.m) - self.m)[of] + j]
        kinds, self.kind = np.unique(s_code * len(self.t.dictionary) + t_code, return_inverse=True)
        self.s_of, self.t_of = np.divmod(kinds, len(self.t.dictionary))

    def words(self, at) -> list:
        return [x.dictionary.take(pa.array(of[at])) for x, of in ((self.s, self.s_of), (self.t, self.t_of))]

    def by_part(self, way: str, parts: int) -> list[tuple[int, np.ndarray]]:
        """The kinds that each part of a table knows, which is dealt out by target word (st) or by source word (ts)."""
        word, of = (self.t, self.t_of) if way == "st" else (self.s, self.s_of)
        if not len(of):
            return []
        part = (np.array([zlib.crc32(w.encode()) for w in word.dictionary.to_pylist()], np.int64) % parts)[of]
        order = np.argsort(part, kind="stable")
        return [(int(part[at[0]]), at) for at in np.split(order, np.flatnonzero(np.diff(part[order])) + 1)]


def _asked(way: str, parts: int):
    """For mapInArrow: what each block asks of each part."""

    def run(batches):
        for batch in batches:
            for label, body in zip(batch.column("block").to_pylist(), batch.column("body").to_pylist(), strict=True):
                asked = (c := Cells(body)).by_part(way, parts)
                bodies = [_sealed(pa.table(c.words(at), ["s", "t"]), "s", "t") for _, at in asked]
                yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in asked]), pa.array([label] * len(asked)), pa.array(bodies, pa.binary())], ["part", "block", "body"])

    return run


class Known:
    """Numbers of word pairs (a, b), found again by their words; keys are ascending, place of a * words b + place of b."""

    def __init__(self, a: pa.Array, b: pa.Array, keys: np.ndarray, x: np.ndarray):
        self.a, self.b, self.keys, self.x = a, b, np.append(keys, -1), np.append(x, 0.0)

    @staticmethod
    def of_rows(rows: pa.Table) -> "Known":
        s, t = (rows.column(c).combine_chunks().dictionary_encode() for c in ("s", "t"))
        key = np.asarray(s.indices).astype(np.int64) * len(t.dictionary) + np.asarray(t.indices)
        order = np.argsort(key)
        return Known(s.dictionary, t.dictionary, key[order], rows.column("x").to_numpy()[order])

    def numbers(self, q: pa.Table, a: str, b: str) -> np.ndarray:
        """The number of each pair of words in q, zero for pairs not known."""
        at = []
        for c, mine in ((a, self.a), (b, self.b)):
            w = q.column(c).combine_chunks()
            at.append(np.asarray(pc.fill_null(pc.index_in(w.dictionary, value_set=mine), -1)).astype(np.int64)[np.asarray(w.indices)])
        key = np.where((at[0] >= 0) & (at[1] >= 0), at[0] * len(self.b) + at[1], -2)
        place = np.searchsorted(self.keys[:-1], key)
        return np.where(self.keys[place] == key, self.x[place], 0.0)

    def told(self, questions: list[dict], a: str, b: str):
        """One answer to each question: its pairs' numbers in single precision, zero for pairs not known."""
        for r in questions:
            body = _sealed(pa.table([self.numbers(_opened(r["body"]), a, b).astype(np.float32)], ["x"]))
            yield pa.RecordBatch.from_arrays([pa.array([r["block"]]), pa.array([r["part"]]), pa.array([body], pa.binary())], ["block", "part", "body"])

    def found(self, questions: list[dict], a: str, b: str):
        """One answer to each question: those of its pairs that are known, with their numbers."""
        for r in questions:
            q = _opened(r["body"])
            x = self.numbers(q, a, b)
            body = _sealed(q.append_column("x", pa.array(x)).filter(pa.array(x > 0)))
            yield pa.RecordBatch.from_arrays([pa.array([r["block"]]), pa.array([r["part"]]), pa.array([body], pa.binary())], ["block", "part", "body"])


def told_by_table(table: DataFrame, asked: DataFrame, way: str, parts: int, answer=Known.told) -> DataFrame:
    """LexicalEM.told for a table (s, t, prob) of any origin; with Known.found, the known pairs in double precision."""
    key = "t" if way == "st" else "s"
    rows = table.select("s", "t", F.col("prob").alias("x"), (F.crc32(F.col(key).cast("binary")) % parts).alias("part"))
    rows = rows.mapInArrow(lambda b: _packed(b, "s", "t"), "part long, block binary").select("part", F.lit(-1).cast("long").alias("block"), F.col("block").alias("body"))

    def run(batches):
        shape = pa.schema([("s", pa.string()), ("t", pa.string()), ("x", pa.float64())])
        held, questions = [shape.empty_table()], []
        for r in (r for batch in batches for r in batch.to_pylist()):
            held.append(_opened(r["body"]).cast(shape)) if r["block"] < 0 else questions.append(r)
        yield from answer(Known.of_rows(pa.concat_tables(held)), questions, "s", "t")

    return rows.union(asked).repartition(parts, "part").mapInArrow(run, TOLD)


class JumpModel:
    """A pair of hidden Markov aligners of both directions, trained to agree.

    The E-step multiplies both directions' posteriors. Pairs lie in blocks; a block asks the
    parts of the word tables once for each kind of its cells (source word, target word) and
    gets two numbers back, packed. Nothing has a row for each cell, and no table is broadcast.
    Expected counts are summed in the block, then by Spark.
    """

    def __init__(self, iters: int = 3, threshold: float = 0.5, reach: int = 10, null: float = 0.1):
        self.iters, self.threshold, self.reach, self.null = iters, threshold, reach, null

    def posteriors(self, emit: np.ndarray, jump: np.ndarray) -> np.ndarray:
        """P(target position j is linked to source position i), by forward-backward; emit is (targets, sources), or many of one shape."""
        m, n = emit.shape[-2:]
        offset = np.clip(np.arange(n)[None, :] - np.arange(n)[:, None], -self.reach, self.reach) + self.reach
        move = jump[offset]
        move = move / move.sum(axis=1, keepdims=True)
        a, b = np.zeros(emit.shape), np.ones(emit.shape)
        keep = emit * (1 - self.null) + self.null * emit.mean(axis=(-2, -1), keepdims=True)
        whole = lambda x: x / np.maximum(x.sum(axis=-1, keepdims=True), 1e-300)
        a[..., 0, :] = whole(keep[..., 0, :] / n)
        for j in range(1, m):
            a[..., j, :] = whole((a[..., j - 1, :] @ move) * keep[..., j, :])
        for j in range(m - 2, -1, -1):
            b[..., j, :] = whole((keep[..., j + 1, :] * b[..., j + 1, :]) @ move.T)
        return whole(a * b) * (emit * (1 - self.null) / np.maximum(keep, 1e-300))

    def _joint(self, c: Cells, answers: dict, parts: dict, jumps, floor: float):
        """(pair, i, j, place of the cell, p) of the cells above a floor, by pair and target place."""
        st, ts = (np.full(len(c.s_of), 1e-7) for _ in "st")
        for way, x in (("st", st), ("ts", ts)):
            for part, at in c.by_part(way, parts[way]):
                if (way, part) in answers:  # a part without rows says nothing
                    x[at] = np.maximum(_opened(answers[way, part]).column("x").to_numpy(), 1e-7)
        found = [(np.zeros(0, np.int64),) * 4 + (np.zeros(0),)]
        order = np.lexsort((c.n, c.m))
        order = order[c.size[order] > 0]
        cut = np.flatnonzero((np.diff(c.m[order]) != 0) | (np.diff(c.n[order]) != 0)) + 1
        for at in np.split(order, cut) if len(order) else []:
            m, n = int(c.m[at[0]]), int(c.n[at[0]])
            cell = (c.start[at][:, None] + np.arange(m * n)).reshape(-1, m, n)
            kind = c.kind[cell]
            both = self.posteriors(st[kind], jumps[0]) * self.posteriors(ts[kind].transpose(0, 2, 1), jumps[1]).transpose(0, 2, 1)
            b, j, i = np.nonzero(both > floor)
            found.append((at[b], i, j, cell[b, j, i], both[b, j, i]))
        found = [np.concatenate(x) for x in zip(*found, strict=True)]
        order = np.argsort(found[3])
        return [x[order] for x in found]

    def _step(self, parts: dict, jumps: tuple[np.ndarray, np.ndarray], links: bool):
        """Of the rows of a block, itself (part -1) and the answers: its links, or its expected counts by word pair and by jump."""
        model = self

        def run(batches):
            for _, rows in _runs(batches, "block"):
                c = Cells(next(r["body"] for r in rows if r["part"] < 0))
                answers = {(r["way"], r["part"]): r["body"] for r in rows if r["part"] >= 0}
                pair, i, j, cell, p = model._joint(c, answers, parts, jumps, model.threshold if links else 0.01)
                if links:
                    order = np.lexsort((j, i, pair))
                    pair, i, j = pair[order], i[order], j[order]
                    start = np.concatenate([[0], np.flatnonzero(np.diff(pair)) + 1]) if len(pair) else np.zeros(0, np.int64)
                    links_ = pa.StructArray.from_arrays([pa.array((x + 1).astype(np.int32)) for x in (i, j)], ["i", "j"])
                    ids = c.pairs.column("pair_id").combine_chunks().take(pa.array(pair[start]))
                    yield pa.RecordBatch.from_arrays([ids, pa.ListArray.from_arrays(pa.array(np.append(start, len(pair)).astype(np.int32)), links_)], ["pair_id", "links"])
                else:
                    count = np.bincount(c.kind[cell], p, len(c.s_of))
                    at = np.flatnonzero(count)
                    yield pa.RecordBatch.from_arrays([*c.words(at), pa.nulls(len(at), pa.int32()), pa.array(count[at])], ["s", "t", "d", "c"])
                    sure = p > 0.3
                    pair, i, p = pair[sure], i[sure], p[sure]
                    near = np.flatnonzero(np.diff(pair) == 0)
                    d = np.bincount(np.clip(i[near + 1] - i[near], -model.reach, model.reach) + model.reach, p[near + 1], 2 * model.reach + 1)
                    none = pa.nulls(len(d), pa.string())
                    yield pa.RecordBatch.from_arrays([none, none, pa.array(np.arange(-model.reach, model.reach + 1).astype(np.int32)), pa.array(d)], ["s", "t", "d", "c"])

        return run

    def fit(self, bt: DataFrame, start_iters: int = 3) -> DataFrame:
        """(pair_id, links): links whose joint posterior passes the threshold."""
        spark = bt.sparkSession
        none = F.array().cast("array<string>")
        blocks = spread(bt.select("pair_id", *(F.coalesce(c, none).alias(c) for c in ("src_tok", "tgt_tok"))))
        blocks = stage(blocks.mapInArrow(_blocked, BLOCK))
        bt = blocks.mapInArrow(_pairs, PAIR)  # made once, read again by both directions
        n = int(max(spark.sparkContext.defaultParallelism, (blocks.agg(F.sum("cells")).first()[0] or 0) // CELLS + 1))
        asked = lambda way, parts: blocks.mapInArrow(_asked(way, parts), ASKED)
        told, parts = {}, {}
        for way in ("st", "ts"):
            em = LexicalEM(bt, start_iters, way, 1e-7)
            parts[way] = n if em.sums is None else em.parts
            if em.sums is None:
                table = lexical_em_by_join(bt, start_iters, way)
                told[way] = stage(told_by_table(table if way == "st" else table.select(F.col("t").alias("s"), F.col("s").alias("t"), "prob"), asked(way, n), way, n))
            else:  # its source words are the target words of the other direction
                told[way] = stage(em.told(asked(way, em.parts) if way == "st" else asked(way, em.parts).mapInArrow(_swapped, ASKED)))
            del em
            collect_garbage(spark)  # the next direction needs the room of this one's texts
        jumps = tuple(np.exp(-np.abs(np.arange(-self.reach, self.reach + 1) - 1) / 2.0) for _ in range(2))
        for k in range(self.iters):
            rows = blocks.select("block", F.lit(-1).cast("long").alias("part"), F.lit("").alias("way"), "body")
            for way, answers in told.items():
                rows = rows.union(answers.select("block", "part", F.lit(way), "body"))
            rows = rows.repartition(n, "block").sortWithinPartitions("block")
            if k + 1 == self.iters:
                return rows.mapInArrow(self._step(parts, jumps, True), "pair_id string, links array<struct<i:int,j:int>>")
            expected = stage(rows.mapInArrow(self._step(parts, jumps, False), "s string, t string, d int, c double").groupBy("s", "t", "d").agg(F.sum("c").alias("c")))
            del rows, answers
            c = expected.filter("d is null")
            w = lambda x: F.col("c") / F.sum("c").over(Window.partitionBy(x))
            parts = dict.fromkeys(parts, n)
            told = {way: told_by_table(c.select("s", "t", w(way[0]).alias("prob")), asked(way, n), way, n) for way in parts}
            hist = {r.d: r.c for r in expected.filter("d is not null").collect()}
            counts = np.array([hist.get(d, 0.0) + 0.5 for d in range(-self.reach, self.reach + 1)])
            jumps = (counts / counts.sum(), counts / counts.sum())
            collect_garbage(spark)


def _swapped(batches):
    """Questions with their sides exchanged."""
    for batch in batches:
        bodies = [_sealed(_opened(x).rename_columns(["t", "s"])) for x in batch.column("body").to_pylist()]
        yield batch.set_column(2, "body", pa.array(bodies, pa.binary()))


def grow(a: set, b: set, final: str = "and") -> set:
    """Grows the intersection of two link sets into their union through neighbours; then adds remaining links of `final` kind."""
    both, union = a & b, a | b
    out = set(both)
    near = [(x, y) for x in (-1, 0, 1) for y in (-1, 0, 1) if x or y]
    changed = True
    while changed:
        changed = False
        for i, j in sorted(out):
            for x, y in near:
                n = (i + x, j + y)
                if n in union and n not in out and (n[0] not in {p for p, _ in out} or n[1] not in {q for _, q in out}):
                    out.add(n)
                    changed = True
    if final in ("or", "and"):
        for part in (a, b):
            for i, j in sorted(part):
                free_i, free_j = i not in {p for p, _ in out}, j not in {q for _, q in out}
                if (free_i and free_j) if final == "and" else (free_i or free_j):
                    out.add((i, j))
    return out


def symmetrise(a: DataFrame, b: DataFrame, heuristic: str = "grow_final_and") -> DataFrame:
    """Two link sets per pair as one: intersection, union, grow, grow_final or grow_final_and."""
    none = F.array().cast("array<struct<i:int,j:int>>")
    met = a.select("pair_id", F.col("links").alias("la")).join(b.select("pair_id", F.col("links").alias("lb")), "pair_id", "full_outer")
    met = met.select("pair_id", F.coalesce("la", none).alias("la"), F.coalesce("lb", none).alias("lb"))
    if heuristic == "intersection":
        return met.select("pair_id", F.array_sort(F.array_intersect("la", "lb")).alias("links"))
    if heuristic == "union":
        return met.select("pair_id", F.array_sort(F.array_union("la", "lb")).alias("links"))
    final = {"grow": "none", "grow_final": "or", "grow_final_and": "and"}[heuristic]

    @F.pandas_udf("array<struct<i:int,j:int>>")
    def grown(x: pd.Series, y: pd.Series) -> pd.Series:
        sets = ([{(p["i"], p["j"]) for p in row} for row in z] for z in (x, y))
        return pd.Series([[{"i": int(i), "j": int(j)} for i, j in sorted(grow(p, q, final))] for p, q in zip(*sets, strict=True)])

    return met.select("pair_id", grown("la", "lb").alias("links"))


def alignment_score(links: DataFrame, gold: DataFrame) -> DataFrame:
    """Precision, recall and error rate of links against gold links, in parts per million."""
    flat = lambda df, name: df.select("pair_id", F.explode("links").alias("l")).select("pair_id", "l.i", "l.j", F.lit(1).alias(name))
    j = flat(links, "a").join(flat(gold, "g"), ["pair_id", "i", "j"], "full_outer")
    a, g, both = F.count("a"), F.count("g"), F.count_if(F.col("a").isNotNull() & F.col("g").isNotNull())
    ppm = lambda c: F.floor(c * 1e6 + 0.5).cast("long")
    return j.agg(ppm(both / a).alias("precision_ppm"), ppm(both / g).alias("recall_ppm"), ppm(1 - 2 * both / (a + g)).alias("error_ppm"))


def spread(df: DataFrame) -> DataFrame:
    """df dealt over all cores where a small input came in fewer partitions; a large one stays as it is."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def tasks(df: DataFrame) -> int:
    """So many partitions that all cores have work, to be given to exchanges whose result spread would have to run first to know its partitions."""
    spark = df.sparkSession
    return max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))


def consistent_spans(n: int, m: int, links: list[tuple[int, int]], max_len: int, attach_unaligned: bool):
    """(i1, i2, j1, j2), from 1, of all spans that agree with the links."""
    images: list[list[int]] = [[] for _ in range(n + 2)]
    high = [0] * (m + 2)
    for i, j in links:
        images[i].append(j)
        high[j] += 1
    # links up to each place: a span is consistent if as many links end in its image as start in it
    up_i, up_j = list(accumulate(map(len, images))), list(accumulate(high))
    for i1 in range(1, n + 1):
        j1, j2 = m + 1, 0
        for i2 in range(i1, min(i1 + max_len - 1, n) + 1):
            if images[i2]:
                j1, j2 = min(j1, *images[i2]), max(j2, *images[i2])
            if not j2:
                continue
            if j2 - j1 >= max_len:
                break
            if up_j[j2] - up_j[j1 - 1] != up_i[i2] - up_i[i1 - 1]:
                continue
            yield i1, i2, j1, j2
            if attach_unaligned:
                a = j1
                while a >= 1 and (a == j1 or not high[a]):
                    b = j2
                    while b <= m and (b == j2 or not high[b]) and b - a < max_len:
                        if (a, b) != (j1, j2):
                            yield i1, i2, a, b
                        b += 1
                    a -= 1


PHRASE = "pair_id string, i1 int, i2 int, j1 int, j2 int, s string, t string, inner array<struct<i:int,j:int>>"
_ARROW = {"string": pa.string(), "int": pa.int32(), "double": pa.float64(), "long": pa.int64(), "array<struct<i:int,j:int>>": pa.list_(pa.struct([("i", pa.int32()), ("j", pa.int32())]))}


def _per_pair(aligned: DataFrame, work, shape: str, *more: str, once: bool = False, tally: bool = False, dealt: bool = False) -> DataFrame:
    """Rows of `shape` that work(pair_id, src, tgt, sorted links, *more) yields for each pair, in Arrow batches, without a shuffle.

    With `once`, a row that a task has just had is not repeated; this thins, and is no distinct.
    With `tally` such rows are one, and the last column of `shape` is their number. `dealt`: the input lies over all cores.
    """
    names, kinds = zip(*((x.split()[0], _ARROW[x.split()[1]]) for x in shape.split(", ")), strict=True)
    columns = ("pair_id", "src_tok", "tgt_tok", "links", *more)

    def run(batches):
        pack = lambda rows: pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)
        for batch in batches:
            rows = Counter() if tally else set() if once else []
            put = rows.update if once or tally else rows.extend
            for pid, src, tgt, links, *rest in zip(*(batch.column(c).to_pylist() for c in columns), strict=True):
                if not src or not tgt or not links:
                    continue
                put(work(pid, src, tgt, sorted({(x["i"], x["j"]) for x in links}), *rest))
                if len(rows) > (200_000 if once or tally else 20_000):
                    yield pack([(*r, n) for r, n in rows.items()] if tally else rows)
                    rows.clear()
            if rows:
                yield pack([(*r, n) for r, n in rows.items()] if tally else rows)

    rows = aligned.select(*columns)
    return (rows if dealt else spread(rows)).mapInArrow(run, shape)


def extract(aligned: DataFrame, max_len: int = 7, attach_unaligned: bool = False) -> DataFrame:
    """Phrase pairs consistent with the links: pair_id, i1, i2, j1, j2 (from 1), s, t and the links inside.

    At least one link lies inside and none leads from one span out of the other; both spans
    have at most max_len words. Pairs are worked on one by one in Arrow batches, without a
    shuffle; expressions over arrays took fifty times as long.
    """

    def work(pid, src, tgt, pairs):
        for i1, i2, j1, j2 in consistent_spans(len(src), len(tgt), pairs, max_len, attach_unaligned):
            inner = [{"i": i - i1, "j": j - j1} for i, j in pairs if i1 <= i <= i2]
            yield pid, i1, i2, j1, j2, " ".join(src[i1 - 1 : i2]), " ".join(tgt[j1 - 1 : j2]), inner

    return _per_pair(aligned, work, PHRASE)


def extract_texts(aligned: DataFrame, max_len: int = 7, attach_unaligned: bool = False) -> DataFrame:
    """The texts (s, t) of the phrase pairs of extract, each at least once."""

    def work(_, src, tgt, pairs):
        for i1, i2, j1, j2 in consistent_spans(len(src), len(tgt), pairs, max_len, attach_unaligned):
            yield " ".join(src[i1 - 1 : i2]), " ".join(tgt[j1 - 1 : j2])

    return _per_pair(aligned, work, "s string, t string", once=True)


def phrase_counts(extracted: DataFrame) -> DataFrame:
    return extracted.groupBy("s", "t").agg(F.count("*").alias("cnt"))


def relative(counts: DataFrame) -> DataFrame:
    """Relative frequencies in both directions: p_tgs is p(t given s).

    The sums are keyed aggregations with partial sums, joined back: a phrase that occurs in
    a large part of the table is no window of its own, and Spark may split its join.
    """
    of_s, of_t = (counts.groupBy(c).agg(F.sum("cnt").alias(f"n_{c}")) for c in ("s", "t"))
    rows = counts.join(of_s, "s").join(of_t, "t")
    return rows.select("s", "t", "cnt", (F.col("cnt") / F.col("n_s")).alias("p_tgs"), (F.col("cnt") / F.col("n_t")).alias("p_sgt"))


def lexicon(aligned: DataFrame) -> DataFrame:
    """(s, t, w_tgs, w_sgt): relative frequencies of linked words."""
    pairs = aligned.select("src_tok", "tgt_tok", F.explode("links").alias("l")).select(F.element_at("src_tok", F.col("l.i")).alias("s"), F.element_at("tgt_tok", F.col("l.j")).alias("t"))
    c = pairs.groupBy("s", "t").agg(F.count("*").alias("c"))
    w = lambda x: F.col("c") / F.sum("c").over(Window.partitionBy(x))
    return c.select("s", "t", w("s").alias("w_tgs"), w("t").alias("w_sgt"))


def lexical_weights(extracted: DataFrame, lex: DataFrame) -> DataFrame:
    """(s, t, lex_tgs, lex_sgt): each word's mean probability over its links, multiplied; the best over a pair's alignments."""
    kinds = extracted.groupBy("s", "t", "inner").agg(F.count("*").alias("n")).withColumn("id", F.xxhash64("s", "t", F.col("inner").cast("string")))
    words = kinds.select("s", "t", "id", F.explode("inner").alias("l"), F.split("s", " ").alias("sw"), F.split("t", " ").alias("tw"))
    words = words.select("s", "t", "id", "l.i", "l.j", F.element_at("sw", F.col("l.i") + 1).alias("a"), F.element_at("tw", F.col("l.j") + 1).alias("b"))
    met = words.join(lex.select(F.col("s").alias("a"), F.col("t").alias("b"), "w_tgs", "w_sgt"), ["a", "b"])
    one = lambda c, k: met.groupBy("s", "t", "id", k).agg(F.avg(c).alias("m")).groupBy("s", "t", "id").agg(F.sum(F.ln("m")).alias("lp"))
    x = one("w_tgs", "j").groupBy("s", "t").agg(F.exp(F.max("lp")).alias("lex_tgs"))
    y = one("w_sgt", "i").groupBy("s", "t").agg(F.exp(F.max("lp")).alias("lex_sgt"))
    return x.join(y, ["s", "t"])


def weighted_phrases(aligned: DataFrame, lex: DataFrame, max_len: int = 7, attach_unaligned: bool = False) -> DataFrame:
    """(s, t, lex_tgs, lex_sgt) as lexical_weights has them for the phrases of extract.

    The lexicon meets each link once and goes back to its pair; the phrases then get their
    weights where they are extracted, and only texts with two numbers are exchanged.
    """
    rows = _weighted(aligned, lex, max_len, attach_unaligned, "s string, t string, tgs double, sgt double", once=True)
    return rows.groupBy("s", "t").agg(F.exp(F.max("tgs")).alias("lex_tgs"), F.exp(F.max("sgt")).alias("lex_sgt"))


def weighted_counts(aligned: DataFrame, lex: DataFrame, max_len: int = 7, attach_unaligned: bool = False) -> DataFrame:
    """(s, t, cnt, lex_tgs, lex_sgt): phrase_counts of extract and weighted_phrases from one extraction and one exchange."""
    rows = _weighted(aligned, lex, max_len, attach_unaligned, "s string, t string, tgs double, sgt double, n long", tally=True)
    return rows.groupBy("s", "t").agg(F.sum("n").alias("cnt"), F.exp(F.max("tgs")).alias("lex_tgs"), F.exp(F.max("sgt")).alias("lex_sgt"))


def _weighted(aligned: DataFrame, lex: DataFrame, max_len: int, attach_unaligned: bool, shape: str, **how) -> DataFrame:
    # rows of one id or none are told apart by what they hold; equal ones have equal weights
    key = [F.coalesce("pair_id", F.lit("")).alias("_id"), F.xxhash64("src_tok", "tgt_tok", "links").alias("_row")]
    aligned = aligned.filter("size(src_tok) > 0 and size(tgt_tok) > 0").select("pair_id", "src_tok", "tgt_tok", "links", *key)
    links = aligned.select("_id", "_row", "src_tok", "tgt_tok", F.explode(F.array_distinct("links")).alias("l"))
    links = links.select("_id", "_row", "l.i", "l.j", F.element_at("src_tok", F.col("l.i")).alias("s"), F.element_at("tgt_tok", F.col("l.j")).alias("t"))
    n = tasks(aligned)
    met = links.join(lex, ["s", "t"]).repartition(n, "_id", "_row").groupBy("_id", "_row").agg(F.collect_list(F.struct("i", "j", "w_tgs", "w_sgt")).alias("weights"))

    def work(_, src, tgt, pairs, weights):
        w = {(x["i"], x["j"]): (x["w_tgs"], x["w_sgt"]) for x in weights}
        of_i, of_j = {}, {}
        for i, j in pairs:
            of_i.setdefault(i, []).append(w[i, j][1])
            of_j.setdefault(j, []).append(w[i, j][0])
        # a consistent phrase holds all links of each of its words, so a word's mean is the same in every phrase
        ln_i, ln_j = ({k: math.log(math.fsum(v) / len(v)) for k, v in x.items()} for x in (of_i, of_j))
        for i1, i2, j1, j2 in consistent_spans(len(src), len(tgt), pairs, max_len, attach_unaligned):
            tgs = math.fsum(ln_j[j] for j in range(j1, j2 + 1) if j in ln_j)
            sgt = math.fsum(ln_i[i] for i in range(i1, i2 + 1) if i in ln_i)
            yield " ".join(src[i1 - 1 : i2]), " ".join(tgt[j1 - 1 : j2]), tgs, sgt

    return _per_pair(aligned.repartition(n, "_id", "_row").join(met, ["_id", "_row"]), work, shape, "weights", dealt=True, **how)


def good_turing(counts: DataFrame, direction: str = "sgt", exact_to: int = 5) -> DataFrame:
    """Good-Turing phrase probabilities: adjusted counts over their sum plus mass kept for unseen pairs.

    c* = (c+1) n(c+1) / n(c); above `exact_to`, n comes from a line through the logarithms.
    The counts of counts are a few rows, broadcast as such. `sgt`: p(s given t).
    """
    rows = adjusted(counts, exact_to)
    return rows.select("s", "t", "cnt", "c_star", smoothed("t" if direction == "sgt" else "s").alias("p"))


def smoothed(given: str):
    """The probability of good_turing given `given`, of rows of adjusted."""
    w = Window.partitionBy(given)
    return F.col("c_star") / (F.sum("c_star").over(w) + F.sum("cnt").over(w) / F.col("total") * F.col("ones"))


def adjusted(counts: DataFrame, exact_to: int = 5) -> DataFrame:
    """counts with the adjusted count c_star, and the number of single pairs and the sum of all counts in each row."""
    n = counts.groupBy("cnt").agg(F.count("*").alias("n"))
    line = n.agg(F.regr_slope(F.ln("n"), F.ln("cnt")).alias("b"))
    nxt = n.select((F.col("cnt") - 1).alias("cnt"), F.col("n").alias("n1"))
    star = n.join(nxt, "cnt", "left").crossJoin(line)
    smooth = (F.col("cnt") + 1) * F.pow((F.col("cnt") + 1) / F.col("cnt"), F.coalesce("b", F.lit(-2.0)))
    star = star.select("cnt", F.when((F.col("cnt") <= exact_to) & F.col("n1").isNotNull(), (F.col("cnt") + 1) * F.col("n1") / F.col("n")).otherwise(F.least(smooth, F.col("cnt").cast("double"))).alias("c_star"))
    ones = counts.agg(F.count_if(F.col("cnt") == 1).alias("ones"), F.sum("cnt").alias("total"))
    return counts.join(F.broadcast(star), "cnt").crossJoin(F.broadcast(ones))


def absolute_discount(counts: DataFrame, direction: str = "sgt", kneser_ney: bool = False) -> DataFrame:
    """Absolute discounting of phrase counts with a relative-frequency (or continuation) lower order."""
    given, other = ("t", "s") if direction == "sgt" else ("s", "t")
    n = counts.agg(F.count_if(F.col("cnt") == 1).alias("n1"), F.count_if(F.col("cnt") == 2).alias("n2"))
    d = F.coalesce(F.try_divide(F.col("n1").cast("double"), F.col("n1") + 2 * F.col("n2")), F.lit(0.5))
    rows = counts.crossJoin(F.broadcast(n)).withColumn("d", d)
    w, v = Window.partitionBy(given), Window.partitionBy(other)
    low = counts.groupBy(other).agg((F.count("*") if kneser_ney else F.sum("cnt")).alias("m"))
    all_ = low.agg(F.sum("m").alias("all_m"))
    rows = rows.join(low, other).crossJoin(F.broadcast(all_))
    del v
    p = (F.col("cnt") - F.col("d")) / F.sum("cnt").over(w) + F.col("d") * F.count("*").over(w) / F.sum("cnt").over(w) * F.col("m") / F.col("all_m")
    return rows.select("s", "t", "cnt", p.alias("p"))


def filter_to(table: DataFrame, seg: DataFrame, tok: str, max_len: int = 7) -> DataFrame:
    """The part of a phrase table whose source phrases occur in a text: one left semi join."""
    from ..functions import grams

    need = seg.select(F.explode(F.flatten(F.array(*(grams(tok, n) for n in range(1, max_len + 1))))).alias("s")).distinct()
    return table.join(need, "s", "left_semi")


def orientations(aligned: DataFrame, extracted: DataFrame, scope: str = "word", classes: str = "mslr") -> DataFrame:
    """Each extracted phrase with its orientation to what comes before (`fwd`) and after (`bwd`) it on the target side.

    monotone, swap, or discontinuous to the left or right. What must adjoin is a link
    (`word`), another extracted phrase (`phrase`) or any consistent block (`hier`).
    """
    key = ["pair_id"]
    if scope == "word":
        links = aligned.select("pair_id", F.explode("links").alias("l")).select("pair_id", F.col("l.i").alias("ci"), F.col("l.j").alias("cj"))
        ends = starts = links.distinct()
        start_sw, end_sw = links.distinct(), links.distinct()
    elif scope in ("phrase", "hier"):
        blocks = extracted if scope == "phrase" else all_blocks(aligned)
        ends = blocks.select("pair_id", F.col("i2").alias("ci"), F.col("j2").alias("cj")).distinct()
        start_sw = blocks.select("pair_id", F.col("i1").alias("ci"), F.col("j2").alias("cj")).distinct()
        starts = blocks.select("pair_id", F.col("i1").alias("ci"), F.col("j1").alias("cj")).distinct()
        end_sw = blocks.select("pair_id", F.col("i2").alias("ci"), F.col("j1").alias("cj")).distinct()
    else:
        raise ValueError(f"no scope {scope!r}")
    rows = extracted.select("pair_id", "i1", "i2", "j1", "j2", "s", "t")

    def adjoins(rows, corners, i, j, name):
        c = corners.select(*key, F.col("ci").alias("_i"), F.col("cj").alias("_j"), F.lit(True).alias(name))
        return rows.withColumn("_i", i.cast("int")).withColumn("_j", j.cast("int")).join(c, [*key, "_i", "_j"], "left").drop("_i", "_j")

    rows = adjoins(rows, ends, F.col("i1") - 1, F.col("j1") - 1, "fm")
    rows = adjoins(rows, start_sw, F.col("i2") + 1, F.col("j1") - 1, "fs")
    rows = adjoins(rows, starts, F.col("i2") + 1, F.col("j2") + 1, "bm")
    rows = adjoins(rows, end_sw, F.col("i1") - 1, F.col("j2") + 1, "bs")
    n_s, n_t = F.size("src_tok"), F.size("tgt_tok")
    rows = rows.join(aligned.select("pair_id", n_s.alias("n_s"), n_t.alias("n_t"), F.transform("links", lambda x: F.struct(x["j"].alias("j"), x["i"].alias("i"))).alias("byj")), "pair_id")
    before = F.array_max(F.filter("byj", lambda x: x["j"] < F.col("j1")))["i"]
    after = F.array_min(F.filter("byj", lambda x: x["j"] > F.col("j2")))["i"]
    opening = (F.col("i1") == 1) & (F.col("j1") == 1)
    closing = (F.col("i2") == F.col("n_s")) & (F.col("j2") == F.col("n_t"))
    fwd = F.when(F.coalesce("fm", F.lit(False)) | opening, "m").when(F.coalesce("fs", F.lit(False)), "s").when(F.coalesce(before, F.lit(0)) < F.col("i1"), "r").otherwise("l")
    bwd = F.when(F.coalesce("bm", F.lit(False)) | closing, "m").when(F.coalesce("bs", F.lit(False)), "s").when(F.coalesce(after, F.lit(10**6)) > F.col("i2"), "r").otherwise("l")
    fold = {"mslr": lambda c: c, "msd": lambda c: F.when(c.isin("l", "r"), "d").otherwise(c), "mono": lambda c: F.when(c == "m", "m").otherwise("o")}[classes]
    return rows.select("pair_id", "s", "t", fold(fwd).alias("fwd"), fold(bwd).alias("bwd"))


def extract_oriented(aligned: DataFrame, scope: str = "word", classes: str = "mslr", max_len: int = 7, attach_unaligned: bool = False) -> DataFrame:
    """(s, t, fwd, bwd) as orientations has them for the phrases of extract; a pair's corners stay with it, so nothing is joined."""
    if scope not in ("word", "phrase", "hier"):
        raise ValueError(f"no scope {scope!r}")
    fold = {"mslr": {}, "msd": {"l": "d", "r": "d"}, "mono": {"s": "o", "l": "o", "r": "o"}}[classes]

    def work(_, src, tgt, pairs):
        n, m = len(src), len(tgt)
        spans = list(consistent_spans(n, m, pairs, max_len, attach_unaligned))
        if scope == "word":
            ends = starts = start_sw = end_sw = set(pairs)
        else:
            blocks = spans if scope == "phrase" else list(consistent_spans(n, m, pairs, LONGEST, False))
            ends, starts = {(b[1], b[3]) for b in blocks}, {(b[0], b[2]) for b in blocks}
            start_sw, end_sw = {(b[0], b[3]) for b in blocks}, {(b[1], b[2]) for b in blocks}
        # the source place of the last link before, and of the first link after, each target place
        before, after = [0] * (m + 2), [10**6] * (m + 2)
        high, low = dict(sorted((j, i) for i, j in pairs)), dict(sorted(((j, i) for i, j in pairs), reverse=True))
        for j in range(1, m + 1):
            before[j + 1] = high.get(j, before[j])
        for j in range(m, 0, -1):
            after[j - 1] = low.get(j, after[j])
        for i1, i2, j1, j2 in spans:
            fwd = "m" if (i1 - 1, j1 - 1) in ends or (i1 == 1 and j1 == 1) else "s" if (i2 + 1, j1 - 1) in start_sw else "r" if before[j1] < i1 else "l"
            bwd = "m" if (i2 + 1, j2 + 1) in starts or (i2 == n and j2 == m) else "s" if (i1 - 1, j2 + 1) in end_sw else "r" if after[j2] > i2 else "l"
            yield " ".join(src[i1 - 1 : i2]), " ".join(tgt[j1 - 1 : j2]), fold.get(fwd, fwd), fold.get(bwd, bwd)

    return _per_pair(aligned, work, "s string, t string, fwd string, bwd string")


#: Words of the longest block that the scope `hier` looks at.
LONGEST = 1000


def all_blocks(aligned: DataFrame) -> DataFrame:
    """Corners of all consistent blocks of any length."""
    return extract(aligned, max_len=LONGEST).select("pair_id", "i1", "i2", "j1", "j2")


def reordering(oriented: DataFrame, classes: str = "mslr", both_ways: bool = True, condition: str = "fe", smooth: float = 0.5) -> DataFrame:
    """Orientation probabilities per phrase pair (`fe`) or source phrase (`f`), smoothed towards the corpus's shares."""
    keys = ["s", "t"] if condition == "fe" else ["s"]
    names = {"mslr": "mslr", "msd": "msd", "mono": "mo"}[classes]
    ways = ("fwd", "bwd") if both_ways else ("fwd",)
    counts = oriented.groupBy(*keys).agg(*(F.count_if(F.col(w) == o).alias(f"{w}_{o}") for w in ways for o in names), F.count("*").alias("n"))
    # sums of the counts, so that both read the same exchange
    total = F.broadcast(counts.agg(*(F.sum(f"{w}_{o}").alias(f"all_{w}_{o}") for w in ways for o in names), F.sum("n").alias("all_n")))
    k = smooth * len(names)
    return counts.crossJoin(total).select(*keys, "n", *(((F.col(f"{w}_{o}") + k * F.col(f"all_{w}_{o}") / F.col("all_n")) / (F.col("n") + k)).alias(f"{w}_{o}") for w in ways for o in names))


def mix_reordering(a: DataFrame, b: DataFrame, lam: float, columns: list[str]) -> DataFrame:
    """Linear mixture of two reordering tables; a pair that only one knows keeps that one's values."""
    x, y = (df.select("s", "t", *(F.col(c).alias(f"{c}_{tag}") for c in columns)) for df, tag in ((a, "a"), (b, "b")))
    both = x.join(y, ["s", "t"], "full_outer")
    return both.select("s", "t", *(F.coalesce(lam * F.col(f"{c}_a") + (1 - lam) * F.col(f"{c}_b"), F.col(f"{c}_a"), F.col(f"{c}_b")).alias(c) for c in columns))
