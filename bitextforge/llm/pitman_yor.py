"""A hierarchical Pitman-Yor language model over a corpus: word, pair and triple restaurants.

The restaurant of a word's two predecessors has that of the nearer one as parent, and all of
these share the root, whose base is uniform over the vocabulary and one unknown word. Every
context that occurs has a restaurant of its own; nothing is hashed together, and what is
gathered grows with the corpus.

1. A pass over the texts measures the corpus and finds contexts so frequent that one task
   could not hold them.
2. The tokens move once, in packed blocks, to the bucket of the word before them (v), so
   that the restaurants (u, v) and v with all their customers lie in one bucket. Tokens
   after a frequent v are dealt out by (u, v), over as few buckets as can hold them, since
   each of these asks for v's words; such a v is kept by the parts of step 3.
   The blocks of a bucket are merged and stored as one row of a bucketed table.
3. A Gibbs sweep draws anew how the customers of every (restaurant, dish) sit, given the
   others' tables. Tables are the parent's customers: the buckets seat triples and pairs,
   and send the tables of each word to the part which keeps the word; that seats the root
   and sends back the seating of each word to the buckets that asked.
4. A document's probability is the product of its tokens' predictive probabilities, each
   averaged over the sweeps kept. The sums of a bucket go back in packed rows, one for
   each block of documents, and are added there.

Tasks hold one bucket of about `task_tokens` tokens; all hold the COMMON commonest words,
whose codes keep the blocks small, and a few numbers for each frequent context, of which
there are at most two for each bucket.
"""

from __future__ import annotations

import pickle
import uuid

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .session import collect_garbage, cut, dispose, drop_table, labels, shared_dir

FLUSH = 3 << 19
#: Words with a code that all tasks know; the rest are spelled as hashes.
COMMON = 49_152
#: A word met so often in a flush may get such a code.
CODED = 3
EXACT = 24
#: Words travel as hashes of 64 - SHORTER bits: of n words, about n * n / 2**49 pairs share one.
SHORTER = np.uint64(16)
END, BEGIN = np.uint64(0x9D39247E3377), np.uint64(0x2AF7398005AA)
#: The first word of a text has no pair before it; its restaurants below BEGIN are dealt out by text length.
STARTS = 256
SEED = 977


def packed(*arrays: np.ndarray) -> bytes:
    """Arrays in few bytes: whole numbers in their least width, bytes of equal rank together, then compressed."""
    import zstandard

    out = []
    for x in arrays:
        if len(x) and x.dtype.kind in "iu" and x.min() >= 0:
            x = x.astype(np.min_scalar_type(int(x.max())))
        x = np.ascontiguousarray(x)
        out.append((x.dtype.str, np.ascontiguousarray(x.view(np.uint8).reshape(-1, x.itemsize).T).tobytes()))
    return zstandard.ZstdCompressor(level=3).compress(pickle.dumps(out, 5))


def unpacked(body: bytes) -> list[np.ndarray]:
    import zstandard

    out = []
    for kind, raw in pickle.loads(zstandard.ZstdDecompressor().decompress(body)):
        size = np.dtype(kind).itemsize
        planes = np.frombuffer(raw, np.uint8)
        out.append(planes.view(kind) if size == 1 else np.ascontiguousarray(planes.reshape(size, -1).T).view(kind).reshape(-1))
    return out


def _steps(x: np.ndarray, within: np.ndarray | None = None) -> np.ndarray:
    """Differences to the value before; where `within` starts a run, the value itself."""
    out = x.copy()
    out[1:] -= x[:-1] if within is None else np.where(within[1:], x.dtype.type(0), x[:-1])
    return out


def _whole(steps: np.ndarray, within: np.ndarray) -> np.ndarray:
    """The values of _steps with runs, again."""
    total = np.cumsum(steps, dtype=np.int64)
    start = np.flatnonzero(within)
    before = total[start] - steps[start]
    return total - np.repeat(before, np.diff(np.append(start, len(steps))))


def _rows(batches, *names):
    for batch in batches:
        cols = [batch.column(n) for n in names]
        for i in range(batch.num_rows):
            yield tuple(c[i].as_buffer() if pa.types.is_binary(c.type) else c[i].as_py() for c in cols)


def _grouped(rows):
    """(key, rows) of runs of equal first members."""
    now, held = None, []
    for row in rows:
        if held and row[0] != now:
            yield now, held
            held = []
        now = row[0]
        held.append(row[1:])
    if held:
        yield now, held


def _batch(schema: str, *cols):
    kinds = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "binary": pa.binary()}
    fields = [x.split() for x in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[t]) for c, (_, t) in zip(cols, fields, strict=True)], [n for n, _ in fields])


def _tokens(batches, bytes_=1 << 20):
    """(document ids, token hashes with ends, bounds) by slices."""
    hasher, is_word = K.Hasher(lower=True), K.blank_table()
    for batch in batches:
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
        for i, j, buf, offs in K.slices(batch.column("text"), bytes_):
            w, bounds = K.words(buf, offs, hasher, is_word)
            n = j - i
            out = np.empty(len(w) + n, np.uint64)
            ends = bounds[1:] + np.arange(n)
            is_end = np.zeros(len(out), bool)
            is_end[ends] = True
            out[is_end], out[~is_end] = END, w >> SHORTER
            yield ids[i:j], out, np.concatenate([[0], ends + 1])


def _flushes(batches):
    """(ids, tokens, sizes) of about FLUSH tokens each."""
    held, size = [], 0
    for part in _tokens(batches):
        held.append(part)
        size += len(part[1])
        if size >= FLUSH:
            yield tuple(np.concatenate(x) for x in ([p[0] for p in held], [p[1] for p in held], [np.diff(p[2]) for p in held]))
            held, size = [], 0
    if held:
        yield tuple(np.concatenate(x) for x in ([p[0] for p in held], [p[1] for p in held], [np.diff(p[2]) for p in held]))


def _measure(rare):
    """The number of tokens, and the counts of words met at least `rare` times in a flush."""

    def run(batches):
        total = 0
        for _, w, _ in _flushes(batches):
            total += len(w)
            slot = (w & np.uint64(0xFFFFF)).astype(np.int64)
            w = w[(np.bincount(slot, minlength=1 << 20) >= rare)[slot]]  # only these can be met so often
            h, n = np.unique(w, return_counts=True)
            often = n >= rare
            yield _batch("word long, n long", K.signed(h[often]), n[often])
        yield _batch("word long, n long", [None], [total])

    return run


def _place(x: np.ndarray, n) -> np.ndarray:
    """One of n places for each hash."""
    return ((K.mix(x) >> np.uint64(32)) * np.asarray(n, np.uint64) >> np.uint64(32)).astype(np.int64)


def _bucket_of_hot(v: np.ndarray, u: np.ndarray, pieces: np.ndarray, n: int) -> np.ndarray:
    """The bucket of the restaurant (u, v) of a frequent v, which is cut by u into some pieces."""
    piece = _place(v + u * np.uint64(0x9E3779B97F4A7C15), pieces).astype(np.uint64)
    return _place(v ^ (piece + np.uint64(1)) * np.uint64(0xD1342543DE82EF95), n)


BLOCKS = "bucket int, flush long, body binary"


def _changes(*keys: np.ndarray) -> np.ndarray:
    new = np.ones(len(keys[0]), bool)
    new[1:] = False
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return new


def _sorted_by(*keys: np.ndarray, bits: int) -> np.ndarray:
    """A stable order by keys of so many bits each, the first one counting most."""
    if len(keys) * bits > 62:
        return np.lexsort(keys[::-1])
    key = keys[0].astype(np.int64)
    for k in keys[1:]:
        key = key << bits | k
    return np.argsort(key, kind="stable")


def _blocks(labels, hot, pieces, common, in_training):
    """Tokens by bucket. Common words have a code that all tasks know; a block spells its other words."""
    n_buckets, n_common = len(labels), len(common)

    def dealt(flush, ids, w, sizes):
        first = np.cumsum(sizes) - sizes
        starts = K.stream(STARTS, 51)[K.mix(sizes.astype(np.uint64)) % np.uint64(STARTS)] >> SHORTER
        words, inverse = np.unique(np.concatenate([w, [BEGIN], starts]), return_inverse=True)
        known = np.minimum(np.searchsorted(common, words), n_common - 1)
        is_common = common[known] == words
        code = np.where(is_common, known, n_common + np.cumsum(~is_common) - 1).astype(np.int32)[inverse]
        words = np.concatenate([common, words[~is_common]])
        n = len(w)
        iw, iv, iu = code[:n], np.empty(n, np.int32), np.empty(n, np.int32)
        iv[1:], iv[first] = iw[:-1], code[n]
        iu[1:], iu[first] = iv[:-1], code[n + 1 :]
        doc = np.repeat(np.arange(len(ids), dtype=np.int32), sizes)
        order = _sorted_by(iv, iu, iw, bits=len(words).bit_length())  # documents stay in order
        iv, iu, iw, doc = iv[order], iu[order], iw[order], doc[order]
        del code, inverse, order
        at = np.flatnonzero(_changes(iv, iu, iw, doc))
        count = np.diff(np.append(at, n))
        iv, iu, iw, doc = iv[at], iu[at], iw[at], doc[at]
        bucket = _place(words, n_buckets)[iv]
        if len(hot):
            at = np.flatnonzero(np.isin(words, hot)[iv])
            v = words[iv[at]]
            bucket[at] = _bucket_of_hot(v, words[iu[at]], pieces[np.searchsorted(hot, v)], n_buckets)
        order = np.argsort(bucket.astype(np.min_scalar_type(n_buckets)), kind="stable")
        bucket, iv, iu, iw, doc, count = (x[order] for x in (bucket, iv, iu, iw, doc, count))
        cuts = np.append(np.flatnonzero(_changes(bucket)), len(bucket))
        learn = in_training(ids).astype(np.uint8)
        keys, bodies = [], []
        table = np.arange(len(words), dtype=np.int32)
        for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            used = np.zeros(len(words), bool)
            used[iv[a:b]] = used[iu[a:b]] = used[iw[a:b]] = True
            own = n_common + np.flatnonzero(used[n_common:])
            table[own] = n_common + np.arange(len(own))
            docs = np.unique(doc[a:b])
            v, u = table[iv[a:b]], table[iu[a:b]]
            new_v = _changes(v)
            keys.append(labels[bucket[a]])
            bodies.append(packed(_steps(words[own]), _steps(v), _steps(u, new_v), table[iw[a:b]], np.searchsorted(docs, doc[a:b]), count[a:b] - 1, _steps(ids[docs].astype(np.int64)), learn[docs], new_v.astype(np.uint8)))
        return _batch(BLOCKS, keys, [flush] * len(keys), bodies)

    def run(batches):
        base = TaskContext.get().partitionId() << 32
        for i, part in enumerate(_flushes(batches)):
            yield dealt(base + i, *part)

    return run


STORED = "bucket int, model binary, tokens binary"


def _store(n_parts, hot, common):
    """Merges the blocks of a bucket into its types, dishes, words and documents' tokens."""
    n_common = len(common)

    def merged(bucket, blocks):
        blocks = sorted(blocks)
        parts = [unpacked(body) for _, body in blocks]
        for p in parts:
            p[0], p[6] = np.cumsum(p[0], dtype=np.uint64), np.cumsum(p[6], dtype=np.int64)
        rare = np.unique(np.concatenate([p[0] for p in parts]))
        words = np.concatenate([common, rare])
        columns = [[], [], [], [], []]
        n_docs = np.cumsum([0, *(len(p[6]) for p in parts)])
        ids, learn = np.concatenate([p[6] for p in parts]), np.concatenate([p[7] for p in parts])
        for i, p in enumerate(parts):
            at = np.concatenate([np.arange(n_common), n_common + np.searchsorted(rare, p[0])]).astype(np.int32)
            v, u = np.cumsum(p[1], dtype=np.int64), _whole(p[2], p[8] > 0)
            for c, x in zip(columns, (at[v], at[u], at[p[3]], (p[4] + n_docs[i]).astype(np.int32), p[5].astype(np.int32) + 1), strict=True):
                c.append(x)
            parts[i] = None
        v, u, w, doc, count = (np.concatenate(c) for c in columns)
        flushes, per_flush = np.array([f for f, _ in blocks], np.int64), np.diff(n_docs)
        del parts, columns
        bits = len(words).bit_length()
        order = _sorted_by(v, u, w, bits=bits)
        v, u, w, doc, count = (x[order] for x in (v, u, w, doc, count))
        del order
        new = _changes(v, u, w)
        at = np.flatnonzero(new)
        trained = np.add.reduceat(np.where(learn[doc] > 0, count, 0), at)
        tokens = packed(new.astype(np.uint8), doc, count - 1, flushes, per_flush, _steps(ids))
        v, u, w = v[at], u[at], w[at]
        del doc, count, new, at
        dishes, dish = np.unique(v.astype(np.int64) << bits | w, return_inverse=True)
        dish_v, dish_w = dishes >> bits, dishes & (1 << bits) - 1
        node = np.where(np.isin(words, hot), np.searchsorted(hot, words) + 1, 0)[dish_v]
        part = _place(words ^ np.uint64(0x3C6EF372FE94F82B), n_parts)[dish_w]
        wide = int(len(hot)).bit_length()
        asked, entry = np.unique((part << wide | node) << bits | dish_w, return_inverse=True)
        asked_part, asked_node, asked_word = asked >> bits + wide, asked >> bits & (1 << wide) - 1, words[asked & (1 << bits) - 1]
        new_v = _changes(v)
        first = np.flatnonzero(_changes(dish_v))[np.cumsum(new_v) - 1]  # dishes count from the first one of their context
        model = packed(dish - first, trained, _changes(v, u).astype(np.uint8), entry, _changes(dish_v).astype(np.uint8), _steps(asked_word, _changes(asked_part, asked_node)), asked_node, asked_part, new_v.astype(np.uint8))
        return _batch(STORED, [bucket], [model], [tokens])

    def run(batches):
        for bucket, blocks in _grouped(_rows(batches, "bucket", "flush", "body")):
            yield merged(bucket, blocks)

    return run


def stirling(d: float, n: int = EXACT) -> np.ndarray:
    """Logarithms of the generalised Stirling numbers S_d(c, t) for c, t up to n."""
    s = np.full((n + 1, n + 1), -np.inf)
    s[0, 0] = 0
    for c in range(n):
        for t in range(c + 2):
            stay = s[c, t] + np.log(c - t * d) if t and c - t * d > 0 else -np.inf
            open_ = s[c, t - 1] if t else -np.inf
            s[c + 1, t] = np.logaddexp(stay, open_)
    return s


def _next_table(a: np.ndarray, weight: np.ndarray, far: np.ndarray, rng) -> np.ndarray:
    """How many customers join old tables before the next one opens, where a seat now weighs `a` in all; `far` or more means none opens in reach.

    The chance that m customers in a row join old tables is a product of (a + k) / (a + k + weight);
    its logarithm is an integral by the midpoint rule, and m is found by Newton's steps.
    """
    e = rng.exponential(size=len(a))
    low = a + (weight - 1) / 2
    m = np.minimum(low * np.expm1(np.minimum(e / weight, 60)), 4.0 * far + 4)
    whole = lambda y: y * np.log(y)
    y = a - 0.5
    start = whole(y + weight) - whole(y)
    for _ in range(3):
        risk = whole(y + m + weight) - whole(y + m) - start
        m = np.clip(m - (risk - e) / np.log1p(weight / (y + m)), 0, 4.0 * far + 4)
    return np.floor(m)


def draw_tables(c: np.ndarray, weight: np.ndarray, d: float, table: np.ndarray, rng) -> np.ndarray:
    """How many tables c customers of one dish take, a new table weighing `weight` against a seat's c - d t.

    The first EXACT customers are drawn at once, from the conditional S_d(c, t) weight**t;
    any further ones are seated one after another, from each new table to the next.
    """
    t = (c > 0).astype(np.int64)
    weight = np.maximum(weight, 1e-300)
    small = np.minimum(c, EXACT)
    for size in np.unique(small[small > 1]).tolist():
        at = np.flatnonzero(small == size)
        k = np.arange(1, size + 1)
        lp = table[size, 1 : size + 1][None, :] + np.log(weight[at])[:, None] * k[None, :]
        lp = np.exp(lp - lp.max(axis=1, keepdims=True))
        up = np.cumsum(lp, axis=1)
        t[at] = 1 + (up < rng.random(len(at))[:, None] * up[:, -1:]).sum(axis=1)
    at = np.flatnonzero(c > EXACT)
    seated, opened, w = np.full(len(at), float(EXACT)), t[at].astype(float), weight[at]
    while len(at):
        a = seated - d * opened
        often = a < 8 * w
        joined = np.where(often, rng.random(len(at)) >= w / (w + a), 0).astype(float)  # the next one alone
        rare = np.flatnonzero(~often)
        if len(rare):
            joined[rare] = _next_table(a[rare], w[rare], c[at[rare]] - seated[rare], rng)
        opens = ~often | (joined == 0)
        opens &= seated + joined < c[at]
        seated += np.where(often, 1, joined + 1)
        opened += opens
        done = seated >= c[at]
        if done.any():
            t[at[done]] = opened[done]
            at, seated, opened, w = (x[~done] for x in (at, seated, opened, w))
    return t


class State:
    """What all tasks know: parameters, and for each sweep the totals of the root and of the frequent contexts."""

    def __init__(self, labels, hot, strengths):
        self.labels, self.hot, self.strengths = labels, hot, strengths
        self.discounts = (0.5, 0.5, 0.5)
        self.n = self.vocabulary = 0
        self.root: list[tuple[float, float]] = []  # customers and tables by sweep
        self.nodes: list[tuple[np.ndarray, np.ndarray]] = []  # the same of each frequent context, from 1

    @property
    def base(self) -> float:
        return 1.0 / (self.vocabulary + 1)

    def root_probability(self, s, customers, tables):
        d, strength = self.discounts[0], self.strengths[0]
        total, opened = self.root[s]
        return (np.maximum(customers - d * tables, 0) + (strength + d * opened) * self.base) / (strength + total)

    def node_probability(self, customers, tables, total, opened, parent):
        d, strength = self.discounts[1], self.strengths[1]
        return (np.maximum(customers - d * tables, 0) + (strength + d * opened) * parent) / (strength + total)


class Bucket:
    """A bucket's types (triples), dishes (pairs) and the words that it asks of the parts."""

    def __init__(self, state: State, label: int, model: bytes, answers: list):
        self.state, self.label = state, label
        dish, trained, new_run, entry, new_v, word, node, part, type_v = unpacked(model)
        self.trained, self.entry, self.node, self.part = (x.astype(np.int64) for x in (trained, entry, node, part))
        self.run, self.v = np.cumsum(new_run, dtype=np.int64) - 1, np.cumsum(new_v, dtype=np.int64) - 1
        self.dish = dish + np.flatnonzero(new_v)[np.cumsum(type_v, dtype=np.int64) - 1]
        start = np.flatnonzero(_changes(self.part, self.node))
        total = np.cumsum(word, dtype=np.uint64)
        self.word = total - np.repeat(total[start] - word[start], np.diff(np.append(start, len(word))))
        self.n_dishes, self.n_entries = len(self.entry), len(self.word)
        self.hot = self.node[self.entry] > 0
        self.asks_hot = self.node > 0
        pieces: dict[int, list] = {}
        self.seats: dict[int, list] = {}
        for a in sorted(answers or [], key=lambda a: (a["sweep"], a["part"])):
            if a["part"] < 0:
                self.seats[a["sweep"]] = unpacked(a["body"])
            else:
                pieces.setdefault(a["sweep"], []).append(unpacked(a["body"]))
        self.answers = {s: [np.concatenate(x) for x in zip(*p, strict=True)] for s, p in pieces.items()}

    def root(self, s):
        """The root's probability of each dish's word after sweep s."""
        return self.state.root_probability(s, self.answers[s][0].astype(float), self.answers[s][1].astype(float))[self.entry]

    def pairs(self, s, c, t, root):
        """The probability of each dish after its context v."""
        total, opened = (np.bincount(self.v, x, self.v[-1] + 1)[self.v] for x in (c, t))
        if self.hot.any():
            c, t = c.astype(float), t.astype(float)
            of = np.cumsum(self.asks_hot) - 1
            mine = of[self.entry[self.hot]]
            c[self.hot], t[self.hot] = self.answers[s][2][mine], self.answers[s][3][mine]
            which = self.node[self.entry[self.hot]]
            total[self.hot], opened[self.hot] = (x[which] for x in self.state.nodes[s])
        return self.state.node_probability(c, t, total, opened, root), opened

    def seated(self, s):
        """Tables of the types, customers and tables of the dishes after sweep s; before any, each type and each dish has one table."""
        tables = (self.trained > 0).astype(np.int64)
        if s:
            tables[self.trained > 1] = self.seats[s][0]
        c = np.bincount(self.dish, tables, self.n_dishes).astype(np.int64)
        t = (c > 0).astype(np.int64)
        if s:
            t[(c > 1) & ~self.hot] = self.seats[s][1]
        return tables, c, t

    def of_runs(self, tables):
        return np.bincount(self.run, tables, self.run[-1] + 1)

    def sweep(self, s):
        """Customers and tables of the dishes and the weights of a new table of each, and what is to be kept of the seats."""
        (_, d2, d3), (_, s2, s3) = self.state.discounts, self.state.strengths
        tables, c, t = self.seated(s - 1)
        rng = np.random.default_rng([SEED, s, self.label])
        root = self.root(s - 1)
        p, below = self.pairs(s - 1, c, t, root)
        tables = draw_tables(self.trained, (s3 + d3 * self.of_runs(tables)[self.run]) * p[self.dish], d3, stirling(d3), rng)
        c = np.bincount(self.dish, tables, self.n_dishes).astype(np.int64)
        weight = (s2 + d2 * below) * root
        t = draw_tables(np.where(self.hot, 0, c), weight, d2, stirling(d2), rng)
        return c, t, weight, packed(tables[self.trained > 1], t[(c > 1) & ~self.hot])

    def predictive(self, sweeps, burn):
        """The probability of each type, averaged over the sweeps after `burn`."""
        d, strength = self.state.discounts[2], self.state.strengths[2]
        total = self.of_runs(self.trained)[self.run]
        out = np.zeros(len(self.dish))
        for s in range(burn + 1, sweeps + 1):
            tables, c, t = self.seated(s)
            p, _ = self.pairs(s, c, t, self.root(s))
            out += (np.maximum(self.trained - d * tables, 0) + (strength + d * self.of_runs(tables)[self.run]) * p[self.dish]) / (strength + total)
        return out / (sweeps - burn)


#: kind 0: questions, 1: counts for the discounts, 2: seats that the bucket wants back.
QUESTIONS = "part int, bucket int, kind int, body binary"
ANSWERS = "bucket int, sweep int, part int, body binary"


def _asked(state: State, s: int):
    """What a bucket sends to each part: words, contexts and tables; before any sweep, counts."""

    def run(batches):
        for label, model, answers in _rows_with_answers(batches):
            b = Bucket(state, label, model, answers)
            if s:
                c, t, weight, seats = b.sweep(s)
                yield _batch(QUESTIONS, [label], [label], [2], [seats])
                sent = np.bincount(b.entry, np.where(b.hot, c, t), b.n_entries).astype(np.int64)
                more = np.zeros(b.n_entries)
                more[b.entry] = weight
                more = more[b.asks_hot]
            else:
                _, c, t = b.seated(0)
                sent = np.bincount(b.entry, np.where(b.hot, c, t), b.n_entries).astype(np.int64)
                count = np.bincount(b.dish, b.trained, b.n_dishes)
                more = np.bincount(b.entry, count, b.n_entries).astype(np.int64)
                own = c[~b.hot]
                stats = np.array([(b.trained == 1).sum(), (b.trained == 2).sum(), (own == 1).sum(), (own == 2).sum()], np.int64)
                yield _batch(QUESTIONS, [state.labels[0]], [label], [1], [packed(stats)])
            cuts = np.append(np.flatnonzero(_changes(b.part)), len(b.part))
            keys, bodies = [], []
            hot_before = np.concatenate([[0], np.cumsum(b.asks_hot)])
            for x, y in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                keys.append(state.labels[b.part[x]])
                bodies.append(packed(_steps(b.word[x:y], _changes(b.node[x:y])), b.node[x:y], sent[x:y], more[hot_before[x] : hot_before[y]] if s else more[x:y]))
            yield _batch(QUESTIONS, keys, [label] * len(keys), [0] * len(keys), bodies)

    return run


def _rows_with_answers(batches):
    for batch in batches:
        for i in range(batch.num_rows):
            yield batch.column("bucket")[i].as_py(), batch.column("model")[i].as_buffer(), batch.column("answers")[i].as_py()


def _answered(state: State, s: int):
    """A part sums what the buckets sent of each word, seats the frequent contexts' dishes and the root, and answers.

    A row with sweep -1 holds the part's share of the totals.
    """
    d1, d2, _ = state.discounts
    n_nodes = len(state.hot) + 1

    def merged(part, rows):
        stats = sum((unpacked(body)[0].astype(np.int64) for _, kind, body in rows if kind == 1), np.zeros(4, np.int64))
        seats_of = [(b, body.to_pybytes()) for b, kind, body in rows if kind == 2]
        rows = sorted((b, body.to_pybytes()) for b, kind, body in rows if kind == 0)
        sent = [unpacked(body) for _, body in rows]
        for x in sent:  # words come as differences within a context
            start = np.flatnonzero(_changes(x[1]))
            total = np.cumsum(x[0], dtype=np.uint64)
            x[0] = total - np.repeat(total[start] - x[0][start], np.diff(np.append(start, len(total))))
        sizes = np.array([len(x[0]) for x in sent], np.int64)
        word, node, n = (np.concatenate([x[i] for x in sent]).astype(t) if sent else np.zeros(0, t) for i, t in ((0, np.uint64), (1, np.int64), (2, np.int64)))
        order = np.lexsort((node, word)) if n_nodes > 1 << 14 else np.argsort(word << np.uint64(15) | node.astype(np.uint64), kind="stable")
        word, node, n = word[order], node[order], n[order]
        at = np.flatnonzero(_changes(word, node)) if len(word) else np.zeros(0, np.int64)
        of_pair = np.empty(len(order), np.int64)
        of_pair[order] = np.cumsum(_changes(word, node)) - 1 if len(word) else 0
        pair_n, pair_node, pair_word = (np.add.reduceat(n, at) if len(at) else n), node[at], word[at]
        hot = np.flatnonzero(pair_node > 0)
        tables = pair_n.copy()  # of ordinary contexts the buckets send tables
        rng = np.random.default_rng([SEED, s, 1 << 20, part])
        if s and len(hot):
            weight = np.zeros(len(pair_n))
            asks = np.concatenate([x[1] for x in sent]) > 0
            weight[of_pair[asks]] = np.concatenate([x[3] for x in sent])
            tables[hot] = draw_tables(pair_n[hot], weight[hot], d2, stirling(d2), rng)
        elif len(hot):
            tables[hot] = pair_n[hot] > 0
        start = np.flatnonzero(_changes(pair_word)) if len(at) else at
        of_word = np.cumsum(_changes(pair_word)) - 1 if len(at) else at
        customers = np.add.reduceat(tables, start) if len(start) else tables
        count = np.zeros(len(start), np.int64)
        if s:
            seats = draw_tables(customers, np.full(len(customers), (state.strengths[0] + d1 * state.root[s - 1][1]) * state.base), d1, stirling(d1), rng)
        else:
            seats = (customers > 0).astype(np.int64)
            np.add.at(count, of_word[of_pair], np.concatenate([x[3] for x in sent]).astype(np.int64) if sent else np.zeros(0, np.int64))
        of_node = [np.bincount(pair_node[hot], x[hot], n_nodes) for x in (pair_n, tables)]
        totals = np.concatenate([[customers.sum(), seats.sum(), count.sum(), (count > 0).sum(), (customers == 1).sum(), (customers == 2).sum()], stats, *of_node])
        buckets, bodies = [-1], [packed(totals.astype(np.int64))]
        ends = np.cumsum(sizes)
        for (b, _), lo, hi in zip(rows, (ends - sizes).tolist(), ends.tolist(), strict=True):
            pair = of_pair[lo:hi]
            mine = pair[pair_node[pair] > 0]
            buckets.append(b)
            bodies.append(packed(customers[of_word[pair]], seats[of_word[pair]], pair_n[mine], tables[mine], *([] if s else [count[of_word[pair]]])))
        parts = [state.labels.index(part)] * len(buckets) + [-1] * len(seats_of)
        buckets, bodies = buckets + [b for b, _ in seats_of], bodies + [body for _, body in seats_of]
        return _batch(ANSWERS, buckets, [s] * len(buckets), parts, bodies)

    def run(batches):
        for part, rows in _grouped(_rows(batches, "part", "bucket", "kind", "body")):
            yield merged(part, rows)

    return run


SUMS = "flush long, body binary"
SCORES = "doc_id long, n_tokens long, n_known long, base_score double, score double"


def _scored(state: State, sweeps: int, burn: int):
    """The sums of each document's tokens in a bucket, packed by the block of documents that they came in."""

    def run(batches):
        for batch in batches:
            for i, (label, model, answers) in enumerate(_rows_with_answers([batch])):
                b = Bucket(state, label, model, answers)
                score = np.log10(b.predictive(sweeps, burn))
                count = b.answers[0][4].astype(np.int64)[b.entry]
                base = np.log10((count + 0.5) / (state.n + 0.5 * (state.vocabulary + 1)))
                new, doc, times, flushes, per_flush, ids = unpacked(batch.column("tokens")[i].as_buffer())
                kind, doc, times = np.cumsum(new, dtype=np.int64) - 1, doc.astype(np.int64), times + 1.0
                ids, per_flush = np.cumsum(ids, dtype=np.int64), per_flush.astype(np.int64)
                dish = b.dish[kind]
                sums = [np.bincount(doc, times * x, len(ids)) for x in (1.0, count[dish] > 0, base[dish], score[kind])]
                ends = np.cumsum(per_flush)
                bodies = [packed(_steps(ids[lo:hi]), sums[0][lo:hi].astype(np.int64), sums[1][lo:hi].astype(np.int64), sums[2][lo:hi], sums[3][lo:hi]) for lo, hi in zip((ends - per_flush).tolist(), ends.tolist(), strict=True)]
                yield _batch(SUMS, flushes.astype(np.int64), bodies)

    return run


def _summed(batches):
    for _, rows in _grouped(_rows(batches, "flush", "body")):
        parts = [unpacked(body) for (body,) in rows]
        ids, local = np.unique(np.concatenate([np.cumsum(p[0], dtype=np.int64) for p in parts]), return_inverse=True)
        sums = [np.bincount(local, np.concatenate([p[i] for p in parts]), len(ids)) for i in range(1, 5)]
        yield _batch(SCORES, ids, *(np.rint(x).astype(np.int64) for x in sums[:2]), *sums[2:])


def score(docs: DataFrame, in_training, sweeps: int = 3, burn: int = 1, strengths=(1.0, 4.0, 2.0), task_tokens: int = 1 << 21, rare: int = 64) -> DataFrame:
    """Scores of all documents by a model of those whose ids `in_training` (array to array) takes.

    Returns doc_id, n_tokens, n_known, train_tokens, base_score and score (base-10
    logarithms). Tokens are words lower-cased in A-Z and one end. Null and empty texts
    are an end alone. Ids must be unique; rows with a null id have no name to be scored
    under and are left out. Without training rows both scores are uniform.

    `strengths` are those of the root, the words and the pairs; discounts follow from the
    numbers of dishes with one and two customers. Of `sweeps` sweeps the first `burn` are
    not averaged. A bucket takes about `task_tokens` tokens; a context with more than half
    of that is dealt out over buckets, if it is met `rare` times in a flush of tokens.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("doc_id is not null")
    measured = cut(docs.mapInArrow(_measure(min(rare, CODED)), "word long, n long").groupBy("word").agg(F.sum("n").alias("n")))
    total = measured.filter("word is null").first()
    total = total.n if total else 0
    often = measured.filter(f"word is not null and n * 2 > {task_tokens}").collect()
    hot = np.array([r.word for r in often], np.int64).view(np.uint64)
    hot = np.where(hot == END, BEGIN, hot)  # as many texts begin as end
    order = np.argsort(hot)
    hot, pieces = hot[order], np.array([-(-4 * r.n // task_tokens) for r in often], np.int64)[order]
    often = measured.filter("word is not null").orderBy(F.desc("n"), "word").limit(COMMON).select("word")
    common = np.unique(np.concatenate([np.array([r.word for r in often.collect()], np.int64).view(np.uint64), [BEGIN, END]]))
    dispose(measured)
    n = max(1, -(-total // task_tokens))
    state = State(labels(spark, n), hot, strengths)
    blocks = docs.mapInArrow(_blocks(state.labels, hot, pieces, common, in_training), BLOCKS).repartition(n, "bucket").sortWithinPartitions("bucket")
    name, path = f"restaurants_{uuid.uuid4().hex}", f"{shared_dir(spark)}/{uuid.uuid4().hex}"
    blocks.mapInArrow(_store(n, hot, common), STORED).write.bucketBy(n, "bucket").option("path", path).option("compression", "uncompressed").format("parquet").saveAsTable(name)
    drop_table(spark, name, path)
    del blocks
    collect_garbage(spark)
    stored, answers = spark.table(name), []

    def with_answers(columns, of):
        """The buckets with the answers and seats of some sweeps."""
        told = None
        for i in of:
            a = answers[i].filter("bucket >= 0")
            told = a if told is None else told.union(a)
        if told is None:
            return stored.select(*columns, F.lit(None).cast("array<struct<sweep:int,part:int,body:binary>>").alias("answers"))
        told = told.repartition(n, "bucket").groupBy("bucket").agg(F.collect_list(F.struct("sweep", "part", "body")).alias("answers"))
        return stored.select(*columns).join(told.hint("shuffle_hash"), "bucket").select(*columns, "answers")

    for s in range(sweeps + 1):
        asked = with_answers(["bucket", "model"], range(max(s - 1, 0), s)).mapInArrow(_asked(state, s), QUESTIONS)
        told = cut(asked.repartition(n, "part").sortWithinPartitions("part").mapInArrow(_answered(state, s), ANSWERS))
        del asked
        collect_garbage(spark)
        totals = sum((unpacked(bytes(r.body))[0].astype(np.int64) for r in told.filter("bucket < 0").select("body").toLocalIterator()), np.zeros(10 + 2 * (len(hot) + 1), np.int64))
        answers.append(told)
        customers, tables, count, kinds, ones, twos, *rest = totals.tolist()
        if s == 0:
            state.n, state.vocabulary = count, kinds
            share = lambda a, b: float(np.clip(a / max(a + 2 * b, 1), 0.1, 0.95))
            state.discounts = (share(ones, twos), share(rest[2], rest[3]), share(rest[0], rest[1]))
        state.root.append((customers, tables))
        nodes = totals[10:].astype(float)
        state.nodes.append((nodes[: len(hot) + 1], nodes[len(hot) + 1 :]))
    parts = with_answers(["bucket", "model", "tokens"], [0, *range(burn + 1, sweeps + 1)]).mapInArrow(_scored(state, sweeps, burn), SUMS)
    out = cut(parts.repartition(n, "flush").sortWithinPartitions("flush").mapInArrow(_summed, SCORES))
    dispose(*answers)
    drop_table(spark, name, path, now=True)
    return out.select("doc_id", "n_tokens", "n_known", F.lit(int(state.n)).cast("long").alias("train_tokens"), "base_score", "score")
