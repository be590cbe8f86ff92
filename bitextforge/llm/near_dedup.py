"""Near-duplicate classes by SetSketch registers, banding, joint likelihood and full-set checks.

A document's set holds its distinct k-word shingles. A sketch has m registers; register i
is floor(1 - log_b x), x being the least of the exponential arrival times that the set's
elements send to i. Each element is a Poisson process whose points fall on random
registers, so a large set stops after a few points per element; registers of a union
are the larger of the two (mergeable), and equal registers get likelier with similarity.

1. Documents with equal sets form a class at once (a keyed aggregation).
2. Classes' registers are banded. A pair at the threshold shares a band with probability
   1 - (1 - 0.8**rows)**bands, which is 1 - 9e-7 for 6 rows and 46 bands.
3. In bands of at most 16 members every pair is met. In larger ones each member first meets
   the least and the greatest, which joins most of a large group; then the members of a
   band that still holds several components are all met, block by block, save pairs that
   one component holds already.
4. Pairs are estimated by the joint likelihood of the registers, with the known set sizes;
   those within five standard errors of the threshold are checked on the full sets, pairs
   of large bands in their block, where only links that join components are written out.
5. Links become components.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .session import cut, dispose, few, joined

ROWS, BANDS, BASE, TOP = 6, 46, 1.2, 254
M = ROWS * BANDS


def registers(sets: list[np.ndarray], m: int = M, b: float = BASE, top: int = TOP) -> np.ndarray:
    """SetSketch registers, one row of m bytes for each set of 64-bit hashes."""
    sizes = np.array([len(s) for s in sets])
    least = np.full((len(sets), m), np.inf)
    flat = least.reshape(-1)
    hashes = np.concatenate(sets) if len(sets) else np.zeros(0, np.uint64)
    doc = np.repeat(np.arange(len(sets)), sizes)
    t = np.zeros(len(hashes))
    # all registers are met by this time but once in 10**4 sketches; else it is put off
    horizon = (np.log(m) + 9) / np.maximum(sizes, 1)
    pending = np.arange(len(hashes))
    parked: list[np.ndarray] = []
    step = 0
    states = np.zeros(len(hashes), np.int64)
    while True:
        while len(pending):
            x = K.mix(hashes[pending] + (states[pending].astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15))
            states[pending] += 1
            gap = -np.log(((x >> np.uint64(12)).astype(np.float64) + 0.5) / 2.0**52) / m
            t[pending] += gap
            place = (K.mix(x ^ np.uint64(0xA5A5A5A55A5A5A5A)) >> np.uint64(20)) % np.uint64(m)
            d = doc[pending]
            np.minimum.at(flat, d * m + place.astype(np.int64), t[pending])
            late = t[pending] > horizon[d]
            parked.append(pending[late])
            pending = pending[~late]
            step += 1
        open_ = (least.max(axis=1) > horizon) & (sizes > 0)
        if not open_.any():
            break
        horizon = np.where(open_, horizon * 1.5, horizon)
        back = np.concatenate(parked)
        again = open_[doc[back]] & (t[back] <= horizon[doc[back]])
        hold = open_[doc[back]] & ~again
        pending, parked = back[again], [back[hold]]
    with np.errstate(divide="ignore"):
        k = np.floor(1 - np.log(least) / np.log(b)) + 60
    return np.clip(np.nan_to_num(k, neginf=0), 0, top + 1).astype(np.uint8)


def merge(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Registers of the union."""
    return np.maximum(a, b)


def joint_similarity(a: np.ndarray, b: np.ndarray, n_a: np.ndarray, n_b: np.ndarray, base: float = BASE, steps: int = 100) -> np.ndarray:
    """The Jaccard similarity of greatest likelihood, given the counts of greater, less and equal registers."""
    more, less = (a > b).sum(axis=1)[:, None], (a < b).sum(axis=1)[:, None]
    same = a.shape[1] - more - less
    u, v = (n_a / (n_a + n_b))[:, None], (n_b / (n_a + n_b))[:, None]
    j = np.minimum(u / v, v / u) * np.linspace(0, 1, steps + 1)[None, :]
    p = lambda x: -np.log1p(-np.clip(x, 0, 1) * (base - 1) / base) / np.log(base)
    up, down = p(u - v * j), p(v - u * j)
    tiny = 1e-12
    like = more * np.log(up + tiny) + less * np.log(down + tiny) + same * np.log(np.maximum(1 - up - down, tiny))
    return j[np.arange(len(j)), like.argmax(axis=1)]


def _hashers():
    return K.Hasher(lower=True), K.blank_table()


def _sketch(k):
    def run(batches):
        hasher, is_word = _hashers()
        salt = K.stream(1, 31)[0]
        for batch in batches:
            for i, j, buf, offs in K.slices(batch.column("text"), 1 << 19):
                w, bounds = K.words(buf, offs, hasher, is_word)
                sets = K.shingles(w, bounds, k)
                ids = batch.column("doc_id").slice(i, j - i)
                n = np.array([len(s) for s in sets], np.int64)
                one = np.array([int(np.bitwise_xor.reduce(K.mix(s))) if len(s) else 0 for s in sets], np.uint64)
                two = np.array([int(np.add.reduce(K.mix(s ^ salt))) if len(s) else 0 for s in sets], np.uint64)
                regs = registers(sets)
                yield pa.RecordBatch.from_arrays([ids, pa.array(n), pa.array(K.signed(one)), pa.array(K.signed(two)), pa.array([r.tobytes() if x else None for r, x in zip(regs, n, strict=True)], pa.binary())], ["doc_id", "n_shingles", "s1", "s2", "registers"])

    return run


SKETCH = "doc_id long, n_shingles long, s1 long, s2 long, registers binary"


def _keys(regs: np.ndarray) -> np.ndarray:
    """The key of every band of rows of registers."""
    regs = regs.reshape(-1, BANDS, ROWS).astype(np.uint64)
    key = np.broadcast_to(K.stream(BANDS, 41), regs.shape[:2]).copy()
    for r in range(ROWS):
        key = K.mix(key + regs[:, :, r] + np.uint64(1))
    return key


def _bands(batches):
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        key = _keys(np.frombuffer(b"".join(batch.column("registers").to_pylist()), np.uint8))
        ids, long = (np.repeat(np.asarray(batch.column(c)), BANDS) for c in ("doc_id", "n_shingles"))
        yield pa.RecordBatch.from_arrays([pa.array(K.signed(key.reshape(-1))), pa.array(ids), pa.array(long)], ["band", "doc_id", "long"])


def _estimate(threshold):
    cut_at = threshold - 5 * np.sqrt(threshold * (1 - threshold) / M)

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, M) for c in ("ra", "rb"))
            j = joint_similarity(a, b, np.asarray(batch.column("na")).astype(float), np.asarray(batch.column("nb")).astype(float))
            keep = pa.array(j >= cut_at)
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep), pa.array(j[j >= cut_at])], ["a", "b", "estimate"])

    return run


def _confirm(k, percent):
    def run(batches):
        hasher, is_word = _hashers()
        for batch in batches:
            keep = np.zeros(batch.num_rows, bool)
            for lo in range(0, batch.num_rows, 128):
                part = batch.slice(lo, 128)
                sides = []
                for name in ("ta", "tb"):
                    sides.append([s for _, _, buf, offs in K.slices(part.column(name)) for s in K.shingles(*K.words(buf, offs, hasher, is_word), k)])
                for r, (x, y) in enumerate(zip(*sides, strict=True)):
                    both = len(np.intersect1d(x, y, assume_unique=True))
                    keep[lo + r] = both > 0 and 100 * both >= percent * (len(x) + len(y) - both)
            mask = pa.array(keep)
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(mask), batch.column("b").filter(mask)], ["a", "b"])

    return run


def sketches(docs: DataFrame, k: int) -> DataFrame:
    """(doc_id, n_shingles, s1, s2, registers) of every document; without words the registers are null."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_sketch(k), SKETCH)


SMALL, BLOCK, LONG = 16, 1024, 1 << 20
MARKS = 1 << 24


def _met(groups: DataFrame) -> DataFrame:
    """Pairs (a, b): all of the bands of at most SMALL members; of larger ones, each member with the least and the greatest."""
    ids = groups.filter(f"members <= {SMALL}").groupBy("band").agg(F.array_sort(F.collect_list("doc_id")).alias("ids"))
    every = ids.select(F.explode(F.expr("flatten(transform(ids, (x, i) -> transform(slice(ids, i + 2, size(ids)), y -> struct(x as a, y as b))))")).alias("p")).select("p.a", "p.b")
    large = groups.filter(f"members > {SMALL}")
    ends = large.groupBy("band").agg(F.array(F.min("doc_id"), F.max("doc_id")).alias("ends"))
    stars = large.join(ends, "band").select("doc_id", F.explode("ends").alias("p")).filter("doc_id <> p")
    return every.union(stars.select(F.least("doc_id", "p").alias("a"), F.greatest("doc_id", "p").alias("b"))).distinct()


def _cells(groups: DataFrame, merged: DataFrame | None, block: int) -> DataFrame:
    """(band, i, j, right, doc_id, component): the members of bands of several components, in cells of two blocks.

    A band's largest component needs no comparing with itself: its blocks only meet those
    of the other members, which also meet one another. A cell's left rows meet its right
    rows; on the diagonal all rows are left ones and meet each other.
    """
    if merged is None:
        named = groups.select("band", "doc_id", "long", F.col("doc_id").alias("component"))
    else:
        named = groups.join(merged.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("band", "doc_id", "long", F.coalesce("component", "doc_id").alias("component"))
    sizes = named.groupBy("band", "component").agg(F.count("*").alias("n"), F.sum("long").alias("long"))
    per = sizes.groupBy("band").agg(F.max(F.struct("n", "component", "long")).alias("main"), F.sum("n").alias("n"), F.sum("long").alias("long"), F.count("*").alias("parts")).filter("parts > 1")
    blocks = lambda n, long: F.greatest(F.ceil(n / block), F.ceil(long / LONG)).cast("int")
    per = per.select("band", F.col("main.component").alias("main"), blocks(F.col("n") - F.col("main.n"), F.col("long") - F.col("main.long")).alias("others"), blocks(F.col("main.n"), F.col("main.long")).alias("mains"))
    own = "if(component = main, others + cast(pmod(xxhash64(doc_id), mains) as int), cast(pmod(xxhash64(doc_id), others) as int))"
    rows = named.join(per, "band").withColumn("own", F.expr(own))
    left = "if(component = main, array(), transform(sequence(own, others + mains - 1), x -> struct(own as i, x as j, false as right)))"
    right = "if(own = 0, array(), transform(sequence(0, least(own, others) - 1), x -> struct(x as i, own as j, true as right)))"
    return rows.select("band", "doc_id", "component", F.explode(F.expr(f"concat({left}, {right})")).alias("c")).select("band", "c.i", "c.j", "c.right", "doc_id", "component")


def _signs() -> np.ndarray:
    """One sign for each value of each register."""
    bits = K.mix(K.stream(M * 256, 43)) >> np.uint64(63)
    return np.where(bits.reshape(M, 256) > 0, 1, -1).astype(np.float32)


def _across(k, percent):
    """Compares the rows of each cell; they come sorted by cell. Yields links that join components.

    All pairs of a cell meet in one matrix product of register signs, whose expectation is
    the number of equal registers. Of those that may reach the threshold, a pair is taken
    up in the first band that it shares, and only while its two documents are not joined
    yet: likelier ones first, by the joint likelihood and then on the full sets. So a cell
    yields fewer links than it has rows, however many pairs are near.
    """
    threshold = percent / 100
    cut_at = threshold - 5 * np.sqrt(threshold * (1 - threshold) / M)
    # a pair at the threshold has four fifths of its registers equal: both lie over six standard errors below
    least = int(0.6 * M)
    product = threshold * M - 6.5 * np.sqrt(M * (1 - threshold**2))
    signs, column = _signs(), np.arange(M)

    def candidates(u, v, other, part, n, ids, regs, slot, within):
        may = signs[column, regs[u]] @ other >= product
        may &= part[u][:, None] != part[v]
        i, j = np.nonzero(may)
        i, j = u[i], v[j]
        keep = 100 * np.minimum(n[i], n[j]) >= percent * np.maximum(n[i], n[j])
        if within:
            keep &= ids[i] < ids[j]
        i, j = i[keep], j[keep]
        equal = np.zeros(len(i), np.int64)
        for at in range(0, len(i), 1 << 14):
            same = regs[i[at : at + (1 << 14)]] == regs[j[at : at + (1 << 14)]]
            first = same.reshape(-1, BANDS, ROWS).all(axis=2).argmax(axis=1) == slot
            equal[at : at + (1 << 14)] = np.where(first, np.count_nonzero(same, axis=1), 0)
        order = np.argsort(-equal, kind="stable")[: int((equal >= least).sum())]
        return i[order], j[order]

    def compared(cell):
        ids, part, n = (np.asarray(cell.column(c).combine_chunks()) for c in ("doc_id", "component", "n_shingles"))
        part = np.unique(part, return_inverse=True)[1]
        right = cell.column("right").to_numpy()
        regs = np.frombuffer(b"".join(cell.column("registers").to_pylist()), np.uint8).reshape(-1, M)
        slot = int((_keys(regs[:1])[0] == np.int64(cell.column("band")[0].as_py()).view(np.uint64)).argmax())
        texts, sets = cell.column("text"), {}
        hasher, is_word = _hashers()

        def full(r):
            if r not in sets:
                (_, _, buf, offs), *_ = K.slices(texts.slice(r, 1))
                sets[r] = K.shingles(*K.words(buf, offs, hasher, is_word), k)[0]
            return sets[r]

        x, y = np.flatnonzero(~right), np.flatnonzero(right)
        within = not len(y)
        y = x if within else y
        links = []
        for hi in range(0, len(y), 1024):
            v = y[hi : hi + 1024]
            other = signs[column, regs[v]].T
            for lo in range(0, len(x), 1024):
                i, j = candidates(x[lo : lo + 1024], v, other, part, n, ids, regs, slot, within)
                for at in range(0, len(i), 4096):
                    a, b = i[at : at + 4096], j[at : at + 4096]
                    apart = part[a] != part[b]
                    a, b = a[apart], b[apart]
                    if not len(a):
                        continue
                    near = joint_similarity(regs[a], regs[b], n[a].astype(float), n[b].astype(float)) >= cut_at
                    for p, q in zip(a[near].tolist(), b[near].tolist(), strict=True):
                        if part[p] == part[q]:
                            continue
                        both = len(np.intersect1d(full(p), full(q), assume_unique=True))
                        if 100 * both >= percent * (n[p] + n[q] - both):
                            part[part == part[q]] = part[p]
                            links.append(sorted((int(ids[p]), int(ids[q]))))
        if links:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*links, strict=True)], ["a", "b"])

    def run(batches):
        held, now = [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            key = np.column_stack([np.asarray(batch.column(c)).astype(np.int64) for c in ("band", "i", "j")])
            cuts = [0, *(np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1).tolist(), len(key)]
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if held and tuple(key[lo]) != now:
                    yield from compared(pa.Table.from_batches(held))
                    held = []
                now = tuple(key[lo])
                held.append(batch.slice(lo, hi - lo))
        if held:
            yield from compared(pa.Table.from_batches(held))

    return run


def _rest(groups: DataFrame, merged: DataFrame | None, reps: DataFrame, docs: DataFrame, k: int, percent: int, block: int) -> DataFrame | None:
    """The components after every pair of two components that shares one of these bands is compared."""
    cells = cut(_cells(groups, merged, block))
    n = cells.count()
    if not n:
        dispose(cells)
        return merged
    texts = _texts(docs, cells.select("doc_id").distinct())
    rows = cells.join(reps.join(texts, "doc_id"), "doc_id").repartition("band", "i", "j").sortWithinPartitions("band", "i", "j")
    found = cut(rows.mapInArrow(_across(k, percent), "a long, b long"))
    if not found.isEmpty():
        merged = joined(merged, found.distinct())
    dispose(cells, texts, found)
    return merged


def _near(pairs: DataFrame, reps: DataFrame, percent: int) -> DataFrame:
    """The pairs whose sketches allow the similarity asked for, with its estimate."""
    sides = [reps.select(F.col("doc_id").alias(x), F.col("registers").alias(f"r{x}"), F.col("n_shingles").alias(f"n{x}")) for x in "ab"]
    met = pairs.join(sides[0], "a").join(sides[1], "b").filter(f"least(na, nb) * 100 >= {percent} * greatest(na, nb)")
    return met.select("a", "b", "ra", "rb", "na", "nb").mapInArrow(_estimate(percent / 100), "a long, b long, estimate double")


def _links(pairs: DataFrame, texts: DataFrame, k: int, percent: int) -> DataFrame:
    """The pairs whose full sets have the similarity asked for."""
    of = [texts.select(F.col("doc_id").alias(x), F.col("text").alias(f"t{x}")) for x in "ab"]
    return pairs.select("a", "b").join(of[0], "a").join(of[1], "b").select("a", "b", "ta", "tb").mapInArrow(_confirm(k, percent), "a long, b long")


def _texts(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """A table of the rows of docs with these ids, and of a few others.

    A bit set of MARKS bits over hashed ids, which never has more than MARKS / 64 rows and
    is broadcast, passes the rows; they are written before any exchange, so that no other
    text moves. The joins that follow take rows by id, so those passed by chance do no harm.
    """
    mark = lambda: F.pmod(F.xxhash64("doc_id"), F.lit(MARKS))
    word, bit = lambda: F.floor(mark() / 64).cast("int"), lambda: F.pmod(mark(), F.lit(64)).cast("int")
    bits = ids.select(word().alias("word"), F.expr(f"shiftleft(1L, cast(pmod(pmod(xxhash64(doc_id), {MARKS}), 64) as int))").alias("bits")).groupBy("word").agg(F.bit_or("bits").alias("bits"))
    may = docs.withColumn("word", word()).withColumn("bit", bit()).join(F.broadcast(bits), "word").filter("shiftrightunsigned(bits, bit) & 1 = 1")
    return cut(may.select("doc_id", "text"))


def _apart(pairs: DataFrame, merged: DataFrame | None) -> DataFrame:
    """The pairs whose documents are not in one component yet."""
    if merged is None:
        return pairs
    for x in "ab":
        pairs = pairs.join(merged.select(F.col("node").alias(x), F.col("component").alias(f"c{x}")), x, "left")
    return pairs.filter("coalesce(ca, a) <> coalesce(cb, b)").drop("ca", "cb")


def _resolved(near: DataFrame, merged: DataFrame | None, docs: DataFrame, k: int, percent: int) -> DataFrame | None:
    """The components after every near pair of two components is checked on the full sets."""
    n = near.count()
    if not n:
        return merged
    ids = few(near.select(F.col("a").alias("doc_id")).union(near.select("b")).distinct(), 2 * n)
    texts = _texts(docs, ids)
    # first each document's likeliest pair, then those that would join two components
    best = near.groupBy("b").agg(F.max(F.struct("estimate", "a")).alias("m")).select(F.col("m.a").alias("a"), "b")
    for chosen in (best, None):
        chosen = cut(few(chosen, n) if chosen is not None else few(_apart(near, merged).select("a", "b"), n))
        found = cut(_links(chosen, texts, k, percent))
        if not found.isEmpty():
            merged = joined(merged, found)
        dispose(chosen, found)
    dispose(texts)
    return merged


def classes(docs: DataFrame, k: int = 5, percent: int = 80, block: int = BLOCK) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept.

    Documents are linked when 100 * |A and B| >= percent * |A or B|; component_id is the
    smallest id reachable. Null, empty and blank texts have an empty set and stand alone;
    equal texts (or sets) are always linked. Ids must be unique and not null; rows with a
    null id come back alone, with a null component and kept.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    drawn = cut(sketches(docs, k))
    equal = drawn.filter("n_shingles > 0 and doc_id is not null").groupBy("s1", "s2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"))
    reps = cut(drawn.join(equal.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi").select("doc_id", "n_shingles", "registers"))
    bands = reps.mapInArrow(_bands, "band long, doc_id long, long long")
    crowded = bands.groupBy("band").agg(F.count("*").alias("members")).filter("members > 1")
    groups = cut(bands.join(crowded, "band"))
    near = cut(_near(_met(groups), reps, percent))
    merged = _resolved(near, None, docs, k, percent)
    dispose(near)
    merged = _rest(groups.filter(f"members > {SMALL}"), merged, reps, docs, k, percent, block)
    dispose(groups, reps)
    out = drawn.select("doc_id", "n_shingles", "s1", "s2").join(equal.select("s1", "s2", "rep"), ["s1", "s2"], "left")
    rep = F.when(F.col("n_shingles") > 0, F.coalesce("rep", "doc_id")).otherwise(F.col("doc_id"))
    out = out.select("doc_id", "n_shingles", rep.alias("rep"))
    if merged is not None:
        out = out.join(merged.withColumnRenamed("node", "rep"), "rep", "left").withColumn("rep", F.coalesce("component", "rep"))
    return out.select("doc_id", "n_shingles", F.col("rep").alias("component_id"), F.coalesce(F.col("doc_id") == F.col("rep"), F.lit(True)).alias("kept"))
