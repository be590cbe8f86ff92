"""Benchmark decontamination with one Aho-Corasick automaton over normalised test items.

Texts are folded to lower case (A-Z) and to words of letters, digits and non-ASCII
characters, joined by single blanks; the folding keeps byte positions, so hits map back to
the original. The automaton holds every window of `width` words of every item (a shorter
item is one window) and scans each text once. Items are taken in blocks of bounded size:
one block is one automaton that tasks build from a small closure; more blocks mean more
scans, never a larger automaton or a larger driver.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .session import cut

BLOCK = 4 << 20


def fold_table() -> bytes:
    """Byte to byte: lower case for A-Z, a blank for every ASCII character that is no letter or digit."""
    keep = lambda b: b >= 128 or chr(b).isascii() and chr(b).isalnum()
    return bytes((b + 32 if 65 <= b <= 90 else b) if keep(b) else 32 for b in range(256))


def folded(text: str | bytes | None) -> list[bytes]:
    raw = text.encode() if isinstance(text, str) else text or b""
    return raw.translate(fold_table()).split()


def patterns(items: list[tuple[object, str]], width: int) -> dict[str, tuple[int, set[str]]]:
    """Each window, between blanks, with its number of words and the items that hold it."""
    out: dict[str, tuple[int, set[str]]] = {}
    for item_id, text in items:
        w = folded(text)
        n = min(width, len(w))
        for i in range(len(w) - n + 1 if n else 0):
            out.setdefault((b" " + b" ".join(w[i : i + n]) + b" ").decode("latin-1"), (n, set()))[1].add(str(item_id))
    return out


def _automaton(items, width):
    import ahocorasick

    a = ahocorasick.Automaton()
    for i, (k, (n, ids)) in enumerate(patterns(items, width).items()):
        a.add_word(k, (i, n, ids))
    a.make_automaton()
    return a


PAIR = "array<struct<{}:long,{}:long>>"
HITS = f"struct<n_words:long,cover:{PAIR.format('first', 'last')},items:array<string>,spans:{PAIR.format('from', 'to')}>"


def _extend(items, width, name):
    """Adds the hits of a block of items to the column `name`, which is null before the first block."""
    key = hashlib.sha256(repr((items, width)).encode()).hexdigest()
    pair = lambda x, y: pa.list_(pa.struct([(x, pa.int64()), (y, pa.int64())]))
    kind = pa.struct([("n_words", pa.int64()), ("cover", pair("first", "last")), ("items", pa.list_(pa.string())), ("spans", pair("from", "to"))])

    def hits(automaton, fold, text, before):
        raw = text.as_buffer().to_pybytes().translate(fold) if text.is_valid else b""
        w = raw.split()
        line = b" " + b" ".join(w) + b" "
        found = list(automaton.iter(line.decode("latin-1"))) if w and len(automaton) else []
        if not found:
            return before or {"n_words": len(w), "cover": [], "items": [], "spans": []}
        ends = np.searchsorted(np.flatnonzero(np.frombuffer(line, np.uint8) == 32), [e for e, _ in found])
        edge = np.zeros(len(w) + 1, np.int64)
        np.add.at(edge, ends - np.array([n for _, (_, n, _) in found]), 1)
        np.subtract.at(edge, ends, 1)
        for c in before["cover"] if before else ():
            edge[c["first"]] += 1
            edge[c["last"] + 1] -= 1
        a, b = K.runs(np.cumsum(edge[:-1]) > 0, np.zeros(1, np.int64))
        bytes_ = np.frombuffer(raw, np.uint8)
        starts, stops = K.runs(bytes_ != 32, np.zeros(1, np.int64))
        chars = np.concatenate([[0], np.cumsum((bytes_ & 0xC0) != 0x80)])
        named = set(before["items"] if before else ()).union(*(i for _, (_, _, i) in found))
        return {
            "n_words": len(w), "cover": [{"first": x, "last": y - 1} for x, y in zip(a.tolist(), b.tolist(), strict=True)], "items": sorted(named),
            "spans": [{"from": x, "to": y} for x, y in zip(chars[starts[a]].tolist(), chars[stops[b - 1]].tolist(), strict=True)],
        }

    def run(batches):
        automaton = K.worker_cache(("automaton", key), lambda: _automaton(items, width))
        fold = fold_table()
        for batch in batches:
            at = batch.schema.get_field_index(name)
            rows = [hits(automaton, fold, t, b) for t, b in zip(batch.column("text"), batch.column(at).to_pylist(), strict=True)]
            yield batch.set_column(at, name, pa.array(rows, kind))

    return run


def item_blocks(benchmark: DataFrame, limit: int = BLOCK) -> Iterator[list[tuple]]:
    """The items in blocks of at most `limit` characters (or one longer item); one block is held at a time, and an empty one comes where there are no items."""
    block, size, made = [], 0, 0
    for r in benchmark.select("item_id", "text").filter("item_id is not null and text is not null").toLocalIterator():
        if size and size + len(r.text) > limit:
            yield block
            block, size, made = [], 0, made + 1
        block.append((r.item_id, r.text))
        size += len(r.text)
    if block or not made:
        yield block


def marked(docs: DataFrame, benchmark: DataFrame, width: int = 13, share: int = 20, limit: int = BLOCK) -> tuple[DataFrame, str]:
    """The rows of docs with a column of hits, and its name.

    Every row is scanned once for each block of items, and passes from one block to the
    next as it is, whatever its ids: one block or many, the rows are the same.
    """
    name = "_hits"
    while name in {c.lower() for c in docs.columns}:
        name = f"_{name}"
    out, staged = docs.withColumn(name, F.lit(None).cast(HITS)), None
    schema = out.schema
    for block in item_blocks(benchmark, limit):
        if staged is not None:
            out = staged = cut(out)
        else:
            staged = out
        out = out.mapInArrow(_extend(block, width, name), schema)
    n = lambda: F.aggregate(F.col(f"{name}.cover"), F.lit(0).cast("long"), lambda s, c: s + c["last"] - c["first"] + 1)
    dirty = (n() > 0) & (n() * share >= F.col(f"{name}.n_words"))
    return out.withColumn(name, F.col(name).withField("n_hit", n()).withField("contaminated", dirty)), name


def scan(docs: DataFrame, benchmark: DataFrame, width: int = 13, share: int = 20, limit: int = BLOCK) -> DataFrame:
    """One row per row of docs: doc_id, n_words, n_hit, n_items, items, contaminated, spans.

    A word inside any occurrence of a window is hit; spans are the hit runs as character
    offsets of the original text. contaminated: n_hit > 0 and share * n_hit >= n_words.
    Null texts have no words; items without an id, a text or words match nothing; an item
    given twice counts once. Null and repeated ids do no harm: each row is judged alone.
    """
    out, hits = marked(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), benchmark, width, share, limit)
    return out.select("doc_id", f"{hits}.n_words", f"{hits}.n_hit", F.size(f"{hits}.items").cast("long").alias("n_items"), f"{hits}.items", f"{hits}.contaminated", f"{hits}.spans")


def keep_clean(docs: DataFrame, benchmark: DataFrame, width: int = 13, share: int = 20, limit: int = BLOCK) -> DataFrame:
    """The rows of docs that are not contaminated, as they are, those with a null id too; nothing is shuffled."""
    out, hits = marked(docs, benchmark, width, share, limit)
    return out.filter(~F.col(f"{hits}.contaminated")).select(*(f"`{c}`" for c in docs.columns))
