"""Token ids of whole batches, equal to those of the tokenizer file, through a cache of pre-tokens.

The file's pre-tokenizer splits text into runs of letters, single digits and runs of other
signs, after lower-casing, and never crosses white space. For rows whose letters are ASCII
or in U+00C0-U+00FF these runs are found on bytes, hashed and looked up; a run is given to
the tokenizer once per worker, and a hit counts only if its bytes are those of the run. Any
other row goes to the tokenizer as it is, and so does one that holds the text of an added
(special) token, which the tokenizer takes as that token.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from . import kernel as K


class RunTable:
    """An open-addressing table from 64-bit hashes to token ids, emptied when half full."""

    def __init__(self, power: int = 20):
        self.mask = (1 << power) - 1
        self.clear()

    def clear(self) -> None:
        self.keys = np.zeros(self.mask + 1, np.uint64)
        self.entry = np.zeros(self.mask + 1, np.int32)
        self.starts, self.lens = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int32)
        self.flat = np.zeros(1 << 18, np.uint32)
        self.raw, self.raw_starts, self.raw_lens = np.zeros(1 << 18, np.uint8), np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int32)
        self.n = self.filled = self.raw_filled = 0

    def find(self, h: np.ndarray) -> np.ndarray:
        """Entry numbers; -1 where a hash is not known."""
        out = np.full(len(h), -1, np.int64)
        todo, slot = np.arange(len(h)), (h & np.uint64(self.mask)).astype(np.int64)
        while len(todo):
            at = self.keys[slot]
            hit = at == h[todo]
            out[todo[hit]] = self.entry[slot[hit]]
            go = ~hit & (at != 0)
            todo, slot = todo[go], (slot[go] + 1) & self.mask
        return out

    def same(self, entry: np.ndarray, buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Whether each run [start, end) of buf is the one that its entry was made from."""
        lens = ends - starts
        equal = self.raw_lens[entry] == lens
        first = np.cumsum(lens) - lens
        place = np.arange(int(lens.sum())) - np.repeat(first, lens)
        theirs = np.minimum(np.repeat(self.raw_starts[entry], lens) + place, len(self.raw) - 1)
        other = buf[np.repeat(starts, lens) + place] != self.raw[theirs]
        if other.any():
            equal &= np.add.reduceat(other, first) == 0
        return equal

    def add(self, h: np.ndarray, runs: list[bytes], ids: np.ndarray, lens: np.ndarray) -> None:
        """New distinct hashes with the run and the ids of each, end to end."""
        more = len(h)
        while self.n + more > len(self.starts):
            self.starts, self.lens, self.raw_starts, self.raw_lens = (np.concatenate([x, np.zeros_like(x)]) for x in (self.starts, self.lens, self.raw_starts, self.raw_lens))
        raw, sizes = np.frombuffer(b"".join(runs), np.uint8), np.array([len(r) for r in runs], np.int64)
        while self.raw_filled + len(raw) > len(self.raw):
            self.raw = np.concatenate([self.raw, np.zeros_like(self.raw)])
        self.raw[self.raw_filled : self.raw_filled + len(raw)] = raw
        self.raw_starts[self.n : self.n + more] = self.raw_filled + np.cumsum(sizes) - sizes
        self.raw_lens[self.n : self.n + more] = sizes
        self.raw_filled += len(raw)
        while self.filled + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[self.filled : self.filled + len(ids)] = ids
        new = slice(self.n, self.n + more)
        self.lens[new] = lens
        self.starts[new] = self.filled + np.cumsum(lens) - lens
        todo, slot = np.arange(more), (h & np.uint64(self.mask)).astype(np.int64)
        while len(todo):
            free = np.flatnonzero(self.keys[slot] == 0)
            first = free[np.unique(slot[free], return_index=True)[1]]
            self.keys[slot[first]] = h[todo[first]]
            self.entry[slot[first]] = self.n + todo[first]
            rest = np.ones(len(todo), bool)
            rest[first] = False
            todo, slot = todo[rest], (slot[rest] + 1) & self.mask
        self.n += more
        self.filled += len(ids)


class Encoder:
    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = sorted({t.content.lower().encode() for t in self.tokenizer.get_added_tokens_decoder().values() if t.content})
        self.table, self.hasher = RunTable(), K.Hasher()
        kinds = np.full(256, 3, np.uint8)
        kinds[list(K.BLANKS)] = 0
        kinds[48:58] = 2
        kinds[65:91] = kinds[97:123] = kinds[128:] = 1
        self.kinds, self.low = kinds, K.lower_table()

    def _plain(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """Rows that the byte rules cover."""
        high = buf >= 128
        lead = buf == 0xC3
        after = np.zeros(len(buf), bool)
        after[1:] = lead[:-1]
        bad = (high & ~lead & ~after) | (after & ((buf == 0x97) | (buf == 0xB7) | ~high)) | (buf == 39)
        total = np.concatenate([[0], np.cumsum(bad)])
        return total[offs[1:]] == total[offs[:-1]]

    def encode(self, col: pa.Array):
        """The ids of each row, as arrays."""
        for i, j, buf, offs in K.slices(col):
            yield from self._encode(buf, offs) if len(buf) else [np.zeros(0, np.uint32)] * (j - i)

    def _encode(self, buf, offs):
        plain = self._plain(buf, offs)
        low = self.low[buf]
        raw = low.tobytes() if self.added else b""
        for token in self.added:
            at = raw.find(token)
            while at >= 0:
                plain[np.searchsorted(offs, at, "right") - 1] = False
                at = raw.find(token, at + 1)
        upper = np.zeros(len(buf), bool)
        upper[1:] = (buf[:-1] == 0xC3) & (buf[1:] >= 0x80) & (buf[1:] <= 0x9E)
        low[upper] += 0x20
        kind = self.kinds[low]
        if not plain.all():
            for r in np.flatnonzero(~plain):
                kind[offs[r] : offs[r + 1]] = 0
        new = np.empty(len(kind), bool)
        new[0] = True
        np.not_equal(kind[1:], kind[:-1], out=new[1:])
        new |= kind == 2
        new[offs[offs < len(kind)]] = True
        edges = np.flatnonzero(new)
        ends = np.append(edges[1:], len(kind))
        keep = kind[edges] > 0
        starts, ends = edges[keep], ends[keep]
        h = self.hasher(low, starts, ends) | np.uint64(1)
        found = self.table.find(h)
        lost = np.flatnonzero(found < 0)
        if len(lost):
            if self.table.n * 2 > self.table.mask:
                self.table.clear()
                lost = np.arange(len(h))
            hashes, first = np.unique(h[lost], return_index=True)
            self._learn(low, starts[lost[first]], ends[lost[first]], hashes)
            found[lost] = self.table.find(h[lost])
        same = self.table.same(found, low, starts, ends)
        if not same.all():  # another run of the same hash is known: the row goes to the tokenizer
            plain[np.searchsorted(offs, starts[~same], "right") - 1] = False
        lens = self.table.lens[found].astype(np.int64)
        before = np.concatenate([[0], np.cumsum(lens)])
        ids = self.table.flat[np.repeat(self.table.starts[found] - before[:-1], lens) + np.arange(before[-1])]
        bounds = before[np.searchsorted(starts, offs)]
        for r in range(len(offs) - 1):
            if plain[r]:
                yield ids[bounds[r] : bounds[r + 1]]
            else:
                text = buf[offs[r] : offs[r + 1]].tobytes().decode("utf-8", "replace")
                yield np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)

    def _learn(self, low, starts, ends, hashes, block: int = 2000):
        """Runs are joined by blanks, which the tokenizer drops, so that one call takes many."""
        raw = [low[a:b].tobytes() for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
        runs = [r.decode() for r in raw]
        for lo in range(0, len(runs), block):
            part = runs[lo : lo + block]
            got = self.tokenizer.encode(" ".join(part), add_special_tokens=False)
            of = np.array(got.word_ids, np.int64)
            lens = np.bincount(of, minlength=len(part))
            if len(lens) != len(part) or not lens.all():  # a run was split or lost: one call for each
                each = [x.ids for x in self.tokenizer.encode_batch(part, add_special_tokens=False)]
                self.table.add(hashes[lo : lo + block], raw[lo : lo + block], np.array([y for x in each for y in x], np.uint32), np.array([len(x) for x in each], np.int32))
            else:
                self.table.add(hashes[lo : lo + block], raw[lo : lo + block], np.array(got.ids, np.uint32), lens.astype(np.int32))
