"""Toxicity: gradient-boosted trees over dense features, with isotonic calibration.

The features are densities of a lexicon of insults, of its obfuscated forms (signs for
letters, stretched letters, masked letters), its nearness to the second person, capitals
and punctuation. The lexicon has a fixed part in four languages and a part learnt from the
sample: words, and stems (first letters) of words, that are many times as frequent in
documents labelled toxic; stems meet inflected and compound forms that the sample lacks. A fixed word that
the sample's other documents hold about as often (a common word of another language, say)
is dropped from it. For the rows that trees are grown on both are learnt without their own fold. Trees are grown on binned features of a bounded sample;
a part held back from them calibrates the margin by pooling adjacent violators.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .labelled import FOLDS, SAMPLE, chosen, class_weights, gathered, scored

#: Common insults.
LEXICON = tuple(
    """
    arsehole ass asshole bastard bitch brainless bullshit clown coward creep cretin crap cunt damn degenerate despicable
    dickhead dimwit disgusting dumb dumbass dunce faggot filth filthy fool freak fuck fucker fucking garbage ghoul gross halfwit
    hag hideous idiot idiotic idiots imbecile jackass jerk leech liar loathsome loser losers lowlife lunatic maggot moron moronic
    morons nasty nitwit parasite pathetic pervert pig pigs psycho punk putrid rat repulsive retard retarded revolting rubbish scum
    scumbag shit shithead sicko simpleton slob slut sucker swine thug tosser trash trashy twat twit ugly useless vermin vile
    wanker weirdo whore wimp worthless wretch
    abschaum arsch arschloch depp dreck dummkopf dumm fotze hurensohn idiotin missgeburt mistkerl penner sau schlampe schwachkopf
    trottel versager vollidiot wichser widerlich wertlos
    abruti bouffon connard connasse cretine debile degueulasse idiote imbecile merde minable ordure pourri salaud salope
    basura cabron estupido gilipollas idiota imbecil inutil mierda patetico pendejo puta puto tonto
    """.split()
)
#: Words of the second person.
SECOND = tuple("you your yours yourself u ur youre du dich dir dein deine ihr euch tu te toi ton ta tes vous votre vos tú ti usted ustedes vosotros tus".split())
NAMES = ("hits_per_word", "log_hits", "distinct_hits", "near_you", "obfuscated", "masked", "second_person", "capitals", "capital_words", "exclamations", "signs", "any_hit", "log_words", "hits_per_line", "learnt_per_word", "learnt_distinct")
WIDTH = len(NAMES)
#: Bytes of the stems.
STEMS = (5, 7)
LEET = str.maketrans("013457@$!|", "oieastasil")
ODD = re.compile(rb"[A-Za-z]+(?:[0134570@$!|*][A-Za-z]+)+|(?:[A-Za-z][.\-_]){2,}[A-Za-z]|[A-Za-z]*([A-Za-z])\1\1[A-Za-z]*|[@$][A-Za-z]{2,}")


def lowered(buf: np.ndarray) -> np.ndarray:
    """UTF-8 bytes with A-Z and the capitals of U+00C0-U+00DE in lower case; lengths stay."""
    out = K.lower_table()[buf]
    capital = np.zeros(len(buf), bool)
    capital[1:] = (buf[:-1] == 0xC3) & (buf[1:] >= 0x80) & (buf[1:] <= 0x9E) & (buf[1:] != 0x97)
    out[capital] += 0x20
    return out


def _squeezed(w: str) -> set[str]:
    return {re.sub(r"(.)\1+", r"\1", w), re.sub(r"(.)\1+", r"\1\1", w)}


class Extractor:
    def __init__(self, lexicon=LEXICON):
        self.hasher = K.Hasher()
        self.lexicon = frozenset(lexicon)
        self.learnt = self.dropped = np.zeros(0, np.uint64)
        self.bad, self.you = (self._hashes(x) for x in (lexicon, SECOND))
        self.by_size: dict[int, list[str]] = {}
        for w in lexicon:
            self.by_size.setdefault(len(w), []).append(w)
        self.letter = np.zeros(256, bool)
        self.letter[48:58] = self.letter[65:91] = self.letter[97:123] = self.letter[128:] = True
        self.odd = np.zeros(256, bool)
        self.odd[[ord(c) for c in "013457@$!|*.-_"]] = True

    def _hashes(self, items) -> np.ndarray:
        return np.sort(np.array([int(self.hasher(b, np.array([0]), np.array([len(b)]))[0]) for b in (np.frombuffer(w.encode(), np.uint8) for w in items)], np.uint64))

    def stems(self, buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """For each length of STEMS the words that are longer, and hashes of their stems, apart from those of words."""
        for size in STEMS:
            at = np.flatnonzero(ends - starts > size)
            yield at, K.mix(self.hasher(buf, starts[at], starts[at] + size) ^ np.uint64(0x51ED270B7A1F3C55))

    def disguised(self, raw: bytes) -> tuple[int, int]:
        """Lexicon words written with signs for letters, spaced or stretched; and with letters masked."""
        forms = masks = 0
        for m in ODD.finditer(raw):
            w = m.group().decode().lower()
            plain = re.sub(r"[.\-_]", "", w)
            if "*" in plain:
                masks += any(all(a in ("*", b) for a, b in zip(plain, x, strict=True)) for x in self.by_size.get(len(plain), ()))
                continue
            if w in self.lexicon:
                continue
            leet = plain.translate(LEET)
            forms += bool(({plain, leet} | _squeezed(leet)) & self.lexicon)
        return forms, masks

    def __call__(self, col: pa.Array) -> np.ndarray:
        """One row of WIDTH numbers for each text; all 0 for texts without words."""
        out = []
        for _, _, buf, offs in K.slices(col):
            starts, ends = K.runs(self.letter[buf], offs)
            low = lowered(buf)
            w = self.hasher(low, starts, ends)
            at = np.searchsorted(starts, offs)
            n = np.diff(at)
            some = np.maximum(n, 1)
            total = lambda v: np.concatenate([[0.0], np.cumsum(v)])[at[1:]] - np.concatenate([[0.0], np.cumsum(v)])[at[:-1]]  # noqa: B023, E731
            learnt, you = np.isin(w, self.learnt), np.isin(w, self.you)
            if len(self.learnt):
                for part, stem in self.stems(low, starts, ends):
                    learnt[part] |= np.isin(stem, self.learnt)
            bad = np.isin(w, self.bad) & ~np.isin(w, self.dropped) | learnt
            near = np.zeros(len(w), bool)
            for s in range(1, 5):
                near[s:] |= you[:-s]
                near[:-s] |= you[s:]
            capital = (buf >= 65) & (buf <= 90)
            caps = np.concatenate([[0], np.cumsum(capital)])
            loud = (ends - starts > 1) & (caps[ends] - caps[starts] == ends - starts)
            per_row = lambda v: np.diff(np.concatenate([[0], np.cumsum(v)])[offs]).astype(float)  # noqa: B023, E731
            size = np.maximum(np.diff(offs), 1)
            x = np.zeros((len(n), WIDTH))
            hits = total(bad)
            x[:, 0], x[:, 1] = hits / some, np.log1p(hits)
            x[:, 3] = total(bad & near) / some
            x[:, 6], x[:, 8] = total(you) / some, total(loud) / some
            x[:, 7] = per_row(capital) / size
            x[:, 9] = per_row(buf == 33) / size
            x[:, 10] = per_row(~self.letter[buf] & (buf > 32)) / size
            x[:, 11], x[:, 12] = hits > 0, np.log1p(n)
            x[:, 13] = hits / (1 + per_row(buf == 10))
            x[:, 14] = total(learnt) / some
            inner = np.zeros(len(buf), bool)
            if len(buf) > 2:
                inner[1:-1] = self.odd[buf[1:-1]] & self.letter[buf[:-2]] & self.letter[buf[2:]] & ~((buf[1:-1] >= 48) & (buf[1:-1] <= 57) & (buf[:-2] >= 48) & (buf[:-2] <= 57))
                inner[2:] |= (buf[2:] == buf[1:-1]) & (buf[1:-1] == buf[:-2]) & self.letter[buf[2:]] & (buf[2:] > 64)
            inner |= (buf == 64) | (buf == 36)
            odd = per_row(inner)
            for r in np.flatnonzero(hits).tolist():
                part = slice(at[r], at[r + 1])
                x[r, 2] = len(np.unique(w[part][bad[part]]))
                x[r, 15] = len(np.unique(w[part][learnt[part]]))
            for r in np.flatnonzero(odd).tolist():
                forms, masks = self.disguised(buf[offs[r] : offs[r + 1]].tobytes())
                x[r, 4], x[r, 5] = forms / some[r], masks / some[r]
            x[n == 0] = 0
            out.append(x)
        return np.concatenate(out) if out else np.zeros((0, WIDTH))


def features(col: pa.Array, learnt: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    extractor = K.worker_cache(("insults", LEXICON), Extractor)
    extractor.learnt, extractor.dropped = learnt
    return extractor(col)


def learn_lexicon(rows: DataFrame, least: int = 3, share: float = 0.004, lift: float = 8.0, sure: float = 4.5, plain: float = 2.0) -> list[tuple[np.ndarray, np.ndarray]]:
    """Hashes of words that mark toxic documents, and of fixed words that do not: for each fold those learnt without it, then those of all folds.

    A word or stem is taken if at least `least` toxic documents and a `share` of them hold
    it, its document frequency there is `lift` times that elsewhere, and their number lies
    `sure` standard deviations above the expected one. A word of the fixed
    lexicon is dropped if two other documents hold it and its frequency in toxic ones is
    not even `plain` times that. Counting is a keyed aggregation over the sample's distinct words.
    """

    def run(batches):
        extractor = Extractor(())
        for batch in batches:
            label, fold = np.asarray(batch.column("label")), np.asarray(batch.column("fold"))
            words, of = [], []
            for i, _, buf, offs in K.slices(batch.column("text")):
                starts, ends = K.runs(extractor.letter[buf], offs)
                low = lowered(buf)
                parts = [(np.arange(len(starts)), extractor.hasher(low, starts, ends)), *extractor.stems(low, starts, ends)]
                order = np.argsort(np.concatenate([p for p, _ in parts]), kind="stable")
                place, w = (np.concatenate(x)[order] for x in zip(*parts, strict=True))
                at = np.searchsorted(place, np.searchsorted(starts, offs))
                for r in range(len(offs) - 1):
                    words.append(np.unique(w[at[r] : at[r + 1]]))
                    of.append(np.full(len(words[-1]), i + r))
            w, of = (np.concatenate(words), np.concatenate(of)) if words else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(K.signed(w)), pa.array(label[of]), pa.array(fold[of])], ["w", "label", "fold"])

    each = [F.count_if((F.col("label") == v) & (F.col("fold") == f)).alias(f"n{v}{f}") for v in (0, 1) for f in range(FOLDS)]
    sizes = rows.agg(*each).first()
    words = rows.mapInArrow(run, "w long, label int, fold int").groupBy("w").agg(*each)
    toxic, other = (F.expr(" + ".join(f"n{v}{f}" for f in range(FOLDS))) for v in (1, 0))
    n_toxic, n_other = (sum(sizes[f"n{v}{f}"] for f in range(FOLDS)) for v in (1, 0))
    fixed = Extractor().bad
    # without a fold a word's lift at most doubles, or so; what may be taken in no fold is left on the cluster
    words = words.filter(((toxic >= least) & (toxic * (0.5 * n_other) > other * (lift * 0.5 * n_toxic))) | F.col("w").isin([int(x) for x in K.signed(fixed)]))
    got = words.toArrow()
    w = np.asarray(got.column("w")).view(np.uint64)
    n0, n1 = (np.array([np.asarray(got.column(f"n{v}{f}")) for f in range(FOLDS)], float).reshape(FOLDS, -1) for v in (0, 1))
    s0, s1 = (np.array([sizes[f"n{v}{f}"] for f in range(FOLDS)], float) for v in (0, 1))
    out = []
    for f in [*range(FOLDS), None]:
        keep = np.arange(FOLDS) != f
        a, b, x, y = n1[keep].sum(axis=0), n0[keep].sum(axis=0), s1[keep].sum(), s0[keep].sum()
        odds = (a + 0.5) / (x + 1) / ((b + 0.5) / (y + 1))
        expected = (a + b) * x / max(x + y, 1)
        good = (a >= max(least, share * x)) & (odds >= lift) & (a - expected >= sure * np.sqrt(np.maximum(expected, 1e-9)))
        out.append((np.sort(w[good]), np.sort(w[np.isin(w, fixed) & (b >= 2) & (odds < plain)])))
    return out


class Boosted:
    """Gradient-boosted trees with logistic loss over quantile bins."""

    def __init__(self, x, y, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, least: int = 10, weight=None):
        w = np.ones(len(y)) if weight is None else weight / weight.mean()
        self.edges = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
        b = self._binned(x)
        prior = np.clip((w * y).sum() / w.sum(), 1e-3, 1 - 1e-3)
        self.start, self.rate, self.trees = float(np.log(prior / (1 - prior))), rate, []
        f = np.full(len(y), self.start)
        for _ in range(trees):
            p = 1 / (1 + np.exp(-f))
            tree, leaf = self._grow(b, w * (y - p), w * np.maximum(p * (1 - p), 1e-9), depth, bins, least)
            self.trees.append(tree)
            f += rate * leaf

    def _binned(self, x):
        return np.column_stack([np.searchsorted(e, c, "left") for e, c in zip(self.edges, x.T, strict=True)]) if len(x) else np.zeros((0, len(self.edges)), int)

    @staticmethod
    def _grow(b, g, h, depth, bins, least):
        """A tree as {node: (feature, bin)} and {node: value}, and the value of each row."""
        node, splits, values = np.zeros(len(g), int), {}, {}
        alive = [0]
        for _ in range(depth):
            nxt = []
            for k in alive:
                at = np.flatnonzero(node == k)
                best = (1e-6, None)
                total_g, total_h = g[at].sum(), h[at].sum()
                for c in range(b.shape[1]):
                    bg = np.cumsum(np.bincount(b[at, c], g[at], bins))[:-1]
                    bh = np.cumsum(np.bincount(b[at, c], h[at], bins))[:-1]
                    bn = np.cumsum(np.bincount(b[at, c], minlength=bins))[:-1]
                    gain = bg**2 / (bh + 1) + (total_g - bg) ** 2 / (total_h - bh + 1) - total_g**2 / (total_h + 1)
                    gain[(bn < least) | (len(at) - bn < least)] = 0
                    if gain.max() > best[0]:
                        best = (gain.max(), (c, int(gain.argmax())))
                if best[1]:
                    splits[k] = best[1]
                    right = b[at, best[1][0]] > best[1][1]
                    node[at] = 2 * k + 1 + right
                    nxt += [2 * k + 1, 2 * k + 2]
            alive = nxt
        for k in np.unique(node).tolist():
            at = node == k
            values[k] = float(g[at].sum() / (h[at].sum() + 1))
        leaf = np.array([values[k] for k in node.tolist()])
        return (splits, values), leaf

    def margin(self, x):
        b, f = self._binned(x), np.full(len(x), self.start)
        for splits, values in self.trees:
            node = np.zeros(len(x), int)
            for k in sorted(splits):
                c, t = splits[k]
                at = node == k
                node[at] = 2 * k + 1 + (b[at, c] > t)
            look = np.zeros(max(values) + 1)
            look[list(values)] = list(values.values())
            f += self.rate * look[node]
        return f


class Isotonic:
    """A non-decreasing map from margins to probabilities, by pooling adjacent violators."""

    def __init__(self, margin, y, weight=None):
        order = np.argsort(margin, kind="stable")
        w = np.ones(len(y)) if weight is None else weight
        blocks: list[list[float]] = []  # sum, weight, first and last margin
        for m, v, n in zip(margin[order].tolist(), (w * y)[order].tolist(), w[order].tolist(), strict=True):
            blocks.append([v, n, m, m])
            while len(blocks) > 1 and (blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1] or blocks[-2][3] == blocks[-1][2]):
                v2, n2, _, m2 = blocks.pop()
                blocks[-1] = [blocks[-1][0] + v2, blocks[-1][1] + n2, blocks[-1][2], m2]
        means = np.array([(b[0] + 0.5 * 0.01) / (b[1] + 0.01) for b in blocks])
        self.at = np.array([x for b in blocks for x in b[2:]])
        self.value = np.repeat(np.maximum.accumulate(means), 2)

    def __call__(self, margin):
        return np.interp(margin, self.at, self.value)


class Toxicity:
    def __init__(self, x, y, learnt, weights=(1.0, 1.0)):
        """`weights`: how many documents a row of class 0 or 1 stands for; the shares of the classes follow from them."""
        self.learnt = learnt
        self.known = bool((y == 1).sum() >= 2 and (y == 0).sum() >= 2)
        if not self.known:
            return
        back = np.zeros(len(y), bool)
        for value in (0, 1):  # every third row of a class calibrates
            back[np.flatnonzero(y == value)[::3]] = True
        w = np.where(y == 1, weights[1], weights[0])
        self.trees = Boosted(x[~back], y[~back], weight=w[~back])
        self.calibrate = Isotonic(self.trees.margin(x[back]), y[back], w[back])

    def __call__(self, x):
        """Calibrated probabilities; inside a pooled block the margin still orders the scores, by a thousandth."""
        if not self.known:
            return np.zeros(len(x))
        margin = self.trees.margin(x)
        return 0.999 * self.calibrate(margin) + 0.001 / (1 + np.exp(-np.clip(margin, -30, 30)))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = SAMPLE) -> Toxicity:
    """Learns from at most `per_class` labelled documents of each class (labels: doc_id, toxic), weighted to the true shares."""
    rows = chosen(docs, labels, "toxic", per_class)
    learnt = learn_lexicon(rows)

    def by_fold(col, fold):
        x = np.zeros((len(fold), WIDTH))
        for f in np.unique(fold).tolist():
            x[fold == f] = features(col.filter(pa.array(fold == f)), learnt[f])
        return x

    return Toxicity(*gathered(rows, by_fold, WIDTH), learnt[-1], class_weights(labels, "toxic", per_class))


def score(docs: DataFrame, model: Toxicity) -> DataFrame:
    """(doc_id, score) of every document; null and empty texts are scored by their all-zero features.

    Without at least two documents of both labels the score is 0.
    """
    return scored(docs, lambda col: features(col, model.learnt), model)


def keep(docs: DataFrame, model: Toxicity, below: float = 0.5) -> DataFrame:
    """The rows of docs that score less than `below`, as they are; nothing is shuffled."""
    names = docs.columns

    def run(batches):
        for batch in batches:
            s = model(features(batch.column("text"), model.learnt)) if batch.num_rows else np.zeros(0)
            yield batch.filter(pa.array(s < below))

    return docs.select(*names).mapInArrow(run, docs.schema)
