"""Language models, selection and mixtures against hand counts and plain Python versions."""

import math
import random
from collections import Counter, defaultdict

import pytest

from bitextforge.operators import lm as L
from bitextforge.operators import mixture as M
from bitextforge.operators import selection as S

TEXTS = ["a b a c", "a b", "c a b a", "b b c", "a c a b c a", "d a b"]


def kneser_ney(sents, k):
    """A plain version: probabilities of any word after any history."""
    top = Counter()
    for s in sents:
        w = ["<s>"] * (k - 1) + s + ["</s>"]
        for i in range(k - 1, len(w)):
            top[tuple(w[i - k + 1 : i + 1])] += 1
    orders = {k: dict(top)}
    raw = {k: dict(top)}
    for n in range(k - 1, 0, -1):
        r, c = Counter(), Counter()
        for g, v in raw[n + 1].items():
            r[g[1:]] += v
            c[g[1:]] += 1
        raw[n] = dict(r)
        orders[n] = {g: (r[g] if n > 1 and g[0] == "<s>" else c[g]) for g in r}
    d = {}
    for n, t in orders.items():
        m = Counter(t.values())
        ok = all(m[i] for i in (1, 2, 3, 4))
        vals = None
        if ok:
            y = m[1] / (m[1] + 2 * m[2])
            vals = [i - (i + 1) * y * m[i + 1] / m[i] for i in (1, 2, 3)]
        d[n] = vals if ok and all(v > 0 for v in vals) else [0.5, 1.0, 1.5]
    v = len({g[-1] for g in raw[1]}) + 1

    def p(word, hist, n=k):
        h = tuple(hist[len(hist) - (n - 1) :]) if n > 1 else ()
        followers = {g[-1]: c for g, c in orders[n].items() if g[:-1] == h}
        low = p(word, hist, n - 1) if n > 1 else 1 / v
        if not followers:
            return low
        s = sum(followers.values())
        cut = lambda c: d[n][min(c, 3) - 1]
        g = sum(cut(c) for c in followers.values()) / s
        own = max(followers[word] - cut(followers[word]), 0) / s if word in followers else 0
        return own + g * low

    return p, {g[-1] for g in raw[1]}


@pytest.fixture(scope="module")
def seg(spark):
    return spark.createDataFrame([(i, t.split()) for i, t in enumerate(TEXTS)], "id long, tok array<string>")


@pytest.mark.parametrize("k", [2, 3])
def test_kneser_ney_equals_plain_version(spark, seg, k):
    model = L.estimate(L.count(seg, "tok", k), k)
    p, vocab = kneser_ney([t.split() for t in TEXTS], k)
    probes = [["a", "b", "c"], ["zz", "a"], ["c", "c", "c", "d"], ["b"]]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(probes)], "id long, tok array<string>")
    got = {(r.id, r.pos): 2**r.lp for r in L.token_logprob(L.events(df, "tok", k), model, ["id", "pos"]).collect()}
    for i, t in enumerate(probes):
        w = ["<s>"] * (k - 1) + t + ["</s>"]
        for pos in range(1, len(t) + 2):
            want = p(w[pos + k - 2], w[pos - 1 : pos + k - 2])
            assert got[i, pos] == pytest.approx(want, rel=1e-9)
    for hist in (["<s>"] * (k - 1), ["a"] * (k - 1), ["c"] * (k - 1)):
        assert sum(p(w, hist) for w in vocab) + p("<never>", hist) == pytest.approx(1)


def test_uniform_model_has_perplexity_of_its_vocabulary(spark):
    s = spark.createDataFrame([(i, [w]) for i, w in enumerate("abcd")], "id long, tok array<string>")
    ev = L.events(s, "tok", 1).selectExpr("id", "pos", "cast(log2(0.2D) as double) lp", "1 matched")
    assert L.corpus_perplexity(ev).first().pp == pytest.approx(5)


def test_text_form_round_trip(spark, seg, tmp_path):
    from bitextforge import sources

    model = L.estimate(L.count(seg, "tok", 2), 2)
    sources.write_arpa(L.as_backoff_table(model), str(tmp_path / "lm"), 2)
    back = L.from_backoff_table(sources.read_arpa(spark, str(tmp_path / "lm")), 2)
    probe = L.events(spark.createDataFrame([(0, ["a", "b", "zz", "c"])], "id long, tok array<string>"), "tok", 2)
    a, b = ({r.pos: r.lp for r in L.token_logprob(probe, m, ["id", "pos"]).collect()} for m in (model, back))
    assert a.keys() == b.keys() and all(a[i] == pytest.approx(b[i], abs=1e-4) for i in a)


def test_score_properties(spark):
    row = spark.createDataFrame([(3.0, 2.0, 1.0, 4.0)], "h_in_src double, h_out_src double, h_in_tgt double, h_out_tgt double")
    assert row.select(S.score()).first()[0] == pytest.approx(4 + 14)
    assert row.select(S.score("entropy", absolute=False)).first()[0] == pytest.approx(1 - 3)
    same = spark.createDataFrame([(3.0, 3.0, 1.0, 1.0)], row.schema)
    assert same.select(S.score()).first()[0] == 0


def test_global_rank_is_a_permutation(spark):
    df = spark.createDataFrame([(str(i), float(i * 7919 % 101)) for i in range(500)], "pair_id string, score double")
    got = S.rank(df).orderBy("rank").collect()
    assert [r["rank"] for r in got] == list(range(1, 501))
    assert [(r.score_milli, r.pair_id) for r in got] == sorted((r.score_milli, r.pair_id) for r in got)


@pytest.mark.parametrize("curve, stop, best", [([1, 2, 3, 2, 1, 9], 4, 2), ([1, 2, 1, 3, 2, 4], 5, 5), ([3, 2, 1], 2, 0)])
def test_stop_rule(spark, curve, stop, best):
    df = spark.createDataFrame(list(enumerate(map(float, curve))), "step int, objective double")
    r = S.stop_step(df).first()
    assert (r.stop_step, r.best_step) == (stop, best)
    trace, b = S.run_curve(lambda i: curve[i], len(curve) - 1)
    assert (len(trace) - 1, b) == (stop, best)


def test_mixture_fit(spark):
    dev = spark.createDataFrame([([0.5, 0.1], 3), ([0.05, 0.4], 2), ([0.2, 0.2], 1)], "probs array<double>, n long")
    lam, trace = M.fit_em(dev, 2, eps=1e-9, max_iter=500)
    assert all(a >= b - 1e-12 for a, b in zip(trace, trace[1:], strict=False))
    best = min(M.grid(dev, 0.001).collect(), key=lambda r: r.pp)
    assert lam[0] == pytest.approx(best.lam_pct / 1000, abs=2e-3) and trace[-1] <= best.pp + 1e-9
    assert M.perplexity_of(dev, lam) <= min(M.perplexity_of(dev, [1, 0]), M.perplexity_of(dev, [0, 1]))


def test_phrase_mixture(spark):
    a = spark.createDataFrame([("x", "1", 1.0), ("y", "2", 0.5)], "s string, t string, p double")
    b = spark.createDataFrame([("x", "3", 1.0), ("y", "2", 0.1)], "s string, t string, p double")
    at = lambda lam, how="zero": {(r.s, r.t): r.p for r in M.linear(a, b, lam, ["p"], how).collect()}
    assert at(1.0)["y", "2"] == 0.5 and at(0.0)["y", "2"] == 0.1 and at(0.5)["y", "2"] == pytest.approx(0.3)
    assert at(0.7)["x", "1"] == pytest.approx(0.7)
    only = a.filter("s = 'x'")
    got = {(r.s, r.t): r.p for r in M.linear(only, b, 0.7, ["p"], "renormalise").collect()}
    assert got["y", "2"] == pytest.approx(0.1)


def test_counts_by_hand(spark, seg):
    c = {(tuple(r.hist), r.word): r.c for r in L.count(seg, "tok", 2).collect()}
    want = defaultdict(int)
    for t in TEXTS:
        w = ["<s>", *t.split(), "</s>"]
        for x, y in zip(w, w[1:], strict=False):
            want[(x,), y] += 1
    assert c == dict(want)
    assert math.isclose(sum(c.values()), sum(len(t.split()) + 1 for t in TEXTS))


def test_order_five_scores_of_pairs_equal_plain_version(spark):
    # every pair's entropies on both sides under both domains' 5-gram models
    rows = [(f"{d}{i}", d, t.split(), t.split()[::-1]) for d, texts in (("in", TEXTS[::2]), ("pool", TEXTS[1::2])) for i, t in enumerate(texts)]
    bt = spark.createDataFrame(rows, "pair_id string, domain string, src_tok array<string>, tgt_tok array<string>")
    got = {r.pair_id: r for r in L.backoff_entropy(bt, bt.filter("domain = 'pool'"), ["pair_id"], 5).collect()}
    for side, at in (("src", 2), ("tgt", 3)):
        for name, domain in (("in", "in"), ("out", "pool")):
            p, _ = kneser_ney([r[at] for r in rows if r[1] == domain], 5)
            for r in rows:
                if r[1] == "pool":
                    w = ["<s>"] * 4 + r[at] + ["</s>"]
                    h = -sum(math.log2(p(w[i], w[i - 4 : i])) for i in range(4, len(w))) / (len(w) - 4)
                    assert got[r[0]][f"h_{name}_{side}"] == pytest.approx(h, rel=1e-9)


def test_kneser_ney_by_blocks_equals_the_joins(spark, monkeypatch):
    """Several blocks and tasks, both domains, empty and missing sides, fewer words in one domain."""
    from pyspark.sql import functions as F

    from bitextforge.operators import lmblocks as B

    rng = random.Random(3)
    text = lambda d: [rng.choice("aabbbcdefgh"[: 11 if d == "pool" else 6]) for _ in range(rng.randint(0, 9))]
    rows = [(f"{d}{i}", d, text(d), text(d)) for d in ("in", "pool", "other") for i in range(150)] + [("void", "pool", None, ["a"])]
    bt = spark.createDataFrame(rows, "pair_id string, domain string, src_tok array<string>, tgt_tok array<string>").repartition(3)
    monkeypatch.setattr(B, "TOKENS", 100)
    monkeypatch.setattr(B, "EVENTS", 100)
    got = B.kneser_ney_entropy(bt, F.col("domain") == "pool", ["pair_id"], 3)
    assert "Join" not in got._jdf.queryExecution().toString()
    got = {r.pair_id: r for r in got.collect()}
    want = {r.pair_id: r for r in L.backoff_entropy(bt, bt.filter("domain = 'pool'"), ["pair_id"], 3).collect()}
    assert set(got) == set(want) and len(got) == 150
    for key, r in want.items():
        assert got[key].asDict() == {c: v if c == "pair_id" else pytest.approx(v, rel=1e-10) for c, v in r.asDict().items()}


def test_pair_entropies_are_rounded_once(spark):
    # long pairs of common and rare words: sums of rounded logarithms in any order would miss in about half of the cases
    rng = random.Random(7)
    rows = [(f"{d}{i}", d, [rng.choice("abcdefghijkl") * rng.choice((1, 1, 2, 3)) for _ in range(35)]) for d in ("in", "pool") for i in range(60)]
    rows = [(*r, r[2][::-1]) for r in rows]
    bt = spark.createDataFrame(rows, "pair_id string, domain string, src_tok array<string>, tgt_tok array<string>").repartition(7)
    got = {r.pair_id: r for r in L.dual_entropy(bt, bt.filter("domain = 'pool'"), ["pair_id"]).collect()}
    met, cases = 0, 0
    for side, at in (("src", 2), ("tgt", 3)):
        grams = lambda r: list(zip(["<s>", *r[at]], [*r[at], "</s>"], strict=True))  # noqa: B023, E731
        v = len({w for r in rows for _, w in grams(r)}) + 1
        for name, domain in (("in", "in"), ("out", "pool")):
            c = Counter(g for r in rows if r[1] == domain for g in grams(r))
            h = Counter(g[0] for r in rows if r[1] == domain for g in grams(r))
            for r in rows:
                if r[1] == "pool":
                    want = -math.fsum(math.log2((c[g] + 0.1) / (h[g[0]] + 0.1 * v)) for g in grams(r)) / 36
                    assert got[r[0]][f"h_{name}_{side}"] == pytest.approx(want, rel=1e-15)
                    met, cases = met + (got[r[0]][f"h_{name}_{side}"] == want), cases + 1
    assert cases == 240 and met > 0.8 * cases


def test_every_context_sums_to_one(spark, seg):
    for method in ("kneser_ney", "absolute", "witten_bell"):
        rows = L.normalisation(L.estimate(L.count(seg, "tok", 2), 2, method)).collect()
        assert len(rows) > 3 and all(r.total == pytest.approx(1) for r in rows)


def test_pruned_counts(spark, seg):
    full = {(tuple(r.hist), r.word): r.c for r in L.count(seg, "tok", 2).collect()}
    kept = {(tuple(r.hist), r.word): r.c for r in L.prune(L.count(seg, "tok", 2), {2: 2}, 2).collect()}
    assert kept == {k: c for k, c in full.items() if k[0] == ("<s>",) or c >= 2} and len(kept) < len(full)


def test_fitted_language_model_weight_is_the_best_of_a_grid(spark):
    from bitextforge.operators import decoding as D

    a = ({("", "x"): -0.2, ("", "y"): -1.0, ("<s>", "x"): -0.1}, {}, -3.0)
    b = ({("", "x"): -1.0, ("", "y"): -0.2, ("<s>", "y"): -0.1}, {}, -3.0)
    dev = spark.createDataFrame([(["x", "x", "y"],), (["x", "y"],)], "tgt_tok array<string>")
    events = [(h, w) for t in (["x", "x", "y"], ["x", "y"]) for h, w in zip(["<s>", *t], [*t, "</s>"], strict=True)]
    loss = lambda lam: -sum(math.log(lam * 10 ** D._gram(a, *e) + (1 - lam) * 10 ** D._gram(b, *e)) for e in events)
    best = min((i / 1000 for i in range(1001)), key=loss)
    assert D.model_weight([a, b], dev, 500) == pytest.approx(best, abs=0.01)


def test_average_precision_and_threshold(spark):
    r = spark.createDataFrame([(i, i in (1, 3, 6)) for i in range(1, 8)], "rank long, planted boolean")
    assert S.average_precision(r).first()[0] == pytest.approx((1 / 1 + 2 / 3 + 3 / 6) / 3)
    df = spark.createDataFrame([("a", 1.0), ("b", 2.0), ("c", 3.0)], "pair_id string, score double")
    assert {x.pair_id for x in S.below(df, 2.0).collect()} == {"a"}
    assert S.share_of(1000, 291, True) == 30 and S.share_of(0, 291, True) == 1 and S.share_of(1000, 1164) == 116


def test_mixed_counts_keep_their_halves(spark):
    # 0.6 * 3 / 128 is 0.0140625: half a millionth, which products of rounded quotients miss
    a = spark.createDataFrame([("x", "y", 3, 128), ("x", "z", 1, 384)], "ctx string, word string, c long, total long")
    none = a.filter("c < 0")
    got = {r.word: r.p for r in M.materialise([a, none], [0.6, 0.4]).collect()}
    assert math.floor(got["y"] * 1e6 + 0.5) == 14063 and got["y"] == 1.8 / 128 and got["z"] == 0.6 / 384
