"""Alignment, phrases, metrics, decoding and tuning on small cases with known answers."""

import itertools
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from bitextforge.operators import decoding as D
from bitextforge.operators import metrics as X
from bitextforge.operators import translation as T


def test_spans_equal_brute_force():
    rng = np.random.default_rng(4)
    for _ in range(60):
        n, m = rng.integers(1, 7, 2)
        links = sorted({(int(rng.integers(1, n + 1)), int(rng.integers(1, m + 1))) for _ in range(rng.integers(1, 7))})
        want = set()
        for i1, j1 in itertools.product(range(1, n + 1), range(1, m + 1)):
            for i2, j2 in itertools.product(range(i1, n + 1), range(j1, m + 1)):
                inside = [(i, j) for i, j in links if i1 <= i <= i2 and j1 <= j <= j2]
                across = [1 for i, j in links if (i1 <= i <= i2) != (j1 <= j <= j2)]
                if inside and not across and i2 - i1 < 4 and j2 - j1 < 4:
                    want.add((i1, i2, j1, j2))
        assert set(T.consistent_spans(n, m, links, 4, True)) == want
        tight = {x for x in want if x[2] in {j for _, j in links} and x[3] in {j for _, j in links}}
        assert set(T.consistent_spans(n, m, links, 4, False)) == tight


def test_alignment_recovers_a_dictionary(spark):
    rows = [("1", ["the", "house"], ["das", "haus"]), ("2", ["the", "book"], ["das", "buch"]), ("3", ["a", "book"], ["ein", "buch"])]
    bt = spark.createDataFrame(rows, "pair_id string, src_tok array<string>, tgt_tok array<string>")
    table = {(r.s, r.t): r.prob for r in T.lexical_em(bt, 8).collect()}
    assert table["house", "haus"] > 0.6 and table["book", "buch"] > 0.8
    links = {r.pair_id: [(x.i, x.j) for x in r.links] for r in T.viterbi_links(bt, T.lexical_em(bt, 8)).collect()}
    assert links["3"] == [(1, 1), (2, 2)]
    agreed = {r.pair_id: {(x.i, x.j) for x in r.links} for r in T.JumpModel(iters=2).fit(bt).collect()}
    assert agreed["1"] <= {(1, 1), (2, 2)}


def test_good_turing_takes_mass_from_singletons(spark):
    rows = [(f"s{i}", f"t{i}", 1) for i in range(30)] + [(f"s{i}", f"u{i}", 2) for i in range(10)] + [("x", "y", 9)]
    counts = spark.createDataFrame(rows, "s string, t string, cnt long")
    p = {(r.s, r.t): r.p for r in T.good_turing(counts).collect()}
    assert 0 < p["s0", "t0"] < 0.75 and p["x", "y"] > p["s0", "t0"]


def test_orientation_probabilities_sum_to_one(spark):
    rows = [("1", ["a", "b", "c"], ["B", "A", "C"], [(1, 2), (2, 1), (3, 3)])]
    bt = spark.createDataFrame(rows, "pair_id string, src_tok array<string>, tgt_tok array<string>, links array<struct<i:int,j:int>>")
    o = {(r.s, r.t): (r.fwd, r.bwd) for r in T.orientations(bt, T.extract(bt), "word").collect()}
    assert o["a", "A"] [0] == "s" and o["c", "C"][1] == "m"
    for r in T.reordering(T.orientations(bt, T.extract(bt), "hier")).collect():
        assert sum(r[f"fwd_{x}"] for x in "mslr") == pytest.approx(1) and sum(r[f"bwd_{x}"] for x in "mslr") == pytest.approx(1)


def test_metrics_by_hand(spark):
    df = spark.createDataFrame([("1", "the cat sat on the mat".split(), "the cat sat on the mat".split())], "sent_id string, hyp array<string>, ref array<string>")
    assert X.bleu(X.bleu_statistics(df)).first().bleu == pytest.approx(100)
    assert X.ter(df).first().ter == 0
    assert X.meteor_parts("a b c".split(), "a b c".split()) == (3, 1)
    assert X.ter_edits("c d a b".split(), "a b c d".split()) == 1
    assert X.edits("c d a b".split(), "a b c d".split()) == 4
    for h, r in (("a b", "b a c"), ("x", "y z"), ("a a a b", "b a a a")):
        assert X.ter_edits(h.split(), r.split()) <= X.edits(h.split(), r.split())


def test_published_improvements(spark):
    rows = [("base", "t", "bleu", 20.0), ("mixed", "t", "bleu", 34.5), ("base", "t", "ter", 68.7), ("mixed", "t", "ter", 54.0)]
    r = {x.metric: (x.gain, x.gain_pct) for x in X.improvement(spark.createDataFrame(rows, "system string, testset string, metric string, value double"), "base").collect()}
    assert r["bleu"] == (pytest.approx(14.5), pytest.approx(72.5)) and r["ter"] == (pytest.approx(14.7), pytest.approx(21.4, abs=0.01))


def test_improvements_come_from_the_tables(spark, sf_dir):
    from bitextforge.plans import QUERIES

    df = QUERIES["improvement_table"](spark, sf_dir)
    assert any("documents.parquet" in f for f in df.inputFiles())
    got = {(r.system, r.metric): r.gain for r in df.collect()}
    rows = QUERIES["bitext_cipher"](spark, sf_dir).filter("domain = 'in'").collect()
    words = [(a[::-1], b) for r in rows for a, b in zip(r.src.split(" "), r.tgt.split(" "), strict=True)]
    wrong = 100 * sum(a != b for a, b in words) / len(words)
    # the system that knows places and endings has no error left
    assert got["mixed", "per"] == int(wrong * 1000 + 0.5) and got["mixed", "bleu"] > got["merged", "bleu"]


def test_phrases_in_one_pass_equal_the_joins(spark):
    rng, rows = random.Random(5), []
    for k in range(60):
        n, m = rng.randint(1, 9), rng.randint(1, 9)
        links = sorted({(rng.randint(1, n), rng.randint(1, m)) for _ in range(rng.randint(1, 9))})
        rows.append((str(k), [rng.choice("abcd") for _ in range(n)], [rng.choice("wxyz") for _ in range(m)], links))
    bt = spark.createDataFrame(rows, "pair_id string, src_tok array<string>, tgt_tok array<string>, links array<struct<i:int,j:int>>")
    ex = T.extract(bt, 4)
    # every span by its definition
    want = Counter()
    for _, s, t, links in rows:
        for i1 in range(1, len(s) + 1):
            for i2 in range(i1, min(i1 + 3, len(s)) + 1):
                image = [j for i, j in links if i1 <= i <= i2]
                if image and max(image) - min(image) < 4 and all(i1 <= i <= i2 for i, j in links if min(image) <= j <= max(image)):
                    want[" ".join(s[i1 - 1 : i2]), " ".join(t[min(image) - 1 : max(image)])] += 1
    assert Counter((r.s, r.t) for r in ex.collect()) == want
    assert {(r.s, r.t) for r in T.extract_texts(bt, 4).collect()} == set(want)
    for scope, classes in (("word", "mslr"), ("phrase", "msd"), ("hier", "mslr"), ("hier", "mono")):
        a, b = (Counter((r.s, r.t, r.fwd, r.bwd) for r in df.collect()) for df in (T.orientations(bt, ex, scope, classes), T.extract_oriented(bt, scope, classes, 4)))
        assert a == b and len(a) > 20
    lex = T.lexicon(bt)
    # ids that repeat, and none, keep their own links
    same = bt.withColumn("pair_id", F.when(F.col("pair_id") != "0", F.floor(F.col("pair_id").cast("int") / 2).cast("string")))
    a, b = ({(r.s, r.t): (r.lex_tgs, r.lex_sgt) for r in df.collect()} for df in (T.lexical_weights(ex, lex), T.weighted_phrases(same, lex, 4)))
    assert set(a) == set(b) == set(want) and all(a[k] == pytest.approx(b[k], rel=1e-12) for k in a)
    assert "Join" not in T.extract_oriented(bt, "hier")._jdf.queryExecution().optimizedPlan().toString()


def test_decoder_equals_exhaustive_search():
    opts = [dict(i=i, len=n, t=t, p_tgs=p, p_sgt=p, lex_tgs=p, lex_sgt=p) for i, n, t, p in ((0, 1, "A", 0.6), (0, 1, "a", 0.4), (1, 1, "B", 0.7), (2, 1, "C", 0.5), (1, 2, "C B", 0.4), (0, 2, "A B", 0.3))]
    lm = {("", w): -2.0 for w in ("A", "a", "B", "C", "</s>")} | {("C", "B"): -0.1, ("<s>", "C"): -0.2, ("B", "A"): -0.1, ("A", "</s>"): -0.1}
    beam = D.Beam(lm, {}, -5.0, D.START, beam=500, distortion=10)
    best = beam.decode(["x", "y", "z"], opts)[0]
    scores = []
    spans = [(o["i"], o["i"] + o["len"], o) for o in opts]
    for k in (1, 2, 3):
        for pick in itertools.permutations(spans, k):
            if sorted(x for a, b, _ in pick for x in range(a, b)) != [0, 1, 2]:
                continue
            words = [w for *_, o in pick for w in o["t"].split()]
            jumps, end = 0, 0
            for a, b, _ in pick:
                jumps, end = jumps + abs(a - end), b
            f = [sum(np.log10(o[x]) for *_, o in pick) for x in D.FEATURES[:4]] + [sum(beam.word(a, b) for a, b in zip(["<s>", *words], [*words, "</s>"], strict=True)), len(words), k, jumps, 0]
            scores.append((float(np.dot(f, D.START)), tuple(words)))
    want = max(scores)
    assert best[2] == pytest.approx(want[0]) and best[0] == want[1]
    assert float(np.dot(best[1], D.START)) == pytest.approx(best[2])


def test_line_search_equals_dense_grid():
    rng = np.random.default_rng(2)
    ref = "a b c d e f".split()
    lists = []
    for _ in range(6):
        hyps = [list(rng.permutation(ref))[: rng.integers(4, 7)] for _ in range(8)] + [ref]
        lists.append((rng.normal(size=(9, 3)), np.array([D.statistics_of(h, ref) for h in hyps])))
    w, d = np.array([0.3, -0.2, 0.5]), np.array([0.0, 1.0, 0.0])
    step, best = D.line_search(lists, w, d)
    at = lambda x: float(D.bleu_of(sum(s[(f @ (w + x * d)).argmax()] for f, s in lists))[0])
    assert at(step) == pytest.approx(best)
    assert best >= max(at(x) for x in np.linspace(-20, 20, 2001)) - 1e-9


def test_table_and_links_by_target_word_equal_those_of_joins(spark, monkeypatch):
    rng = np.random.default_rng(9)
    words = [f"w{i}" for i in range(12)]
    rows = [(str(k), [words[i] for i in rng.integers(0, 12, rng.integers(0, 6))], [words[i].upper() for i in rng.integers(0, 12, rng.integers(0, 6))]) for k in range(40)]
    bt = spark.createDataFrame(rows, "pair_id string, src_tok array<string>, tgt_tok array<string>")
    monkeypatch.setattr(T, "CELLS", 50)
    for d in ("st", "ts"):
        want = {(r.s, r.t): r.prob for r in T.lexical_em_by_join(bt, 3, d, 1e-3).collect()}
        got = {(r.s, r.t): r.prob for r in T.lexical_em(bt, 3, d, 1e-3).collect()}
        assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k], rel=1e-9) for k in want)
        links = lambda df: {r.pair_id: [tuple(x) for x in r.links] for r in df.collect()}
        found, plain = links(T.lexical_links(bt, 3, d, 1e-3)), links(T.viterbi_links(bt, T.lexical_em_by_join(bt, 3, d, 1e-3), d))
        same = sum(found.get(k) == v for k, v in plain.items())
        assert found.keys() == plain.keys() and same >= len(plain) - 2  # equal probabilities may part by their last bit
    monkeypatch.setattr(T, "WORDS", 3)
    assert T.lexical_em(bt, 1).count() == T.lexical_em_by_join(bt, 1).count()


def test_jumps_by_blocks_equal_a_plain_version(spark, monkeypatch):
    """Several blocks and parts, pairs without words, words met in many pairs; the plain version holds all cells in dictionaries."""
    rng, rows = random.Random(8), []
    for k in range(60):
        s = [rng.choice("abcdefgh") for _ in range(rng.randint(1, 6))]
        t = [w.upper() for w in s]
        if len(t) > 2 and rng.random() < 0.5:
            t[0], t[1] = t[1], t[0]
        rows.append((str(k), s, t if rng.random() < 0.8 else t[:-1] or t))
    rows += [("none", [], ["A"]), ("void", ["a"], []), ("null", None, None)]
    bt = spark.createDataFrame(rows, "pair_id string, src_tok array<string>, tgt_tok array<string>")
    st, ts = ({(r.s, r.t): r.prob for r in T.lexical_em(bt, 3, d).collect()} for d in ("st", "ts"))
    model = T.JumpModel(iters=2)
    jumps = (np.exp(-np.abs(np.arange(-10, 11) - 1) / 2.0),) * 2
    for last in (False, True):
        count, moved, links = Counter(), Counter(), {}
        for pid, s, t in rows:
            if not s or not t:
                continue
            a = np.array([[max(st.get((x, y), 0), 1e-7) for x in s] for y in t])
            b = np.array([[max(ts.get((y, x), 0), 1e-7) for y in t] for x in s])
            both = model.posteriors(a, jumps[0]) * model.posteriors(b, jumps[1]).T
            before = None
            for j, i in zip(*np.nonzero(both > (0.5 if last else 0.01)), strict=True):
                count[s[i], t[j]] += both[j, i]
                links.setdefault(pid, []).append((int(i) + 1, int(j) + 1))
                if both[j, i] > 0.3:
                    if before is not None:
                        moved[max(-10, min(10, i - before))] += both[j, i]
                    before = i
        of_s, of_t = Counter(), Counter()
        for (x, y), c in count.items():
            of_s[x] += c
            of_t[y] += c
        st, ts = {k: c / of_s[k[0]] for k, c in count.items()}, {k[::-1]: c / of_t[k[1]] for k, c in count.items()}
        jump = np.array([moved[d] + 0.5 for d in range(-10, 11)])
        jumps = (jump / jump.sum(),) * 2
    monkeypatch.setattr(T, "CELLS", 100)
    got = model.fit(bt)
    assert {r.pair_id: [(x.i, x.j) for x in r.links] for r in got.collect()} == {k: sorted(v) for k, v in links.items()} and len(links) > 40
    # nothing in the plan has a row for each cell
    plan = got._jdf.queryExecution().toString()
    assert "Join" not in plan and "Generate" not in plan
    # vocabularies beyond the lexical parts' limit go by joins
    monkeypatch.setattr(T, "WORDS", 3)
    assert {r.pair_id: [(x.i, x.j) for x in r.links] for r in model.fit(bt).collect()} == {k: sorted(v) for k, v in links.items()}


def test_phrase_table_needs_no_row_for_each_link_of_a_phrase(spark):
    rows = [(str(k), ["a", "b", "c", "d"][: 2 + k % 3], ["A", "B", "C", "D"][: 2 + k % 3], [(i, i) for i in range(1, 3 + k % 3)]) for k in range(9)]
    al = spark.createDataFrame(rows, "pair_id string, src_tok array<string>, tgt_tok array<string>, links array<struct<i:int,j:int>>")
    got = D.phrase_table(al)
    want = {(r.s, r.t): (r.lex_tgs, r.lex_sgt) for r in T.lexical_weights(T.extract(al), T.lexicon(al)).collect()}
    assert {(r.s, r.t): (r.lex_tgs, r.lex_sgt) for r in got.collect()} == {k: pytest.approx(v) for k, v in want.items()}
    # the links inside of a phrase are not grouped by any more
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert not any("inner#" in x for x in plan.split("\n") if "Aggregate" in x)


def toy_system(spark):
    rng, rows = random.Random(3), []
    for k in range(80):
        src = [rng.choice("abcdef") for _ in range(rng.randint(2, 7))]
        rows.append((str(k), src, [rng.choice((w.upper(), w.upper() + "x")) for w in src], [(i, i) for i in range(1, len(src) + 1)]))
    bt = spark.createDataFrame(rows, "pair_id string, src_tok array<string>, tgt_tok array<string>, links array<struct<i:int,j:int>>")
    dev = bt.filter("pair_id < '3'").select(F.col("pair_id").alias("sent_id"), F.col("src_tok").alias("src"), F.col("tgt_tok").alias("ref"))
    return bt, dev


def test_language_model_is_asked_by_blocks(spark, monkeypatch):
    bt, dev = toy_system(spark)
    monkeypatch.setattr(D, "SENTENCES", 3)
    monkeypatch.setattr(D, "LM_LIMIT", 1)  # nothing goes to the driver
    s = D.train("toy", [bt])
    monkeypatch.undo()
    sent = dev.select("sent_id", "src").union(spark.createDataFrame([("no", ["zz", "a"]), ("none", [])], "sent_id string, src array<string>"))
    plain = D.System("plain", s.table, D.lm_tables(D.language_model(bt)))
    for how in ({"nbest": 1, "distortion": 0}, {"nbest": 5, "distortion": 2, "beam": 15}):
        a, b = ({(r.sent_id, r.rank): (r.hyp, r.feats, r.score) for r in x.translate(sent, **how).collect()} for x in (s, plain))
        assert set(a) == set(b) and len(a) >= sent.count() and all(a[k] == b[k] for k in a)


def test_line_searches_on_the_cluster_equal_the_plain_one(spark, monkeypatch):
    monkeypatch.setattr(D, "LISTED", 10)
    rng = np.random.default_rng(8)
    words, rows, plain = "a b c d e f".split(), [], []
    for k in range(25):
        ref, pool = [str(x) for x in rng.permutation(words)], {}
        for rnd in range(2):
            for rank in range(4):
                hyp, feats = [str(x) for x in rng.permutation(words)[: rng.integers(1, 7)]], rng.normal(size=9).tolist()
                rows.append((f"{k:02}", rnd, rank, hyp, feats, ref))
                pool[tuple(hyp)] = feats  # the last features count
        plain.append((np.array(list(pool.values())), np.array([D.statistics_of(h, ref) for h in pool])))
    df = spark.createDataFrame(rows, "sent_id string, round int, rank int, hyp array<string>, feats array<double>, ref array<string>")
    lists = df.repartition(3, "sent_id").sortWithinPartitions("sent_id", "round", "rank").select("sent_id", "hyp", "feats", "ref").mapInArrow(D._lists, "size binary, feats binary, stats binary")
    points = [np.array(D.START), rng.normal(size=9)]
    for w, found in zip(points, D.line_searches(lists, points), strict=True):
        for c, (step, score) in enumerate(found):
            assert (step, score) == pytest.approx(D.line_search(plain, w, np.eye(9)[c]))


def test_mert_keeps_lists_on_the_cluster(spark, monkeypatch):
    bt, dev = toy_system(spark)
    s = D.train("toy", [bt])
    got, collect = [], type(dev).collect
    monkeypatch.setattr(type(dev), "collect", lambda self: got.append((self.columns, out := collect(self))) or out)
    tuned, trace = D.mert(s, dev, outer=2, restarts=1, nbest=4, distortion=1, beam=8)
    assert got and all(c == ["line", "step", "score"] and len(rows) <= 18 for c, rows in got)
    monkeypatch.undo()
    # the weights found reach the BLEU of the trace on the first round's lists at least
    hyp = {r.sent_id: r.hyp for r in tuned.translate(dev.select("sent_id", "src"), distortion=1, beam=8).collect()}
    assert set(hyp) == {r.sent_id for r in dev.collect()} and all(0 <= x <= 100 for x in trace) and trace[-1] >= trace[0] - 1e-6 or len(trace) == 1


def test_phrase_table_in_one_pass_equals_the_joins(spark):
    bt, _ = toy_system(spark)
    counts = T.phrase_counts(T.extract(bt))
    want = T.good_turing(counts, "sgt").withColumnRenamed("p", "p_sgt").join(T.good_turing(counts, "tgs").select("s", "t", F.col("p").alias("p_tgs")), ["s", "t"]).join(T.weighted_phrases(bt, T.lexicon(bt)), ["s", "t"])
    a, b = ({(r.s, r.t): [r[c] for c in D.FEATURES[:4]] for r in df.collect()} for df in (D.phrase_table(bt), want))
    assert set(a) == set(b) and all(a[k] == pytest.approx(b[k], rel=1e-12) for k in a)
    assert {(r.s, r.t): r.cnt for r in T.weighted_counts(bt, T.lexicon(bt)).collect()} == {(r.s, r.t): r.cnt for r in counts.collect()}
    # phrases are extracted once
    plan = T.weighted_counts(bt, T.lexicon(bt))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("MapInArrow") == 1
