"""Queries of metrics, decoding, tuning and whole systems."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import scaled
from ..operators import corpus as C
from ..operators import decoding as D
from ..operators import metrics as X
from ..sources import kept, load, stage
from .catalog import PARTS, Catalog
from .catalog import scaled as sc
from .selection import STEP, ranked, staged
from .translation import bitext

Q = Catalog()

# BLEU of a known "system" on the in-domain cipher: the style-in cipher in source order, without reordering

PARTS["hr"] = (("b1",), "SELECT pair_id AS sent_id, list_transform(src_tok, lambda w: reverse(w)) AS hyp, tgt_tok AS ref FROM b1 WHERE domain = 'in' OR planted")
_G = "SELECT sent_id, {n} AS n, '{s}' AS side, array_to_string({c}[i:i + {n} - 1], ' ') AS g FROM (SELECT *, unnest(generate_series(1, len({c}) - {n} + 1)) AS i FROM hr)"
PARTS["bs"] = (("hr",), "SELECT sent_id, n, CAST(sum(least(h, r)) AS BIGINT) AS matched, CAST(sum(h) AS BIGINT) AS total, CAST(sum(r) AS BIGINT) AS ref_total FROM (SELECT sent_id, n, g, count(*) FILTER (side = 'h') AS h, count(*) FILTER (side = 'r') AS r FROM (" + " UNION ALL ".join(_G.format(n=n, s=s, c=c) for n in (1, 2, 3, 4) for s, c in (("h", "hyp"), ("r", "ref"))) + ") GROUP BY ALL) GROUP BY sent_id, n")


def _plain(spark, sf):
    b = bitext(spark, sf).filter("domain = 'in' or planted")
    return b.select(F.col("pair_id").alias("sent_id"), F.transform("src_tok", lambda w: F.reverse(w)).alias("hyp"), F.col("tgt_tok").alias("ref"))


@Q.add("bleu_stats", "SELECT * FROM bs", ("bs",))
def _(spark, sf):
    return X.bleu_statistics(_plain(spark, sf))


@Q.add("bleu_corpus", f"SELECT {sc('100 * exp(sum(ln(m / t)) / 4 + least(0, 1 - max(r) FILTER (n = 1) / max(t) FILTER (n = 1)))', '1e4')} AS bleu FROM (SELECT n, sum(matched) AS m, sum(total) AS t, sum(ref_total) AS r FROM bs GROUP BY n)", ("bs",))
def _(spark, sf):
    return X.bleu(X.bleu_statistics(_plain(spark, sf))).select(scaled("bleu", 1e4).alias("bleu"))


# the same against references in their own case: the plain cipher of lower-cased words misses every capital
PARTS["hrc"] = (("b1", "sent"), "SELECT pair_id AS sent_id, list_transform(src_tok, lambda w: reverse(w)) AS hyp, list_transform(place, lambda i: reverse(own[i])) AS ref FROM b1 JOIN (SELECT doc_id || ':' || line_no || ':' || sent_no AS pair_id, list_filter(string_split_regex(text, '[^\\p{L}\\p{N}]+'), lambda x: x <> '') AS own FROM sent WHERE lang = 'en') USING (pair_id) WHERE (domain = 'in' OR planted) AND len(own) = len(src_tok)")
PARTS["bsc"] = (("hrc",), PARTS["bs"][1].replace("FROM hr)", "FROM hrc)"))


@Q.add("bleu_cased", f"SELECT {sc('100 * exp(sum(ln(m / t)) / 4 + least(0, 1 - max(r) FILTER (n = 1) / max(t) FILTER (n = 1)))', '1e4')} AS bleu FROM (SELECT n, sum(matched) AS m, sum(total) AS t, sum(ref_total) AS r FROM bsc GROUP BY n)", ("bsc",))
def _(spark, sf):
    s = C.sentences(load(spark, sf, "documents", "doc_id", "text", "lang", "source").filter("lang = 'en'"))
    own = F.filter(F.split("text", r"[^\p{L}\p{N}]+"), lambda x: x != "")
    s = s.select(F.concat_ws(":", "doc_id", "line_no", "sent_no").alias("pair_id"), own.alias("own"))
    b = bitext(spark, sf).filter("domain = 'in' or planted").join(s, "pair_id").filter(F.size("own") == F.size("src_tok"))
    # a link (i, j) is its own inverse: the word at j comes from i
    ref = F.transform("links", lambda x: F.reverse(F.element_at("own", x["j"])))
    p = b.select(F.col("pair_id").alias("sent_id"), F.transform("src_tok", lambda w: F.reverse(w)).alias("hyp"), ref.alias("ref"))
    return X.bleu(X.bleu_statistics(p, lower=False)).select(scaled("bleu", 1e4).alias("bleu"))


@Q.add("bleu_sentence", f"SELECT sent_id, {sc('CASE WHEN h > 0 AND lp IS NOT NULL THEN 100 * exp(lp + least(0, 1 - r / h)) ELSE 0 END', '1e4')} AS bleu FROM (SELECT sent_id, CASE WHEN bool_or(matched = 0 AND n = 1) THEN NULL ELSE sum(ln((matched + CASE WHEN n > 1 THEN 1 ELSE 0 END) / (total + CASE WHEN n > 1 THEN 1 ELSE 0 END)) / 4) FILTER (n > 1 OR matched > 0) END AS lp, max(total) FILTER (n = 1) AS h, max(ref_total) FILTER (n = 1) AS r FROM bs GROUP BY sent_id)", ("bs",))
def _(spark, sf):
    return X.sentence_bleu(X.bleu_statistics(_plain(spark, sf))).select("sent_id", scaled("bleu", 1e4).alias("bleu"))


@Q.add("wer_words")
def _(spark, sf):
    return X.ter(_plain(spark, sf), shifts=False).select(scaled("ter", 1e4).alias("wer"), "edits")


@Q.add("ter")
def _(spark, sf):
    return X.ter(_plain(spark, sf)).select(scaled("ter", 1e4).alias("ter"), "edits")


@Q.add("meteor_exact")
def _(spark, sf):
    return X.meteor(_plain(spark, sf), stages=("exact",)).select(scaled("meteor", 1e4).alias("meteor"))


@Q.add("meteor_stem")
def _(spark, sf):
    return X.meteor(_plain(spark, sf)).select(scaled("meteor", 1e4).alias("meteor"))


# Three known "systems" on the in-domain cipher: in source order; in target order with the pool's endings; in target order with the domain's

_HYP = (
    ("in_domain", "list_transform(src_tok, lambda w: reverse(w))"),
    ("merged", "list_transform(place, lambda i: reverse(src_tok[i]) || CASE WHEN unicode(src_tok[i]) % 5 = 0 THEN 'o' ELSE '' END)"),
    ("mixed", "list_transform(place, lambda i: reverse(src_tok[i]))"),
)
PARTS["ih"] = (("b1",), " UNION ALL ".join(f"SELECT '{n} ' || pair_id AS sent_id, {h} AS hyp, tgt_tok AS ref FROM b1 WHERE domain = 'in'" for n, h in _HYP))
PARTS["ibs"] = (("ih",), PARTS["bs"][1].replace("FROM hr)", "FROM ih)"))
PARTS["ibleu"] = (("ibs",), "SELECT system, 'bleu' AS metric, 100 * exp(sum(ln(m / t)) / 4 + least(0, 1 - max(r) FILTER (n = 1) / max(t) FILTER (n = 1))) AS value FROM (SELECT split_part(sent_id, ' ', 1) AS system, n, sum(matched) AS m, sum(total) AS t, sum(ref_total) AS r FROM ibs GROUP BY 1, n) GROUP BY system")
PARTS["iper"] = (("ih",), "SELECT system, 'per' AS metric, 100 * sum(wrong) / sum(n) AS value FROM (SELECT split_part(sent_id, ' ', 1) AS system, len(list_filter(generate_series(1, len(ref)), lambda i: hyp[i] <> ref[i])) AS wrong, len(ref) AS n FROM ih) GROUP BY system")
PARTS["irep"] = (("ibleu", "iper"), "SELECT * FROM ibleu UNION ALL SELECT * FROM iper")
_GAIN = "CASE r.metric WHEN 'per' THEN b.value - r.value ELSE r.value - b.value END"


@Q.add("improvement_table", f"SELECT r.system, r.metric, {sc(_GAIN, '1e3')} AS gain, {sc('100 * ' + _GAIN + ' / b.value', '1e3')} AS gain_pct FROM irep r JOIN irep b ON b.system = 'in_domain' AND b.metric = r.metric WHERE r.system <> 'in_domain'", ("irep",))
def _(spark, sf):
    """Gains in BLEU and in the position error rate (words that differ from the reference's at their place) of known systems."""
    own = lambda w: F.reverse(w)
    pools = lambda w: F.concat(F.reverse(w), F.when(F.ascii(w) % 5 == 0, "o").otherwise(""))
    # a link (i, j) is its own inverse: the word at j comes from i
    placed = lambda f: F.transform("links", lambda x: f(F.element_at("src_tok", x["j"])))
    hyps = F.array(*(F.struct(F.lit(n).alias("system"), h.alias("hyp")) for n, h in (("in_domain", F.transform("src_tok", own)), ("merged", placed(pools)), ("mixed", placed(own)))))
    rows = bitext(spark, sf, "in").select("pair_id", F.col("tgt_tok").alias("ref"), F.explode(hyps).alias("h")).select("pair_id", "ref", "h.system", "h.hyp")
    stats = X.bleu_statistics(rows.withColumn("sent_id", F.concat_ws(" ", "system", "pair_id")), lower=False).withColumn("system", F.split("sent_id", " ")[0])
    wrong = F.size(F.filter(F.zip_with("hyp", "ref", lambda a, b: a != b), lambda x: x))
    per = rows.groupBy("system").agg((100 * F.sum(wrong) / F.sum(F.size("ref"))).alias("value"))
    one = lambda df, m: df.select("system", F.lit("in").alias("testset"), F.lit(m).alias("metric"), F.col("value"))
    r = one(X.bleu(stats, ["system"]).withColumnRenamed("bleu", "value"), "bleu").union(one(per, "per"))
    return X.improvement(r, "in_domain").select("system", "metric", scaled("gain", 1e3).alias("gain"), scaled("gain_pct", 1e3).alias("gain_pct"))


# Systems on the cipher bitext


def in_domain(b):
    """Training, tuning, curve and test parts of the in-domain bitext."""
    return b.filter("domain = 'in'").withColumn("split", C.split_of("split", {"tune": 10, "curve": 10, "test": 10}))


def corpora(spark, sf):
    """The parts of the in-domain bitext, the pool and the pool pairs selected by the cross-perplexity rank."""
    b = C.cipher_bitext(spark, sf)
    r = stage(ranked(spark, sf))
    n = int(r.count() * 0.1164)
    pool = b.filter("domain = 'pool'")
    return in_domain(b), pool, pool.join(r.filter(F.col("rank") <= n).select("pair_id"), "pair_id", "left_semi")


def held(ind, name):
    return ind.filter(F.col("split") == name).select(F.col("pair_id").alias("sent_id"), F.col("src_tok").alias("src"), F.col("tgt_tok").alias("ref"))


def evaluate(spark, system, sets):
    """Rows (system, testset, metric, value) for BLEU, METEOR and TER."""
    out = None
    for name, df in sets.items():
        hyp = stage(system.translate(df.select("sent_id", "src")).select("sent_id", "hyp").join(df.select("sent_id", "ref"), "sent_id"))
        parts = (("bleu", X.bleu(X.bleu_statistics(hyp)), "bleu"), ("meteor", X.meteor(hyp), "meteor"), ("ter", X.ter(hyp), "ter"))
        for metric, got, c in parts:
            one = got.select(F.lit(system.name).alias("system"), F.lit(name).alias("testset"), F.lit(metric).alias("metric"), F.col(c).alias("value"))
            out = one if out is None else out.union(one)
    return out


def _milli(report):
    return report.select("system", "testset", "metric", scaled("value", 1e3).alias("value_milli"))


@Q.add("t3_baselines")
def _(spark, sf):
    """In-domain and out-domain systems on the tuning and the curve set."""
    b = kept(bitext(spark, sf).select("pair_id", "domain", "src_tok", "tgt_tok"))
    ind, pool = in_domain(b), b.filter("domain = 'pool'")
    sets = {"batch1": held(ind, "tune"), "batch2": held(ind, "curve")}
    a = D.train("in_domain", [kept(D.aligned(ind.filter("split = 'train'")))])
    b = D.train("out_domain", [kept(D.aligned(pool))])
    return _milli(evaluate(spark, a, sets).union(evaluate(spark, b, sets)))


@Q.add("t4_systems")
def _(spark, sf):
    """In-domain, merged and interpolated systems on the test set; the last has weights fitted on the tuning set and protects URLs."""
    ind, _, sel = corpora(spark, sf)
    test = {"test": held(ind, "test")}
    parts = [stage(D.aligned(ind.filter("split = 'train'"))), stage(D.aligned(sel))]
    dev = stage(D.aligned(ind.filter("split = 'tune'")))
    systems = [D.train("in_domain", parts[:1]), D.train("merged", parts), D.train("mixed", parts, "mix", protect=True, dev=dev)]
    out = None
    for s in systems:
        one = evaluate(spark, s, test)
        out = one if out is None else out.union(one)
    return _milli(out)


@Q.add("t4_mixture_weights")
def _(spark, sf):
    """The interpolated system's weights of the in-domain models, fitted on the tuning set: the table's features and the language model."""
    ind, _, sel = corpora(spark, sf)
    gold = ["pair_id", "src_tok", "tgt_tok", "links"]
    parts = [ind.filter("split = 'train'").select(*gold), sel.select(*gold)]
    s = D.train("mixed", parts, "mix", dev=ind.filter("split = 'tune'").select(*gold))
    return spark.createDataFrame(sorted(s.mixture.items()), "model string, lam double").select("model", scaled("lam").alias("lam_ppm"))


def _small(spark, sf):
    """A system from the gold links of the in-domain training part."""
    ind = in_domain(kept(bitext(spark, sf, "in").select("pair_id", "domain", "src_tok", "tgt_tok", "links")))
    return ind, D.train("gold", [ind.filter("split = 'train'").select("pair_id", "src_tok", "tgt_tok", "links")])


@Q.add("decode_monotone")
def _(spark, sf):
    ind, s = _small(spark, sf)
    return s.translate(held(ind, "test").select("sent_id", "src"), distortion=0).select("sent_id", F.array_join("hyp", " ").alias("hyp"))


@Q.add("nbest")
def _(spark, sf):
    ind, s = _small(spark, sf)
    return s.translate(held(ind, "test").select("sent_id", "src"), nbest=5, distortion=2, beam=20).select("sent_id", "rank", F.array_join("hyp", " ").alias("hyp"))


@Q.add("mert_trace")
def _(spark, sf):
    ind, s = _small(spark, sf)
    tuned, trace = D.mert(s, held(ind, "tune"), outer=2, restarts=1, nbest=10, distortion=2, beam=15)
    rows = [(i, float(x)) for i, x in enumerate(trace, 1)]
    return spark.createDataFrame(rows, "round int, bleu double").select("round", scaled("bleu", 1e3).alias("bleu_milli"))


@Q.add("curve_bleu")
def _(spark, sf):
    """BLEU on the curve set with the first 0, 1, 2.. batches of the whole ranking, until it has fallen twice in a row."""
    from ..operators import selection as S

    b = kept(bitext(spark, sf).select("pair_id", "domain", "src_tok", "tgt_tok", "links"))
    ind, pool = in_domain(b), b.filter("domain = 'pool'")
    gold = ["pair_id", "src_tok", "tgt_tok", "links"]
    base, dev = ind.filter("split = 'train'").select(*gold), held(ind, "curve")
    r, n = staged(spark, sf)
    size = S.share_of(n, STEP, True)
    order = kept(pool.join(S.batches(r, size).select("pair_id", "batch"), "pair_id").select(*gold, "batch"))

    def score(b):
        parts = [base] + ([order.filter(F.col("batch") <= b).select(*gold)] if b else [])
        s = D.train(f"b{b}", parts)
        hyp = stage(s.translate(dev.select("sent_id", "src"), distortion=1, beam=10).select("sent_id", "hyp").join(dev.select("sent_id", "ref"), "sent_id"))
        return X.bleu(X.bleu_statistics(hyp)).first().bleu

    trace, best = S.run_curve(score, -(-n // size))
    return spark.createDataFrame([(b, v, b == best) for b, v in trace], "step int, bleu double, best boolean").select("step", scaled("bleu", 1e3).alias("bleu_milli"), "best")


@Q.add("bootstrap_bleu")
def _(spark, sf):
    """Interval of the BLEU gain of the reordered over the plain cipher."""
    p = _plain(spark, sf)
    a, b = X.bleu_statistics(p), X.bleu_statistics(p.withColumn("hyp", F.col("ref")))
    return X.bootstrap(a, b, 50).select(*(scaled(c, 1e3).alias(c) for c in ("low", "median", "high", "b_better")))


@Q.add("url_decoding")
def _(spark, sf):
    """Sentences with a masked URL through the decoder: the URL comes back unchanged."""
    from ..functions import URL_MARK, mask_urls, unmask_urls, urls

    _, s = _small(spark, sf)
    s.protect = (URL_MARK,)
    p = load(spark, sf, "pages", "page_id", "url").withColumn("text", F.concat(F.lit("the "), "url", F.lit(" of")))
    out = s.translate(p.select(F.col("page_id").cast("string").alias("sent_id"), F.split(mask_urls("text"), " ").alias("src")), distortion=0)
    met = out.join(p.select(F.col("page_id").cast("string").alias("sent_id"), "url", urls("text").alias("found")), "sent_id")
    return met.select("sent_id", "url", F.contains(unmask_urls(F.array_join("hyp", " "), "found"), F.col("url")).alias("kept"))
