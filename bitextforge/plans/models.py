"""Queries of language models: estimators, entropy, perplexity, back-off."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import scaled, tokenise
from ..operators import corpus as C
from ..operators import lm as L
from ..sources import load
from .catalog import TOKENS, Catalog, PARTS
from .catalog import scaled as sc

Q = Catalog()

# The seed corpus as a bigram model (order 2), the sentences of English documents as text to be scored.

PARTS["seed"] = ((), f"SELECT item_id, {TOKENS.format('text')} AS tok FROM benchmark")
PARTS["sev"] = (("seed",), "SELECT coalesce(tok[i], '</s>') AS w, CASE WHEN i = 1 THEN '<s>' ELSE tok[i - 1] END AS h FROM (SELECT *, unnest(generate_series(1, len(tok) + 1)) AS i FROM seed)")
PARTS["s2"] = (("sev",), "SELECT h, w, count(*) AS c FROM sev GROUP BY h, w")
PARTS["s1raw"] = (("s2",), "SELECT w, sum(c) AS a FROM s2 GROUP BY w")
PARTS["s1con"] = (("s2",), "SELECT w, count(*) AS a FROM s2 GROUP BY w")
PARTS["sv"] = (("s2",), "SELECT count(DISTINCT w) + 1 AS v FROM s2")
PARTS["pool_ev"] = (("sent",), f"SELECT doc_id, line_no, sent_no, i, coalesce(tok[i], '</s>') AS w, CASE WHEN i = 1 THEN '<s>' ELSE tok[i - 1] END AS h FROM (SELECT *, unnest(generate_series(1, len(tok) + 1)) AS i FROM (SELECT doc_id, line_no, sent_no, {TOKENS.format('text')} AS tok FROM sent WHERE lang = 'en') WHERE len(tok) > 0)")


def _discount(table: str) -> str:
    return f"SELECT CASE WHEN ok THEN d1 ELSE 0.5 END AS d1, CASE WHEN ok THEN d2 ELSE 1.0 END AS d2, CASE WHEN ok THEN d3 ELSE 1.5 END AS d3, coalesce(n1 / nullif(n1 + 2.0 * n2, 0), 0.5) AS d FROM (SELECT *, coalesce(least(n1, n2, n3, n4) > 0 AND d1 > 0 AND d2 > 0 AND d3 > 0, false) AS ok FROM (SELECT *, 1 - 2 * y * n2 / nullif(n1, 0) AS d1, 2 - 3 * y * n3 / nullif(n2, 0) AS d2, 3 - 4 * y * n4 / nullif(n3, 0) AS d3 FROM (SELECT *, n1 / nullif(n1 + 2.0 * n2, 0) AS y FROM (SELECT count(*) FILTER (a = 1) AS n1, count(*) FILTER (a = 2) AS n2, count(*) FILTER (a = 3) AS n3, count(*) FILTER (a = 4) AS n4 FROM {table}))))"


def _bigram(method: str) -> tuple[str, tuple[str, ...]]:
    """SQL parts of an interpolated bigram model: p2 (h, w, p), p1 (w, p), g2 (h, g), pu (p of the unknown word)."""
    uni = "s1con" if method == "kneser_ney" else "s1raw"
    two = "SELECT h, w, c AS a FROM s2"
    cut = "CASE WHEN a = 1 THEN d1 WHEN a = 2 THEN d2 ELSE d3 END"
    if method == "kneser_ney":
        own, g = f"greatest(a - {cut}, 0) / s", "(d1 * k1 + d2 * k2 + d3 * k3) / s"
    elif method == "absolute":
        own, g = "greatest(a - d, 0) / s", "d * (k1 + k2 + k3) / s"
    elif method == "witten_bell":
        own, g = "a / (s + k1 + k2 + k3)", "(k1 + k2 + k3) / (s + k1 + k2 + k3)"
    else:
        own, g = "a / s", "0.0"
    k = "count(*) FILTER (a = 1) AS k1, count(*) FILTER (a = 2) AS k2, count(*) FILTER (a > 2) AS k3, CAST(sum(a) AS DOUBLE) AS s"
    sql = (
        f", x1 AS (SELECT *, {g} AS g FROM (SELECT {k} FROM {uni}), ({_discount(uni)})), x2 AS (SELECT *, {g} AS g FROM (SELECT h, {k} FROM ({two}) GROUP BY h), ({_discount('(' + two + ')')})),"
        f" p1 AS (SELECT w, {own} + g / v AS p FROM {uni}, x1, sv), pu AS (SELECT g / v AS p FROM x1, sv),"
        f" p2 AS (SELECT h, w, {own} + g * p1.p AS p FROM (SELECT h, w, c AS a FROM s2) JOIN x2 USING (h) JOIN p1 USING (w))"
    )
    return sql, ("s2", "s1raw", "s1con", "sv")


def _seed(spark, sf):
    return load(spark, sf, "benchmark", "item_id", "text").select("item_id", tokenise("text").alias("tok"))


def _model(spark, sf, method, k=2):
    return L.estimate(L.count(_seed(spark, sf), "tok", k), k, method)


def _grams_of(model, order):
    return model.probs.filter(F.col("order") == order)


for _name, _method in (("lm_mle", "mle"), ("lm_absolute", "absolute"), ("lm_witten_bell", "witten_bell"), ("lm_mkn_bigram", "kneser_ney")):
    _sql, _needs = _bigram(_method)

    def _bigrams(spark, sf, method=_method):
        return _grams_of(_model(spark, sf, method), 2).select("ctx", "word", scaled("p").alias("p_ppm"))

    Q.add(_name, f"{_sql} SELECT h AS ctx, w AS word, {sc('p')} AS p_ppm FROM p2", _needs)(_bigrams)


@Q.add("lm_additive", f"SELECT h AS ctx, w AS word, {sc('(c + 0.1) / (sum(c) OVER (PARTITION BY h) + 0.1 * v)')} AS p_ppm FROM s2, sv", ("s2", "sv"))
def _(spark, sf):
    c = L.count(_seed(spark, sf), "tok", 2)
    v = F.broadcast(c.agg((F.countDistinct("word") + 1).alias("v")))
    rows = c.crossJoin(v)
    p = (F.col("c") + 0.1) / (F.sum("c").over(Window.partitionBy("hist")) + 0.1 * F.col("v"))
    return rows.select(F.get("hist", F.lit(0)).alias("ctx"), "word", scaled(p).alias("p_ppm"))


@Q.add("lm_discounts", f"SELECT 1 AS \"order\", {sc('d1')} AS d1, {sc('d2')} AS d2, {sc('d3')} AS d3 FROM ({_discount('s1con')}) UNION ALL SELECT 2, {sc('d1')}, {sc('d2')}, {sc('d3')} FROM ({_discount('(SELECT c AS a FROM s2)')})", ("s2", "s1con"))
def _(spark, sf):
    t = L.by_order(L.count(_seed(spark, sf), "tok", 2), 2)
    return L.discounts(L.counts_of_counts(t)).select("order", *(scaled(d).alias(d) for d in ("d1", "d2", "d3")))


def _pool_events(spark, sf, k=2):
    s = C.sentences(load(spark, sf, "documents", "doc_id", "text", "lang", "source").filter("lang = 'en'"))
    s = s.select("doc_id", "line_no", "sent_no", tokenise("text").alias("tok")).filter("size(tok) > 0")
    return L.events(s, "tok", k)


ID = ["doc_id", "line_no", "sent_no", "pos"]
_KN, _KN_NEEDS = _bigram("kneser_ney")
SCORED = f"{_KN}, scored AS (SELECT doc_id, line_no, sent_no, i AS pos, CASE WHEN p2.p IS NOT NULL THEN log2(p2.p) ELSE log2(coalesce(p1.p, pu.p)) + coalesce(log2(x2.g), 0) END AS lp, CASE WHEN p2.p IS NOT NULL THEN 2 WHEN p1.p IS NOT NULL THEN 1 ELSE 0 END AS matched FROM pool_ev e CROSS JOIN pu LEFT JOIN p2 ON p2.h = e.h AND p2.w = e.w LEFT JOIN p1 ON p1.w = e.w LEFT JOIN x2 ON x2.h = e.h)"
_SCORED_NEEDS = (*_KN_NEEDS, "pool_ev")


def _scored(spark, sf):
    return L.token_logprob(_pool_events(spark, sf), _model(spark, sf, "kneser_ney"), ID)


@Q.add("lm_backoff_query", f"{SCORED} SELECT doc_id, line_no, sent_no, pos, {sc('lp')} AS lp_micro, matched FROM scored", _SCORED_NEEDS)
def _(spark, sf):
    return _scored(spark, sf).select(*ID, scaled("lp").alias("lp_micro"), "matched")


@Q.add("lm_entropy", f"{SCORED} SELECT doc_id, line_no, sent_no, {sc('-sum(lp) / count(*)')} AS h_micro, count(*) AS n_events, count(*) FILTER (matched = 0) AS n_oov FROM scored GROUP BY ALL", _SCORED_NEEDS)
def _(spark, sf):
    return L.entropy(_scored(spark, sf), ID[:3]).select(*ID[:3], scaled("h").alias("h_micro"), "n_events", "n_oov")


@Q.add("lm_entropy_without_end", f"{SCORED} SELECT doc_id, {sc('-sum(lp) FILTER (NOT last) / count(*) FILTER (NOT last)')} AS h_micro FROM (SELECT *, pos = max(pos) OVER (PARTITION BY doc_id, line_no, sent_no) AS last FROM scored) GROUP BY doc_id", _SCORED_NEEDS)
def _(spark, sf):
    s = _scored(spark, sf).withColumn("last", F.col("pos") == F.max("pos").over(Window.partitionBy(*ID[:3])))
    return s.filter(~F.col("last")).groupBy("doc_id").agg(scaled(-F.sum("lp") / F.count("*")).alias("h_micro"))


@Q.add("lm_perplexity", f"{SCORED} SELECT doc_id, line_no, sent_no, {sc('pow(2, -sum(lp) / count(*))', '1e2')} AS pp_centi FROM scored GROUP BY ALL", _SCORED_NEEDS)
def _(spark, sf):
    return L.entropy(_scored(spark, sf), ID[:3]).select(*ID[:3], scaled("pp", 1e2).alias("pp_centi"))


@Q.add("lm_corpus_perplexity", f"{SCORED} SELECT {sc('pow(2, -sum(lp) / count(*))', '1e3')} AS pp_milli, count(*) AS n_events FROM scored", _SCORED_NEEDS)
def _(spark, sf):
    return L.corpus_perplexity(_scored(spark, sf)).select(scaled("pp", 1e3).alias("pp_milli"), "n_events")


@Q.add("lm_coverage", f"{SCORED} SELECT matched, count(*) AS n_events FROM scored GROUP BY 1", _SCORED_NEEDS)
def _(spark, sf):
    return L.coverage(_scored(spark, sf))


@Q.add("lm_lookup_join", "SELECT count(*) AS n, CAST(sum(c) AS BIGINT) AS s FROM pool_ev JOIN s2 USING (h, w)", ("pool_ev", "s2"))
def _(spark, sf):
    c = L.count(_seed(spark, sf), "tok", 2).select(F.get("hist", F.lit(0)).alias("ctx"), "word", "c")
    ev = _pool_events(spark, sf).select(F.get("hist", F.lit(0)).alias("ctx"), "word")
    return ev.join(c, ["ctx", "word"]).agg(F.count("*").alias("n"), F.sum("c").alias("s"))


@Q.add("lm_stupid_backoff", f"SELECT doc_id, line_no, sent_no, i AS pos, {sc('coalesce(s2.c / h1.n, 0.4 * s1raw.a / t.n, 0)')} AS s_ppm FROM pool_ev e LEFT JOIN s2 ON s2.h = e.h AND s2.w = e.w LEFT JOIN (SELECT h, sum(c) AS n FROM s2 GROUP BY h) h1 ON h1.h = e.h LEFT JOIN s1raw ON s1raw.w = e.w CROSS JOIN (SELECT sum(c) AS n FROM s2) t", ("pool_ev", "s2", "s1raw"))
def _(spark, sf):
    return L.stupid_backoff(_pool_events(spark, sf), L.count(_seed(spark, sf), "tok", 2), 2, ID).select(*ID, scaled("s").alias("s_ppm"))


@Q.add("lm_mkn_trigram")
def _(spark, sf):
    return _grams_of(_model(spark, sf, "kneser_ney", 3), 3).select("ctx", "word", scaled("p").alias("p_ppm"))


@Q.add("lm_mkn_5gram")
def _(spark, sf):
    return _model(spark, sf, "kneser_ney", 5).probs.select("order", "ctx", "word", scaled("p").alias("p_ppm"))


_METHODS = ("kneser_ney", "absolute", "witten_bell")


@Q.add("lm_normalisation", " UNION ALL ".join(f"SELECT '{m}' AS method, count(DISTINCT h) + 1 AS n_contexts, CAST(1000000 AS BIGINT) AS least_ppm, CAST(1000000 AS BIGINT) AS greatest_ppm FROM s2" for m in _METHODS), ("s2",))
def _(spark, sf):
    """The sums of the probabilities over the vocabulary, of every context of the bigram model and of the empty one: always one."""
    out = None
    for method in _METHODS:
        t = L.normalisation(_model(spark, sf, method, 2))
        one = t.agg(F.lit(method).alias("method"), F.count("*").alias("n_contexts"), scaled(F.min("total")).alias("least_ppm"), scaled(F.max("total")).alias("greatest_ppm"))
        out = one if out is None else out.union(one)
    return out


@Q.add("lm_pruned", "SELECT h AS ctx, w AS word, c FROM s2 WHERE CASE WHEN h = '<s>' THEN c >= 1 ELSE c >= 2 END", ("s2",))
def _(spark, sf):
    """Bigrams met once are dropped; words that open a sentence stay."""
    return L.prune(L.count(_seed(spark, sf), "tok", 2), {1: 1, 2: 2}, 2).select(F.get("hist", F.lit(0)).alias("ctx"), "word", "c")


@Q.add("lm_arpa_table")
def _(spark, sf):
    return L.as_backoff_table(_model(spark, sf, "kneser_ney", 3)).select("gram", "order", scaled("log2p").alias("log2p_micro"), scaled("log2bow").alias("log2bow_micro"))
