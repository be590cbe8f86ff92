"""Queries of data selection, learning curves and interpolation."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import scaled, tokenise
from ..operators import corpus as C
from ..operators import lm as L
from ..operators import mixture as M
from ..operators import selection as S
from ..operators.lmblocks import kneser_ney_entropy
from ..sources import load, stage
from .catalog import BUCKET, PARTS, Catalog
from .catalog import scaled as sc

Q = Catalog()
#: Steps of the learning curve and the part selected by it, in ten-thousandths of the pool (fixed values: 100,000 and 400,000 of 3,435,372 pairs).
STEP, SELECTED = 291, 1164
SIZE_SQL = f"(SELECT greatest(1, ({STEP} * count(*) + 9999) // 10000) FROM ranked)"
N_SQL = f"(SELECT {SELECTED} * count(*) // 10000 FROM ranked)"


def pool_scores(spark, sf):
    """Entropies of every pool pair under the four additive bigram models of the cipher bitext."""
    b = C.cipher_bitext(spark, sf).select("pair_id", "domain", "planted", "src_tok", "tgt_tok")
    return L.dual_entropy(b, b.filter("domain = 'pool'"), ["pair_id", "planted"])


def _sql(kind, sides, absolute):
    one = lambda s: f"h_in_{s} - h_out_{s}" if kind == "entropy" else f"pow(2, h_in_{s}) - pow(2, h_out_{s})"
    return " + ".join(f"abs({one(s)})" if absolute else f"({one(s)})" for s in sides)


SQL = {
    "entropy_in": "h_in_src",
    "mono_ced_src": _sql("entropy", ("src",), False),
    "mono_ced_tgt": _sql("entropy", ("tgt",), False),
    "bi_ced": _sql("entropy", ("src", "tgt"), False),
    "bi_ced_abs": _sql("entropy", ("src", "tgt"), True),
    "bi_cpd": _sql("perplexity", ("src", "tgt"), True),
    "bi_cpd_signed": _sql("perplexity", ("src", "tgt"), False),
    "bi_cpd_one_side": _sql("perplexity", ("src",), True),
}
for _name, _expr in SQL.items():

    def _score(spark, sf, name=_name):
        return pool_scores(spark, sf).select("pair_id", scaled(S.CRITERIA[name](), 1e3).alias("score_milli"))

    Q.add(f"sel_{_name}", f"SELECT pair_id, {sc(_expr, '1e3')} AS score_milli FROM scores", ("scores",))(_score)


@Q.add("lm_dual_entropy", f"SELECT pair_id, {', '.join(sc(c) + ' AS ' + c for c in ('h_in_src', 'h_out_src', 'h_in_tgt', 'h_out_tgt'))}, n_src, n_tgt FROM scores", ("scores",))
def _(spark, sf):
    return pool_scores(spark, sf).select("pair_id", *(scaled(c).alias(c) for c in ("h_in_src", "h_out_src", "h_in_tgt", "h_out_tgt")), "n_src", "n_tgt")


@Q.add("sel_bi_cpd_kn")
def _(spark, sf):
    """The bilingual cross-perplexity difference under 5-gram modified Kneser-Ney models of both domains and sides."""
    b = C.cipher_bitext(spark, sf).select("pair_id", "domain", "planted", "src_tok", "tgt_tok")
    s = kneser_ney_entropy(b, F.col("domain") == "pool", ["pair_id"], 5)
    if s is None:
        s = L.backoff_entropy(b, b.filter("domain = 'pool'"), ["pair_id"], 5)
    return s.select("pair_id", scaled(S.CRITERIA["bi_cpd"](), 1e3).alias("score_milli"))


@Q.add("sel_random", "SELECT pair_id, md5('select:' || pair_id) AS k FROM b1 WHERE domain = 'pool'", ("b1",))
def _(spark, sf):
    return C.cipher_bitext(spark, sf).filter("domain = 'pool'").select("pair_id", S.random_order().alias("k"))


def scored(spark, sf, name="bi_cpd"):
    return pool_scores(spark, sf).select("pair_id", "planted", S.CRITERIA[name]().alias("score"))


def ranked(spark, sf, name="bi_cpd", direction="asc"):
    return S.rank(scored(spark, sf, name), "score", direction).select("pair_id", "planted", "score_milli", "rank")


@Q.add("sel_rank", "SELECT * FROM ranked", ("ranked",))
def _(spark, sf):
    return ranked(spark, sf)


@Q.add("sel_rank_descending", "SELECT pair_id, score_milli, row_number() OVER (ORDER BY score_milli DESC, pair_id) AS rank FROM cpd", ("cpd",))
def _(spark, sf):
    return ranked(spark, sf, direction="desc").select("pair_id", "score_milli", "rank")


def staged(spark, sf, **how):
    """The ranking, written once, and its length."""
    r = stage(ranked(spark, sf, **how))
    return r, r.count()


@Q.add("sel_batches", f"SELECT CAST(ceil(rank / z) AS BIGINT) AS batch, count(*) AS n, count(*) FILTER (planted) AS planted FROM ranked, (SELECT {SIZE_SQL} AS z) GROUP BY 1", ("ranked",))
def _(spark, sf):
    r, n = staged(spark, sf)
    return S.batches(r, S.share_of(n, STEP, True)).groupBy("batch").agg(F.count("*").alias("n"), F.count_if(F.col("planted")).alias("planted"))


@Q.add("rank_to_batch_range", "SELECT lo, hi, count(*) AS n FROM ranked JOIN (SELECT i * 1000 + 1 AS lo, (i + 1) * 1000 AS hi FROM (SELECT unnest(generate_series(0, (SELECT max(rank) FROM ranked) // 1000)) AS i)) ON rank BETWEEN lo AND hi GROUP BY ALL", ("ranked",))
def _(spark, sf):
    # the interval's number is an equality key, so no pair meets more than one interval
    r = ranked(spark, sf).withColumn("i", F.floor((F.col("rank") - 1) / 1000))
    return r.groupBy((F.col("i") * 1000 + 1).cast("long").alias("lo"), ((F.col("i") + 1) * 1000).cast("long").alias("hi")).agg(F.count("*").alias("n"))


@Q.add("sel_topk", "SELECT pair_id, score_milli FROM ranked WHERE rank <= 100", ("ranked",))
def _(spark, sf):
    s = scored(spark, sf).withColumn("score_milli", scaled("score", 1e3))
    return S.top(s, 100).select("pair_id", "score_milli")


@Q.add("sel_topk_per_source", "SELECT doc, pair_id, r FROM (SELECT doc, pair_id, row_number() OVER (PARTITION BY doc ORDER BY score_milli, pair_id) AS r FROM (SELECT *, split_part(pair_id, ':', 1) AS doc FROM cpd)) WHERE r <= 2", ("cpd",))
def _(spark, sf):
    s = scored(spark, sf).withColumn("score_milli", scaled("score", 1e3)).withColumn("doc", F.split("pair_id", ":")[0])
    r = F.row_number().over(Window.partitionBy("doc").orderBy("score_milli", "pair_id")).cast("long")
    return s.select("doc", "pair_id", r.alias("r")).filter("r <= 2")


@Q.add("sel_top_fraction", "SELECT pair_id FROM ranked WHERE rank <= (SELECT CAST(floor(0.1164 * count(*)) AS BIGINT) FROM ranked)", ("ranked",))
def _(spark, sf):
    r = ranked(spark, sf)
    n = F.broadcast(r.agg(F.floor(0.1164 * F.count("*")).alias("n_top")))
    return r.crossJoin(n).filter("rank <= n_top").select("pair_id")


@Q.add("sel_precision_at_n", f"SELECT n, count(*) FILTER (rank <= n AND planted) AS hits, count(*) FILTER (planted) AS planted, {sc('count(*) FILTER (rank <= n AND planted) / CAST(n AS DOUBLE)')} AS precision_ppm, {sc('count(*) FILTER (rank <= n AND planted) / CAST(count(*) FILTER (planted) AS DOUBLE)')} AS recall_ppm FROM ranked, (SELECT CAST({N_SQL} AS BIGINT) AS n) GROUP BY n", ("ranked",))
def _(spark, sf):
    r, n = staged(spark, sf)
    return S.precision_recall(r, S.share_of(n, SELECTED))


@Q.add("sel_average_precision", f"SELECT {sc('avg(hit / CAST(rank AS DOUBLE))')} AS average_precision_ppm FROM (SELECT rank, row_number() OVER (ORDER BY rank) AS hit FROM ranked WHERE planted)", ("ranked",))
def _(spark, sf):
    return S.average_precision(ranked(spark, sf)).select(scaled("average_precision").alias("average_precision_ppm"))


@Q.add("sel_below", "SELECT pair_id, score_milli FROM cpd WHERE score_milli < 2000000", ("cpd",))
def _(spark, sf):
    return S.below(scored(spark, sf), 2000.0).select("pair_id", "score_milli")


@Q.add("sel_criteria_auc", " UNION ALL ".join(f"SELECT '{n}' AS criterion, {sc('1 - (sum(rank) FILTER (planted) - p * (p + 1) / 2.0) / (CAST(p AS DOUBLE) * (n - p))')} AS auc_ppm FROM (SELECT planted, row_number() OVER (ORDER BY {sc(e, '1e3')}, pair_id) AS rank, count(*) FILTER (planted) OVER () AS p, count(*) OVER () AS n FROM scores) GROUP BY p, n" for n, e in SQL.items()), ("scores",))
def _(spark, sf):
    """How well each criterion ranks the planted pairs first: one scoring, one ranking per criterion."""
    s, out = stage(pool_scores(spark, sf)), None
    for name, c in S.CRITERIA.items():
        one = S.area_under_curve(S.rank(s.withColumn("score", c()))).select(F.lit(name).alias("criterion"), scaled("auc").alias("auc_ppm"))
        out = one if out is None else out.union(one)
    return out


@Q.add("recall_curve", "SELECT batch, CAST(sum(n) OVER (ORDER BY batch) AS BIGINT) AS n_pairs, CAST(sum(h) OVER (ORDER BY batch) AS BIGINT) AS hits FROM (SELECT CAST(ceil(rank / z) AS BIGINT) AS batch, count(*) AS n, count(*) FILTER (planted) AS h FROM ranked, (SELECT " + SIZE_SQL + " AS z) GROUP BY 1)", ("ranked",))
def _(spark, sf):
    r, n = staged(spark, sf)
    return S.recall_at(r, S.share_of(n, STEP, True))


@Q.add("sel_overlap", f"SELECT {sc('corr(a.rank, b.r2)')} AS spearman_ppm, count(*) FILTER (a.rank <= n AND b.r2 <= n) AS \"both\", {sc('count(*) FILTER (a.rank <= n AND b.r2 <= n) / CAST(2 * n - count(*) FILTER (a.rank <= n AND b.r2 <= n) AS DOUBLE)')} AS jaccard_ppm FROM ranked a JOIN (SELECT pair_id, row_number() OVER (ORDER BY {sc(SQL['bi_ced'], '1e3')}, pair_id) AS r2 FROM scores) b USING (pair_id), (SELECT {N_SQL} AS n) GROUP BY n", ("ranked",))
def _(spark, sf):
    s = stage(pool_scores(spark, sf))
    a, b = (stage(S.rank(s.withColumn("score", S.CRITERIA[c]()))) for c in ("bi_cpd", "bi_ced"))
    return S.overlap(a, b, S.share_of(a.count(), SELECTED))


@Q.add("score_quantiles", "SELECT min(score_milli) AS lo, CAST(quantile_disc(score_milli, 0.5) AS BIGINT) AS mid, max(score_milli) AS hi FROM cpd", ("cpd",))
def _(spark, sf):
    r, n = staged(spark, sf)
    # the middle is the pair of the middle rank: no task holds all values
    mid = r.filter(F.col("rank") == (n + 1) // 2).select(F.col("score_milli").alias("mid"))
    return r.agg(F.min("score_milli").alias("lo"), F.max("score_milli").alias("hi")).crossJoin(F.broadcast(mid)).select("lo", "mid", "hi")


@Q.add("sel_mono_corpus", f"SELECT pair_id, {sc(SQL['mono_ced_tgt'], '1e3')} AS score_milli FROM scores WHERE h_in_tgt < h_out_tgt", ("scores",))
def _(spark, sf):
    """Target-side selection for a language model: sentences nearer to the domain than to the pool."""
    return pool_scores(spark, sf).filter("h_in_tgt < h_out_tgt").select("pair_id", scaled(S.CRITERIA["mono_ced_tgt"](), 1e3).alias("score_milli"))


# Learning curves

PARTS["ind"] = (("b1",), f"SELECT *, {BUCKET.format(chr(39) + 'split:' + chr(39) + ' || pair_id')} AS sb FROM b1 WHERE domain = 'in'")
PARTS["tgt_rows"] = (("ind", "ranked"), f"SELECT 0 AS batch, tgt_tok AS tok FROM ind WHERE sb >= 20 UNION ALL SELECT CAST(ceil(rank / z) AS BIGINT), tgt_tok FROM ranked JOIN b1 USING (pair_id), (SELECT {SIZE_SQL} AS z)")
_EV = "SELECT {k}, coalesce(tok[i], '</s>') AS w, CASE WHEN i = 1 THEN '<s>' ELSE tok[i - 1] END AS h FROM (SELECT *, unnest(generate_series(1, len(tok) + 1)) AS i FROM {t})"
PARTS["cev"] = (("tgt_rows",), _EV.format(k="batch", t="tgt_rows"))
PARTS["dev"] = (("ind",), "SELECT tgt_tok AS tok FROM ind WHERE sb BETWEEN 10 AND 19")
PARTS["need"] = (("dev",), f"SELECT h, w, count(*) AS n FROM ({_EV.format(k='1 AS x', t='dev')}) GROUP BY h, w")


def _splits(spark, sf):
    b = C.cipher_bitext(spark, sf)
    ind = b.filter("domain = 'in'").withColumn("split", C.split_of("split", {"tune": 10, "curve": 10}))
    return b, ind


@Q.add("curve_cumulative", "SELECT batch, CAST(sum(n) OVER (ORDER BY batch) AS BIGINT) AS events FROM (SELECT batch, count(*) AS n FROM cev GROUP BY batch)", ("cev",))
def _(spark, sf):
    b, ind = _splits(spark, sf)
    r, n = staged(spark, sf)
    pool = S.batches(r, S.share_of(n, STEP, True)).select("pair_id", "batch").join(b.select("pair_id", "tgt_tok"), "pair_id")
    rows = ind.filter("split = 'train'").select(F.lit(0).cast("long").alias("batch"), "tgt_tok").union(pool.select("batch", "tgt_tok"))
    per = rows.groupBy("batch").agg(F.sum(F.size("tgt_tok") + 1).alias("n"))
    return per.select("batch", F.sum("n").over(Window.orderBy("batch")).alias("events"))


CURVE = f"SELECT step, {{v}} AS objective FROM (SELECT step, pow(2, -sum(n * log2((cw + 0.1) / (hw + 0.1 * v))) / sum(n)) AS pp FROM (SELECT s.step, need.h, need.w, any_value(need.n) AS n, coalesce(sum(c.c), 0) AS cw FROM need CROSS JOIN (SELECT DISTINCT batch AS step FROM tgt_rows) s LEFT JOIN (SELECT batch, h, w, count(*) AS c FROM cev GROUP BY ALL) c ON c.h = need.h AND c.w = need.w AND c.batch <= s.step GROUP BY s.step, need.h, need.w) a JOIN (SELECT s.step, n.h, coalesce(sum(c.c), 0) AS hw FROM (SELECT DISTINCT h FROM need) n CROSS JOIN (SELECT DISTINCT batch AS step FROM tgt_rows) s LEFT JOIN (SELECT batch, h, count(*) AS c FROM cev GROUP BY ALL) c ON c.h = n.h AND c.batch <= s.step GROUP BY s.step, n.h) b USING (step, h) CROSS JOIN (SELECT count(DISTINCT w) + 1 AS v FROM cev) GROUP BY step)"


def _curve(spark, sf):
    b, ind = _splits(spark, sf)
    r, n = staged(spark, sf)
    size = S.share_of(n, STEP, True)
    return S.perplexity_curve(ind.filter("split = 'train'"), r.join(b.select("pair_id", "tgt_tok"), "pair_id"), ind.filter("split = 'curve'"), size, -(-n // size))


@Q.add("curve_ppl", CURVE.format(v=sc("pp", "1e3")), ("cev", "need"))
def _(spark, sf):
    return _curve(spark, sf).select("step", scaled("objective", 1e3).alias("objective"))


@Q.add("curve_best_step", f"SELECT step AS best_step FROM ({CURVE.format(v=sc('pp', '1e3'))}) ORDER BY objective, step LIMIT 1", ("cev", "need"))
def _(spark, sf):
    return _curve(spark, sf).agg(F.min(F.struct(scaled("objective", 1e3).alias("o"), "step"))["step"].alias("best_step"))


_STOP = f"WITH crv AS ({{c}}), fall AS (SELECT step, objective, objective > lag(objective) OVER (ORDER BY step) AND lag(objective) OVER (ORDER BY step) > lag(objective, 2) OVER (ORDER BY step) AS f FROM crv), stop AS (SELECT coalesce(min(step) FILTER (f), max(step)) AS stop_step FROM fall) SELECT stop_step, step AS best_step FROM stop, crv WHERE step <= stop_step ORDER BY objective, step LIMIT 1"


@Q.add("curve_stop_rule")
def _(spark, sf):
    """Where the perplexity curve of the tables ends: after two rises in a row, or with the pool; and its best step."""
    c = _curve(spark, sf).select("step", scaled("objective", 1e3).alias("objective"))
    return S.stop_step(c, lower_is_better=True)


Q.oracle["curve_stop_rule"] = "SELECT * FROM (" + _STOP.format(c=Q.oracle["curve_ppl"]) + ")"

# Mixtures of language models: the in-domain and the pool's target side, on the tuning split

PARTS["mdev"] = (("b1",), f"SELECT tgt_tok AS tok FROM b1 WHERE domain = 'in' AND {BUCKET.format(chr(39) + 'split:' + chr(39) + ' || pair_id')} < 10")
PARTS["mtr"] = (("b1",), f"SELECT CASE WHEN domain = 'in' THEN 0 ELSE 1 END AS m, tgt_tok AS tok FROM b1 WHERE domain = 'pool' OR {BUCKET.format(chr(39) + 'split:' + chr(39) + ' || pair_id')} >= 10")
PARTS["mev"] = (("mtr",), _EV.format(k="m", t="mtr"))
PARTS["m2"] = (("mev",), "SELECT h, w, count(*) FILTER (m = 0) AS c0, count(*) FILTER (m = 1) AS c1 FROM mev GROUP BY h, w")
PARTS["m1"] = (("m2",), "SELECT h, sum(c0) AS h0, sum(c1) AS h1 FROM m2 GROUP BY h")
PARTS["mneed"] = (("mdev",), f"SELECT h, w, count(*) AS n FROM ({_EV.format(k='1 AS x', t='mdev')}) GROUP BY h, w")
PARTS["mp"] = (("m2", "m1", "mneed"), "SELECT h, w, n, (coalesce(c0, 0) + 0.1) / (coalesce(h0, 0) + 0.1 * v) AS p0, (coalesce(c1, 0) + 0.1) / (coalesce(h1, 0) + 0.1 * v) AS p1 FROM mneed LEFT JOIN m2 USING (h, w) LEFT JOIN m1 USING (h) CROSS JOIN (SELECT count(DISTINCT w) + 1 AS v FROM m2)")


def dev_probs(spark, sf):
    """Rows (ctx, word, n, probs) of the dev events under both component models."""
    b = C.cipher_bitext(spark, sf).withColumn("split", F.when(F.col("domain") == "pool", "pool").otherwise(C.split_of("split", {"tune": 10})))
    ev = L.events(b.select("split", "tgt_tok"), "tgt_tok", 2).withColumn("ctx", F.get("hist", F.lit(0)))
    c2 = ev.filter("split <> 'tune'").groupBy("ctx", "word").agg(F.count_if(F.col("split") == "train").alias("c0"), F.count_if(F.col("split") == "pool").alias("c1"))
    c1 = c2.groupBy("ctx").agg(F.sum("c0").alias("h0"), F.sum("c1").alias("h1"))
    v = F.broadcast(c2.agg((F.countDistinct("word") + 1).alias("v")))
    need = ev.filter("split = 'tune'").groupBy("ctx", "word").agg(F.count("*").alias("n"))
    p = lambda i: (F.coalesce(f"c{i}", F.lit(0)) + 0.1) / (F.coalesce(f"h{i}", F.lit(0)) + 0.1 * F.col("v"))
    return need.join(c2, ["ctx", "word"], "left").join(c1, "ctx", "left").crossJoin(v).select("ctx", "word", "n", F.array(p(0), p(1)).alias("probs"))


@Q.add("lm_mix_query", f"SELECT h AS ctx, w AS word, {sc('0.7 * p0 + 0.3 * p1')} AS p_ppm FROM mp", ("mp",))
def _(spark, sf):
    return dev_probs(spark, sf).select("ctx", "word", scaled(M.mixed("probs", [0.7, 0.3])).alias("p_ppm"))


@Q.add("lm_mix_grid", f"SELECT lam_pct, {sc('pow(2, -sum(n * log2(p0 * lam_pct * 0.01 + p1 * (1 - lam_pct * 0.01))) / sum(n))', '1e3')} AS pp_milli FROM mp, (SELECT unnest(generate_series(0, 100)) AS lam_pct) GROUP BY lam_pct", ("mp",))
def _(spark, sf):
    return M.grid(dev_probs(spark, sf)).select("lam_pct", scaled("pp", 1e3).alias("pp_milli"))


@Q.add("lm_mix_em")
def _(spark, sf):
    lam, trace = M.fit_em(dev_probs(spark, sf), 2, eps=0.0, max_iter=20)
    return spark.createDataFrame([(20, lam[0], trace[-1])], "iterations int, lam double, pp double").select("iterations", scaled("lam").alias("lam_ppm"), scaled("pp", 1e3).alias("pp_milli"))


def _em_sql():
    from .catalog import with_parts

    body = with_parts(("mp",)).rstrip()
    step = "SELECT it + 1, sum(n * lam * p0 / (lam * p0 + (1 - lam) * p1)) / sum(n), pow(2, -sum(n * log2(lam * p0 + (1 - lam) * p1)) / sum(n)) FROM em, mq WHERE it < 20 GROUP BY it, lam"
    return body.replace("WITH ", "WITH RECURSIVE ", 1) + f", mq AS MATERIALIZED (SELECT n, p0, p1 FROM mp), em(it, lam, pp) AS (SELECT 0, CAST(0.5 AS DOUBLE), CAST(0 AS DOUBLE) UNION ALL {step}) SELECT it AS iterations, {sc('lam')} AS lam_ppm, {sc('pp', '1e3')} AS pp_milli FROM em WHERE it = 20"


Q.oracle["lm_mix_em"] = _em_sql()


@Q.add("lm_mix_materialise", f"SELECT ctx, word, {sc('sum(p)')} AS p_ppm FROM (SELECT h AS ctx, w AS word, 0.6 * c0 / sum(c0) OVER (PARTITION BY h) AS p FROM m2 WHERE c0 > 0 UNION ALL SELECT h, w, 0.4 * c1 / sum(c1) OVER (PARTITION BY h) FROM m2 WHERE c1 > 0) GROUP BY ctx, word", ("m2",))
def _(spark, sf):
    b = C.cipher_bitext(spark, sf).withColumn("split", F.when(F.col("domain") == "pool", "pool").otherwise(C.split_of("split", {"tune": 10})))

    def mle(name):
        c = L.count(b.filter(F.col("split") == name), "tgt_tok", 2)
        return c.select(F.get("hist", F.lit(0)).alias("ctx"), "word", "c", F.sum("c").over(Window.partitionBy("hist")).alias("total"))

    return M.materialise([mle("train"), mle("pool")], [0.6, 0.4]).select("ctx", "word", scaled("p").alias("p_ppm"))


# The seed against the monolingual pool


@Q.add("seed_pool_contained", "SELECT count(*) AS n, count(DISTINCT doc_id) AS n_docs FROM sent s WHERE len(list_filter(string_split_regex(lower(text), '[^\\p{L}\\p{N}]+'), lambda x: x <> '')) >= 5 AND EXISTS (SELECT 1 FROM benchmark b WHERE contains(b.text, s.text))", ("sent",))
def _(spark, sf):
    """Sentences of at least five tokens inside a seed item: matched by equal token runs of five first, then by text."""
    s = C.sentences(load(spark, sf, "documents", "doc_id", "text", "lang", "source")).withColumn("tok", tokenise("text")).filter("size(tok) >= 5")
    # interior tokens of a contained sentence are whole tokens of the item
    key = lambda t: F.array_join(F.slice(t, 2, 3), " ")
    b = load(spark, sf, "benchmark", "item_id", "text").withColumnRenamed("text", "item").withColumn("t", tokenise("item"))
    b = b.select("item_id", "item", F.explode(F.transform(F.sequence(F.lit(1), F.greatest(F.size("t") - 2, F.lit(1))), lambda i: F.array_join(F.slice("t", i, 3), " "))).alias("k"))
    hit = s.select("doc_id", "line_no", "sent_no", "text", key("tok").alias("k")).join(b, "k").filter(F.contains("item", "text"))
    return hit.select("doc_id", "line_no", "sent_no").distinct().agg(F.count("*").alias("n"), F.countDistinct("doc_id").alias("n_docs"))
