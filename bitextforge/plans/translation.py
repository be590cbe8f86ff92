"""Queries of alignment, phrase tables, their mixtures and reordering, on the cipher bitext."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import scaled
from ..operators import corpus as C
from ..operators import mixture as M
from ..operators import translation as T
from .catalog import PARTS, Catalog
from .catalog import scaled as sc

Q = Catalog()


def bitext(spark, sf, domain=None):
    b = C.cipher_bitext(spark, sf)
    return b.filter(F.col("domain") == domain) if domain else b


# Alignment: three steps of lexical expectation maximisation on the in-domain part

_E = "SELECT pair_id, j, tgt_tok[j] AS t, unnest(list_concat(['<null>'], src_tok)) AS s FROM (SELECT pair_id, src_tok, tgt_tok, unnest(generate_series(1, len(tgt_tok))) AS j FROM b1 WHERE domain = 'in')"
PARTS["co"] = (("b1",), _E)
PARTS["em1"] = (("co",), "SELECT s, t, c / sum(c) OVER (PARTITION BY s) AS p FROM (SELECT s, t, sum(x) AS c FROM (SELECT s, t, 1.0::DOUBLE / count(*) OVER (PARTITION BY pair_id, j) AS x FROM co) GROUP BY s, t)")
for _i in (2, 3):
    PARTS[f"em{_i}"] = (("co", f"em{_i - 1}"), f"SELECT s, t, p FROM (SELECT s, t, c / sum(c) OVER (PARTITION BY s) AS p FROM (SELECT s, t, sum(x) AS c FROM (SELECT s, t, p / sum(p) OVER (PARTITION BY pair_id, j) AS x FROM co JOIN em{_i - 1} USING (s, t)) GROUP BY s, t)) WHERE p >= 1e-7")


@Q.add("align_lexical_em", f"SELECT s, t, {sc('p', '1e5')} AS p FROM em3 WHERE p >= 0.01", ("em3",))
def _(spark, sf):
    return T.lexical_em(bitext(spark, sf, "in"), 3).filter("prob >= 0.01").select("s", "t", scaled("prob", 1e5).alias("p"))


def _directions(spark, sf):
    b = bitext(spark, sf, "in")
    return b, *(T.lexical_links(b, 3, d) for d in ("st", "ts"))


@Q.add("align_gold_score")
def _(spark, sf):
    """Precision, recall and error rate of every symmetrisation against the gold links."""
    from ..sources import stage

    b, st, ts = _directions(spark, sf)
    st, ts, out = stage(st), stage(ts), None
    for h in ("intersection", "union", "grow", "grow_final", "grow_final_and"):
        one = T.alignment_score(T.symmetrise(st, ts, h), b).select(F.lit(h).alias("heuristic"), "precision_ppm", "recall_ppm", "error_ppm")
        out = one if out is None else out.union(one)
    return out


@Q.add("align_agreement")
def _(spark, sf):
    """Two hidden Markov aligners trained to agree, scored against the gold links."""
    b = bitext(spark, sf, "in")
    return T.alignment_score(T.JumpModel(iters=2).fit(b), b)


def _shifted(name, d):
    """Made link sets whose set operations SQL can state: the gold links, and those of even source places moved."""
    return F.transform("links", lambda x: F.struct(x["i"].alias("i"), F.when(x["i"] % 2 == 0, x["j"] + d).otherwise(x["j"]).cast("int").alias("j"))).alias(name)


_LINKS = "SELECT pair_id, i, CASE WHEN i % 2 = 0 THEN place[i] + {d} ELSE place[i] END AS j FROM (SELECT pair_id, place, unnest(generate_series(1, len(place))) AS i FROM b1 WHERE domain = 'in')"
for _h, _op in (("intersection", "INTERSECT"), ("union", "UNION")):

    def _sym(spark, sf, h=_h):
        b = bitext(spark, sf, "in")
        out = T.symmetrise(b.select("pair_id", "links"), b.select("pair_id", _shifted("links", 1)), h)
        return out.select("pair_id", F.explode("links").alias("l")).select("pair_id", F.col("l.i").cast("long").alias("i"), F.col("l.j").cast("long").alias("j"))

    Q.add(f"align_symmetrise_{_h}", f"SELECT * FROM ({_LINKS.format(d=0)}) {_op} SELECT * FROM ({_LINKS.format(d=1)})", ("b1",))(_sym)


# Phrases from the gold links; the cipher's links are one to one, so a span is consistent iff its image has no holes

PARTS["span"] = (("b1",), "SELECT pair_id, domain, src_tok, tgt_tok, place, i1, unnest(generate_series(i1, least(i1 + 6, len(src_tok)))) AS i2 FROM (SELECT *, unnest(generate_series(1, len(src_tok))) AS i1 FROM b1)")
PARTS["phr"] = (("span",), "SELECT pair_id, domain, i1, i2, j1, j2, array_to_string(src_tok[i1:i2], ' ') AS s, array_to_string(tgt_tok[j1:j2], ' ') AS t FROM (SELECT *, list_min(place[i1:i2]) AS j1, list_max(place[i1:i2]) AS j2 FROM span) WHERE j2 - j1 = i2 - i1")
PARTS["pc"] = (("phr",), "SELECT domain, s, t, count(*) AS cnt FROM phr GROUP BY ALL")
PARTS["pr"] = (("pc",), "SELECT domain, s, t, cnt, cnt / sum(cnt) OVER (PARTITION BY domain, s) AS p_tgs, cnt / sum(cnt) OVER (PARTITION BY domain, t) AS p_sgt FROM pc")


def phrases(spark, sf, domain):
    return T.extract(bitext(spark, sf, domain))


def table(spark, sf, domain):
    return T.relative(T.phrase_counts(phrases(spark, sf, domain)))


@Q.add("phrase_extract_sql", "SELECT pair_id, i1, i2, j1, j2, s, t FROM phr WHERE domain = 'in'", ("phr",))
def _(spark, sf):
    return phrases(spark, sf, "in").select("pair_id", *(F.col(c).cast("long").alias(c) for c in ("i1", "i2", "j1", "j2")), "s", "t")


@Q.add("phrase_relative", f"SELECT s, t, cnt, {sc('p_tgs')} AS p_tgs, {sc('p_sgt')} AS p_sgt FROM pr WHERE domain = 'in'", ("pr",))
def _(spark, sf):
    return table(spark, sf, "in").select("s", "t", "cnt", scaled("p_tgs").alias("p_tgs"), scaled("p_sgt").alias("p_sgt"))


LEX = "SELECT s, t, c / sum(c) OVER (PARTITION BY s) AS w_tgs, c / sum(c) OVER (PARTITION BY t) AS w_sgt FROM (SELECT src_tok[i] AS s, tgt_tok[place[i]] AS t, count(*) AS c FROM (SELECT *, unnest(generate_series(1, len(src_tok))) AS i FROM b1 WHERE domain = 'in') GROUP BY ALL)"
PARTS["lex"] = (("b1",), LEX)
PARTS["pw"] = (("span", "lex"), "SELECT pair_id, s.i1, s.i2, exp(sum(ln(w_tgs))) AS lt, exp(sum(ln(w_sgt))) AS ls FROM (SELECT pair_id, i1, i2, src_tok[i] AS s, tgt_tok[place[i]] AS t FROM (SELECT *, unnest(generate_series(i1, i2)) AS i FROM span WHERE domain = 'in')) s JOIN lex USING (s, t) GROUP BY ALL")


@Q.add("phrase_lexical", f"SELECT s, t, {sc('max(lt)')} AS lex_tgs, {sc('max(ls)')} AS lex_sgt FROM phr JOIN pw USING (pair_id, i1, i2) GROUP BY s, t", ("phr", "pw"))
def _(spark, sf):
    b = bitext(spark, sf, "in")
    return T.weighted_phrases(b, T.lexicon(b)).select("s", "t", scaled("lex_tgs").alias("lex_tgs"), scaled("lex_sgt").alias("lex_sgt"))


PARTS["gt_n"] = (("pc",), "SELECT cnt, count(*) AS n FROM pc WHERE domain = 'in' GROUP BY cnt")
PARTS["gt"] = (("gt_n", "pc"), "SELECT n.cnt, CASE WHEN n.cnt <= 5 AND m.n IS NOT NULL THEN (n.cnt + 1) * m.n / n.n ELSE least((n.cnt + 1) * pow((n.cnt + 1) / n.cnt, b), n.cnt) END AS c_star FROM gt_n n LEFT JOIN gt_n m ON m.cnt = n.cnt + 1 CROSS JOIN (SELECT coalesce(regr_slope(ln(n), ln(cnt)), -2.0) AS b FROM gt_n)")


@Q.add("phrase_good_turing", f"SELECT s, t, cnt, {sc('c_star / (sum(c_star) OVER (PARTITION BY t) + sum(cnt) OVER (PARTITION BY t) / total * ones)')} AS p FROM pc JOIN gt USING (cnt) CROSS JOIN (SELECT count(*) FILTER (cnt = 1) AS ones, sum(cnt) AS total FROM pc WHERE domain = 'in') WHERE domain = 'in'", ("gt",))
def _(spark, sf):
    return T.good_turing(T.phrase_counts(phrases(spark, sf, "in"))).select("s", "t", "cnt", scaled("p").alias("p"))


@Q.add("phrase_absolute", f"SELECT s, t, {sc('(cnt - d) / sum(cnt) OVER (PARTITION BY t) + d * count(*) OVER (PARTITION BY t) / sum(cnt) OVER (PARTITION BY t) * m / am')} AS p FROM pc JOIN (SELECT s, sum(cnt) AS m FROM pc WHERE domain = 'in' GROUP BY s) USING (s) CROSS JOIN (SELECT sum(cnt) AS am, count(*) FILTER (cnt = 1) / (count(*) FILTER (cnt = 1) + 2.0 * count(*) FILTER (cnt = 2)) AS d FROM pc WHERE domain = 'in') WHERE domain = 'in'", ("pc",))
def _(spark, sf):
    return T.absolute_discount(T.phrase_counts(phrases(spark, sf, "in"))).select("s", "t", scaled("p").alias("p"))


@Q.add("phrase_kneser_ney", f"SELECT s, t, {sc('(cnt - d) / sum(cnt) OVER (PARTITION BY t) + d * count(*) OVER (PARTITION BY t) / sum(cnt) OVER (PARTITION BY t) * m / am')} AS p FROM pc JOIN (SELECT s, count(*) AS m FROM pc WHERE domain = 'in' GROUP BY s) USING (s) CROSS JOIN (SELECT count(*) AS am, count(*) FILTER (cnt = 1) / (count(*) FILTER (cnt = 1) + 2.0 * count(*) FILTER (cnt = 2)) AS d FROM pc WHERE domain = 'in') WHERE domain = 'in'", ("pc",))
def _(spark, sf):
    return T.absolute_discount(T.phrase_counts(phrases(spark, sf, "in")), kneser_ney=True).select("s", "t", scaled("p").alias("p"))


@Q.add("phrase_filter_semi", "SELECT DISTINCT p.s, p.t FROM pc p WHERE p.domain = 'pool' AND p.s IN (SELECT s FROM (SELECT array_to_string(src_tok[i1:i2], ' ') AS s FROM span WHERE domain = 'in'))", ("pc",))
def _(spark, sf):
    # filtered before anything is counted: one exchange of the pool's phrases, by source phrase, serves the join and the distinct rows
    return T.filter_to(T.extract_texts(bitext(spark, sf, "pool")), bitext(spark, sf, "in"), "src_tok").distinct()


# Mixtures of the in-domain and the pool's phrase table


def _tables(spark, sf):
    return table(spark, sf, "in"), table(spark, sf, "pool")


_FEATURES = ["p_tgs", "p_sgt"]
_BOTH = "(SELECT * FROM pr WHERE domain = 'in') a FULL JOIN (SELECT * FROM pr WHERE domain = 'pool') b ON a.s = b.s AND a.t = b.t"


def _mix_sql(x, y):
    of = lambda c, d: f"coalesce(max({c}) FILTER (domain = '{d}'), 0)"
    f = lambda c, w: sc(f"{w}::DOUBLE * {of(c, 'in')} + (1 - {w}::DOUBLE) * {of(c, 'pool')}")
    return f"SELECT s, t, {f('p_tgs', x)} AS p_tgs, {f('p_sgt', y)} AS p_sgt FROM pr GROUP BY s, t"


def _shown(df):
    return df.select("s", "t", *(scaled(f).alias(f) for f in _FEATURES))


@Q.add("tm_mix_linear", _mix_sql(0.7, 0.7), ("pr",))
def _(spark, sf):
    return _shown(M.linear(*_tables(spark, sf), 0.7, _FEATURES))


@Q.add("tm_mix_per_feature", _mix_sql(0.7, 0.4), ("pr",))
def _(spark, sf):
    return _shown(M.linear(*_tables(spark, sf), {"p_tgs": 0.7, "p_sgt": 0.4}, _FEATURES))


@Q.add("tm_mix_renormalised", f"SELECT coalesce(a.s, b.s) AS s, coalesce(a.t, b.t) AS t, {sc('(0.7::DOUBLE * ka) / (0.7::DOUBLE * ka + (1 - 0.7::DOUBLE) * kb) * coalesce(a.p_tgs, 0) + ((1 - 0.7::DOUBLE) * kb) / (0.7::DOUBLE * ka + (1 - 0.7::DOUBLE) * kb) * coalesce(b.p_tgs, 0)')} AS p_tgs FROM {_BOTH} JOIN (SELECT s, CASE WHEN bool_or(domain = 'in') THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END AS ka, CASE WHEN bool_or(domain = 'pool') THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END AS kb FROM pr GROUP BY s) k ON k.s = coalesce(a.s, b.s)", ("pr",))
def _(spark, sf):
    return M.linear(*_tables(spark, sf), 0.7, ["p_tgs"], "renormalise").select("s", "t", scaled("p_tgs").alias("p_tgs"))


@Q.add("tm_mix_many", f"SELECT s, t, {sc('sum(CASE domain WHEN ' + chr(39) + 'in' + chr(39) + ' THEN 0.7 ELSE 0.3 END * p_tgs)')} AS p_tgs FROM pr GROUP BY s, t", ("pr",))
def _(spark, sf):
    return M.linear_many(list(_tables(spark, sf)), [0.7, 0.3], _FEATURES).select("s", "t", scaled("p_tgs").alias("p_tgs"))


@Q.add("tm_mix_weighted_counts", f"SELECT s, t, {sc('sum(CASE domain WHEN ' + chr(39) + 'in' + chr(39) + ' THEN 3.0 ELSE 0.5 END * cnt)')} AS cnt FROM pc GROUP BY s, t", ("pc",))
def _(spark, sf):
    return M.weighted_counts(list(_tables(spark, sf)), [3.0, 0.5]).select("s", "t", scaled("cnt").alias("cnt"))


@Q.add("tm_mix_side_by_side", f"SELECT coalesce(a.s, b.s) AS s, coalesce(a.t, b.t) AS t, {sc('a.p_tgs')} AS p_tgs_a, {sc('b.p_tgs')} AS p_tgs_b FROM {_BOTH}", ("pr",))
def _(spark, sf):
    return M.side_by_side(*_tables(spark, sf), ["p_tgs"]).select("s", "t", scaled("p_tgs_a").alias("p_tgs_a"), scaled("p_tgs_b").alias("p_tgs_b"))


@Q.add("tm_mix_em")
def _(spark, sf):
    """Weight per feature from the phrase pairs of the tuning split."""
    ind = bitext(spark, sf, "in").withColumn("split", C.split_of("split", {"tune": 10}))
    tune = T.phrase_counts(T.extract(ind.filter("split = 'tune'")))
    tables = [T.relative(T.phrase_counts(T.extract(df))) for df in (ind.filter("split = 'train'"), bitext(spark, sf, "pool"))]
    rows = []
    for f in _FEATURES:
        lam, trace = M.fit_em(M.dev_pairs(tune, tables, f), 2, max_iter=15)
        rows.append((f, lam[0], trace[0], trace[-1]))
    return spark.createDataFrame(rows, "feature string, lam double, first double, last double").select("feature", *(scaled(c, 1e3).alias(c) for c in ("lam", "first", "last")))


# Reordering


_ORI = "CASE WHEN coalesce(place[i1 - 1], 0) = j1 - 1 AND i1 > 1 AND j1 > 1 OR (i1 = 1 AND j1 = 1) THEN 'm' WHEN place[i2 + 1] = j1 - 1 THEN 's' ELSE 'd' END"


@Q.add("reorder_counts", f"SELECT fwd, count(*) AS n FROM (SELECT {_ORI} AS fwd FROM (SELECT *, list_min(place[i1:i2]) AS j1, list_max(place[i1:i2]) AS j2 FROM span WHERE domain = 'in') WHERE j2 - j1 = i2 - i1) GROUP BY 1", ("span",))
def _(spark, sf):
    b = bitext(spark, sf, "in")
    return T.orientations(b, T.extract(b), "word", "msd").groupBy("fwd").agg(F.count("*").alias("n"))


@Q.add("reorder_probs")
def _(spark, sf):
    """The four-class model in both directions, given both phrases, with any consistent block as neighbour."""
    b = bitext(spark, sf, "in")
    r = T.reordering(T.extract_oriented(b, "hier", "mslr"))
    return r.select("s", "t", "n", *(scaled(c).alias(c) for c in r.columns if c[:4] in ("fwd_", "bwd_")))


@Q.add("reorder_scopes")
def _(spark, sf):
    """Shares of each orientation by scope."""
    b, out = bitext(spark, sf, "in"), None
    for scope in ("word", "phrase", "hier"):
        one = T.orientations(b, T.extract(b), scope).groupBy("fwd").agg(F.count("*").alias("n")).select(F.lit(scope).alias("scope"), "fwd", "n")
        out = one if out is None else out.union(one)
    return out


@Q.add("reorder_mix")
def _(spark, sf):
    rs = []
    for d in ("in", "pool"):
        b = bitext(spark, sf, d)
        rs.append(T.reordering(T.extract_oriented(b, "word"), both_ways=False))
    cols = ["fwd_m", "fwd_s", "fwd_l", "fwd_r"]
    return T.mix_reordering(*rs, 0.7, cols).select("s", "t", *(scaled(c).alias(c) for c in cols))
