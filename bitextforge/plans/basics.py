"""Queries of corpus preparation, statistics, language identification and general operators."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import bucket, grams, length_ratio, mask_urls, scaled, tokenise, unmask_urls, urls
from ..operators import corpus as C
from ..sources import load
from .catalog import BUCKET, TOKENS, Catalog
from .catalog import scaled as sc

Q = Catalog()

# Fixtures as bitexts


@Q.add("bitext_cipher", "SELECT pair_id, domain, planted, array_to_string(src_tok, ' ') AS src, array_to_string(tgt_tok, ' ') AS tgt FROM b1", ("b1",))
def _(spark, sf):
    return C.as_text(C.cipher_bitext(spark, sf)).select("pair_id", "domain", "planted", "src", "tgt")


@Q.add("bitext_dialogue", "SELECT * FROM b2", ("b2",))
def _(spark, sf):
    return C.dialogue_bitext(spark, sf)


@Q.add("bitext_zipped", "SELECT pair_id, src, tgt FROM b3", ("b3",))
def _(spark, sf):
    return C.zipped_bitext(spark, sf).select("pair_id", "src", "tgt")


@Q.add("pages_text")
def _(spark, sf):
    return C.web_text(spark, sf)


@Q.add("pages_language", r"""SELECT regexp_extract(html, '(?i)<html[^>]*\blang="([a-z]+)', 1) AS lang, count(*) AS n FROM pages GROUP BY 1""")
def _(spark, sf):
    return C.web_text(spark, sf).groupBy("lang").agg(F.count("*").alias("n"))


@Q.add("url_roundtrip", """SELECT page_id, 'see ' || 'urlplaceholder' || ' now' AS masked, 'see ' || url || ' now' AS restored FROM pages""")
def _(spark, sf):
    p = load(spark, sf, "pages", "page_id", "url").withColumn("text", F.concat(F.lit("see "), "url", F.lit(" now")))
    return p.withColumn("masked", mask_urls("text")).select("page_id", "masked", unmask_urls("masked", urls("text")).alias("restored"))


@Q.add("tokens_simple", f"SELECT doc_id, line_no, w AS word, count(*) AS n FROM (SELECT doc_id, line_no, unnest({TOKENS.format('line')}) AS w FROM line) GROUP BY ALL", ("line",))
def _(spark, sf):
    return C.lines(load(spark, sf, "documents")).select("doc_id", "line_no", F.explode(tokenise("line")).alias("word")).groupBy("doc_id", "line_no", "word").agg(F.count("*").alias("n"))


# Cleaning

WINDOW = "len(src_tok) BETWEEN 1 AND 80 AND len(tgt_tok) BETWEEN 1 AND 80"
RATIO = "greatest(len(src_tok), len(tgt_tok)) <= 2 * least(len(src_tok), len(tgt_tok))"


@Q.add("clean_length_window", f"SELECT pair_id FROM b3 WHERE {WINDOW}", ("b3",))
def _(spark, sf):
    return C.length_window(C.zipped_bitext(spark, sf)).select("pair_id")


@Q.add("clean_max_length", "SELECT pair_id FROM b3 WHERE len(src_tok) <= 80 AND len(tgt_tok) <= 80", ("b3",))
def _(spark, sf):
    return C.length_window(C.zipped_bitext(spark, sf), None, 80).select("pair_id")


@Q.add("clean_token_ratio", f"SELECT pair_id FROM b3 WHERE {RATIO}", ("b3",))
def _(spark, sf):
    return C.token_ratio(C.zipped_bitext(spark, sf)).select("pair_id")


MEAN = "SELECT avg(length(src) / length(tgt)) AS g FROM b3"


@Q.add("clean_char_ratio_mean", f"SELECT pair_id FROM b3, ({MEAN}) WHERE length(src) / length(tgt) BETWEEN g * 0.8 AND g * 1.2", ("b3",))
def _(spark, sf):
    return C.char_ratio(C.zipped_bitext(spark, sf)).select("pair_id")


@Q.add("clean_char_ratio_sums", "SELECT pair_id FROM b3, (SELECT sum(length(src)) / sum(length(tgt)) AS g FROM b3) WHERE length(src) / length(tgt) BETWEEN g * 0.8 AND g * 1.2", ("b3",))
def _(spark, sf):
    return C.char_ratio(C.zipped_bitext(spark, sf), ratio_kind="ratio_of_sums").select("pair_id")


@Q.add("clean_char_ratio_by_corpus", "SELECT pair_id FROM b3 JOIN (SELECT source, avg(length(src) / length(tgt)) AS g FROM b3 GROUP BY source) USING (source) WHERE length(src) / length(tgt) BETWEEN g * 0.8 AND g * 1.2", ("b3",))
def _(spark, sf):
    return C.char_ratio(C.zipped_bitext(spark, sf), by=["source"]).select("pair_id")


REASON = f"SELECT pair_id, source, CASE WHEN NOT coalesce(length(src) / length(tgt) BETWEEN g * 0.8 AND g * 1.2, false) THEN 'char_ratio' WHEN NOT ({WINDOW}) THEN 'length' WHEN NOT ({RATIO}) THEN 'token_ratio' ELSE 'kept' END AS reason FROM b3, ({MEAN})"


FIRST = f"SELECT pair_id, {TOKENS.format('src')} AS src_tok, {TOKENS.format('tgt')} AS tgt_tok, src, tgt FROM b2"


@Q.add("clean_in_domain", f"SELECT pair_id, len(src_tok) AS n_src, len(tgt_tok) AS n_tgt FROM ({FIRST}) WHERE {WINDOW} AND src <> tgt", ("b2",))
def _(spark, sf):
    out = C.length_window(C.first_pass(C.dialogue_bitext(spark, sf)))
    return out.select("pair_id", F.size("src_tok").cast("long").alias("n_src"), F.size("tgt_tok").cast("long").alias("n_tgt"))


@Q.add("split_holdout", f"SELECT pair_id, CASE WHEN b < 10 THEN 'tune' WHEN b < 20 THEN 'curve' ELSE 'train' END AS split FROM (SELECT pair_id, {BUCKET.format(chr(39) + 'split:' + chr(39) + ' || pair_id')} AS b FROM b1 WHERE domain = 'in')", ("b1",))
def _(spark, sf):
    return C.cipher_bitext(spark, sf).filter("domain = 'in'").select("pair_id", C.split_of("split", {"tune": 10, "curve": 10}).alias("split"))


@Q.add("split_exact_sizes", "SELECT pair_id, CASE WHEN r <= 100 THEN 'tune' WHEN r <= 200 THEN 'curve' ELSE 'train' END AS split FROM (SELECT pair_id, row_number() OVER (ORDER BY md5('x:' || pair_id), pair_id) AS r FROM b1 WHERE domain = 'in')", ("b1",))
def _(spark, sf):
    return C.holdout(C.cipher_bitext(spark, sf).filter("domain = 'in'"), {"tune": 100, "curve": 100}, "x").select("pair_id", "split")


@Q.add("split_exclude_anti", "SELECT p.pair_id FROM b1 p WHERE p.domain = 'pool' AND NOT EXISTS (SELECT 1 FROM b1 i WHERE i.domain = 'in' AND i.src_tok = p.src_tok AND i.tgt_tok = p.tgt_tok)", ("b1",))
def _(spark, sf):
    b = C.cipher_bitext(spark, sf)
    return C.exclude(b.filter("domain = 'pool'"), b.filter("domain = 'in'"), ("src_tok", "tgt_tok")).select("pair_id")


@Q.add("dedup_pairs", "SELECT min(pair_id) AS pair_id FROM b1 GROUP BY src_tok, tgt_tok", ("b1",))
def _(spark, sf):
    return C.dedup(C.as_text(C.cipher_bitext(spark, sf))).select("pair_id")


# Statistics


def _in_domain_parts(spark, sf):
    one = lambda df, corpus, text: df.select(F.lit(corpus).alias("corpus"), F.col(text).alias("text"))
    talk = load(spark, sf, "conversations", "role", "text")
    parts = one(load(spark, sf, "benchmark", "text"), "benchmark", "text").union(one(load(spark, sf, "part", "p_name"), "terms", "p_name"))
    return parts.union(talk.select(F.concat(F.lit("talk-"), "role"), "text")).select("corpus", "text", F.size(tokenise("text")).cast("long").alias("n"))


IN_PARTS = f"SELECT corpus, text, len({TOKENS.format('text')}) AS n FROM (SELECT 'benchmark' AS corpus, text FROM benchmark UNION ALL SELECT 'terms', p_name FROM part UNION ALL SELECT 'talk-' || role, text FROM conversations)"


@Q.add("t1_in_domain_stats", f"SELECT corpus, count(*) AS n_sentences, CAST(sum(n) AS BIGINT) AS n_tokens FROM ({IN_PARTS}) GROUP BY ROLLUP (corpus)")
def _(spark, sf):
    return _in_domain_parts(spark, sf).rollup("corpus").agg(F.count("*").alias("n_sentences"), F.sum("n").alias("n_tokens"))


@Q.add("t1_cleaning_stages", f"SELECT corpus, count(*) AS raw, count(*) FILTER (n > 0) AS cleaning_1, count(*) FILTER (n BETWEEN 1 AND 80) AS cleaning_2, CAST(sum(n) FILTER (n BETWEEN 1 AND 80) AS BIGINT) AS tokens_2 FROM ({IN_PARTS}) GROUP BY ROLLUP (corpus)")
def _(spark, sf):
    ok = F.col("n").between(1, 80)
    return _in_domain_parts(spark, sf).rollup("corpus").agg(F.count("*").alias("raw"), F.count_if(F.col("n") > 0).alias("cleaning_1"), F.count_if(ok).alias("cleaning_2"), F.sum(F.when(ok, F.col("n"))).alias("tokens_2"))


@Q.add("stats_cube", "SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY CUBE (lang, source)")
def _(spark, sf):
    return load(spark, sf, "documents", "lang", "source", "n_chars").cube("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@Q.add("stats_grouping_sets", "SELECT lang, source, CAST(grouping(lang, source) AS BIGINT) AS g, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def _(spark, sf):
    d = load(spark, sf, "documents", "lang", "source")
    return d.groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.grouping_id().cast("long").alias("g"), F.count("*").alias("n"))


@Q.add("quality_after_cleaning", "SELECT quality, count(*) AS n, count(*) FILTER (ok) AS kept FROM (SELECT quality, n_chars BETWEEN 200 AND 20000 AND length(regexp_replace(text, '[^|!#$%&*]', '', 'g')) * 50 <= n_chars AS ok FROM documents JOIN labels USING (doc_id)) GROUP BY quality")
def _(spark, sf):
    d = load(spark, sf, "documents", "doc_id", "text", "n_chars").join(load(spark, sf, "labels", "doc_id", "quality"), "doc_id")
    ok = F.col("n_chars").between(200, 20000) & (F.length(F.regexp_replace("text", "[^|!#$%&*]", "")) * 50 <= F.col("n_chars"))
    return d.groupBy("quality").agg(F.count("*").alias("n"), F.count_if(ok).alias("kept"))


# Language identification

GRAM = "SELECT lang, {n} AS n, substr(t, i, {n}) AS gram, count(*) AS cnt FROM (SELECT lang, t, unnest(generate_series(1, greatest(length(t) - {n} + 1, 1))) AS i FROM (SELECT lang, ' ' || lower(line) || ' ' AS t FROM line WHERE " + BUCKET.format("doc_id") + " < 50)) GROUP BY ALL"


def _half(spark, sf, learn: bool):
    d = C.lines(load(spark, sf, "documents", "doc_id", "text", "lang", "source")).withColumnRenamed("line", "text")
    return d.filter(bucket("doc_id") < 50) if learn else d.filter(bucket("doc_id") >= 50)


@Q.add("langid_profiles", " UNION ALL ".join(GRAM.format(n=n) for n in (1, 2, 3)), ("line",))
def _(spark, sf):
    return C.language_profiles(_half(spark, sf, True))


WEIGHTS = """pr AS ({g}), tot AS (SELECT lang, sum(cnt) AS total FROM pr GROUP BY lang), vc AS (SELECT count(DISTINCT gram) AS v FROM pr),
wt AS (SELECT g.gram, tot.lang, log2((coalesce(pr.cnt, 0) + 0.5) / (total + v * 0.5)) AS lp FROM (SELECT DISTINCT gram FROM pr) g CROSS JOIN tot CROSS JOIN vc LEFT JOIN pr ON pr.gram = g.gram AND pr.lang = tot.lang),
q AS (SELECT doc_id, gram, count(*) AS c FROM (SELECT doc_id, substr(t, i, 2) AS gram FROM (SELECT doc_id, t, unnest(generate_series(1, greatest(length(t) - 1, 1))) AS i FROM (SELECT doc_id, ' ' || lower(line) || ' ' AS t FROM line WHERE {b} >= 50))) GROUP BY ALL),
sc AS (SELECT doc_id, lang, floor(sum(c * lp) * 1e6 + 0.5) AS s FROM q JOIN wt USING (gram) GROUP BY ALL),
pd AS (SELECT doc_id, lang AS predicted FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY s DESC, lang) AS r FROM sc) WHERE r = 1)""".format(g=GRAM.format(n=2), b=BUCKET.format("doc_id"))


def _predicted(spark, sf):
    w = C.profile_weights(C.language_profiles(_half(spark, sf, True), (2,)), 2)
    return C.predict_language(_half(spark, sf, False).select("doc_id", "text"), "doc_id", w, 2)


@Q.add("langid_predict", f", {WEIGHTS} SELECT doc_id, predicted FROM pd", ("line",))
def _(spark, sf):
    return _predicted(spark, sf)


@Q.add("langid_confusion", f", {WEIGHTS} SELECT lang AS truth, predicted, count(*) AS n FROM pd JOIN documents USING (doc_id) GROUP BY ALL", ("line",))
def _(spark, sf):
    from ..operators.metrics import confusion

    return confusion(_predicted(spark, sf).join(load(spark, sf, "documents", "doc_id", "lang"), "doc_id"), "lang", "predicted")


@Q.add("langid_accuracy", f", {WEIGHTS} SELECT {sc('count(*) FILTER (lang = predicted) / count(*)')} AS accuracy_ppm, count(*) AS n FROM pd JOIN documents USING (doc_id)", ("line",))
def _(spark, sf):
    d = _predicted(spark, sf).join(load(spark, sf, "documents", "doc_id", "lang"), "doc_id")
    return d.agg(scaled(F.count_if(F.col("lang") == F.col("predicted")) / F.count("*")).alias("accuracy_ppm"), F.count("*").alias("n"))


_SIDES = "SELECT pair_id, 'src' AS side, ' ' || lower(src) || ' ' AS t FROM b3 UNION ALL SELECT pair_id, 'tgt', ' ' || lower(tgt) || ' ' FROM b3"
_PROFILE = WEIGHTS[: WEIGHTS.index(",\nq AS")]
PAIRS = f"""{_PROFILE},
pq AS (SELECT pair_id, side, gram, count(*) AS c FROM (SELECT pair_id, side, substr(t, i, 2) AS gram FROM (SELECT pair_id, side, t, unnest(generate_series(1, greatest(length(t) - 1, 1))) AS i FROM ({_SIDES}))) GROUP BY ALL),
ps AS (SELECT pair_id, side, lang, floor(sum(c * lp) * 1e6 + 0.5) AS s FROM pq JOIN wt USING (gram) GROUP BY ALL),
pp AS (SELECT pair_id, side, lang AS predicted FROM (SELECT *, row_number() OVER (PARTITION BY pair_id, side ORDER BY s DESC, lang) AS r FROM ps) WHERE r = 1),
ok AS (SELECT pair_id FROM pp GROUP BY pair_id HAVING count(*) FILTER (side = 'src' AND predicted = 'en') = 1 AND count(*) FILTER (side = 'tgt' AND predicted = 'de') = 1),
b3l AS (SELECT b3.*, ok.pair_id IS NOT NULL AS lang_ok FROM b3 LEFT JOIN ok USING (pair_id)),
coded AS (SELECT pair_id, source, src_tok, tgt_tok, CASE WHEN NOT lang_ok THEN 'language' WHEN NOT coalesce(length(src) / length(tgt) BETWEEN g * 0.8 AND g * 1.2, false) THEN 'char_ratio' WHEN NOT ({WINDOW}) THEN 'length' WHEN NOT ({RATIO}) THEN 'token_ratio' ELSE 'kept' END AS reason FROM b3l, (SELECT avg(length(src) / length(tgt)) AS g FROM b3l WHERE lang_ok))"""


def _profile(spark, sf):
    return C.profile_weights(C.language_profiles(_half(spark, sf, True), (2,)), 2)


def _coded(spark, sf):
    """Zipped pairs with the first rule that each breaks: language of either side, character ratio, length, token ratio."""
    bt = C.zipped_bitext(spark, sf)
    return C.reasons(C.pair_languages(bt, _profile(spark, sf), 2), language=(F.col("src_lang") == "en") & (F.col("tgt_lang") == "de"))


@Q.add("clean_language_pair", f", {PAIRS} SELECT pair_id FROM ok", ("b3",))
def _(spark, sf):
    """Pairs whose sides both read as the language they should be in."""
    return C.pair_languages(C.zipped_bitext(spark, sf), _profile(spark, sf), 2).filter("src_lang = 'en' and tgt_lang = 'de'").select("pair_id")


@Q.add("clean_language_mono", f", {WEIGHTS} SELECT doc_id FROM pd WHERE predicted = 'de'", ("line",))
def _(spark, sf):
    """Monolingual text kept for a German language model: what reads as German, whatever its label."""
    return _predicted(spark, sf).filter("predicted = 'de'").select("doc_id")


@Q.add("clean_reason_codes", f", {PAIRS} SELECT pair_id, source, reason FROM coded", ("b3",))
def _(spark, sf):
    return _coded(spark, sf).select("pair_id", "source", "reason")


@Q.add("clean_out_domain", f", {PAIRS} SELECT pair_id FROM coded WHERE reason = 'kept'", ("b3",))
def _(spark, sf):
    return _coded(spark, sf).filter("reason = 'kept'").select("pair_id")


@Q.add("clean_removal_report", f", {PAIRS} SELECT r.source, r.reason, r.n AS n_pairs, {sc('r.n / t.n')} AS ppm FROM (SELECT source, reason, count(*) AS n FROM coded GROUP BY ROLLUP (source, reason)) r JOIN (SELECT source, count(*) AS n FROM b3 GROUP BY ROLLUP (source)) t ON r.source IS NOT DISTINCT FROM t.source", ("b3",))
def _(spark, sf):
    return C.removal(_coded(spark, sf), "source")


@Q.add("t2_out_domain_stats", f", {PAIRS} SELECT source, count(*) AS n_sentences, CAST(sum(len(src_tok)) AS BIGINT) AS src_tokens, CAST(sum(len(tgt_tok)) AS BIGINT) AS tgt_tokens FROM coded WHERE reason = 'kept' GROUP BY ROLLUP (source) HAVING count(*) > 0", ("b3",))
def _(spark, sf):
    """Sentences and tokens of the general corpus after all cleaning steps in order, by part and in all."""
    return C.statistics(_coded(spark, sf).filter("reason = 'kept'"), ["source"])


# Counts

EN_LINES = f"SELECT {TOKENS.format('line')} AS tok FROM line WHERE lang = 'en'"


def _en_lines(spark, sf):
    return C.lines(load(spark, sf, "documents", "doc_id", "text", "lang", "source").filter("lang = 'en'")).select(tokenise("line").alias("tok"))


def _gram_counts(n):
    sql = f"SELECT array_to_string(tok[i:i + {n - 1}], ' ') AS gram, count(*) AS cnt FROM (SELECT tok, unnest(generate_series(1, len(tok) - {n - 1})) AS i FROM ({EN_LINES})) GROUP BY 1"

    @Q.add(f"ngram_count_{n}", sql, ("line",))
    def _(spark, sf):
        return _en_lines(spark, sf).select(F.explode(grams("tok", n)).alias("gram")).groupBy("gram").agg(F.count("*").alias("cnt"))

    return sql


GRAMS = {n: _gram_counts(n) for n in range(1, 6)}


@Q.add("ngram_continuation", f"SELECT split_part(gram, ' ', 2) AS word, count(*) AS kinds FROM ({GRAMS[2]}) GROUP BY 1", ("line",))
def _(spark, sf):
    two = Q.queries["ngram_count_2"](spark, sf)
    return two.groupBy(F.split("gram", " ")[1].alias("word")).agg(F.count("*").alias("kinds"))


@Q.add("counts_of_counts", " UNION ALL ".join(f"SELECT {n} AS \"order\", CAST(sum(cnt) AS BIGINT) AS events, count(*) AS kinds, count(*) FILTER (cnt = 1) AS n1, count(*) FILTER (cnt = 2) AS n2, count(*) FILTER (cnt = 3) AS n3, count(*) FILTER (cnt = 4) AS n4 FROM ({GRAMS[n]})" for n in range(1, 6)), ("line",))
def _(spark, sf):
    # the text is exploded once, into windows of up to five words; each lower order sums the order above it
    starts = F.transform(F.sequence(F.lit(1), F.size("tok")), lambda i: F.slice("tok", i, F.least(F.lit(5), F.size("tok") - i + 1)))
    t, out = _en_lines(spark, sf).filter("size(tok) > 0").select(F.explode(starts).alias("g")).groupBy("g").agg(F.count("*").alias("cnt")), None
    for n in range(5, 0, -1):
        if n < 5:
            t = t.groupBy(F.slice("g", 1, n).alias("g")).agg(F.sum("cnt").alias("cnt"))
        one = t.filter(F.size("g") == n).agg(F.lit(n).alias("order"), F.sum("cnt").alias("events"), F.count("*").alias("kinds"), *(F.count_if(F.col("cnt") == r).alias(f"n{r}") for r in (1, 2, 3, 4)))
        out = one if out is None else out.union(one)
    return out


@Q.add("vocab_cutoff", f"SELECT gram AS word, cnt AS c FROM ({GRAMS[1]}) WHERE cnt >= 3", ("line",))
def _(spark, sf):
    from ..operators.lm import vocabulary

    return vocabulary(_en_lines(spark, sf), "tok", 3)


SEED = f"SELECT DISTINCT unnest({TOKENS.format('text')}) AS word FROM benchmark"
POOL = f"SELECT DISTINCT unnest({TOKENS.format('text')}) AS word FROM documents"


def _words(spark, sf, name):
    return load(spark, sf, name, "text").select(F.explode(tokenise("text")).alias("word"))


@Q.add("vocab_intersect", f"{SEED} INTERSECT {POOL}")
def _(spark, sf):
    return _words(spark, sf, "benchmark").intersect(_words(spark, sf, "documents"))


@Q.add("vocab_except", f"{SEED} EXCEPT {POOL}")
def _(spark, sf):
    return _words(spark, sf, "benchmark").subtract(_words(spark, sf, "documents"))


@Q.add("lm_oov_anti", f"SELECT word, count(*) AS n FROM (SELECT unnest({TOKENS.format('text')}) AS word FROM benchmark) WHERE word NOT IN ({POOL}) GROUP BY 1")
def _(spark, sf):
    return _words(spark, sf, "benchmark").join(_words(spark, sf, "documents").distinct(), "word", "left_anti").groupBy("word").agg(F.count("*").alias("n"))


@Q.add("corpus_union", "SELECT corpus, count(*) AS n FROM (SELECT 'talk' AS corpus, pair_id FROM b2 UNION ALL SELECT 'web', pair_id FROM b3) GROUP BY 1", ("b2", "b3"))
def _(spark, sf):
    both = C.assemble({"talk": C.dialogue_bitext(spark, sf), "web": C.zipped_bitext(spark, sf)}, "mixed")
    return both.groupBy("corpus").agg(F.count("*").alias("n"))


# Windows over time, as-of and star-schema carriers


def _events(spark, sf):
    return load(spark, sf, "events", "event_id", "ts", "user_id", "event_type", "value")


@Q.add("win_tumbling", "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(spark, sf):
    return _events(spark, sf).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select("w.start", "event_type", "n")


@Q.add("win_sliding", "SELECT s AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 18 HOUR, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 12 HOUR, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR, time_bucket(INTERVAL 6 HOUR, ts)]) AS s FROM events) GROUP BY ALL")
def _(spark, sf):
    return _events(spark, sf).groupBy(F.window("ts", "1 day", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("w.start", "n")


@Q.add("win_session", "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 12 HOUR, true) AS gap FROM events)) GROUP BY user_id, g")
def _(spark, sf):
    return _events(spark, sf).groupBy("user_id", F.session_window("ts", "12 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", "w.start", "n")


@Q.add("asof_model_version", "SELECT event_id, v AS version FROM events ASOF JOIN (SELECT ts AS at, event_id AS v FROM events WHERE event_id % 100 = 0) m ON events.ts >= m.at")
def _(spark, sf):
    # versions and arrivals in one stream per day; the last version before the day comes from the versions alone
    e = load(spark, sf, "events", "event_id", "ts")
    v = e.filter("event_id % 100 = 0").select(F.col("ts").alias("at"), F.col("event_id").alias("v"))
    day = lambda c: F.date_trunc("day", c)
    last = v.groupBy(day("at").alias("d")).agg(F.max(F.struct("at", "v")).alias("last"))
    carried = last.select("d", F.lag("last").over(Window.orderBy("d")).alias("one"), F.lead("d").over(Window.orderBy("d")).alias("until"), "last")
    days = e.select(day("ts").alias("d")).distinct()
    before = days.join(F.broadcast(carried.select(F.col("d").alias("from"), "last")), F.col("from") < F.col("d"), "left").groupBy("d").agg(F.max("last").alias("base"))
    both = e.select(F.col("ts").alias("at"), "event_id", F.lit(None).cast("long").alias("v")).union(v.select("at", F.lit(None).cast("long"), "v")).withColumn("d", day("at"))
    w = Window.partitionBy("d").orderBy("at", F.col("v").isNull(), "v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = both.withColumn("version", F.last("v", ignorenulls=True).over(w)).filter("event_id is not null")
    return seen.join(F.broadcast(before), "d", "left").select("event_id", F.coalesce("version", "base.v").alias("version")).filter("version is not null")


@Q.add("star_rollup", "SELECT r_name, n_name, count(*) AS n_orders FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def _(spark, sf):
    o = load(spark, sf, "orders", "o_custkey").join(load(spark, sf, "customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    n = load(spark, sf, "nation", "n_nationkey", "n_name", "n_regionkey").join(load(spark, sf, "region", "r_regionkey", "r_name"), F.col("n_regionkey") == F.col("r_regionkey"))
    return o.join(n, F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n_orders"))


@Q.add("star_top_parts", "SELECT l_suppkey, l_partkey, n, r FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY n DESC, l_partkey) AS r FROM (SELECT l_suppkey, l_partkey, count(*) AS n FROM lineitem GROUP BY ALL)) WHERE r <= 3")
def _(spark, sf):
    c = load(spark, sf, "lineitem", "l_suppkey", "l_partkey").groupBy("l_suppkey", "l_partkey").agg(F.count("*").alias("n"))
    return c.withColumn("r", F.row_number().over(Window.partitionBy("l_suppkey").orderBy(F.desc("n"), "l_partkey")).cast("long")).filter("r <= 3")


@Q.add("star_semi_anti", "SELECT count(*) FILTER (EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)) AS with_orders, count(*) FILTER (NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)) AS without_orders FROM customer")
def _(spark, sf):
    c, o = load(spark, sf, "customer", "c_custkey"), load(spark, sf, "orders", "o_custkey")
    on = c["c_custkey"] == o["o_custkey"]
    return c.join(o, on, "left_semi").agg(F.count("*").alias("with_orders")).crossJoin(c.join(o, on, "left_anti").agg(F.count("*").alias("without_orders")))


@Q.add("events_json", "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    return load(spark, sf, "events", "props").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n"))


@Q.add("dialogue_ratio", f"SELECT {sc('avg(length(src) / length(tgt))')} AS mean_ratio, count(*) FILTER (length(src) <= 2 * length(tgt) AND length(tgt) <= 2 * length(src)) AS inside FROM b2", ("b2",))
def _(spark, sf):
    a, b = F.length("src"), F.length("tgt")
    return C.dialogue_bitext(spark, sf).agg(scaled(F.avg(length_ratio(a, b))).alias("mean_ratio"), F.count_if((a <= 2 * b) & (b <= 2 * a)).alias("inside"))


@Q.add("embedding_centroids", "SELECT label, i AS dim, " + sc("avg(x)", "1e4") + " AS mean FROM (SELECT label, unnest(embedding)::DOUBLE AS x, unnest(generate_series(1, len(embedding))) AS i FROM embeddings) GROUP BY ALL")
def _(spark, sf):
    e = load(spark, sf, "embeddings", "label", "embedding").select("label", F.posexplode("embedding").alias("i", "x"))
    return e.groupBy("label", (F.col("i") + 1).cast("long").alias("dim")).agg(scaled(F.avg(F.col("x").cast("double")), 1e4).alias("mean"))
