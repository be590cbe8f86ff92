"""Cleaning, sources, functions and streaming forms."""

import pytest
from pyspark.sql import functions as F

from bitextforge import functions as fn
from bitextforge import sources, streaming
from bitextforge.operators import corpus as C


def test_published_corpus_sums():
    en, de = (860169, 52201, 794498, 41081, 120274, 38278, 5105968), (814863, 45773, 760444, 41081, 113792, 37631, 4949335)
    assert (sum(en), sum(de)) == (7012469, 6762919)
    assert (36050888 + 37456978, 34564547 + 35172840) == (73507866, 69737387)


def test_filters(spark):
    rows = [("1", "a b c", "x y z"), ("2", "a", "x y z"), ("3", "", "x"), ("4", None, "x"), ("5", "same", "same")]
    bt = C.first_pass(spark.createDataFrame(rows, "pair_id string, src string, tgt string"))
    assert {r.pair_id for r in bt.collect()} == {"1", "2"}
    assert {r.pair_id for r in C.token_ratio(bt).collect()} == {"1"}
    once = C.length_window(bt, 1, 2)
    assert once.collect() == C.length_window(once, 1, 2).collect()


def test_holdout_is_disjoint(spark):
    bt = spark.createDataFrame([(str(i),) for i in range(300)], "pair_id string")
    n = {r.split: r["count"] for r in C.holdout(bt, {"tune": 20, "curve": 30}, "s").groupBy("split").count().collect()}
    assert n == {"tune": 20, "curve": 30, "train": 250}


def test_url_round_trip(spark):
    df = spark.createDataFrame([("go to https://a.b/c?d=1 or www.x.y now",), ("none",)], "t string")
    out = df.select("t", fn.unmask_urls(fn.mask_urls("t"), fn.urls("t")).alias("u"), fn.mask_urls("t").alias("m")).collect()
    assert all(r.t == r.u for r in out) and out[0].m.count(fn.URL_MARK) == 2


def test_aligned_files(spark, tmp_path):
    (tmp_path / "a.en").write_text("one\ntwo\nthree\n")
    (tmp_path / "a.de").write_text("eins\nzwei\n")
    got = sources.read_aligned_text(spark, [str(tmp_path / "a.en")], [str(tmp_path / "a.de")], "c", "in", "en", "de").orderBy("pair_id").collect()
    assert [(r.src, r.tgt) for r in got] == [("one", "eins"), ("two", "zwei"), ("three", None)]


def test_sql_functions(spark):
    fn.register_sql(spark)
    assert spark.sql("SELECT perplexity(3D), pair_score(3D, 1D, 2D, 5D), len_ratio(1, 0)").first() == (8.0, 5.0, None)


def test_stream_equals_batch(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    events.select("ts", "event_type", "user_id").write.parquet(str(tmp_path / "in"))
    s = streaming.source(spark, str(tmp_path / "in"), events.select("ts", "event_type", "user_id").schema)
    q = streaming.tumbling(s).writeStream.format("memory").queryName("tumbled").outputMode("complete").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    want = events.withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select("w.start", "event_type", "n")
    assert sorted(map(tuple, spark.table("tumbled").collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("name", ["bitext_cipher", "clean_reason_codes"])
def test_queries_equal_sql(spark, sf_dir, name):
    import duckdb

    from bitextforge import plans

    c = duckdb.connect()
    for t in sources.TABLES:
        c.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    df = plans.QUERIES[name](spark, sf_dir)
    got = c.execute(plans.ORACLE[name])
    at = [[d[0] for d in got.description].index(x) for x in df.columns]
    assert sorted(tuple(map(str, r)) for r in df.collect()) == sorted(tuple(str(r[i]) for i in at) for r in got.fetchall())


def test_numbers_within_groups_of_any_size(spark):
    rows = [("big" if i % 10 else "small", i * 7919 % 1000) for i in range(1000)]
    df = spark.createDataFrame(rows, "g string, x int").repartition(5)
    got = C.numbered(df, ["g"], ["x"], "k").collect()
    for g in ("big", "small"):
        part = sorted((r.x, r.k) for r in got if r.g == g)
        assert [k for _, k in part] == list(range(1, len(part) + 1))


def test_language_of_both_sides(spark):
    docs = [("en", "the house and the garden"), ("de", "das haus und der garten")]
    w = C.profile_weights(C.language_profiles(spark.createDataFrame(docs, "lang string, text string"), (2,)), 2)
    bt = spark.createDataFrame([("1", "the garden", "der garten"), ("2", "der garten", "das haus"), ("3", "the house", None), ("4", "", "")], "pair_id string, src string, tgt string")
    got = {r.pair_id: (r.src_lang, r.tgt_lang) for r in C.pair_languages(bt, w, 2).collect()}
    assert got["1"] == ("en", "de") and got["2"] == ("de", "de") and got["3"][0] == "en" and len(got) == 4
    r = {x.pair_id: x.reason for x in C.reasons(C.first_pass(C.pair_languages(bt, w, 2)), tol=10.0, language=(F.col("src_lang") == "en") & (F.col("tgt_lang") == "de")).collect()}
    assert r == {"1": "kept", "2": "language"}


def test_sql_twins_of_whole_queries(spark, sf_dir):
    """A sample of registered queries against their SQL in DuckDB, as multisets of rows."""
    import os

    import duckdb

    from bitextforge import plans

    con = duckdb.connect()
    for f in os.listdir(sf_dir):
        if f.endswith(".parquet"):
            con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{sf_dir}/{f}'")
    for name in ("clean_reason_codes", "clean_language_pair", "counts_of_counts", "lm_normalisation", "lm_entropy", "bleu_sentence", "bleu_cased", "sel_batches", "rank_to_batch_range", "sel_average_precision", "curve_stop_rule", "phrase_relative", "score_quantiles"):
        df = plans.QUERIES[name](spark, sf_dir)
        cols = sorted(df.columns)
        got = con.execute(plans.ORACLE[name])
        at = [[d[0] for d in got.description].index(c) for c in cols]
        assert sorted(repr(tuple(r)) for r in df.select(*(f"`{c}`" for c in cols)).collect()) == sorted(repr(tuple(r[i] for i in at)) for r in got.fetchall()), name


def test_grams_of_batches_equal_grams_of_rows(spark, monkeypatch):
    # profiles and predictions without a row for each gram are those of the join
    texts = [("en", "The house"), ("en", ""), ("de", "Über öde Häuser"), ("de", "𝒳é"), (None, "x"), ("en", None)]
    df = spark.createDataFrame([(i % 4, lang, t) for i, (lang, t) in enumerate(texts)], "id int, lang string, text string")
    for n in (1, 2, 3):
        got = {(r.lang, r.gram): r.cnt for r in C.language_profiles(df, (n,)).collect()}
        rows = df.filter("text is not null").select("lang", F.explode(C.char_grams("text", n)).alias("gram")).groupBy("lang", "gram").count().collect()
        assert got == {(r.lang, r.gram): r["count"] for r in rows}
        w = C.profile_weights(C.language_profiles(df.filter("lang is not null"), (n,)), n)
        plain = sorted(map(tuple, C.predict_language_by_join(df, "id", w, n).collect()))
        monkeypatch.setattr(C, "predict_language_by_join", None)
        assert sorted(map(tuple, C.predict_language(df, "id", w, n).collect())) == plain
        monkeypatch.undo()
    none = spark.createDataFrame([], "gram string, lang string, lp double")
    assert C.predict_language(df, "id", none, 2).collect() == []
