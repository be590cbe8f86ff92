"""Corpus preparation: views of the given tables as bitexts, cleaning, splits, statistics, language identification."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import SENTENCE_END, bucket, html_text, length_ratio, normalise_punct, tokenise
from ..sources import load, stage
from . import chargrams as G


def lines(docs: DataFrame) -> DataFrame:
    """Lines of documents, numbered from 1."""
    return docs.select("doc_id", "lang", "source", F.posexplode(F.split("text", "\n")).alias("i", "line")).select("doc_id", "lang", "source", (F.col("i") + 1).cast("long").alias("line_no"), "line")


def sentences(docs: DataFrame) -> DataFrame:
    """Sentences of documents, numbered from 1 within their line."""
    cut = lines(docs).select("doc_id", "lang", "source", "line_no", F.posexplode(F.split("line", SENTENCE_END)).alias("i", "text"))
    return cut.select("doc_id", "lang", "source", "line_no", (F.col("i") + 1).cast("long").alias("sent_no"), "text")


def assemble(parts: dict[str, DataFrame], domain: str) -> DataFrame:
    """All sub-corpora of a domain as one, each labelled."""
    out = None
    for name, df in parts.items():
        one = df.withColumn("corpus", F.lit(name)).withColumn("domain", F.lit(domain))
        out = one if out is None else out.unionByName(one, allowMissingColumns=True)
    return out


def cipher_bitext(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A bitext with known truth: English sentences and their word-by-word cipher.

    In style `in` a target word is the reversed source word; in style `out` words whose
    first letter's code divides by 5 also get an `o`. Neighbours change places when the
    first, at an odd place, has at most two letters.
    """
    s = sentences(load(spark, sf_dir, "documents", "doc_id", "text", "lang", "source").filter("lang = 'en'"))
    s = s.select("doc_id", "line_no", "sent_no", bucket("doc_id").alias("b"), tokenise("text").alias("src_tok")).filter(F.size("src_tok").between(3, 40))
    style_out = F.col("b") >= 23
    word = lambda w: F.concat(F.reverse(w), F.when(style_out & (F.ascii(w) % 5 == 0), "o").otherwise(""))
    s = s.withColumn("plain", F.transform("src_tok", word)).withColumn("n", F.size("src_tok"))
    short = lambda i: F.length(F.get("src_tok", i)) <= 2
    place = lambda i: F.when((i % 2 == 0) & (i + 1 < F.col("n")) & short(i), i + 1).when((i % 2 == 1) & short(i - 1), i - 1).otherwise(i)
    s = s.withColumn("tgt_tok", F.transform("plain", lambda _, i: F.get("plain", place(i))))
    s = s.withColumn("links", F.transform("src_tok", lambda _, i: F.struct((i + 1).cast("int").alias("i"), (place(i) + 1).cast("int").alias("j"))))
    return s.select(
        F.concat_ws(":", "doc_id", "line_no", "sent_no").alias("pair_id"), F.when(F.col("b") < 12, "in").otherwise("pool").alias("domain"), F.col("b").between(12, 22).alias("planted"),
        "b", "src_tok", "tgt_tok", "links",
    )


def as_text(bt: DataFrame) -> DataFrame:
    return bt.withColumn("src", F.array_join("src_tok", " ")).withColumn("tgt", F.array_join("tgt_tok", " "))


def dialogue_bitext(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's turn with the assistant's next turn, by a self equi-join."""
    c = load(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text")
    user = c.filter("role = 'user'").select("conv_id", "turn", F.col("text").alias("src"))
    answer = c.filter("role = 'assistant'").select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("text").alias("tgt"))
    return user.join(answer, ["conv_id", "turn"]).select(F.concat_ws(":", "conv_id", "turn").alias("pair_id"), "src", "tgt")


def numbered(df: DataFrame, keys: list[str], order: list[str], name: str) -> DataFrame:
    """df with its rows numbered from 1 within each group of keys, in order, however large a group is.

    Rows are dealt out by ranges of keys and order, so a large group spans many partitions.
    Each partition numbers its own rows of a group, and the group's rows in partitions before
    it (counts of (partition, group), no more than partitions and groups together) are added.
    """
    parts = stage(df.repartitionByRange(*keys, *order).withColumn("_part", F.spark_partition_id()))
    sizes = parts.groupBy(*keys, "_part").agg(F.count("*").alias("_n"))
    before = F.sum("_n").over(Window.partitionBy(*keys).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    sizes = sizes.select(*keys, "_part", F.coalesce(before, F.lit(0)).alias("_before"))
    rn = F.row_number().over(Window.partitionBy("_part", *keys).orderBy(*order))
    return parts.withColumn("_rn", rn).join(sizes, [*keys, "_part"]).withColumn(name, (F.col("_rn") + F.col("_before")).cast("long")).drop("_rn", "_before", "_part")


def zipped_bitext(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A noisy web corpus: the k-th English with the k-th German sentence of each source."""
    s = sentences(load(spark, sf_dir, "documents", "doc_id", "text", "lang", "source").filter("lang in ('en', 'de')")).withColumn("tok", tokenise("text")).filter("size(tok) > 0")
    s = numbered(s, ["source", "lang"], ["doc_id", "line_no", "sent_no"], "k")
    side = lambda lang, a, b: s.filter(F.col("lang") == lang).select("source", "k", F.col("text").alias(a), F.col("tok").alias(b))
    return side("en", "src", "src_tok").join(side("de", "tgt", "tgt_tok"), ["source", "k"]).withColumn("pair_id", F.concat_ws(":", "source", "k"))


def pair_languages(bt: DataFrame, weights: DataFrame, n: int) -> DataFrame:
    """bt with src_lang and tgt_lang, the language that each side reads as (null where no gram is known)."""
    sides = bt.select(F.explode(F.array(*(F.struct(F.struct("pair_id", F.lit(s).alias("side")).alias("k"), F.col(s).alias("text")) for s in ("src", "tgt")))).alias("x")).select("x.k", "x.text")
    got = predict_language(sides, "k", weights, n).groupBy(F.col("k.pair_id").alias("pair_id"))
    of = lambda s: F.max(F.when(F.col("k.side") == s, F.col("predicted"))).alias(f"{s}_lang")
    return bt.join(got.agg(of("src"), of("tgt")), "pair_id", "left")


def web_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages as text, with the language their markup states."""
    p = load(spark, sf_dir, "pages", "page_id", "url", "html")
    return p.select("page_id", "url", F.regexp_extract("html", r'(?i)<html[^>]*\blang="([a-z]+)', 1).alias("lang"), html_text("html").alias("text"))


# Cleaning: every rule is a reason, so that one pass tells what is kept and why the rest is not.


def first_pass(bt: DataFrame, src: str = "src", tgt: str = "tgt") -> DataFrame:
    """Normalises and tokenises both sides and drops pairs with a null or empty side or with equal sides."""
    out = bt.withColumn(src, normalise_punct(src)).withColumn(tgt, normalise_punct(tgt))
    out = out.withColumn("src_tok", tokenise(src)).withColumn("tgt_tok", tokenise(tgt))
    return out.filter((F.size("src_tok") > 0) & (F.size("tgt_tok") > 0) & (F.col(src) != F.col(tgt)))


def in_window(lo: int | None, hi: int | None) -> Column:
    """Both sides have lo..hi tokens; a bound of None is open."""
    ok = F.lit(True)
    for c in ("src_tok", "tgt_tok"):
        if lo is not None:
            ok = ok & (F.size(c) >= lo)
        if hi is not None:
            ok = ok & (F.size(c) <= hi)
    return ok


def length_window(bt: DataFrame, lo: int | None = 1, hi: int | None = 80) -> DataFrame:
    return bt.filter(in_window(lo, hi))


def ratio_ok(max_ratio: float = 2.0) -> Column:
    a, b = F.size("src_tok"), F.size("tgt_tok")
    return (a > 0) & (b > 0) & (F.greatest(a, b) <= F.least(a, b) * max_ratio)


def token_ratio(bt: DataFrame, max_ratio: float = 2.0) -> DataFrame:
    return bt.filter(ratio_ok(max_ratio))


def global_ratio(bt: DataFrame, ratio_kind: str = "mean_of_ratios", by: list[str] | None = None) -> DataFrame:
    """The corpus's ratio of source to target characters: one row, or one per group."""
    a, b = F.length("src").cast("double"), F.length("tgt").cast("double")
    g = F.avg(length_ratio(a, b)) if ratio_kind == "mean_of_ratios" else F.sum(a) / F.sum(b)
    return bt.groupBy(*(by or [])).agg(g.alias("g"))


def char_ratio(bt: DataFrame, tol: float = 0.20, ratio_kind: str = "mean_of_ratios", by: list[str] | None = None) -> DataFrame:
    """Pairs whose ratio lies within tol of the global one, bounds included. One row (or one per group) is broadcast."""
    g = F.broadcast(global_ratio(bt, ratio_kind, by))
    met = bt.join(g, by) if by else bt.crossJoin(g)
    r = length_ratio(F.length("src"), F.length("tgt"))
    return met.filter(r.between(F.col("g") * (1 - tol), F.col("g") * (1 + tol))).drop("g")


def reasons(bt: DataFrame, tol: float = 0.20, lo: int = 1, hi: int = 80, max_ratio: float = 2.0, language: Column | None = None) -> DataFrame:
    """bt with `reason`: the first rule that a pair breaks, or 'kept'. The global ratio is taken over pairs of the right language."""
    language = F.lit(True) if language is None else F.coalesce(language, F.lit(False))
    base = bt.withColumn("lang_ok", language)
    g = F.broadcast(global_ratio(base.filter("lang_ok")))
    r = length_ratio(F.length("src"), F.length("tgt"))
    out = base.crossJoin(g)
    ok_ratio = F.coalesce(r.between(F.col("g") * (1 - tol), F.col("g") * (1 + tol)), F.lit(False))
    reason = F.when(~F.col("lang_ok"), "language").when(~ok_ratio, "char_ratio").when(~in_window(lo, hi), "length").when(~ratio_ok(max_ratio), "token_ratio").otherwise("kept")
    return out.withColumn("reason", reason).drop("g", "lang_ok")


def removal(report: DataFrame, by: str) -> DataFrame:
    """Pairs by group and reason with totals (null), and each reason's share of its group in parts per million."""
    n = report.groupBy(by, "reason").count()
    rolled = report.rollup(by, "reason").agg(F.count("*").alias("n_pairs"))
    total = rolled.filter(F.col("reason").isNull()).select(F.col(by).alias("g"), F.col("n_pairs").alias("n_all"))
    del n
    out = rolled.join(F.broadcast(total), rolled[by].eqNullSafe(total["g"])).drop("g")
    return out.select(by, "reason", "n_pairs", F.floor(F.col("n_pairs") * 1000000 / F.col("n_all") + 0.5).cast("long").alias("ppm"))


def statistics(bt: DataFrame, by: list[str]) -> DataFrame:
    """Sentences and tokens of both sides by groups, with rolled-up totals (null)."""
    return bt.rollup(*by).agg(F.count("*").alias("n_sentences"), F.sum(F.size("src_tok")).cast("long").alias("src_tokens"), F.sum(F.size("tgt_tok")).cast("long").alias("tgt_tokens"))


def split_of(seed: str, shares: dict[str, int]) -> Column:
    """A split by the bucket of the hashed id: names with their percentages in order, the rest is train."""
    b, at, out = bucket(F.concat(F.lit(seed + ":"), F.col("pair_id"))), 0, None
    for name, share in shares.items():
        cond = (b >= at) & (b < at + share)
        out = F.when(cond, name) if out is None else out.when(cond, name)
        at += share
    return out.otherwise("train")


def holdout(bt: DataFrame, sizes: dict[str, int], seed: str) -> DataFrame:
    """Exactly the sizes asked for, in the order of a hash; the rest is train. The hash order's head is a top-k, not a full sort."""
    total = sum(sizes.values())
    key = F.md5(F.concat(F.lit(seed + ":"), F.col("pair_id")))
    head = bt.select("pair_id", key.alias("h")).orderBy("h", "pair_id").limit(total)
    rn = F.row_number().over(Window.orderBy("h", "pair_id"))
    out, at = None, 0
    for name, n in sizes.items():
        cond = rn.between(at + 1, at + n)
        out = F.when(cond, name) if out is None else out.when(cond, name)
        at += n
    named = head.select("pair_id", out.alias("split"))
    return bt.join(named, "pair_id", "left").withColumn("split", F.coalesce("split", F.lit("train")))


def dedup(bt: DataFrame, keys: tuple[str, ...] = ("src", "tgt")) -> DataFrame:
    """One pair of each equal (src, tgt): the one with the smallest id. Grouping keeps only hashes and ids in the shuffle."""
    h = [F.xxhash64(*keys).alias("h1"), F.sha2(F.concat_ws("\u0001", *keys), 256).alias("h2")]
    first = bt.select(*h, "pair_id").groupBy("h1", "h2").agg(F.min("pair_id").alias("pair_id")).select("pair_id")
    return bt.join(first, "pair_id", "left_semi")


def exclude(bt: DataFrame, held: DataFrame, keys: tuple[str, ...] = ("src", "tgt")) -> DataFrame:
    """Pairs whose texts do not occur in a held-out set."""
    return bt.join(held.select(*keys).distinct(), list(keys), "left_anti")


# Language identification by naive Bayes over character n-grams.


#: Weights up to this number of rows are shipped to the tasks (about 8 MB).
GRAMS = 300_000


def char_grams(text: Column | str, n: int) -> Column:
    t = padded(text)
    return F.transform(F.sequence(F.lit(1), F.greatest(F.length(t) - n + 1, F.lit(1))), lambda i: F.substr(t, i, F.lit(n)))


def padded(text: Column | str) -> Column:
    """A text lower-cased between two blanks, as its grams are taken."""
    return F.concat(F.lit(" "), F.lower(text if isinstance(text, Column) else F.col(text)), F.lit(" "))


def language_profiles(df: DataFrame, n: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """(lang, n, gram, cnt) over the texts of each language.

    Grams of up to three characters are counted batch by batch where the text lies, so that
    only counts are exchanged; longer ones become rows.
    """
    out = None
    short = tuple(k for k in n if k <= G.LONGEST)
    if short:
        out = df.select("lang", padded("text").alias("text")).filter("text is not null").mapInArrow(G.counter(short), "lang string, n int, gram string, cnt long")
    for k in n:
        if k > G.LONGEST:
            one = df.select("lang", F.lit(k).alias("n"), F.explode(char_grams("text", k)).alias("gram"), F.lit(1).cast("long").alias("cnt"))
            out = one if out is None else out.union(one)
    return out.groupBy("lang", "n", "gram").agg(F.sum("cnt").alias("cnt"))


def profile_weights(profiles: DataFrame, n: int, alpha: float = 0.5, least: int = 1) -> DataFrame:
    """(gram, lang, lp): additive log-probabilities of each gram in each language."""
    p = stage(profiles.filter((F.col("n") == n) & (F.col("cnt") >= least)))  # met four times, counted once
    total = p.groupBy("lang").agg(F.sum("cnt").alias("total"))
    kinds = p.agg(F.countDistinct("gram").alias("v"))
    full = p.select("gram").distinct().crossJoin(F.broadcast(total)).crossJoin(F.broadcast(kinds)).join(p.select("lang", "gram", "cnt"), ["lang", "gram"], "left")
    return full.select("gram", "lang", F.log2((F.coalesce("cnt", F.lit(0)) + alpha) / (F.col("total") + F.col("v") * alpha)).alias("lp"))


def predict_language(df: DataFrame, key: str, weights: DataFrame, n: int) -> DataFrame:
    """(key, predicted): the language of greatest summed log-probability over the known grams; ties go to the first by name.

    Weights of up to GRAMS rows, the usual case, are shipped and each text is weighed where
    it lies; more, or grams of more than three characters, meet the texts' grams in a join.
    """
    known = weights.filter("gram is not null and lang is not null").select("gram", "lang", "lp").limit(GRAMS + 1).toArrow() if n <= G.LONGEST else None
    if known is not None and known.num_rows <= GRAMS:
        model = G.Weights(known, n)
        kind = df.select(key).schema[0].dataType.simpleString()
        rows = df.select(F.col(key).alias("key"), padded("text").alias("text")).filter("text is not null").mapInArrow(model, f"key {kind}, known long, scores array<double>").filter("known > 0")
        sums = rows.groupBy("key").agg(*(F.sum(F.get("scores", F.lit(i))).alias(f"s{i}") for i in range(len(model.langs)))) if model.langs else None
        if sums is None:
            return rows.select(F.col("key").alias(key), F.lit(None).cast("string").alias("predicted")).filter("false")
        ranked = F.array(*(F.struct((-F.floor(F.col(f"s{i}") * 1e6 + 0.5)).alias("s"), F.lit(lang).alias("l")) for i, lang in enumerate(model.langs)))
        return sums.select(F.col("key").alias(key), F.array_min(ranked)["l"].alias("predicted"))
    return predict_language_by_join(df, key, weights, n)


def predict_language_by_join(df: DataFrame, key: str, weights: DataFrame, n: int) -> DataFrame:
    """predict_language for weights of any size: every gram of a text is a row."""
    rows = df.select(key, F.explode(char_grams("text", n)).alias("gram")).groupBy(key, "gram").agg(F.count("*").alias("c"))
    score = rows.join(weights, "gram").groupBy(key, "lang").agg(F.sum(F.col("c") * F.col("lp")).alias("score"))
    # scores are compared at a resolution that does not depend on the order of summation
    best = score.groupBy(key).agg(F.min(F.struct((-F.floor(F.col("score") * 1e6 + 0.5)).alias("s"), F.col("lang").alias("l"))).alias("m"))
    return best.select(key, F.col("m.l").alias("predicted"))
