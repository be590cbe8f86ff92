"""k-gram language models as tables: counting, estimators, back-off queries, entropy and perplexity.

A model is two tables: `probs` (order, ctx, word, p), interpolated probabilities of every
k-gram seen, and `backs` (order, ctx, g), the weight that a context leaves to the next
lower order; contexts are words joined by blanks. Both may carry further key columns (a
model or side label), so that one job counts and estimates several models.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import log2_near, of_units, units

BOS, EOS, UNK = "<s>", "</s>", "<unk>"


@dataclass
class Model:
    probs: DataFrame
    backs: DataFrame
    k: int
    keys: tuple[str, ...] = ()


def events(seg: DataFrame, tok: str, k: int) -> DataFrame:
    """One row per predicted word: pos, word and hist, the array of the k-1 words before it, padded at the start."""
    t = F.concat(F.array_repeat(F.lit(BOS), k - 1), F.col(tok), F.array(F.lit(EOS)))
    rows = seg.withColumn("padded", t).withColumn("pos", F.explode(F.sequence(F.lit(k), F.size("padded"))))
    return rows.withColumn("word", F.element_at("padded", F.col("pos"))).withColumn("hist", F.slice("padded", F.col("pos") - (k - 1), k - 1)).withColumn("pos", F.col("pos") - k + 1).drop("padded", tok)


def context(hist: str, n: int):
    """The last n-1 words of an array of words, joined; empty for n = 1."""
    h = F.col(hist)
    return F.array_join(F.slice(h, F.size(h) - (n - 1) + 1, n - 1), " ") if n > 1 else F.lit("")


def count(seg: DataFrame, tok: str, k: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """Counts of the padded k-grams: keys, hist, word, c. Lower orders are sums of these, so tokens are exploded once."""
    return events(seg.select(*keys, tok), tok, k).groupBy(*keys, "hist", "word").agg(F.count("*").alias("c"))


def vocabulary(seg: DataFrame, tok: str, min_count: int = 1) -> DataFrame:
    return seg.select(F.explode(tok).alias("word")).groupBy("word").agg(F.count("*").alias("c")).filter(F.col("c") >= min_count)


def replace_rare(seg: DataFrame, tok: str, vocab: DataFrame) -> DataFrame:
    """Tokens outside a vocabulary become the unknown word. The vocabulary is joined, not broadcast."""
    rows = seg.withColumn("_id", F.monotonically_increasing_id())
    words = rows.select("_id", F.posexplode(tok).alias("pos", "word")).join(vocab.select("word", F.lit(True).alias("known")), "word", "left")
    back = words.groupBy("_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", F.when(F.col("known"), F.col("word")).otherwise(UNK).alias("w")))), lambda x: x["w"]).alias("_t"))
    return rows.join(back, "_id", "left").withColumn(tok, F.coalesce("_t", F.array().cast("array<string>"))).drop("_id", "_t")


def by_order(counts: DataFrame, k: int, keys: tuple[str, ...] = (), continuation: bool = True) -> dict[int, DataFrame]:
    """For each order: keys, ctx, word, raw (occurrences) and a.

    a is the raw count at the top order; below it, with `continuation`, the number of
    distinct words seen before the gram, except for grams that open a sentence.
    """
    top = counts.select(*keys, F.col("hist").alias("h"), "word", F.col("c").alias("raw"), F.col("c").alias("a"))
    out = {k: top}
    for n in range(k - 1, 0, -1):
        up = out[n + 1]
        low = up.withColumn("h", F.slice("h", 2, n)).groupBy(*keys, "h", "word").agg(F.sum("raw").alias("raw"), F.count("*").alias("kinds"))
        a = F.when(F.get("h", F.lit(0)) == BOS, F.col("raw")).otherwise(F.col("kinds")) if continuation and n > 1 else (F.col("kinds") if continuation else F.col("raw"))
        out[n] = low.select(*keys, "h", "word", "raw", a.alias("a"))
    return {n: df.select(*keys, F.array_join("h", " ").alias("ctx"), "word", "raw", "a") for n, df in out.items()}


def counts_of_counts(tables: dict[int, DataFrame], keys: tuple[str, ...] = ()) -> DataFrame:
    """n1..n4 per order over the counts in a."""
    out = None
    for n, df in tables.items():
        one = df.groupBy(*keys).agg(F.lit(n).alias("order"), *(F.count_if(F.col("a") == r).alias(f"n{r}") for r in (1, 2, 3, 4)))
        out = one if out is None else out.union(one)
    return out


def discounts(coc: DataFrame, fallback: tuple[float, float, float] = (0.5, 1.0, 1.5)) -> DataFrame:
    """The three discounts per order; the fallback where a count of counts is zero or a discount leaves its range."""
    y = F.try_divide(F.col("n1").cast("double"), F.col("n1") + 2 * F.col("n2"))
    d = [F.lit(r * 1.0) - (r + 1) * y * F.try_divide(F.col(f"n{r + 1}"), F.col(f"n{r}")) for r in (1, 2, 3)]
    fine = (F.least("n1", "n2", "n3", "n4") > 0) & (d[0] > 0) & (d[1] > 0) & (d[2] > 0)
    return coc.withColumns({f"d{i + 1}": F.coalesce(F.when(fine, d[i]), F.lit(fallback[i])) for i in range(3)})


def estimate(counts: DataFrame, k: int, method: str = "kneser_ney", keys: tuple[str, ...] = (), discount: float | None = None) -> Model:
    """Interpolated model of all orders from k-gram counts.

    Methods: `kneser_ney` (modified, three discounts from counts of counts), `absolute`
    (one discount per order), `witten_bell`, `mle` (no mass left to lower orders).
    """
    tables = by_order(counts, k, keys, continuation=method == "kneser_ney")
    n1 = F.count_if(F.col("a") == 1)
    probs = backs = lower = None
    v = tables[1].groupBy(*keys).agg((F.countDistinct("word") + 1).alias("v"))
    for n in range(1, k + 1):
        t = tables[n]
        ctx = t.groupBy(*keys, "ctx").agg(F.sum("a").alias("s"), F.count("*").alias("kinds"), n1.alias("k1"), F.count_if(F.col("a") == 2).alias("k2"), F.count_if(F.col("a") > 2).alias("k3"))
        if method in ("kneser_ney", "absolute"):
            d = discounts(counts_of_counts({n: t}, keys))
            if method == "absolute":
                one = F.lit(discount) if discount is not None else F.coalesce(F.try_divide(F.col("n1").cast("double"), F.col("n1") + 2 * F.col("n2")), F.lit(0.5))
                d = d.withColumns({"d1": one, "d2": one, "d3": one})
            d = F.broadcast(d.select(*keys, "d1", "d2", "d3"))  # one row per model
            ctx = ctx.join(d, list(keys)) if keys else ctx.crossJoin(d)
            ctx = ctx.withColumn("g", (F.col("d1") * F.col("k1") + F.col("d2") * F.col("k2") + F.col("d3") * F.col("k3")) / F.col("s"))
            cut = F.when(F.col("a") == 1, F.col("d1")).when(F.col("a") == 2, F.col("d2")).otherwise(F.col("d3"))
            own = F.greatest(F.col("a") - cut, F.lit(0.0)) / F.col("s")
        elif method == "witten_bell":
            ctx = ctx.withColumn("g", F.col("kinds") / (F.col("s") + F.col("kinds")))
            own = F.col("a") / (F.col("s") + F.col("kinds"))
        elif method == "mle":
            ctx = ctx.withColumn("g", F.lit(0.0))
            own = F.col("a") / F.col("s")
        else:
            raise ValueError(f"no estimator {method!r}")
        rows = t.join(ctx, [*keys, "ctx"]).withColumn("own", own)
        if n == 1:
            b = F.broadcast(v)
            rows = rows.join(b, list(keys)) if keys else rows.crossJoin(b)
            rows = rows.withColumn("p", F.col("own") + F.col("g") / F.col("v"))
            unk = ctx.join(b, list(keys)) if keys else ctx.crossJoin(b)
            probs = rows.select(*keys, F.lit(1).alias("order"), "ctx", "word", "p").union(unk.select(*keys, F.lit(1), F.lit(""), F.lit(UNK), F.col("g") / F.col("v")))
        else:
            shorter = F.when(F.instr("ctx", " ") > 0, F.expr("substr(ctx, instr(ctx, ' ') + 1)")).otherwise("")
            low = lower.select(*keys, F.col("ctx").alias("short"), "word", F.col("p").alias("q"))
            rows = rows.withColumn("short", shorter).join(low, [*keys, "short", "word"]).withColumn("p", F.col("own") + F.col("g") * F.col("q"))
            probs = probs.union(rows.select(*keys, F.lit(n).alias("order"), "ctx", "word", "p"))
        lower = rows.select(*keys, "ctx", "word", "p")
        one = ctx.select(*keys, F.lit(n).alias("order"), "ctx", "g")
        backs = one if backs is None else backs.union(one)
    return Model(probs, backs, k, keys)


def additive(counts: DataFrame, delta: float, vocabulary_size) -> DataFrame:
    """Probabilities (c + delta) / (C + delta V) of the grams seen; V is a column or number."""
    total = F.sum("c").over(Window.partitionBy("hist"))
    return counts.withColumn("p", (F.col("c") + delta) / (total + F.lit(delta) * vocabulary_size))


def token_logprob(ev: DataFrame, model: Model, id_cols: list[str]) -> DataFrame:
    """log2 probability and matched order of every event (word, hist), by back-off without recursion.

    Each distinct (hist, word) asks once for its gram and context at every order above the
    first; one join with each table and one aggregation give the longest match and the
    weights of the longer contexts. The first order, whose context is empty, is looked up
    by word. Then the events are joined with what their kind has found.
    """
    k, keys = model.k, list(model.keys)
    kind = [*keys, "hist", "word"]
    kinds = ev.select(*kind).distinct()
    low = model.probs.filter("order = 1 and p > 0").select(*keys, "word", F.log2("p").alias("first"))
    if k > 1:
        asks = F.array(*(F.struct(F.lit(n).alias("order"), context("hist", n).alias("ctx")) for n in range(2, k + 1)))
        rows = kinds.select(*kind, F.explode(asks).alias("q")).select(*kind, "q.order", "q.ctx")
        met = rows.join(model.probs.filter("order > 1"), [*keys, "order", "ctx", "word"], "left").join(model.backs.filter("order > 1"), [*keys, "order", "ctx"], "left")
        known = F.col("p").isNotNull() & (F.col("p") > 0)
        kinds = met.groupBy(*kind).agg(F.max(F.when(known, F.struct("order", F.log2("p").alias("lp")))).alias("best"), F.sum(F.when(~known, F.log2("g"))).alias("longer"))
    else:
        kinds = kinds.withColumn("best", F.lit(None).cast("struct<order:int,lp:double>")).withColumn("longer", F.lit(0.0))
    kinds = kinds.join(low, [*keys, "word"], "left")
    unk = F.broadcast(model.probs.filter((F.col("word") == UNK) & (F.col("order") == 1)).select(*keys, F.log2("p").alias("unk")))
    kinds = kinds.join(unk, keys, "left") if keys else kinds.crossJoin(unk)
    lp = F.coalesce("best.lp", "first", "unk") + F.coalesce("longer", F.lit(0.0))
    matched = F.coalesce("best.order", F.when(F.col("first").isNotNull(), 1), F.lit(0))
    found = kinds.select(*kind, lp.alias("lp"), matched.alias("matched"))
    own = [*id_cols, *(c for c in keys if c not in id_cols)]
    return ev.select(*own, *(c for c in ("hist", "word") if c not in own)).join(found, kind).select(*own, "lp", "matched")


def normalisation(model: Model) -> DataFrame:
    """(order, ctx, total) of every context of a model of two orders: the sum of its probabilities over the vocabulary.

    Words not seen after a context share what it leaves over, in proportion to the lower order.
    """
    low = model.probs.filter("order = 1")
    one = low.agg(F.lit(1).alias("order"), F.lit("").alias("ctx"), F.sum("p").alias("total"))
    seen = model.probs.filter("order = 2").join(low.select("word", F.col("p").alias("q")), "word").groupBy("ctx").agg(F.sum("p").alias("s"), F.sum("q").alias("below"))
    two = seen.join(model.backs.filter("order = 2").select("ctx", "g"), "ctx")
    return one.union(two.select(F.lit(2).alias("order"), "ctx", (F.col("s") + F.col("g") * (1 - F.col("below"))).alias("total")))


def prune(counts: DataFrame, least: dict[int, int], k: int) -> DataFrame:
    """k-gram counts without those met fewer than `least` times, by length of the gram proper (padding not counted)."""
    proper = F.size(F.filter("hist", lambda h: h != BOS)) + 1
    keep = F.lit(True)
    for n, c in least.items():
        keep = keep & ((proper != n) | (F.col("c") >= c))
    return counts.filter(keep)


def stupid_backoff(ev: DataFrame, counts: DataFrame, k: int, id_cols: list[str], a: float = 0.4) -> DataFrame:
    """Relative frequencies at the longest seen order, times a for each order skipped; not a probability."""
    tables = by_order(counts, k, continuation=False)
    rows = ev
    score, skipped = None, None
    for n in range(k, 0, -1):
        t = tables[n].withColumn("f", F.col("raw") / F.sum("raw").over(Window.partitionBy("ctx"))).select(F.col("ctx").alias(f"ctx{n}"), "word", F.col("f").alias(f"f{n}"))
        rows = rows.withColumn(f"ctx{n}", context("hist", n)).join(t, [f"ctx{n}", "word"], "left")
        term = F.col(f"f{n}") * F.lit(a ** (k - n))
        score = term if score is None else F.coalesce(score, term)
        skipped = n
    del skipped
    return rows.select(*id_cols, F.coalesce(score, F.lit(0.0)).alias("s"))


def entropy(scored: DataFrame, by: list[str], count_eos: bool = True) -> DataFrame:
    """Cross-entropy and perplexity per group of scored events (lp, matched, and pos for count_eos)."""
    n = F.count("*") if count_eos else F.count("*") - 1
    return scored.groupBy(*by).agg((-F.sum("lp") / n).alias("h"), n.alias("n_events"), F.count_if(F.col("matched") == 0).alias("n_oov")).withColumn("pp", F.pow(F.lit(2.0), "h"))


def corpus_perplexity(scored: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Two to the mean negative log-probability of all events; not the mean of sentences' perplexities."""
    return scored.groupBy(*(by or [])).agg(F.pow(F.lit(2.0), -F.sum("lp") / F.count("*")).alias("pp"), F.count("*").alias("n_events"))


def coverage(scored: DataFrame) -> DataFrame:
    """Events answered at each order; 0 are unknown words."""
    return scored.groupBy("matched").agg(F.count("*").alias("n_events"))


def as_backoff_table(model: Model) -> DataFrame:
    """(gram, order, log2p, log2bow) rows for exchange in the usual text form; bow belongs to the gram as a context."""
    p = model.probs.select(F.concat_ws(" ", F.when(F.col("ctx") != "", F.col("ctx")), "word").alias("gram"), "order", F.log2("p").alias("log2p"))
    g = model.backs.filter("order > 1").select(F.col("ctx").alias("gram"), (F.col("order") - 1).alias("order"), F.log2("g").alias("log2bow"))
    # contexts that open a sentence are no grams of their own; they get the usual place-holder
    return p.join(g, ["gram", "order"], "full_outer").select("gram", "order", F.coalesce("log2p", F.lit(-99.0)).alias("log2p"), F.coalesce("log2bow", F.lit(0.0)).alias("log2bow"))


def from_backoff_table(table: DataFrame, k: int) -> Model:
    last = F.expr("substring_index(gram, ' ', -1)")
    ctx = F.when(F.col("order") > 1, F.expr("substr(gram, 1, length(gram) - length(substring_index(gram, ' ', -1)) - 1)")).otherwise("")
    probs = table.filter("log2p > -99").select("order", ctx.alias("ctx"), last.alias("word"), F.pow(F.lit(2.0), "log2p").alias("p"))
    backs = table.filter("log2bow <> 0").select((F.col("order") + 1).alias("order"), F.col("gram").alias("ctx"), F.pow(F.lit(2.0), "log2bow").alias("g"))
    return Model(probs, backs, k)


# The additive bigram pair of models of both domains, one job for all four.


def side_events(bt: DataFrame, extra: list[str]) -> DataFrame:
    """Bigram events (side, ctx, word) of both sides of a bitext."""
    both = bt.select(*extra, F.explode(F.array(F.struct(F.lit("src").alias("side"), F.col("src_tok").alias("tok")), F.struct(F.lit("tgt").alias("side"), F.col("tgt_tok").alias("tok")))).alias("x"))
    return events(both.select(*extra, "x.side", "x.tok"), "tok", 2).withColumn("ctx", F.get("hist", F.lit(0))).drop("hist")


def dual_counts(bt: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Bigram and context counts of the in-domain and the general model side by side, and vocabulary sizes: one exchange for four models."""
    ev = side_events(bt, ["domain"])
    c2 = ev.groupBy("side", "ctx", "word").agg(F.count_if(F.col("domain") == "in").alias("c_in"), F.count_if(F.col("domain") == "pool").alias("c_out"))
    c1 = c2.groupBy("side", "ctx").agg(F.sum("c_in").alias("h_in"), F.sum("c_out").alias("h_out"))
    v = c2.groupBy("side").agg((F.countDistinct("word") + 1).alias("v"))
    return c2, c1, v


def backoff_entropy(bt: DataFrame, score: DataFrame, extra: list[str], k: int = 5, method: str = "kneser_ney") -> DataFrame:
    """The columns of dual_entropy under interpolated back-off models of order k, two domains by two sides.

    Both domains' models of a side are counted and estimated in one job, keyed by domain;
    each kind of event is looked up once in each.
    """
    out = None
    for side in ("src", "tgt"):
        tok = f"{side}_tok"
        model = estimate(count(bt, tok, k, ("domain",)), k, method, ("domain",))
        both = score.select(*extra, tok, F.explode(F.array(F.lit("in"), F.lit("pool"))).alias("domain"))
        h = token_logprob(events(both, tok, k), model, list(extra)).groupBy(*extra)
        of = lambda m, d: (-F.avg(F.when(F.col("domain") == d, F.col("lp")))).alias(f"h_{m}_{side}")  # noqa: B023, E731
        one = h.agg(of("in", "in"), of("out", "pool"), F.count_if(F.col("domain") == "in").alias(f"n_{side}"))
        out = one if out is None else out.join(one, list(extra))
    return out


def dual_entropy(bt: DataFrame, score: DataFrame, extra: list[str], delta: float = 0.1) -> DataFrame:
    """Cross-entropies of both sides of each pair under both models, in one row per pair.

    The counts of both models sit in one row per bigram, so the pairs' events cross one
    exchange for four look-ups; the last aggregation pivots the sides. It sums whole numbers
    of a fixed unit, so the entropies do not depend on the order of the events.
    """
    c2, c1, v = dual_counts(bt)
    joined = c2.join(c1, ["side", "ctx"]).join(F.broadcast(v), "side")
    lp = joined.select("side", "ctx", "word", *(log2_near((F.col(f"c_{m}") + delta) / (F.col(f"h_{m}") + delta * F.col("v"))).alias(f"lp_{m}") for m in ("in", "out")))
    lp = lp.select("side", "ctx", "word", *(c.alias(f"{u}_{m}") for m in ("in", "out") for u, c in zip(("high", "low"), units(F.col(f"lp_{m}")), strict=True)))
    met = side_events(score, extra).join(lp, ["side", "ctx", "word"])
    kinds = [(m, s) for m in ("in", "out") for s in ("src", "tgt")]
    sums = [F.sum(F.when(F.col("side") == s, F.col(f"{u}_{m}"))).alias(f"{u}_{m}_{s}") for m, s in kinds for u in ("high", "low")]
    per = met.groupBy(*extra).agg(*sums, F.count_if(F.col("side") == "src").alias("n_src"), F.count_if(F.col("side") == "tgt").alias("n_tgt"))
    h = [(-F.try_divide(of_units(F.col(f"high_{m}_{s}"), F.col(f"low_{m}_{s}")), F.col(f"n_{s}"))).alias(f"h_{m}_{s}") for m, s in kinds]
    return per.select(*extra, *h, "n_src", "n_tgt")
