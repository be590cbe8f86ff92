"""Data selection: pair scores, ranking, batches, learning curves."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import scaled
from ..sources import stage


def _difference(kind: str, side: str) -> Column:
    a, b = F.col(f"h_in_{side}"), F.col(f"h_out_{side}")
    if kind == "perplexity":
        a, b = F.pow(F.lit(2.0), a), F.pow(F.lit(2.0), b)
    return a - b


def score(kind: str = "perplexity", sides: tuple[str, ...] = ("src", "tgt"), absolute: bool = True) -> Column:
    """Sum over sides of the difference of the two models' perplexities (or entropies), with or without sign."""
    out = None
    for side in sides:
        d = _difference(kind, side)
        d = F.abs(d) if absolute else d
        out = d if out is None else out + d
    return out


#: The criteria by name; smaller is nearer to the domain.
CRITERIA = {
    "entropy_in": lambda: F.col("h_in_src"),
    "mono_ced_src": lambda: score("entropy", ("src",), False),
    "mono_ced_tgt": lambda: score("entropy", ("tgt",), False),
    "bi_ced": lambda: score("entropy", absolute=False),
    "bi_ced_abs": lambda: score("entropy"),
    "bi_cpd": lambda: score("perplexity"),
    "bi_cpd_signed": lambda: score("perplexity", absolute=False),
    "bi_cpd_one_side": lambda: score("perplexity", ("src",)),
}


def global_rank(df: DataFrame, *order, name: str = "rank") -> DataFrame:
    """Rank 1..n in a total order, without ever bringing all rows to one task.

    Rows are dealt out by ranges of the order and staged; partition sizes (one number per
    partition) become offsets; each partition numbers its own rows.
    """
    parts = stage(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    sizes = dict(parts.groupBy("_part").count().collect())
    offsets, at = [], 0
    for p in sorted(sizes):
        offsets.append((p, at))
        at += sizes[p]
    before = F.broadcast(df.sparkSession.createDataFrame(offsets or [(0, 0)], "_part int, _before long"))
    rn = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return parts.join(before, "_part").withColumn(name, (rn + F.col("_before")).cast("long")).drop("_part", "_before")


def rank(scored: DataFrame, by: Column | str = "score", direction: str = "asc") -> DataFrame:
    """Ranks pairs by score at a resolution of a thousandth, ties by id."""
    df = scored.withColumn("score_milli", scaled(by, 1e3))
    return global_rank(df, F.col("score_milli").asc() if direction == "asc" else F.col("score_milli").desc(), F.col("pair_id").asc())


def top(scored: DataFrame, n: int, direction: str = "asc") -> DataFrame:
    """The first n pairs: a top-k."""
    key = F.col("score_milli")
    return scored.orderBy(key.asc() if direction == "asc" else key.desc(), "pair_id").limit(n)


def share_of(n: int, per_myriad: int, up: bool = False) -> int:
    """So many ten-thousandths of n, in whole numbers; rounded up on demand and then at least 1."""
    return max(1, -(-n * per_myriad // 10000)) if up else n * per_myriad // 10000


def below(scored: DataFrame, bound: float, by: Column | str = "score") -> DataFrame:
    """The pairs whose score, at a resolution of a thousandth, is below a bound."""
    return scored.withColumn("score_milli", scaled(by, 1e3)).filter(F.col("score_milli") < round(bound * 1000))


def batches(ranked: DataFrame, size: int) -> DataFrame:
    return ranked.withColumn("batch", F.ceil(F.col("rank") / size).cast("long"))


def random_order() -> Column:
    """A repeatable random criterion."""
    return F.md5(F.concat(F.lit("select:"), F.col("pair_id")))


def precision_recall(ranked: DataFrame, n: int) -> DataFrame:
    """Hits among the first n, with precision and recall in parts per million."""
    hits = F.count_if((F.col("rank") <= n) & F.col("planted"))
    all_ = F.count_if(F.col("planted"))
    return ranked.agg(F.lit(n).cast("long").alias("n"), hits.alias("hits"), all_.alias("planted"), scaled(hits / F.lit(n)).alias("precision_ppm"), scaled(hits / all_).alias("recall_ppm"))


def recall_at(ranked: DataFrame, size: int) -> DataFrame:
    """Cumulative hits after each batch."""
    per = batches(ranked, size).groupBy("batch").agg(F.count("*").alias("n"), F.count_if(F.col("planted")).alias("h"))
    w = Window.orderBy("batch").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return per.select("batch", F.sum("n").over(w).alias("n_pairs"), F.sum("h").over(w).alias("hits"))


def area_under_curve(ranked: DataFrame) -> DataFrame:
    """The chance that a planted pair ranks before another one."""
    n, p = F.count("*"), F.count_if(F.col("planted"))
    s = F.sum(F.when(F.col("planted"), F.col("rank")))
    return ranked.agg((1 - (s - p * (p + 1) / 2) / (p * (n - p))).alias("auc"))


def average_precision(ranked: DataFrame) -> DataFrame:
    """The mean, over planted pairs, of the share of planted pairs up to their rank. Hits are numbered without one task for all."""
    hits = global_rank(ranked.filter("planted"), F.col("rank").asc(), name="hit")
    return hits.agg(F.avg(F.col("hit") / F.col("rank")).alias("average_precision"))


def overlap(a: DataFrame, b: DataFrame, n: int) -> DataFrame:
    """Rank correlation and the share of common pairs among the first n of two rankings."""
    j = a.select("pair_id", F.col("rank").alias("ra")).join(b.select("pair_id", F.col("rank").alias("rb")), "pair_id")
    both = F.count_if((F.col("ra") <= n) & (F.col("rb") <= n))
    return j.agg(scaled(F.corr("ra", "rb")).alias("spearman_ppm"), both.alias("both"), scaled(both / (2 * n - both)).alias("jaccard_ppm"))


def stop_step(curve: DataFrame, lower_is_better: bool = False, patience: int = 2) -> DataFrame:
    """(stop_step, best_step, best) of a curve (step, objective): it stops at the end of the first run of `patience` falls.

    The best step is that of the best objective up to the stop, ties to the smaller step.
    A curve has few rows, so its window is one task by nature.
    """
    sign = -1 if lower_is_better else 1
    w = Window.orderBy("step")
    c = curve.withColumn("o", F.col("objective") * sign).withColumn("fall", F.col("o") < F.lag("o").over(w))
    run = c.withColumn("run", F.sum(F.when(F.coalesce("fall", F.lit(False)), 0).otherwise(1)).over(w))
    c = run.withColumn("falls", F.sum(F.when(F.coalesce("fall", F.lit(False)), 1).otherwise(0)).over(Window.partitionBy("run").orderBy("step")))
    stop = c.agg(F.coalesce(F.min(F.when(F.col("falls") >= patience, F.col("step"))), F.max("step")).alias("stop_step"))
    return c.crossJoin(F.broadcast(stop)).filter("step <= stop_step").groupBy("stop_step").agg(F.min(F.struct((-F.col("o")).alias("o"), "step"))["step"].alias("best_step"))


def run_curve(train_and_score, n_batches: int, lower_is_better: bool = False, patience: int = 2):
    """Trains with 0, 1, 2.. batches until the objective has fallen `patience` times in a row; (trace, best step)."""
    trace, falls = [], 0
    for b in range(n_batches + 1):
        trace.append((b, float(train_and_score(b))))
        if b:
            worse = trace[-1][1] > trace[-2][1] if lower_is_better else trace[-1][1] < trace[-2][1]
            falls = falls + 1 if worse else 0
            if falls >= patience:
                break
    best = min(trace, key=lambda x: (x[1] if lower_is_better else -x[1], x[0]))[0]
    return trace, best


def perplexity_curve(train: DataFrame, ranked: DataFrame, dev: DataFrame, size: int, steps: int, delta: float = 0.1) -> DataFrame:
    """Dev perplexity of the target-side additive bigram model after 0..steps batches, all in one job.

    Counts are additive: each bigram of the dev set gets its counts per batch, and a running
    sum over the steps gives every model at once.
    """
    from .lm import events

    ev = lambda df, *keep: events(df.select(*keep, "tgt_tok"), "tgt_tok", 2).withColumn("ctx", F.get("hist", F.lit(0)))
    pool = batches(ranked, size)
    rows = ev(train.withColumn("batch", F.lit(0).cast("long")), "batch").select("batch", "ctx", "word").union(ev(pool, "batch").select("batch", "ctx", "word"))
    c = rows.groupBy("batch", "ctx", "word").agg(F.count("*").alias("c"))
    need = ev(dev).groupBy("ctx", "word").agg(F.count("*").alias("n"))
    grid = need.withColumn("step", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(steps).cast("long"))))
    two = grid.join(c.select("ctx", "word", F.col("batch").alias("step"), "c"), ["ctx", "word", "step"], "left")
    w = lambda *keys: Window.partitionBy(*keys).orderBy("step").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    two = two.withColumn("cw", F.sum(F.coalesce("c", F.lit(0))).over(w("ctx", "word")))
    one = need.select("ctx").distinct().withColumn("step", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(steps).cast("long"))))
    ctx = c.groupBy("ctx", F.col("batch").alias("step")).agg(F.sum("c").alias("h"))
    one = one.join(ctx, ["ctx", "step"], "left").withColumn("hw", F.sum(F.coalesce("h", F.lit(0))).over(w("ctx"))).select("ctx", "step", "hw")
    # the vocabulary is the same at every step: that of all data together
    v = F.broadcast(rows.agg((F.countDistinct("word") + 1).alias("v")))
    lp = F.log2((F.col("cw") + delta) / (F.col("hw") + delta * F.col("v")))
    out = two.join(one, ["ctx", "step"]).crossJoin(v).groupBy("step").agg((-F.sum(F.col("n") * lp) / F.sum("n")).alias("h"))
    return out.select("step", F.pow(F.lit(2.0), "h").alias("objective"))
