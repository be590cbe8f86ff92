"""Linear interpolation of language models and phrase tables, with weights fitted on held-out data."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def mixed(probs: str | Column, lam: list[float]) -> Column:
    """The weighted sum of an array of component probabilities."""
    p = F.col(probs) if isinstance(probs, str) else probs
    return F.aggregate(F.zip_with(p, F.array(*(F.lit(float(x)) for x in lam)), lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)


def perplexity_of(dev: DataFrame, lam: list[float]) -> float:
    """Perplexity of dev events (probs array, n) under a mixture."""
    return dev.agg(F.pow(F.lit(2.0), -F.sum(F.col("n") * F.log2(mixed("probs", lam))) / F.sum("n"))).first()[0]


def fit_em(dev: DataFrame, m: int, eps: float = 1e-6, max_iter: int = 100, start: list[float] | None = None) -> tuple[list[float], list[float]]:
    """Weights of least dev perplexity by expectation maximisation; (weights, perplexities before each step).

    dev has one row per distinct array of component probabilities, with its count n. Each
    step is one aggregation of m + 2 numbers over the cached rows.
    """
    dev = dev.groupBy("probs").agg(F.sum("n").alias("n")).cache()
    lam = start or [1.0 / m] * m
    trace = []
    for _ in range(max_iter):
        mix = mixed("probs", lam)
        got = dev.agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.log2(mix)).alias("l"), *(F.sum(F.col("n") * F.get("probs", F.lit(i)) * lam[i] / mix).alias(f"r{i}") for i in range(m))).first()
        trace.append(2 ** (-got.l / got.n))
        new = [got[f"r{i}"] / got.n for i in range(m)]
        done = max(abs(a - b) for a, b in zip(lam, new, strict=True)) < eps
        lam = new
        if done:
            break
    dev.unpersist()
    return lam, trace


def grid(dev: DataFrame, step: float = 0.01) -> DataFrame:
    """Perplexity of two components at every weight of a grid (lam_pct: per cent of the first)."""
    points = F.explode(F.sequence(F.lit(0), F.lit(round(1 / step))))
    lam = F.col("lam_pct") * step
    p = F.get("probs", F.lit(0)) * lam + F.get("probs", F.lit(1)) * (1 - lam)
    rows = dev.withColumn("lam_pct", points)
    return rows.groupBy("lam_pct").agg(F.pow(F.lit(2.0), -F.sum(F.col("n") * F.log2(p)) / F.sum("n")).alias("pp"))


def materialise(models: list[DataFrame], lam: list[float]) -> DataFrame:
    """One table of mixed probabilities (ctx, word, p) over the union of grams; a gram that a model lacks counts 0 there.

    A model has p, or c and total, whose quotient is p: then the weighted count is taken
    exactly, in decimals, and rounded once by the division, so that halves stay halves.
    """
    out = None
    for df, x in zip(models, lam, strict=True):
        p = F.col("p") * x if "p" in df.columns else (F.col("c").cast("long") * F.lit(Decimal(str(x)))).cast("double") / F.col("total")
        one = df.select("ctx", "word", p.alias("p"))
        out = one if out is None else out.union(one)
    return out.groupBy("ctx", "word").agg(F.sum("p").alias("p"))


def linear(a: DataFrame, b: DataFrame, lam: float | dict[str, float], features: list[str], missing: str = "zero") -> DataFrame:
    """Phrase tables (s, t, features) mixed feature by feature: lam times a's plus the rest times b's.

    A pair absent from a table counts 0 there (`zero`); with `renormalise`, a table that
    does not know the source phrase at all gives its weight to the other.
    """
    lam = dict.fromkeys(features, lam) if not isinstance(lam, dict) else lam
    x, y = (df.select("s", "t", *(F.col(f).alias(f"{f}_{tag}") for f in features)) for df, tag in ((a, "a"), (b, "b")))
    both = x.join(y, ["s", "t"], "full_outer")
    if missing == "renormalise":
        for df, tag in ((a, "a"), (b, "b")):
            both = both.join(df.select("s").distinct().withColumn(f"knows_{tag}", F.lit(1.0)), "s", "left")
    out = []
    for f in features:
        wa, wb = F.lit(float(lam[f])), F.lit(1.0 - lam[f])
        if missing == "renormalise":
            ka, kb = F.coalesce("knows_a", F.lit(0.0)), F.coalesce("knows_b", F.lit(0.0))
            wa, wb = F.try_divide(wa * ka, wa * ka + wb * kb), F.try_divide(wb * kb, wa * ka + wb * kb)
        out.append((F.coalesce(wa, F.lit(0.0)) * F.coalesce(f"{f}_a", F.lit(0.0)) + F.coalesce(wb, F.lit(0.0)) * F.coalesce(f"{f}_b", F.lit(0.0))).alias(f))
    return both.select("s", "t", *out)


def linear_many(tables: list[DataFrame], lam: list[float], features: list[str]) -> DataFrame:
    """Convex mixture of any number of tables: a union and one aggregation."""
    out = None
    for df, x in zip(tables, lam, strict=True):
        one = df.select("s", "t", *((F.col(f) * x).alias(f) for f in features))
        out = one if out is None else out.union(one)
    return out.groupBy("s", "t").agg(*(F.sum(f).alias(f) for f in features))


def weighted_counts(tables: list[DataFrame], weights: list[float]) -> DataFrame:
    """Instance weighting: phrase counts scaled by their domain's weight and added, before any division."""
    out = None
    for df, w in zip(tables, weights, strict=True):
        one = df.select("s", "t", (F.col("cnt") * w).alias("cnt"))
        out = one if out is None else out.union(one)
    return out.groupBy("s", "t").agg(F.sum("cnt").alias("cnt"))


def side_by_side(a: DataFrame, b: DataFrame, features: list[str]) -> DataFrame:
    """Both tables' features in one row for log-linear use; absent ones are null."""
    x, y = (df.select("s", "t", *(F.col(f).alias(f"{f}_{tag}") for f in features)) for df, tag in ((a, "a"), (b, "b")))
    return x.join(y, ["s", "t"], "full_outer")


def dev_pairs(dev_counts: DataFrame, tables: list[DataFrame], feature: str) -> DataFrame:
    """Rows for fit_em from phrase pairs of a development set: the feature in each table, with the pair's count."""
    out = dev_counts.select("s", "t", F.col("cnt").alias("n"))
    for i, df in enumerate(tables):
        out = out.join(df.select("s", "t", F.col(feature).alias(f"p{i}")), ["s", "t"], "left")
    return out.select(F.array(*(F.coalesce(f"p{i}", F.lit(0.0)) for i in range(len(tables)))).alias("probs"), "n").filter(F.exists("probs", lambda p: p > 0))
