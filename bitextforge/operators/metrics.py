"""Accuracy measures: BLEU, TER, METEOR, word error rate, improvements, bootstrap, confusion."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import grams


def bleu_statistics(df: DataFrame, key: str = "sent_id", hyp: str = "hyp", ref: str = "ref", max_n: int = 4, lower: bool = True) -> DataFrame:
    """Per sentence and n: clipped matches and n-grams of the hypothesis; with the reference's length.

    hyp and ref are token arrays. N-grams of both sides are counted in one aggregation, so
    there is one exchange on (sentence, n, gram).
    """
    fold = (lambda c: F.transform(c, lambda t: F.lower(t))) if lower else F.col
    rows = None
    for n in range(1, max_n + 1):
        for side, c in (("h", hyp), ("r", ref)):
            one = df.select(key, F.lit(n).alias("n"), F.lit(side).alias("side"), F.explode(grams(fold(c), n)).alias("g"))
            rows = one if rows is None else rows.union(one)
    per = rows.groupBy(key, "n", "g").agg(F.count_if(F.col("side") == "h").alias("h"), F.count_if(F.col("side") == "r").alias("r"))
    return per.groupBy(key, "n").agg(F.sum(F.least("h", "r")).alias("matched"), F.sum("h").alias("total"), F.sum("r").alias("ref_total"))


def bleu(stats: DataFrame, by: list[str] | None = None, max_n: int = 4) -> DataFrame:
    """Corpus BLEU in 0..100 from summed sufficient statistics."""
    by = by or []
    s = stats.groupBy(*by, "n").agg(F.sum("matched").alias("m"), F.sum("total").alias("t"), F.sum("ref_total").alias("r"))
    precision = F.sum(F.when(F.col("m") > 0, F.log(F.col("m") / F.col("t"))).otherwise(F.lit(None)) / max_n)
    agg = s.groupBy(*by).agg(precision.alias("lp"), F.count_if(F.col("m") > 0).alias("some"), F.sum(F.when(F.col("n") == 1, F.col("t"))).alias("hyp_len"), F.sum(F.when(F.col("n") == 1, F.col("r"))).alias("ref_len"))
    brevity = F.least(F.lit(0.0), 1 - F.col("ref_len") / F.col("hyp_len"))
    return agg.select(*by, F.when(F.col("some") == max_n, 100 * F.exp(F.col("lp") + brevity)).otherwise(0.0).alias("bleu"), "hyp_len", "ref_len")


def sentence_bleu(stats: DataFrame, key: str = "sent_id", max_n: int = 4) -> DataFrame:
    """BLEU per sentence with one added to matches and totals beyond unigrams."""
    add = F.when(F.col("n") > 1, 1).otherwise(0)
    p = (F.col("matched") + add) / (F.col("total") + add)
    agg = stats.groupBy(key).agg(F.sum(F.log(p) / max_n).alias("lp"), F.count_if(p > 0).alias("some"), F.count("*").alias("rows"), F.sum(F.when(F.col("n") == 1, F.col("total"))).alias("h"), F.sum(F.when(F.col("n") == 1, F.col("ref_total"))).alias("r"))
    return agg.select(key, F.when((F.col("h") > 0) & (F.col("some") == F.col("rows")), 100 * F.exp(F.col("lp") + F.least(F.lit(0.0), 1 - F.col("r") / F.col("h")))).otherwise(0.0).alias("bleu"))


def edits(a: list, b: list) -> int:
    """Insertions, deletions and substitutions from a to b; common ends are cut off first."""
    lo = 0
    while lo < len(a) and lo < len(b) and a[lo] == b[lo]:
        lo += 1
    x, y = len(a), len(b)
    while x > lo and y > lo and a[x - 1] == b[y - 1]:
        x, y = x - 1, y - 1
    a, b = a[lo:x], b[lo:y]
    row = list(range(len(b) + 1))
    for i, v in enumerate(a, 1):
        corner, row[0] = row[0], i
        for j, u in enumerate(b, 1):
            corner, row[j] = row[j], corner if v == u else 1 + min(corner, row[j], row[j - 1])
    return row[-1]


def ter_edits(hyp: list, ref: list, max_size: int = 10, max_distance: int = 50) -> int:
    """Edits with block shifts: as long as a shift of a block that occurs in the reference saves more than its cost of one."""
    hyp, shifts = list(hyp), 0
    now = edits(hyp, ref)
    spans = {tuple(ref[i : i + n]): i for n in range(1, max_size + 1) for i in range(len(ref) - n + 1)}
    while now:
        best = None
        for i in range(len(hyp)):
            for n in range(1, min(max_size, len(hyp) - i) + 1):
                if tuple(hyp[i : i + n]) not in spans:
                    break
                if hyp[i : i + n] == ref[i : i + n]:
                    continue
                rest = hyp[:i] + hyp[i + n :]
                for k in range(max(0, i - max_distance), min(len(rest), i + max_distance) + 1):
                    if k == i or (k < len(rest) and k < len(ref) and hyp[i] not in ref[max(0, k - 1) : k + 2]):
                        continue
                    e = edits(rest[:k] + hyp[i : i + n] + rest[k:], ref)
                    if best is None or e < best[0]:
                        best = (e, rest[:k] + hyp[i : i + n] + rest[k:])
        if best is None or best[0] + 1 >= now:
            break
        now, hyp, shifts = best[0], best[1], shifts + 1
    return now + shifts


def _edits_of(count):
    """A vectorised column function of two token arrays."""

    @F.pandas_udf("long")
    def of(hyp: pd.Series, ref: pd.Series) -> pd.Series:
        return pd.Series([count(list(h), list(r)) for h, r in zip(hyp, ref, strict=True)], dtype="int64")

    return of


def ter(df: DataFrame, by: list[str] | None = None, hyp: str = "hyp", ref: str = "ref", shifts: bool = True) -> DataFrame:
    """Edits over reference words in per cent; without shifts it is the word error rate, an upper bound."""
    e = _edits_of(ter_edits if shifts else edits)(F.col(hyp), F.col(ref))
    from .translation import spread

    return spread(df).withColumn("_e", e).groupBy(*(by or [])).agg((100 * F.sum("_e") / F.sum(F.size(ref))).alias("ter"), F.sum("_e").alias("edits"))


def stem(w: str) -> str:
    """A light stem: common English and German endings go from words of five letters or more."""
    for e in ("ungen", "ings", "ung", "ing", "tion", "ly", "ed", "en", "er", "es", "em", "s", "e", "n"):
        if len(w) - len(e) >= 4 and w.endswith(e):
            return w[: -len(e)]
    return w


def meteor_parts(hyp: list, ref: list, stages: tuple[str, ...] = ("exact", "stem")) -> tuple[int, int]:
    """(matches, chunks) of a one-to-one alignment made stage by stage, each word taking the free partner that best continues a chunk."""
    match: dict[int, int] = {}
    for s in stages:
        f = stem if s == "stem" else (lambda w: w)
        taken = set(match.values())
        where: dict[str, list[int]] = {}
        for j, w in enumerate(ref):
            if j not in taken:
                where.setdefault(f(w), []).append(j)
        for i, w in enumerate(hyp):
            if i in match or not where.get(f(w)):
                continue
            want = match.get(i - 1, i - 1) + 1
            j = min(where[f(w)], key=lambda x: (abs(x - want), x))
            where[f(w)].remove(j)
            match[i] = j
    pairs = sorted(match.items())
    chunks = sum(1 for k, (i, j) in enumerate(pairs) if k == 0 or (pairs[k - 1][0] + 1, pairs[k - 1][1] + 1) != (i, j))
    return len(pairs), chunks


def meteor(df: DataFrame, by: list[str] | None = None, alpha: float = 0.9, beta: float = 3.0, gamma: float = 0.5, stages: tuple[str, ...] = ("exact", "stem"), hyp: str = "hyp", ref: str = "ref") -> DataFrame:
    """Corpus METEOR in 0..100 from summed matches, chunks and lengths. There is no synonym stage."""

    @F.pandas_udf("struct<m:long,c:long>")
    def parts(h: pd.Series, r: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([meteor_parts(list(a), list(b), stages) for a, b in zip(h, r, strict=True)], columns=["m", "c"], dtype="int64")

    s = df.withColumn("_p", parts(F.col(hyp), F.col(ref))).groupBy(*(by or [])).agg(F.sum("_p.m").alias("m"), F.sum("_p.c").alias("c"), F.sum(F.size(hyp)).alias("h"), F.sum(F.size(ref)).alias("r"))
    p, r = F.col("m") / F.col("h"), F.col("m") / F.col("r")
    f = p * r / (alpha * p + (1 - alpha) * r)
    return s.select(*(by or []), F.when(F.col("m") > 0, 100 * f * (1 - gamma * F.pow(F.col("c") / F.col("m"), F.lit(beta)))).otherwise(0.0).alias("meteor"))


def improvement(report: DataFrame, base: str) -> DataFrame:
    """Differences of every system to a base per test set and metric, absolute and in per cent; for error rates and perplexity a fall is a gain."""
    b = report.filter(F.col("system") == base).select("testset", "metric", F.col("value").alias("base"))
    sign = F.when(F.col("metric").isin("ter", "per", "perplexity"), -1.0).otherwise(1.0)
    out = report.filter(F.col("system") != base).join(F.broadcast(b), ["testset", "metric"])
    gain = sign * (F.col("value") - F.col("base"))
    return out.select("system", "testset", "metric", "value", gain.alias("gain"), (100 * gain / F.col("base")).alias("gain_pct"))


def bootstrap(a: DataFrame, b: DataFrame, n: int = 200, key: str = "sent_id") -> DataFrame:
    """Paired bootstrap of the BLEU difference of two systems: replicates are hash-seeded Poisson-like weights on sentences' statistics."""
    both = a.withColumn("system", F.lit("a")).union(b.withColumn("system", F.lit("b")))
    rep = both.withColumn("rep", F.explode(F.sequence(F.lit(1), F.lit(n))))
    u = F.pmod(F.xxhash64(F.col(key).cast("string"), "rep"), F.lit(1000003)) / 1000003.0
    weight = F.when(u < 0.3679, 0).when(u < 0.7358, 1).when(u < 0.9197, 2).when(u < 0.9810, 3).otherwise(4)
    s = rep.withColumn("w", weight)
    s = s.select("system", "rep", "n", *((F.col(c) * F.col("w")).alias(c) for c in ("matched", "total", "ref_total")))
    scores = bleu(s, ["system", "rep"]).groupBy("rep").pivot("system", ["a", "b"]).agg(F.first("bleu"))
    d = F.col("b") - F.col("a")
    return scores.agg(F.percentile(d, 0.025).alias("low"), F.percentile(d, 0.5).alias("median"), F.percentile(d, 0.975).alias("high"), F.avg((d > 0).cast("double")).alias("b_better"))


def confusion(df: DataFrame, truth: str, predicted: str) -> DataFrame:
    return df.groupBy(F.col(truth).alias("truth"), F.col(predicted).alias("predicted")).agg(F.count("*").alias("n"))
