"""Structured-streaming forms: scoring of arrivals, running statistics, deduplication, joins of sides arriving apart."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import tokenise


def source(spark: SparkSession, path: str, schema, max_files: int = 1) -> DataFrame:
    """A stream of the Parquet files that arrive in a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def run_once(df: DataFrame, path: str, checkpoint: str, mode: str = "append", fmt: str = "parquet") -> None:
    """Works off what is there and stops."""
    q = df.writeStream.format(fmt).outputMode(mode).option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()


def score_arrivals(pairs: DataFrame, lm, delta: float = 0.1) -> DataFrame:
    """The bilingual cross-perplexity difference of each arriving pair (src, tgt), against frozen additive bigram counts.

    lm: per side two dictionaries of models {(ctx, word): c} and {ctx: C} and a vocabulary
    size, as `frozen` makes them. A stateless stream: each row is scored by itself.
    """
    import pandas as pd

    @F.pandas_udf("double")
    def score(src: pd.Series, tgt: pd.Series) -> pd.Series:
        import math

        def pp(tok, side, m):
            c2, c1, v = lm[side, m]
            words, total = [*tok, "</s>"], 0.0
            for a, b in zip(["<s>", *tok], words, strict=True):
                total -= math.log2((c2.get((a, b), 0) + delta) / (c1.get(a, 0) + delta * v))
            return 2 ** (total / len(words))

        return pd.Series([sum(abs(pp(t, s, "in") - pp(t, s, "out")) for s, t in (("src", list(x)), ("tgt", list(y)))) for x, y in zip(src, tgt, strict=True)], dtype=float)

    return pairs.withColumn("score", score(tokenise("src"), tokenise("tgt")))


def frozen(bt: DataFrame, limit: int = 2_000_000) -> dict:
    """The additive models of a bitext with domains as dictionaries, behind a check of their size."""
    from ..operators.lm import dual_counts

    c2, c1, v = dual_counts(bt)
    n = c2.count()
    if n > limit:
        raise ValueError(f"{n} bigrams are too many to ship to every task; prune to {limit}")
    sizes = {r.side: r.v for r in v.collect()}
    out = {(s, m): ({}, {}, sizes[s]) for s in sizes for m in ("in", "out")}
    for r in c2.toLocalIterator():
        for m, c in (("in", r.c_in), ("out", r.c_out)):
            if c:
                out[r.side, m][0][r.ctx, r.word] = c
    for r in c1.toLocalIterator():
        for m, c in (("in", r.h_in), ("out", r.h_out)):
            out[r.side, m][1][r.ctx] = c
    return out


def timed(df: DataFrame, late: str) -> DataFrame:
    """df with a watermark on ts, which is made a timestamp with a zone if it has none."""
    return df.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def tumbling(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Arrivals per day and type."""
    return timed(events, late).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select("w.start", "event_type", "n")


def sliding(events: DataFrame, late: str = "1 day") -> DataFrame:
    return timed(events, late).groupBy(F.window("ts", "1 day", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("w.start", "n")


def sessions(events: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    return timed(events, late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", "w.start", "n")


def running_grams(text: DataFrame, n: int = 2) -> DataFrame:
    """Running n-gram counts of arriving texts, for update mode."""
    from ..functions import grams

    return text.select(F.explode(grams(tokenise("text"), n)).alias("gram")).groupBy("gram").agg(F.count("*").alias("cnt"))


def distinct_pairs(pairs: DataFrame, late: str = "1 day") -> DataFrame:
    """First arrivals of equal pairs within the watermark."""
    return timed(pairs, late).dropDuplicatesWithinWatermark(["src", "tgt"])


def best_per_key(scored: DataFrame, key: str, n: int) -> DataFrame:
    """The n least scores seen so far of each key, kept as state; emits a key's list whenever it changes."""
    import pandas as pd

    def step(k, frames, state):
        held = list(state.get[0]) if state.exists else []
        for df in frames:
            held = sorted([*held, *df["score"].tolist()])[:n]
        state.update((held,))
        yield pd.DataFrame([(k[0], held)], columns=["key", "best"])

    return scored.groupBy(key).applyInPandasWithState(step, "key string, best array<double>", "best array<double>", "update", "NoTimeout")


def meet(src: DataFrame, tgt: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Source and target sides that arrive apart, joined by pair_id within an interval."""
    a = timed(src, late).select("pair_id", "src", F.col("ts").alias("ts_a"))
    b = timed(tgt, late).select(F.col("pair_id").alias("id_b"), "tgt", F.col("ts").alias("ts_b"))
    gap = F.expr(f"ts_b BETWEEN ts_a - INTERVAL {within} AND ts_a + INTERVAL {within}")
    return a.join(b, (F.col("pair_id") == F.col("id_b")) & gap).select("pair_id", "src", "tgt")
