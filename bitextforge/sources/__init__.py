"""Scans, sources and sinks."""

from __future__ import annotations

import gc
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
BITEXT = T.StructType([T.StructField(n, T.StringType()) for n in ("pair_id", "corpus", "domain", "src_lang", "tgt_lang", "src", "tgt")])


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table with only the columns asked for, so that the scan prunes."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def register(spark: SparkSession, sf_dir: str) -> None:
    """Views of all given tables for SQL users."""
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def read_bitext(spark: SparkSession, path: str, fmt: str = "tsv") -> DataFrame:
    """Pairs from tab-separated, JSON-lines or Parquet files, cast to the declared schema; damaged rows come with a null side."""
    if fmt == "tsv":
        return spark.read.schema(BITEXT).csv(path, sep="\t", quote="", mode="PERMISSIVE")
    if fmt == "json":
        return spark.read.schema(BITEXT).json(path)
    if fmt == "parquet":
        return spark.read.schema(BITEXT).parquet(path)
    raise ValueError(f"no bitext format {fmt!r}")


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _LineReader(DataSourceReader):
    def __init__(self, paths: list[str]):
        self.paths = paths

    def partitions(self):
        return [_File(p) for p in self.paths]

    def read(self, partition):
        import gzip
        import os

        name = os.path.basename(partition.path)
        with (gzip.open if name.endswith(".gz") else open)(partition.path, "rt", encoding="utf-8", newline="\n") as f:
            for i, line in enumerate(f, 1):
                yield name, i, line.rstrip("\n")


class NumberedLines(DataSource):
    """Text files with line numbers, one partition per file: `format("numbered_lines").option("paths", "a;b")`."""

    @classmethod
    def name(cls):
        return "numbered_lines"

    def schema(self):
        return "file string, line_no long, text string"

    def reader(self, schema):
        return _LineReader([p for p in self.options["paths"].split(";") if p])


def read_aligned_text(spark: SparkSession, src: list[str], tgt: list[str], corpus: str, domain: str, src_lang: str, tgt_lang: str) -> DataFrame:
    """Pairs from aligned line files, given in the same order for both sides; lines without a partner get a null side.

    Line numbers need whole files, so many moderate files scale and one huge one does not.
    """
    spark.dataSource.register(NumberedLines)
    sides = []
    for side, paths in (("src", src), ("tgt", tgt)):
        parts = None
        for i, p in enumerate(paths):
            one = spark.read.format("numbered_lines").option("paths", p).load().select(F.lit(i).alias("part"), "line_no", F.col("text").alias(side))
            parts = one if parts is None else parts.union(one)
        sides.append(parts)
    both = sides[0].join(sides[1], ["part", "line_no"], "full_outer")
    return both.select(F.concat_ws(":", F.lit(corpus), "part", "line_no").alias("pair_id"), *(F.lit(v).alias(k) for k, v in (("corpus", corpus), ("domain", domain), ("src_lang", src_lang), ("tgt_lang", tgt_lang))), "src", "tgt")


def write(df: DataFrame, path: str, partition_by: list[str] | None = None) -> None:
    """Parquet, partitioned by columns of few values such as corpus and domain."""
    w = df.write.mode("overwrite").option("compression", "zstd")
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)


def write_bucketed(df: DataFrame, table: str, keys: list[str], buckets: int) -> None:
    """A table bucketed and sorted by its keys, so that joins on them need no exchange on this side."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)


def write_arpa(lm: DataFrame, path: str, top: int) -> None:
    """A back-off model (gram, order, log2p, log2bow) as text files, one folder per order, base-10 logarithms."""
    log10 = lambda c: F.format_string("%.7f", F.col(c) / F.log2(F.lit(10.0)))
    for n in range(1, top + 1):
        rows = lm.filter(F.col("order") == n)
        body = F.concat_ws("\t", log10("log2p"), "gram", *([F.when(F.col("log2bow") != 0, log10("log2bow"))] if n < top else []))
        rows.select(body.alias("value")).sort("value").write.mode("overwrite").text(f"{path}/order={n}")


def read_arpa(spark: SparkSession, path: str) -> DataFrame:
    rows = spark.read.text(path)
    cut = F.split("value", "\t")
    factor = F.log2(F.lit(10.0))
    return rows.select(F.col("order").cast("int"), cut[1].alias("gram"), (cut[0].cast("double") * factor).alias("log2p"), (F.coalesce(F.get(cut, F.lit(2)).cast("double"), F.lit(0.0)) * factor).alias("log2bow"))


def write_phrase_text(table: DataFrame, path: str, features: list[str]) -> None:
    """Phrase pairs as delimited text, source ||| target ||| features."""
    numbers = F.concat_ws(" ", *(F.format_string("%.8f", F.col(f)) for f in features))
    table.select(F.concat_ws(" ||| ", "s", "t", numbers).alias("value")).write.mode("overwrite").text(path)


def read_phrase_text(spark: SparkSession, path: str, features: list[str]) -> DataFrame:
    cut = F.split("value", r" \|\|\| ")
    return spark.read.text(path).select(cut[0].alias("s"), cut[1].alias("t"), *(F.split(cut[2], " ")[i].cast("double").alias(f) for i, f in enumerate(features)))


def _shared(spark: SparkSession) -> str:
    """The session's checkpoint folder, which driver and executors share."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        import tempfile

        where = sc.getConf().get("spark.checkpoint.dir")
        if not where and sc.master.split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(where or tempfile.mkdtemp(prefix="checkpoints-"))
    return sc._jsc.sc().getCheckpointDir().get()


def stage(df: DataFrame, eager: bool = True) -> DataFrame:
    """Cuts lineage in iterative methods by a reliable checkpoint in the session's shared folder."""
    _shared(df.sparkSession)
    return df.checkpoint(eager)


def kept(df: DataFrame) -> DataFrame:
    """The rows of df as compressed Parquet in the session's shared folder: for texts, which a checkpoint keeps at full length."""
    spark = df.sparkSession
    path = f"{_shared(spark)}/{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def collect_garbage(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of plans that nobody holds any more, before the next exchange needs their room."""
    gc.collect()
    spark._jvm.System.gc()
