"""Places shared by driver and executors, and iterative helpers that cut lineage there."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's `spark.checkpoint.dir`.

    Only a session whose executors run in the driver's own process (master `local`, as in
    tests) gets a temporary folder where none is set; elsewhere this raises.
    """
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        where = sc.getConf().get("spark.checkpoint.dir")
        if not where and not sc.master.split("[")[0] == "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(where or tempfile.mkdtemp(prefix="checkpoints-"))
    return sc._jsc.sc().getCheckpointDir().get()


_STAGED: dict[str, SparkSession] = {}


def cut(df: DataFrame) -> DataFrame:
    """The rows of df, written as a table that every executor can read again; lineage ends there.

    The table lies in the shared folder. It goes when it is handed to `dispose`, and at the
    latest when the driver's program ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    if not _STAGED:
        atexit.register(lambda: [_delete(p) for p in list(_STAGED)])
    _STAGED[path] = spark
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def dispose(*tables: DataFrame | None) -> None:
    """Deletes tables that `cut` has written, once their last reader is done; anything else is left alone."""
    for t in tables:
        if getattr(t, "staged_at", None) in _STAGED:
            _delete(t.staged_at)


def _delete(path: str) -> None:
    spark = _STAGED.pop(path)
    try:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # the session has ended already; the folder is the cluster's to clean
        pass


def drop_table(spark: SparkSession, name: str, path: str, now: bool = False) -> None:
    """Marks a named table for deletion with its files when the program ends, or deletes it at once."""
    if not _STAGED:
        atexit.register(lambda: [_delete(p) for p in list(_STAGED)])
    _STAGED[path] = spark
    if now:
        spark.sql(f"DROP TABLE IF EXISTS {name}")
        _delete(path)


def collect_garbage(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of plans that nobody holds any more, before the next exchange needs their room."""
    gc.collect()
    spark._jvm.System.gc()


def labels(spark: SparkSession, n: int) -> list[int]:
    """n whole numbers that Spark's hash deals out to n partitions, one to each."""
    if n == 1:
        return [0]
    of = F.pmod(F.hash(F.col("id").cast("int")), F.lit(n))
    found = {r.p: r.id for r in spark.range(0, 40 * n).groupBy(of.alias("p")).agg(F.min("id").alias("id")).collect()}
    spare = iter(range(40 * n, 41 * n))
    return [found.get(p) if p in found else next(spare) for p in range(n)]


def few(df: DataFrame, rows: int, each: int = 200_000) -> DataFrame:
    """df in no more tasks than so many rows need; an exchange above a small result then costs little."""
    return df.coalesce(max(1, rows // each + 1))


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """Connected components of undirected edges (a, b): every node with its smallest reachable node.

    Alternates large-star and small-star steps, which need a number of rounds that is
    logarithmic in the longest path. Each step only sends a node's neighbours through
    aggregations with partial sums, and lineage is cut after every round. Returns
    (node, component); nodes without edges are absent.
    """
    current = cut(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    digest = [F.count("*").alias("n"), F.expr("bit_xor(xxhash64(a, b))").alias("x"), F.expr("sum(cast(pmod(xxhash64(b, a), 1000003) as bigint))").alias("s")]
    now = current.agg(*digest).first()
    for _ in range(rounds):
        if not now.n:
            break
        n = 2 * now.n
        sides = current.select("a", "b").union(current.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = few(sides.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m")), n)
        large = few(sides.filter("b > a").join(least, "a"), n).select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = cut(few(large.filter("a <> b").distinct(), n))
        dispose(current)
        least = few(large.groupBy("a").agg(F.min("b").alias("m")), n)
        small = few(large.join(least, "a"), n).select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
        current = cut(few(small.filter("a <> b").distinct(), n))
        dispose(large)
        before, now = now, current.agg(*digest).first()
        if now == before:
            break
    else:
        raise RuntimeError(f"components have not settled after {rounds} rounds")
    return current.select(F.col("a").alias("node"), F.col("b").alias("component")).union(current.select(F.col("b"), F.col("b")).distinct())


def joined(merged: DataFrame | None, links: DataFrame) -> DataFrame:
    """(node, component) after further links: components of the old components, so that only new links are worked on."""
    if merged is None:
        return cut(components(links))
    for x in "ab":
        links = links.join(merged.select(F.col("node").alias(x), F.col("component").alias(f"c{x}")), x, "left").withColumn(x, F.coalesce(f"c{x}", x)).drop(f"c{x}")
    found = components(links)
    new = cut(found)
    old = merged.join(new.select(F.col("node").alias("component"), F.col("component").alias("into")), "component", "left")
    fresh = new.join(merged.select("node"), "node", "left_anti")
    out = cut(old.select("node", F.coalesce("into", "component").alias("component")).union(fresh.select("node", "component")))
    dispose(new, merged)
    return out
