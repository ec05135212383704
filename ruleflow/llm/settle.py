"""Cutting lineage through the shared folder, and components of a graph by alternating stars."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; one of our own only where none is set (local runs, tests)."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named:
        named = tempfile.mkdtemp(prefix="ruleflow-")
        sc.setCheckpointDir(named)
    return named


def settle(df: DataFrame) -> DataFrame:
    """A reliable checkpoint: survives the loss of any executor."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


def stash(df: DataFrame, *by: str) -> DataFrame:
    """df written as Parquet into the shared folder and read again (smaller than a checkpoint)."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/stash-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def spare(df: DataFrame, *stems: str) -> list[str]:
    """Column names that df does not have yet, one for each stem."""
    taken, out = {c.lower() for c in df.columns}, []
    for stem in stems:
        name = f"__{stem}"
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def unused(df: DataFrame, name: str) -> str:
    """name, with underscores added while df has a column of that name."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def drop_stash(df: DataFrame) -> None:
    """Deletes what stash() wrote, through the file system that Spark uses for it."""
    spark = df.sparkSession
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def release(spark: SparkSession) -> None:
    """Shuffle files of frames that nobody holds any more go at once; Spark deletes them when the driver's JVM collects its garbage."""
    gc.collect()  # frames in reference cycles hold their counterparts in the JVM
    spark._jvm.System.gc()


def components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Rows (node, root) of every node that has a link; root is the smallest node reachable.

    links: (a, b).  Each round points larger neighbours at the smallest neighbour of a node, then
    smaller ones likewise, until nothing moves; every step is a map-side combined minimum and a join.
    """
    edges = links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct()
    edges = settle(edges)
    mark = _mark(edges)
    for _ in range(max_rounds):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        kept = edges.join(least.withColumnRenamed("a", "c"), edges["b"] == F.col("c")).select("a", F.col("m").alias("b"))
        large = large.unionByName(kept).filter("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.withColumnRenamed("m", "b"))
        edges = settle(small.filter("a <> b").distinct())
        now = _mark(edges)
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())


def _mark(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.bit_xor(F.xxhash64("b", "a"))).first()
    return tuple(row)
