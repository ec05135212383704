"""Relational operators around the engine: thin, lazy, and expressed in Spark's own functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.udtf import UserDefinedTableFunction


def read(spark: SparkSession, path: str, form: str = "parquet", **options) -> DataFrame:
    return spark.read.format(form).options(**options).load(path)


def write(df: DataFrame, path: str, form: str = "parquet", partition_by: list[str] | None = None, mode: str = "error") -> None:
    out = df.write.format(form).mode(mode)
    (out.partitionBy(*partition_by) if partition_by else out).save(path)


def save_bucketed(df: DataFrame, table: str, keys: list[str], buckets: int, mode: str = "error") -> None:
    """A table whose buckets match the given columns of a stored pattern: lookups join without a shuffle."""
    df.write.bucketBy(buckets, *keys).sortBy(*keys).mode(mode).saveAsTable(table)


def save_sorted(df: DataFrame, path: str, keys: list[str], files: int) -> None:
    """Parquet files that each hold one range of the keys: a scan that knows the wanted values skips the others."""
    df.repartitionByRange(files, *keys).sortWithinPartitions(*keys).write.parquet(path)


def join(left: DataFrame, right: DataFrame, on, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """strategy: broadcast, merge, shuffle_hash, or None to leave it to the optimiser."""
    return left.join(right.hint(strategy) if strategy else right, on, how)


def range_join(points: DataFrame, spans: DataFrame, point: str, low: str, high: str, width: float, on: list[str] | None = None) -> DataFrame:
    """Pairs with low <= point < high through buckets of `width`: each span goes to the buckets it covers, so the join is
    an equality and no task meets all spans."""
    p = points.withColumn("bucket_", F.floor(F.col(point).cast("double") / width))
    s = spans.withColumn("bucket_", F.explode(F.sequence(F.floor(F.col(low).cast("double") / width), F.floor(F.col(high).cast("double") / width))))
    return p.join(s, [*(on or []), "bucket_"]).filter((F.col(low) <= F.col(point)) & (F.col(point) < F.col(high))).drop("bucket_")


def as_of(events: DataFrame, key: str, order: list[str], is_source: Column, value: Column, out: str) -> DataFrame:
    """For each row the value of the last source row of its key before it."""
    w = Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return events.withColumn(out, F.last(F.when(is_source, value), ignorenulls=True).over(w))


def top_k(df: DataFrame, k: int, *order: Column) -> DataFrame:
    return df.orderBy(*order).limit(k)


def salted_sum(df: DataFrame, keys: list[str], value: str, out: str, salt: Column, parts: int = 16) -> DataFrame:
    """Two-step sum for keys that hold a large share of all rows."""
    part = df.withColumn("salt_", F.pmod(F.xxhash64(salt), F.lit(parts))).groupBy(*keys, "salt_").agg(F.sum(value).alias(out))
    return part.groupBy(*keys).agg(F.sum(out).alias(out))


def session_bounds(df: DataFrame, key: str, ts: str, gap: str) -> DataFrame:
    return df.groupBy(key, F.session_window(ts, gap)).count()


def guard(f) -> Column:
    """A vectorised boolean guard for use in filter()."""
    return F.pandas_udf(f, "boolean")


def link_source(spark: SparkSession, name: str = "split_links") -> UserDefinedTableFunction:
    """A table function html -> href, registered for SQL."""

    @F.udtf(returnType="href string")
    class SplitLinks:
        def eval(self, html: str) -> Iterator[tuple[str]]:
            import re

            for m in re.finditer(r'href="([^"]+)"', html or ""):
                yield (m[1],)

    spark.udtf.register(name, SplitLinks)
    return SplitLinks


def grouped_range() -> Column:
    @F.pandas_udf("double")
    def spread(v: pd.Series) -> float:
        return float(v.max() - v.min())

    return spread
