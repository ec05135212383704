"""Holding what the supersteps make: small deltas as local relations, large ones in the shared folder."""

from __future__ import annotations

import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Rows of a superstep that may pass through the driver; beyond that they stay on the executors.
LOCAL_ROWS = 20_000
#: Rows of one ledger entry kept as a local relation before they are written out.
TAIL_ROWS = 60_000


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; one of our own only where none is set."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named:
        named = tempfile.mkdtemp(prefix="ruleflow-")
        sc.setCheckpointDir(named)
    return named


def write_out(df: DataFrame, *by: str) -> DataFrame:
    """df as Parquet in the shared folder, read again: no lineage, known size, outlives executors.

    `by` names columns that get folders of their own; each task writes its own files, so nothing is moved for it.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/ledger-{uuid.uuid4().hex}"
    (df.write.partitionBy(*by) if by else df.write).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def remove_out(df: DataFrame) -> None:
    """Deletes what write_out() wrote."""
    spark = df.sparkSession
    for name in {f.rsplit("/", 1)[0].split("/tag=")[0] for f in df.inputFiles()}:
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


class Held:
    """A set of rows that grows: written parts and one local tail, with its row count."""

    def __init__(self, spark: SparkSession, schema: T.StructType, local_rows: int = LOCAL_ROWS, tail_rows: int = TAIL_ROWS) -> None:
        self.spark, self.schema, self.count, self.local_rows, self.tail_rows = spark, schema, 0, local_rows, tail_rows
        self.parts: list[DataFrame] = []
        self.tail: pa.Table | None = None
        self._tail_frame: DataFrame | None = None
        self.index: dict = {}  # of the tail, see near.indexed()
        self._seen: set[tuple] | None = None

    @property
    def local(self) -> bool:
        """All rows are in the tail, so membership can be looked up here."""
        return not self.parts

    def table(self) -> pa.Table:
        """The rows of a local entry, in few pieces."""
        if self.tail.column(0).num_chunks > 64:
            self.tail = self.tail.combine_chunks()
        return self.tail

    def seen(self) -> set[tuple]:
        if self._seen is None:
            self._seen = set(tuples(self.tail)) if self.tail is not None else set()
        return self._seen

    def append(self, delta: Delta) -> None:
        if not delta.count:
            return
        self.count += delta.count
        if delta.table is None:
            self.parts.append(delta.frame)
            return
        self.tail = delta.table if self.tail is None else pa.concat_tables([self.tail, delta.table])
        self._tail_frame = None
        if self._seen is not None:
            self._seen.update(tuples(delta.table))
        if self.tail.num_rows > self.tail_rows:
            self._seen = None
            self.parts.append(write_out(local_frame(self.spark, self.tail.combine_chunks(), self.schema)))
            self.tail = None
            self.index.clear()

    def frame(self) -> DataFrame | None:
        if self.tail is not None and self._tail_frame is None:
            self._tail_frame = local_frame(self.spark, self.tail.combine_chunks(), self.schema)
        frames = self.parts + ([self._tail_frame] if self.tail is not None else [])
        return union(frames)

    def compact(self, at_least: int) -> None:
        """Many written parts become one."""
        if len(self.parts) >= at_least:
            self.parts = [write_out(union(self.parts))]


class Delta:
    """What one superstep adds to one ledger entry: a table if it is local, a frame in any case."""

    def __init__(self, spark: SparkSession, schema: T.StructType, count: int, table: pa.Table | None = None, frame: DataFrame | None = None) -> None:
        self.spark, self.schema, self.count, self.table, self._frame = spark, schema, count, table, frame

    @property
    def frame(self) -> DataFrame | None:
        if self._frame is None and self.count:
            self._frame = local_frame(self.spark, self.table, self.schema)
        return self._frame

    def only(self, rows: list[tuple], at: list[int]) -> Delta:
        """The rows at these places."""
        return Delta(self.spark, self.schema, len(at), table=self.table.take(pa.array(at, pa.int64())) if at else self.table.slice(0, 0))


def tuples(table: pa.Table) -> list[tuple]:
    return list(zip(*(c.to_pylist() for c in table.columns), strict=True))


def local_frame(spark: SparkSession, table: pa.Table, schema: T.StructType) -> DataFrame:
    return spark.createDataFrame(table, schema)


def union(frames: list[DataFrame]) -> DataFrame | None:
    out = None
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return out


class Settler:
    """Materialises groups of frames; a group is one Spark job, groups run side by side."""

    def __init__(self, spark: SparkSession, local_rows: int = LOCAL_ROWS) -> None:
        self.spark, self.local_rows = spark, local_rows
        self.expect_small = True
        self.jobs = 0

    def run(self, groups: list[dict], workers: int = 1) -> dict:
        groups = [g for g in groups if g]
        if workers > 1 and len(groups) > 1:
            with ThreadPoolExecutor(workers) as pool:
                done = list(pool.map(self.settle, groups))
        else:
            done = [self.settle(g) for g in groups]
        return {k: v for d in done for k, v in d.items()}

    def _packed(self, frames: dict) -> tuple[list, list, DataFrame]:
        keys = list(frames)
        layouts = [self._layout(frames[k].schema) for k in keys]
        width: dict[str, tuple[T.DataType, int]] = {}
        for cols in layouts:
            for kind, n, t in cols:
                width[kind] = (t, max(width.get(kind, (t, 0))[1], n + 1))
        return keys, layouts, union([self._pack(i, frames[k], layouts[i], width) for i, k in enumerate(keys)])

    def few(self, frames: dict) -> dict | None:
        """{name: Delta} if all rows together are few; None, after one bounded job, if they are not."""
        keys, layouts, packed = self._packed(frames)
        self.jobs += 1
        table = packed.limit(self.local_rows + 1).toArrow()
        if table.num_rows > self.local_rows:
            self.expect_small = False
            return None
        self.expect_small = 2 * table.num_rows <= self.local_rows  # a growing one is written at once, not tried first
        return {k: self._local(table, i, frames[k].schema, layouts[i]) for i, k in enumerate(keys)}

    def settle(self, frames: dict) -> dict:
        """{name: frame} to {name: Delta}, in one job while the group is small."""
        if self.expect_small and (done := self.few(frames)) is not None:
            return done
        keys, layouts, packed = self._packed(frames)
        self.jobs += 1
        kept = write_out(packed, "tag") if len(keys) > 1 else write_out(packed)
        counts = {r["tag"]: r["count"] for r in kept.groupBy("tag").count().collect()}  # one row per ledger entry
        self.expect_small = sum(counts.values()) * 4 < self.local_rows
        return {k: Delta(self.spark, frames[k].schema, counts.get(i, 0), frame=self._unpack(kept, i, frames[k].schema, layouts[i])) for i, k in enumerate(keys)}

    @staticmethod
    def _layout(schema: T.StructType) -> list[tuple[str, int, T.DataType]]:
        """A shared column for each field: the n-th of its type."""
        seen: dict[str, int] = {}
        out = []
        for f in schema.fields:
            kind = f.dataType.simpleString()
            out.append((kind, seen.setdefault(kind, 0), f.dataType))
            seen[kind] += 1
        return out

    @staticmethod
    def _name(kind: str, n: int) -> str:
        return f"c_{''.join(ch if ch.isalnum() else '_' for ch in kind)}_{n}"

    def _pack(self, tag: int, df: DataFrame, layout: list, width: dict) -> DataFrame:
        own = {self._name(kind, n): c for c, (kind, n, _) in zip(df.columns, layout, strict=True)}
        cols = [f"{tag} as tag"]
        for kind, (t, n) in width.items():
            for name in (self._name(kind, i) for i in range(n)):
                cols.append(f"`{own[name]}` as `{name}`" if name in own else f"cast(null as {t.simpleString()}) as `{name}`")
        return df.selectExpr(*cols)

    def _unpack(self, kept: DataFrame, tag: int, schema: T.StructType, layout: list) -> DataFrame:
        return kept.filter(F.col("tag") == tag).select(*[F.col(self._name(kind, n)).alias(f.name) for f, (kind, n, _) in zip(schema.fields, layout, strict=True)])

    def _local(self, table: pa.Table, tag: int, schema: T.StructType, layout: list) -> Delta:
        own = table.filter(pc.equal(table.column("tag"), tag))
        loose = T.StructType([T.StructField(f.name, f.dataType) for f in schema.fields])
        own = pa.Table.from_arrays([own.column(self._name(kind, n)) for kind, n, _ in layout], names=[f.name for f in schema.fields]).combine_chunks()
        return Delta(self.spark, loose, own.num_rows, table=own)
