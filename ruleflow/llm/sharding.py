"""Sharding along a Hilbert curve.

Four metadata dimensions (size, language, source, id) are quantised to `BITS` bits each, order kept (texts by cuts at a bounded
sample of their distinct values, so that common beginnings do not matter);
the cell's index on the Hilbert curve orders the documents, so that neighbours agree in most
dimensions, and the order is cut into runs.  A run's minima and maxima then prune files in each
dimension.  The law is `rows`: the counts of any two shards differ by one at most.

The rank of a row needs no global sort: counts of cells (at most 2^(4 BITS), so bounded) give the start of
each cell, counts of digest buckets inside a cell (bounded too) the start of each bucket, and only a bucket is
ordered row by row, by (crc, id).

Defined results: a null text has size 1 and crc 0; null language or source sort first; rows that are equal in
id and text take neighbouring slots; an empty table gives no rows; other columns are not looked at.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import NumericType

BITS, DIMS = 4, 4
#: Values of a text dimension that its cuts are taken from.
SAMPLE = 4096
_CRC_BITS, _ID_BITS = 6, 12


def hilbert_rank(coords: np.ndarray, bits: int) -> np.ndarray:
    """Index on the curve of each row of coords (n x d, each below 2^bits); Gray code and axis rotations."""
    x = np.array(coords, np.int64).T.copy()
    d = len(x)
    for level in range(bits - 1, 0, -1):
        bit, low = 1 << level, (1 << level) - 1
        for i in range(d):
            on = (x[i] & bit) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] = np.where(on, x[0] ^ low, x[0] ^ swap)
            x[i] ^= swap
    for i in range(1, d):
        x[i] ^= x[i - 1]
    flip = np.zeros_like(x[0])
    for level in range(bits - 1, 0, -1):
        flip = np.where(x[d - 1] & (1 << level), flip ^ ((1 << level) - 1), flip)
    x ^= flip
    out = np.zeros_like(x[0])
    for level in range(bits - 1, -1, -1):
        for i in range(d):
            out = (out << 1) | ((x[i] >> level) & 1)
    return out


def _cuts(df: DataFrame, cols: list[str], cells: int) -> dict[str, list[str]]:
    """For each column, at most cells - 1 values that part its distinct values about evenly, in order.

    One value is taken from each of SAMPLE digest cells, by a second digest, so that all rows take part and what reaches
    the driver is bounded; the cuts place rows on the curve, the law holds for any.
    """
    if not cols:
        return {}
    value = F.explode(F.array(*[F.struct(F.lit(k).alias("dim"), F.substring(c, 1, 64).alias("v")) for k, c in enumerate(cols)])).alias("x")
    cell = F.pmod(F.xxhash64("v"), F.lit(SAMPLE))
    spots = df.select(value).select("x.*").filter("v is not null").groupBy("dim", cell.alias("cell")).agg(F.min_by("v", F.xxhash64("v", F.lit(1))).alias("v")).collect()
    out = {}
    for k, c in enumerate(cols):
        own = sorted({r["v"] for r in spots if r["dim"] == k})
        out[c] = sorted({own[len(own) * i // cells] for i in range(1, cells)}) if own else []
    return out


def _code(col: Column, cuts: list[str]) -> Column:
    """How many cuts lie at or below a value; null is 0."""
    code = F.lit(0)
    for cut in cuts:
        code = code + F.when(col >= F.lit(cut), 1).otherwise(0)
    return F.coalesce(code, F.lit(0))


def hilbert_shards(docs: DataFrame, n_shards: int = 8, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """Rows (id, size, text_crc32, hilbert, shard, slot)."""
    body = F.coalesce(F.col(text_col), F.lit(""))
    meta = docs.select(
        F.col(id_col).alias("rid"),
        (F.octet_length(body) + 1).cast("bigint").alias("size"),
        F.crc32(F.encode(body, "UTF-8")).alias("crc"),
        F.col(lang_col).cast("string").alias("lang"),
        F.col(source_col).cast("string").alias("source"),
    )
    cells = 1 << BITS
    number = isinstance(meta.schema["rid"].dataType, NumericType)
    span = meta.agg(F.count("*").alias("n_rows"), *([F.min("rid").alias("lo"), F.max("rid").alias("hi")] if number else [])).first()
    m = meta.withColumn("rid_text", F.col("rid").cast("string"))
    cuts = _cuts(m, ["lang", "source"] + ["rid_text"] * (not number), cells)
    m = m.withColumn("q_lang", _code(F.col("lang"), cuts["lang"])).withColumn("q_source", _code(F.col("source"), cuts["source"])).withColumn("n_rows", F.lit(span["n_rows"]).cast("bigint"))
    if number:
        lo, hi = float(span["lo"] or 0), float(span["hi"] or 0)
        scaled = F.floor((F.col("rid").cast("double") - lo) / (hi - lo + 1) * cells)
        m = m.withColumn("q_id", F.least(F.coalesce(scaled, F.lit(0)), F.lit(cells - 1)).cast("int"))
    else:
        m = m.withColumn("q_id", _code(F.col("rid_text"), cuts["rid_text"]))
    m = m.withColumn("q_size", F.least(F.lit(cells - 1), F.floor(F.log2("size"))).cast("int"))

    @F.pandas_udf("long")
    def curve(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series) -> pd.Series:
        return pd.Series(hilbert_rank(np.stack([a, b, c, d], axis=1), BITS))

    m = m.select("rid", "size", "crc", "n_rows", curve("q_lang", "q_source", "q_size", "q_id").alias("cell"))
    spread = F.shiftright(F.xxhash64("rid"), 64 - _ID_BITS) + (1 << (_ID_BITS - 1))
    m = m.withColumn("bucket", F.shiftright("crc", 32 - _CRC_BITS) * (1 << _ID_BITS) + spread)
    buckets = m.groupBy("cell", "bucket").agg(F.count("*").alias("n"))
    cell_n = buckets.groupBy("cell").agg(F.sum("n").alias("n"))
    before = lambda w: F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    cell_at = cell_n.select("cell", before(Window.orderBy("cell")).alias("cell_at"))
    bucket_at = buckets.select("cell", "bucket", before(Window.partitionBy("cell").orderBy("bucket")).alias("bucket_at"))
    starts = bucket_at.join(cell_at, "cell").select(F.col("cell").alias("c"), F.col("bucket").alias("b"), (F.col("cell_at") + F.col("bucket_at")).alias("start"))
    own = F.row_number().over(Window.partitionBy("cell", "bucket").orderBy("crc", "rid")) - 1
    ranked = m.withColumn("own", own).join(starts, (F.col("cell") == F.col("c")) & (F.col("bucket") == F.col("b")))
    ranked = ranked.withColumn("rank", F.col("start") + F.col("own")).withColumn("shard", F.expr(f"cast((rank * {n_shards}) div n_rows as int)"))
    first = F.expr(f"(cast(shard as bigint) * n_rows + {n_shards - 1}) div {n_shards}")
    return ranked.select(F.col("rid").alias(id_col), "size", F.col("crc").alias("text_crc32"), F.col("cell").alias("hilbert"), "shard", (F.col("rank") - first).alias("slot"))


def write_shards(docs: DataFrame, path: str, n_shards: int = 8, **cols: str) -> None:
    """The documents with their columns, one folder per shard, in slot order inside each file."""
    id_col = cols.get("id_col", "doc_id")
    at = hilbert_shards(docs, n_shards, **cols).select(F.col(id_col).alias("__id"), F.col("text_crc32").alias("__crc"), "shard", "slot")
    keyed = docs.withColumn("__c", F.crc32(F.encode(F.coalesce(F.col(cols.get("text_col", "text")), F.lit("")), "UTF-8")))
    w, v = Window.partitionBy("__id", "__crc").orderBy("slot"), Window.partitionBy(id_col, "__c").orderBy(F.lit(0))
    keyed, at = keyed.withColumn("__k", F.row_number().over(v)), at.withColumn("__k2", F.row_number().over(w))
    joined = keyed.join(at, (F.col(id_col).eqNullSafe(F.col("__id"))) & (F.col("__c") == F.col("__crc")) & (F.col("__k") == F.col("__k2")))
    joined.drop("__c", "__id", "__crc", "__k", "__k2").repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
