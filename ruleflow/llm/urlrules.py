"""URL filters as a sort-merge range join.

A host is written with its labels reversed and each closed by a dot (`www.example.com` becomes
`com.example.www.`), so that a rule's host is a prefix of its own and all its subdomains' keys: one interval
of the sorted keys, and any two intervals are nested or apart.  Addresses and rules are dealt into
ranges of (host key, path, digest of the id); a rule goes to every range that its interval touches.  One sorted
sweep of a range then keeps the stack of rules whose intervals are open, and for each address looks up
the longest path prefix at each level of the stack.  The longest rule wins (host and path together;
ties: the longer host, then block).

The range bounds come from a bounded sample (one address of each of `SAMPLE_CELLS` digest cells);
they only decide which task judges an address, never the verdict.

Defined results: a null address, or one without `://`, has an empty host and path, which no rule fits, and
gets the default verdict; an empty rule table gives every address the default; rules with a null or empty host are
left out, a null path is empty; repeated addresses are judged alike; other columns are not looked at.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right, insort
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SAMPLE_CELLS = 4096
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def url_host(url: Column) -> Column:
    rest = F.substring(url, F.instr(url, "://") + 3, F.length(url))
    return F.when(F.instr(url, "://") > 0, F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), _UPPER, _LOWER)).otherwise(F.lit(""))


def url_path(url: Column) -> Column:
    rest = F.substring(url, F.instr(url, "://") + 3, F.length(url))
    return F.when(F.instr(url, "://") > 0, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)).otherwise(F.lit(""))


def host_key(host: Column) -> Column:
    return F.concat(F.array_join(F.reverse(F.split(host, "[.]", -1)), "."), F.lit("."))


class Sweep:
    """The open rules of one range, outermost first."""

    def __init__(self) -> None:
        self.stack: list[tuple[str, dict[str, tuple[tuple, str, str]], list[int]]] = []  # host key, rules by path, lengths of paths

    def close(self, key: str) -> None:
        while self.stack and not key.startswith(self.stack[-1][0]):
            self.stack.pop()

    def open(self, key: str, host: str, path: str, action: str) -> None:
        self.close(key)
        if not self.stack or self.stack[-1][0] != key:
            self.stack.append((key, {}, []))
        rank = (len(host) + len(path), len(host), action == "block")
        _, own, lengths = self.stack[-1]
        if path not in own or own[path][0] < rank:
            own[path] = (rank, host + path, action)
        if len(path) not in lengths:
            insort(lengths, len(path), key=lambda n: -n)

    def judge(self, key: str, path: str) -> tuple[str | None, str | None]:
        self.close(key)
        best = None
        for _, paths, lengths in self.stack:
            for cut in lengths:
                hit = paths.get(path[:cut]) if cut <= len(path) else None
                if hit:
                    best = hit if best is None or hit[0] > best[0] else best
                    break
        return (best[1], best[2]) if best else (None, None)


def judge_urls(pages: DataFrame, rules: DataFrame, *, id_col: str = "page_id", url_col: str = "url", default: str = "allow") -> DataFrame:
    """Rows (id, host, path, rule, verdict) for every row of pages; rules: (host, path, action)."""
    spark = pages.sparkSession
    ranges = int(spark.conf.get("spark.sql.shuffle.partitions"))
    addresses = pages.select(F.col(id_col).alias("rid"), F.col(url_col).alias("url")).select("rid", url_host(F.col("url")).alias("host"), url_path(F.col("url")).alias("path"))
    addresses = addresses.withColumn("hkey", host_key(F.col("host"))).withColumn("salt", F.xxhash64("rid"))
    cell = F.pmod(F.xxhash64("salt", F.lit(7)), F.lit(SAMPLE_CELLS))
    spots = addresses.groupBy(cell.alias("cell")).agg(F.min_by(F.struct("hkey", "path", "salt"), F.xxhash64("salt", F.lit(8))).alias("s")).select("s.*").collect()
    spots = sorted(tuple(s) for s in spots)
    bounds = sorted({spots[len(spots) * i // ranges] for i in range(1, ranges)}) if spots else []
    rid = addresses.schema["rid"].dataType.simpleString()
    layout = f"slice int, hkey string, kind int, path string, rid {rid}, host string, action string"
    names, id_type = [part.split()[0] for part in layout.split(", ")], addresses.select("rid").limit(0).toArrow().schema.field(0).type

    # Arrow throughout: ids keep their type and all their bits beside the rules' nulls
    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            spot = zip(*(b.column(c).to_pylist() for c in ("hkey", "path", "salt")), strict=True)
            at = pa.array([bisect_right(bounds, k) for k in spot], pa.int32())
            kind, action = pa.array([1] * b.num_rows, pa.int32()), pa.nulls(b.num_rows, pa.string())
            yield pa.RecordBatch.from_arrays([at, b.column("hkey"), kind, b.column("path"), b.column("rid"), b.column("host"), action], names)

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for r in b.to_pylist():
                key = r["hkey"]
                first, last = bisect_left(bounds, (key,)), bisect_right(bounds, (key[:-1] + "/",))  # '/' follows '.'
                out += [(i, key, 0, r["path"], None, r["host"], r["action"]) for i in range(first, last + 1)]
            types = [pa.int32(), pa.string(), pa.int32(), pa.string(), id_type, pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array([row[k] for row in out], t) for k, t in enumerate(types)], names)

    listed = rules.select(F.translate("host", _UPPER, _LOWER).alias("host"), F.coalesce("path", F.lit("")).alias("path"), F.col("action")).filter("host <> '' and action is not null").distinct()
    listed = listed.withColumn("hkey", host_key(F.col("host")))
    events = addresses.mapInArrow(deal, layout).unionByName(listed.mapInArrow(spread, layout))
    events = events.repartitionById(ranges, F.col("slice")).sortWithinPartitions("slice", "hkey", "kind", "path")

    def sweep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, state = None, Sweep()
        for b in batches:
            judged: list[tuple[str | None, str]] = []
            for at, key, kind, path, host, action in zip(*(b.column(c).to_pylist() for c in ("slice", "hkey", "kind", "path", "host", "action")), strict=True):
                if at != now:
                    now, state = at, Sweep()
                if kind == 0:
                    state.open(key, host, path, action)
                else:
                    rule, verdict = state.judge(key, path)
                    judged.append((rule, verdict or default))
            own = b.filter(pa.array([k == 1 for k in b.column("kind").to_pylist()], pa.bool_()))
            cols = [own.column(c) for c in ("rid", "host", "path")] + [pa.array([j[k] for j in judged], pa.string()) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays(cols, ["rid", "host", "path", "rule", "verdict"])

    return events.mapInArrow(sweep, f"rid {rid}, host string, path string, rule string, verdict string").withColumnRenamed("rid", id_col)
