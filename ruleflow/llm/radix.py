"""Repeated byte strings by a depth-limited most-significant-digit radix sort of suffixes.

Suffixes are ordered only through `length` bytes, so that equal groups are exactly the repeated
windows.  A digit is a stretch of bytes instead of one byte, and a group that has become
single leaves after each pass:

pass 1  the most significant digit of a window is its minimiser: of all its `grain`-byte strings the
        one with the smallest hash.  Equal windows have equal minimisers at equal offsets, and
        consecutive windows mostly share one, so one row (an anchor) stands for a run of windows.
pass 2  the next digit is all that any window of the anchor can reach to either side.  If that is equal
        too, all windows of the anchor repeat; if it is the only one under its pass-1 digit, none does.
pass 3  anchors that are equal in pass 1 and not in pass 2 are ordered by each whole window.

Equal texts are named by 128 bits of digest and share their marks; a batch works on each of its texts once.
Anchors that repeat inside a batch are known to repeat and are combined before the shuffle: only one of
them goes to pass 1's task.  Pass 3 takes groups over `LARGE` anchors apart: their windows are counted
one by one with map-side combining instead of meeting in one task.  Passes 1 and 2 compare
64-bit digests together (128 bits), pass 3 two independent 64-bit ones.

Defined results: a null text is empty; texts shorter than `length` have no window; matches never cross
documents; overlapping occurrences count; ids are not looked at, so that rows with equal or null ids are rows of their own; an
empty table gives no rows; other columns are not looked at.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .settle import stash

LENGTH, GRAIN = 200, 64
#: Windows looked at together in a long text; position digits leave room for twice this.
STRETCH = 1 << 22
#: Anchors with one pass-1 digit that pass 3 orders in one task at most, and rows it gathers.
LARGE, CHUNK = 8192, 4096
#: Pass-1 digits of such groups up to this number are sent to all tasks (8 bytes each).
FEW_CROWDS = 100_000
SINGLE, DOUBLE, KNOWN = 0, 1, 2  # an anchor alone in its batch, one that stood for copies too, those copies
WHOLE, OPEN, BOTH = 1, 2, 3  # all windows repeat; undecided; all repeat, and undecided ones need it to compare with
_LOW = np.uint64((1 << 24) - 1)


@lru_cache(maxsize=2)
def _table(seed: int) -> np.ndarray:
    return np.random.default_rng(seed).integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)


_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}
_BASES = {11: 0x9E3779B97F4A7C15, 12: 0xD6E8FEB86659FD93}


def _powers(seed: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the odd base and of its inverse modulo 2^64."""
    if seed not in _POWERS or len(_POWERS[seed][0]) < n:
        size = max(1 << 14, 1 << (n - 1).bit_length())
        both = []
        for base in (_BASES[seed], pow(_BASES[seed], -1, 1 << 64)):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            both.append(np.multiply.accumulate(p))
        _POWERS[seed] = tuple(both)
    return _POWERS[seed]


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(32))


def rolling(data: np.ndarray, size: int, seed: int = 11) -> np.ndarray:
    """A 64-bit digest of every `size` consecutive bytes."""
    up, down = _powers(seed, len(data) + 1)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_table(seed)[data] * up[: len(data)], out=total[1:])
    return _mixed((total[size:] - total[:-size]) * down[: len(data) - size + 1])


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    pad = np.full(-len(x) % width, np.iinfo(np.uint64).max, np.uint64)
    rows = np.concatenate([x, pad]).reshape(-1, width)
    before = np.minimum.accumulate(rows, axis=1).ravel()
    after = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    n = len(x) - width + 1
    return np.minimum(after[:n], before[width - 1 : width - 1 + n])


def anchors(data: np.ndarray, length: int = LENGTH, grain: int = GRAIN, stretch: int = STRETCH) -> tuple[np.ndarray, ...]:
    """(position, digest, least offset, greatest offset) of each anchor; a window that starts at
    position - offset has it as minimiser."""
    n_windows = len(data) - length + 1
    if n_windows <= 0:
        return np.empty(0, np.int64), np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64)
    at, dig, low, high = [], [], [], []
    for start in range(0, n_windows, stretch):
        stop = min(n_windows, start + stretch)
        g = rolling(data[start : stop + length - 1], grain)
        packed = (g & ~_LOW) | np.arange(len(g), dtype=np.uint64)
        least = sliding_min(packed, length - grain + 1)
        first = np.concatenate(([0], np.flatnonzero(least[1:] != least[:-1]) + 1))
        last = np.append(first[1:], len(least)) - 1
        where = (least[first] & _LOW).astype(np.int64)
        at.append(where + start)
        dig.append(g[where])
        low.append(where - last)
        high.append(where - first)
    at, dig, low, high = (np.concatenate(x) for x in (at, dig, low, high))
    same = np.flatnonzero(at[1:] == at[:-1])  # one anchor on both sides of a stretch's end
    if len(same):
        low[same] = low[same + 1]
        at, dig, low, high = (np.delete(x, same + 1) for x in (at, dig, low, high))
    return at, dig, low, high


def _slices(batches: Iterator[pa.RecordBatch], size: int = 512) -> Iterator[pa.RecordBatch]:
    """The batches in pieces that bound what a worker holds as Python objects."""
    for batch in batches:
        for at in range(0, batch.num_rows, size):
            yield batch.slice(at, size)


def _raw(column: pa.Array) -> Iterator[bytes]:
    """The UTF-8 bytes of each text, null as empty, without decoding."""
    for at in range(0, len(column), 512):
        yield from (x or b"" for x in column.slice(at, 512).cast(pa.binary()).to_pylist())


def _rows_of(lists: pa.Array) -> tuple[np.ndarray, dict[str, np.ndarray]]:
    """(row number, fields) of the members of an array<struct> column."""
    row = np.repeat(np.arange(len(lists)), pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False))
    members = lists.flatten()
    return row, {f.name: members.field(f.name).to_numpy(zero_copy_only=False) for f in members.type}


def _first_of_each(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """Row of the first of equal texts (columns t1, t2), and how many of them the batch has."""
    names = np.stack([batch.column(c).to_numpy() for c in ("t1", "t2")], axis=1)
    _, first, copies = np.unique(names, axis=0, return_index=True, return_counts=True)
    order = np.argsort(first)
    return first[order], copies[order]


def _one_of_each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Equal texts of a batch once."""
    for batch in batches:
        if batch.num_rows:
            yield batch.take(pa.array(_first_of_each(batch)[0]))


def _anchor_rows(length: int, grain: int):
    reach = length - grain

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        digest = xxhash.xxh3_64_intdigest
        for batch in batches:
            at_first, copies = _first_of_each(batch)
            parts, near, counts = [], [], []
            for raw in _raw(batch.column(2).take(pa.array(at_first))):
                found = anchors(np.frombuffer(raw, np.uint8), length, grain)
                at = found[0].tolist()
                near += [digest(raw[max(0, a - reach) : a + length], min(a, reach)) for a in at]
                counts.append(len(at))
                parts.append(found)
            pos, g, low, high = (np.concatenate([p[i] for p in parts]) for i in range(4)) if parts else ([],) * 4
            if not len(pos):
                continue
            c = np.array(near, np.uint64)
            doc = np.repeat(at_first, counts)
            copied = np.repeat(copies > 1, counts)
            order = np.lexsort((c, g))
            gs, cs = g[order], c[order]
            copy = np.concatenate(([False], (gs[1:] == gs[:-1]) & (cs[1:] == cs[:-1])))
            kind = np.where(copy, KNOWN, np.where(np.append(copy[1:], False) | copied[order], DOUBLE, SINGLE)).astype(np.int8)
            # combined copies need no comparison: spread them over all tasks
            gs = np.where(copy, _mixed(gs + np.arange(len(gs), dtype=np.uint64) + np.uint64(batch.num_rows)), gs)
            pick = pa.array(doc[order])
            yield pa.RecordBatch.from_arrays(
                [pa.array(kind), pa.array(gs.view(np.int64)), pa.array(cs.view(np.int64)), batch.column(0).take(pick), batch.column(1).take(pick)]
                + [pa.array(x[order].astype(np.int32)) for x in (pos, low, high)],
                ["kind", "g", "c", "t1", "t2", "pos", "low", "high"],
            )

    return run, "kind byte, g bigint, c bigint, t1 bigint, t2 bigint, pos int, low int, high int"


def _decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pass 2 over rows sorted by (g, c): each row needs its two neighbours only."""

    def judged(t: pa.Table, before, after) -> pa.RecordBatch | None:
        """Rows of t; before and after are the (g, c, kind) next to it, or None."""
        g, c, kind = (t.column(n).to_numpy() for n in ("g", "c", "kind"))
        n = len(g)
        none = (0, 0, KNOWN)
        eg = np.concatenate(([(before or none)[0]], g, [(after or none)[0]]))
        ec = np.concatenate(([(before or none)[1]], c, [(after or none)[1]]))
        live = np.concatenate(([(before or none)[2]], kind, [(after or none)[2]])) != KNOWN
        same_g = (eg[1:] == eg[:-1]) & live[1:] & live[:-1]
        same_c = same_g & (ec[1:] == ec[:-1])
        prev_c, next_c, prev_g, next_g = same_c[:n], same_c[1:], same_g[:n], same_g[1:]
        whole = prev_c | next_c | (kind != SINGLE)
        other = (prev_g & ~prev_c) | (next_g & ~next_c)
        mark = np.where(whole, np.where(other, BOTH, WHOLE), np.where(other, OPEN, 0)).astype(np.int8)
        keep = np.flatnonzero(mark)
        if not len(keep):
            return None
        gs = np.where(mark == WHOLE, 0, g)[keep]
        rest = t.take(pa.array(keep))
        cols = [pa.array(mark[keep]), pa.array(gs)] + [rest.column(x).combine_chunks() for x in ("t1", "t2", "pos", "low", "high")]
        return pa.RecordBatch.from_arrays(cols, ["mark", "g", "t1", "t2", "pos", "low", "high"])

    before, held = None, None  # the row before `held`, and rows not judged yet
    edge = lambda t, i: (t.column("g")[i].as_py(), t.column("c")[i].as_py(), t.column("kind")[i].as_py())
    for batch in batches:
        if not batch.num_rows:
            continue
        now = pa.Table.from_batches([batch])
        if held is not None:
            if (out := judged(held, before, edge(now, 0))) is not None:
                yield out
            before = edge(held, held.num_rows - 1)
        held = now
    if held is not None and (out := judged(held, before, None)) is not None:
        yield out


def _contexts(length: int, grain: int):
    reach = length - grain

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _slices(batches):
            row, m = _rows_of(batch.column("marks"))
            own = np.flatnonzero(m["mark"] != WHOLE)
            if not len(own):
                continue
            row, pos = row[own], m["pos"][own]
            raw = list(_raw(batch.column("body")))
            ctx = [raw[i][max(0, a - reach) : a + length] for i, a in zip(row.tolist(), pos.tolist(), strict=True)]
            pick = pa.array(row)
            cols = [pa.array(m["g"][own]), batch.column("t1").take(pick), batch.column("t2").take(pick), *(pa.array(m[x][own]) for x in ("pos", "low", "high"))]
            cols += [pa.array(m["mark"][own] == OPEN), pa.array(np.minimum(pos, reach).astype(np.int32)), pa.array(ctx, pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, ["g", "t1", "t2", "pos", "low", "high", "part", "left", "ctx"])

    return run, "g bigint, t1 bigint, t2 bigint, pos int, low int, high int, part boolean, left int, ctx binary"


def _window_digests(t: pa.Table, length: int, grain: int) -> tuple[np.ndarray, ...]:
    """(row, offset, digest, second digest) of every window of every anchor of t."""
    reach = length - grain
    width, n = reach + length, t.num_rows
    grid = np.zeros((n, width), np.uint8)
    low, high, left = (t.column(x).to_numpy() for x in ("low", "high", "left"))
    for i, (ctx, at) in enumerate(zip(t.column("ctx").to_pylist(), left.tolist(), strict=True)):
        grid[i, reach - at : reach - at + len(ctx)] = np.frombuffer(ctx, np.uint8)
    totals = []
    for seed in (11, 12):
        total = np.zeros((n, width + 1), np.uint64)
        np.cumsum(_table(seed)[grid] * _powers(seed, width + 1)[0][:width], axis=1, out=total[:, 1:])
        totals.append(total)
    rows, offsets, ones, twos = [], [], [], []
    for o in range(int(low.min()), int(high.max()) + 1):
        r = np.flatnonzero((low <= o) & (o <= high))
        if not len(r):
            continue
        s = reach - o
        rows.append(r)
        offsets.append(np.full(len(r), o))
        for out, total, seed in zip((ones, twos), totals, (11, 12), strict=True):
            out.append(_mixed((total[r, s + length] - total[r, s]) * _powers(seed, width + 1)[1][s]))
    return tuple(np.concatenate(x) for x in (rows, offsets, ones, twos))


def _compare(length: int, grain: int):
    """Pass 3 over rows sorted by g: the stretches of undecided anchors whose windows repeat."""

    def work(t: pa.Table) -> pa.RecordBatch | None:
        g = t.column("g").to_numpy()
        group = np.concatenate(([0], np.cumsum(g[1:] != g[:-1])))
        row, off, one, two = _window_digests(t, length, grain)
        place = group[row] * (1 << 12) + off
        order = np.lexsort((two, one, place))
        p, a, b = place[order], one[order], two[order]
        same = (p[1:] == p[:-1]) & (a[1:] == a[:-1]) & (b[1:] == b[:-1])
        hit = order[np.concatenate(([False], same)) | np.append(same, False)]
        hit = hit[t.column("part").to_numpy(zero_copy_only=False)[row[hit]]]
        if not len(hit):
            return None
        r, o = row[hit], off[hit]
        order = np.lexsort((o, r))
        r, o = r[order], o[order]
        new = np.concatenate(([True], (r[1:] != r[:-1]) | (o[1:] != o[:-1] + 1)))
        first, last = np.flatnonzero(new), np.append(np.flatnonzero(new)[1:], len(r)) - 1
        pos, pick = t.column("pos").to_numpy()[r[first]], pa.array(r[first])
        cols = [t.column("t1").combine_chunks().take(pick), t.column("t2").combine_chunks().take(pick)]
        cols += [pa.array((pos - o[last]).astype(np.int32)), pa.array((pos - o[first] + length).astype(np.int32))]
        return pa.RecordBatch.from_arrays(cols, ["t1", "t2", "start", "stop"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            now = pa.Table.from_batches([batch])
            held = now if held is None else pa.concat_tables([held, now])
            while held.num_rows > CHUNK:
                g = held.column("g").to_numpy()
                change = np.flatnonzero(g[1:] != g[:-1]) + 1
                if not len(change):
                    break
                inside = change[change <= CHUNK]
                cut = int(inside[-1] if len(inside) else change[0])
                if (out := work(held.slice(0, cut).combine_chunks())) is not None:
                    yield out
                held = held.slice(cut)
        if held is not None and held.num_rows and (out := work(held.combine_chunks())) is not None:
            yield out

    return run, "t1 bigint, t2 bigint, start int, stop int"


def _windows(length: int, grain: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, CHUNK):
                t = pa.Table.from_batches([batch.slice(at, CHUNK)])
                row, off, one, two = _window_digests(t, length, grain)
                pick = pa.array(row)
                t1, t2, part = (t.column(x).combine_chunks().take(pick) for x in ("t1", "t2", "part"))
                start = pa.array((t.column("pos").to_numpy()[row] - off).astype(np.int32))
                yield pa.RecordBatch.from_arrays([pa.array(one.view(np.int64)), pa.array(two.view(np.int64)), t1, t2, part, start], ["one", "two", "t1", "t2", "part", "start"])

    return run, "one bigint, two bigint, t1 bigint, t2 bigint, part boolean, start int"


def _cut(length: int, with_kept: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _slices(batches):
            row, m = _rows_of(batch.column("marks"))
            sure = m["mark"] != OPEN
            row2, found = _rows_of(batch.column("spans"))
            row = np.concatenate([row[sure], row2])
            start = np.concatenate([(m["pos"] - m["high"])[sure], found["start"]]).astype(np.int64)
            stop = np.concatenate([(m["pos"] - m["low"])[sure] + length, found["stop"]]).astype(np.int64)
            order = np.lexsort((start, row))
            row, start, stop = row[order], start[order], stop[order]
            # stretches that touch form one run: a start beyond all ends so far in its row opens a new one
            base = row << 40
            reached = np.maximum.accumulate(base + stop) if len(row) else base
            opens = np.flatnonzero(np.concatenate(([True], base[1:] + start[1:] > reached[:-1]))) if len(row) else row
            run_row, run_start = row[opens], start[opens]
            run_stop = (reached[np.append(opens[1:], len(row)) - 1] - (run_row << 40)) if len(row) else run_start
            edge = np.searchsorted(run_row, np.arange(batch.num_rows + 1))
            run_start, run_stop = run_start.tolist(), run_stop.tolist()
            out: list[tuple] = []
            for i, raw in enumerate(_raw(batch.column("body"))):
                end, kept = 0, []
                for k in range(edge[i], edge[i + 1]):
                    kept.append(raw[end : run_start[k]])
                    end = run_stop[k]
                rest = b"".join([*kept, raw[end:]]) if kept else raw
                out.append((len(raw), len(raw) - len(rest), len(kept), hashlib.sha256(rest).hexdigest(), rest))
            n, gone, runs, sha, rest = zip(*out, strict=True) if out else ((),) * 5
            cols = [batch.column("rid"), *(pa.array(x, pa.int64()) for x in (n, gone, runs)), pa.array(sha, pa.string())]
            names = ["rid", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
            if with_kept:
                cols.append(pa.array(rest, pa.binary()))
                names.append("kept")
            yield pa.RecordBatch.from_arrays(cols, names)

    return run


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, length: int = LENGTH, grain: int = GRAIN, large: int = LARGE, with_kept: bool = True) -> DataFrame:
    """Rows (id, n_bytes, n_removed, n_spans, kept_sha256[, kept binary]), one per input row."""
    rid_type = docs.schema[id_col].dataType.simpleString()
    body = F.coalesce(F.col(text_col), F.lit(""))
    # a text is named by 128 bits of digest; equal texts share their marks, whatever their ids
    src = docs.select(F.xxhash64(body).alias("t1"), F.xxhash64(F.concat(F.lit("~"), body)).alias("t2"), F.col(text_col).alias("body"), F.col(id_col).alias("rid"))
    texts = src.select("t1", "t2", "body")
    found = texts.mapInArrow(*_anchor_rows(length, grain)).repartition("g").sortWithinPartitions("g", "c", "kind")
    flags = stash(found.mapInArrow(_decide, "mark byte, g bigint, t1 bigint, t2 bigint, pos int, low int, high int"))

    keys, member = ["t1", "t2"], F.struct("mark", "g", "pos", "low", "high")
    crowds = flags.filter(F.col("mark") != WHOLE).groupBy("g").count().filter(F.col("count") > large).select("g")
    n_crowds = crowds.count()

    def near(of: DataFrame) -> DataFrame:
        once = texts.mapInArrow(_one_of_each, texts.schema).join(of, keys).dropDuplicates(keys)
        return once.select("t1", "t2", "body", "marks").mapInArrow(*_contexts(length, grain))

    undecided = flags.filter(F.col("mark") != WHOLE)
    grouped = lambda df: df.groupBy(*keys).agg(F.collect_set(member).alias("marks"))
    if n_crowds:
        held = F.broadcast(crowds) if n_crowds <= FEW_CROWDS else crowds
        loose = near(grouped(undecided.join(held, "g", "left_semi"))).mapInArrow(*_windows(length, grain))
        undecided = undecided.join(held, "g", "left_anti")
    small = near(grouped(undecided))
    spans = small.repartition("g").sortWithinPartitions("g").mapInArrow(*_compare(length, grain))
    if n_crowds:
        twice = loose.groupBy("one", "two").count().filter("count > 1").select("one", "two")
        spans = spans.unionByName(loose.filter("part").join(twice, ["one", "two"], "left_semi").select("t1", "t2", "start", (F.col("start") + length).alias("stop")))
    spans = spans.groupBy(*keys).agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    # copies in one batch are one row of marks, so a text that a third of all rows hold has few
    whole = src.join(grouped(flags), keys, "left").join(spans, keys, "left").select("rid", "body", "marks", "spans")
    schema = f"rid {rid_type}, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string" + ", kept binary" * with_kept
    return whole.mapInArrow(_cut(length, with_kept), schema).withColumnRenamed("rid", id_col)
