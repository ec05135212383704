"""SimHash near-duplicates through a Gray-ordered hierarchical index.

A fingerprint's bit is set if it is set in over half of the XXH64 hashes of the text's word
shingles.  Distinct fingerprints (not documents) are linked if they differ in `radius` bits or fewer.

The index: the 64 bits are cut into blocks, and every choice of blocks that `radius` differences must leave
equal somewhere is an upper node pattern; a fingerprint hangs under one node of each
pattern, found by its masked bits, so two linked fingerprints share at least one upper node.
Below an upper node the fingerprints lie in Gray order, in nodes of `FAN` children which hold the bits all
their members share.  A search walks pairs of nodes: the shared bits in which they differ add up, and a
pair is dropped, with all below it, once they exceed the radius, or once everything below both is known to
be connected already.  Only a spanning set of links leaves a task, never all pairs.

An upper node of more than `HOT` distinct fingerprints is not given to one task.  Counts of digest cells, combined
before the shuffle, find such nodes; each of their fingerprints is then met under all its variants of up to radius / 2
flipped bits.  Two fingerprints share a variant exactly if they are linked, and a variant has a bounded number of members.

`keep_resembling` is the same index for a measure: shingle sets that share at least `SHARE` of their union.  Their
fingerprints have `LANES` x 64 bits, of which sets at that share differ in 15 % (`APART`), and the radius is far enough out for
all but one in ten thousand of them.  No choice of blocks must stay equal at such a radius, so an upper node's pattern is a draw of bits,
and there are so many patterns that a pair at the bound shares a node with a probability of `1 - MISSED` or more (measured in the tests; nearer pairs
are surer).  Whatever the index finds is then verified on the whole sets.  Links to a node's centre are verified first, by joins that
split, and in crowds those to the fingerprints nearest to their majority; after that only fingerprints outside a node's largest component ask, in Gray order, against slabs of at most `SLAB` others.

Defined results: a null or empty text has fingerprint zero, which is linked like any other; fewer
words than a shingle make one shingle; rows with equal ids are rows of their own; a null id never becomes a
component id unless no other id is in the component; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import ceil, log, log2, sqrt

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructType

from .settle import components, drop_stash, release, settle, spare, stash

SHINGLE, RADIUS, SEED = 4, 4, 42
#: Upper nodes up to this size are compared pair by pair; FAN children make a node below larger ones.
SMALL, FAN = 48, 8
#: Distinct fingerprints of one upper node that a task takes at most; larger nodes are met by variants.
HOT = 1 << 18
#: Rows of hot cells or nodes up to this number are broadcast.
FEW = 50_000
#: Fingerprints gathered before a task works on them (whole upper nodes only).
CHUNK = 1 << 16


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    flat = b" ".join(words)
    size = min(shingle, len(words))
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: len(words) - size + 1].tolist()
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(flat[a:b], SEED) for a, b in zip(starts, ends[size - 1 :].tolist(), strict=True)], np.uint64)
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 15):
        part = hashes[at : at + (1 << 15)].view(np.uint8)
        counts += np.unpackbits(part, bitorder="little").reshape(-1, 64).sum(axis=0, dtype=np.uint16)
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """Rows (rid, fp bigint: the 64 bits as a signed number)."""
    src = docs.select(F.col(id_col).alias("rid"), F.col(text_col).alias("body"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([fingerprint(t.as_py(), shingle) for t in batch.column(1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps, pa.int64())], ["rid", "fp"])

    return src.mapInArrow(run, f"rid {src.schema['rid'].dataType.simpleString()}, fp bigint")


def upper_masks(n: int, radius: int = RADIUS, wanted: int = 64) -> list[int]:
    """The patterns of the upper nodes: as few blocks as leave about `wanted` of n random fingerprints
    under one node.  Any number of blocks finds the same links."""
    for blocks in range(radius + 2, 17):
        if n >> (64 * (blocks - radius) // blocks) <= wanted:
            break
    edges = [64 * i // blocks for i in range(blocks + 1)]
    parts = [((1 << edges[i + 1]) - 1) ^ ((1 << edges[i]) - 1) for i in range(blocks)]
    return [sum(parts[i] for i in keep) for keep in combinations(range(blocks), blocks - radius)]


def gray_rank(fps: np.ndarray) -> np.ndarray:
    """The place of each number in the reflected binary code."""
    out = fps.astype(np.uint64).copy()
    for shift in (1, 2, 4, 8, 16, 32):
        out ^= out >> np.uint64(shift)
    return out


def _gray(fp: F.Column) -> F.Column:
    """gray_rank() as an expression."""
    for shift in (1, 2, 4, 8, 16, 32):
        fp = fp.bitwiseXOR(F.shiftrightunsigned(fp, shift))
    return fp


def join_labels(n: int, a: np.ndarray, b: np.ndarray, labels: np.ndarray | None = None) -> np.ndarray:
    """The smallest index connected to each of n, by hooking and pointer jumping."""
    lab = np.arange(n) if labels is None else labels.copy()
    while len(a):
        la, lb = lab[a], lab[b]
        differ = la != lb
        if not differ.any():
            break
        a, b, la, lb = a[differ], b[differ], la[differ], lb[differ]
        np.minimum.at(lab, np.maximum(la, lb), np.minimum(la, lb))
        while True:
            up = lab[lab]
            if (up == lab).all():
                break
            lab = up
    return lab


def spanning_small(fps: np.ndarray, group: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links inside runs of equal `group`, comparing each row with the next ones of its run."""
    first, second = [], []
    live, gap = np.arange(len(fps) - 1), 1
    while len(live):
        live = live[live + gap < len(fps)]
        live = live[group[live] == group[live + gap]]
        near = live[np.bitwise_count(fps[live] ^ fps[live + gap]) <= radius]
        first.append(near)
        second.append(near + gap)
        gap += 1
    return (np.concatenate(first), np.concatenate(second)) if first else (np.empty(0, np.int64),) * 2


def spanning_tree(fps: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect one large upper node's distinct fingerprints (in Gray order)."""
    n = len(fps)
    near = [(np.flatnonzero(np.bitwise_count(fps[:-g] ^ fps[g:]) <= radius), g) for g in range(1, min(FAN, n))]
    a, b = np.concatenate([x for x, _ in near]), np.concatenate([x + g for x, g in near])
    lab = join_labels(n, a, b)
    kept_a, kept_b = [a], [b]
    # level 0: the fingerprints; each level above: bits all members have set, bits any member has set
    every, some = [fps], [fps]
    while len(every[-1]) > FAN:
        cut = np.arange(0, len(every[-1]), FAN)
        every.append(np.bitwise_and.reduceat(every[-1], cut))
        some.append(np.bitwise_or.reduceat(some[-1], cut))

    def common(level: int) -> np.ndarray:
        """The component of each node's members if they are all in one, else -1."""
        low, high = lab, lab
        for k in range(level):
            cut = np.arange(0, len(low), FAN)
            low, high = np.minimum.reduceat(low, cut), np.maximum.reduceat(high, cut)
        return np.where(low == high, low, -1)

    top = len(every) - 1
    i, j = np.triu_indices(len(every[top]))
    pending = [(top, i, j)]
    while pending:
        level, i, j = pending.pop()
        if len(i) > 1 << 18:  # bounds what one step holds
            half = len(i) // 2
            pending += [(level, i[half:], j[half:]), (level, i[:half], j[:half])]
            continue
        fixed = ~(every[level][i] ^ some[level][i]) & ~(every[level][j] ^ some[level][j])
        ok = np.bitwise_count((every[level][i] ^ every[level][j]) & fixed) <= radius
        own = common(level)
        ok &= (own[i] < 0) | (own[i] != own[j])
        i, j = i[ok], j[ok]
        if not len(i):
            continue
        if level == 0:
            kept_a.append(i)
            kept_b.append(j)
            lab = join_labels(n, i, j, lab)
            continue
        side = np.arange(FAN)
        p = (i[:, None, None] * FAN + side[None, :, None] + np.zeros((1, 1, FAN), np.int64)).ravel()
        q = (j[:, None, None] * FAN + side[None, None, :] + np.zeros((1, FAN, 1), np.int64)).ravel()
        size = len(every[level - 1])
        ok = (p < size) & (q < size) & ((p < q) if level == 1 else (p <= q))
        pending.append((level - 1, p[ok], q[ok]))
    return np.concatenate(kept_a), np.concatenate(kept_b)


def flips(upto: int) -> list[int]:
    """All 64-bit patterns with at most `upto` bits set, as signed numbers."""
    made = [sum(1 << i for i in bits) for n in range(upto + 1) for bits in combinations(range(64), n)]
    return [m - (1 << 64) if m >> 63 else m for m in made]


def links_by_variants(hot: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(a, b): links among distinct fingerprints (column fp) for an even radius; no group has more members than flips() has patterns."""
    variants = hot.select("fp", F.explode(F.transform(F.array(*[F.lit(x).cast("bigint") for x in flips(radius // 2)]), lambda x: F.col("fp").bitwiseXOR(x))).alias("variant"))
    met = variants.groupBy("variant").agg(F.collect_list("fp").alias("fps")).filter(F.size("fps") > 1)
    return met.select(F.array_min("fps").alias("a"), F.explode("fps").alias("b")).filter("a <> b").distinct()


def hot_nodes(rows: DataFrame, n: int, hot: int) -> DataFrame | None:
    """(pattern, node) of the upper nodes with more than `hot` rows; None if there are none."""
    cells = 1 << max(12, (8 * n // hot).bit_length())
    celled = rows.withColumn("cell", F.pmod(F.xxhash64("pattern", "node"), F.lit(cells)))
    full = settle(celled.groupBy("pattern", "cell").agg(F.count("*").alias("n")).filter(F.col("n") > hot).select("pattern", "cell"))
    n_full = full.count()
    if not n_full:
        return None
    inside = celled.join(F.broadcast(full) if n_full <= FEW else full, ["pattern", "cell"], "left_semi")
    return settle(inside.groupBy("pattern", "node").agg(F.count("*").alias("n")).filter(F.col("n") > hot).select("pattern", "node"))


def links(distinct: DataFrame, radius: int = RADIUS, hot: int = HOT) -> DataFrame:
    """(a, b): links that connect whatever distinct fingerprints (column fp) are connected."""
    n_distinct = distinct.count()
    masks = upper_masks(n_distinct, radius)
    signed = lambda m: m - (1 << 64) if m >> 63 else m
    under = F.array(*[F.struct(F.lit(k).alias("pattern"), F.col("fp").bitwiseAND(F.lit(signed(m)).cast("bigint")).alias("node")) for k, m in enumerate(masks)])
    rows = distinct.select("fp", F.explode(under).alias("u")).select("u.pattern", "u.node", "fp")
    # variants need an even radius; no node can be hot in a table of `hot` rows
    large = hot_nodes(rows, n_distinct, hot) if n_distinct > hot and radius % 2 == 0 else None
    apart = None
    if large is not None and (n_large := large.count()):
        side = F.broadcast(large) if n_large <= FEW else large
        apart = links_by_variants(rows.join(side, ["pattern", "node"], "left_semi").select("fp").distinct(), radius)
        rows = rows.join(side, ["pattern", "node"], "left_anti").select("pattern", "node", "fp")
    # every table of a pattern lies in Gray order under its upper nodes
    rows = rows.repartition("pattern", "node").withColumn("gray", _gray(F.col("fp"))).sortWithinPartitions("pattern", "node", "gray").drop("gray")

    def work(pattern: np.ndarray, node: np.ndarray, fp: np.ndarray) -> Iterator[pa.RecordBatch]:
        change = np.flatnonzero((pattern[1:] != pattern[:-1]) | (node[1:] != node[:-1])) + 1
        starts = np.concatenate(([0], change))
        sizes = np.diff(np.append(starts, len(fp)))
        group = np.repeat(np.arange(len(starts)), sizes)
        found: list[tuple[np.ndarray, np.ndarray]] = []
        small = np.repeat((sizes > 1) & (sizes <= SMALL), sizes)
        a, b = spanning_small(fp[small], group[small], radius)
        at = np.flatnonzero(small)
        found.append((at[a], at[b]))
        for s, m in zip(starts[sizes > SMALL], sizes[sizes > SMALL], strict=True):
            a, b = spanning_tree(fp[s : s + m], radius)
            found.append((s + a, s + b))
        a, b = (np.concatenate([f[k] for f in found]) for k in (0, 1))
        if len(a):
            # links of one chunk shrink to stars over its distinct fingerprints
            values, where = np.unique(fp, return_inverse=True)
            root = join_labels(len(values), where[a], where[b])
            moved = np.flatnonzero(root != np.arange(len(values)))
            yield pa.RecordBatch.from_arrays([pa.array(values[moved].view(np.int64)), pa.array(values[root[moved]].view(np.int64))], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        rows_held = 0
        for batch in batches:
            held.append((batch.column(0).to_numpy(), batch.column(1).to_numpy(), batch.column(2).to_numpy().view(np.uint64)))
            rows_held += batch.num_rows
            if rows_held < CHUNK:
                continue
            pattern, node, fp = (np.concatenate([h[k] for h in held]) for k in range(3))
            last = np.flatnonzero((pattern != pattern[-1]) | (node != node[-1]))
            cut = int(last[-1]) + 1 if len(last) else 0
            if cut:
                yield from work(pattern[:cut], node[:cut], fp[:cut])
            held, rows_held = [(pattern[cut:], node[cut:], fp[cut:])], 0
        if held and sum(len(h[0]) for h in held):
            yield from work(*(np.concatenate([h[k] for h in held]) for k in range(3)))

    near = rows.mapInArrow(run, "a bigint, b bigint")
    return near if apart is None else near.unionByName(apart)


def _rooted(docs: DataFrame, id_col: str, text_col: str, shingle: int, radius: int) -> DataFrame:
    """Rows (rid, fp, root, component_id): root is the smallest fingerprint of the component."""
    own = settle(fingerprints(docs, id_col, text_col, shingle))
    distinct = own.groupBy("fp").agg(F.min("rid").alias("least"))
    roots = components(links(distinct.select("fp"), radius))
    named = distinct.join(roots, F.col("fp") == F.col("node"), "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    least = named.groupBy("root").agg(F.min("least").alias("component_id"))
    named = named.join(least, "root").select(F.col("fp").alias("f"), "root", "component_id")
    return own.join(named, F.col("fp") == F.col("f")).select("rid", "fp", "root", "component_id")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, radius: int = RADIUS) -> DataFrame:
    """Rows (id, fp, component_id): one per input row."""
    return _rooted(docs, id_col, text_col, shingle, radius).select(F.col("rid").alias(id_col), "fp", "component_id")


def hex_digits(fp) -> F.Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, radius: int = RADIUS) -> DataFrame:
    """The document with the smallest id of each component, all its columns as they were."""
    found = _rooted(docs, id_col, text_col, shingle, radius)
    nulls_last = F.struct(F.col("rid").isNull().alias("no_id"), "rid", "fp")
    own, first, key, print_ = spare(docs, "own", "first", "id", "fp")
    chosen = found.groupBy("root").agg(F.min(nulls_last).alias("k")).select(F.col("k.rid").alias(key), F.col("k.fp").alias(print_))
    at = docs.columns.index(text_col)
    names = [*docs.columns, own]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([fingerprint(t.as_py(), shingle) for t in batch.column(at)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(fps, pa.int64())], names)

    marked = docs.mapInArrow(run, StructType([*docs.schema.fields]).add(own, LongType()))
    kept = marked.join(chosen, F.col(f"`{id_col}`").eqNullSafe(F.col(key)) & (F.col(own) == F.col(print_)), "left_semi")
    row = F.row_number().over(Window.partitionBy(id_col, own).orderBy(text_col))
    return kept.withColumn(first, row).filter(F.col(first) == 1).drop(own, first)


#: The measure of keep_resembling: words of a shingle, least share of the union; lanes of 64 bits of a set's fingerprint.
WORDS, SHARE, LANES = 5, (4, 5), 16
#: Share of bits in which sets at the bound differ; share of pairs at the bound that no upper node may hold.
APART, MISSED = 0.1515, 1e-3
#: Lanes that pairs are compared by first; most go no further.
FIRST = 4
_LANES = [f"l{k}" for k in range(LANES)]


def _reach(bits: int) -> int:
    """Differing bits within which all but one in ten thousand pairs at the bound lie."""
    return round(bits * APART + 3.7 * sqrt(bits * APART * (1 - APART)))


FIRST_REACH, REACH = _reach(64 * FIRST), _reach(64 * LANES)
#: Fingerprints under one upper node that the number of masked bits aims at, and that a task holds of one node.
WANTED, SLAB = 512, 1 << 16
#: Patterns that one round deals out at most: each fingerprint has a row of 160 bytes for each of them on disk at once.
ROUND = 16
#: Connected fingerprints beyond which a crowd gets centres of its own, and how many.
CROWD, CENTRES = 32, 32


def shingle_set(text: str | None, size: int = WORDS) -> np.ndarray:
    """The sorted distinct digests of the text's word shingles."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    flat = b" ".join(words)
    size = min(size, len(words))
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: len(words) - size + 1].tolist()
    digest = xxhash.xxh64_intdigest
    return np.unique(np.array([digest(flat[a:b], SEED) for a, b in zip(starts, ends[size - 1 :].tolist(), strict=True)], np.uint64))


_LANE_KEYS = np.array([0x9E3779B97F4A7C15 * lane & (1 << 64) - 1 for lane in range(LANES)], np.uint64)[:, None]


def set_fingerprint(own: np.ndarray) -> np.ndarray:
    """A number for each lane; a bit is set if it is set in over half of that lane's digests of the set."""
    counts = np.zeros((LANES, 64), np.int64)
    for at in range(0, len(own), 1 << 15):
        x = own[None, at : at + (1 << 15)] + _LANE_KEYS
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x ^= x >> np.uint64(31)
        counts += np.unpackbits(x.view(np.uint8), bitorder="little").reshape(LANES, -1, 64).sum(axis=1, dtype=np.uint16)
    return np.packbits(2 * counts > len(own), axis=1, bitorder="little").view(np.uint64).ravel()


def drawn_masks(n: int, wanted: int = WANTED, seed: int = 3) -> list[list[int]]:
    """Masks (a number for each lane) of the upper nodes of n fingerprints; one that masks nothing while one node is small enough."""
    bits = 64 * LANES
    held = ceil(log2(max(1, n) / wanted)) if n > wanted else 0
    if not held:
        return [[0] * LANES]
    # patterns overlap, which costs half as many again (measured)
    patterns = ceil(1.5 * log(MISSED) / log(1 - (1 - APART) ** held))
    rng, out = np.random.default_rng(seed), []
    while len(out) < patterns:
        order = rng.permutation(bits)
        for at in range(0, bits - held + 1, held):
            own = order[at : at + held].tolist()
            out.append([sum(1 << (b % 64) for b in own if b // 64 == lane) for lane in range(LANES)])
    return out[:patterns]


def rounds(masks: list[list[int]]) -> list[range]:
    """The patterns, dealt into rounds of which each leaves few enough rows and, while one pattern does, few enough nodes."""
    held = sum(x.bit_count() for x in masks[0])
    step = max(1, min(ROUND, FEW >> held))
    return [range(at, min(at + step, len(masks))) for at in range(0, len(masks), step)]


def _signed(m: int) -> int:
    return m - (1 << 64) if m >> 63 else m


def _under(prints: DataFrame, masks: list[list[int]], own: range, *more: str) -> DataFrame:
    """(pattern, node, id, size, l0 .. ) for the upper nodes of every fingerprint in its `own` patterns; a node's name is a digest of its pattern and masked bits."""
    masked = lambda k, m: F.xxhash64(F.lit(k), *[F.col(c).bitwiseAND(F.lit(_signed(x)).cast("bigint")) for c, x in zip(_LANES, m, strict=True) if x])
    nodes = F.array(*[masked(k, masks[k]) for k in own])
    placed = prints.select("id", "size", *_LANES, *more, F.posexplode(nodes).alias("nth", "node"))
    return placed.select("id", "size", *_LANES, *more, (F.col("nth") + own.start).alias("pattern"), "node")


def _by_rounds(masks: list[list[int]], pairs) -> DataFrame:
    """The distinct (a, b) of pairs(patterns), found round by round; what a round shuffled is released before the next."""
    found = []
    for own in rounds(masks):
        found.append(stash(pairs(own)))
        release(found[-1].sparkSession)
    if len(found) == 1:
        return found[0]
    whole = found[0]
    for part in found[1:]:
        whole = whole.unionByName(part)
    whole = stash(whole.distinct())
    for part in found:
        drop_stash(part)
    return whole


def _ratio_holds(a: F.Column, b: F.Column) -> F.Column:
    p, q = SHARE
    return F.greatest(a, b) * p <= F.least(a, b) * q


def _apart(a: list, b: list) -> F.Column:
    out = F.lit(0)
    for x, y in zip(a, b, strict=True):
        out = out + F.bit_count(x.bitwiseXOR(y))
    return out


def _few(df: DataFrame) -> DataFrame:
    """df, settled, and broadcast if its counted rows are few."""
    df = settle(df)
    return F.broadcast(df) if df.count() <= FEW else df


def _star_pairs(prints: DataFrame, masks: list[list[int]], own: range) -> DataFrame:
    """(a, b): each fingerprint beside its node's centre, the one with the least id, if near.

    Only ids are grouped (sums combine before the shuffle); the centres' lanes are fetched afterwards, and the join with them can split."""
    rows = _under(prints, masks, own)
    least = rows.groupBy("node").agg(F.min("id").alias("id"), F.count("*").alias("n")).filter("n > 1").select("node", "id")
    centres = _few(prints.join(_few(least), "id").select("node", F.struct("id", "size", *_LANES).alias("c")))
    apart = _apart([F.col(x) for x in _LANES], [F.col(f"c.{x}") for x in _LANES])
    near = rows.join(centres, "node").filter((F.col("id") != F.col("c.id")) & _ratio_holds(F.col("size"), F.col("c.size")) & (apart <= REACH))
    return near.select(F.col("c.id").alias("a"), F.col("id").alias("b")).distinct()


def _votes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(crowd, l0 ..) to (crowd, n, votes): how many of a batch's members have each bit set."""
    for batch in batches:
        if not batch.num_rows:
            continue
        crowds, at = np.unique(batch.column(0).to_numpy(), return_inverse=True)
        bits = np.unpackbits(np.stack([batch.column(c).to_numpy() for c in _LANES], axis=1).view(np.uint8), axis=1, bitorder="little")
        votes = np.zeros((len(crowds), 64 * LANES), np.int64)
        np.add.at(votes, at, bits)
        n = np.bincount(at, minlength=len(crowds))
        yield pa.RecordBatch.from_arrays([pa.array(crowds), pa.array(n.astype(np.int64)), pa.array(list(votes), pa.list_(pa.int64()))], ["crowd", "n", "votes"])


def _crowd_pairs(prints: DataFrame, found: DataFrame) -> DataFrame | None:
    """(a, b): members of crowds (many fingerprints that pairs of `found` connect) beside those nearest to their crowd's majority.

    Copies of one text that were changed here and there are nearer to that text than to each other, and it is nearest to what
    most of them agree in.  One centre is taken from each of CENTRES digest cells; votes and minima combine before the shuffle.
    """
    roots = components(found).select(F.col("node").alias("own"), F.col("root").alias("crowd"))
    large = roots.groupBy("crowd").count().filter(F.col("count") > CROWD).select("crowd")
    inside = stash(prints.join(roots.join(large, "crowd"), F.col("id") == F.col("own")).select("crowd", "id", "size", *_LANES))
    if inside.isEmpty():
        return None
    votes = inside.select("crowd", *_LANES).mapInArrow(_votes, "crowd bigint, n bigint, votes array<bigint>")
    tally = votes.select("crowd", "n", F.posexplode("votes").alias("bit", "set")).groupBy("crowd", "bit").agg((F.sum("set") * 2 > F.sum("n")).alias("on"))
    lane = lambda k: F.bit_or(F.when(F.col("on") & (F.floor(F.col("bit") / 64) == k), F.expr("shiftleft(1L, bit % 64)")).otherwise(F.lit(0).cast("bigint"))).alias(f"m{k}")
    majority = _few(tally.groupBy("crowd").agg(*[lane(k) for k in range(LANES)]))
    off = _apart([F.col(x) for x in _LANES], [F.col(f"m{k}") for k in range(LANES)])
    cell = F.pmod(F.xxhash64("id"), F.lit(CENTRES))
    centres = _few(inside.join(majority, "crowd").groupBy("crowd", cell.alias("cell")).agg(F.min(F.struct(off.alias("off"), "id", "size", *_LANES)).alias("c")).select("crowd", "c"))
    apart = _apart([F.col(x) for x in _LANES], [F.col(f"c.{x}") for x in _LANES])
    near = inside.join(centres, "crowd").filter((F.col("id") != F.col("c.id")) & _ratio_holds(F.col("size"), F.col("c.size")) & (apart <= REACH))
    return near.select(F.least("c.id", "id").alias("a"), F.greatest("c.id", "id").alias("b")).distinct()


class _Members:
    """The fingerprints of one slab of a node in Gray order, under nodes of FAN which hold the bits all their members share."""

    def __init__(self, ids: np.ndarray, sizes: np.ndarray, labels: np.ndarray, fps: np.ndarray, asks: np.ndarray) -> None:
        self.ids, self.sizes, self.labels, self.fps, self.asks = ids, sizes, labels, fps, asks
        cut = np.arange(0, len(ids), FAN)
        every, some = np.bitwise_and.reduceat(fps[:, :FIRST], cut, axis=0), np.bitwise_or.reduceat(fps[:, :FIRST], cut, axis=0)
        self.every, self.fixed = every, ~(every ^ some)

    def near(self, ids: np.ndarray, sizes: np.ndarray, labels: np.ndarray, fps: np.ndarray, earlier: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Ids of pairs within reach with different labels, each once: a member that asks too is met by smaller ids only, and
        a pair that shares a node of an earlier pattern (masks `earlier`) is left to that."""
        p, q = SHARE
        step = max(1, (1 << 20) // len(self.ids))
        for at in range(0, len(ids), step):
            part = slice(at, at + step)
            own = fps[part]
            least = sum(np.bitwise_count((own[:, k, None] ^ self.every[None, :, k]) & self.fixed[None, :, k]).astype(np.uint16) for k in range(FIRST))
            i, node = np.nonzero(least <= FIRST_REACH)
            if not len(i):
                continue
            if len(i) * 4 > least.size * 3:  # hardly a node is dropped: all at once
                apart = sum(np.bitwise_count(own[:, k, None] ^ self.fps[None, :, k]).astype(np.uint16) for k in range(FIRST))
                i, j = np.nonzero(apart <= FIRST_REACH)
            else:
                i, j = np.repeat(i, FAN), (node[:, None] * FAN + np.arange(FAN)).ravel()
                i, j = i[j < len(self.ids)], j[j < len(self.ids)]
                ok = np.bitwise_count(own[i, :FIRST] ^ self.fps[j, :FIRST]).sum(axis=1, dtype=np.uint16) <= FIRST_REACH
                i, j = i[ok], j[ok]
            ok = np.bitwise_count(own[i] ^ self.fps[j]).sum(axis=1, dtype=np.uint16) <= REACH
            i, j = i[ok], j[ok]
            a, b = sizes[part][i], self.sizes[j]
            la, lb = labels[part][i], self.labels[j]
            ok = (p * np.maximum(a, b) <= q * np.minimum(a, b)) & (la != lb) & (~self.asks[j] | (ids[part][i] < self.ids[j]))
            i, j = i[ok], j[ok]
            bits = own[i] ^ self.fps[j]
            ok = np.ones(len(i), bool)
            for mask in earlier:
                ok &= ((bits & mask) != 0).any(axis=1)
            if ok.any():
                yield ids[part][i[ok]], self.ids[j[ok]]


#: What a row is in its slab: a member of the node's largest component, a member that asks, a member of another slab that asks.
QUIET, ASKING, GUEST = 0, 1, 2
#: Bits of a place beyond its kind that hold the slab; the pattern is above them.
PATTERN_BITS = 32


def _across(batches: Iterator[pa.RecordBatch], masks: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (node, place, gray) to pairs (a, b); place is pattern, slab and what the row is, so members come before guests."""
    now, held, members = None, [], None

    def closed() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The slab's members are complete: they are set up, and those that ask do."""
        nonlocal held, members
        if held:
            ids, sizes, labels, fps, asks = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.argsort(gray_rank(fps[:, 0]), kind="stable")
            members, held = _Members(*(x[order] for x in (ids, sizes, labels, fps, asks))), []
            yield from members.near(ids[asks], sizes[asks], labels[asks], fps[asks], masks[: now[1] >> PATTERN_BITS])

    def packed(found: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
        if found:
            a, b = (np.concatenate(x) for x in zip(*found, strict=True))
            pairs = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)]), axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1])], ["a", "b"])

    for batch in batches:
        if not batch.num_rows:
            continue
        node, place, ids, sizes, labels = (batch.column(c).to_numpy() for c in ("node", "place", "id", "size", "label"))
        fps = np.stack([batch.column(c).to_numpy().view(np.uint64) for c in _LANES], axis=1)
        cuts = [0, *(np.flatnonzero((node[1:] != node[:-1]) | (place[1:] != place[:-1])) + 1).tolist(), len(ids)]
        found: list[tuple[np.ndarray, np.ndarray]] = []
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            key, kind, part = (node[a], place[a] >> 2), place[a] & 3, slice(a, b)
            if key != now:
                found += closed()
                now, members = key, None
            if kind != GUEST:
                held.append((ids[part], sizes[part], labels[part], fps[part], np.full(b - a, kind == ASKING)))
                continue
            found += closed()
            if members is not None:
                found += members.near(ids[part], sizes[part], labels[part], fps[part], masks[: now[1] >> PATTERN_BITS])
        yield from packed(found)
    yield from packed(list(closed()))


def _across_pairs(labelled: DataFrame, masks: list[list[int]], own: range, slab: int, large: int = 8 * WANTED) -> DataFrame:
    """(a, b): near fingerprints with different labels that share an upper node of `own` patterns, and none of an earlier pattern."""
    rows = _under(labelled, masks, own, "label")
    stats = rows.groupBy("node").agg(F.count("*").alias("n"), F.min("label").alias("low"), F.max("label").alias("high")).filter("low <> high").select("node", "n", F.col("low").alias("centre"))
    stats = _few(stats)
    # the largest component of a node does not ask; in small nodes any will do
    big = stats.filter(F.col("n") > large)
    most = rows.join(big.select("node"), "node").groupBy("node", "label").agg(F.count("*").alias("own")).groupBy("node").agg(F.max(F.struct("own", "label")).alias("most"))
    mixed = stats.join(most, "node", "left").select("node", F.coalesce("most.label", "centre").alias("centre"), F.ceil(F.col("n") / slab).cast("int").alias("slabs"))
    rows = rows.join(_few(mixed), "node")
    home = F.pmod(F.xxhash64("id"), F.col("slabs")).cast("int")
    base = F.col("pattern").cast("bigint") * F.lit(4 << PATTERN_BITS)
    asks = F.col("label") != F.col("centre")
    others = F.filter(F.sequence(F.lit(0), F.col("slabs") - 1), lambda k: k != home)
    places = F.concat(F.array(base + home * 4 + F.when(asks, ASKING).otherwise(QUIET)), F.when(asks & (F.col("slabs") > 1), F.transform(others, lambda k: base + k * 4 + GUEST)).otherwise(F.array().cast("array<bigint>")))
    placed = rows.select("node", F.explode(places).alias("place"), "id", "size", "label", *_LANES)
    placed = placed.repartition("node", F.shiftright("place", 2)).withColumn("gray", _gray(F.col("l0"))).sortWithinPartitions("node", "place", "gray").drop("gray")
    masked = np.array(masks, np.uint64).reshape(-1, LANES)
    return placed.mapInArrow(lambda batches: _across(batches, masked), "a bigint, b bigint").distinct()


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, text) to (id, members)."""
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            members = [shingle_set(t.as_py()).view(np.int64) for t in part.column(1)]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(members, pa.list_(pa.int64()))], ["id", "members"])


def _verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """Those of (a, b) whose sets share enough; texts: (id, body)."""
    p, q = SHARE
    needed = pairs.select(F.col("a").alias("id")).union(pairs.select("b")).distinct()
    sets = stash(texts.join(needed, "id", "left_semi").mapInArrow(_sets, "id bigint, members array<bigint>").dropDuplicates(["id"]))
    side = lambda c: sets.select(F.col("id").alias(c), F.col("members").alias(f"in_{c}"))
    both = pairs.join(side("a"), "a").join(side("b"), "b")
    shared = F.size(F.array_intersect("in_a", "in_b"))
    links = stash(both.filter((p + q) * shared >= p * (F.size("in_a") + F.size("in_b"))).select("a", "b"))
    drop_stash(sets)
    release(links.sparkSession)
    return links


def resembling_links(prints: DataFrame, texts: DataFrame, wanted: int = WANTED, slab: int = SLAB) -> DataFrame | None:
    """(a, b): verified links that connect what is connected; None if there are none.  prints: (id, size, l0 ..), texts: (id, body)."""
    masks = drawn_masks(prints.count(), wanted)
    found = _by_rounds(masks, lambda own: _star_pairs(prints, masks, own))
    if not found.isEmpty() and (crowd := _crowd_pairs(prints, found)) is not None:
        found = stash(found.unionByName(crowd).distinct())
    star, labelled = None, prints.withColumn("label", F.col("id"))
    if not found.isEmpty():
        star = _verified(found, texts)
        roots = components(star).select(F.col("node").alias("own"), "root")
        labelled = prints.join(roots, F.col("id") == F.col("own"), "left").withColumn("label", F.coalesce("root", "id")).drop("own", "root")
    labelled = stash(labelled)
    left = _by_rounds(masks, lambda own: _across_pairs(labelled, masks, own, slab).join(found, ["a", "b"], "left_anti"))
    drop_stash(labelled)
    if left.isEmpty():
        return star
    more = _verified(left, texts)
    return more if star is None else star.unionByName(more)


def _prints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(rid, t1, t2, body) to (rid, t1, t2, key, size, l0 ..): the digest, size and fingerprint of the text's shingle set."""
    for whole in batches:
        for start in range(0, whole.num_rows, 1024):
            batch = whole.slice(start, 1024)
            own = [shingle_set(t.as_py()) for t in batch.column(3)]
            fps = np.array([set_fingerprint(x) for x in own], np.uint64).reshape(-1, LANES).view(np.int64)
            cols = [*batch.columns[:3], pa.array([xxhash.xxh3_128_digest(x.tobytes()) for x in own], pa.binary()), pa.array([len(x) for x in own], pa.int32())]
            yield pa.RecordBatch.from_arrays([*cols, *(pa.array(np.ascontiguousarray(fps[:, k])) for k in range(LANES))], ["rid", "t1", "t2", "key", "size", *_LANES])


def keep_resembling(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", wanted: int = WANTED, slab: int = SLAB) -> DataFrame:
    """The document with the smallest id of each group of resembling texts (null ids last), all its columns as they were.

    Texts of equal sets are one group before the index sees them; null and empty texts have the empty set.  Texts move twice at most:
    those that have near ones to be verified, and all of them if the kept ones are too many to be named to every task.
    """
    body = F.coalesce(F.col(f"`{text_col}`"), F.lit(""))
    named = lambda: (F.xxhash64(body), F.xxhash64(F.concat(F.lit("~"), body)))
    src = docs.select(F.col(f"`{id_col}`").alias("rid"), *[c.alias(n) for c, n in zip(named(), ("t1", "t2"), strict=True)], body.alias("body"))
    kind = src.schema["rid"].dataType.simpleString()
    rows = stash(src.mapInArrow(_prints, f"rid {kind}, t1 bigint, t2 bigint, key binary, size int, " + ", ".join(f"{c} bigint" for c in _LANES)))
    first = F.min(F.struct(F.col("rid").isNull().alias("no_id"), "rid", "t1", "t2")).alias("k")
    sets = rows.groupBy("key").agg(first, *[F.first(c).alias(c) for c in ("size", *_LANES)])
    sets = stash(sets.select("*", F.monotonically_increasing_id().alias("id")))  # written here, so ids stay
    chosen_of = lambda some: some.select(F.col("k.rid").alias("crid"), F.col("k.t1").alias("c1"), F.col("k.t2").alias("c2"), "id")
    same = lambda r, a, b: r.eqNullSafe(F.col("crid")) & (a == F.col("c1")) & (b == F.col("c2"))
    texts = src.join(chosen_of(sets), same(F.col("rid"), F.col("t1"), F.col("t2"))).select("id", "body")
    near = resembling_links(sets.select("id", "size", *_LANES), texts, wanted, slab)
    least = sets.select("id", "k")
    if near is not None:
        least = least.join(components(near), F.col("id") == F.col("node"), "left").groupBy(F.coalesce("root", "id").alias("id")).agg(F.min("k").alias("k"))
    c0, c1, c2, nth = spare(docs, "rid", "t1", "t2", "nth")
    chosen = least.select(F.col("k.rid").alias(c0), F.col("k.t1").alias(c1), F.col("k.t2").alias(c2))
    one, two = named()
    kept = docs.join(chosen, F.col(f"`{id_col}`").eqNullSafe(F.col(c0)) & (one == F.col(c1)) & (two == F.col(c2)), "left_semi")
    if rows.groupBy("rid", "t1", "t2").count().filter("count > 1").isEmpty():
        return kept
    # rows that are equal in id and text: one of them stays
    again = kept.withColumn(c1, one).withColumn(c2, two)
    place = F.row_number().over(Window.partitionBy(F.col(f"`{id_col}`"), c1, c2).orderBy(F.lit(0)))
    return again.withColumn(nth, place).filter(F.col(nth) == 1).drop(c1, c2, nth)
