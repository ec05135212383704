"""Approximate nearest neighbours with learned partitions.

On a bounded sample of the vectors the exact neighbour graph is built and cut into parts of equal size by
moving vertices to the part of most of their neighbours under a capacity; a small classifier (softmax over
the vector and its products with the part centres) then learns to name the part of a vector.  Every vector of
the table is put into its most probable part, every query goes to its most probable parts, and what it meets there is reranked by the exact inner product in
double precision.  How many parts is measured on the sample: the fewest that hold `recall` of its exact nearest
neighbours.  Well separated vectors need a few; vectors without structure need most parts, as no index helps there.

Equal vectors are indexed once, with as many of their smallest ids as any query can return (`k` + 1), so a vector held
by a third of all rows costs no more than another.  Parts are cut further into chunks by digest, so that no task holds
more than about `chunk` vectors, and the queries of a part into batches of that size; a query visits all chunks of its parts.  Queries whose
parts held too few vectors search all parts.

Defined results: vectors that are null, zero, of another length than most of the sample, or hold a null or non-finite
component take no part; ties go to the smaller id; a query with fewer candidates returns all of them; rows with
equal ids count once (the same id cannot be returned twice for a vector); an empty table gives no rows; other
columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .settle import settle

#: Bound of the sample that graph, parts and classifier are made from.
SAMPLE = 8192


@dataclass(frozen=True)
class Router:
    """Classifier from a vector to the parts: scores = vector @ weights + bias."""

    weights: np.ndarray
    bias: np.ndarray
    probes: int = 1

    def ranked(self, vectors: np.ndarray, n: int) -> np.ndarray:
        score = vectors @ self.weights + self.bias
        n = min(n, score.shape[1])
        top = np.argpartition(-score, n - 1, axis=1)[:, :n]
        return np.take_along_axis(top, np.argsort(-np.take_along_axis(score, top, axis=1), axis=1, kind="stable"), axis=1)


def neighbour_graph(x: np.ndarray, degree: int) -> np.ndarray:
    """The `degree` nearest others of each row by inner product, in blocks."""
    out = np.empty((len(x), degree), np.int64)
    for at in range(0, len(x), 1024):
        score = x[at : at + 1024] @ x.T
        score[np.arange(len(score)), np.arange(at, at + len(score))] = -np.inf
        out[at : at + 1024] = np.argpartition(-score, degree - 1, axis=1)[:, :degree]
    return out


def balanced_parts(x: np.ndarray, graph: np.ndarray, n_parts: int, slack: float = 1.1, rounds: int = 12, seed: int = 5) -> np.ndarray:
    """A part for each vertex: parts of near equal size with few graph edges between them."""
    n, rng = len(x), np.random.default_rng(seed)
    room = int(np.ceil(slack * n / n_parts))
    part = np.empty(n, np.int64)
    todo = [(np.arange(n), 0, n_parts)]  # start: halve along the direction of most spread
    while todo:
        rows, first, count = todo.pop()
        if count == 1:
            part[rows] = first
            continue
        own = x[rows] - x[rows].mean(axis=0)
        axis = rng.standard_normal(x.shape[1])
        for _ in range(8):
            axis = own.T @ (own @ axis)
            axis /= np.linalg.norm(axis) + 1e-30
        order, left = np.argsort(own @ axis, kind="stable"), count // 2
        cut = len(rows) * left // count
        todo += [(rows[order[:cut]], first, left), (rows[order[cut:]], first + left, count - left)]
    back = np.argsort(graph.ravel(), kind="stable")  # the graph's edges as seen from the other end
    source, target = np.repeat(np.arange(n), graph.shape[1]), graph.ravel()
    a, b = np.concatenate([source, target[back]]), np.concatenate([target, source[back]])
    for _ in range(rounds):
        votes = np.bincount(a * n_parts + part[b], minlength=n * n_parts).reshape(n, n_parts)
        wish = votes.argmax(axis=1)
        gain = votes[np.arange(n), wish] - votes[np.arange(n), part]
        sizes, moved = np.bincount(part, minlength=n_parts), 0
        for v in np.argsort(-gain, kind="stable"):
            if gain[v] <= 0:
                break
            if sizes[wish[v]] < room and rng.random() < 0.7:  # not all at once, or neighbours swap places
                sizes[part[v]] -= 1
                sizes[wish[v]] += 1
                part[v], moved = wish[v], moved + 1
        if moved < n // 200:
            break
    return part


def fit_router(x: np.ndarray, part: np.ndarray, graph: np.ndarray, n_parts: int, steps: int = 400, rate: float = 0.05, seed: int = 6) -> Router:
    """Softmax regression; a vertex's target is where itself and its neighbours lie."""
    rng = np.random.default_rng(seed)
    w, b = np.stack([x[part == p].mean(axis=0) if (part == p).any() else np.zeros(x.shape[1]) for p in range(n_parts)], axis=1) * 8.0, np.zeros(n_parts)
    m, v, mb, vb = np.zeros_like(w), np.zeros_like(w), np.zeros_like(b), np.zeros_like(b)
    for step in range(1, steps + 1):
        pick = rng.integers(0, len(x), min(1024, len(x)))
        want = np.zeros((len(pick), n_parts))
        np.add.at(want, (np.arange(len(pick)), part[pick]), 0.5)
        np.add.at(want, (np.repeat(np.arange(len(pick)), graph.shape[1]), part[graph[pick]].ravel()), 0.5 / graph.shape[1])
        score = x[pick] @ w + b
        prob = np.exp(score - score.max(axis=1, keepdims=True))
        prob /= prob.sum(axis=1, keepdims=True)
        off = (prob - want) / len(pick)
        for value, grad, first, second in ((w, x[pick].T @ off, m, v), (b, off.sum(axis=0), mb, vb)):
            first += 0.1 * (grad - first)
            second += 0.01 * (grad**2 - second)
            value -= rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.99**step)) + 1e-9)
    return Router(w, b)


def fit(sample: np.ndarray, n_parts: int, k: int, recall: float, degree: int = 10) -> Router:
    """The router and how many parts a query visits; a sample too small for parts makes one part."""
    if len(sample) <= max(2 * n_parts, degree + 1, k + 1):
        return Router(np.zeros((sample.shape[1], 1)), np.zeros(1))
    graph = neighbour_graph(sample, degree)
    part = balanced_parts(sample, graph, n_parts)
    router = fit_router(sample, part, graph, n_parts)
    tried = np.arange(0, len(sample), max(1, len(sample) // 1024))
    order = np.argsort(router.ranked(sample[tried], n_parts), axis=1)  # place of each part for each query
    own = router.ranked(sample, 1)[:, 0]
    score = sample[tried] @ sample.T
    score[np.arange(len(tried)), tried] = -np.inf
    best = np.argpartition(-score, k - 1, axis=1)[:, :k]
    needed = np.take_along_axis(order, own[best], axis=1).ravel()
    held = np.cumsum(np.bincount(needed, minlength=n_parts)) / len(needed)
    return Router(router.weights, router.bias, int(np.argmax(held >= recall)) + 1)


def exact_scores(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row by row inner products of doubles, summed in one fixed order."""
    return np.add.reduce(a * b, axis=1)


def top_of(queries: np.ndarray, vectors: np.ndarray, first_ids: np.ndarray, k: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(query row, vector rows, exact scores) of the best k vectors of each query, ties by first id."""
    for at in range(0, len(queries), 256):
        rough = queries[at : at + 256] @ vectors.T
        for i, row in enumerate(rough):
            if len(row) > k:
                edge = np.partition(row, len(row) - k)[len(row) - k]
                near = np.flatnonzero(row >= edge - 1e-9 * max(1.0, abs(edge)))  # rounding cannot lose a tie
            else:
                near = np.arange(len(row))
            score = exact_scores(np.broadcast_to(queries[at + i], (len(near), queries.shape[1])), vectors[near])
            order = np.lexsort((first_ids[near], -score))[:k]
            yield at + i, near[order], score[order]


def search(vectors: DataFrame, *, id_col: str = "vec_id", vec_col: str = "embedding", query_filter=None, k: int = 20, n_parts: int = 32, recall: float = 0.96,
           sample: int = SAMPLE, chunk: int = 4096) -> DataFrame:
    """Rows (query_id, rank, vec_id, score); queries are the rows of `vectors` that pass query_filter."""
    v = F.col(vec_col)
    own_kind = vectors.schema[vec_col].dataType.elementType.simpleString()
    kind = "float" if own_kind in ("float", "tinyint", "smallint") else "double"  # components keep all their bits
    x = vectors.select(F.col(id_col).cast("bigint").alias("rid"), F.transform(v, lambda e: e.cast(kind)).alias("vec"))
    sound = F.forall("vec", lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf")))) & F.exists("vec", lambda e: e != 0)
    x = x.filter(F.col("rid").isNotNull() & sound)

    # one row per distinct vector with its k + 1 smallest ids; the rank filter is applied before the shuffle too
    few = x.distinct().withColumn("place", F.row_number().over(Window.partitionBy("vec").orderBy("rid"))).filter(F.col("place") <= k + 1)
    index = settle(few.groupBy("vec").agg(F.array_sort(F.collect_list("rid")).alias("ids")).withColumn("rep", F.col("ids")[0]))
    asked = x if query_filter is None else x.filter(query_filter(F.col("rid")))
    asked = asked.distinct().join(index.select(F.col("vec").alias("v2"), "rep"), F.col("vec") == F.col("v2")).select(F.col("rid").alias("query_id"), "rep", "vec")

    size = index.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.size("ids")), F.lit(0)).alias("ids")).first()
    n = size["n"]
    dims = index.groupBy(F.size("vec").alias("d")).count().orderBy(F.desc("count"), "d").first()
    d = dims["d"] if dims else 0
    index, asked = index.filter(F.size("vec") == d), asked.filter(F.size("vec") == d)
    cells = F.pmod(F.xxhash64("rep"), F.lit(sample))
    picked = index.groupBy(cells.alias("cell")).agg(F.min_by("vec", F.xxhash64("rep", F.lit(1))).alias("vec")).select("vec").collect() if n else []
    parts = n_parts
    while parts * chunk * 4 < n and parts < sample // 32:  # more vectors: more parts, as far as the sample can tell them apart
        parts *= 2
    router = fit(np.array([r["vec"] for r in picked], np.float64).reshape(len(picked), d), parts, k, recall)
    splits = max(1, -(-n // (len(router.bias) * chunk)))
    lone = asked.groupBy("rep").agg(F.first("vec").alias("vec"))
    asked_n = lone.count()
    batches_of = lambda probes: max(1, -(-asked_n * probes // (len(router.bias) * chunk)))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                own = router.ranked(_matrix(batch.column("vec"), d), 1)[:, 0]
                yield pa.RecordBatch.from_arrays([pa.array(own, pa.int32()), *batch.columns], ["part", *batch.schema.names])

    def route(probes: int):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    own = router.ranked(_matrix(batch.column("vec"), d), probes)
                    pick = pa.array(np.repeat(np.arange(batch.num_rows), own.shape[1]))
                    yield pa.RecordBatch.from_arrays([pa.array(own.ravel(), pa.int32()), *(c.take(pick) for c in batch.columns)], ["part", *batch.schema.names])

        return run

    stored = index.select("rep", "ids", "vec").mapInArrow(place, f"part int, rep bigint, ids array<bigint>, vec array<{kind}>")
    stored = stored.withColumn("chunk", F.pmod(F.xxhash64("rep", F.lit(2)), F.lit(splits)).cast("int"))
    def rerank(key, left: pa.Table, right: pa.Table) -> pa.Table:
        ids: list = []
        q, r, s = [], [], []
        if left.num_rows and right.num_rows:
            own, firsts, many = _matrix(right.column("vec"), d), right.column("rep").to_numpy(), right.column("ids")
            reps = left.column("rep").to_numpy()
            for at in range(0, left.num_rows, 4096):
                for i, rows, score in top_of(_matrix(left.column("vec").slice(at, 4096), d), own, firsts, k + 1):
                    q += [int(reps[at + i])] * len(rows)
                    r += rows.tolist()
                    s += score.tolist()
            ids = many.take(pa.array(r, pa.int64())).combine_chunks() if r else []
        return pa.table({"rep": pa.array(q, pa.int64()), "ids": ids if len(ids) else pa.array([], pa.list_(pa.int64())), "score": pa.array(s, pa.float64())})

    def lists_of(some: DataFrame, probes: int) -> DataFrame:
        """(rep, found) over each query's most probable parts: blocks of a chunk of a part and a batch of the queries routed there."""
        n_batches = batches_of(probes)
        wanted = some.select("rep", "vec").mapInArrow(route(probes), f"part int, rep bigint, vec array<{kind}>")
        wanted = wanted.withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(splits - 1)))).withColumn("batch", F.pmod(F.xxhash64("rep", F.lit(3)), F.lit(n_batches)).cast("int"))
        held = stored.withColumn("batch", F.explode(F.sequence(F.lit(0), F.lit(n_batches - 1))))
        met = wanted.groupBy("part", "chunk", "batch").cogroup(held.groupBy("part", "chunk", "batch")).applyInArrow(rerank, "rep bigint, ids array<bigint>, score double")
        best = F.row_number().over(Window.partitionBy("rep").orderBy(F.desc("score"), F.col("ids")[0])) <= k + 1
        met = met.withColumn("in", best).filter("in").select("rep", F.explode("ids").alias("vec_id"), "score")
        met = met.withColumn("place", F.row_number().over(Window.partitionBy("rep").orderBy(F.desc("score"), "vec_id"))).filter(F.col("place") <= k + 1)
        return met.groupBy("rep").agg(F.array_sort(F.collect_list(F.struct("place", "vec_id", "score"))).alias("found"))

    lists = settle(lists_of(lone, router.probes))
    if router.probes < len(router.bias):
        # parts may be thin: queries that met fewer than they could return search all of them
        full = lists.filter(F.size("found") >= min(k + 1, size["ids"])).select("rep")
        short = settle(lone.join(full, "rep", "left_anti"))
        if not short.isEmpty():
            lists = lists.join(full, "rep", "left_semi").unionByName(lists_of(short, len(router.bias)))
    out = asked.select("query_id", "rep").join(lists, "rep")
    out = out.withColumn("found", F.slice(F.filter("found", lambda f: f["vec_id"] != F.col("query_id")), 1, k))
    return out.select("query_id", F.posexplode("found").alias("at", "f")).select("query_id", (F.col("at") + 1).cast("int").alias("rank"), "f.vec_id", "f.score")


def _matrix(column, d: int) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, d)
