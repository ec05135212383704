"""Quality rules on repetition inside one document, from a suffix array over its words.

The suffixes of the word sequence are ordered by prefix doubling; the ranks kept at each
doubling give the longest common prefix of neighbours in that order.  Every maximal repeated
substring is an interval of neighbours whose common prefix is at least its length; each suffix of
such an interval is covered as far as the deepest interval that holds it, and the union of those spans is what
repeats.  A document is rejected if too much of it is covered or one repeat is too long.

Words are runs of anything but ASCII white space.  Defined results: a null or empty text has no
words and fails the base rule; nothing is cut, whatever the length; repeated rows are judged
alike; other columns pass through untouched.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SYMBOLS = "#*$%&|<>"
_BLANKS = " \t\n\x0b\x0c\r"


@dataclass(frozen=True)
class RepetitionLimits:
    """window: words of the base rule's windows; the rest limits what the suffix array finds."""

    min_words: int = 20
    window: int = 8
    base_percent: int = 30
    min_repeat: int = 8
    max_covered_chars: float = 0.30
    max_longest: int = 100


def suffix_ranks(tokens: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """The suffix array of integer tokens, and the rank of each 2^k-gram for k = 0, 1, ..."""
    n = len(tokens)
    _, rank = np.unique(tokens, return_inverse=True)
    levels = [rank.astype(np.int64)]
    order, step, distinct = np.argsort(rank, kind="stable"), 1, int(rank.max()) + 1 if n else 0
    while distinct < n:
        key = levels[-1] * (n + 1)
        key[: n - step] += levels[-1][step:] + 1
        order = np.argsort(key, kind="stable")
        sorted_key = key[order]
        fresh = np.empty(n, np.int64)
        fresh[order] = np.concatenate(([0], np.cumsum(sorted_key[1:] != sorted_key[:-1])))
        levels.append(fresh)
        distinct, step = int(fresh[order[-1]]) + 1, step * 2
    return order, levels


def neighbour_prefixes(order: np.ndarray, levels: list[np.ndarray]) -> np.ndarray:
    """Longest common prefix of each suffix with the one before it in the order (first: 0)."""
    n = len(order)
    out = np.zeros(n, np.int64)
    if n < 2:
        return out
    left, right = order[:-1].copy(), order[1:].copy()
    for k in range(len(levels) - 1, -1, -1):
        ok = np.maximum(left, right) < n
        same = np.zeros(n - 1, bool)
        same[ok] = levels[k][left[ok]] == levels[k][right[ok]]
        left[same] += 1 << k
        right[same] += 1 << k
    out[1:] = right - order[1:]
    return out


def lcp_intervals(lcp: np.ndarray, at_least: int) -> tuple[np.ndarray, np.ndarray]:
    """(first, last) places in the suffix order of the outermost LCP intervals of `at_least` tokens or more: neighbours that all
    share so much.  The intervals nested in one are deeper and decide how far each of its suffixes repeats."""
    deep = np.concatenate(([False], lcp[1:] >= at_least, [False]))
    step = np.diff(deep.astype(np.int8))
    return np.flatnonzero(step == 1), np.flatnonzero(step == -1)


def repeated_spans(tokens: np.ndarray, at_least: int) -> tuple[np.ndarray, int]:
    """(mask of tokens inside a repeated substring of `at_least` tokens or more, longest repeat)."""
    n = len(tokens)
    if n < 2:
        return np.zeros(n, bool), 0
    order, levels = suffix_ranks(tokens)
    lcp = neighbour_prefixes(order, levels)
    first, last = lcp_intervals(lcp, at_least)
    if not len(first):
        return np.zeros(n, bool), int(lcp.max())
    # a suffix repeats as far as the deepest interval that holds it, which is that of its nearer neighbour
    width = last - first + 1
    member = np.arange(width.sum()) - np.repeat(np.cumsum(width) - width, width) + np.repeat(first, width)
    deepest = np.maximum(lcp, np.append(lcp[1:], 0))[member]
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, order[member], 1)
    np.add.at(edge, order[member] + deepest, -1)
    return np.cumsum(edge[:-1]) > 0, int(lcp.max())


def maximal_repeats(tokens: np.ndarray, at_least: int = 1) -> list[tuple[int, list[int]]]:
    """(length, sorted starts) of every LCP interval that cannot be extended to the left either."""
    tokens = np.asarray(tokens)
    if len(tokens) < 2:
        return []
    order, levels = suffix_ranks(tokens)
    lcp = neighbour_prefixes(order, levels)
    found, open_ = [], []  # open intervals as (length, first index)
    for i in range(1, len(order) + 1):
        height, first = (int(lcp[i]) if i < len(order) else 0), i - 1
        while open_ and open_[-1][0] > height:
            length, first = open_.pop()
            starts = order[first:i]
            before = {int(tokens[s - 1]) if s else None for s in starts}
            if length >= at_least and (len(before) > 1 or None in before):
                found.append((length, sorted(int(s) for s in starts)))
        if height and (not open_ or open_[-1][0] < height):
            open_.append((height, first))
    return found


def measure(text: str | None, limits: RepetitionLimits = RepetitionLimits()) -> tuple:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, covered_chars, longest_repeat)."""
    if not text:
        return 0, 0, 0, 0, 0, 0, 0
    words = text.encode("utf-8", "surrogatepass").split()
    lines = [ln for ln in text.split("\n") if ln.strip(_BLANKS)]
    chars = len(text) - sum(map(text.count, _BLANKS))
    symbols = sum(map(text.count, SYMBOLS))
    ids: dict[bytes, int] = {}
    tokens = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, len(words))
    covered, longest = repeated_spans(tokens, limits.window)
    n_repeat = int(covered.sum())
    if limits.min_repeat != limits.window:
        covered, longest = repeated_spans(tokens, limits.min_repeat)
    covered_chars = sum(len(words[i].decode("utf-8", "surrogatepass")) for i in np.flatnonzero(covered))
    return len(words), chars, symbols, len(lines) - len(set(lines)), n_repeat, covered_chars, longest


def verdict(m: tuple, limits: RepetitionLimits = RepetitionLimits()) -> tuple[bool, bool]:
    """(base_failed, kept) from what measure() returns."""
    n_words, chars, _, _, n_repeat, covered, longest = m
    failed = n_words < limits.min_words or 100 * n_repeat > limits.base_percent * n_words
    return failed, not failed and covered <= limits.max_covered_chars * chars and longest <= limits.max_longest


FIELDS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "covered_chars", "longest_repeat")


def repetition_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", limits: RepetitionLimits = RepetitionLimits()) -> DataFrame:
    """One row of measures and verdicts for each document; narrow, one pass."""
    src = docs.select(F.col(id_col).alias("rid"), F.col(text_col).alias("body"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [measure(t.as_py(), limits) for t in batch.column(1)]
            flags = [verdict(r, limits) for r in rows]
            cols = [batch.column(0)] + [pa.array([r[i] for r in rows], pa.int64()) for i in range(len(FIELDS))]
            cols += [pa.array([f[i] for f in flags], pa.bool_()) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays(cols, ["rid", *FIELDS, "base_failed", "kept"])

    schema = f"rid {src.schema['rid'].dataType.simpleString()}, " + ", ".join(f"{f} bigint" for f in FIELDS) + ", base_failed boolean, kept boolean"
    return src.mapInArrow(run, schema).withColumnRenamed("rid", id_col)


def keep_good(docs: DataFrame, text_col: str = "text", limits: RepetitionLimits = RepetitionLimits()) -> DataFrame:
    """The documents that pass, with all their columns as they were."""
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array([verdict(measure(t.as_py(), limits), limits)[1] for t in batch.column(at)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
