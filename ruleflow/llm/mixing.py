"""Mixing sources to target weights by Poisson replication, with Spark expressions only.

Each source has a mean repetition rate: its share of the wanted total over what it holds.  Each
document draws a uniform number from a keyed digest of its id and takes the number of Poisson
thresholds at or below it, i.e. the inverse distribution function; it is written that many times and
the copies are dealt into one global order by a second digest.

Defined results: a null source is a source of its own; a null text counts no characters but the row
is drawn like any other; rows with equal ids draw equal counts; a source without weight, or with
no characters at all, has rate zero; an empty table gives no rows; other columns pass through, and
`copy`, `rate`, `mix_key` are added (with underscores behind a name that is taken).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .settle import settle, spare, unused

_UNIT = float(1 << 52)
#: Rates beyond it are drawn from scaled terms.
LARGE = 600.0
#: Thresholds of all sources together up to this number (8 bytes each) are broadcast.
FEW_STEPS = 2_000_000


def keyed_unit(seed: str, *parts: Column) -> Column:
    """A number in [0, 1) from the first 52 bits of a digest."""
    return keyed_bits(seed, *parts).cast("double") / F.lit(_UNIT)


def keyed_bits(seed: str, *parts: Column) -> Column:
    spelled = F.concat_ws(":", F.lit(seed), *[F.coalesce(p.cast("string"), F.lit("null")) for p in parts])
    return F.conv(F.substring(F.md5(spelled), 1, 13), 16, 10).cast("bigint")


def lowest(rate: Column) -> Column:
    """The smallest count that has a threshold: 0, or for a rate beyond LARGE one whose lower tail is below the draw's resolution."""
    return F.when(rate > LARGE, F.floor(rate - F.lit(12.0) * F.sqrt(rate) - F.lit(30.0))).otherwise(F.lit(0)).cast("int")


def thresholds(rate: Column) -> Column:
    """P(count <= k) for k = lowest, lowest + 1, ... until what is left is below the draw's resolution.

    exp(-rate) underflows for large rates: there the terms start from one and are divided by their sum.
    """
    top = F.ceil(rate + F.lit(12.0) * F.sqrt(rate) + F.lit(30.0)).cast("int")
    first = F.when(rate > LARGE, F.lit(1.0)).otherwise(F.exp(-rate))
    start = F.struct(first.alias("term"), first.alias("total"), F.array(first).alias("sums"))

    def step(acc: Column, k: Column) -> Column:
        term = acc["term"] * rate / k.cast("double")
        total = acc["total"] + term
        return F.struct(term.alias("term"), total.alias("total"), F.concat(acc["sums"], F.array(total)).alias("sums"))

    def scaled(acc: Column) -> Column:
        return F.when(rate > LARGE, F.transform(acc["sums"], lambda x: x / acc["total"])).otherwise(acc["sums"])

    return F.aggregate(F.sequence(lowest(rate) + 1, top), start, step, scaled)


def source_rates(docs: DataFrame, *, source_col: str = "source", text_col: str = "text", weights: dict[str, float] | None = None,
                 power: float = 0.5, total: float | None = None) -> DataFrame:
    """Rows (src, chars, rate, sums): one per source.  Without weights a source weighs chars^power."""
    held = docs.groupBy(F.col(source_col).alias("src")).agg(F.sum(F.coalesce(F.length(text_col), F.lit(0))).cast("double").alias("chars"))
    if weights is None:
        weight = F.pow(F.col("chars"), F.lit(float(power)))
    else:
        pairs = [x for k, v in weights.items() for x in (F.lit(k), F.lit(float(v)))]
        weight = F.coalesce(F.try_element_at(F.create_map(*pairs), F.col("src")), F.lit(0.0)) if pairs else F.lit(0.0)
    held = held.withColumn("weight", weight)
    # scalar subqueries; decimals make the sums independent of the order of the sources
    all_weight = held.agg(F.sum(F.col("weight").cast("decimal(38,12)")).cast("double")).scalar()
    wanted = F.lit(float(total)) if total is not None else held.agg(F.sum(F.col("chars").cast("decimal(38,0)")).cast("double")).scalar()
    held = held.withColumn("all_weight", all_weight).withColumn("wanted", wanted)
    rate = F.when((F.col("chars") > 0) & (F.col("all_weight") > 0), F.col("wanted") * F.col("weight") / F.col("all_weight") / F.col("chars")).otherwise(F.lit(0.0))
    return held.select("src", "chars", rate.alias("rate")).withColumn("sums", thresholds(F.col("rate")))


def poisson_mix(docs: DataFrame, *, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", weights: dict[str, float] | None = None,
                power: float = 0.5, total: float | None = None, seed: str = "mix", copy_col: str = "copy", rate_col: str = "rate", key_col: str = "mix_key",
                part_chars: int = 32 << 20) -> DataFrame:
    """All columns of docs and (copy, rate, mix_key), one row per copy, in global order of mix_key, about part_chars characters a partition (more beyond 200,000 partitions)."""
    rates = settle(source_rates(docs, source_col=source_col, text_col=text_col, weights=weights, power=power, total=total))
    told = rates.agg(F.coalesce(F.sum(F.size("sums")), F.lit(0)).alias("steps"), F.coalesce(F.sum(F.col("chars") * F.col("rate")), F.lit(0.0)).alias("chars")).first()
    copy_col, rate_col, key_col = (unused(docs, c) for c in (copy_col, rate_col, key_col))
    src, rate, sums, u, n, nth = spare(docs, "src", "rate", "sums", "u", "n", "nth")
    rates = rates.select(F.col("src").alias(src), F.col("rate").alias(rate), F.col("sums").alias(sums))
    # the size of this side is counted: beyond the bound Spark joins by shuffle, and AQE splits a hot source
    rates = F.broadcast(rates) if told["steps"] <= FEW_STEPS else rates
    drawn = docs.withColumn(u, keyed_unit(seed, F.col(f"`{id_col}`"))).join(rates, F.col(f"`{source_col}`").eqNullSafe(F.col(src)))
    count = lowest(F.col(rate)) + F.size(F.filter(sums, lambda t: t <= F.col(u)))
    copies = drawn.withColumn(n, count).filter(F.col(n) > 0).withColumn(nth, F.explode(F.sequence(F.lit(0), F.col(n) - 1)))
    out = copies.select(
        *[F.col(f"`{c}`") for c in docs.columns],
        F.col(nth).cast("bigint").alias(copy_col),
        F.col(rate).alias(rate_col),
        keyed_bits(seed + "/order", F.col(f"`{id_col}`"), F.col(nth)).alias(key_col),
    )
    # keys are uniform below 2^52, so equal stretches of them are the global order's partitions: nothing is sampled, texts move once
    parts = max(docs.sparkSession.sparkContext.defaultParallelism, min(int(told["chars"] // part_chars) + 1, 200_000))
    stretch = F.floor(F.col(key_col) / F.lit(_UNIT / parts)).cast("int")
    return out.repartitionById(parts, F.least(stretch, F.lit(parts - 1))).sortWithinPartitions(key_col, id_col)
