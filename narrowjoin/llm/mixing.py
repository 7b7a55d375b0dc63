"""Mixing sources to target weights by Poisson replication, with DataFrame functions only.

Every document of a source is repeated a Poisson number of times whose mean is the source's target repetition rate. The
count comes from inverting the distribution at a number hashed from the seed and the id, so it does not depend on
partitions, and no counter passes between tasks. Above a mean of 64 it is the sum of several such counts, as a sum of
Poisson numbers is Poisson: exp(-mean) would vanish at a mean of 745, and the steps' rounding grows with it.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from narrowjoin.llm.common import fresh, stage

#: Largest mean that is inverted at once.
INVERTED = 64.0
#: Copies of a document that are made from one array.
RUN = 4096
#: Sources up to which the table of rates is sent to all tasks.
BROADCAST_SOURCES = 100_000


def source_rates(docs: DataFrame, weights: Mapping[str, float] | None = None, epochs: float = 1.0, max_rate: float | None = None) -> DataFrame:
    """source, size (code points), rate of each source (null is a source of its own).

    ``weights``: target share of each source, in any unit; a source that is not named gets none. Without weights the share
    follows the rounded square root of the size. A source without text can't fill a share and gets none; the others'
    shares stay in proportion. ``epochs``: size of the mix in terms of the corpus. ``max_rate`` cuts rates off, and with
    them the shares of small sources; nothing is cut unless it is given.
    """
    sizes = docs.groupBy(F.col("source").cast("string").alias("source")).agg(F.sum(F.char_length(F.coalesce(F.col("text").cast("string"), F.lit("")))).alias("size"))
    if weights is None:
        share = F.round(F.sqrt(F.col("size").cast("double"))).cast("long")
    else:
        share = F.lit(0.0)
        for name, w in weights.items():
            share = F.when(F.col("source") == name, F.lit(float(w))).otherwise(share)
    sized = sizes.withColumn("share", F.when(F.col("size") > 0, share).otherwise(F.lit(0)))
    total, whole = sized.agg(F.sum("size"), F.sum("share")).first()
    rate = F.col("share") * F.lit(float(total or 0) * epochs) / F.lit(float(whole or 1)) / F.greatest(F.col("size"), F.lit(1))
    return sized.select("source", "size", (rate if max_rate is None else F.least(F.lit(float(max_rate)), rate)).alias("rate"))


def hashed_unit(*parts: Column) -> Column:
    """A number in [0, 1) from 48 bits of a digest."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 1, 12), 16, 10).cast("long").cast("double") / F.lit(float(1 << 48))


def poisson_count(rate: Column, u: Column) -> Column:
    """How many steps of the distribution function lie at or below ``u``; the table ends 12 deviations above the mean."""
    step = lambda acc, k: F.struct(
        (acc["p"] * rate / k).alias("p"), (acc["cdf"] + acc["p"] * rate / k).alias("cdf"), (acc["n"] + F.when(u >= acc["cdf"], 1).otherwise(0)).alias("n"))
    start = F.struct(F.exp(-rate).alias("p"), F.exp(-rate).alias("cdf"), F.lit(0).alias("n"))
    top = (F.ceil(rate + F.sqrt(rate) * 12) + 20).cast("int")
    return F.aggregate(F.sequence(F.lit(1), top), start, step, lambda acc: acc["n"])


def poisson_draw(rate: Column, *parts: Column) -> Column:
    """A Poisson number of any mean, drawn by ``parts``: one inversion up to :data:`INVERTED`, else the sum of several."""
    n = F.ceil(rate / F.lit(INVERTED)).cast("int")
    several = F.aggregate(
        F.sequence(F.lit(1), F.greatest(n, F.lit(1))), F.lit(0),
        lambda acc, i: acc + poisson_count(rate / n, hashed_unit(*parts, F.lit("part"), i.cast("string"))))
    return F.when(rate <= F.lit(INVERTED), poisson_count(rate, hashed_unit(*parts))).otherwise(several)


def replicate(docs: DataFrame, weights: Mapping[str, float] | None = None, epochs: float = 1.0, seed: int = 42, max_rate: float | None = None) -> DataFrame:
    """``docs`` with each row repeated by its count: all columns, then replica (1, 2, ...), n_copies and shuffle_key.

    Documents of count 0 are left out, as the method has it. A null or empty text counts 0 for its source's size but is
    drawn as others are; null ids draw by the seed alone, so all of them draw one number. Rows that repeat an id draw alike.
    Input columns of the names of the added ones are replaced.
    """
    added = ("replica", "n_copies", "shuffle_key")
    base = docs.drop(*(c for c in docs.columns if c in added))
    its, rate, run = fresh(docs, "its_source"), fresh(docs, "its_rate"), fresh(docs, "run_start")
    rates = stage(source_rates(docs, weights, epochs, max_rate).select(F.col("source").alias(its), F.col("rate").alias(rate)), "source-rates")
    # a checked bound: so many short rows go to every task, more are joined by a shuffle whose hot sources Spark splits
    rates = F.broadcast(rates) if rates.count() <= BROADCAST_SOURCES else rates.hint("merge")
    seeded = F.lit(str(seed))
    who = F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))
    drawn = base.join(rates, F.col("source").cast("string").eqNullSafe(F.col(its)))
    counted = drawn.withColumn("n_copies", poisson_draw(F.col(rate), seeded, who)).where("n_copies > 0")
    # in runs, so that a document of very many copies never makes one long array
    runs = counted.select(*base.columns, "n_copies", F.explode(F.sequence(F.lit(1), F.col("n_copies"), F.lit(RUN))).alias(run))
    last = F.least(F.col("n_copies") - F.col(run), F.lit(RUN - 1)) + F.col(run)
    out = runs.select(*base.columns, F.explode(F.sequence(F.col(run), last)).alias("replica"), "n_copies")
    return out.withColumn("shuffle_key", F.md5(F.concat_ws(":", seeded, who, F.col("replica").cast("string"))))


def mixed(docs: DataFrame, **options) -> DataFrame:
    """:func:`replicate` in the order of the hashed key: a global shuffle by range partitions."""
    return replicate(docs, **options).orderBy("shuffle_key")
