"""Joins around a query: semi, anti, range and as-of joins, and a dedupe that survives hot keys."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: A side may be broadcast up to so many bytes by the planner's own estimate; above it joins are shuffled.
BROADCAST_BYTES = 64 << 20


def estimated_bytes(df: DataFrame) -> int:
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def broadcast_if_small(df: DataFrame, limit: int = BROADCAST_BYTES) -> DataFrame:
    """A broadcast hint behind a check of the size; without it the planner shuffles."""
    return F.broadcast(df) if estimated_bytes(df) <= limit else df


def semi(df: DataFrame, other: DataFrame, on: Sequence[str]) -> DataFrame:
    return df.join(other.select(*on).distinct(), list(on), "left_semi")


def anti(df: DataFrame, other: DataFrame, on: Sequence[str]) -> DataFrame:
    return df.join(other.select(*on).distinct(), list(on), "left_anti")


def range_join(points: DataFrame, intervals: DataFrame, at: str, start: str, end: str, width: float, on: Sequence[str] = ()) -> DataFrame:
    """Pairs with start <= at < end. Both sides are dealt to slots, so it is an equi-join, not a product.

    An interval goes to the level whose slots, ``width`` times a power of two, are as long as itself, so it meets two slots
    of it at most; a point goes to its slot on each level that some interval has (64 at most). NULL ends match nothing.
    """
    step = lambda level: F.lit(float(width)) * F.pow(F.lit(2.0), level)
    slot = lambda c, level: F.floor(F.col(c).cast("double") / step(level))
    good = intervals.where(F.col(start) < F.col(end)).withColumn("_level", F.greatest(F.lit(0), F.ceil(F.log2((F.col(end).cast("double") - F.col(start).cast("double")) / width))).cast("int"))
    levels = sorted(r[0] for r in good.select("_level").distinct().limit(2000).collect())
    right = good.withColumn("_slot", F.explode(F.sequence(slot(start, F.col("_level")), slot(end, F.col("_level")))))
    left = points.withColumn("_level", F.explode(F.array(*map(F.lit, levels)).cast("array<int>"))).withColumn("_slot", slot(at, F.col("_level")))
    return left.join(right, [*on, "_level", "_slot"]).where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_slot", "_level")


def asof_join(left: DataFrame, right: DataFrame, time: str, by: Sequence[str], value: str) -> DataFrame:
    """For each left row the latest right value at or before its time, by union, sort and carry-forward: no product of a key's
    rows, and one exchange. Keys are dealt whole, so a hot key is one sorted (spilling) partition."""
    cols = [*by, time]
    both = left.select(*left.columns, F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side")).unionByName(
        right.select(*cols, F.col(value).alias("_v"), F.lit(0).alias("_side")), allowMissingColumns=True)
    w = Window.partitionBy(*by).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select(*left.columns, value)


def salted_join(left: DataFrame, right: DataFrame, on: Sequence[str], salts: int = 16) -> DataFrame:
    """Inner equi-join in which each key of the left side is spread over ``salts`` tasks and the right side is copied to them.

    The salt is the row's place in its partition, so repeats of one hot row are spread too.
    """
    salt = F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int")
    copies = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.withColumn("_salt", salt).join(copies, [*on, "_salt"]).drop("_salt")


def save(df: DataFrame, path: str, by: Sequence[str] = (), files: int | None = None) -> DataFrame:
    """Write as Parquet and read back; with ``by``, in ranges of these columns, sorted, so that a reader's filters skip files."""
    if by:
        ranged = df.repartitionByRange(files, *by) if files else df.repartitionByRange(*by)
        df = ranged.sortWithinPartitions(*by)
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def top_edges(df: DataFrame, group: str, weight: str, k: int) -> DataFrame:
    """The k heaviest rows of each group, ties by the remaining columns."""
    rest = [c for c in df.columns if c not in (group, weight)]
    w = Window.partitionBy(group).orderBy(F.desc(weight), *rest)
    return df.withColumn("_rank", F.row_number().over(w)).where(F.col("_rank") <= k).drop("_rank")
