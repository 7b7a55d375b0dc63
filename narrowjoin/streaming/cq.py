"""Queries with a stream among their atoms.

A chain of joins and duplicate removals is no single streaming query, so each micro-batch is a relation of its own: the
plan of any method runs over it and the static atoms, inside ``foreachBatch``. Answers of a monotone query only grow, so
new ones are appended to what is kept.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter

from narrowjoin.model import Catalog, ConjunctiveQuery, QueryError, Relation
from narrowjoin.operators.execute import run


def stream_cq(q: ConjunctiveQuery, stream_atom: str, stream: DataFrame, catalog: Catalog, sink: Callable[[DataFrame, int], None], method: str = "bucket") -> DataStreamWriter:
    """A writer that answers the query for each micro-batch of ``stream``, whose columns are those of ``stream_atom``.

    The stream may be one atom only: with two occurrences, pairs across batches would be missed, and are refused.
    """
    if sum(a.relation == stream_atom for a in q.atoms) != 1:
        raise QueryError("the stream must be exactly one atom")

    def batch(rows: DataFrame, number: int) -> None:
        with_batch = dict(catalog) | {stream_atom: Relation(stream_atom, rows)}
        sink(run(q, with_batch, method), number)

    return stream.writeStream.foreachBatch(batch)


def _timed(stream: DataFrame, time: str) -> DataFrame:
    """Event times as timestamps with a zone, which watermarks ask for (the session's zone where a table has none)."""
    return stream.withColumn(time, F.col(time).cast("timestamp")) if stream.schema[time].dataType.typeName() == "timestamp_ntz" else stream


def distinct_within(stream: DataFrame, time: str, keys: list[str], late: str = "10 minutes") -> DataFrame:
    """Duplicate removal whose state is bounded by the watermark; later rows are dropped and counted by the state metrics."""
    return _timed(stream, time).withWatermark(time, late).dropDuplicatesWithinWatermark(keys)


def windowed(stream: DataFrame, time: str, size: str, slide: str | None = None, session: bool = False, name: str = "w") -> DataFrame:
    """The window's start as a column: as a target variable it makes each window a query of its own."""
    w: Column = F.session_window(F.col(time), size) if session else F.window(F.col(time), size, slide)
    return stream.withColumn("_w", w).withColumn(name, F.col("_w.start")).drop("_w")


def interval_join(left: DataFrame, right: DataFrame, on: str, left_time: str, right_time: str, within: str, late: str = "10 minutes") -> DataFrame:
    """Two event streams joined where the right row follows the left within an interval; both sides forget by watermark."""
    a = _timed(left, left_time).withWatermark(left_time, late).alias("a")
    b = _timed(right, right_time).withWatermark(right_time, late).alias("b")
    span = F.expr(f"b.{right_time} >= a.{left_time} AND b.{right_time} <= a.{left_time} + INTERVAL {within}")
    return a.join(b, (F.col(f"a.{on}") == F.col(f"b.{on}")) & span)
