"""Joins by order and by range, and removal of replayed points."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of_join(points: DataFrame, versions: DataFrame, at: str, version: str, by: Sequence[str]) -> DataFrame:
    """For each point the latest ``version`` of ``versions(by, version)`` at or before ``at``, null without one, as column ``version``.

    One sort of both sides by group and time; a group's rows stream through a running last value. Give ``by`` columns that part large groups."""
    kind = points.schema[at].dataType
    left = points.withColumns({"_at": F.col(at), "_own": F.lit(None).cast(kind), "_point": F.lit(True)})
    right = versions.select(*by, F.col(version).cast(kind).alias("_at"), F.col(version).cast(kind).alias("_own"), F.lit(False).alias("_point"))
    rows = left.unionByName(right, allowMissingColumns=True)
    order = Window.partitionBy(*by).orderBy("_at", "_point").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn(version, F.last("_own", ignorenulls=True).over(order)).where("_point").select(*points.columns, version)


def range_join(points: DataFrame, intervals: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """All pairs of a point and an interval with low <= value < high, by an equi-join on cells of ``width``: an interval is listed in each cell it touches, a point in its own.

    ``width`` near the usual length of an interval lists each in about two cells; only cost depends on it."""
    cell = lambda c: F.floor(F.col(c) / F.lit(width)).cast("long")
    listed = intervals.where(F.col(low) < F.col(high)).withColumn("_cell", F.explode(F.sequence(cell(low), cell(high))))
    met = points.withColumn("_cell", cell(value)).join(listed, "_cell")
    return met.where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_cell")


def drop_replays(points: DataFrame, identity: Sequence[str], at: str | None = None, late: str = "1 day") -> DataFrame:
    """Each point once, told apart by ``identity``; a stream forgets identities once its watermark on ``at`` has passed."""
    if points.isStreaming:
        if at is None:
            raise ValueError("a stream needs the time column ``at``")
        return points.withWatermark(at, late).dropDuplicatesWithinWatermark(list(identity))
    return points.dropDuplicates(list(identity))


def pivoted(results: DataFrame, rows: Sequence[str], column: str, values: Sequence[str], measure: Column) -> DataFrame:
    """A table with one column for each of ``values``, which are given, so no scan looks for them."""
    return results.groupBy(*rows).pivot(column, list(values)).agg(measure)
