"""Joins that Spark lacks or plans badly: as of a time, by range, and within an interval of a key."""

from __future__ import annotations

import itertools

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str, unit: str = "month") -> DataFrame:
    """``left`` with the value that ``right`` last had for the key at or before the row's time, or null.

    Both have key and time. Rows meet by key and period, so a key with very many rows is dealt over its periods; what a period does not find in itself
    comes from the last value of the periods before, of which there is a row for each key and period.
    """
    period = F.date_trunc(unit, F.col(time)).alias("__period")
    stated = right.select(key, time, period, F.struct(F.col(value).alias("v")).alias("__stated"))
    # of equal times a statement comes before the rows that ask for it, and the larger value counts
    asked = left.withColumn("__row", F.struct(*left.columns)).select(key, time, period, F.lit(None).cast(stated.schema["__stated"].dataType).alias("__stated"), "__row")
    both = stated.withColumn("__row", F.lit(None).cast(asked.schema["__row"].dataType)).unionByName(asked)
    running = Window.partitionBy(key, "__period").orderBy(time, F.col("__stated").isNull(), "__stated").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    inside = both.withColumn("__found", F.last("__stated", ignorenulls=True).over(running)).filter("__row is not null")
    ends = stated.groupBy(key, "__period").agg(F.max(F.struct(time, "__stated")).alias("__last"))
    # every period of the left side with the last statement of an earlier one
    wanted = inside.select(key, "__period").distinct().join(ends, [key, "__period"], "full")
    before = Window.partitionBy(key).orderBy("__period").rowsBetween(Window.unboundedPreceding, -1)
    earlier = wanted.select(key, "__period", F.last("__last", ignorenulls=True).over(before).getField("__stated").alias("__earlier"))
    joined = inside.join(earlier, [key, "__period"], "left")
    return joined.select("__row.*", F.coalesce("__found", "__earlier").getField("v").alias(value))


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: float, keys: list[str] | None = None) -> DataFrame:
    """Rows of ``points`` with each range [low, high) that holds them, of an equal key if there are ``keys``.

    Ranges go into all bins of ``width`` that they touch, points into one: an equality join, then the exact comparison.
    """
    number = lambda c: F.floor(c.cast("double") / F.lit(float(width))).cast("long")
    # a range that is empty or upside down is in no bin
    binned = ranges.filter(F.col(low) < F.col(high)).withColumn("__bin", F.explode(F.sequence(number(F.col(low)), number(F.col(high)))))
    placed = points.withColumn("__bin", number(F.col(at)))
    joined = placed.join(binned, [*(keys or []), "__bin"])
    return joined.filter((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("__bin")


def in_range(bounds: list[float], value: Column) -> Column:
    """The number of the range of a value; few bounds become one expression."""
    return sum(((value >= F.lit(b)).cast("int") for b in bounds), F.lit(0))


def supported(cells: DataFrame, least: dict[str, int], keep, turns: int | None = None) -> DataFrame:
    """Cells all of whose rows keep enough cells: support is asked again until nothing goes, or for stated ``turns``. ``keep`` writes a frame and reads it back."""
    before = -1
    for _ in itertools.count() if turns is None else range(turns):
        for mode, n in least.items():
            frequent = cells.groupBy(mode).agg(F.count(F.lit(1)).alias("__n")).filter(F.col("__n") >= n).select(mode)
            cells = cells.join(frequent, mode, "left_semi")
        cells = keep(cells)
        now = cells.count()
        if now == before:
            break
        before = now
    return cells
