"""Navigation of cubes, and joins around them."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: A side of a join is broadcast only if it has been counted and has no more rows than this.
BROADCAST_ROWS = 100_000


def slice_(cube: DataFrame, gid: int, **values: object) -> DataFrame:
    """One cuboid where dimensions have given values."""
    df = cube.where(F.col("gid") == gid)
    for d, v in values.items():
        df = df.where(F.col(d) == F.lit(v))
    return df


def dice(cube: DataFrame, gid: int, **conditions: Column) -> DataFrame:
    df = cube.where(F.col("gid") == gid)
    for c in conditions.values():
        df = df.where(c)
    return df


def iceberg(cube: DataFrame, measure: str, least: int) -> DataFrame:
    """Cells whose measure reaches a threshold."""
    return cube.where(F.col(measure) >= least)


def top_k(cube: DataFrame, measure: str, k: int, ties: Sequence[str]) -> DataFrame:
    """The k largest cells of each cuboid; `ties` orders equal ones."""
    w = Window.partitionBy("gid").orderBy(F.col(measure).desc(), *[F.col(t).asc_nulls_first() for t in ties])
    return cube.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def share_of_parent(child: DataFrame, parent: DataFrame, on: Sequence[str], measure: str) -> DataFrame:
    """Each cell with its part of the cell above it that has the dimensions `on`."""
    above = parent.select(*on, F.col(measure).alias("__whole"))
    joined = child.join(above, list(on)) if on else child.crossJoin(F.broadcast(above))  # the apex is one row
    return joined.withColumn("share", F.col(measure).cast("double") / F.col("__whole").cast("double")).drop("__whole")


def period_over_period(cuboid: DataFrame, by: Sequence[str], period: str, measure: str) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(period)
    return cuboid.withColumn("previous", F.lag(measure).over(w)).withColumn("change", F.col(measure) - F.col("previous"))


def running_total(cuboid: DataFrame, by: Sequence[str], period: str, measure: str) -> DataFrame:
    return cuboid.withColumn("running", F.sum(measure).over(Window.partitionBy(*by).orderBy(period).rowsBetween(Window.unboundedPreceding, 0)))


def moving_average(cuboid: DataFrame, by: Sequence[str], period: str, measure: str, rows: int) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(period).rowsBetween(-rows + 1, 0)
    return cuboid.withColumn("moving", F.sum(measure).over(w).cast("double") / F.count(measure).over(w))


def cross_tab(cuboid: DataFrame, rows: str, columns: str, measure: str, values: Sequence[object]) -> DataFrame:
    return cuboid.groupBy(rows).pivot(columns, list(values)).agg(F.sum(measure))


def checked_broadcast(df: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """The frame marked for broadcast if it has at most `most` rows, else as it is."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def range_join(points: DataFrame, bands: DataFrame, x: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points with the bands [lo, hi) that hold them: bands are split over cells of `width`, points fall into one."""
    cells = bands.withColumn("__cell", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    p = points.withColumn("__cell", F.floor(F.col(x) / width))
    return p.join(cells, "__cell").where((F.col(x) >= F.col(lo)) & (F.col(x) < F.col(hi))).drop("__cell")


def as_of_join(left: DataFrame, right: DataFrame, by: str, time: str, value: str) -> DataFrame:
    """Each left row with the value of the latest right row of its key at or before it.

    Both sides are merged in one order, and the last value seen is carried on: one shuffle by key, no pairs.
    """
    both = left.withColumns({"__v": F.lit(None).cast(right.schema[value].dataType), "__side": F.lit(1)}).unionByName(
        right.select(F.col(by), F.col(time), F.col(value).alias("__v"), F.lit(0).alias("__side")), allowMissingColumns=True
    )
    w = Window.partitionBy(by).orderBy(time, "__side", F.col("__v").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("__v", ignorenulls=True).over(w)).where("__side = 1").drop("__v", "__side")
