"""Dimensions: expressions over facts, dictionaries of ordinals, cells, profiles."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans import lattice
from .measures import Measure

#: A dictionary of at most this many values is numbered by one window and may be broadcast.
SMALL_DICTIONARY = 100_000


@dataclass(frozen=True)
class Dim:
    """A dimension: its name and the expression over fact rows that gives its value."""

    name: str
    expr: str | Column

    def column(self) -> Column:
        return (F.expr(self.expr) if isinstance(self.expr, str) else self.expr).alias(self.name)


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions as declared (their order gives gid) and measures."""

    dims: tuple[Dim, ...]
    measures: tuple[Measure, ...]

    def __post_init__(self) -> None:
        names = [d.name for d in self.dims] + [m.name for m in self.measures]
        if not 0 < len(self.dims) <= lattice.MOST_DIMS:
            raise ValueError(f"1 to {lattice.MOST_DIMS} dimensions are wanted")
        if len(names) != len(set(names)) or "gid" in names:
            raise ValueError("names of dimensions and measures must differ from each other and from gid")

    @property
    def names(self) -> list[str]:
        return [d.name for d in self.dims]

    @property
    def states(self) -> list[str]:
        return [s for m in self.measures for s in m.states]

    def mergeable(self) -> None:
        if any(m.holistic for m in self.measures):
            raise ValueError("holistic measures can't be built from parents; build from the facts")

    def cells(self, facts: DataFrame) -> DataFrame:
        """One row for each cell that occurs, with measure states. A null value is a value of its own."""
        self.mergeable()
        made = facts.withColumns({f"__d{i}": d.column() for i, d in enumerate(self.dims)})
        out = made.groupBy(*[f"__d{i}" for i in range(len(self.dims))]).agg(*[c for m in self.measures for c in m.start()])
        return out.select(*[F.col(f"__d{i}").alias(d.name) for i, d in enumerate(self.dims)], *self.states)

    def profile(self, cells: DataFrame, exact: bool = True) -> tuple[dict[str, int], int]:
        """(distinct values of each dimension, cells): one aggregation. A null counts as a value."""
        count = (lambda c: F.countDistinct(F.struct(c))) if exact else (lambda c: F.approx_count_distinct(F.struct(c)))
        row = cells.agg(*[count(d).alias(d) for d in self.names], F.count(F.lit(1)).alias("__n")).first()
        return {d: int(row[d]) for d in self.names}, int(row["__n"])

    def plan(self, cells: DataFrame, exact: bool = True, **how) -> lattice.CubePlan:
        """A plan over measured sizes. Without `exact` they are estimated by sketches in one pass without a shuffle of
        values, which is enough to order dimensions; blocks and tiles need exact sizes."""
        sizes, _ = self.profile(cells, exact)
        return lattice.plan(self.names, [max(1, sizes[d]) for d in self.names], **how)

    def finish(self, built: DataFrame) -> DataFrame:
        """(gid, dimensions as declared, measure values) of rows with states."""
        return built.select(F.col("gid").cast("int").alias("gid"), *self.names, *[m.value() for m in self.measures])


def dictionary(values: DataFrame, column: str, limit: int = SMALL_DICTIONARY) -> DataFrame:
    """(value, ordinal): distinct values in order, numbered from 0 without a gap.

    Small ones are numbered by one window; large ones by range partitions and a prefix sum of their counts.
    """
    distinct = values.select(F.col(column).alias("value")).distinct()
    if distinct.limit(limit + 1).count() <= limit:
        return distinct.select("value", (F.row_number().over(Window.orderBy("value")) - 1).cast("bigint").alias("ordinal"))
    parts = int(values.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = distinct.repartitionByRange(parts, "value").withColumn("__part", F.spark_partition_id())
    # boundaries are sampled for each plan anew: the dealt rows must be materialised before they are counted
    from ..sources.staging import Staging

    ranged = Staging(values.sparkSession, "dictionary").put(ranged, "ranged")
    local = ranged.withColumn("__at", F.row_number().over(Window.partitionBy("__part").orderBy("value")))
    before = ranged.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
    before = before.select("__part", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    return local.join(before, "__part").select("value", (F.col("__before") + F.col("__at") - 1).alias("ordinal"))


def encode(cells: DataFrame, dims: Sequence[str]) -> tuple[DataFrame, dict[str, DataFrame]]:
    """Replace dimension values by ordinals; also gives the dictionaries. Nulls get ordinals like any value."""
    books: dict[str, DataFrame] = {}
    for d in dims:
        books[d] = dictionary(cells, d)
        book = books[d].select(F.col("value").alias("__v"), F.col("ordinal").alias("__o"))
        cells = cells.join(book, cells[d].eqNullSafe(F.col("__v"))).drop("__v", d).withColumnRenamed("__o", d)
    return cells, books


def decode(cube: DataFrame, books: dict[str, DataFrame], order: Sequence[str]) -> DataFrame:
    """Ordinals back to values; dropped dimensions (null ordinals) stay null."""
    for d, book in books.items():
        named = book.select(F.col("value").alias("__v"), F.col("ordinal").alias("__o"))
        cube = cube.join(named, cube[d] == F.col("__o"), "left").drop("__o", d).withColumnRenamed("__v", d)
    return cube.select(*order)
