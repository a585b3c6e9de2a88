"""Planning and measures from SQL: table functions over trees and cuts, and Arrow functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType

from ..plans import cost, lattice, partition


@udtf(returnType="gid int, parent_gid int, axis int, release_after int, leaf boolean")
class CubeTree:
    """cube_tree(n): the aggregation tree over n dimensions."""

    def eval(self, n: int):
        for g in lattice.cuboids(n):
            if g:
                p = lattice.parent(g)
                yield g, p, lattice.dropped_axis(g, p, n), lattice.release_after(g), g % 2 == 1


@udtf(returnType="gid int, axis int, cells bigint, volume bigint")
class CubeEdges:
    """cube_edges(sizes, cuts): elements of each cuboid and those that travel to make it."""

    def eval(self, sizes: list, cuts: list):
        for g in lattice.cuboids(len(sizes)):
            if g:
                yield g, lattice.dropped_axis(g, lattice.parent(g), len(sizes)), lattice.size(g, sizes), cost.edge_volume(sizes, cuts, g)


@udtf(returnType="axis int, cuts int")
class CubeCuts:
    """cube_cuts(sizes, p): the greedy number of halvings of each axis."""

    def eval(self, sizes: list, p: int):
        yield from enumerate(partition.greedy_cuts(sizes, p, cap=True))


@pandas_udf(DoubleType())
def geometric_mean(x: pd.Series) -> float:
    """A measure that has no built-in: the geometric mean of positive values."""
    import numpy as np

    good = x[x > 0]
    return float(np.exp(np.log(good).mean())) if len(good) else float("nan")


def register(spark: SparkSession) -> None:
    spark.udtf.register("cube_tree", CubeTree)
    spark.udtf.register("cube_edges", CubeEdges)
    spark.udtf.register("cube_cuts", CubeCuts)
    spark.udf.register("geometric_mean", geometric_mean)


def vector_sum(cells, dims: list[str], vector: str):  # noqa: ANN001, ANN201
    """Element-wise sums of a vector column for each group: (dims, at, total)."""
    return cells.select(*dims, F.posexplode(vector).alias("at", "x")).groupBy(*dims, "at").agg(F.sum(F.col("x").cast("double")).alias("total"))
