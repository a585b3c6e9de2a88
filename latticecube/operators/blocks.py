"""A logical grid of blocks: ranges of ordinals along each axis, labels and placement."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.cost import check_cuts


def digit(dim: str, size: int, ranges: int) -> Column:
    """Range (from 0) of an ordinal: integer arithmetic, so that every engine agrees."""
    return F.expr(f"CAST((`{dim}` * {ranges}L) div {size}L AS INT)")


def label(digits: Sequence[Column], cuts: Sequence[int]) -> Column:
    """Digits of all axes as one number below 2^p, the first axis most significant."""
    out = F.lit(0)
    for d, c in zip(digits, cuts, strict=True):
        out = out * (1 << c) + d
    return out.cast("int")


def label_digit(cuts: Sequence[int], axis: int, column: str = "label") -> Column:
    below = sum(cuts[axis + 1 :])
    return F.shiftright(F.col(column), below).bitwiseAND((1 << cuts[axis]) - 1)


def without_digit(cuts: Sequence[int], axis: int, column: str = "label") -> Column:
    """The label of the lead along one axis: that digit set to 0."""
    below = sum(cuts[axis + 1 :])
    return F.col(column).bitwiseAND(~(((1 << cuts[axis]) - 1) << below))


def with_label(cells: DataFrame, dims: Sequence[str], sizes: Sequence[int], cuts: Sequence[int], name: str = "label") -> DataFrame:
    check_cuts(sizes, cuts)
    return cells.withColumn(name, label([digit(d, s, 1 << c) for d, s, c in zip(dims, sizes, cuts, strict=True)], cuts))


def place(df: DataFrame, p: int, name: str = "label") -> DataFrame:
    """One block for each partition."""
    return df.repartitionById(1 << p, F.col(name))


def leads(dims: Sequence[str], cuts: Sequence[int]) -> dict[str, int]:
    """How many blocks lead along each axis."""
    return {d: 1 << (sum(cuts) - c) for d, c in zip(dims, cuts, strict=True)}
