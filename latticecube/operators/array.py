"""Dense and chunk-offset forms of arrays."""

from __future__ import annotations

from collections.abc import Sequence
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed value: share of non-zero elements from which the dense form is used.
DENSE_FROM = 0.4


def offset(dims: Sequence[str], sizes: Sequence[int]) -> Column:
    """Row-major place of a cell as a long."""
    out = F.lit(0).cast("long")
    for d, s in zip(dims, sizes, strict=True):
        out = out * s + F.col(d).cast("long")
    return out


def density(cells: DataFrame, sizes: Sequence[int]) -> DataFrame:
    """(nnz, cells, density): one row."""
    return cells.agg(F.count(F.lit(1)).alias("nnz")).select("nnz", F.lit(prod(sizes)).cast("long").alias("cells"), (F.col("nnz") / F.lit(float(prod(sizes)))).alias("density"))


def choose_format(share: float, cut: float = DENSE_FROM) -> str:
    return "dense" if share >= cut else "sparse"


def encode_chunks(cells: DataFrame, dims: Sequence[str], sizes: Sequence[int], shape: Sequence[int], value: str) -> DataFrame:
    """(chunk_id, data): offsets within the chunk, ascending, with non-zero values. A chunk bounds its row's size."""
    grid = [-(-s // c) for s, c in zip(sizes, shape, strict=True)]
    chunk, inner = F.lit(0).cast("long"), F.lit(0)
    for d, g, c in zip(dims, grid, shape, strict=True):
        chunk = chunk * g + F.expr(f"`{d}` div {c}")
        inner = inner * c + F.expr(f"`{d}` % {c}")
    rows = cells.where(F.col(value) != 0).select(chunk.alias("chunk_id"), F.struct(inner.cast("int").alias("offset"), F.col(value).alias("value")).alias("x"))
    return rows.groupBy("chunk_id").agg(F.array_sort(F.collect_list("x")).alias("data"))


def decode_chunks(chunks: DataFrame, dims: Sequence[str], sizes: Sequence[int], shape: Sequence[int], value: str) -> DataFrame:
    """Cells of non-zero elements again."""
    grid = [-(-s // c) for s, c in zip(sizes, shape, strict=True)]
    rows = chunks.select("chunk_id", F.inline("data"))
    out, c_left, o_left = {}, F.col("chunk_id"), F.col("offset").cast("long")
    for d, g, c in zip(reversed(dims), reversed(grid), reversed(shape), strict=True):
        out[d] = ((c_left % g) * c + o_left % c).cast("int")
        c_left, o_left = F.floor(c_left / g), F.floor(o_left / c)
    return rows.select(*[out[d].alias(d) for d in dims], F.col("value").alias(value))


def densify(cells: DataFrame, dims: Sequence[str], sizes: Sequence[int], value: str) -> DataFrame:
    """Every element of the array, zeros included."""
    place = cells.sparkSession.range(prod(sizes)).select(F.col("id").alias("__at"))
    known = cells.select(offset(dims, sizes).alias("__at"), value)
    out, left = {}, F.col("__at")
    for d, s in zip(reversed(dims), reversed(list(sizes)), strict=True):
        out[d] = (left % s).cast("int")
        left = F.floor(left / s)
    return place.join(known, "__at", "left").select(*[out[d].alias(d) for d in dims], F.coalesce(value, F.lit(0)).cast(cells.schema[value].dataType).alias(value))


def to_dense(cells: DataFrame, dims: Sequence[str], sizes: Sequence[int], shape: Sequence[int], value: str) -> DataFrame:
    """(chunk_id, data): all elements of each chunk that has any non-zero one, as an array of prod(shape) values."""
    kind = dict(cells.dtypes)[value]
    each = encode_chunks(cells, dims, sizes, shape, value)
    book = F.map_from_entries("data")
    return each.select("chunk_id", F.transform(F.sequence(F.lit(0), F.lit(prod(shape) - 1)), lambda i: F.coalesce(F.element_at(book, i), F.lit(0).cast(kind))).alias("data"))
