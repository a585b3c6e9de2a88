"""Facts: the star of the given tables, other tables, and generated arrays."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options: object) -> DataFrame:
    """Facts in any format that Spark reads (parquet, orc, csv, json, ...)."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def from_rows(spark: SparkSession, rows: Sequence[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)


def retail_facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with their part's brand, their supplier's nation and the month of shipping.

    Dimension tables are broadcast by Spark only if their measured size is under its threshold.
    """
    li = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
    supplier = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    return li.join(part, "l_partkey").join(supplier, "l_suppkey")


def array_cells(spark: SparkSession, sf_dir: str, side: int, n: int, keep: int = 1000) -> DataFrame:
    """A bucketed array of line items: d1..dn below `side`, q (sum of quantity) and m (rows) of each cell that occurs.

    Of every thousand cells about `keep` stay, chosen by their place.
    """
    exprs = ["l_partkey", "l_suppkey", "l_orderkey", "datediff(CAST(l_shipdate AS DATE), DATE'1995-01-01')", "CAST(l_quantity AS BIGINT)", "CAST(round(l_extendedprice * 100) AS BIGINT)", "CAST(l_linenumber AS BIGINT)", "CAST(round(l_discount * 100) AS BIGINT)"][:n]
    li = table(spark, sf_dir, "lineitem").select(*[F.expr(f"CAST(pmod({e}, {side}) AS INT)").alias(f"d{i + 1}") for i, e in enumerate(exprs)], F.expr("CAST(l_quantity AS BIGINT)").alias("q"))
    dims = [f"d{i + 1}" for i in range(n)]
    cells = li.groupBy(*dims).agg(F.sum("q").alias("q"), F.count(F.lit(1)).alias("m"))
    if keep >= 1000:
        return cells
    place = F.lit(0).cast("long")
    for d in dims:
        place = place * side + F.col(d)
    return cells.where((place * 7919) % 1000 < keep)


def grown_array_cells(spark: SparkSession, sf_dir: str, side: int, n: int, copies: int, keep: int = 1000) -> DataFrame:
    """A larger bucketed array from the same line items: each counts `copies` times, shifted along every axis.

    For arrays of the experiments' own sizes, which the table has too few rows to fill. Dimensions, q and m as in
    `array_cells`.
    """
    exprs = ["l_partkey", "l_suppkey", "l_orderkey", "datediff(CAST(l_shipdate AS DATE), DATE'1995-01-01')", "CAST(l_quantity AS BIGINT)", "CAST(round(l_extendedprice * 100) AS BIGINT)", "CAST(l_linenumber AS BIGINT)", "CAST(round(l_discount * 100) AS BIGINT)"][:n]
    li = table(spark, sf_dir, "lineitem").withColumn("__k", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    rows = li.select(*[F.expr(f"CAST(pmod({e} + __k * {7 * i + 5} + pmod(hash({e}, __k), 4) * __k, {side}) AS INT)").alias(f"d{i + 1}") for i, e in enumerate(exprs)], F.expr("CAST(l_quantity AS BIGINT)").alias("q"))
    dims = [f"d{i + 1}" for i in range(n)]
    cells = rows.groupBy(*dims).agg(F.sum("q").alias("q"), F.count(F.lit(1)).alias("m"))
    place = F.lit(0).cast("long")
    for d in dims:
        place = place * side + F.col(d)
    return cells if keep >= 1000 else cells.where((place * 7919) % 1000 < keep)


class _Slab(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _ArrayReader(DataSourceReader):
    def __init__(self, sizes: list[int], share: float, slabs: int):
        self.sizes, self.share, self.slabs = sizes, share, slabs

    def partitions(self) -> list[InputPartition]:
        whole = 1
        for s in self.sizes:
            whole *= s
        edges = [whole * i // self.slabs for i in range(self.slabs + 1)]
        return [_Slab(a, b) for a, b in zip(edges, edges[1:], strict=False)]

    def read(self, partition: _Slab):
        import numpy as np
        import pyarrow as pa

        for lo in range(partition.lo, partition.hi, 1 << 16):
            at = np.arange(lo, min(lo + (1 << 16), partition.hi), dtype=np.int64)
            mixed = (at * 2_654_435_761 + 12_345) % (1 << 32)
            at = at[mixed < self.share * (1 << 32)]
            left, columns = at, []
            for s in reversed(self.sizes):
                columns.append(pa.array((left % s).astype(np.int32)))
                left = left // s
            names = [f"d{i + 1}" for i in range(len(self.sizes))]
            yield pa.RecordBatch.from_arrays([*columns[::-1], pa.array(at % 97 + 1)], [*names, "q"])


class ArraySource(DataSource):
    """format("lattice_array"): cells of an array of given `sizes` ("8,8,4"), `density` and number of `slabs`."""

    @classmethod
    def name(cls) -> str:
        return "lattice_array"

    def schema(self) -> str:
        return ", ".join(f"d{i + 1} int" for i in range(len(self.options["sizes"].split(",")))) + ", q bigint"

    def reader(self, schema) -> DataSourceReader:  # noqa: ANN001
        return _ArrayReader([int(x) for x in self.options["sizes"].split(",")], float(self.options.get("density", "1")), int(self.options.get("slabs", "4")))
