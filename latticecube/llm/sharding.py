"""Contiguous shards of near-equal bytes from global prefix sums.

Rows get one global order, texts' digest first (so copies of a text lie side by side) and id second. Each range of that
order sums its own sizes; the running sum of those totals, one number for each range, turns local prefix sums into
global ones, and equal byte targets cut them. A cut that would part a group of equal texts moves to the nearer end of the
group if the group is small against a shard. No row's text moves: only its size, checksum and digest are shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, arrow_rows, table

_LOCAL = pa.schema([("__order", pa.int64()), ("doc_id", pa.int64()), ("size", pa.int64()), ("text_crc32", pa.int64()), ("__range", pa.int32()), ("__before", pa.int64()), ("__index", pa.int64())])
#: A group of equal texts stays whole if it has at most this share of a shard's bytes.
WHOLE = 100


def _running(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Within one range: bytes and rows before each row."""
    size_before = rows_before = 0
    for b in batches:
        size = b.column("size").to_numpy()
        ends = np.cumsum(size) + size_before
        yield arrow_rows({**{n: b.column(n) for n in ("__order", "doc_id", "size", "text_crc32", "__range")}, "__before": ends - size, "__index": np.arange(rows_before, rows_before + b.num_rows)}, _LOCAL)
        size_before, rows_before = (int(ends[-1]) if b.num_rows else size_before), rows_before + b.num_rows


def _cuts(placed: DataFrame, shards: int) -> list[int]:
    """First bytes of shards 1, 2, ...: the rows at the equal targets, or the nearer end of the small group they part."""
    heads = placed.groupBy(F.expr(f"__start * {shards} div __all").alias("s")).agg(F.min(F.struct("__start", "__order")).alias("h"), F.first("__all").alias("all")).collect()
    if not heads:
        return []
    total, out = heads[0]["all"], []
    first = [min((tuple(r["h"]) for r in heads if r["s"] >= i), default=(total, None)) for i in range(1, shards)]
    parted = sorted({order for _, order in first if order is not None})
    groups = placed.where(F.col("__order").isin(parted)).groupBy("__order").agg(F.min("__start").alias("a"), F.max(F.col("__start") + F.col("size")).alias("b"))
    ends = {r["__order"]: (r["a"], r["b"]) for r in groups.collect()}  # both have fewer rows than there are shards
    for at, order in first:
        a, b = ends.get(order, (at, at))
        out.append((a if at - a <= b - at else b) if (b - a) * WHOLE * shards <= total else at)
    return out


def shard_by_bytes(docs: DataFrame, shards: int = 24, overhead: int = 8) -> DataFrame:
    """Put every row of `docs` into one of `shards` contiguous shards of near-equal bytes.

    A row's size is the UTF-8 length of its text (0 for null) plus `overhead`. Equal texts share a shard, but for groups
    of more than a hundredth of a shard, which are cut where the target falls: shards can't be near equal otherwise when
    one text is a third of all rows. So either end of a shard is within a row and half of a hundredth of its target.
    Empty tables give no rows, null ids come first among equal texts, repeated rows are all placed. Returns doc_id,
    size, text_crc32, shard and slot (gapless from 0 in each shard).
    """
    spark = docs.sparkSession
    raw = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    rows = docs.select(F.conv(F.substring(F.md5(raw), 1, 15), 16, 10).cast("long").alias("__order"), F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(raw).cast("long") + F.lit(overhead)).alias("size"), F.crc32(raw).alias("text_crc32"))
    scratch = Scratch(spark, "shards")
    rows = scratch.keep(rows, "sizes", "snappy")
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    ranged = rows.repartitionByRange(parts, "__order", "doc_id").sortWithinPartitions("__order", "doc_id", "size").withColumn("__range", F.spark_partition_id())
    local = scratch.keep(ranged.mapInArrow(_running, "__order long, doc_id long, size long, text_crc32 long, __range int, __before long, __index long"), "local", "snappy")
    # one row for each range, however many rows the ranges hold
    w = Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    totals = local.groupBy("__range").agg(F.sum("size").alias("__bytes"), F.count(F.lit(1)).alias("__rows"))
    totals = totals.select("__range", F.coalesce(F.sum("__bytes").over(w), F.lit(0)).alias("__bytes0"), F.coalesce(F.sum("__rows").over(w), F.lit(0)).alias("__rows0"), F.sum("__bytes").over(Window.partitionBy()).alias("__all"))
    placed = local.join(F.broadcast(totals), "__range").select("__order", "doc_id", "size", "text_crc32", (F.col("__before") + F.col("__bytes0")).alias("__start"), (F.col("__index") + F.col("__rows0")).alias("__at"), "__all")
    shard = F.lit(0)
    for cut in _cuts(placed, shards):
        shard = shard + (F.col("__start") >= cut).cast("int")
    placed = placed.select("doc_id", "size", "text_crc32", "__at", shard.alias("shard"))
    firsts = placed.groupBy("shard").agg(F.min("__at").alias("__first"))  # at most `shards` rows
    return placed.join(F.broadcast(firsts), "shard").select("doc_id", "size", "text_crc32", "shard", (F.col("__at") - F.col("__first")).alias("slot"))


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """24 shards of `documents` under the law `bytes`."""
    out = shard_by_bytes(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


#: The same order and cuts over a running sum; the checksum is taken byte by byte with a table made by its rule.
ORACLE = """
WITH tab AS (
  SELECT list(c ORDER BY k) AS tab FROM (
    SELECT k, list_reduce(list_prepend(CAST(k AS BIGINT), [0::BIGINT FOR _ IN range(8)]), lambda c, z: xor(c >> 1, 3988292384 * (c & 1))) AS c FROM range(256) r(k))
), t AS (SELECT doc_id, coalesce(text, '') AS x FROM documents),
crc AS (
  SELECT doc_id, CAST('0x' || substr(md5(x), 1, 15) AS BIGINT) AS o, octet_length(encode(x)) + 8 AS size,
    CAST(xor(list_reduce(list_prepend(4294967295::BIGINT, list_transform(regexp_extract_all(hex(encode(x)), '..'), lambda h: CAST('0x' || h AS BIGINT))), lambda c, b: xor(c >> 8, tab[(xor(c, b) & 255) + 1])), 4294967295) AS BIGINT) AS text_crc32
  FROM t, tab
), p AS (
  SELECT *, CAST(sum(size) OVER (ORDER BY o, doc_id ROWS UNBOUNDED PRECEDING) - size AS BIGINT) AS start, CAST(sum(size) OVER () AS BIGINT) AS total FROM crc
), head AS (SELECT i, min(start) AS start FROM p, range(1, 24) r(i) WHERE start * 24 >= total * i GROUP BY i),
grp AS (SELECT o, min(start) AS a, max(start + size) AS b FROM p GROUP BY o),
cut AS (
  SELECT CASE WHEN (b - a) * 2400 > total THEN h.start WHEN h.start - a <= b - h.start THEN a ELSE b END AS cut
  FROM head h JOIN p ON p.start = h.start JOIN grp ON grp.o = p.o
), s AS (SELECT p.*, (SELECT count(*) FROM cut WHERE cut <= p.start) AS shard FROM p)
SELECT doc_id, CAST(size AS BIGINT) AS size, text_crc32, 'bytes' AS law, CAST(shard AS INTEGER) AS shard,
  row_number() OVER (PARTITION BY shard ORDER BY start) - 1 AS slot, CAST(NULL AS INTEGER) AS grown_shard
FROM s
"""
