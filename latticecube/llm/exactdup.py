"""Exact duplicates by deterministic block naming.

A text, capitals lowered, is cut into blocks of fixed size. Equal blocks get equal integer names, given by sorting; then
adjacent names are paired and the pairs named the same way, until one name is left. Two texts with as many blocks are
equal exactly if their last names are, with no reliance on hashing (hashes only choose where a block is sorted).

Tasks name the blocks of a segment of their input locally first, and texts that repeat within a segment become one form.
So what is shuffled for one block or text, however often it occurs, is a row for each segment. Names are given within
buckets of a hash, whose number follows the bytes at hand.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from ..sources.staging import MOST_PARTITIONS
from .common import Scratch, slices, table

DOC, FORM, BLOCK = 0, 1, 2
#: Bytes of the local names' table for one bucket, and most buckets (a name has 23 bits for its bucket).
BUCKET_BYTES, MOST_BUCKETS = 1 << 20, 1 << 23
_OWN = pa.schema([("__kind", pa.int32()), ("__segment", pa.int64()), ("__local", pa.int32()), ("__order", pa.int32()), ("__id", pa.int64()), ("__sha", pa.string()), ("__block", pa.binary()), ("__blocks", pa.list_(pa.int32())), ("__n", pa.int64())])
_OWN_SQL = "__kind int, __segment long, __local int, __order int, __id long, __sha string, __block binary, __blocks array<int>, __n long"


def _local_names(docs: DataFrame, carry: list[str], block_bytes: int, segment_bytes: int) -> DataFrame:
    """Rows of three kinds: documents with their form, forms with their blocks' local names, and named blocks."""
    chosen = docs.select(F.col("doc_id").cast("long").alias("__id"), F.col("text").alias("__text"), *[F.col(f"`{c}`").alias(f"__c{i}") for i, c in enumerate(carry)])
    kept_schema = to_arrow_schema(chosen.select(*[f"__c{i}" for i in range(len(carry))]).schema)
    schema = pa.schema([*_OWN, *kept_schema])

    def rows(n: int, columns: dict[str, object], kept: list[pa.Array] | None) -> pa.RecordBatch:
        own = [pa.array(columns[f.name], f.type) if f.name in columns else pa.nulls(n, f.type) for f in _OWN]
        return pa.RecordBatch.from_arrays([*own, *(kept or [pa.nulls(n, f.type) for f in kept_schema])], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        segment = TaskContext.get().partitionId() << 24
        blocks: dict[bytes, int] = {}
        forms: dict[tuple[int, ...], int] = {}
        best: list[list] = []  # of each form: largest id, its place, number of documents
        order = held = 0

        def flush() -> Iterator[pa.RecordBatch]:
            names, at = list(blocks), 0
            while at < len(names):
                part = names[at : at + max(1, (4 << 20) // block_bytes)]
                yield rows(len(part), {"__kind": [BLOCK] * len(part), "__segment": [segment] * len(part), "__local": range(at, at + len(part)), "__block": part}, None)
                at += len(part)
            n = len(forms)
            yield rows(n, {"__kind": [FORM] * n, "__segment": [segment] * n, "__local": range(n), "__blocks": list(forms), "__id": [x[0] for x in best], "__order": [x[1] for x in best], "__n": [x[2] for x in best]}, None)

        for b in slices(batches, text="__text"):
            mine, marks = [], []
            first = order
            for doc, text in zip(b.column("__id").to_pylist(), b.column("__text").to_pylist(), strict=True):
                raw = (text or "").encode().lower()
                marks.append(hashlib.sha256(raw).hexdigest())
                form = tuple([blocks.setdefault(raw[i : i + block_bytes], len(blocks)) for i in range(0, max(1, len(raw)), block_bytes)])
                f = forms.setdefault(form, len(forms))
                if f == len(best):
                    best.append([doc, order, 0])
                elif best[f][0] is None or doc is not None and doc >= best[f][0]:
                    best[f][:2] = [doc, order]
                best[f][2] += 1
                held += len(raw) + 100
                mine.append(f)
                order += 1
            n = b.num_rows
            yield rows(n, {"__kind": [DOC] * n, "__segment": [segment] * n, "__local": mine, "__order": range(first, order), "__id": b.column("__id"), "__sha": marks}, b.columns[2:])
            if held >= segment_bytes:
                yield from flush()
                blocks.clear()
                forms.clear()
                best.clear()
                segment, order, held = segment + 1, 0, 0
        if forms:
            yield from flush()

    carried = ", ".join(f"__c{i} {docs.schema[c].dataType.simpleString()}" for i, c in enumerate(carry))
    return chosen.mapInArrow(run, _OWN_SQL + (", " + carried if carried else ""))


def _named(df: DataFrame, by: list[str], buckets: int) -> DataFrame:
    """Add `__name`, equal exactly for equal `by`: places in sorted order, numbered within buckets of a hash."""
    bucket = F.pmod(F.xxhash64(*by), F.lit(buckets))
    rank = F.dense_rank().over(Window.partitionBy("__bucket").orderBy(*by))
    parts = max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), min(MOST_PARTITIONS, buckets // 16))
    return df.withColumn("__bucket", bucket).repartition(parts, "__bucket").withColumn("__name", F.shiftleft(F.col("__bucket"), 40) + rank).drop("__bucket")


def exact_groups(docs: DataFrame, carry: list[str] | None = None, block_bytes: int = 2048, segment_bytes: int = 16 << 20, buckets: int | None = None) -> DataFrame:
    """One row for each document: its group of equal texts (A-Z lowered, null as empty) and whether it stays.

    Of a group, the row with the largest doc_id stays (null ids count as smallest; among repeated rows, one stays).
    Returns doc_id, keep_id, group_size, kept, text_sha256 and the columns of `carry`. Empty tables give no rows.
    """
    carry = carry or []
    scratch = Scratch(docs.sparkSession, "exact")
    every = scratch.keep(_local_names(docs, carry, block_bytes, segment_bytes), "local")
    buckets = buckets or min(MOST_BUCKETS, max(1024, scratch.size("local") // BUCKET_BYTES))
    blocks = _named(every.where(F.col("__kind") == BLOCK).select("__segment", "__local", "__block"), ["__block"], buckets).select("__segment", F.col("__local").alias("__part"), "__name")
    forms = every.where(F.col("__kind") == FORM)
    parts = forms.select("__segment", "__local", F.posexplode("__blocks").alias("__place", "__part")).join(blocks, ["__segment", "__part"])
    whole = ["__segment", "__local"]

    def gathered(df: DataFrame) -> DataFrame:
        """Each form's names in order."""
        return df.groupBy(*whole).agg(F.transform(F.array_sort(F.collect_list(F.struct("__place", "__name"))), lambda x: x["__name"]).alias("__names"))

    level, done = scratch.keep(gathered(parts).withColumn("__size", F.size("__names")), "names0"), []
    longest = level.agg(F.max("__size")).first()[0] or 1
    step = 0
    while True:
        done.append(level.where(F.size("__names") == 1).select(*whole, "__size", F.col("__names")[0].alias("__name")))
        if longest == 1:
            break
        step, longest = step + 1, (longest + 1) // 2
        pairs = level.where(F.size("__names") > 1).select(*whole, "__size", "__names", F.explode(F.expr("sequence(0, (size(__names) - 1) div 2)")).alias("__place"))
        pairs = pairs.select(*whole, "__size", "__place", F.col("__names")[2 * F.col("__place")].alias("__a"), F.coalesce(F.get("__names", 2 * F.col("__place") + 1), F.lit(0)).alias("__b"))
        level = scratch.keep(_named(pairs, ["__a", "__b"], buckets).groupBy(*whole, "__size").agg(F.transform(F.array_sort(F.collect_list(F.struct("__place", "__name"))), lambda x: x["__name"]).alias("__names")), f"names{step}")
    identity = done[0]
    for d in done[1:]:
        identity = identity.unionByName(d)
    named = identity.join(forms.select(*whole, "__n", F.struct("__id", "__segment", "__order").alias("__top")), whole)
    # summed before they are shuffled: a text that all segments hold is a row of each
    groups = named.groupBy("__size", "__name").agg(F.sum("__n").alias("group_size"), F.max("__top").alias("__keep"))
    sizes = named.join(groups, ["__size", "__name"]).select(*whole, "group_size", "__keep")
    mine = every.where(F.col("__kind") == DOC)
    kept = F.col("__order").eqNullSafe(F.col("__keep.__order")) & (F.col("__segment") == F.col("__keep.__segment"))
    return mine.join(sizes, whole).select(F.col("__id").alias("doc_id"), F.col("__keep.__id").alias("keep_id"), "group_size", kept.alias("kept"), F.col("__sha").alias("text_sha256"), *[F.col(f"__c{i}").alias(f"__carried_{i}") for i in range(len(carry))])


def drop_exact_copies(docs: DataFrame) -> DataFrame:
    """The documents that stay, with all their columns."""
    found = exact_groups(docs, carry=docs.columns)
    return found.where("kept").select(*[F.col(f"__carried_{i}").alias(c) for i, c in enumerate(docs.columns)])


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(table(spark, sf_dir, "documents"))


ORACLE = """
WITH t AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS x FROM documents
), g AS (SELECT x, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY x)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(t.x) AS text_sha256 FROM t JOIN g ON t.x = g.x
"""
