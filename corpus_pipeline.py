"""From raw documents to packed sequences: bad ones go, then copies, near copies and repeated passages; the rest is packed.

Each stage works on what the one before it kept, written as Parquet and read again.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from latticecube.llm.common import Scratch, collecting, table
from latticecube.llm.exactdup import drop_exact_copies
from latticecube.llm.minhash import drop_near_duplicates
from latticecube.llm.packing import pack
from latticecube.llm.quality import keep_good
from latticecube.llm.substring import drop_repeated_passages

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
_HELD: dict[tuple[str, str], list[Scratch]] = {}


def _stage(name: str, after: str | None, work: Stage) -> tuple[str, Stage]:
    """A stage that first drops the scratch tables of the one before it, whose result has been written by then."""

    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        app = spark.sparkContext.applicationId
        for s in _HELD.pop((app, after), []) if after else []:
            s.drop()
        with collecting(spark) as opened:
            out = work(spark, docs, sf_dir)
        _HELD.setdefault((app, name), []).extend(opened)
        return out

    return name, run_stage


def _packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from latticecube import _tokenizer_assets

    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"))


STAGES: list[tuple[str, Stage]] = [
    _stage("quality", None, lambda spark, docs, sf_dir: keep_good(docs, table(spark, sf_dir, "labels"))),
    _stage("exact", "quality", lambda spark, docs, sf_dir: drop_exact_copies(docs)),
    _stage("near", "exact", lambda spark, docs, sf_dir: drop_near_duplicates(docs)),
    _stage("passages", "near", lambda spark, docs, sf_dir: drop_repeated_passages(docs)),
    _stage("packing", "passages", _packed),
]

#: Training, hashing with verification and tokenizing can't be written in SQL; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole table `documents`; a stage's table goes when the next one has been written."""
    scratch = Scratch(spark, "pipeline")
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir), name)
        if before:
            scratch.drop(before)
        before = name
    return STAGES[-1][1](spark, docs, sf_dir)
