"""What builds really move, hold and take."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..plans import lattice
from . import array, parallel
from .dims import CubeSpec
from .measures import sum_of


def measured_volume(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int]) -> DataFrame:
    """(gid in tree order, moved): partial groups that leave their block for each cuboid, counted on the grid."""
    level, out = parallel.placed_root(cells, spec, plan, cuts), None
    for k in range(1, plan.n + 1):
        partials = parallel.local_children(level, spec, plan)
        moved = partials.groupBy("gid").agg(F.count_if(parallel.travelling(partials, plan, cuts)).alias("moved"))
        out = moved if out is None else out.unionByName(moved)
        if k < plan.n:
            level = parallel.reduce_to_lead(partials, spec, plan, cuts)
    return out


def measured_volume_dense(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int]) -> DataFrame:
    """The same where whole arrays travel: every element of each block's partial is there, zeros included, and counted.

    For arrays small enough to be filled up.
    """
    whole = array.densify(cells.select(*plan.dims, F.lit(1).alias("one")), plan.dims, plan.sizes, "one")
    return measured_volume(whole.withColumnRenamed("one", "one__0"), CubeSpec(spec.dims, (sum_of("one", "one"),)), plan, cuts)


def block_rows(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int]) -> DataFrame:
    """(label, level, rows): rows that each block holds at each level."""
    level, out = parallel.placed_root(cells, spec, plan, cuts), None
    for k in range(plan.n + 1):
        held = level.groupBy("label").agg(F.count(F.lit(1)).alias("rows")).select("label", F.lit(k).alias("level"), "rows")
        out = held if out is None else out.unionByName(held)
        if k < plan.n:
            level = parallel.reduce_to_lead(parallel.local_children(level, spec, plan), spec, plan, cuts)
    return out


def shuffle_bytes(spark: SparkSession, run: Callable[[], object]) -> tuple[object, int, int]:
    """(result, shuffle bytes, shuffle records) of the jobs that `run` starts, from Spark's status store."""
    sc, group = spark.sparkContext, f"measured-{uuid.uuid4().hex}"
    sc.setJobGroup(group, "measured")
    try:
        out = run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    sc._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    store, tracker = sc._jsc.sc().statusStore(), sc.statusTracker()
    stages = {s for j in tracker.getJobIdsForGroup(group) for s in tracker.getJobInfo(j).stageIds}
    seen = [store.lastStageAttempt(s) for s in stages if tracker.getStageInfo(s)]
    return out, sum(s.shuffleWriteBytes() for s in seen), sum(s.shuffleWriteRecords() for s in seen)


def io(spark: SparkSession, path: str) -> tuple[int, int]:
    """(files, bytes) under a path: what a build has written there."""
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    found = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(at)
    return found.getFileCount(), found.getLength()


def report(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int]) -> DataFrame:
    """(gid, parent_gid, axis, rows_in, rows_out, moved, moved_dense) of each edge of the tree, counted on the grid.

    rows_in are the rows of the parent, rows_out those of the cuboid, moved the partial groups that leave their block.
    """
    level, found = parallel.placed_root(cells, spec, plan, cuts), None
    counts = level.groupBy("gid").agg(F.count(F.lit(1)).alias("rows"))
    for k in range(1, plan.n + 1):
        partials = parallel.local_children(level, spec, plan)
        moved = partials.groupBy("gid").agg(F.count_if(parallel.travelling(partials, plan, cuts)).alias("moved"))
        level = parallel.reduce_to_lead(partials, spec, plan, cuts)
        counts = counts.unionByName(level.groupBy("gid").agg(F.count(F.lit(1)).alias("rows")))
        found = moved if found is None else found.unionByName(moved)
    edges = cells.sparkSession.createDataFrame([(g, p, lattice.dropped_axis(g, p, plan.n), lattice.size(g, plan.sizes) * ((1 << cuts[lattice.dropped_axis(g, p, plan.n)]) - 1)) for g, p in plan.parents.items()], "gid int, parent_gid int, axis int, moved_dense long")
    up = counts.select(F.col("gid").alias("parent_gid"), F.col("rows").alias("rows_in"))
    return edges.join(up, "parent_gid").join(counts.withColumnRenamed("rows", "rows_out"), "gid").join(found, "gid").select("gid", "parent_gid", "axis", "rows_in", "rows_out", "moved", "moved_dense")


def measured_build(spark: SparkSession, build: Callable[[], DataFrame], path: str) -> dict[str, float]:
    """Run a build into `path`: seconds, shuffle bytes and records, files and bytes written, rows of the cube."""

    def run() -> int:
        df, seen = observed(build())
        df.write.mode("overwrite").parquet(path)
        return seen.get["rows"]

    (rows, moved, records), seconds = timed(lambda: shuffle_bytes(spark, run))
    files, size = io(spark, path)
    return {"seconds": seconds, "rows": rows, "shuffle_bytes": moved, "shuffle_records": records, "files": files, "bytes": size}


def observed(df: DataFrame, name: str = "rows") -> tuple[DataFrame, Observation]:
    """The frame with its rows counted as they pass; the count is there after an action."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


def timed(run: Callable[[], object]) -> tuple[object, float]:
    began = time.perf_counter()
    out = run()
    return out, time.perf_counter() - began


def speedup(one: float, many: float) -> float:
    return one / many


def efficiency(one: float, many: float, blocks: int) -> float:
    return one / many / blocks


def slowdown(seconds: dict[str, float]) -> dict[str, float]:
    """Per cent by which each option is slower than the fastest."""
    least = min(seconds.values())
    return {k: 100 * (v / least - 1) for k, v in seconds.items()}
