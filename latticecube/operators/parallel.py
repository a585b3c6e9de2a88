"""Cubes on a grid of 2^p blocks: partials of all children within a block, then merging on lead blocks.

A partial of a child travels along the axis that it lost, to the block whose digit there is 0; digits of the axes that
are left never change, so blocks stay aligned through all levels. `build_native` leaves blocks to Spark: partial
aggregation is the local step, and hash partitions are the leads.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans import lattice
from ..sources.staging import Staging
from . import blocks, sequential
from .dims import CubeSpec


def local_children(level: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, by: Sequence[str] = ("label",)) -> DataFrame:
    """Partials of all children within each block, in one pass; needs no shuffle if rows lie by their label."""
    each = sequential.offered(level, plan, [*by, *spec.states])
    return each.groupBy(*by, "gid", *plan.dims).agg(*[c for m in spec.measures for c in m.merged()])


def travelling(partials: DataFrame, plan: lattice.CubePlan, cuts: Sequence[int]) -> Column:
    """Does this partial leave its block?"""
    out = F.lit(False)
    for i in range(plan.n):
        if cuts[i]:
            out = out | ((sequential.lost(plan) == lattice.bit(i, plan.n)) & (blocks.label_digit(cuts, i) != 0))
    return out


def merged_on(rows: DataFrame, spec: CubeSpec, plan: lattice.CubePlan) -> DataFrame:
    return rows.groupBy("label", "gid", *plan.dims).agg(*[c for m in spec.measures for c in m.merged()])


def reduce_to_lead(partials: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int], at_once: int | None = None) -> DataFrame:
    """Send each partial to the lead along its dropped axis and merge there.

    at_once: how many of a lead's fellow blocks send in one exchange (all of them unless given). Fewer mean less room
    for what a lead has received and not yet added, and more exchanges; `cost.receive_df` prices both.
    """
    n = plan.n
    lead, digit = F.col("label"), F.lit(0)
    for i in range(n):
        if cuts[i]:
            mine = sequential.lost(plan) == lattice.bit(i, n)
            lead = F.when(mine, blocks.without_digit(cuts, i)).otherwise(lead)
            digit = F.when(mine, blocks.label_digit(cuts, i)).otherwise(digit)
    most = (1 << max(cuts)) - 1
    if at_once is None or at_once >= most:
        return merged_on(blocks.place(partials.withColumn("label", lead.cast("int")), sum(cuts)), spec, plan)
    if at_once < 1:
        raise ValueError("a lead receives from one block at least")
    sent = partials.withColumns({"__digit": digit.cast("int"), "label": lead.cast("int")})
    held = sent.where("__digit = 0").drop("__digit")
    for first in range(1, most + 1, at_once):
        arrived = sent.where(F.col("__digit").between(first, first + at_once - 1)).drop("__digit")
        held = merged_on(blocks.place(held.unionByName(arrived), sum(cuts)), spec, plan)
    return held


def placed_root(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int]) -> DataFrame:
    """The input as labelled rows, dealt to blocks. Dimensions must be ordinals below the plan's sizes."""
    labelled = blocks.with_label(sequential.root(cells, spec, plan), plan.dims, plan.sizes, cuts)
    return blocks.place(labelled, sum(cuts))


def build(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int], finish: bool = True, keep: Callable[[DataFrame, int], DataFrame] | None = None, at_once: int | None = None) -> DataFrame:
    """Level after level on the grid; all blocks take part in a level, the leads of its cuboids in the next.

    `keep` may write a level (given with its number) and give back the written rows; rows read back are dealt to their
    blocks again. Worth it with many dimensions, where each level would be planned once more below every later one.
    """
    level = placed_root(cells, spec, plan, cuts)
    out = level.drop("label")
    for k in plan.levels:
        level = reduce_to_lead(local_children(level, spec, plan), spec, plan, cuts, at_once)
        stored = keep(level, k) if keep else level
        out = out.unionByName(stored.drop("label"))
        level = blocks.place(stored, sum(cuts)) if keep else level
    if plan.targets is not None:
        out = out.where(F.col("gid").isin(sorted(plan.targets)))
    return sequential.declared(out, spec, plan) if finish else out


def build_portions(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int], staging: Staging) -> DataFrame:
    """The same build, with every lead's portion of a cuboid written by itself: (lead, gid, dimensions, states).

    A folder for each lead block holds what that block would write back; the root's portions are the input's blocks.
    """
    level = placed_root(cells, spec, plan, cuts)
    out = staging.put(level.withColumnRenamed("label", "lead"), "portions0", by="lead")
    for k in plan.levels:
        level = reduce_to_lead(local_children(level, spec, plan), spec, plan, cuts)
        stored = staging.put(level.withColumnRenamed("label", "lead"), f"portions{k}", by="lead")
        out = out.unionByName(stored)
        level = blocks.place(stored.withColumnRenamed("lead", "label"), sum(cuts))
    return out


def build_native(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, keep: Callable[[DataFrame, int], DataFrame] | None = None) -> DataFrame:
    """The production mode: the tree's levels with Spark's own partial and final aggregation.

    With `keep` each level is written and read back, so that a large base is aggregated once, whatever reads the cube.
    """
    return sequential.build_level(cells, spec, plan, keep)
