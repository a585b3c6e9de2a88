"""What the tree is held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans import lattice
from . import sequential
from .dims import CubeSpec


def builtin(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Spark's own cube: every row is expanded to all 2^n grouping sets."""
    made = cells.cube(*spec.names).agg(F.grouping_id().cast("int").alias("gid"), *[c for m in spec.measures for c in m.merged()])
    return spec.finish(made)


def from_base(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each cuboid by its own aggregation of the base: no reuse at all."""
    n, out = len(spec.dims), None
    kinds = dict(cells.dtypes)
    for g in lattice.cuboids(n):
        have = [spec.names[i] for i in lattice.kept(g, n)]
        made = cells.groupBy(*have).agg(*[c for m in spec.measures for c in m.merged()])
        made = made.select(F.lit(g).alias("gid"), *[F.col(d) if d in have else F.lit(None).cast(kinds[d]).alias(d) for d in spec.names], *spec.states)
        out = made if out is None else out.unionByName(made)
    return spec.finish(out)


def holistic_from_facts(facts: DataFrame, spec: CubeSpec) -> DataFrame:
    """Cubes with holistic measures: straight from the facts."""
    made = facts.select(*[d.column() for d in spec.dims], *[c for c in facts.columns if c not in spec.names])
    out = made.cube(*spec.names).agg(F.grouping_id().cast("int").alias("gid"), *[m.init[0]().alias(m.states[0]) for m in spec.measures])
    return out.select("gid", *spec.names, *[m.value() for m in spec.measures])


def spanning_tree(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan) -> DataFrame:
    """Any spanning tree, level by level (plan.parents says which)."""
    return sequential.build_level(cells, spec, plan)


def single_block(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, keep: Callable[[DataFrame, int], DataFrame] | None = None) -> DataFrame:
    """The sequential build that speed-ups are measured against: one partition throughout.

    `keep` stages levels as in the other builds, so that times compare like with like.
    """
    return sequential.build_level(cells.coalesce(1), spec, plan, keep=lambda level, k: keep(level.coalesce(1), k).coalesce(1) if keep else level.coalesce(1))


def prefix_rollup(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Only the prefixes of the declared order: what one sorted pass can finish."""
    made = cells.rollup(*spec.names).agg(F.grouping_id().cast("int").alias("gid"), *[c for m in spec.measures for c in m.merged()])
    return spec.finish(made)


def early_writeback(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Prefix cuboids from sorted runs: an element is written as soon as its prefix has ended, in one pass.

    Rows are dealt by the leading dimension and sorted. A task goes through them once and has one open element for each
    prefix length, a running merge of the states; the row after which a prefix changes gives its element away. A run
    never leaves its task, so only the apex is merged across tasks. It can finish prefixes of one order only, which is
    what the aggregation tree is there for.
    """
    names, n = spec.names, len(spec.names)
    ordered = cells.select(*names, *spec.states).repartition(F.col(names[0])).sortWithinPartitions(*names)
    running = {}
    for k in range(1, n):
        run = Window.partitionBy(*names[:k]).orderBy(*names[k:])
        running |= {f"__{k}_{s}": m(s).over(run.rowsBetween(Window.unboundedPreceding, 0)) for x in spec.measures for m, s in zip(x.merge, x.states, strict=True)}
        running[f"__{k}_last"] = F.lead(F.lit(1)).over(run).isNull()
    marked = ordered.withColumns(running)
    apex = cells.agg(*[c for m in spec.measures for c in m.merged()])
    kinds, wide = dict(cells.dtypes), dict(apex.dtypes)

    def element(k: int) -> Column:
        """The element of the first k dimensions (all: the row itself)."""
        kept = [F.col(d) if i < k else F.lit(None).cast(kinds[d]) for i, d in enumerate(names)]
        states = [F.col(s if k == n else f"__{k}_{s}").cast(wide[s]) for s in spec.states]
        return F.struct(F.lit((1 << (n - k)) - 1).alias("gid"), *[c.alias(x) for c, x in zip([*kept, *states], [*names, *spec.states], strict=True)])

    done = F.array(element(n), *[F.when(F.col(f"__{k}_last"), element(k)) for k in range(n - 1, 0, -1)])
    out = marked.select(F.inline(F.filter(done, lambda x: x.isNotNull())))
    top = apex.select(F.lit((1 << n) - 1).alias("gid"), *[F.lit(None).cast(kinds[d]).alias(d) for d in names], *spec.states)
    return spec.finish(out.unionByName(top))
