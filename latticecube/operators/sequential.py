"""Complete and partial cubes along a plan's tree, without a block grid.

Three schedules over the same edges: `dfs` walks the tree depth first and holds at most the first level; `level` makes
each level from the one above; `fold` drops one axis after the other in one linear plan.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans import lattice
from .dims import CubeSpec


def tree_gid(spec: CubeSpec, plan: lattice.CubePlan, column: str = "gid") -> Column:
    """gid in declared order from gid in tree order, by moving each bit."""
    out = F.lit(0)
    for i, d in enumerate(plan.dims):
        to = lattice.bit(spec.names.index(d), plan.n)
        out = out + F.when(F.col(column).bitwiseAND(lattice.bit(i, plan.n)) != 0, to).otherwise(0)
    return out.cast("int")


def _merge(df: DataFrame, spec: CubeSpec, plan: lattice.CubePlan) -> DataFrame:
    return df.groupBy("gid", *plan.dims).agg(*[c for m in spec.measures for c in m.merged()])


def _dropped(gid: Column, plan: lattice.CubePlan) -> list[Column]:
    """Dimension columns with nulls where the bit of `gid` is set."""
    return [F.when(gid.bitwiseAND(lattice.bit(i, plan.n)) == 0, F.col(d)).alias(d) for i, d in enumerate(plan.dims)]


def root(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan) -> DataFrame:
    return cells.select(F.lit(0).alias("gid"), *plan.dims, *spec.states)


def declared(built: DataFrame, spec: CubeSpec, plan: lattice.CubePlan) -> DataFrame:
    return spec.finish(built.withColumn("gid", tree_gid(spec, plan)))


# --------------------------------------------------------------------------- fold
def build_fold(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan) -> DataFrame:
    """For each axis in tree order, every row also gives a copy without it: n aggregations in one linear plan.

    Rows of the base cross every shuffle; meant for single DataFrames over bases of moderate size.
    """
    df = root(cells, spec, plan)
    for i, d in enumerate(plan.dims):
        b = lattice.bit(i, plan.n)
        gid = F.col("gid") + F.col("__drop")
        df = df.withColumn("__drop", F.explode(F.array(F.lit(0), F.lit(b)))).select(gid.alias("gid"), *[F.when(F.col("__drop") == 0, F.col(d)).alias(d) if x == d else F.col(x) for x in plan.dims], *spec.states)
        df = _merge(df, spec, plan)
    return declared(df if plan.targets is None else df.where(F.col("gid").isin(sorted(plan.targets))), spec, plan)


# --------------------------------------------------------------------------- level
#: Edges of other trees than whole aggregation trees that stand in a plan as literals; more are joined as a table.
LITERAL_EDGES = 1024


def offered(level: DataFrame, plan: lattice.CubePlan, carry: list[str]) -> DataFrame:
    """One row for each child of each row's cuboid in the tree: its gid, its dimensions and the columns of `carry`.

    In a whole aggregation tree the children are those with one more bit below the lowest one that is set. Edges of
    other trees come with the plan, or from a broadcast table of one row for each (2^MOST_DIMS at most).
    """
    if plan.by_bits:
        # all bits are offered and the wrong ones dropped at once: that stays in generated code, unlike array functions
        each = F.explode(F.array(*[F.lit(1 << b) for b in range(plan.n)]))
        rows = level.withColumn("__bit", each).where("gid = 0 OR __bit < (gid & -gid)").withColumn("__child", F.col("gid").bitwiseOR(F.col("__bit")))
    elif len(plan.parents) <= LITERAL_EDGES:
        parents = sorted(set(plan.parents.values()))
        offers = F.create_map(*[x for p in parents for x in (F.lit(p), F.array(*[F.lit(c) for c in plan.children(p)]))])
        rows = level.where(F.col("gid").isin(parents)).withColumn("__child", F.explode(F.element_at(offers, F.col("gid"))))
    else:
        edges = level.sparkSession.createDataFrame([(p, c) for c, p in plan.parents.items()], "gid int, __child int")
        rows = level.join(F.broadcast(edges), "gid")
    return rows.select(F.col("__child").alias("gid"), *_dropped(F.col("__child"), plan), *carry)


def lost(plan: lattice.CubePlan) -> Column:
    """The bit of the axis that a cuboid has lost on the way from its parent in the tree."""
    gid = F.col("gid")
    if plan.by_bits:
        return gid.bitwiseAND(-gid)
    by_bit: dict[int, list[int]] = {}
    for c, p in plan.parents.items():
        by_bit.setdefault(c ^ p, []).append(c)
    out = F.lit(0)
    for b, gids in by_bit.items():
        out = F.when(gid.isin(gids), b).otherwise(out)
    return out


def next_level(level: DataFrame, spec: CubeSpec, plan: lattice.CubePlan) -> DataFrame:
    """All children of all cuboids of one level."""
    return _merge(offered(level, plan, spec.states), spec, plan)


def build_level(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, keep: Callable[[DataFrame, int], DataFrame] | None = None) -> DataFrame:
    """Level after level: the base is read once, and every level is aggregated once.

    `keep` may write each level (given with its number) and give back the written rows, which is how large cubes are
    built; without it a level is planned anew below each later one, and Spark reuses equal exchanges.
    """
    level = root(cells, spec, plan)
    out = level if plan.wanted(0) else level.limit(0)
    for k in plan.levels:
        level = next_level(level, spec, plan)
        level = keep(level, k) if keep else level
        some = level if plan.targets is None else level.where(F.col("gid").isin(sorted(plan.targets)))
        out = out.unionByName(some)
    return declared(out, spec, plan)


# --------------------------------------------------------------------------- depth first
def children_of(node: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, gid: int) -> DataFrame:
    """All children of one cuboid in one pass over it: one aggregation over grouping sets."""
    have = [d for i, d in enumerate(plan.dims) if not gid & lattice.bit(i, plan.n)]
    sets = [[F.col(d) for i, d in enumerate(plan.dims) if not c & lattice.bit(i, plan.n)] for c in plan.children(gid)]
    made = node.groupingSets(sets, *[F.col(d) for d in have]).agg(*[c for m in spec.measures for c in m.merged()], *[F.grouping(d).alias(f"__g_{d}") for d in have])
    number = F.lit(gid)
    for i, d in enumerate(plan.dims):
        if d in have:
            number = number + F.col(f"__g_{d}") * lattice.bit(i, plan.n)
    return made.select(number.cast("int").alias("gid"), *[F.col(d) if d in have else F.lit(None).cast(dict(node.dtypes)[d]).alias(d) for d in plan.dims], *spec.states)


def build_dfs(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, write: Callable[[int, DataFrame], None], direction: str = "rtl") -> list[tuple[str, int]]:
    """Walk the tree: make all children of a cuboid together, keep them, visit them, and write each when done with it.

    `write(gid, rows with states)` is called once for each wanted cuboid, except the input itself. Children of one
    cuboid are held as one frame, released after the last of them. Returns the events (made, wrote, freed; gid).
    `direction` ltr visits in the wrong order, which holds more than the bound.
    """
    events: list[tuple[str, int]] = []

    def evaluate(gid: int, node: DataFrame) -> None:
        below = plan.children(gid)
        if below:
            made = children_of(node, spec, plan, gid).persist(StorageLevel.MEMORY_AND_DISK)
            events.extend(("made", c) for c in below)
            try:
                for c in below if direction == "rtl" else below[::-1]:
                    evaluate(c, made.where(F.col("gid") == c))
            finally:
                made.unpersist()
        if gid:
            if plan.wanted(gid):
                write(gid, node)
                events.append(("wrote", gid))
            events.append(("freed", gid))

    evaluate(0, root(cells, spec, plan))
    return events
