"""Tiled builds, for when the first level exceeds memory."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from itertools import product
from math import prod

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import cost, lattice
from ..sources.staging import Staging
from . import blocks, parallel, sequential
from .dims import CubeSpec


@dataclass(frozen=True)
class TileGrid:
    """Each axis in `tiles` ranges. A tile of cuboid g is named by its ranges along the axes that g has (0 elsewhere)."""

    sizes: tuple[int, ...]
    tiles: tuple[int, ...]

    def __post_init__(self) -> None:
        if any(not 1 <= t <= s for t, s in zip(self.tiles, self.sizes, strict=True)):
            raise cost.CutTooFine("between 1 tile and one for each value are wanted along each axis")

    @property
    def n(self) -> int:
        return len(self.sizes)

    def count(self, gid: int = 0) -> int:
        return prod(self.tiles[i] for i in lattice.kept(gid, self.n))

    def phases(self, gid: int, above: int | None = None) -> int:
        """Parent tiles that meet in one tile of `gid`."""
        return self.tiles[lattice.dropped_axis(gid, lattice.parent(gid) if above is None else above, self.n)]

    def child_tile(self, tile: tuple[int, ...], gid: int, above: int) -> tuple[int, ...]:
        """The tile of a child that a tile of its parent adds to: the dropped coordinate goes."""
        axis = lattice.dropped_axis(gid, above, self.n)
        return (*tile[:axis], 0, *tile[axis + 1 :])

    def of(self, gid: int) -> list[tuple[int, ...]]:
        return list(product(*[range(1 if gid & lattice.bit(i, self.n) else t) for i, t in enumerate(self.tiles)]))

    def columns(self, dims: Sequence[str]) -> list[Column]:
        return [blocks.digit(d, s, t) for d, s, t in zip(dims, self.sizes, self.tiles, strict=True)]

    def tile_id(self, dims: Sequence[str]) -> Column:
        out = F.lit(0)
        for c, t in zip(self.columns(dims), self.tiles, strict=True):
            out = out * t + c
        return out.cast("int")


@dataclass
class Status:
    """How many parent tiles each tile has taken in; at `phases` it is final and may be expanded."""

    grid: TileGrid
    parents: dict[int, int]
    done: dict[tuple[int, tuple[int, ...]], int] = field(default_factory=dict)
    io: dict[int, list[int]] = field(default_factory=dict)  # updates, reads, writes of each cuboid's tiles

    def count(self, gid: int, updates: int = 0, reads: int = 0, writes: int = 0) -> None:
        seen = self.io.setdefault(gid, [0, 0, 0])
        seen[:] = [seen[0] + updates, seen[1] + reads, seen[2] + writes]

    def counted(self) -> list[TileIo]:
        """What a build has done, by cuboid."""
        return [TileIo(g, self.grid.count(g), *x) for g, x in sorted(self.io.items())]

    def update(self, gid: int, tile: tuple[int, ...]) -> bool:
        """Count one more; is it final now?"""
        k = self.done[gid, tile] = self.done.get((gid, tile), 0) + 1
        most = self.grid.phases(gid, self.parents[gid])
        if k > most:
            raise RuntimeError("a tile took in more than its phases")
        return k == most


@dataclass(frozen=True)
class TileIo:
    gid: int
    tiles: int
    updates: int
    reads: int
    writes: int


def io_trace(plan: lattice.CubePlan, grid: TileGrid) -> list[TileIo]:
    """Replay the status rules, no tile resident between phases: updates, re-reads and writes of each cuboid's tiles."""
    status = Status(grid, plan.parents)
    seen: dict[int, list[int]] = {g: [0, 0, 0] for g in plan.parents}

    def expand(gid: int, tile: tuple[int, ...]) -> None:
        for c in plan.children(gid):
            t = grid.child_tile(tile, c, gid)
            first = (c, t) not in status.done
            final = status.update(c, t)
            seen[c][0] += 1
            seen[c][1] += not first
            seen[c][2] += 1
            if final:
                expand(c, t)

    for tile in grid.of(0):
        expand(0, tile)
    return [TileIo(g, grid.count(g), *seen[g]) for g in sorted(seen)]


def io_bound(plan: lattice.CubePlan, grid: TileGrid) -> list[TileIo]:
    """The closed form: tiles x phases updates and writes, tiles x (phases - 1) re-reads."""
    return [TileIo(g, grid.count(g), grid.count(g) * (y := grid.phases(g, p)), grid.count(g) * (y - 1), grid.count(g) * y) for g, p in sorted(plan.parents.items())]


def reread_cells(plan: lattice.CubePlan, grid: TileGrid) -> int:
    """Elements that are read again: the closed form of communication with tiles in place of ranges."""
    return sum(lattice.size(g, grid.sizes) * (grid.phases(g, p) - 1) for g, p in plan.parents.items())


def first_level_of_tile(grid: TileGrid) -> int:
    """Elements of the first level over one tile."""
    part = [-(-s // t) for s, t in zip(grid.sizes, grid.tiles, strict=True)]
    return cost.memory_bound(part)


def choose_tiles(sizes: Sequence[int], budget: int) -> TileGrid:
    """Double the tiles along the axis where re-reads grow least until a tile's first level fits the budget."""
    tiles, weights = [1] * len(sizes), cost.weights(sizes)
    while first_level_of_tile(grid := TileGrid(tuple(sizes), tuple(tiles))) > budget:
        open_ = [i for i, s in enumerate(sizes) if 2 * tiles[i] <= s]
        if not open_:
            raise cost.CutTooFine("no tiling fits this budget")
        i = min(open_, key=lambda i: (weights[i] * tiles[i], i))
        tiles[i] *= 2
    return grid


def inherited_tiles(plan: lattice.CubePlan, grid: TileGrid, gid: int) -> int:
    """Tiles of a cuboid in the block-parallel build: below the first level, as many as its parent has."""
    while (p := plan.parents[gid]) != 0:
        gid = p
    return grid.count(gid)


def need(plan: lattice.CubePlan, sizes: Sequence[int], direction: str = "rtl") -> int:
    """Most elements that a walk of the plan's tree holds over an array of these sizes (a tile's, or the whole)."""
    from dataclasses import replace

    return cost.peak_cells(cost.live_trace(replace(plan, sizes=tuple(sizes)), direction))


def fewest_tiles(plan: lattice.CubePlan, budget: int, direction: str = "rtl") -> TileGrid:
    """The grid of powers of two with fewest tiles (then fewest elements read again) for which a walk's peak over one

    tile stays within the budget. A walk without the bound needs more tiles for the same budget, and so reads more
    again. By exhaustion: for plans of few dimensions.
    """
    found = []
    for tiles in product(*[[1 << k for k in range(s.bit_length())] for s in plan.sizes]):
        if all(t <= s for t, s in zip(tiles, plan.sizes, strict=True)) and need(plan, [-(-s // t) for s, t in zip(plan.sizes, tiles, strict=True)], direction) <= budget:
            grid = TileGrid(tuple(plan.sizes), tiles)
            found.append((grid.count(), reread_cells(plan, grid), tiles))
    if not found:
        raise cost.CutTooFine("no tiling fits this budget")
    return TileGrid(tuple(plan.sizes), min(found)[2])


# --------------------------------------------------------------------------- builds
def build_sequential(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, grid: TileGrid, staging: Staging | None = None) -> tuple[DataFrame, Status]:
    """Tile after tile: make all children of a tile in one pass, add them to staged tiles, and descend into final ones.

    The input lies in a folder for each tile, so a step reads its own tile only. One tile's children are held at a
    time; everything else lies in staged tables. A tile that has taken in one more parent tile replaces its version
    before, which is dropped. The status counts updates, reads and writes of each cuboid's tiles as they happen. For
    cubes whose first level exceeds memory; otherwise `build_as_key` needs one job.
    """
    spark = cells.sparkSession
    staging = staging or Staging(spark, "tiles")
    base = sequential.root(cells, spec, plan).withColumn("tile", grid.tile_id(plan.dims))
    input_ = staging.put(base.repartition(grid.count(), "tile"), "input", by="tile")
    status, final = Status(grid, plan.parents), []
    held: dict[tuple[int, tuple[int, ...]], tuple[str, DataFrame]] = {}
    merge = [c for m in spec.measures for c in m.merged()]

    def expand(gid: int, tile: tuple[int, ...], rows: DataFrame) -> None:
        below = plan.children(gid)
        if not below:
            return
        # one pass over the tile makes all its children; they are staged together, in a folder for each
        name = f"made_{gid}_{'_'.join(map(str, tile))}"
        made = staging.put(sequential.children_of(rows, spec, plan, gid), name, by="gid").select("gid", *plan.dims, *spec.states)
        ready, still_used = [], False
        for c in below:
            t, mine = grid.child_tile(tile, c, gid), made.where(F.col("gid") == c)
            if grid.phases(c, gid) > 1:
                before = held.pop((c, t), None)
                if before:
                    mine = before[1].unionByName(mine).groupBy("gid", *plan.dims).agg(*merge)
                    status.count(c, reads=1)
                version = f"tile_{c}_{'_'.join(map(str, t))}_{status.done.get((c, t), 0)}"
                held[c, t] = version, staging.put(mine, version)
                if before:
                    staging.drop(before[0])
                mine = held[c, t][1]
            else:
                still_used = True
            status.count(c, updates=1, writes=1)
            if status.update(c, t):
                held.pop((c, t), None)
                final.append(mine)
                ready.append((c, t, mine))
        if not still_used:
            staging.drop(name)
        for c, t, mine in ready:
            expand(c, t, mine)

    for number, tile in enumerate(product(*[range(t) for t in grid.tiles])):
        expand(0, tile, input_.where(F.col("tile") == number).drop("tile"))
    out = input_.drop("tile")
    for f in final:
        out = out.unionByName(f)
    if plan.targets is not None:
        out = out.where(F.col("gid").isin(sorted(plan.targets)))
    return sequential.declared(out, spec, plan), status


def build_as_key(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, grid: TileGrid) -> DataFrame:
    """The same result with the tile as a grouping key: per-tile partials of each level, then merged across tiles."""
    level = sequential.root(cells, spec, plan).withColumns({f"__t{i}": c for i, c in enumerate(grid.columns(plan.dims))})
    tiles = [f"__t{i}" for i in range(plan.n)]
    merge = [c for m in spec.measures for c in m.merged()]
    out = level.drop(*tiles)
    for _ in plan.levels:
        partial = parallel.local_children(level, spec, plan, by=tiles)
        free = [F.when(F.col("gid").bitwiseAND(lattice.bit(i, plan.n)) != 0, 0).otherwise(F.col(t)).alias(t) for i, t in enumerate(tiles)]
        level = partial.select(*free, "gid", *plan.dims, *spec.states).groupBy(*tiles, "gid", *plan.dims).agg(*merge)
        out = out.unionByName(level.drop(*tiles))
    if plan.targets is not None:
        out = out.where(F.col("gid").isin(sorted(plan.targets)))
    return sequential.declared(out, spec, plan)


@dataclass(frozen=True)
class Step:
    """One tile of a first-level cuboid on its way: partial rows read, rows that its leads hold, rows made below it."""

    gid: int
    tile: int
    rows_in: int
    rows_final: int
    rows_below: int


def local_tiles(plan: lattice.CubePlan, cuts: Sequence[int], tiles: Sequence[int]) -> list[Column]:
    """Each axis' tile within its block: the block's range in `tiles` parts."""
    for s, c, t in zip(plan.sizes, cuts, tiles, strict=True):
        if not 1 <= t << c <= s:
            raise cost.CutTooFine("between 1 tile and one for each value of a block are wanted along each axis")
    return [F.pmod(blocks.digit(d, s, t << c), F.lit(t)).cast("int") for d, s, c, t in zip(plan.dims, plan.sizes, cuts, tiles, strict=True)]


def build_parallel(cells: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, cuts: Sequence[int], grid: TileGrid, staging: Staging | None = None, steps: list[Step] | None = None) -> DataFrame:
    """Tiles within blocks (`grid.tiles` along each axis of a block's own range).

    Every block makes its first-level partials and stages them by cuboid and tile. Though a tile may be complete within
    its block, it is not final while its axis is cut across blocks, so nothing descends yet. Then, cuboid by cuboid from
    the right and tile by tile, the tile's partials are read, merged on their leads, written, and the cuboids below are
    made from that tile alone before the next one is read: no step holds more than one tile's rows and what comes of
    them. Cuboids below keep their parent's tiles; where such a cuboid has lost a tiled axis, its tiles are partials,
    and they are merged at the end. `steps` receives what each step read and made.
    """
    staging = staging or Staging(cells.sparkSession, "grid_tiles")
    merge = [c for m in spec.measures for c in m.merged()]
    names = [f"__t{i}" for i in range(plan.n)]
    level = parallel.placed_root(cells, spec, plan, cuts).withColumns(dict(zip(names, local_tiles(plan, cuts, grid.tiles), strict=True)))
    partial = parallel.local_children(level, spec, plan, by=["label", *names])
    # a child's tile has no coordinate along the axis that it lost; merging over that one needs no exchange either
    number = F.lit(0)
    for i, (t, name) in enumerate(zip(grid.tiles, names, strict=True)):
        number = number * t + F.when(F.col("gid").bitwiseAND(lattice.bit(i, plan.n)) != 0, 0).otherwise(F.col(name))
    first = partial.withColumn("tile", number.cast("int")).groupBy("label", "tile", "gid", *plan.dims).agg(*merge)
    staged = staging.put(first.withColumnRenamed("gid", "child"), "first", by="child")
    read = ["label", "tile", F.col("child").alias("gid"), *plan.dims, *spec.states]
    out = sequential.root(cells, spec, plan).withColumn("tile", F.lit(0))
    for c in plan.children(0):
        under = plan.below(c)
        tiles = [r["tile"] for r in staged.where(F.col("child") == c).select("tile").distinct().orderBy("tile").collect()]  # a tile grid's size at most
        for t in tiles:
            rows = staged.where((F.col("child") == c) & (F.col("tile") == t)).select(*read)
            mine = staging.put(parallel.reduce_to_lead(rows, spec, plan, cuts).withColumn("tile", F.lit(t)), f"final_{c}_{t}")
            out = out.unionByName(mine.drop("label"))
            level, made = blocks.place(mine, sum(cuts)), []
            for k in [k for k in under.levels if k > 1]:
                level = parallel.reduce_to_lead(parallel.local_children(level, spec, under), spec, under, cuts)
                made.append(staging.put(level.withColumn("tile", F.lit(t)), f"below_{c}_{t}_{k}"))
                out = out.unionByName(made[-1].drop("label"))
                level = blocks.place(made[-1], sum(cuts))
            if steps is not None:
                steps.append(Step(c, t, rows.count(), mine.count(), sum(m.count() for m in made)))
    return out


def finish_parallel(tiles: DataFrame, spec: CubeSpec, plan: lattice.CubePlan, grid: TileGrid) -> DataFrame:
    """The cube from the tiles of `build_parallel`: cuboids that lost a tiled axis below the first level are merged."""
    whole = [g for g, p in plan.parents.items() if p == 0 or not any(grid.tiles[i] > 1 and g & lattice.bit(i, plan.n) for i in range(plan.n) if i != _first_lost(plan, g))]
    done = tiles.where(F.col("gid").isin([0, *whole])).drop("tile")
    rest = tiles.where(~F.col("gid").isin([0, *whole])).drop("tile").groupBy("gid", *plan.dims).agg(*[c for m in spec.measures for c in m.merged()])
    out = done.unionByName(rest)
    if plan.targets is not None:
        out = out.where(F.col("gid").isin(sorted(plan.targets)))
    return sequential.declared(out, spec, plan)


def _first_lost(plan: lattice.CubePlan, gid: int) -> int:
    """The axis that the first-level ancestor of a cuboid has lost."""
    while plan.parents[gid] != 0:
        gid = plan.parents[gid]
    return lattice.dropped_axis(gid, 0, plan.n)


def inherited_df(spark: SparkSession, plan: lattice.CubePlan, grid: TileGrid) -> DataFrame:
    """(gid, tiles): how many tiles each cuboid has in the block-parallel build."""
    return spark.createDataFrame([(g, inherited_tiles(plan, grid, g)) for g in plan.parents], "gid int, tiles int")


# --------------------------------------------------------------------------- as DataFrames
def counts_df(spark: SparkSession, n: int, tiles: Sequence[int]) -> DataFrame:
    """(gid, tiles, phases, updates, rereads) of the aggregation tree, in column arithmetic."""
    many = " * ".join(f"CASE WHEN (gid & {lattice.bit(i, n)}) <> 0 THEN 1L ELSE {int(t)}L END" for i, t in enumerate(tiles))
    phases = "CASE " + " ".join(f"WHEN axis = {i} THEN {int(t)}L" for i, t in enumerate(tiles)) + " END"
    t = lattice.tree_df(spark, n).select("gid", F.expr(many).alias("tiles"), F.expr(phases).alias("phases"))
    return t.select("gid", "tiles", "phases", (F.col("tiles") * F.col("phases")).alias("updates"), (F.col("tiles") * (F.col("phases") - 1)).alias("rereads"))
