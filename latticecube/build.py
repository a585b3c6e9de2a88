"""One door to all builders."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame

from .operators import baselines, parallel, sequential, tiling
from .operators.dims import CubeSpec, decode, encode
from .plans import lattice, partition
from .sources.staging import Staging

MODES = ("fold", "level", "native", "dfs", "grid", "tiled", "tile_key", "grid_tiled", "builtin", "from_base")


def build(facts: DataFrame, spec: CubeSpec, plan: lattice.CubePlan | None = None, mode: str = "level", p: int = 3, cuts: str | Sequence[int] = "greedy", tiles: str | Sequence[int] = "auto", budget: int | None = None) -> DataFrame:
    """The cube (gid, dimensions, measures) of a table of facts.

    cuts: greedy, or halvings of each axis in tree order. tiles: auto (the first level of a tile fits `budget`
    elements), or tiles along each axis. Grid and tiled modes number the dimensions' values first and name them again
    in the result. Modes that hold intermediate results stage them in the session's shared folder.
    """
    if mode not in MODES:
        raise ValueError(f"one of {', '.join(MODES)} is wanted")
    spark = facts.sparkSession
    staging = Staging(spark, f"build_{mode}")
    cells = staging.put(spec.cells(facts), "cells")
    if mode == "builtin":
        return baselines.builtin(cells, spec)
    if mode == "from_base":
        return baselines.from_base(cells, spec)
    plan = plan or spec.plan(cells)
    if mode == "fold":
        return sequential.build_fold(cells, spec, plan)
    if mode in ("level", "native"):
        return sequential.build_level(cells, spec, plan, keep=lambda level, k: staging.put(level, f"level{k}"))
    if mode == "dfs":
        done: list[DataFrame] = []
        sequential.build_dfs(cells, spec, plan, lambda gid, df: done.append(staging.put(df, f"gid{gid}")))
        out = sequential.root(cells, spec, plan) if plan.wanted(0) else sequential.root(cells, spec, plan).limit(0)
        for df in done:
            out = out.unionByName(df)
        return sequential.declared(out, spec, plan)
    coded, books = encode(cells, spec.names)
    coded = staging.put(coded, "coded")
    books = {d: staging.put(b, f"book_{d}") for d, b in books.items()}
    chosen = partition.greedy_cuts(plan.sizes, p, cap=True) if cuts == "greedy" else tuple(cuts)
    grid = None
    if mode != "grid":
        grid = tiling.choose_tiles(plan.sizes, budget or max(1, tiling.first_level_of_tile(tiling.TileGrid(plan.sizes, (1,) * plan.n)))) if tiles == "auto" else tiling.TileGrid(plan.sizes, tuple(tiles))
        # tiles within blocks: no more than a block's own range has values
        within = tiling.TileGrid(plan.sizes, tuple(max(1, min(t, s >> c)) for t, s, c in zip(grid.tiles, plan.sizes, chosen, strict=True)))
    made = {
        "grid": lambda: parallel.build(coded, spec, plan, chosen, keep=lambda level, k: staging.put(level, f"level{k}")),
        "tiled": lambda: tiling.build_sequential(coded, spec, plan, grid, staging)[0],
        "tile_key": lambda: tiling.build_as_key(coded, spec, plan, grid),
        "grid_tiled": lambda: tiling.finish_parallel(tiling.build_parallel(coded, spec, plan, chosen, within, staging), spec, plan, within),
    }[mode]()
    return decode(made, books, ["gid", *spec.names, *[m.name for m in spec.measures]])
