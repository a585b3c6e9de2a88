import functools
from collections import Counter

import pytest
from pyspark.sql import functions as F

from latticecube.functions import sqlapi
from latticecube.operators import array, baselines, metrics, olap, parallel, sequential, tiling
from latticecube.operators import measures as M
from latticecube.operators.dims import CubeSpec, Dim, decode, dictionary, encode
from latticecube.plans import cost, lattice, partition
from latticecube.registry import RETAIL, array_spec, retail
from latticecube.sources.staging import Staging
from latticecube.sources.store import CubeStore
from latticecube.sources.tables import ArraySource, array_cells, from_rows, read, retail_facts, table
from latticecube.streaming import stream

SF01 = "/root/testdata/sf0.01"
SF = SF01


def same(a, b):
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


@pytest.fixture(scope="module")
def full(spark):
    spec = array_spec(4)
    cells = spec.cells(array_cells(spark, SF01, 8, 4)).cache()
    return spec, cells, lattice.plan(spec.names, [8] * 4, order="given"), baselines.builtin(cells, spec).cache()


def test_array_is_full(full):
    _, cells, _, cube = full
    assert cells.count() == 4096 and cube.count() == 6561


@pytest.mark.parametrize("how", ["fold", "level", "grid", "base", "key", "ptile", "minimal", "single"])
def test_builders_agree(full, how):
    spec, cells, plan, cube = full
    grid = tiling.TileGrid((8,) * 4, (2, 2, 1, 1))
    made = {
        "fold": lambda: sequential.build_fold(cells, spec, plan), "level": lambda: sequential.build_level(cells, spec, plan), "grid": lambda: parallel.build(cells, spec, plan, (2, 1, 0, 0)),
        "base": lambda: baselines.from_base(cells, spec), "key": lambda: tiling.build_as_key(cells, spec, plan, grid), "ptile": lambda: tiling.finish_parallel(tiling.build_parallel(cells, spec, plan, (1, 1, 1, 0), grid), spec, plan, grid),
        "minimal": lambda: baselines.spanning_tree(cells, spec, lattice.plan(spec.names, [8] * 4, tree="minimal_parent")), "single": lambda: baselines.single_block(cells, spec, plan),
    }[how]()
    assert same(made, cube)


def test_dfs_writes_each_cuboid_once_and_releases(full, spark):
    spec, cells, plan, cube = full
    staging, out = Staging(spark, "t"), {}
    events = sequential.build_dfs(cells, spec, plan, lambda g, df: out.setdefault(g, []).append(staging.put(df, str(g))))
    assert sorted(out) == list(range(1, 16)) and all(len(v) == 1 for v in out.values())
    assert [g for e, g in events if e == "wrote"].index(1) == 0
    trace = cost.live_trace(plan)
    assert [(e.replace("made", "alloc").replace("freed", "free"), g) for e, g in events if e != "wrote"] == [(s.event, s.gid) for s in trace]
    built = functools.reduce(lambda a, b: a.unionByName(b), [v[0] for v in out.values()])
    assert same(sequential.declared(built, spec, plan), cube.where("gid > 0"))


def test_tiled_build_is_independent_of_tiles(spark):
    spec = array_spec(3)
    cells = spec.cells(array_cells(spark, SF01, 8, 3))
    plan = lattice.plan(spec.names, [8] * 3, order="given")
    grid = tiling.TileGrid((8,) * 3, (2, 1, 2))
    made, status = tiling.build_sequential(cells, spec, plan, grid)
    assert same(made, baselines.builtin(cells, spec))
    assert all(k == grid.phases(g) for (g, _), k in status.done.items())


@pytest.mark.parametrize("cuts", [(1, 1, 1, 0), (0, 1, 1, 1), (2, 1, 0, 0), (3, 0, 0, 0), (0, 0, 0, 3)])
def test_counted_volume_of_full_array_is_closed_form(full, cuts):
    spec, cells, plan, _ = full
    moved = {r["gid"]: r["moved"] for r in metrics.measured_volume(cells, spec, plan, cuts).collect()}
    assert moved == {g: cost.edge_volume((8,) * 4, cuts, g) for g in range(1, 16)}


def test_sparse_volume_is_at_most_dense(spark):
    spec = array_spec(4)
    cells = spec.cells(array_cells(spark, SF01, 8, 4, 50)).cache()
    plan = lattice.plan(spec.names, [8] * 4, order="given")
    for cuts, goal in (((1, 1, 1, 0), 496), ((2, 1, 0, 0), 314), ((3, 0, 0, 0), 179)):
        moved = {r["gid"]: r["moved"] for r in metrics.measured_volume(cells, spec, plan, cuts).collect()}
        assert sum(moved.values()) == goal
        assert all(v <= cost.edge_volume((8,) * 4, cuts, g) for g, v in moved.items())


def test_only_leads_take_part_below(full):
    spec, cells, plan, _ = full
    level = parallel.placed_root(cells, spec, plan, (1, 1, 1, 0))
    level = parallel.reduce_to_lead(parallel.local_children(level, spec, plan), spec, plan, (1, 1, 1, 0))
    labels = {r["gid"]: sorted(r["l"]) for r in level.groupBy("gid").agg(F.collect_set("label").alias("l")).collect()}
    assert labels[0b1000] == [0, 1, 2, 3] and labels[0b0100] == [0, 1, 4, 5] and labels[0b0010] == [0, 2, 4, 6] and len(labels[1]) == 8


def test_local_partials_need_no_shuffle(full):
    spec, cells, plan, _ = full
    placed = parallel.placed_root(cells, spec, plan, (1, 1, 1, 0))
    count = lambda df: df._jdf.queryExecution().executedPlan().toString().count("Exchange")
    assert count(parallel.local_children(placed, spec, plan)) == count(placed)


def test_retail_goldens(spark):
    cells, plan = retail(spark, SF01)
    assert plan.dims == ("month", "brand", "nation") and cost.memory_bound(plan.sizes) == 4775
    cube = sequential.build_level(cells, RETAIL, plan).cache()
    rows = {r["gid"]: r["count"] for r in cube.groupBy("gid").count().collect()}
    assert rows == {0: 32526, 1: 625, 2: 2074, 3: 25, 4: 2072, 5: 25, 6: 83, 7: 1}
    top = cube.where("gid = 7").first()
    assert top["qty"] == 1524135 and top["price"] == 3183256271.63


def test_partial_cube(spark, sf):
    cells, plan = retail(spark, sf)
    made = sequential.build_level(cells, RETAIL, plan.restrict([0b011]))
    assert {r["gid"] for r in made.select("gid").distinct().collect()} == {plan.declared(RETAIL.names)[0b011]}


def test_dictionaries_small_and_large_agree(spark, sf):
    values = table(spark, sf, "lineitem").select(F.when(F.col("l_partkey") > 3, F.col("l_partkey")).alias("k"))
    small, large = dictionary(values, "k"), dictionary(values, "k", limit=10)
    assert same(small, large)
    n = small.count()
    assert sorted(r["ordinal"] for r in small.collect()) == list(range(n))


def test_encode_decode_keeps_nulls(spark):
    cells = from_rows(spark, [("a", None, 1), (None, 2, 3), ("b", 2, 4)], "x string, y int, q__0 bigint")
    coded, books = encode(cells, ["x", "y"])
    assert same(decode(coded, books, ["x", "y", "q__0"]), cells)


def test_edge_cases(spark):
    spec = CubeSpec((Dim("a", "a"), Dim("b", "b")), (M.sum_of("q", "q"), M.count("n")))
    for rows in ([(1, 2, -5)], [(0, 0, -5), (0, 0, 7), (0, 1, 0)], [(None, 1, 2), (3, None, 2)]):
        cells = spec.cells(from_rows(spark, rows, "a int, b int, q bigint"))
        assert same(sequential.build_level(cells, spec, spec.plan(cells)), baselines.builtin(cells, spec))
        assert same(sequential.build_fold(cells, spec, spec.plan(cells)), baselines.builtin(cells, spec))
    empty = spec.cells(from_rows(spark, [], "a int, b int, q bigint"))
    assert sequential.build_level(empty, spec, spec.plan(empty)).count() == 0
    one = CubeSpec((Dim("a", "a"),), (M.count("n"),))
    cells = one.cells(from_rows(spark, [(0,), (1,)], "a int"))
    assert same(parallel.build(cells, one, one.plan(cells), (0,)), baselines.builtin(cells, one))


def test_specs_are_checked():
    with pytest.raises(ValueError):
        CubeSpec((Dim("a", "a"), Dim("a", "b")), (M.count("n"),))
    with pytest.raises(ValueError):
        CubeSpec((Dim("a", "a"),), (M.exact_distinct("u", "u"),)).mergeable()


def test_eight_dimensions(spark):
    spec = array_spec(8)
    cells = spec.cells(array_cells(spark, "/root/testdata/sf0.001", 2, 8)).cache()
    made = sequential.build_level(cells, spec, lattice.plan(spec.names, [2] * 8, order="given"))
    assert same(made, baselines.builtin(cells, spec))


def test_codecs(spark):
    dims, cells = ["d1", "d2", "d3", "d4"], array_cells(spark, SF01, 16, 4).select("d1", "d2", "d3", "d4", "q")
    chunks = array.encode_chunks(cells, dims, (16,) * 4, (4, 8, 4, 16), "q")
    assert same(array.decode_chunks(chunks, dims, (16,) * 4, (4, 8, 4, 16), "q"), cells.where("q <> 0"))
    assert array.densify(cells, dims, (16,) * 4, "q").count() == 16**4
    assert array.choose_format(0.4) == "dense" and array.choose_format(0.25) == "sparse"
    assert array.density(cells, (16,) * 4).first()["nnz"] == 39250


@pytest.mark.parametrize(("side", "n", "keep", "goal"), [(8, 4, 250, 1024), (8, 4, 100, 410), (8, 4, 50, 206), (16, 4, 417, 16422), (16, 4, 84, 3338), (4, 8, 85, 3274), (4, 6, 1000, 4096)])
def test_density_goldens(spark, side, n, keep, goal):
    assert array_cells(spark, SF01, side, n, keep).count() == goal


def test_sketches_are_near(spark):
    dims = (Dim("flag", "l_returnflag"),)
    facts = table(spark, SF01, "lineitem")
    spec = CubeSpec(dims, (M.approx_distinct("parts", "l_partkey"), M.approx_percentile("median", "l_extendedprice")))
    cells = spec.cells(facts)
    near = {r["flag"]: r for r in sequential.build_level(cells, spec, spec.plan(cells)).collect()}
    exact = {r["flag"]: r for r in baselines.holistic_from_facts(facts, CubeSpec(dims, (M.exact_distinct("parts", "l_partkey"),))).collect()}
    for k, r in exact.items():
        assert abs(near[k]["parts"] / r["parts"] - 1) < 0.08
    q = facts.agg(F.count_if(F.col("l_extendedprice") <= near[None]["median"]).alias("b"), F.count(F.lit(1)).alias("n")).first()
    assert abs(q["b"] / q["n"] - 0.5) < 0.03


def test_store_routes_merges_and_exports(spark, sf, tmp_path):
    facts = retail_facts(spark, sf)
    states = lambda f: RETAIL.cells(f).cube(*RETAIL.names).agg(F.grouping_id().cast("int").alias("gid"), *[c for m in RETAIL.measures for c in m.merged()])
    store = CubeStore(spark, f"file://{tmp_path}/a", RETAIL)
    store.save(states(facts.where("l_quantity <= 25")))
    assert store.route(["brand"]) == 0b011 and store.route(["brand"], ["month"]) == 0b010 and store.route([]) == 0b111
    with pytest.raises(LookupError):
        store.route(["colour"])
    both = store.merge(states(facts.where("l_quantity > 25")), f"file://{tmp_path}/b")
    assert same(both.load(), baselines.builtin(RETAIL.cells(facts), RETAIL))
    names = both.views()
    assert names[3] == "cuboid_brand" and spark.sql("SELECT sum(n) AS n FROM cuboid_brand").first()["n"] == facts.count()
    both.export(f"file://{tmp_path}/csv", "csv", [3])
    assert read(spark, f"file://{tmp_path}/csv", "csv", header=True).count() == 25
    top = both.answer(["brand"], order=[F.col("qty").desc()], limit=2).collect()
    assert len(top) == 2 and top[0]["qty"] >= top[1]["qty"]


def test_array_source(spark):
    spark.dataSource.register(ArraySource)
    df = spark.read.format("lattice_array").option("sizes", "8,4,4").option("density", "0.5").option("slabs", "3").load()
    assert df.columns == ["d1", "d2", "d3", "q"] and 40 < df.count() < 88
    assert df.agg(F.max("d1"), F.max("d2"), F.max("d3")).first() == (7, 3, 3)


def test_sql_functions(spark):
    sqlapi.register(spark)
    assert spark.sql("SELECT * FROM cube_tree(4)").count() == 15
    assert [r["cuts"] for r in spark.sql("SELECT * FROM cube_cuts(array(64L, 64L, 64L), 4) ORDER BY axis").collect()] == list(partition.greedy_cuts((64,) * 3, 4))
    assert abs(spark.sql("SELECT geometric_mean(x) AS g FROM VALUES (1D), (4D) t(x)").first()["g"] - 2) < 1e-9


def test_stream_states_equal_batch_and_late_rows(spark, sf, tmp_path):
    events = table(spark, sf, "events")
    cut = F.lit("2024-01-20").cast("timestamp_ntz")
    for name, df in (("a", events.where(F.col("ts") >= cut)), ("b", events.where(F.col("ts") < cut))):
        df.coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/in")
    spec = CubeSpec((Dim("type", "event_type"),), (M.count("n"), M.money("value", "value")))
    build = lambda cells: cells.cube("type").agg(F.grouping_id().cast("int").alias("gid"), *[c for m in spec.measures for c in m.merged()])
    made = stream.maintain(stream.replay(spark, f"file://{tmp_path}/in"), spec, build)
    assert same(spec.finish(made), baselines.builtin(spec.cells(events), spec))
    once = stream.drain(stream.deduplicated(stream.replay(spark, f"file://{tmp_path}/in").select("ts", "event_id"), ["event_id"]), "append")
    assert once.count() == once.distinct().count()


def test_shuffle_bytes_and_rates(full, spark):
    spec, cells, plan, _ = full
    n, moved, records = metrics.shuffle_bytes(spark, lambda: parallel.build(cells, spec, plan, (1, 1, 1, 0)).count())
    assert n == 6561 and moved > 0 and records > 0
    assert metrics.slowdown({"a": 2.0, "b": 3.0}) == {"a": 0.0, "b": 50.0}
    assert metrics.speedup(8, 2) == 4 and metrics.efficiency(8, 2, 8) == 0.5


def test_as_of_and_range_joins(spark):
    left = from_rows(spark, [(1, 1, 5), (2, 1, 1), (3, 2, 9)], "id int, k int, t int")
    right = from_rows(spark, [(1, 2, "x"), (1, 5, "y")], "k int, t int, v string")
    assert {r["id"]: r["v"] for r in olap.as_of_join(left, right, "k", "t", "v").collect()} == {1: "y", 2: None, 3: None}
    bands = from_rows(spark, [("a", 0.0, 3.0), ("b", 2.0, 9.0)], "band string, lo double, hi double")
    points = from_rows(spark, [(1, 2.5), (2, 8.0), (3, 9.0)], "p int, x double")
    got = sorted((r["p"], r["band"]) for r in olap.range_join(points, bands, "x", "lo", "hi", 1.0).collect())
    assert got == [(1, "a"), (1, "b"), (2, "b")]


@pytest.mark.parametrize("mode", ["fold", "level", "dfs", "grid", "tiled", "tile_key", "grid_tiled", "builtin", "from_base"])
def test_all_modes_of_build(spark, mode):
    from latticecube.build import build

    facts = from_rows(spark, [(a, b, c, i) for i, (a, b, c) in enumerate((a, b, c) for a in "xyz" for b in (1, None, 3, 4) for c in (True, False))], "a string, b int, c boolean, q int")
    spec = CubeSpec((Dim("a", "a"), Dim("b", "b"), Dim("c", "c")), (M.sum_of("q", "q"), M.count("n")))
    cuts = (1, 1, 0) if mode in ("grid", "grid_tiled") else "greedy"
    tiles = (2, 1, 1) if mode in ("tiled", "tile_key", "grid_tiled") else "auto"
    assert same(build(facts, spec, mode=mode, cuts=cuts, tiles=tiles), baselines.builtin(spec.cells(facts), spec))
    with pytest.raises(ValueError):
        build(facts, spec, mode="other")


def test_report_and_io(full, spark, tmp_path):
    spec, cells, plan, _ = full
    rows = {r["gid"]: r for r in metrics.report(cells, spec, plan, (1, 1, 1, 0)).collect()}
    assert len(rows) == 15 and sum(r["moved"] for r in rows.values()) == 1736 == sum(r["moved_dense"] for r in rows.values())
    assert rows[1]["rows_in"] == 4096 and rows[1]["rows_out"] == 512
    cells.coalesce(2).write.parquet(f"file://{tmp_path}/x")
    files, size = metrics.io(spark, f"file://{tmp_path}/x")
    assert files >= 2 and size > 1000
    counted, seen = metrics.observed(cells)
    counted.write.format("noop").mode("overwrite").save()
    assert seen.get["rows"] == 4096


def test_scans_read_needed_columns_only(spark, sf):
    shown = retail_facts(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "l_tax" not in shown and "p_retailprice" not in shown and "s_acctbal" not in shown
    sliced = table(spark, sf, "lineitem").where("l_partkey = 5").select("l_quantity")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_partkey), EqualTo(l_partkey,5)]" in sliced


# --------------------------------------------------------------------------- blocks, tiles and trees in depth
def rows_of(df):
    return Counter(tuple(r) for r in df.collect())


def test_leads_write_quarters_and_halves(spark):
    """Three axes, each cut once: partials of two-dimensional arrays meet on four leads, which hold a quarter each;"""
    spec = array_spec(3)
    plan = lattice.plan(spec.names, [8] * 3, order="given")
    cells = spec.cells(array_cells(spark, SF, 8, 3))
    made = parallel.build_portions(cells, spec, plan, (1, 1, 1), Staging(spark, "t"))
    got = {(r["gid"], r["lead"]): r["count"] for r in made.groupBy("gid", "lead").count().collect()}
    assert {k for k in got if k[0] == 4} == {(4, l) for l in (0, 1, 2, 3)} and all(got[4, l] == 16 for l in range(4))  # axis 0 lost: labels 0yz
    assert {l for g, l in got if g == 2} == {0, 1, 4, 5} and {l for g, l in got if g == 1} == {0, 2, 4, 6}
    assert {l: got[5, l] for g, l in got if g == 5} == {0: 4, 2: 4}  # one-dimensional arrays: halves on two leads
    assert {l: got[7, l] for g, l in got if g == 7} == {0: 1}
    plain = parallel.build(cells, spec, plan, (1, 1, 1))
    assert rows_of(sequential.declared(made.drop("lead"), spec, plan)) == rows_of(plain)


def test_a_tile_complete_in_its_block_is_not_final(spark):
    """Axis 1 is cut across blocks but not tiled: a local tile that lost it has taken in all there is in its block."""
    spec = array_spec(4)
    plan = lattice.plan(spec.names, [8] * 4, order="given")
    cuts, gid = (0, 1, 1, 1), lattice.bit(1, 4)
    grid = tiling.TileGrid((8,) * 4, (1, 1, 2, 2))
    assert grid.phases(gid) == 1  # by the rules of one block it could be expanded now
    local = parallel.local_children(parallel.placed_root(spec.cells(array_cells(spark, SF, 8, 4)), spec, plan, cuts), spec, plan).where(F.col("gid") == gid)
    final = parallel.reduce_to_lead(local, spec, plan, cuts)
    assert local.count() > final.count() and local.select("label").distinct().count() == 8 and final.select("label").distinct().count() == 4


def test_parallel_tiles_step_by_step(spark):
    spec = array_spec(4)
    plan = lattice.plan(spec.names, [8] * 4, order="given")
    cells = spec.cells(array_cells(spark, SF, 8, 4))
    grid, steps = tiling.TileGrid((8,) * 4, (1, 1, 2, 2)), []
    tiles = tiling.build_parallel(cells, spec, plan, (0, 1, 1, 1), grid, steps=steps)
    assert rows_of(tiling.finish_parallel(tiles, spec, plan, grid)) == rows_of(baselines.builtin(cells, spec))
    # from the right; four tiles where an untiled axis is lost, two where a tiled one is
    assert [(s.gid, s.tile) for s in steps] == sorted((s.gid, s.tile) for s in steps) and Counter(s.gid for s in steps) == {1: 2, 2: 2, 4: 4, 8: 4}
    whole = {g: cells.select(*[f"d{i + 1}" for i in lattice.kept(g, 4)]).distinct().count() for g in (1, 2, 4, 8)}
    assert all(s.rows_final < whole[s.gid] for s in steps) and all(sum(s.rows_final for s in steps if s.gid == g) == whole[g] for g in whole)
    with pytest.raises(cost.CutTooFine):
        tiling.build_parallel(cells, spec, plan, (0, 0, 0, 2), tiling.TileGrid((8,) * 4, (1, 1, 1, 4)))


def test_tiled_build_counts_its_own_io(spark):
    spec = array_spec(3)
    plan = lattice.plan(spec.names, [8] * 3, order="given")
    cells = spec.cells(array_cells(spark, SF, 8, 3))
    for tiles in ((2, 1, 2), (1, 1, 4), (2, 2, 1)):
        grid, staging = tiling.TileGrid((8,) * 3, tiles), Staging(spark, "io")
        built, status = tiling.build_sequential(cells, spec, plan, grid, staging)
        assert status.counted() == tiling.io_bound(plan, grid) == tiling.io_trace(plan, grid)
        assert rows_of(built) == rows_of(baselines.builtin(cells, spec))
        scan = spark.read.parquet(f"{staging.path}/input").where("tile = 1")._jdf.queryExecution().executedPlan().toString()
        assert "PartitionFilters: [isnotnull(tile" in scan


def test_leads_may_receive_in_turn(spark):
    spec = array_spec(3)
    plan = lattice.plan(spec.names, [8] * 3, order="given")
    cells = spec.cells(array_cells(spark, SF, 8, 3))
    want = rows_of(baselines.builtin(cells, spec))
    for at_once in (1, 2, 3, None):
        assert rows_of(parallel.build(cells, spec, plan, (0, 1, 2), at_once=at_once)) == want
    with pytest.raises(ValueError):
        parallel.build(cells, spec, plan, (0, 1, 2), at_once=0)


def test_other_trees_with_many_edges_join_them(spark, monkeypatch):
    spec = array_spec(4)
    cells = spec.cells(array_cells(spark, SF, 4, 4))
    plan = lattice.plan(spec.names, [4] * 4, order="given", tree="any")
    want = rows_of(baselines.builtin(cells, spec))
    assert rows_of(sequential.build_level(cells, spec, plan)) == want
    monkeypatch.setattr(sequential, "LITERAL_EDGES", 3)
    assert rows_of(sequential.build_level(cells, spec, plan)) == want
    assert rows_of(parallel.build(cells, spec, plan, (1, 0, 1, 0))) == want


def test_dense_volume_is_counted_on_arrays_that_are_not_full(spark):
    spec = array_spec(3)
    plan = lattice.plan(spec.names, [8] * 3, order="given")
    some = array_cells(spark, SF, 8, 3).where("(d1 + d2 + d3) % 5 = 0")
    for cuts in ((1, 1, 1), (0, 0, 3), (2, 1, 0)):
        got = {r["gid"]: r["moved"] for r in metrics.measured_volume_dense(some, spec, plan, cuts).collect()}
        assert got == {g: cost.edge_volume((8,) * 3, cuts, g) for g in range(1, 8)}
        sparse = sum(r["moved"] for r in metrics.measured_volume(spec.cells(some), spec, plan, cuts).collect())
        assert sparse < sum(got.values())


def test_early_write_back_needs_one_sort_and_no_merge_but_the_apex(spark):
    spec = array_spec(3)
    cells = Staging(spark, "sorted").put(spec.cells(array_cells(spark, SF, 8, 3)), "cells")
    made = baselines.early_writeback(cells, spec)
    assert rows_of(made) == rows_of(baselines.prefix_rollup(cells, spec))
    text = made._jdf.queryExecution().executedPlan().toString()
    final = text.split("Initial Plan")[0]
    assert final.count("Exchange") <= 2 and final.count("Window") >= 2


def test_approximate_profile_orders_dimensions(spark, sf):
    cells = spark.range(5000).selectExpr("id % 700 AS a", "id % 3 AS b", "id % 50 AS c", "1L AS n__0")
    spec = CubeSpec((Dim("a", "a"), Dim("b", "b"), Dim("c", "c")), (M.count("n"),))
    assert spec.plan(cells, exact=False).dims == spec.plan(cells).dims == ("a", "c", "b")


def test_store_deals_a_large_cuboid_to_many_tasks(spark, tmp_path):
    spec = array_spec(3)
    cells = spec.cells(array_cells(spark, SF, 16, 3)).withColumn("d1", F.lit(0))
    store = CubeStore(spark, f"file://{tmp_path}/store", spec)
    store.save(cells.groupBy(*spec.names).agg(*[c for m in spec.measures for c in m.merged()]).select(F.lit(0).alias("gid"), *spec.names, *spec.states))
    assert len(list((tmp_path / "store" / "cuboids" / "gid=0").glob("*.parquet"))) > 1  # though all rows share the first dimension


def test_build_is_measured(spark, tmp_path):
    spec = array_spec(3)
    cells = Staging(spark, "m").put(spec.cells(array_cells(spark, SF, 8, 3)), "cells")
    got = metrics.measured_build(spark, lambda: baselines.builtin(cells, spec), f"file://{tmp_path}/cube")
    assert got["rows"] == baselines.builtin(cells, spec).count() and got["bytes"] > 0 and got["files"] > 0 and got["shuffle_bytes"] > 0 and got["seconds"] > 0
