import math
import random
from fractions import Fraction
from math import comb, prod

import pytest

from latticecube.operators import tiling
from latticecube.plans import cost, lattice, ordering, partition

R = random.Random(11)


def shapes(k, n=(2, 5), s=(2, 20)):
    return [tuple(R.randint(*s) for _ in range(R.randint(*n))) for _ in range(k)]


def test_cuboids_and_edges():
    for n in range(1, 7):
        assert len(list(lattice.cuboids(n))) == 2**n
        assert len(lattice.edges(n)) == n * 2 ** (n - 1)
        for m in range(n + 1):
            assert sum(g.bit_count() == n - m for g in lattice.cuboids(n)) == comb(n, m)


def test_aggregation_tree_is_complement_of_prefix_tree():
    for n in range(1, 7):
        tree = lattice.aggregation_tree(n)
        # element i of a prefix-tree set is axis i, which the cuboid has dropped
        as_gid = lambda s: sum(lattice.bit(i, n) for i in range(n) if s >> i & 1)
        assert tree == {as_gid(s): as_gid(p) for s, p in lattice.prefix_tree(n).items()}
        assert {(p, c) for c, p in tree.items()} <= {(a, b) for a, b, _ in lattice.edges(n)}
        assert all(sorted(lattice.children(p, n)) == sorted(c for c in tree if tree[c] == p) for p in lattice.cuboids(n))


def test_walk_is_increasing_and_release_is_last_descendant():
    p = lattice.plan(list("abcd"), [9, 7, 5, 3])
    assert p.walk() == list(range(1, 16))
    for g in p.walk():
        below = {g}
        for x in p.walk():
            if p.parents[x] in below:
                below.add(x)
        assert lattice.release_after(g) == max(below)


def test_worked_three_dimensional_example():
    p = lattice.plan(["C", "B", "A"], [4, 3, 2], order="given")
    assert cost.memory_bound((4, 3, 2)) == 26
    assert cost.peak_cells(cost.live_trace(p)) == 26
    assert cost.peak_cells(cost.live_trace(p, "ltr")) == 32


def test_peak_equals_bound_and_wrong_direction_exceeds_it():
    for s in shapes(60):
        p = lattice.plan([f"d{i}" for i in range(len(s))], s, order="given")
        assert cost.peak_cells(cost.live_trace(p)) == cost.memory_bound(s) == cost.memory_lower_bound(s)
        assert cost.peak_cells(cost.live_trace(p, "ltr")) > cost.memory_bound(s)


def test_per_block_bound():
    assert cost.memory_bound_per_block((8, 8, 8), (1, 1, 1)) == 48
    for _ in range(40):
        n = R.randint(2, 5)
        c = tuple(R.randint(0, 2) for _ in range(n))
        s = tuple((1 << k) * R.randint(1, 4) for k in c)
        p = lattice.plan([f"d{i}" for i in range(n)], s, order="given")
        assert cost.peak_cells(cost.live_trace(p, cuts=c)) == cost.memory_bound_per_block(s, c)
    with pytest.raises(cost.CutTooFine):
        cost.memory_bound_per_block((4, 2), (1, 2))


def test_total_volume_is_sum_of_edges():
    for s in shapes(60):
        c = tuple(R.randint(0, 3) for _ in s)
        assert cost.total_volume(s, c) == sum(cost.edge_volume(s, c, g) for g in lattice.cuboids(len(s)) if g) == sum(cost.level_volume(s, c).values())
    assert cost.total_volume((64,) * 4, (1, 1, 1, 0)) == 798784
    assert cost.total_volume((64,) * 4, (0, 1, 1, 1)) == 811265
    assert [cost.total_volume((128,) * 4, c) for c in partition.OPTIONS_P4.values()] == [8487425, 10683651, 12830211, 17156871, 32200335]
    assert cost.lead_receive((8, 8, 8), (1, 1, 1), 0b001) == 16


def test_reported_ranking_of_options():
    for side, n in ((64, 4), (128, 4), (16, 6), (8, 8), (32, 6), (256, 4)):
        v = {k: cost.total_volume((side,) * n, c) for k, c in partition.named_options(n, 3).items()}
        assert v["3d"] < v["2d"] < v["1d"]


def test_descending_order_with_free_cuts_and_fixed_cuts():
    for s in shapes(25, (2, 4)):
        p = R.randint(1, 4)
        best = ordering.exhaustive(s, p=p)[0][1]
        shape = ordering.ordered(s, ordering.descending(s))
        assert cost.total_volume(shape, partition.greedy_cuts(shape, p)) == best
        c = tuple(R.randint(0, 3) for _ in s)
        o = ordering.best(s, c)
        assert cost.total_volume(ordering.ordered(s, o), tuple(c[i] for i in o)) == ordering.exhaustive(s, cuts=c)[0][1]
    assert [x[1] for x in ordering.exhaustive((38, 6), cuts=(0, 1))] == [38, 39]


def test_minimal_parents_exactly_for_descending_sizes():
    for s in shapes(25, (2, 4), (2, 9)):
        for o in lattice.all_orders(s):
            t = ordering.ordered(s, o)
            assert ordering.uses_minimal_parents(t) == (list(t) == sorted(t, reverse=True))


def test_greedy_cuts_are_optimal_and_balanced():
    for s in shapes(60):
        p = R.randint(0, 6)
        c = partition.greedy_cuts(s, p)
        assert sum(c) == p and cost.total_volume(s, c) == min(cost.total_volume(s, x) for x in partition.all_cuts(len(s), p))
        s = tuple(sorted(s, reverse=True))
        c = partition.greedy_cuts(s, p)
        assert partition.balance_gap(s, c) <= 1 + 1e-9
        assert all(c[i] >= 1 for i in range(partition.split_point(c)))
    assert partition.greedy_cuts((64,) * 4, 3) == (1, 1, 1, 0)
    assert [len(partition.all_cuts(*x)) for x in ((4, 3), (4, 4), (6, 3))] == [20, 35, 56]
    with pytest.raises(cost.CutTooFine):
        partition.greedy_cuts((2, 2), 3, cap=True)
    assert partition.greedy_cuts((2, 9), 3, cap=True) == (1, 2)


def test_moving_cuts_to_earlier_axes_never_hurts_after_the_split():
    for s in shapes(40):
        s = tuple(sorted(s, reverse=True))
        c = list(partition.greedy_cuts(s, 4))
        k = partition.split_point(c)
        for i in range(k):
            for j in range(k, len(s)):
                d = c.copy()
                d[i], d[j] = d[i] - 1, d[j] + 1
                assert cost.total_volume(s, d) >= cost.total_volume(s, c)


def test_first_level_share_and_costs():
    assert [round(cost.first_level_share((s,) * 4), 3) for s in (16, 64, 128, 256)] == [0.911, 0.977, 0.988, 0.994]
    assert cost.tree_cost((4, 3, 2)) == 94
    assert cost.node_cost((4, 3, 2), 0b001, nnz=5) == 5
    assert 0 < cost.comm_comp_ratio((64,) * 4, (1, 1, 1, 0)) < cost.comm_comp_ratio((64,) * 4, (1, 1, 1, 0), nnz=64**4 // 20)
    assert cost.weights((4, 2)) == [Fraction(1, 4), Fraction(5, 8)]


def test_sparse_model_reverses_the_ranking():
    d = [cost.volume((16,) * 4, c) for c in ((1, 1, 1, 0), (2, 1, 0, 0), (3, 0, 0, 0))]
    s = [cost.volume((16,) * 4, c, "sparse", 0.05) for c in ((1, 1, 1, 0), (2, 1, 0, 0), (3, 0, 0, 0))]
    assert d == sorted(d) and s == sorted(s, reverse=True)
    for goal, c in ((13061, (1, 1, 1, 0)), (16328, (2, 1, 0, 0)), (24135, (3, 0, 0, 0))):
        assert abs(cost.volume((16,) * 4, c, "sparse", 0.599) / goal - 1) < 0.004


def test_partial_plan_has_needed_ancestors():
    p = lattice.plan(list("abcd"), [9, 7, 5, 3]).restrict([0b1011])
    assert p.walk() == [0b1000, 0b1010, 0b1011]
    assert not p.wanted(0b1000) and p.wanted(0b1011)


def test_declared_gids():
    p = lattice.plan(["a", "b", "c"], [2, 9, 5])
    assert p.dims == ("b", "c", "a")
    assert p.declared(["a", "b", "c"])[0b100] == 0b010
    assert "memory bound" in p.explain((1, 1, 1))


def test_bad_plans():
    for names, sizes in ((["a", "a"], [2, 2]), (["a"], [0]), (["a"], [1, 2])):
        with pytest.raises(ValueError):
            lattice.plan(names, sizes)
    with pytest.raises(ValueError):
        lattice.cuboids(21)


def test_tile_io_matches_closed_form():
    totals = {(2, 2, 2): (19, 38), (1, 2, 2, 1): (10, 42), (2, 2, 1, 1): (5, 37), (1, 1, 2, 2): (20, 52), (4, 1, 1, 1): (3, 39), (1, 1, 1, 4): (24, 60)}
    for t, (reads, writes) in totals.items():
        n = len(t)
        p, g = lattice.plan([f"d{i}" for i in range(n)], [8] * n, order="given"), tiling.TileGrid((8,) * n, t)
        trace = tiling.io_trace(p, g)
        assert trace == tiling.io_bound(p, g)
        assert (sum(x.reads for x in trace), sum(x.writes for x in trace)) == (reads, writes)
        assert tiling.reread_cells(p, g) == prod([8] * n) * sum(w * (k - 1) for w, k in zip(cost.weights((8,) * n), t, strict=True))


def test_tile_worked_example_and_choice():
    # tree order D4, D3, D2, D1 with two tiles along D3 and D4
    p, g = lattice.plan(["D4", "D3", "D2", "D1"], [8] * 4, order="given"), tiling.TileGrid((8,) * 4, (2, 2, 1, 1))
    assert [tiling.inherited_tiles(p, g, x) for x in (0b0001, 0b0010, 0b0100, 0b1000)] == [4, 4, 2, 2]
    grid = tiling.choose_tiles((16, 8, 4), 100)
    assert tiling.first_level_of_tile(grid) <= 100
    with pytest.raises(cost.CutTooFine):
        tiling.choose_tiles((2, 2), 1)
    with pytest.raises(cost.CutTooFine):
        tiling.TileGrid((2, 2), (3, 1))


def test_status_never_passes_its_phases():
    p, g = lattice.plan(["a", "b"], [4, 4], order="given"), tiling.TileGrid((4, 4), (2, 1))
    s = tiling.Status(g, p.parents)
    assert not s.update(0b10, (0, 0)) and s.update(0b10, (0, 0))
    with pytest.raises(RuntimeError):
        s.update(0b10, (0, 0))


# --------------------------------------------------------------------------- larger plans, buffers, plain tiling
def test_planning_sixteen_dimensions_is_quick():
    import time

    began = time.perf_counter()
    plan = lattice.plan([f"d{i}" for i in range(16)], [4] * 16)
    assert plan.by_bits and len(plan.walk()) == (1 << 16) - 1 and plan.levels == list(range(1, 17))
    assert sum(len(plan.children(g)) for g in range(1 << 16)) == (1 << 16) - 1
    assert time.perf_counter() - began < 5


def test_children_follow_the_tree():
    for n in (1, 3, 5):
        plan = lattice.plan([f"d{i}" for i in range(n)], [2] * n)
        assert all(plan.children(g) == lattice.children(g, n) for g in range(1 << n))
    part = lattice.plan(["a", "b", "c"], [4, 3, 2]).restrict([6])
    assert not part.by_bits and part.children(0) == [4] and part.children(4) == [6]
    assert sorted(lattice.plan(["a", "b", "c"], [4, 3, 2]).below(4).parents) == [4, 5, 6, 7]


def test_walks_without_the_bound_need_more_tiles():
    plan = lattice.plan(["a", "b", "c"], [32, 16, 8])
    more = 0
    for budget in (912, 700, 500, 300, 200, 100):
        bounded, plain = tiling.fewest_tiles(plan, budget), tiling.fewest_tiles(plan, budget, "ltr")
        assert tiling.need(plan, [-(-s // t) for s, t in zip(plan.sizes, bounded.tiles, strict=True)]) <= budget
        assert plain.count() >= bounded.count()
        more += plain.count() > bounded.count()
    assert more and tiling.need(plan, plan.sizes) == cost.memory_bound(plan.sizes) < tiling.need(plan, plan.sizes, "ltr")


def test_per_block_trace_stays_within_the_bound_of_a_block():
    plan = lattice.plan(["a", "b", "c", "d"], [16, 8, 8, 4], order="given")
    for cuts in ((1, 1, 1, 0), (3, 0, 0, 0), (0, 0, 1, 2)):
        assert cost.peak_cells(cost.live_trace(plan, cuts=cuts)) == cost.memory_bound_per_block(plan.sizes, cuts) == cost.memory_lower_bound_per_block(plan.sizes, cuts)


def test_objective_and_single_axis_volume():
    for sizes in ((8, 8, 8), (16, 8, 2)):
        for cuts in partition.all_cuts(3, 3):
            assert cost.total_volume(sizes, cuts) == math.prod(sizes) * (partition.objective(sizes, cuts) - sum(partition.weights(sizes)))
        for axis in range(3):
            once = tuple(int(i == axis) for i in range(3))
            assert cost.level_volume(sizes, once)[1] == cost.single_axis_volume(sizes, axis)


def test_capped_greedy_cuts():
    assert partition.greedy_cuts((8, 2, 2), 4, cap=True) == (3, 1, 0) and max(partition.greedy_cuts((4,) * 3, 6, cap=True)) == 2
    with pytest.raises(cost.CutTooFine):
        partition.greedy_cuts((2, 2), 3, cap=True)


def test_sparse_first_level_cost():
    assert cost.tree_cost((8,) * 4, nnz=100) == cost.tree_cost((8,) * 4) - 4 * (8**4 - 100)
