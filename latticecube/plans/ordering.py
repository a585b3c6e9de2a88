"""Orders of the dimensions."""

from __future__ import annotations

from collections.abc import Sequence

from . import cost, lattice, partition


def descending(sizes: Sequence[int]) -> tuple[int, ...]:
    """Axes by descending size (ties: as given): least volume with cuts chosen to suit, and minimal parents."""
    return tuple(sorted(range(len(sizes)), key=lambda i: (-sizes[i], i)))


def ordered(sizes: Sequence[int], order: Sequence[int]) -> tuple[int, ...]:
    return tuple(sizes[i] for i in order)


def best(sizes: Sequence[int], cuts: Sequence[int] | None = None) -> tuple[int, ...]:
    """The best order: by size if cuts are free; if each axis' cuts are fixed, by number of cuts, then by size."""
    if cuts is None:
        return descending(sizes)
    return tuple(sorted(range(len(sizes)), key=lambda i: (-cuts[i], -sizes[i], i)))


def exhaustive(sizes: Sequence[int], cuts: Sequence[int] | None = None, p: int | None = None) -> list[tuple[tuple[int, ...], int, tuple[int, ...]]]:
    """(order, volume, cuts in that order) of all n! orders, the least volume first.

    With `cuts` each axis keeps its own; else p cuts are chosen greedily for each order.
    """
    out = []
    for order in lattice.all_orders(sizes):
        shape = ordered(sizes, order)
        mine = tuple(cuts[i] for i in order) if cuts is not None else partition.greedy_cuts(shape, p or 0)
        out.append((order, cost.total_volume(shape, mine), mine))
    return sorted(out, key=lambda x: (x[1], x[0]))


def uses_minimal_parents(sizes: Sequence[int], parents: dict[int, int] | None = None) -> bool:
    """Does the tree (by default the aggregation tree of these sizes in order) take each cuboid from a smallest parent?"""
    n = len(sizes)
    parents = lattice.aggregation_tree(n) if parents is None else parents
    least = lattice.minimal_parent_tree(sizes)
    return all(lattice.size(parents[g], sizes) == lattice.size(least[g], sizes) for g in parents)
