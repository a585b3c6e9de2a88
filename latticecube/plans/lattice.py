"""The lattice of cuboids and spanning trees over it.

A cuboid is its `gid`, the number that SQL's grouping_id gives it: dimension i of n (from 0, in tree order) has bit
n-1-i, and a set bit means that the dimension is aggregated away. In the aggregation tree a cuboid comes from the one
with its lowest set bit cleared, so visiting gids in increasing order is the right-to-left depth-first walk.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass, field, replace
from functools import cached_property
from itertools import permutations
from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Most dimensions of a complete cube; the driver holds 2^n small numbers.
MOST_DIMS = 20


def bit(axis: int, n: int) -> int:
    return 1 << (n - 1 - axis)


def kept(gid: int, n: int) -> list[int]:
    """Axes that a cuboid still has."""
    return [i for i in range(n) if not gid & bit(i, n)]


def size(gid: int, sizes: Sequence[int]) -> int:
    """Elements of a dense cuboid."""
    return prod(sizes[i] for i in kept(gid, len(sizes)))


def cuboids(n: int) -> range:
    if not 0 < n <= MOST_DIMS:
        raise ValueError(f"1 to {MOST_DIMS} dimensions are planned as a whole")
    return range(1 << n)


def lowest(gid: int) -> int:
    return gid & -gid


def parent(gid: int) -> int:
    """Parent in the aggregation tree."""
    return gid & (gid - 1)


def children(gid: int, n: int) -> list[int]:
    """Children in the aggregation tree, the rightmost (lowest gid) first."""
    return [gid | 1 << b for b in range(n) if not gid or 1 << b < lowest(gid)]


def dropped_axis(gid: int, above: int, n: int) -> int:
    """The axis that is aggregated on the way from `above` to `gid`."""
    return n - (gid ^ above).bit_length()


def release_after(gid: int) -> int:
    """The last cuboid below `gid` in the walk; once it has been visited, `gid` can go."""
    return gid | (lowest(gid) - 1)


def edges(n: int) -> list[tuple[int, int, int]]:
    """(parent, child, axis) of the whole lattice."""
    return [(g, g | bit(i, n), i) for g in cuboids(n) for i in range(n) if not g & bit(i, n)]


def aggregation_tree(n: int) -> dict[int, int]:
    """child gid -> parent gid."""
    return {g: parent(g) for g in cuboids(n) if g}


def prefix_tree(n: int) -> dict[int, int]:
    """The complement: nodes are the sets of kept axes' bits, a child adds an axis above all that are there.

    Sets are written with axis i as bit i. The node {x} of this tree stands where the aggregation tree drops {x}.
    """
    return {s: s & ~(1 << (s.bit_length() - 1)) for s in cuboids(n) if s}


def minimal_parent_tree(rows: Sequence[int] | dict[int, int], n: int | None = None) -> dict[int, int]:
    """Each cuboid from its smallest parent: by sizes of the dimensions, or by measured rows of each gid."""
    if not isinstance(rows, dict):
        n, rows = len(rows), {g: size(g, rows) for g in cuboids(len(rows))}
    ups = {g: [g & ~bit(i, n) for i in range(n) if g & bit(i, n)] for g in cuboids(n) if g}
    return {g: min(p, key=lambda x: (rows[x], x)) for g, p in ups.items()}


def any_parent_tree(n: int) -> dict[int, int]:
    """A careless spanning tree: always undo the first dropped axis."""
    return {g: g & ~(1 << (g.bit_length() - 1)) for g in cuboids(n) if g}


def all_orders(sizes: Sequence[int]) -> list[tuple[int, ...]]:
    """Every order of the axes; each gives one aggregation tree. At most 8 axes."""
    if len(sizes) > 8:
        raise ValueError("at most 8 dimensions are ordered by exhaustion")
    return list(permutations(range(len(sizes))))


@dataclass(frozen=True)
class CubePlan:
    """Which cuboid comes from which, over dimensions in tree order."""

    dims: tuple[str, ...]
    sizes: tuple[int, ...]
    parents: dict[int, int] = field(hash=False)
    targets: frozenset[int] | None = None

    @property
    def n(self) -> int:
        return len(self.dims)

    @cached_property
    def _below(self) -> dict[int, list[int]]:
        below: dict[int, list[int]] = {}
        for c in sorted(self.parents):
            below.setdefault(self.parents[c], []).append(c)
        return below

    def children(self, gid: int) -> list[int]:
        return list(self._below.get(gid, ()))

    @cached_property
    def levels(self) -> list[int]:
        """Numbers of dropped dimensions that occur, without the root's."""
        return sorted({c.bit_count() for c in self.parents})

    @cached_property
    def by_bits(self) -> bool:
        """Is this a whole aggregation tree, whose edges follow from the bits of a gid?"""
        return len(self.parents) == (1 << self.n) - 1 and all(p == parent(c) for c, p in self.parents.items())

    def below(self, gid: int) -> CubePlan:
        """The part of the tree under one cuboid, with it and what leads to it."""
        need, todo = {gid}, [gid]
        while todo:
            more = self._below.get(todo.pop(), ())
            need.update(more)
            todo += more
        return self.restrict(need)

    def walk(self) -> list[int]:
        """Cuboids below the root, depth first, lower gids first: for an aggregation tree, increasing gids."""
        out: list[int] = []
        stack = self.children(0)[::-1]
        while stack:
            g = stack.pop()
            out.append(g)
            stack += self.children(g)[::-1]
        return out

    def wanted(self, gid: int) -> bool:
        return self.targets is None or gid in self.targets

    def restrict(self, targets: Iterable[int]) -> CubePlan:
        """A partial cube: the targets and the ancestors that they need."""
        targets = frozenset(targets)
        need: set[int] = set()
        for g in targets:
            while g and g not in need:
                need.add(g)
                g = self.parents[g]
        return replace(self, parents={c: p for c, p in self.parents.items() if c in need}, targets=targets)

    def declared(self, names: Sequence[str]) -> dict[int, int]:
        """gid in tree order -> gid over the same dimensions as declared in `names`."""
        place = [list(names).index(d) for d in self.dims]
        return {g: sum(bit(place[i], self.n) for i in range(self.n) if g & bit(i, self.n)) for g in cuboids(self.n)}

    def explain(self, cuts: Sequence[int] | None = None) -> str:
        """The plan in words: order, bound and, with cuts, the volume of each edge."""
        from . import cost

        lines = [f"order {', '.join(f'{d}({s})' for d, s in zip(self.dims, self.sizes, strict=True))}", f"memory bound {cost.memory_bound(self.sizes)} elements", f"updates {cost.tree_cost(self.sizes, self.parents)}"]
        for g in self.walk():
            moved = "" if cuts is None else f", moves {cost.edge_volume(self.sizes, cuts, g, self.parents[g])}"
            lines.append(f"  {g:0{self.n}b} from {self.parents[g]:0{self.n}b}: {size(g, self.sizes)} elements{moved}")
        return "\n".join(lines)


def plan(dims: Sequence[str], sizes: Sequence[int], order: str | Sequence[str] = "descending", tree: str = "aggregation", rows: dict[int, int] | None = None, targets: Iterable[int] | None = None) -> CubePlan:
    """A plan over named dimensions. tree: aggregation, minimal_parent, observed (needs `rows` by gid) or any."""
    if len(dims) != len(set(dims)) or len(dims) != len(sizes) or min(sizes, default=0) < 1:
        raise ValueError("distinct dimensions with sizes of at least 1 are wanted")
    by = dict(zip(dims, sizes, strict=True))
    names = sorted(dims, key=lambda d: (-by[d], list(dims).index(d))) if order == "descending" else list(dims) if order == "given" else list(order)
    shape = tuple(by[d] for d in names)
    n = len(shape)
    parents = {"aggregation": lambda: aggregation_tree(n), "minimal_parent": lambda: minimal_parent_tree(shape), "observed": lambda: minimal_parent_tree(rows or {}, n), "any": lambda: any_parent_tree(n)}[tree]()
    made = CubePlan(tuple(names), shape, parents)
    return made if targets is None else made.restrict(targets)


# --------------------------------------------------------------------------- as DataFrames
def cuboids_df(spark: SparkSession, n: int) -> DataFrame:
    """(gid, level, dims): all cuboids with the number of dropped and kept dimensions."""
    return spark.range(1 << n).select(F.col("id").cast("int").alias("gid"), F.bit_count("id").cast("int").alias("level"), (F.lit(n) - F.bit_count("id")).cast("int").alias("dims"))


def cuboid_counts_df(spark: SparkSession, n: int) -> DataFrame:
    return cuboids_df(spark, n).groupBy("dims").agg(F.count(F.lit(1)).alias("cuboids"))


def edges_df(spark: SparkSession, n: int) -> DataFrame:
    """(parent_gid, child_gid, axis) of the lattice; axes from 0."""
    each = cuboids_df(spark, n).select("gid", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("axis"))
    mask = F.expr(f"shiftleft(1, {n - 1} - axis)")
    return each.where(F.col("gid").bitwiseAND(mask) == 0).select(F.col("gid").alias("parent_gid"), F.col("gid").bitwiseOR(mask).alias("child_gid"), F.col("axis").cast("int").alias("axis"))


def tree_df(spark: SparkSession, n: int) -> DataFrame:
    """(gid, parent_gid, axis, release_after, leaf) of the aggregation tree."""
    low = F.col("gid").bitwiseAND(-F.col("gid"))
    return cuboids_df(spark, n).where("gid > 0").select(
        "gid", F.col("gid").bitwiseAND(F.col("gid") - 1).alias("parent_gid"), (F.lit(n - 1) - F.log2(low.cast("double")).cast("int")).cast("int").alias("axis"),
        F.col("gid").bitwiseOR(low - 1).alias("release_after"), (F.col("gid") % 2 == 1).alias("leaf"),
    )


def prefix_df(spark: SparkSession, n: int) -> DataFrame:
    """(node, parent_node, added) of the prefix tree; element i of a set is bit i, elements from 0."""
    top = F.floor(F.log2(F.col("gid").cast("double"))).cast("int")
    return cuboids_df(spark, n).where("gid > 0").select(F.col("gid").alias("node"), (F.col("gid") - F.pow(F.lit(2.0), top).cast("int")).cast("int").alias("parent_node"), top.alias("added"))
