"""How often to halve each dimension, so that partial results travel least."""

from __future__ import annotations

import heapq
from collections.abc import Sequence
from fractions import Fraction
from itertools import combinations
from math import log2, prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import cost


def weights(sizes: Sequence[int]) -> list[Fraction]:
    return cost.weights(sizes)


def objective(sizes: Sequence[int], cuts: Sequence[int]) -> Fraction:
    """The part of the volume that depends on the cuts, as a share of the input."""
    return sum((w * (1 << c) for w, c in zip(weights(sizes), cuts, strict=True)), Fraction(0))


def greedy_cuts(sizes: Sequence[int], p: int, cap: bool = False) -> tuple[int, ...]:
    """Give p halvings, each to the axis where it costs least just then (ties: the first axis).

    With `cap` no axis is cut into more ranges than it has values; raises CutTooFine if 2^p ranges can't be had so.
    """
    heap = [(w, i) for i, w in enumerate(weights(sizes))]
    heapq.heapify(heap)
    cuts = [0] * len(sizes)
    while p:
        if not heap:
            raise cost.CutTooFine("more blocks than the sizes allow")
        w, i = heapq.heappop(heap)
        if cap and 2 << cuts[i] > sizes[i]:
            continue
        cuts[i] += 1
        p -= 1
        heapq.heappush(heap, (2 * w, i))
    return tuple(cuts)


def all_cuts(n: int, p: int) -> list[tuple[int, ...]]:
    """All vectors of n counts with sum p: C(n+p-1, n-1) of them."""
    out = []
    for bars in combinations(range(n + p - 1), n - 1):
        edges = (-1, *bars, n + p - 1)
        out.append(tuple(b - a - 1 for a, b in zip(edges, edges[1:], strict=False)))
    return out


def best_cuts(sizes: Sequence[int], p: int) -> tuple[int, ...]:
    """By exhaustion: least volume, ties to the vector that cuts earlier axes more."""
    return min(all_cuts(len(sizes), p), key=lambda c: (cost.total_volume(sizes, c), tuple(-x for x in c)))


def named_options(n: int, p: int) -> dict[str, tuple[int, ...]]:
    """Cuts along the last 1, 2, ... axes, spread as evenly as can be, named by the number of axes cut."""
    out = {}
    for k in range(1, min(n, p) + 1):
        share, more = divmod(p, k)
        out[f"{k}d"] = (0,) * (n - k) + (share,) * (k - more) + (share + 1,) * more
    return out


#: The five cut options of the experiment with 16 blocks of a four-dimensional array.
OPTIONS_P4 = {"opt1": (1, 1, 1, 1), "opt2": (0, 1, 1, 2), "opt3": (0, 0, 2, 2), "opt4": (0, 0, 1, 3), "opt5": (0, 0, 0, 4)}


def split_point(cuts: Sequence[int]) -> int:
    """Number of leading axes up to the last one that is cut."""
    return max((i + 1 for i, c in enumerate(cuts) if c), default=0)


def balance_gap(sizes: Sequence[int], cuts: Sequence[int]) -> float:
    """Largest difference of cuts + log2(weight) among axes before the split point; at most 1 if the cuts are best."""
    level = [c + log2(w) for c, w in zip(cuts, weights(sizes), strict=True)][: split_point(cuts)]
    return max(level) - min(level) if level else 0.0


def options_df(spark: SparkSession, sizes: Sequence[int], p: int) -> DataFrame:
    """(cuts, volume) of every vector with sum p, enumerated and priced in Spark: for p and n beyond the driver's patience."""
    n = len(sizes)
    df = spark.range(1).select(F.array().cast("array<int>").alias("cuts"), F.lit(p).alias("left"))
    for _ in range(n - 1):
        df = df.select("cuts", "left", F.explode(F.sequence(F.lit(0), F.col("left"))).alias("c")).select(F.concat("cuts", F.array("c")).alias("cuts"), (F.col("left") - F.col("c")).alias("left"))
    df = df.select(F.concat("cuts", F.array("left")).alias("cuts"))
    whole = prod(sizes)
    parts = []
    for i, w in enumerate(weights(sizes)):
        scaled = w * whole * prod(sizes)  # an integer after scaling by the product of the sizes
        parts.append(F.lit(int(scaled)).cast("decimal(38,0)") * (F.call_function("shiftleft", F.lit(1).cast("long"), F.col("cuts")[i].cast("int")) - 1))
    total = parts[0]
    for x in parts[1:]:
        total = total + x
    return df.select(F.array_join(F.transform("cuts", lambda c: c.cast("string")), ",").alias("cuts"), (total / F.lit(prod(sizes))).cast("long").alias("volume"))
