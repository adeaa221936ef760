"""Slow exact methods and simple cuts to compare with."""

from __future__ import annotations

import itertools
from collections.abc import Callable, Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.kernel import Answer, Arrays, driver_rows, place
from ..sources.tables import Scratch

DP_LIMIT = 5_000


def quadratic_dp(index: DataFrame, k: int, limit: int = DP_LIMIT) -> Answer:
    """Dynamic program over (prefix of starts, cuts) as k self-joins of the start values.

    A cell is the best cost of all intervals that start before a start value, with
    so many cuts; the last bucket of a prefix from a cut v on holds the prefix's
    intervals less those over by v.
    """
    scratch = Scratch(index.sparkSession, "dp")
    base = scratch.keep(index.select("v", "started", "here", "finished"))
    n_starts = base.count()
    if n_starts > limit:
        raise ValueError(f"{n_starts} start values; the quadratic program stops at {limit}")
    total = base.agg(F.max(F.col("started") + F.col("here"))).first()[0] or 0
    # prefixes: before each start value, and all; the empty prefix costs nothing
    prefixes = base.select(F.col("v").alias("end_v"), F.col("started").alias("m")).unionByName(base.sparkSession.createDataFrame([(None, total)], "end_v long, m long"))
    best = prefixes.withColumn("cost", F.col("m")).withColumn("cut", F.lit(None).cast("long"))
    tables = [scratch.keep(best)]
    for _ in range(k):
        cuts = base.select("v", "finished").join(tables[-1].select(F.col("end_v").alias("v"), F.col("cost").alias("before")), "v")
        pairs = prefixes.join(cuts, F.col("end_v").isNull() | (F.col("v") < F.col("end_v")))
        step = pairs.select("end_v", "m", F.greatest("before", F.col("m") - F.col("finished")).alias("cost"), F.col("v").alias("cut"))
        whole = prefixes.select("end_v", "m", F.col("m").alias("cost"), F.lit(None).cast("long").alias("cut"))
        least = step.unionByName(whole).groupBy("end_v", "m").agg(F.min(F.struct("cost", "cut")).alias("b"))
        tables.append(scratch.keep(least.select("end_v", "m", "b.cost", "b.cut")))
    cuts, end, cost = [], None, None
    for table in reversed(tables):
        row = table.where(F.col("end_v").eqNullSafe(F.lit(end))).first()
        if row is None:
            break
        cost = row.cost if cost is None else cost
        if row.cut is None:
            break
        cuts.append(row.cut)
        end = row.cut
    return Answer(k, True, int(cost or 0), sorted(cuts))


def dp_arrays(index: Arrays, k: int) -> int:
    """The same program's cost by columns of arrays, for checks."""
    n, s = index.n, len(index)
    if not s:
        return 0
    prefix = np.append(index.started, n)
    cost = prefix.copy()
    for _ in range(k):
        last = prefix[:, None] - index.finished[None, :]
        usable = np.arange(s)[None, :] < np.arange(s + 1)[:, None]
        step = np.where(usable, np.maximum(cost[:s][None, :], last), np.iinfo(np.int64).max)
        cost = np.minimum(prefix, step.min(axis=1))
    return int(cost[-1])


def solve_points_bisect(points: DataFrame | np.ndarray, k: int, max_values: int | None = None) -> Answer:
    """Points only: bisects the target and, for each cut, the sorted points.

    Own reconstruction by its cost class, k log^2 n after sorting.  Of a DataFrame
    the points are counted per value first, and the sorted values with their
    running counts come to the driver.  More than its memory allows are written in
    blocks, of which those are loaded that a search ends in; more than
    ``max_values``, if that is given, are refused.
    """
    if isinstance(points, np.ndarray):
        x, here = np.unique(points, return_counts=True)
    else:
        counted = Scratch(points.sparkSession, "points").keep(points.groupBy("s").agg(F.count(F.lit(1)).alias("n")))
        most, values = max_values if max_values is not None else driver_rows(points.sparkSession), counted.count()
        if values > most and max_values is None:
            return _bisect_blocks(counted, k)
        if values > most:
            raise ValueError(f"more than {most} distinct points; the bisection stops there, solve_leap does not")
        x, here = (c.to_numpy() for c in counted.toArrow().columns)
        order = np.argsort(x)
        x, here = x[order], here[order]
    begun = np.concatenate([[0], np.cumsum(here)])  # points before each value

    def search(place: int) -> tuple[int, int]:
        at = _halved(begun, len(x), place)
        return int(x[at]), int(begun[at])

    return _bisected(search, int(begun[-1]), k)


def _halved(begun: np.ndarray, high: int, place: int) -> int:
    """The value that holds the point of that rank, by plain halving."""
    low = 0
    while high - low > 1:
        middle = (low + high) // 2
        if begun[middle] <= place:
            low = middle
        else:
            high = middle
    return low


def _bisect_blocks(counted: DataFrame, k: int) -> Answer:
    """The same over blocks in storage: ``started`` of a points' index counts the points before each value."""
    from ..plans.walk import BlockStore
    from .index import curves

    none = F.lit(0).cast("long")
    index = curves(counted.select(F.col("s").alias("v"), none.alias("n_start"), none.alias("n_end"), F.col("n").alias("n_point")))
    store = BlockStore.write(index, Scratch(counted.sparkSession, "bisect").path())

    def search(place: int) -> tuple[int, int]:
        block = store.load(_halved(store.first_started, len(store.blocks), place))
        at = _halved(block.started, len(block), place)
        return int(block.v[at]), int(block.started[at])

    return _bisected(search, store.n, k)


def _bisected(search: Callable[[int], tuple[int, int]], n: int, k: int) -> Answer:
    """Bisection of the target; ``search`` gives the value of a point's rank and how many points are before it."""
    probes = 0

    def fill(t: int) -> list[int] | None:
        cuts, begin = [], 0
        while n - begin > t:
            value, before = search(begin + t)  # a value is never split
            if before <= begin or len(cuts) == k:
                return None
            cuts.append(value)
            begin = before
        return cuts

    low, high = 1 if n else 0, n
    while low < high:
        middle = (low + high) // 2
        probes += 1
        low, high = (low, middle) if fill(middle) is not None else (middle + 1, high)
    return Answer(k, True, low, fill(low) or [], probes=probes)


def brute_force(intervals: Sequence[tuple[int, int | None]], k: int) -> int:
    """Least cost over all choices of at most k start values, by the definition; for a dozen intervals."""
    if len(intervals) > 12:
        raise ValueError("brute force stops at twelve intervals")
    starts = sorted({s for s, _ in intervals})
    return min((max(sizes_by_definition(intervals, cuts)) for m in range(min(k, len(starts)) + 1) for cuts in itertools.combinations(starts, m)), default=0)


def sizes_by_definition(intervals: Sequence[tuple[int, int | None]], cuts: Sequence[int]) -> list[int]:
    edges = [-float("inf"), *cuts, float("inf")]
    sizes = []
    for left, right in itertools.pairwise(edges):
        n = 0
        for s, e in intervals:
            end = float("inf") if e is None else e
            n += left <= s < right if s == end else max(s, left) < min(end, right)
        sizes.append(n)
    return sizes


def naive_cuts(intervals: DataFrame, k: int, how: str = "depth") -> list[int]:
    """Cuts at even distances, or at even quantiles of the starts."""
    if how == "width":
        a, b = intervals.agg(F.min("s"), F.max("s")).first()
        return sorted({a + (b - a) * i // (k + 1) for i in range(1, k + 1)})
    wanted = [i / (k + 1) for i in range(1, k + 1)]
    return sorted(set(intervals.agg(F.percentile_approx("s", wanted, 100_000)).first()[0] or []))


def resolve_each_k(index: DataFrame, ks: Sequence[int]) -> list[Answer]:
    """A new solution from scratch for every k, index collected again each time."""
    from ..plans.search import solve_leap

    return [solve_leap(Arrays.of(index), k) for k in ks]


def cost_at(index: DataFrame | Arrays, k: int, t: int) -> Answer:
    return place(Arrays.of(index), k, t)
