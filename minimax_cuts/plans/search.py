"""Exact optimum for one k: bisection of the target, or rounds of concurrent lanes; bounds and brackets of the search."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .kernel import Answer, Arrays, lanes, place


def range_bound(index: DataFrame | Arrays, k: int) -> tuple[int, int]:
    """Least and largest optimum there can be.

    All that is alive across a start value or starts at it shares a bucket; and a
    greedy run at the upper bound advances by at least n / (k + 1) a leap.  Of a
    DataFrame it is one aggregate, a block store has it in its summary.
    """
    if not isinstance(index, (Arrays, DataFrame)):
        return index.range_bound(k)
    if isinstance(index, Arrays):
        n, floor, sigma, here = index.n, int((index.sigma + index.here).max(initial=0)), int(index.sigma.max(initial=0)), int(index.here.max(initial=0))
    else:
        sigma = F.col("started") - F.col("finished")
        r = index.agg(F.max(F.col("started") + F.col("here")).alias("n"), F.max(sigma + F.col("here")).alias("f"), F.max(sigma).alias("s"), F.max("here").alias("h")).first()
        n, floor, sigma, here = (int(x or 0) for x in r)
    if n == 0:
        return 0, 0
    even = -(-n // (k + 1))
    return min(n, max(even, floor)), min(n, even + sigma + here - 1)


def _source(index, max_rows: int | None):
    """Arrays or, where the driver cannot hold them, a block store."""
    from .walk import source_of

    return source_of(index, max_rows)


def probe(index, k: int, t: int, max_rows: int | None = None) -> bool:
    """Whether there is a partition of that cost; no cuts are kept."""
    return probe_lanes(index, k, [t], max_rows=max_rows) is not None


def solve_leap(index, k: int, lo: int | None = None, hi: int | None = None, bound: str = "tight", tester: Callable[[int], bool] | None = None, max_rows: int | None = None) -> Answer:
    """The optimum by bisection over targets.  ``bound='wide'`` starts from 1 .. n.

    The index is a DataFrame, arrays or a block store; a DataFrame of more than
    ``max_rows`` start values is searched block by block.
    """
    index = _source(index, max_rows)
    if not isinstance(index, Arrays):
        from .walk import solve_paged

        return solve_paged(index, k, bound=bound, lo=lo, hi=hi)
    low, high = (1, max(1, index.n)) if bound == "wide" else range_bound(index, k)
    low, high = lo if lo is not None else low, hi if hi is not None else high
    probes = 0
    test = tester or (lambda t: place(index, k, t).feasible)
    while low < high:
        middle = (low + high) // 2
        probes += 1
        if test(middle):
            high = middle
        else:
            low = middle + 1
    answer = place(index, k, low)
    if not answer.feasible:
        raise ValueError(f"no partition of cost {low} with {k} cuts: the upper bound was too small")
    answer.probes = probes
    return answer


def max_lanes(memory_words: int, block_words: int, words_per_lane: int) -> int:
    """Lanes that fit beside two input blocks in the memory."""
    if memory_words < 3 * block_words:
        raise ValueError("memory must hold three blocks")
    return max(1, (memory_words - 2 * block_words) // words_per_lane)


def spread(low: int, high: int, h: int) -> np.ndarray:
    """h targets that divide the range as evenly as can be; all of it but its end, known feasible, if h suffices."""
    if high - low <= h:
        return np.arange(low, high, dtype=np.int64)
    return np.unique(np.array([low + -(-j * (high - low) // (h + 1)) for j in range(1, h + 1)], np.int64))


def probe_lanes(index, k: int, ts: Sequence[int], early_stop: bool = True, max_rows: int | None = None) -> int | None:
    """The smallest feasible target, None if none is."""
    ts, index = np.sort(np.asarray(ts, np.int64)), _source(index, max_rows)
    if not isinstance(index, Arrays):
        from .walk import smallest_feasible

        return smallest_feasible(index, k, ts, early_stop)
    ok = lanes(index, k, ts, early_stop)
    return int(ts[np.argmax(ok)]) if ok.any() else None


def place_on(index, k: int, t: int, visit: Callable[[int], None] | None = None, max_rows: int | None = None) -> Answer:
    """``place`` on any index: in arrays, or block by block with the same answer and visits."""
    index = _source(index, max_rows)
    return place(index, k, t, visit) if isinstance(index, Arrays) else index.place(k, t, visit)


def lanes_on(index, k: int, ts: Sequence[int], early_stop: bool = True, max_rows: int | None = None) -> np.ndarray:
    """``lanes`` on any index."""
    ts, index = np.asarray(ts, np.int64), _source(index, max_rows)
    if not isinstance(index, Arrays):
        from .walk import walk_lanes

        return walk_lanes(index, k, ts, early_stop)[0]
    return lanes(index, k, ts, early_stop)


def probe_lanes_spread(spark: SparkSession, index, k: int, ts: Sequence[int], tasks: int = 8, max_rows: int | None = None) -> int | None:
    """The same with the lanes dealt over tasks, to which arrays are broadcast.

    An index that the driver cannot hold is walked there once for all lanes: tasks
    of their own would each read its blocks.
    """
    index = _source(index, max_rows)
    if not isinstance(index, Arrays):
        return probe_lanes(index, k, ts)
    arrays = spark.sparkContext.broadcast(index)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            mine = np.sort(batch.column(0).to_numpy())
            ok = lanes(arrays.value, k, mine)
            yield pa.RecordBatch.from_arrays([pa.array(mine[ok])], names=["t"])

    rows = spark.createDataFrame([(int(t),) for t in ts], "t long").repartition(tasks)
    return rows.mapInArrow(run, "t long").agg(F.min("t")).first()[0]


def shrink_range(tester: Callable[[np.ndarray], int | None], low: int, high: int, h: int, trace: list | None = None) -> tuple[int, int]:
    """The optimum and the rounds, by lanes over a range whose end is feasible."""
    rounds = 0
    while low < high:
        ts = spread(low, high, h)
        found = tester(ts)
        rounds += 1
        if found is None:
            new = int(ts[-1]) + 1, high
        else:
            before = ts[ts < found]
            new = int(before[-1]) + 1 if len(before) else low, int(found)
        if trace is not None:
            trace.append({"round": rounds, "low": low, "high": high, "targets": ts.tolist(), "found": found, "new_low": new[0], "new_high": new[1]})
        low, high = new
    return low, rounds


def solve_lanes(index, k: int, h: int = 5, bound: str = "tight", trace: list | None = None, max_rows: int | None = None) -> Answer:
    """The optimum by rounds of h concurrent lanes, then one placement; as ``solve_leap``, by blocks where the index is large."""
    index = _source(index, max_rows)
    if not isinstance(index, Arrays):
        from .walk import solve_walk

        return solve_walk(index, k, h, "wide" if bound == "wide" else "bracket", trace=trace)
    low, high = (1, max(1, index.n)) if bound == "wide" else range_bound(index, k)
    best, rounds = shrink_range(lambda ts: probe_lanes(index, k, ts), low, high, h, trace)
    answer = place(index, k, best)
    answer.rounds = rounds
    return answer


def snap_cuts(cuts: Sequence[int], index: DataFrame | Arrays) -> list[int]:
    """Cuts moved on to the next start value, those past the last one dropped: a cost no higher."""
    index = Arrays.of(index)
    at = np.searchsorted(index.v, np.asarray(list(cuts), np.int64), side="left")
    return [int(index.v[i]) for i in np.unique(at) if i < len(index)]


def solve_coarse(index, k: int, width: int, max_rows: int | None = None) -> tuple[Answer, int, int]:
    """The best partition with cuts at every ``width``-th start value only, and a range that holds the optimum."""
    index = _source(index, max_rows)
    if not isinstance(index, Arrays):
        coarse, grow = index.coarse(width)
        answer = solve_leap(coarse, k, bound="wide", max_rows=max_rows)
        low, high = index.range_bound(k)
        return answer, max(low, answer.cost - grow), min(high, answer.cost)
    if not len(index):
        return place(index, k, 0), 0, 0
    part = np.arange(0, len(index), width)
    coarse = Arrays(index.v[part], index.started[part], np.diff(np.append(index.started[part], index.n)), index.finished[part])
    answer = solve_leap(coarse, k, lo=1, hi=index.n)
    ends = np.append(part[1:], len(index)) - 1
    grow_c = int((np.append(index.started, index.n)[ends + 1] - index.started[part]).max())
    grow_e = int((np.append(index.finished, index.n)[ends + 1] - index.finished[part]).max())
    low, high = range_bound(index, k)
    return answer, max(low, answer.cost - min(grow_c, grow_e)), min(high, answer.cost)


def answer_rows(spark: SparkSession, answer: Answer) -> DataFrame:
    """``pos, v, size``: the cuts with the bucket that ends there; the last bucket has no cut."""
    rows = list(zip(range(1, len(answer.sizes) + 1), [*answer.cuts, None], answer.sizes, strict=True))
    return spark.createDataFrame(rows, "pos int, v long, size long")


def optimum_lower_bound(n: int, k: int) -> int:
    return math.ceil(n / (k + 1))
