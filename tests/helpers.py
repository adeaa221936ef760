"""Interval sets and an index built straight from the definition, for property tests."""

import numpy as np

from minimax_cuts.plans.kernel import Arrays

FAR = float("inf")
#: Nine intervals of three objects, start order.
NINE = [(1, 4), (2, 5), (3, 9), (7, 10), (11, 13), (11, 14), (15, 19), (18, 20), (21, 23)]


def arrays(intervals) -> Arrays:
    starts = sorted({s for s, _ in intervals})
    over = lambda s, e, v: (s < v) if s == e else (e is not None and e <= v)
    rows = [(v, sum(s < v for s, _ in intervals), sum(s == v for s, _ in intervals), sum(over(s, e, v) for s, e in intervals)) for v in starts]
    columns = np.array(rows, np.int64).reshape(-1, 4).T
    return Arrays(*(np.ascontiguousarray(c) for c in columns))


def frame(spark, intervals):
    return spark.createDataFrame([(i, s, e) for i, (s, e) in enumerate(intervals)], "obj long, s long, e long")
