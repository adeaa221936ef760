"""Build once, ask for any k."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame

from .kernel import Answer, Arrays, cuts_needed, place
from .search import range_bound, solve_lanes, solve_leap
from .tree import CountTree, solve_tree
from .walk import BlockStore, solve_paged, solve_walk, source_of


class QueryableCuts:
    """An index, a block store or a count tree that answers for any k.

    ``method``: ``leap`` or ``lanes`` on an index in arrays, ``paged`` or ``walk`` on
    a block store, ``tree`` on a count tree.  An index of more than ``max_rows``
    start values becomes a block store.
    """

    def __init__(self, source: DataFrame | Arrays | BlockStore | CountTree, method: str | None = None, h: int = 5, max_rows: int | None = None):
        self.h = h
        if isinstance(source, DataFrame):
            source = source_of(source, max_rows)
            method = {"leap": "paged", "lanes": "walk"}.get(method, method) if isinstance(source, BlockStore) else method
        if isinstance(source, BlockStore):
            self.source, self.method = source, method or "walk"
        elif isinstance(source, CountTree):
            self.source, self.method = source, method or "tree"
        else:
            self.source, self.method = source, method or "leap"
        self.probes = 0
        self._needed: dict[int, int | None] = {}

    def answer(self, k: int) -> Answer:
        s = self.source
        return {"leap": lambda: solve_leap(s, k), "lanes": lambda: solve_lanes(s, k, self.h), "paged": lambda: solve_paged(s, k), "walk": lambda: solve_walk(s, k, self.h), "tree": lambda: solve_tree(s, k)}[self.method]()

    def curve(self, ks: Sequence[int]) -> list[Answer]:
        """Answers for many k.  A greedy run at a target uses the fewest cuts there can be, so each probe bounds every k."""
        if isinstance(self.source, BlockStore):
            found, least = {}, 0
            for k in sorted(set(ks), reverse=True):  # more cuts never cost more
                found[k] = solve_walk(self.source, k, self.h, at_least=least)
                least = found[k].cost
            return [found[k] for k in ks]
        if not isinstance(self.source, Arrays):
            return [self.answer(k) for k in ks]
        out = {}
        for k in sorted(set(ks), reverse=True):
            low, high = range_bound(self.source, k)
            for t, m in self._needed.items():
                if m is not None and m <= k:
                    high = min(high, t)
                else:
                    low = max(low, t + 1)
            while low < high:
                middle = (low + high) // 2
                m = self._probe(middle)
                low, high = (low, middle) if m is not None and m <= k else (middle + 1, high)
            out[k] = place(self.source, k, low)
        return [out[k] for k in ks]

    def _probe(self, t: int) -> int | None:
        if t not in self._needed:
            self.probes += 1
            self._needed[t] = cuts_needed(self.source, t)
        return self._needed[t]

    def sizes(self, k: int) -> np.ndarray:
        return np.array(self.answer(k).sizes)
