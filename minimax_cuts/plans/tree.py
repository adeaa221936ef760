"""A count tree over the endpoints that takes inserts and deletes.

A level holds the counts of runs of values with equal leading bits: level 0 the
values, level 1 runs of about 256 values of the set it is built from, and each
further level 256 runs of the one below, up to a level of few nodes.  Nodes merge
by sum, so a build is one small aggregate per level, and an update is a signed
row per level.  Answers descend from the top: the counts before a value are sums
of left siblings.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.index import COUNTS, compress, endpoint_counts, signed_endpoints
from ..sources.tables import Scratch
from .kernel import Answer

BITS = 8


def level_shifts(low: int, high: int, values: int) -> list[int]:
    """Bits that each level drops from a value."""
    shifts = [0]
    step = ((high - low) // max(1, values)).bit_length() + BITS
    while (high >> shifts[-1]) - (low >> shifts[-1]) >= 1 << BITS:
        shifts.append(shifts[-1] + (BITS if len(shifts) > 1 else step))
    return shifts


#: Rows of updates held beside the loaded levels.
OVERLAY_ROWS = 1 << 20


def _merged(rows: list, more: list) -> list:
    """Nodes in order with their counts summed; those of no counts are gone."""
    node, at = np.unique(np.concatenate([rows[0], more[0]]), return_inverse=True)
    sums = [np.zeros(len(node), np.int64) for _ in COUNTS]
    for out, a, b in zip(sums, rows[1:], more[1:], strict=True):
        np.add.at(out, at, np.concatenate([a, b]))
    some = np.any([c != 0 for c in sums], axis=0) if len(node) else np.zeros(0, bool)
    return [node[some], *(c[some] for c in sums)]


class _Page:
    """Siblings in order, with running sums of their counts from 0."""

    __slots__ = ("node", "begun", "ends", "points")

    def __init__(self, node, starts, ends, points):
        self.node = node
        sums = lambda x: np.concatenate([[0], np.cumsum(x)])
        self.begun, self.ends, self.points = sums(starts + points), sums(ends), sums(points)


class CountTree:
    """``level, node, n_start, n_end, n_point`` rows; the node of a value on a level is the value less the level's bits.

    Levels above the values are held in arrays for answers.  The values are too if
    all nodes are at most ``max_rows``; else a run of them is read when it is asked
    for, and the last ``cached_pages`` stay.
    """

    def __init__(self, nodes: DataFrame, shifts: Sequence[int], deltas: Sequence[DataFrame] = (), max_rows: int = 50_000_000, cached_pages: int = 4096):
        self.stored, self.shifts, self.deltas = nodes, list(shifts), list(deltas)
        self.max_rows, self.cached_pages = max_rows, cached_pages
        self.visits = self.reads = 0
        self._levels: list | None = None  # of the stored nodes, updates apart
        self._overlay: list | None = [[np.zeros(0, np.int64)] * 4 for _ in self.shifts]  # the updates' nodes and counts by level
        self._pages: OrderedDict = OrderedDict()

    @classmethod
    def build(cls, intervals: DataFrame | None = None, counts: DataFrame | None = None, **options) -> CountTree:
        """Each level summed from the one below; the endpoint counts can be given."""
        counts = counts if counts is not None else endpoint_counts(intervals)
        low, high, values = counts.agg(F.min("v"), F.max("v"), F.count(F.lit(1))).first()
        shifts = level_shifts(low or 0, high or 0, values)
        return cls(_stored(_levels_of(counts, shifts)), shifts, **options)

    @property
    def nodes(self) -> DataFrame:
        """The nodes with all updates."""
        rows = self.stored
        for delta in self.deltas:
            rows = rows.unionByName(delta)
        if not self.deltas:
            return rows
        return rows.groupBy("level", "node").agg(*[F.sum(c).alias(c) for c in COUNTS]).where("n_start <> 0 or n_end <> 0 or n_point <> 0")

    def apply(self, ops: DataFrame) -> CountTree:
        """The tree after inserts and deletes (``op, s, e``): a few signed rows for each, appended.

        What is loaded stays: the rows are laid over it, and only pages that hold
        one of their nodes are made anew.  Updates of more than ``OVERLAY_ROWS``
        rows since the last ``compact`` are compacted.
        """
        delta = Scratch(ops.sparkSession, "delta").keep(_levels_of(signed_endpoints(ops), self.shifts))
        return self.with_delta(delta)

    def with_delta(self, delta: DataFrame) -> CountTree:
        new = CountTree(self.stored, self.shifts, [*self.deltas, delta], self.max_rows, self.cached_pages)
        got = delta.limit(OVERLAY_ROWS + 1).toArrow()
        levels, rows = got.column("level").to_numpy(), np.stack([got.column(c).to_numpy() for c in ("node", *COUNTS)])
        if got.num_rows + sum(len(o[0]) for o in self._overlay) > OVERLAY_ROWS:
            return new.compact()
        new._overlay, touched = [], set()
        for level, old in enumerate(self._overlay):
            mine = rows[:, levels == level]
            new._overlay.append(_merged(old, list(mine)))
            drop = self.shifts[level + 1] - self.shifts[level] if level + 1 < len(self.shifts) else None
            touched |= {(level, int(p)) for p in np.unique(mine[0] >> drop)} if drop is not None else {(level, None)}
        if self._levels is not None:
            new._levels = self._levels
            new._pages = OrderedDict((k, p) for k, p in self._pages.items() if k not in touched)
            new._top = new._page(len(new.shifts) - 1, None)
        return new

    def compact(self) -> CountTree:
        return CountTree(_stored(self.nodes), self.shifts, (), self.max_rows, self.cached_pages)

    # ---- answers

    @staticmethod
    def _arrays(rows: DataFrame):
        columns = [c.to_numpy().astype(np.int64) for c in rows.select("node", *COUNTS).toArrow().columns]
        order = np.argsort(columns[0], kind="stable")
        return [c[order] for c in columns]

    def _load(self) -> list:
        """Arrays of the levels in memory; None for values that are read by runs."""
        if self._levels is None:
            whole = len(self.shifts) == 1 or self.stored.limit(self.max_rows + 1).count() <= self.max_rows
            self._levels = [self._arrays(self.stored.where(F.col("level") == i)) if i or whole else None for i in range(len(self.shifts))]
            self._top = self._page(len(self.shifts) - 1, None)
        return self._levels

    def _page(self, level: int, parent: int | None) -> _Page:
        """The children of a node; of the top level, all."""
        if (level, parent) in self._pages:
            self._pages.move_to_end((level, parent))
            return self._pages[level, parent]
        arrays = self._levels[level]
        if parent is not None:
            drop = self.shifts[level + 1] - self.shifts[level]
            low, high = parent << drop, (parent + 1) << drop
        if arrays is None:
            self.reads += 1
            rows = self._arrays(self.stored.where((F.col("level") == level) & F.col("node").between(low, high - 1)))
        elif parent is None:
            rows = arrays
        else:
            a, b = np.searchsorted(arrays[0], [low, high])
            rows = [c[a:b] for c in arrays]
        over = self._overlay[level]
        a, b = (0, len(over[0])) if parent is None else np.searchsorted(over[0], [low, high])
        page = _Page(*(_merged(rows, [c[a:b] for c in over]) if b > a else rows))
        self._pages[level, parent] = page
        while len(self._pages) > self.cached_pages:
            self._pages.popitem(last=False)
        return page

    @property
    def n(self) -> int:
        self._load()
        return int(self._top.begun[-1])

    def count_at(self, v: int) -> tuple[int, int, int]:
        """started, here and finished at a value, by sums of left siblings level by level."""
        self._load()
        started = finished = here = 0
        page = self._top
        for level in range(len(self.shifts) - 1, -1, -1):
            node = v >> self.shifts[level]
            at = int(np.searchsorted(page.node, node))
            self.visits += 1
            started += int(page.begun[at])
            finished += int(page.ends[at] + page.points[at])
            found = at < len(page.node) and page.node[at] == node
            if not found:
                break
            if level == 0:
                here = int(page.begun[at + 1] - page.begun[at])
                finished += int(page.ends[at + 1] - page.ends[at])
            else:
                page = self._page(level - 1, int(node))
        return started, here, finished

    def select(self, rank: int) -> int | None:
        """The last start value before which at most ``rank`` intervals start."""
        self._load()
        page, left = self._top, rank
        for level in range(len(self.shifts) - 1, -1, -1):
            self.visits += 1
            begun = page.begun
            # last child that begins within the rank and has starts
            at = min(int(np.searchsorted(begun, left, side="right")) - 1, len(page.node) - 1)
            if at >= 0 and begun[at + 1] == begun[at]:
                at = int(np.searchsorted(begun, begun[at], side="left")) - 1
            if at < 0:
                return None
            left -= int(begun[at])
            node = int(page.node[at])
            if level:
                page = self._page(level - 1, node)
        return node

    def rows(self) -> int:
        return self.nodes.count()


def _stored(nodes: DataFrame) -> DataFrame:
    """Written in order of level and node, so that a run of values is read from few row groups."""
    return Scratch(nodes.sparkSession, "tree").keep(nodes.repartitionByRange("level", "node").sortWithinPartitions("level", "node"))


def _levels_of(counts: DataFrame, shifts: Sequence[int]) -> DataFrame:
    """All levels of endpoint counts per value; a level sums the one below."""
    level = counts.select(F.lit(0).alias("level"), F.col("v").alias("node"), *COUNTS)
    out = level
    for i in range(1, len(shifts)):
        up = level.select(F.lit(i).alias("level"), F.shiftright("node", shifts[i] - shifts[i - 1]).alias("node"), *COUNTS)
        level = up.groupBy("level", "node").agg(*[F.sum(c).alias(c) for c in COUNTS])
        out = out.unionByName(level)
    return out


def place_tree(tree: CountTree, k: int, t: int) -> Answer:
    n = tree.n
    if t >= n:
        return Answer(k, True, n, [], [n])
    at, finished, cuts, sizes = None, 0, [], []
    while n - finished > t:
        if len(cuts) == k:
            return Answer(k, False, t, cuts, sizes, reason="tail")
        to = tree.select(finished + t)
        if to is None or (at is not None and to <= at):
            return Answer(k, False, t, cuts, sizes, reason="stuck")
        started, _, over = tree.count_at(to)
        if started == 0:
            return Answer(k, False, t, cuts, sizes, reason="group")
        cuts.append(to)
        sizes.append(started - finished)
        at, finished = to, over
    sizes.append(n - finished)
    return Answer(k, True, max(sizes), cuts, sizes)


def solve_tree(tree: CountTree, k: int, lo: int | None = None, hi: int | None = None) -> Answer:
    """The optimum by bisection with the tree as oracle."""
    n = tree.n
    low, high = lo if lo is not None else -(-n // (k + 1)), hi if hi is not None else n
    probes = 0
    while low < high:
        middle = (low + high) // 2
        probes += 1
        low, high = (low, middle) if place_tree(tree, k, middle).feasible else (middle + 1, high)
    answer = place_tree(tree, k, low)
    answer.probes = probes
    return answer


def compacted_counts(tree: CountTree) -> DataFrame:
    """Endpoint counts per value, as an index is built from."""
    return compress(tree.nodes.where("level = 0").select(F.col("node").alias("v"), *COUNTS))
