"""The search kernel over a cover index held in arrays.

One leap: of a bucket that begins where ``finished`` intervals are over, the next
cut is the last start value with at most ``finished + t`` intervals started.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame


@dataclass
class Arrays:
    """A cover index in start order, and the number of all intervals."""

    v: np.ndarray
    started: np.ndarray
    here: np.ndarray
    finished: np.ndarray

    @property
    def n(self) -> int:
        return int(self.started[-1] + self.here[-1]) if len(self.v) else 0

    @property
    def sigma(self) -> np.ndarray:
        return self.started - self.finished

    def __len__(self) -> int:
        return len(self.v)

    @classmethod
    def of(cls, index: DataFrame | Arrays, max_rows: int | None = None) -> Arrays:
        """Collects an index of at most ``max_rows`` start values (by default, what the driver's memory allows)."""
        if isinstance(index, Arrays):
            return index
        most = max_rows if max_rows is not None else driver_rows(index.sparkSession)
        if rows_of(index) > most:
            raise MemoryError(f"more than {most} start values: search a BlockStore, as solve_leap, solve_lanes and QueryableCuts do by themselves")
        return cls._collected(index)

    @classmethod
    def from_counts(cls, counts: DataFrame) -> Arrays:
        """Summed on the driver from endpoint counts per value."""
        got = counts.select("v", "n_start", "n_end", "n_point").toArrow()
        v = got.column(0).to_numpy()
        order = np.argsort(v, kind="stable")
        starts, ends, points = (c.to_numpy()[order] for c in got.columns[1:])
        here = starts + points
        begun, over = np.cumsum(here) - here, np.cumsum(ends + points) - points
        some = here > 0
        return cls(v[order][some], begun[some], here[some], over[some])

    @classmethod
    def _collected(cls, index: DataFrame) -> Arrays:
        counts = getattr(index, "_counts", None)  # noted where a small index was planned
        if counts is not None:
            return cls.from_counts(counts)
        got = index.select("v", "started", "here", "finished").toArrow()
        v = got.column(0).to_numpy()
        order = np.argsort(v, kind="stable")
        return cls(*(c.to_numpy()[order].astype(np.int64, copy=False) for c in got.columns))


ROW_BYTES = 32


def driver_rows(spark) -> int:
    """Start values whose arrays take a sixteenth of the driver's memory; collecting them takes up to four times that."""
    memory = spark.conf.get("spark.driver.memory", "1g").strip().lower()
    unit = {"k": 1 << 10, "m": 1 << 20, "g": 1 << 30, "t": 1 << 40}
    size = float(memory.rstrip("b").rstrip("kmgt") or 1) * unit.get(memory.rstrip("b")[-1], 1 << 20)
    return int(size / 16 / ROW_BYTES)


def rows_of(index: DataFrame) -> int:
    """The number of start values: a bound noted when the index was planned, else a count."""
    known = getattr(index, "_values", None)
    return known if known is not None else index.count()


@dataclass
class Answer:
    k: int
    feasible: bool
    cost: int
    cuts: list[int] = field(default_factory=list)
    sizes: list[int] = field(default_factory=list)
    probes: int = 0
    rounds: int = 0
    reason: str = ""

    @property
    def n_cuts(self) -> int:
        return len(self.cuts)


def place(index: Arrays, k: int, t: int, visit=None) -> Answer:
    """Cuts of a partition of at most k cuts and cost at most t, or the reason why there is none.

    Reasons: ``group``, the first start group alone is over t; ``stuck``, a leap
    does not move; ``tail``, too much is left when the cuts are spent.
    """
    n = index.n
    if t >= n:
        return Answer(k, True, n, [], [n])
    at, finished, cuts, sizes = -1, 0, [], []
    while n - finished > t:
        if len(cuts) == k:
            return Answer(k, False, t, cuts, sizes, reason="tail")
        to = int(np.searchsorted(index.started, finished + t, side="right")) - 1
        if visit is not None:
            visit(to)
        if to <= max(at, 0):
            return Answer(k, False, t, cuts, sizes, reason="group" if at < 0 else "stuck")
        cuts.append(int(index.v[to]))
        sizes.append(int(index.started[to]) - finished)
        at, finished = to, int(index.finished[to])
    sizes.append(n - finished)
    return Answer(k, True, max(sizes), cuts, sizes)


def cuts_needed(index: Arrays, t: int, most: int | None = None) -> int | None:
    """The fewest cuts of any partition of cost at most t; None if there is none, or none with ``most``."""
    answer = place(index, most if most is not None else len(index), t)
    return answer.n_cuts if answer.feasible else None


def lanes(index: Arrays, k: int, ts: np.ndarray, early_stop: bool = True) -> np.ndarray:
    """Which of the ascending targets are feasible with k cuts, all in one forward pass; with early stop, lanes above a feasible one count as feasible."""
    ts = np.asarray(ts, np.int64)
    n = index.n
    finished, at = np.zeros(len(ts), np.int64), np.zeros(len(ts), np.int64)
    ok = np.zeros(len(ts), bool)
    alive = np.ones(len(ts), bool)
    for used in range(k + 1):
        done = alive & (n - finished <= ts)
        ok |= done
        alive &= ~done
        if early_stop and ok.any():
            first = int(np.argmax(ok))
            ok[first:] = True
            alive[first:] = False
        if not alive.any() or used == k:
            break
        live = np.flatnonzero(alive)
        to = np.searchsorted(index.started, finished[live] + ts[live], side="right") - 1
        moved = to > at[live]
        alive[live[~moved]] = False
        live, to = live[moved], to[moved]
        at[live], finished[live] = to, index.finished[to]
    return ok
