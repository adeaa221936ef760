"""Search over an index too large for one process: blocks in storage, a summary row of each on the driver.

A front is a lane's number of intervals that are over at its last cut.  The
summary tells which block holds the next cut of a front; the lowest block wanted
is loaded, every lane there leaps until it has left it, and so on upwards.  Each
round loads a block once at most, and blocks without a cut never.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.measures import IoMeter
from ..sources.tables import Scratch
from .kernel import Answer, Arrays, driver_rows, place, rows_of
from .search import shrink_range

SUMMARY = "block_id int, first_v long, last_v long, first_started long, last_started long, first_finished long, last_finished long, rows long, n long, sigma long, here long, floor long"


class BlockStore:
    """An index written by block, with its summary.

    Blocks that were read last stay, as many as have ``cached_rows`` rows together
    (32 bytes each), or no more than ``cached_blocks`` if that is given.
    """

    def __init__(self, spark: SparkSession, path: str, cached_rows: int = 10_000_000, cached_blocks: int | None = None):
        self.spark, self.path, self.cached_rows, self.cached = spark, path, cached_rows, cached_blocks
        rows = spark.read.schema(SUMMARY).parquet(f"{path}/summary").toArrow().to_pylist()
        self.blocks = sorted(rows, key=lambda r: r["first_v"])
        self.first_started = np.array([r["first_started"] for r in self.blocks], np.int64)
        self.n = max((r["n"] for r in self.blocks), default=0)
        self.base = np.cumsum([0, *(r["rows"] for r in self.blocks)])
        self.loads = 0
        self.held: OrderedDict[int, Arrays] = OrderedDict()

    @classmethod
    def write(cls, index: DataFrame, path: str) -> BlockStore:
        rows = index.select("v", "started", "here", "finished", "block_id")
        rows.repartition("block_id").sortWithinPartitions("v").write.partitionBy("block_id").parquet(f"{path}/blocks")
        sigma = F.col("started") - F.col("finished")
        summary = index.sparkSession.read.parquet(f"{path}/blocks").groupBy("block_id").agg(
            F.min("v"), F.max("v"), F.min("started"), F.max("started"), F.min("finished"), F.max("finished"), F.count(F.lit(1)),
            F.max(F.col("started") + F.col("here")), F.max(sigma), F.max("here"), F.max(sigma + F.col("here")),
        )
        names = [part.split()[0] for part in SUMMARY.split(", ")]
        summary.toDF(*names).write.parquet(f"{path}/summary")
        return cls(index.sparkSession, path)

    def load(self, at: int) -> Arrays:
        """Block number ``at`` in order of values: one pruned read."""
        if at in self.held:
            self.held.move_to_end(at)
            return self.held[at]
        self.loads += 1
        block = self.spark.read.parquet(f"{self.path}/blocks").where(F.col("block_id") == self.blocks[at]["block_id"])
        block._values = self.blocks[at]["rows"]
        arrays = Arrays.of(block)
        self.held[at] = arrays
        most = self.cached if self.cached is not None else len(self.blocks)
        while len(self.held) > 1 and (len(self.held) > most or sum(map(len, self.held.values())) > self.cached_rows):
            self.held.popitem(last=False)
        return arrays

    def block_for(self, started: np.ndarray) -> np.ndarray:
        """The block that holds the last start value with at most so many started."""
        return np.searchsorted(self.first_started, started, side="right") - 1

    def range_bound(self, k: int) -> tuple[int, int]:
        if not self.n:
            return 0, 0
        most = {c: max(b[c] for b in self.blocks) for c in ("sigma", "here", "floor")}
        even = -(-self.n // (k + 1))
        return min(self.n, max(even, most["floor"])), min(self.n, even + most["sigma"] + most["here"] - 1)

    def place(self, k: int, t: int, visit=None) -> Answer:
        """``kernel.place`` with a block loaded for each cut that is not in the one before; ``visit`` gets rows of the whole index."""
        if t >= self.n:
            return Answer(k, True, self.n, [], [self.n])
        at, finished, cuts, sizes = -1, 0, [], []
        while self.n - finished > t:
            if len(cuts) == k:
                return Answer(k, False, t, cuts, sizes, reason="tail")
            number = int(self.block_for(np.int64(finished + t)))
            block = self.load(number)
            row = int(np.searchsorted(block.started, finished + t, side="right")) - 1
            to = int(self.base[number]) + row
            if visit is not None:
                visit(to)
            if to <= max(at, 0):
                return Answer(k, False, t, cuts, sizes, reason="group" if at < 0 else "stuck")
            cuts.append(int(block.v[row]))
            sizes.append(int(block.started[row]) - finished)
            at, finished = to, int(block.finished[row])
        sizes.append(self.n - finished)
        return Answer(k, True, max(sizes), cuts, sizes)

    def coarse(self, width: int) -> tuple[DataFrame, int]:
        """An index of every ``width``-th start value, and what a step between two of them can add to a bucket.

        Rows are numbered within their block and from its base; a block's last one
        looks to the next block's first, a row per block on the driver.
        """
        scratch, in_block = Scratch(self.spark, "coarse"), Window.partitionBy("block_id").orderBy("v")
        base = self.spark.createDataFrame([(b["block_id"], int(at)) for b, at in zip(self.blocks, self.base)], "block_id int, __base long")
        rows = self.spark.read.parquet(f"{self.path}/blocks").join(F.broadcast(base), "block_id")
        numbered = rows.withColumn("__at", F.col("__base") + F.row_number().over(in_block) - 1)
        parts = scratch.keep(numbered.where(F.col("__at") % width == 0).select("v", "started", "finished", "block_id"))
        firsts = parts.groupBy("block_id").agg(F.min(F.struct("v", "started", "finished")).alias("f")).collect()
        firsts = sorted(firsts, key=lambda r: r.f.v)
        after = [(r.f.started, r.f.finished) for r in firsts[1:]] + [(self.n, self.n)]
        following = self.spark.createDataFrame([(r.block_id, *x) for r, x in zip(firsts, after)], "block_id int, __started long, __finished long")
        step = lambda c: F.coalesce(F.lead(c).over(in_block), f"__{c}") - F.col(c)
        parts = parts.join(F.broadcast(following), "block_id").select("v", "started", step("started").alias("here"), "finished", step("finished").alias("gone"), "block_id")
        kept = scratch.keep(parts)
        values, starts, ends = kept.agg(F.count(F.lit(1)), F.max("here"), F.max("gone")).first()
        out = kept.drop("gone")
        out._values = values
        return out, min(starts, ends)

    def bracket(self, k: int) -> tuple[int, int]:
        """A range that holds the optimum, from the summary alone: cuts at blocks' first values only, and what a block can add."""
        low, high = self.range_bound(k)
        if not self.blocks:
            return low, high
        column = lambda c: np.array([b[c] for b in self.blocks], np.int64)
        started, finished = column("first_started"), column("first_finished")
        coarse = Arrays(column("first_v"), started, np.diff(np.append(started, self.n)), finished)
        best, _ = shrink_range(lambda ts: next((int(t) for t in ts if place(coarse, k, int(t)).feasible), None), 1, self.n, 8)
        grow = min(int((np.append(started[1:], self.n) - started).max()), int((np.append(finished[1:], self.n) - finished).max()))
        return max(low, best - grow), min(high, best)


def walk_lanes(store: BlockStore, k: int, ts: Sequence[int], early_stop: bool = True, keep_cuts: bool = False, meter: IoMeter | None = None) -> tuple[np.ndarray, list[list[int]], list[list[int]]]:
    """Which targets are feasible; the cuts of each lane and the sizes of the buckets that end there, if asked for."""
    ts = np.asarray(ts, np.int64)
    h = len(ts)
    finished, at, used = np.zeros(h, np.int64), np.zeros(h, np.int64), np.zeros(h, np.int64)
    ok, alive, cuts, sizes = np.zeros(h, bool), np.ones(h, bool), [[] for _ in range(h)], [[] for _ in range(h)]

    def settle():
        nonlocal ok, alive
        done = alive & (store.n - finished <= ts)
        ok |= done
        alive &= ~done & (used < k)
        if early_stop and ok.any():
            first = int(np.argmax(ok))
            ok[first:] = True
            alive[first:] = False

    settle()
    while alive.any():
        wanted = np.where(alive, store.block_for(finished + ts), len(store.blocks))
        lowest = int(wanted.min())
        block, base = store.load(lowest), int(store.base[lowest])
        if meter is not None:
            meter.restart()
        while True:
            live = np.flatnonzero(alive & (store.block_for(finished + ts) == lowest))
            if not len(live):
                break
            to = np.searchsorted(block.started, finished[live] + ts[live], side="right") - 1
            moved = base + to > at[live]
            alive[live[~moved]] = False
            live, to = live[moved], to[moved]
            if keep_cuts:
                for lane, row in zip(live, to, strict=True):
                    cuts[lane].append(int(block.v[row]))
                    sizes[lane].append(int(block.started[row]) - int(finished[lane]))
            at[live], finished[live] = base + to, block.finished[to]
            used[live] += 1
            if meter is not None:
                for row in sorted(base + to):
                    meter.touch(int(row))
            settle()
    if keep_cuts:
        for lane in range(h):
            sizes[lane].append(store.n - int(finished[lane]))
    return ok, cuts, sizes


def place_scan(store: BlockStore, k: int, t: int, out: str | None = None, meter: IoMeter | None = None) -> Answer:
    """One forward placement; cuts are written to ``out`` when they are found to do."""
    ok, cuts, sizes = walk_lanes(store, k, [t], keep_cuts=True, meter=meter)
    answer = Answer(k, bool(ok[0]), max(sizes[0]) if ok[0] else t, cuts[0], sizes[0])
    if answer.feasible and out is not None:
        rows = list(enumerate(cuts[0], 1))
        store.spark.createDataFrame(rows, "pos int, v long").coalesce(1).write.mode("overwrite").parquet(out)
    return answer


def smallest_feasible(store: BlockStore, k: int, ts: Sequence[int], early_stop: bool = True, meter: IoMeter | None = None) -> int | None:
    ok = walk_lanes(store, k, ts, early_stop, meter=meter)[0]
    return int(ts[int(np.argmax(ok))]) if ok.any() else None


def solve_walk(store: BlockStore, k: int, h: int = 5, bound: str = "bracket", meter: IoMeter | None = None, at_least: int = 0, trace: list | None = None) -> Answer:
    """The optimum by rounds of lanes over blocks, then one placement; ``at_least`` is a cost known to be no more than it."""
    low, high = {"bracket": store.bracket, "tight": store.range_bound, "wide": lambda k: (1, max(1, store.n))}[bound](k)
    best, rounds = shrink_range(lambda ts: smallest_feasible(store, k, ts, meter=meter), min(high, max(low, at_least)), high, h, trace)
    answer = place_scan(store, k, best, meter=meter)
    answer.rounds = rounds
    return answer


def solve_paged(store: BlockStore, k: int, meter: IoMeter | None = None, bound: str = "tight", lo: int | None = None, hi: int | None = None) -> Answer:
    """The optimum by bisection, one lane at a time over the blocks."""
    low, high = (1, max(1, store.n)) if bound == "wide" else store.range_bound(k)
    low, high = lo if lo is not None else low, hi if hi is not None else high
    probes = 0
    while low < high:
        middle = (low + high) // 2
        probes += 1
        if walk_lanes(store, k, [middle], meter=meter)[0][0]:
            high = middle
        else:
            low = middle + 1
    answer = place_scan(store, k, low, meter=meter)
    answer.probes = probes
    return answer




def source_of(index: DataFrame | Arrays | BlockStore, max_rows: int | None = None) -> Arrays | BlockStore:
    """Arrays of an index that the driver can hold, else a block store of it in the shared folder: the same answers from both."""
    if isinstance(index, (Arrays, BlockStore)):
        return index
    most = max_rows if max_rows is not None else driver_rows(index.sparkSession)
    if rows_of(index) <= most:
        return Arrays.of(index, most)
    return BlockStore.write(index, Scratch(index.sparkSession, "walk").path())
