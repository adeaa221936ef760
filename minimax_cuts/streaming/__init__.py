"""Streams: versions from an update log, endpoint counts per cell, and upkeep of a tree with a drift check."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.index import COUNTS, compress, endpoints
from ..plans.tree import CountTree, solve_tree
from ..sources.tables import Scratch

OPS = "op int, obj string, s long, e long"
KEPT = 64  # latest versions of an object held in its state


def version_builder(updates: DataFrame, kept: int = KEPT, idle_ms: int | None = None) -> DataFrame:
    """Interval operations from a stream of ``obj, at`` updates (BIGINT).

    An update closes the version before it: insert [before, at].  A late one that
    falls into a version still held splits it: delete [a, c], insert [a, b] and
    [b, c].  An update older than all that is held goes out as ``op`` 0, for a
    dead-letter table; one that repeats a held start is dropped.  State per object
    is the last ``kept`` starts; an object silent for ``idle_ms`` of processing time
    is cut down to its last start, so what is held follows the live objects.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        starts, cut = (list(state.get[0]), state.get[1]) if state.exists else ([], False)
        if state.hasTimedOut:
            state.update((starts[-1:], cut or len(starts) > 1))
            return
        out = []
        for at in sorted(x for b in batches for x in b["at"].tolist()):
            if at in starts:
                continue
            later = [x for x in starts if x > at]
            earlier = [x for x in starts if x < at]
            if later and not earlier and cut:
                out.append((0, key[0], at, at))
                continue
            if earlier and later:
                out += [(-1, key[0], earlier[-1], later[0]), (1, key[0], earlier[-1], at), (1, key[0], at, later[0])]
            elif earlier:
                out.append((1, key[0], earlier[-1], at))
            elif later:
                out.append((1, key[0], at, later[0]))
            starts = sorted([*starts, at])
            if len(starts) > kept:
                starts, cut = starts[-kept:], True
        state.update((starts, cut))
        if idle_ms is not None:
            state.setTimeoutDuration(idle_ms)
        yield pd.DataFrame(out, columns=["op", "obj", "s", "e"])

    rows = updates.select(F.col("obj").cast("string").alias("obj"), F.col("at").cast("long").alias("at"))
    return rows.groupBy("obj").applyInPandasWithState(step, OPS, "starts array<long>, cut boolean", "append", GroupStateTimeout.NoTimeout if idle_ms is None else GroupStateTimeout.ProcessingTimeTimeout)


def endpoint_cells(intervals: DataFrame, at: str, width: str, late: str) -> DataFrame:
    """Starts per tumbling cell of an event-time stream, with a watermark for late rows."""
    return intervals.withWatermark(at, late).groupBy(F.window(at, width)).agg(F.count(F.lit(1)).alias("n_start"))


def session_versions(updates: DataFrame, obj: str, at: str, gap: str, late: str) -> DataFrame:
    """Versions that end when an object has been silent for the gap."""
    return updates.withWatermark(at, late).groupBy(F.col(obj), F.session_window(at, gap).alias("w")).agg(F.count(F.lit(1)).alias("updates")).select(F.col(obj).alias("obj"), F.col("w.start").alias("s"), F.col("w.end").alias("e"), "updates")


class TreeKeeper:
    """Applies micro-batches of operations to a count tree, each batch once, and solves anew when the cuts have drifted.

    ``factor`` is how far the cost of the cuts in use may exceed the optimum they
    were made for.  With a ``journal`` folder a restart takes up what batches before
    it have written; without one a keeper knows only the batches it has seen.
    """

    def __init__(self, tree: CountTree, k: int, factor: float = 1.1, compact_after: int = 8, on_solve: Callable | None = None, journal: str | None = None):
        self.tree, self.k, self.factor, self.compact_after, self.on_solve = tree, k, factor, compact_after, on_solve
        self.journal, self.last = journal, -1
        if journal is not None:
            self._replay(tree.stored.sparkSession)
        self.answer = solve_tree(self.tree, k)
        self.solved = 1

    def _replay(self, spark) -> None:
        """Applies what batches before a restart have written; ``tree`` is the one the journal began with."""
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.journal}/batch=*/_SUCCESS")
        found = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).globStatus(path) or []
        for batch in sorted(int(f.getPath().getParent().getName().split("=")[1]) for f in found):
            self._apply(spark.read.schema(OPS).parquet(f"{self.journal}/batch={batch}"))
            self.last = batch

    def _apply(self, ops: DataFrame) -> None:
        self.tree = self.tree.apply(ops.where("op <> 0"))
        if len(self.tree.deltas) >= self.compact_after:
            self.tree = self.tree.compact()

    def cost_now(self) -> int:
        """Cost of the cuts in use over the tree as it is."""
        finished, worst = 0, 0
        for v in self.answer.cuts:
            started, _, over = self.tree.count_at(v)
            worst, finished = max(worst, started - finished), over
        return max(worst, self.tree.n - finished)

    def batch(self, ops: DataFrame, batch_id: int) -> None:
        """One micro-batch; numbers only grow, so the last one tells what is done.  With a journal its rows are written first."""
        if batch_id <= self.last:
            return
        if self.journal is not None:
            path = f"{self.journal}/batch={batch_id}"
            ops.select(*[F.col(c) for c in ("op", "obj", "s", "e")]).write.mode("overwrite").parquet(path)
            ops = ops.sparkSession.read.schema(OPS).parquet(path)
        self._apply(ops)
        self.last = batch_id
        if self.cost_now() > self.factor * max(1, self.answer.cost):
            self.answer = solve_tree(self.tree, self.k)
            self.solved += 1
            if self.on_solve is not None:
                self.on_solve(self.answer)


def maintain_tree(ops: DataFrame, keeper: TreeKeeper, checkpoint: str, available_now: bool = True):
    """Starts the upkeep of a tree from a stream of operations."""
    writer = ops.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(keeper.batch)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def counts_of_stream(intervals: DataFrame) -> DataFrame:
    """Running endpoint counts per value of a stream of intervals (complete or update mode)."""
    return compress(endpoints(intervals)).select("v", *COUNTS)


def run_to_end(stream: DataFrame, mode: str) -> DataFrame:
    """All that a stream gives for what its source holds now, as a table in the shared folder."""
    scratch = Scratch(stream.sparkSession, "stream")
    out = scratch.path()

    def write(batch: DataFrame, batch_id: int) -> None:
        # a batch again replaces its own files; of a complete result only the last one counts
        path = out if mode == "complete" else f"{out}/batch={batch_id}"
        batch.write.mode("overwrite").parquet(path)

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", scratch.path()).foreachBatch(write).trigger(availableNow=True).start()
    try:
        query.awaitTermination()
    finally:
        query.stop()
    return stream.sparkSession.read.schema(stream.schema).parquet(out)


def replayed(ops: DataFrame) -> DataFrame:
    """The intervals that stand after all operations: inserts less deletes of the same."""
    sums = ops.where("op <> 0").groupBy("obj", "s", "e").agg(F.sum("op").alias("n")).where("n > 0")
    return sums.select("obj", "s", "e", F.explode(F.array_repeat(F.lit(1), F.col("n").cast("int")))).drop("col")
