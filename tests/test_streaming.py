import pytest
from helpers import arrays
from pyspark.sql import functions as F

from minimax_cuts import streaming as T
from minimax_cuts.plans.search import solve_leap
from minimax_cuts.plans.tree import CountTree


@pytest.fixture
def feed(spark, tmp_path):
    """Writes batches as files in order and reads them as a stream, a file a batch."""

    def make(batches, schema):
        folder = tmp_path / "in"
        for i, rows in enumerate(batches):
            spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(folder / f"b={i}"))
        return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(folder))

    return make


def run(stream, tmp_path, name, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return [tuple(r) for r in stream.sparkSession.table(name).collect()]


def multiset(ops):
    from collections import Counter

    held = Counter()
    for op, obj, s, e in ops:
        if op:
            held[(obj, s, e)] += op
    assert min(held.values(), default=0) >= 0
    return sorted(k for k, n in held.items() for _ in range(n))


def test_version_builder_splits_on_late_updates(spark, feed, tmp_path):
    batches = [[("a", 10), ("b", 5)], [("a", 30), ("a", 40), ("b", 5)], [("a", 20), ("b", 9)], [("a", 35), ("a", 20), ("a", 1)]]
    ops = run(T.version_builder(feed(batches, "obj string, at long")), tmp_path, "versions")
    assert multiset(ops) == [("a", 1, 10), ("a", 10, 20), ("a", 20, 30), ("a", 30, 35), ("a", 35, 40), ("b", 5, 9)]


def test_version_builder_state_is_bounded(spark, feed, tmp_path):
    batches = [[("a", t) for t in range(0, 100, 10)], [("a", 5), ("a", 75)]]
    ops = run(T.version_builder(feed(batches, "obj string, at long"), kept=4), tmp_path, "bounded")
    assert (0, "a", 5, 5) in ops and ("a", 70, 75) in multiset(ops)


def test_tree_upkeep_and_drift(spark, feed, tmp_path):
    rows = [(i, i + 3) for i in range(60)]
    tree = CountTree.build(spark.createDataFrame([(i, s, e) for i, (s, e) in enumerate(rows)], "obj long, s long, e long"))
    solved = []
    keeper = T.TreeKeeper(tree, 4, factor=1.2, compact_after=2, on_solve=solved.append)
    first = keeper.answer.cost
    more = [[(1, "n", 5, 9), (0, "late", 1, 1)], [(1, "n", 50 + i % 3, 58) for i in range(40)], [(-1, "a", 0, 3)]]
    query = T.maintain_tree(feed(more, T.OPS), keeper, str(tmp_path / "checkpoint"))
    query.awaitTermination(120)
    now = rows[1:] + [(5, 9)] + [(50 + i % 3, 58) for i in range(40)]
    assert keeper.tree.n == len(now) and len(solved) >= 1 and keeper.answer.cost > first
    assert keeper.cost_now() <= 1.2 * keeper.answer.cost
    assert solve_leap(arrays(now), 4).cost <= keeper.cost_now()
    before = keeper.tree.n
    keeper.batch(spark.createDataFrame([(1, "x", 1, 2)], T.OPS), 0)  # a batch that comes again
    assert keeper.tree.n == before


def test_windows_and_sessions(spark, feed, tmp_path):
    rows = [[("a", f"2024-01-01 00:0{m}:00") for m in (0, 1, 2, 8)], [("a", "2024-01-01 02:00:00"), ("b", "2024-01-01 02:00:00")], [("b", "2024-01-01 02:01:00")], [("a", "2024-01-01 00:03:00")]]
    stream = feed(rows, "obj string, at string").withColumn("at", F.to_timestamp("at"))
    sessions = run(T.session_versions(stream, "obj", "at", "5 minutes", "10 minutes"), tmp_path, "sessions")
    assert sorted((s[0], s[3]) for s in sessions) == [("a", 1), ("a", 3)]  # the late row is past the watermark
    cells = run(T.endpoint_cells(stream, "at", "5 minutes", "10 minutes"), tmp_path, "cells")
    assert sorted(c[1] for c in cells) == [1, 3]


def test_running_counts(spark, feed, tmp_path):
    stream = feed([[(1, 0, 5)], [(2, 0, None), (3, 5, 5)]], "obj long, s long, e long")
    counts = run(T.counts_of_stream(stream), tmp_path, "counts", "complete")
    assert sorted(counts) == [(0, 2, 0, 0), (5, 0, 1, 1)]


def test_restart_takes_up_the_journal(spark, tmp_path):
    """A batch that was written before a restart is applied once, whoever sends it again."""
    tree = CountTree.build(spark.createDataFrame([(i, i, i + 3) for i in range(60)], "obj long, s long, e long"))
    batches = [spark.createDataFrame([(1, "n", 5 + b, 9 + b)], T.OPS) for b in range(3)]
    first = T.TreeKeeper(tree, 4, journal=str(tmp_path / "journal"))
    first.batch(batches[0], 0)
    first.batch(batches[1], 1)
    second = T.TreeKeeper(tree, 4, journal=str(tmp_path / "journal"))
    assert second.last == 1 and second.tree.n == first.tree.n == 62
    second.batch(batches[1], 1)
    second.batch(batches[2], 2)
    assert second.tree.n == 63
