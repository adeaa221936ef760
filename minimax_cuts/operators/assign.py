"""Buckets of a cut list: assignment of intervals, clipped or whole, and bucket sizes."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.axis import place_in


def first_bucket(s: Column, cuts: Sequence[int]) -> Column:
    """The bucket of a start: 0 before the first cut; a value on a cut belongs to the right."""
    return place_in(s, cuts)


def last_bucket(s: Column, e: Column, cuts: Sequence[int]) -> Column:
    """The bucket where the interval ends; an end on a cut has no length beyond it, a point has one bucket."""
    return F.when(e.isNull(), F.lit(len(cuts))).when(s == e, place_in(s, cuts)).otherwise(place_in(e, cuts, strict=True))


def assign(intervals: DataFrame, cuts: Sequence[int], clip: bool = False) -> DataFrame:
    """A row per interval and bucket it meets with non-zero length; ``clip`` stores the piece inside only.

    Writes as many rows as the bucket sizes sum up to; ``replication`` tells it
    from the sizes beforehand.
    """
    cuts = sorted({int(c) for c in cuts})
    s, e = F.col("s"), F.col("e")
    rows = intervals.withColumn("bucket", F.explode(F.sequence(first_bucket(s, cuts), last_bucket(s, e, cuts))))
    if not clip or not cuts:
        return rows
    edges = F.lit(np.array(cuts, np.int64))
    left = F.when(F.col("bucket") > 0, F.get(edges, F.col("bucket") - 1))
    right = F.when(F.col("bucket") < len(cuts), F.get(edges, F.col("bucket")))
    return rows.withColumns({"s": F.greatest(s, left), "e": F.when(s == e, e).otherwise(F.least(e, right))})


def bucket_sizes(intervals: DataFrame, cuts: Sequence[int]) -> DataFrame:
    """``bucket, n`` of every bucket, empty ones too, for any cut list.

    An interval counts once where it starts and once after it ends, so a row per
    interval is enough, whatever it spans.
    """
    cuts = sorted({int(c) for c in cuts})
    s, e = F.col("s"), F.col("e")
    step = lambda b, n: F.struct(b.cast("int").alias("bucket"), F.lit(n).alias("d"))
    ends = intervals.select(F.inline(F.array(step(first_bucket(s, cuts), 1), step(last_bucket(s, e, cuts) + 1, -1))))
    deltas = ends.groupBy("bucket").agg(F.sum("d").alias("d"))
    buckets = intervals.sparkSession.range(len(cuts) + 1).select(F.col("id").cast("int").alias("bucket"), F.lit(0).cast("long").alias("d"))
    # from here on, a row per bucket
    deltas = deltas.select("bucket", F.col("d").cast("long").alias("d")).where(F.col("bucket") <= len(cuts))
    rows = buckets.unionByName(deltas).groupBy("bucket").agg(F.sum("d").alias("d"))
    return rows.select("bucket", F.sum("d").over(Window.orderBy("bucket")).alias("n"))


def partition_cost(intervals: DataFrame, cuts: Sequence[int]) -> int:
    return int(bucket_sizes(intervals, cuts).agg(F.max("n")).first()[0] or 0)


def top_buckets(sizes: DataFrame, n: int) -> DataFrame:
    return sizes.orderBy(F.col("n").desc(), "bucket").limit(n)


def bucket_report(assigned: DataFrame, by: str) -> DataFrame:
    """Sizes by bucket and a payload column, with all subtotals."""
    return assigned.cube("bucket", by).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))
