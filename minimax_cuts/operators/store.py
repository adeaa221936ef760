"""A store of one partition directory per bucket, and time requests answered from the buckets they need."""

from __future__ import annotations

import bisect
import json
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .assign import assign, partition_cost

MAX_DIRECTORIES = 10_000


@dataclass
class BucketStore:
    path: str
    cuts: list[int]
    spark: SparkSession

    def rows(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/buckets")

    def bucket(self, t: int, before: bool = False) -> int:
        return bisect.bisect_left(self.cuts, t) if before else bisect.bisect_right(self.cuts, t)


def write_buckets(intervals: DataFrame, cuts: Sequence[int], path: str, rows_per_file: int = 5_000_000, largest: int | None = None) -> BucketStore:
    """Writes whole intervals to every bucket they meet.

    A bucket of more than ``rows_per_file`` rows is written by several tasks;
    ``largest``, the partition's cost, spares counting the buckets for that.
    """
    cuts = sorted({int(c) for c in cuts})
    if len(cuts) >= MAX_DIRECTORIES:
        raise ValueError(f"more than {MAX_DIRECTORIES} directories; cluster files by range instead")
    rows = assign(intervals, cuts)
    parts = max(1, -(-(largest if largest is not None else partition_cost(intervals, cuts)) // rows_per_file))
    rows.repartition("bucket", F.pmod(F.xxhash64("s", "e"), F.lit(parts))).write.option("maxRecordsPerFile", rows_per_file).partitionBy("bucket").parquet(f"{path}/buckets")
    spark = intervals.sparkSession
    spark.createDataFrame([(json.dumps(cuts),)], "cuts string").coalesce(1).write.json(f"{path}/cuts")
    return BucketStore(path, cuts, spark)


def open_store(spark: SparkSession, path: str) -> BucketStore:
    return BucketStore(path, json.loads(spark.read.schema("cuts string").json(f"{path}/cuts").first()[0]), spark)


def alive_at(t) -> F.Column:
    """Intervals that hold the instant: right-open, points at it."""
    s, e = F.col("s"), F.col("e")
    return (s <= t) & (e.isNull() | (e > t) | ((s == e) & (s == t)))


def stab(store: BucketStore, t: int) -> DataFrame:
    """All intervals alive at the instant; reads one bucket, whose number is known before the plan is made."""
    return store.rows().where((F.col("bucket") == store.bucket(t)) & alive_at(t)).drop("bucket")


def overlap(store: BucketStore, a: int, b: int) -> DataFrame:
    """All intervals that meet [a, b), each once: from the bucket that holds the later of its start and a."""
    if not a < b:
        raise ValueError("empty range")
    first, last = store.bucket(a), store.bucket(b, before=True)
    s, e = F.col("s"), F.col("e")
    hit = (s < b) & (e.isNull() | (e > a) | ((s == e) & (s >= a)))
    from ..functions.axis import place_in

    owner = place_in(F.greatest(s, F.lit(a)), store.cuts)
    return store.rows().where(F.col("bucket").between(first, last) & hit & (F.col("bucket") == owner)).drop("bucket")


def as_of(intervals: DataFrame, probes: DataFrame, cuts: Sequence[int]) -> DataFrame:
    """``obj, t`` probes with the version of the object alive at t, null where there is none.

    Both sides carry the bucket, so versions of a long history meet only the
    probes of their part of the axis.
    """
    from ..functions.axis import place_in

    versions = assign(intervals, cuts)
    asked = probes.withColumn("bucket", place_in(F.col("t"), sorted(cuts)))
    v, p = versions.alias("v"), asked.alias("p")
    s, e, t = F.col("v.s"), F.col("v.e"), F.col("p.t")
    on = (F.col("v.obj") == F.col("p.obj")) & (F.col("v.bucket") == F.col("p.bucket")) & (s <= t) & (e.isNull() | (e > t))
    carried = [F.col(f"v.{c}") for c in intervals.columns if c != "obj"]
    return p.join(v, on, "left").select("p.obj", "p.t", *carried)


def overlap_join(a: DataFrame, b: DataFrame, cuts: Sequence[int]) -> DataFrame:
    """Pairs of non-degenerate intervals of two sets that share non-zero length, bucket by bucket, each pair once."""
    from ..functions.axis import place_in

    cuts = sorted(cuts)
    solid = F.col("e").isNull() | (F.col("e") > F.col("s"))
    x, y = assign(a.where(solid), cuts).alias("x"), assign(b.where(solid), cuts).alias("y")
    later = F.greatest(F.col("x.s"), F.col("y.s"))
    meets = (F.col("x.e").isNull() | (F.col("y.s") < F.col("x.e"))) & (F.col("y.e").isNull() | (F.col("x.s") < F.col("y.e")))
    joined = x.join(y, (F.col("x.bucket") == F.col("y.bucket")) & meets).where(F.col("x.bucket") == place_in(later, cuts))
    return joined.select(*[F.col(f"x.{c}").alias(f"a_{c}") for c in a.columns], *[F.col(f"y.{c}").alias(f"b_{c}") for c in b.columns])


def alive_objects(intervals: DataFrame, a: int, b: int, absent: bool = False) -> DataFrame:
    """Objects with a version in [a, b), or without any."""
    s, e = F.col("s"), F.col("e")
    hit = intervals.where((s < b) & (e.isNull() | (e > a) | ((s == e) & (s >= a)))).select("obj").distinct()
    return intervals.select("obj").distinct().join(hit, "obj", "left_anti" if absent else "left_semi")
