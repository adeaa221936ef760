"""The cover index: two cumulative count curves over the distinct start values.

``started`` counts the intervals that start strictly before v, ``here`` those that
start at v, ``finished`` those over by v: ended at or before it, or points before
it.  Started less finished is what strongly covers v.  The bucket between cuts
u < v holds started(v) - finished(u).

Endpoints are counted per value (combined on the map side), dealt into blocks of
neighbouring values by explicit bounds, and summed in each block; the blocks'
totals, a row each, are summed on the driver and added.  No step sorts or holds
more than one block.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.axis import place_in
from ..sources.tables import Scratch

COUNTS = ("n_start", "n_end", "n_point")
BLOCK_VALUES = 1 << 20
LEAST_BLOCKS = 8


def endpoints(intervals: DataFrame) -> DataFrame:
    """``v, n_start, n_end, n_point``: two rows of an interval, one of a point or an open interval."""
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    row = lambda v, a, b, c: F.struct(v.alias("v"), a.alias("n_start"), b.alias("n_end"), c.alias("n_point"))
    s, e = F.col("s"), F.col("e")
    both = F.when(e.isNull(), F.array(row(s, one, none, none))).when(s == e, F.array(row(s, none, none, one))).otherwise(F.array(row(s, one, none, none), row(e, none, one, none)))
    return intervals.select(F.inline(both))


def compress(points: DataFrame) -> DataFrame:
    """One row per value."""
    return points.groupBy("v").agg(*[F.sum(c).alias(c) for c in COUNTS])


def signed_endpoints(ops: DataFrame) -> DataFrame:
    """Endpoint counts of ``op, s, e`` rows: +1 inserts, -1 deletes."""
    rows = endpoints(ops.where("op = 1")).unionByName(endpoints(ops.where("op = -1")).select("v", *[(-F.col(c)).alias(c) for c in COUNTS]))
    return compress(rows)


def block_bounds(counts: DataFrame, blocks: int) -> list[int]:
    """First values of the blocks but the first, from approximate quantiles of the values."""
    if blocks <= 1:
        return []
    wanted = [i / blocks for i in range(1, blocks)]
    found = counts.agg(F.percentile_approx("v", wanted, 10 * blocks)).first()[0] or []
    return sorted(set(found))


def curves(counts: DataFrame, blocks: int | None = None, bounds: Sequence[int] | None = None) -> DataFrame:
    """``v, started, here, finished, block_id`` of every value that starts an interval, from endpoint counts per value.

    Without a number of blocks they hold about ``BLOCK_VALUES`` values each; counts
    of no more than that are one block, which takes no job to plan.
    """
    values = None
    if bounds is None:
        values = counts.count()
        if blocks is None and values <= BLOCK_VALUES:
            out = _summed(counts.withColumn("block_id", F.lit(0)), {})
            out._values, out._counts = values, counts
            return out
        bounds = block_bounds(counts, blocks or max(LEAST_BLOCKS, values // BLOCK_VALUES))
    dealt = counts.withColumn("block_id", place_in(F.col("v"), bounds).cast("int"))
    totals = dealt.groupBy("block_id").agg(*[F.sum(c).alias(c) for c in COUNTS]).collect()  # a row per block
    out = _summed(dealt, {r.block_id: (r.n_start, r.n_end, r.n_point) for r in totals})
    out._values = values  # at least as many as start an interval
    return out


def _summed(dealt: DataFrame, totals: dict[int, tuple[int, int, int]]) -> DataFrame:
    """The curves of counts dealt into blocks, from the blocks' totals."""
    spark, offsets, begun, over = dealt.sparkSession, [], 0, 0
    for block, (starts, ends, points) in sorted(totals.items()):
        offsets.append((block, begun, over))
        begun += starts + points
        over += ends + points
    if offsets:
        # a row per block
        dealt = dealt.join(F.broadcast(spark.createDataFrame(offsets, "block_id int, __begun long, __over long")), "block_id")
    else:
        dealt = dealt.withColumns({"__begun": F.lit(0).cast("long"), "__over": F.lit(0).cast("long")})
    upto = Window.partitionBy("block_id").orderBy("v").rowsBetween(Window.unboundedPreceding, 0)
    here = F.col("n_start") + F.col("n_point")
    rows = dealt.select(
        "v", (F.col("__begun") + F.sum(here).over(upto) - here).alias("started"), here.alias("here"),
        (F.col("__over") + F.sum(F.col("n_end") + F.col("n_point")).over(upto) - F.col("n_point")).alias("finished"), "block_id",
    )
    return rows.where("here > 0")


def endpoint_counts(intervals: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """Endpoint counts per value, written to the scratch folder: what the index, its patches and the tree are built from."""
    scratch = scratch or Scratch(intervals.sparkSession, "counts")
    return scratch.keep(compress(endpoints(intervals)))


def build_cover_index(intervals: DataFrame, blocks: int | None = None, presorted: bool = False, bounds: Sequence[int] | None = None) -> DataFrame:
    """The cover index of the intervals.

    ``presorted``: the rows come range-partitioned by start; the bounds of their
    partitions can be given, and the counts are not written in between.
    """
    counts = compress(endpoints(intervals)) if presorted else endpoint_counts(intervals)
    return curves(counts, blocks, bounds)


def with_cover(index: DataFrame) -> DataFrame:
    """The index with sigma, the number of intervals that strongly cover v."""
    return index.withColumn("sigma", F.col("started") - F.col("finished"))


def cover_rows(intervals: DataFrame, index: DataFrame) -> DataFrame:
    """The index per interval: its id in start order, sigma, and delta, how many before it start with it."""
    place = F.row_number().over(Window.partitionBy("s").orderBy(F.col("e").asc_nulls_last(), "obj"))
    rows = intervals.select("obj", "s", "e", place.alias("__n"))
    at = index.select(F.col("v").alias("s"), "started", "finished")
    return rows.join(at, "s").select("obj", "s", "e", (F.col("started") + F.col("__n")).alias("id"), (F.col("started") - F.col("finished")).alias("sigma"), (F.col("__n") - 1).cast("long").alias("delta"))


def counts_at(intervals: DataFrame, values: Sequence[int]) -> DataFrame:
    """``v, n_before, n_at, n_after, n_cover`` of each value by one scan: starts before, at and after it, and strong covers.

    An interval adds to the places of its endpoints among the values; what a value
    sees are running sums over these places, a row each.
    """
    values = sorted({int(v) for v in values})
    s, e, spark = F.col("s"), F.col("e"), intervals.sparkSession
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    upto, under = place_in(s, values).cast("long"), place_in(s, values, strict=True).cast("long")
    over = F.when(s == e, upto).otherwise(place_in(e, values, strict=True).cast("long"))
    row = lambda i, *c: F.struct(i.alias("i"), *[x.alias(n) for n, x in zip(("before", "reached", "over", "at"), c, strict=True)])
    steps = [row(upto, one, none, none, none), row(under, none, one, none, none), row(F.coalesce(over, F.lit(len(values)).cast("long")), none, none, one, none), row(under, none, none, none, F.when(upto > under, 1).otherwise(0).cast("long"))]
    sums = intervals.select(F.inline(F.array(*steps))).groupBy("i").agg(*[F.sum(c).alias(c) for c in ("before", "reached", "over", "at")])
    # from here on, a row per value
    places = spark.createDataFrame([(i, v) for i, v in enumerate([*values, None])], "i long, v long")
    rows = places.join(sums, "i", "left").select("i", "v", *[F.coalesce(c, none).alias(c) for c in ("before", "reached", "over", "at")])
    w, all_ = Window.orderBy("i").rowsBetween(Window.unboundedPreceding, 0), Window.orderBy("i").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    n_before = F.sum("before").over(w)
    out = rows.select("v", n_before.alias("n_before"), F.col("at").alias("n_at"), (F.sum("before").over(all_) - F.sum("reached").over(w)).alias("n_after"), (n_before - F.sum("over").over(w)).alias("n_cover"))
    return out.where("v is not null")


class BlockedCounts:
    """Endpoint counts in blocks of neighbouring values, with the blocks' totals on the driver.

    The curves of a block need its own counts and the totals of the blocks before
    it.  So an update rewrites the blocks that its endpoints fall into and moves
    all later blocks by changing one number of each: rows of those are not read.
    """

    def __init__(self, spark: SparkSession, root: str, bounds: list[int], paths: dict[int, str], totals: dict[int, tuple[int, int, int]], version: int = 0, rows_written: int = 0):
        self.spark, self.root, self.bounds, self.paths, self.totals = spark, root, bounds, paths, totals
        self.version, self.rows_written = version, rows_written

    @classmethod
    def write(cls, counts: DataFrame, blocks: int | None = None, root: str | None = None) -> BlockedCounts:
        """``counts`` are endpoint counts per value; without a number of blocks they hold about ``PATCH_VALUES`` values each."""
        root = root or Scratch(counts.sparkSession, "blocked").path()
        bounds = block_bounds(counts, blocks or max(LEAST_BLOCKS, counts.count() // PATCH_VALUES))
        empty = cls(counts.sparkSession, root, bounds, {}, {})
        return empty._written(counts.withColumn("block_id", place_in(F.col("v"), bounds).cast("int")), [])

    def _written(self, rows: DataFrame, replaced: Sequence[int]) -> BlockedCounts:
        """The next version: blocks of ``rows`` are written, those ``replaced`` and empty now are gone."""
        path = f"{self.root}/{self.version}"
        rows.select("block_id", "v", *COUNTS).repartition("block_id").sortWithinPartitions("block_id", "v").write.partitionBy("block_id").parquet(path)
        new = self.spark.read.schema("v long, n_start long, n_end long, n_point long, block_id int").parquet(path)
        sums = new.groupBy("block_id").agg(*[F.sum(c).alias(c) for c in COUNTS], F.count(F.lit(1)).alias("n")).collect()  # a row per block written
        kept = {b: p for b, p in self.paths.items() if b not in replaced}
        totals = {b: t for b, t in self.totals.items() if b not in replaced}
        paths = kept | {r.block_id: path for r in sums}
        return BlockedCounts(self.spark, self.root, self.bounds, paths, totals | {r.block_id: (r.n_start, r.n_end, r.n_point) for r in sums}, self.version + 1, sum(r.n for r in sums))

    def counts(self, blocks: Sequence[int] | None = None) -> DataFrame:
        """``block_id, v`` and counts of some blocks, or of all: a pruned read of each version that holds some."""
        wanted: dict[str, list[int]] = {}
        for block, path in self.paths.items():
            if blocks is None or block in blocks:
                wanted.setdefault(path, []).append(block)
        schema = "v long, n_start long, n_end long, n_point long, block_id int"
        out = self.spark.createDataFrame([], schema)
        for path, ids in wanted.items():
            out = out.unionByName(self.spark.read.schema(schema).parquet(path).where(F.col("block_id").isin(ids)))
        return out

    def patch(self, ops: DataFrame) -> BlockedCounts:
        """After inserts and deletes (``op, s, e``)."""
        changes = Scratch(self.spark, "ops").keep(signed_endpoints(ops).withColumn("block_id", place_in(F.col("v"), self.bounds).cast("int")))
        touched = [r.block_id for r in changes.select("block_id").distinct().collect()]
        rows = self.counts(touched).unionByName(changes).groupBy("block_id", "v").agg(*[F.sum(c).alias(c) for c in COUNTS])
        return self._written(rows.where("n_start <> 0 or n_end <> 0 or n_point <> 0"), touched)

    def index(self, together: int = 1) -> DataFrame:
        """The index; so many neighbouring blocks have one ``block_id`` in it, where larger blocks are to be searched."""
        index = _summed(self.counts(), self.totals)
        return index if together == 1 else index.withColumn("block_id", (F.col("block_id") / together).cast("int"))


#: Values of a block of ``BlockedCounts``: what an update of one endpoint rewrites.
PATCH_VALUES = 1 << 14


def patch_index(counts: DataFrame | BlockedCounts, ops: DataFrame, blocks: int | None = None) -> tuple[BlockedCounts, DataFrame]:
    """Blocked endpoint counts and the index after inserts and deletes (``op, s, e``)."""
    stored = counts if isinstance(counts, BlockedCounts) else BlockedCounts.write(counts, blocks)
    changed = stored.patch(ops)
    return changed, changed.index()
