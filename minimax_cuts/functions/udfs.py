"""Functions for SQL and DataFrames: buckets of values under many cuts, a solver per group, a table function, a recursive SQL form."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .axis import place_in

LITERAL_CUTS = 4096


def bucket_of(spark: SparkSession, value: Column, cuts: Sequence[int]) -> Column:
    """The bucket of a value: a built-in expression for few cuts, beyond ``LITERAL_CUTS`` a search in a broadcast array."""
    cuts = sorted({int(c) for c in cuts})
    if len(cuts) <= LITERAL_CUTS:
        return place_in(value, cuts)
    shared = spark.sparkContext.broadcast(np.array(cuts, np.int64))

    @F.pandas_udf(T.IntegerType())
    def search(values: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(shared.value, values.to_numpy(), side="right").astype(np.int32))

    return search(value)


def solve_grouped(intervals: DataFrame, group: str, k: int) -> DataFrame:
    """Own cuts per group: ``group, k, cost, n_cuts, cuts``.  A group's endpoint counts, not its intervals, meet in one task."""
    from ..operators.index import COUNTS

    s, e, one, none = F.col("s"), F.col("e"), F.lit(1).cast("long"), F.lit(0).cast("long")
    row = lambda v, a, b, c: F.struct(v.alias("v"), a.alias("n_start"), b.alias("n_end"), c.alias("n_point"))
    ends = F.when(e.isNull(), F.array(row(s, one, none, none))).when(s == e, F.array(row(s, none, none, one))).otherwise(F.array(row(s, one, none, none), row(e, none, one, none)))
    counts = intervals.select(F.col(group).alias("g"), F.inline(ends)).groupBy("g", "v").agg(*[F.sum(c).alias(c) for c in COUNTS])

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        from ..plans.kernel import Arrays
        from ..plans.search import solve_leap

        pdf = pdf.sort_values("v")
        begun, over = pdf["n_start"] + pdf["n_point"], pdf["n_end"] + pdf["n_point"]
        rows = begun.to_numpy() > 0
        index = Arrays(*(c.to_numpy(np.int64)[rows] for c in (pdf["v"], begun.cumsum() - begun, begun, over.cumsum() - pdf["n_point"])))
        answer = solve_leap(index, k)
        return pd.DataFrame([(pdf["g"].iloc[0], k, answer.cost, answer.n_cuts, answer.cuts)], columns=["g", "k", "cost", "n_cuts", "cuts"])

    kind = counts.schema["g"].dataType.simpleString()
    return counts.groupBy("g").applyInPandas(solve, f"g {kind}, k int, cost long, n_cuts int, cuts array<long>").withColumnRenamed("g", group)


class _CutsTable:
    """Table function over an index given as one ordered partition: rows of pos, v and size."""

    def __init__(self):
        self.rows, self.k = [], 0

    def eval(self, row, k: int) -> None:
        self.rows.append((row["v"], row["started"], row["here"], row["finished"]))
        self.k = k

    def terminate(self) -> Iterator[tuple]:
        from minimax_cuts.plans.kernel import Arrays
        from minimax_cuts.plans.search import solve_leap

        if not self.rows:
            return
        columns = np.array(self.rows, np.int64).T
        answer = solve_leap(Arrays(*columns), self.k)
        for pos, (v, size) in enumerate(zip([*answer.cuts, None], answer.sizes, strict=True), 1):
            yield pos, v, size


def register(spark: SparkSession) -> None:
    """Makes ``minimax_cuts(TABLE(idx) WITH SINGLE PARTITION ORDER BY v, k => 40)`` known to SQL."""
    spark.udtf.register("minimax_cuts", F.udtf(_CutsTable, returnType="pos int, v long, size long"))


def place_sql(index_view: str, k: int, t: int) -> str:
    """One placement as recursive SQL, for k within the session's recursion limit: rows of pos, v, finished."""
    leap = f"(SELECT max(struct(i.started, i.v, i.finished)) FROM {index_view} i WHERE i.started <= r.finished + {t})"
    total = f"(SELECT max(started + here) FROM {index_view})"
    return f"""
        WITH RECURSIVE run(pos, v, finished) AS (
            SELECT 0, CAST(NULL AS BIGINT), CAST(0 AS BIGINT)
            UNION ALL
            SELECT pos + 1, {leap}.v, {leap}.finished FROM run r
            WHERE pos < {k} AND {total} - finished > {t} AND (r.v IS NULL AND {leap}.started > 0 OR {leap}.v > r.v)
        )
        SELECT pos, v, finished FROM run WHERE pos > 0
    """
