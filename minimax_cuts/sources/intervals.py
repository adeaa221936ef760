"""Interval sets from update logs, series, spans, ranges and points.

Canonical rows: ``obj``, ``s`` (BIGINT, never null), ``e`` (BIGINT, null while the
interval is open), and a payload ``val`` of any type where asked for.
"""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.axis import place_in, to_axis


def _object(columns: list[str]) -> Column:
    return F.col(columns[0]) if len(columns) == 1 else F.concat_ws("|", *columns)


def versions(log: DataFrame, objects: list[str], at: str, tie: list[str] = (), open_end: str = "null", horizon: int | None = None, payload: Column | None = None, split_at: Sequence[int] = ()) -> DataFrame:
    """Each update starts a version of its object and ends the one before it.

    ``split_at``: axis values that cut long histories.  An object's updates between
    two of them are ordered in one task; the last one of a part ends where the
    object's next part begins, which is a row per object and part.  So an object
    that holds a third of all rows is not one task's work.

    The last version is open: its end is null, or by ``open_end`` its own start
    (``point``), left out (``drop``), or ``horizon``.
    """
    rows = log.select(_object(list(objects)).alias("obj"), to_axis(log, at).alias("s"), *[F.col(t).alias(f"__t{i}") for i, t in enumerate(tie)], *([payload.alias("val")] if payload is not None else []))
    by = ["s", *[f"__t{i}" for i in range(len(tie))]]
    if split_at:
        rows = rows.withColumn("__part", place_in(F.col("s"), sorted(split_at)))
        rows = rows.withColumn("e", F.lead("s").over(Window.partitionBy("obj", "__part").orderBy(*by)))
        parts = rows.groupBy("obj", "__part").agg(F.min("s").alias("__first"))
        parts = parts.withColumn("__next", F.lead("__first").over(Window.partitionBy("obj").orderBy("__part"))).where(F.col("__next").isNotNull()).drop("__first")
        rows = rows.join(parts, ["obj", "__part"], "left").withColumn("e", F.coalesce("e", "__next"))
    else:
        rows = rows.withColumn("e", F.lead("s").over(Window.partitionBy("obj").orderBy(*by)))
    if open_end == "point":
        rows = rows.withColumn("e", F.coalesce("e", "s"))
    elif open_end == "drop":
        rows = rows.where(F.col("e").isNotNull())
    elif open_end == "horizon":
        rows = rows.withColumn("e", F.coalesce("e", F.greatest(F.col("s"), F.lit(horizon).cast("long"))))
    elif open_end != "null":
        raise ValueError(open_end)
    return rows.select("obj", "s", "e", *(["val"] if payload is not None else []))


def json_field(column: str, field: str, kind: str) -> Column:
    """A field of a JSON payload, of the given type; null where the text is no JSON or has no such field."""
    return F.get_json_object(F.col(column), f"$.{field}").cast(kind)


def json_payload(column: str, schema: str) -> Column:
    """A JSON payload as a struct; null where the text is no JSON."""
    return F.from_json(F.col(column), schema)


def segments(series: DataFrame, obj: str, values: str, method: str = "all", step: int = 4, eps: float = 0.1) -> DataFrame:
    """Piecewise linear pieces of array series; ``val`` has the slope and intercept on the index axis.

    ``all``: a piece between any two neighbours; ``fixed``: every ``step`` points;
    ``adaptive``: as long as the straight line to the piece's start stays within
    ``eps`` of all points between.
    """
    if method == "adaptive":

        def split(pdf: pd.DataFrame) -> pd.DataFrame:
            out = []
            for o, y in zip(pdf["obj"], pdf["y"], strict=True):
                a = 0
                while a < len(y) - 1:
                    b, low, high = a + 1, -float("inf"), float("inf")
                    while b < len(y):
                        slope = (y[b] - y[a]) / (b - a)
                        if not low <= slope <= high:
                            break
                        low, high = max(low, (y[b] - eps - y[a]) / (b - a)), min(high, (y[b] + eps - y[a]) / (b - a))
                        b += 1
                    b -= 1
                    m = (float(y[b]) - float(y[a])) / (b - a)
                    out.append((o, a, b, m, float(y[a]) - m * a))
                    a = b
            return pd.DataFrame(out, columns=["obj", "s", "e", "slope", "intercept"])

        rows = series.select(F.col(obj).alias("obj"), F.col(values).alias("y"))
        kind = rows.schema["obj"].dataType.simpleString()
        pieces = rows.mapInPandas(lambda it: map(split, it), f"obj {kind}, s long, e long, slope double, intercept double")
        return pieces.select("obj", "s", "e", F.struct("slope", "intercept").alias("val"))
    width = {"all": 1, "fixed": step}[method]
    last = F.size(values) - 1
    rows = series.where(F.size(values) > 1).select(F.col(obj).alias("obj"), F.col(values).alias("__y"), F.explode(F.sequence(F.lit(0), last - 1, F.lit(width))).alias("__i"), last.alias("__last"))
    s, e = F.col("__i"), F.least(F.col("__i") + width, F.col("__last"))
    at = lambda i: F.element_at("__y", (i + 1).cast("int")).cast("double")
    slope = (at(e) - at(s)) / (e - s)
    return rows.select("obj", s.cast("long").alias("s"), e.cast("long").alias("e"), F.struct(slope.alias("slope"), (at(s) - slope * s).alias("intercept")).alias("val"))


def spans(df: DataFrame, obj: list[str], a: str, b: str) -> DataFrame:
    """Between two values of a row, whichever is first."""
    x, y = to_axis(df, a), to_axis(df, b)
    return df.select(_object(obj).alias("obj"), F.least(x, y).alias("s"), F.greatest(x, y).alias("e"))


def ranges(df: DataFrame, owner: str, order: str, length: str, blocks: int = 64) -> DataFrame:
    """Consecutive ranges of each owner's pieces, laid end to end in order.

    Lengths are summed within blocks of neighbouring orders, and the blocks' totals
    over the blocks: a row per owner and block.  An owner of any share of the rows
    is summed by as many tasks as there are blocks.
    """
    rows = df.select(F.col(owner).alias("obj"), to_axis(df, order).alias("__order"), F.coalesce(F.col(length).cast("long"), F.lit(0)).alias("__length"))
    wanted = [i / blocks for i in range(1, blocks)]
    bounds = sorted(set(rows.agg(F.percentile_approx("__order", wanted, 100 * blocks)).first()[0] or []))
    rows = rows.withColumn("__block", F.coalesce(place_in(F.col("__order"), bounds), F.lit(-1)))
    totals = rows.groupBy(F.col("obj").alias("__obj"), F.col("__block").alias("__b")).agg(F.sum("__length").alias("__total"))
    before = Window.partitionBy("__obj").orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.withColumn("__before", F.coalesce(F.sum("__total").over(before), F.lit(0))).drop("__total")
    joined = rows.join(totals, F.col("obj").eqNullSafe(F.col("__obj")) & (F.col("__block") == F.col("__b")))
    upto = Window.partitionBy("obj", "__block").orderBy("__order").rowsBetween(Window.unboundedPreceding, 0)
    stop = F.col("__before") + F.sum("__length").over(upto)
    return joined.select("obj", (stop - F.col("__length")).alias("s"), stop.alias("e"))


def points(df: DataFrame, obj: list[str], at: str) -> DataFrame:
    x = to_axis(df, at)
    return df.select(_object(obj).alias("obj"), x.alias("s"), x.alias("e"))


def starts_only(intervals: DataFrame) -> DataFrame:
    return intervals.select("obj", "s", F.col("s").alias("e"))


def validate(intervals: DataFrame) -> DataFrame:
    """The same rows; fails on a null start or an end before the start."""
    bad = F.col("s").isNull() | (F.col("e") < F.col("s"))
    checked = F.when(bad, F.raise_error(F.lit("interval without start, or ending before it"))).otherwise(F.col("s"))
    return intervals.withColumn("s", checked)


def overlaps_within(intervals: DataFrame) -> DataFrame:
    """Intervals that begin before an earlier one of the same object has ended; none in a temporal database."""
    w = Window.partitionBy("obj").orderBy("s", F.col("e").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    reach = F.max(F.coalesce("e", F.lit(2**63 - 1))).over(w)
    return intervals.withColumn("__reach", reach).where(F.col("s") < F.col("__reach")).drop("__reach")


def profile(intervals: DataFrame) -> DataFrame:
    """One row: intervals, objects, distinct starts, points, open ones, first and last start."""
    return intervals.agg(
        F.count(F.lit(1)).alias("n"), F.approx_count_distinct("obj").alias("objects"), F.approx_count_distinct("s").alias("starts"),
        F.count_if(F.col("s") == F.col("e")).alias("points"), F.count_if(F.col("e").isNull()).alias("open"), F.min("s").alias("first"), F.max("s").alias("last"),
    )
