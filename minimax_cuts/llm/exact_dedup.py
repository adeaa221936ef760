"""Exact deduplication by 128-bit content hash with a byte comparison inside each hash group.

Grouping by (hash, text) compares bytes: two texts of one hash stay apart unless
they are equal.  Spark hashes and compares the key inside one aggregate, which
combines copies on the map side, so a group of copies that holds a third of all
rows reaches a reducer as one row per map task.  Only groups of two and more are
joined back; a hot group then lies on the streamed side of an outer join, which
adaptive execution splits.

Decisions belong to rows, not to ids: of equal texts one row stays, and a row that
repeats an id with another text is not touched by what becomes of the first.

Defined cases: a null text counts as empty; all empty texts are one group.  Null
ids lose against any other id.  Of rows that repeat both the id and the text that
stay one is kept; which one is undefined where other columns differ.  An empty
table gives an empty result.  Extra columns are carried by ``drop_copies`` and
ignored by ``copy_classes``; names of its own working columns start with two
underscores.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import has_repeats, text_of

SALTS = 512


def _groups(docs: DataFrame, id_col: str, text_col: str, keep: str) -> DataFrame:
    """``__hash, __sha, __keep, __n`` of the texts that several rows have."""
    pick = {"min": F.min, "max": F.max}[keep]
    base = docs.select(F.col(id_col).alias("__id"), text_of(text_col).alias("__text"))
    base = base.withColumn("__hash", F.unhex(F.md5("__text")))
    groups = base.groupBy("__hash", "__text").agg(pick("__id").alias("__keep"), F.count(F.lit(1)).alias("__n"))
    return groups.where("__n > 1").select("__hash", F.sha2("__text", 256).alias("__sha"), "__keep", "__n")


def _one_of_each(rows: DataFrame, stays: Column) -> DataFrame:
    """``rows`` with ``__kept``: of the rows of one ``__sha`` that ``stays`` holds for, one.

    Ranked within salted parts first, then among the first ones of the parts, so
    no task ranks more than its part of a hot group.
    """
    rows = rows.withColumn("__stays", stays).withColumn("__salt", F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)))
    inner = Window.partitionBy("__sha", "__stays", "__salt").orderBy(F.lit(0))
    rows = rows.withColumn("__first", F.col("__stays") & (F.row_number().over(inner) == 1))
    # only first ones share a part here; all others are dealt by their salt and a number of their own
    spread = F.when(F.col("__first"), -1).otherwise(F.monotonically_increasing_id())
    outer = Window.partitionBy("__sha", spread).orderBy("__salt")
    return rows.withColumn("__kept", F.col("__first") & (F.row_number().over(outer) == 1)).drop("__stays", "__salt", "__first")


def copy_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "min") -> DataFrame:
    """One row per document: id, ``keep_id``, ``group_size``, ``kept``, ``text_sha256``.

    ``keep`` says which id of a group stays, the smallest or the largest.
    """
    text = text_of(text_col)
    rows = docs.select(F.col(id_col).alias("__id"), F.unhex(F.md5(text)).alias("__hash"), F.sha2(text, 256).alias("__sha"))
    rows = rows.join(_groups(docs, id_col, text_col, keep), ["__hash", "__sha"], "left")
    stays = F.col("__n").isNull() | F.col("__keep").eqNullSafe(F.col("__id"))
    rows = _one_of_each(rows, stays) if has_repeats(docs, id_col) else rows.withColumn("__kept", stays)
    return rows.select(
        F.col("__id").alias(id_col),
        F.coalesce("__keep", "__id").alias("keep_id"),
        F.coalesce("__n", F.lit(1)).cast("long").alias("group_size"),
        F.col("__kept").alias("kept"),
        F.col("__sha").alias("text_sha256"),
    )


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "min") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns: one of every text."""
    text = text_of(text_col)
    whole = F.struct(*[docs[c] for c in docs.columns]).alias("__row")  # clashing names stay inside
    rows = docs.select(whole, F.col(id_col).alias("__id"), F.unhex(F.md5(text)).alias("__hash"), F.sha2(text, 256).alias("__sha"))
    rows = rows.join(_groups(docs, id_col, text_col, keep), ["__hash", "__sha"], "left")
    rows = rows.where(F.col("__n").isNull() | F.col("__keep").eqNullSafe(F.col("__id")))
    if has_repeats(docs, id_col):
        rows = _one_of_each(rows, F.lit(True)).where("__kept")
    return rows.select(*[F.col("__row")[c].alias(c) for c in docs.columns])
