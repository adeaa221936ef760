"""Helpers that every operator of the subpackage shares: table access and the shared scratch folder."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a maximal run of characters other than ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
GAP = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(column: str = "text"):
    """The text column with null read as the empty text."""
    return F.coalesce(F.col(column), F.lit(""))


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; a temporary one of our own only where that is unset and the master local."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        folder = getattr(spark, "_own_scratch", None) or tempfile.mkdtemp(prefix="scratch-")
        spark._own_scratch = folder
    return folder.rstrip("/")


def smallest_hashes(df: DataFrame, id_col: str, most: int, among: int) -> DataFrame:
    """At most ``most`` rows of ``df``, those of the smallest id hashes; ``among`` is about the number of rows.

    Only hashes below a bound that some fifty times as many rows pass take part,
    so what the tasks hand on is bounded whatever their number.
    """
    hashed = F.xxhash64(id_col)
    share = min(1.0, 50.0 * most / max(among, 1))
    passed = df.where(F.pmod(hashed, F.lit(1 << 30)) <= int(share * (1 << 30)))
    return passed.orderBy(F.pmod(hashed, F.lit(1 << 30)), hashed, *df.columns).limit(most)


def has_repeats(rows: DataFrame, column: str) -> bool:
    """Whether the column holds a value twice, null counting as one."""
    return bool(rows.groupBy(column).agg(F.count(F.lit(1)).alias("__n")).where("__n > 1").limit(1).count())


def with_row_keys(docs: DataFrame, id_col: str, text_col: str, scratch: Scratch) -> tuple[DataFrame, str]:
    """``docs`` with a column that is unique, not null and in order of the ids (nulls last), and its name.

    That is the id itself where it is unique and never null.  Else keys are made
    and written to the shared folder, so a recomputed task gives the same ones.
    """
    if not has_repeats(docs, id_col) and not docs.where(F.col(id_col).isNull()).limit(1).count():
        return docs, id_col
    ordered, key = docs.sort(F.col(id_col).asc_nulls_last(), F.encode(text_of(text_col), "utf-8")), "__row"
    while key in docs.columns:
        key += "_"
    return scratch.keep(ordered.withColumn(key, F.monotonically_increasing_id())), key


class Scratch:
    """Tables written to the shared folder to cut lineage.

    An executor that is lost costs at most the tasks it was running: what a
    finished step produced is a table in storage, not blocks on that executor.
    ``keep`` writes and rereads; ``drop`` deletes a table nothing reads any more.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        self.count = 0
        # what a session's sweep deletes
        spark._scratch_roots = [*getattr(spark, "_scratch_roots", []), self.root]

    def keep(self, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{self.count}"
        self.count += 1
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def release(self) -> None:
        """Lets go of shuffle files that only finished steps needed: Spark deletes them once the driver has collected their plans."""
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()

    def drop(self, df: DataFrame) -> None:
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(df._scratch_path)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """``run`` for ``mapInArrow``, with its memory given back at the end.

    Python workers stay alive for the next tasks; what their allocators keep
    would add to the executor's share while other stages need it.
    """

    def freed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        gc.collect()
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):
            pass  # another C library, which has no such call

    return freed
