"""Reading the given tables and other formats, and the scratch folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, kind: str, path: str | None = None, schema=None, **options) -> DataFrame:
    """An update log from Parquet, ORC, CSV, JSON, text or JDBC; a schema is needed where the format has none."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema: inference reads the data twice")
    reader = spark.read.format(kind).options(**({"header": "true"} if kind == "csv" else {}) | options)
    reader = reader.schema(schema) if schema is not None else reader
    return reader.load(path) if path else reader.load()


def subset(df: DataFrame, key: str, parts: int, keep: int) -> DataFrame:
    """The rows whose key's remainder by ``parts`` is below ``keep``: a smaller set that any engine picks alike."""
    return df.where(F.pmod(F.col(key), F.lit(parts)) < keep)


class Scratch:
    """Intermediate tables in the folder of ``spark.checkpoint.dir``: rereads instead of recomputing, whatever executor is lost.

    Only a local master may do without that setting.  ``sweep`` deletes what the
    session has written, when no result is read any more.
    """

    def __init__(self, spark: SparkSession, name: str):
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
            folder = spark._own_folder = getattr(spark, "_own_folder", None) or tempfile.mkdtemp(prefix="cuts-")
        self.spark, self.root, self.count = spark, f"{folder.rstrip('/')}/{name}-{uuid.uuid4().hex}", 0
        spark._scratch_roots = [*getattr(spark, "_scratch_roots", []), self.root]

    def path(self) -> str:
        self.count += 1
        return f"{self.root}/{self.count}"

    def keep(self, df: DataFrame) -> DataFrame:
        path = self.path()
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)


def sweep(spark: SparkSession) -> int:
    """Deletes the session's scratch tables; how many there were."""
    roots, spark._scratch_roots = getattr(spark, "_scratch_roots", []), []
    for root in roots:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(root)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    return len(roots)
