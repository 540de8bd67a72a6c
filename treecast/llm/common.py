"""What the corpus operators share: table access, scratch space that all executors see, and small expressions."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a maximal run of characters other than the six ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"
#: Stands for a null document id in join keys; it comes after all others.
NO_ID = 2**63 - 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; one of our own only where it is unset."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        context.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="treecast-"))
    return context._jsc.sc().getCheckpointDir().get()


def filesystem(spark: SparkSession, path: str):
    """Hadoop's file system of a path, and the path as Hadoop's object."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; it is removed when the driver's Python ends."""
    path = f"{_shared_dir(spark)}/{name}-{uuid.uuid4().hex}"

    def remove() -> None:
        try:
            files, at = filesystem(spark, path)
            files.delete(at, True)
        except Exception:  # the session may have ended first
            pass

    atexit.register(remove)
    return path


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write a table to the shared folder and read it back: a short lineage that survives lost executors."""
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    """Remove a table that nothing reads any more."""
    files, at = filesystem(spark, path)
    files.delete(at, True)


def free(spark: SparkSession) -> None:
    """Have Spark's cleaner find the shuffle files of finished jobs: it waits for the driver's garbage collector, which
    seldom runs while the driver has little to do."""
    spark.sparkContext._jvm.System.gc()


def doc_key(id_col: str, text_col: str) -> list:
    """Columns k_id and k_text that name a document: its id (null has a stand-in) and a hash of its text."""
    return [
        F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("k_id"),
        F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("k_text"),
    ]


def sized_partitions(n_bytes: float, each: float = 64e6, least: int = 1) -> int:
    """Partitions that hold about `each` bytes."""
    return max(least, int(-(-n_bytes // each)))
