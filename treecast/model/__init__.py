"""Physical schemas, session settings and scratch space."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NODE = "msg_id bigint, pre int, end int, level int, parent int, label string, label_path string, ancestors array<int>, pos int, attrs map<string,string>, text string"
STREAM = "msg_id bigint, path_id int, last int, align array<int>, fields array<int>"
EXTRACT = "msg_id bigint, query_id bigint, group_no int, bound_pre int, list_no int, item_no int, node_pre int, item_value string"
#: Rows up to which a table of the catalog, or a dictionary of matches, is broadcast; beyond, joins with it are left to
#: the optimiser.
BROADCAST_ROWS = 1_000_000


def prepare(spark: SparkSession) -> None:
    """Settings that can change while a session runs: joins on more columns than msg_id use the partitioning by it, and
    tables bucketed by it are read by bucket below unions too."""
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    spark.conf.set("spark.sql.sources.bucketing.autoBucketedScan.enabled", "false")


def small(df: DataFrame, n_rows: int) -> DataFrame:
    """A catalog table with a broadcast hint if its known number of rows is within the bound."""
    return F.broadcast(df) if n_rows <= BROADCAST_ROWS else df


def by_message(nodes: DataFrame, partitions: int | None = None) -> DataFrame:
    """The one shuffle that a message-wise plan needs; sources of one row per message don't need even that."""
    return nodes.repartition(partitions, "msg_id") if partitions else nodes.repartition("msg_id")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir. Where it is unset: a temporary one in local mode, as
    in tests; else one in the warehouse, which all machines see."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        local = context.master.startswith("local")
        context.setCheckpointDir(named or (tempfile.mkdtemp(prefix="treecast-") if local else spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"))
    return context._jsc.sc().getCheckpointDir().get()


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; it is removed when the driver's Python ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"

    def remove() -> None:
        try:
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the session may have ended first
            pass

    atexit.register(remove)
    return path


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage by a checkpoint in the shared folder."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


def stored(df: DataFrame, name: str) -> DataFrame:
    """The same by writing a table to the shared folder and reading it back: columnar, and its size is known."""
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def kept(nodes: DataFrame, buckets: int | None = None, clustered: bool = False) -> DataFrame:
    """Nodes written once as a table bucketed by message, for plans that read them several times: no reader shuffles
    them again, and each reads only the columns that it needs. As many buckets as shuffles have partitions by default.
    The table goes when the driver's Python ends."""
    spark = nodes.sparkSession
    n = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    name = f"treecast_{uuid.uuid4().hex}"
    nodes = nodes if clustered else nodes.repartition(n, "msg_id")
    nodes.write.bucketBy(n, "msg_id").option("path", scratch(spark, "nodes")).saveAsTable(name)

    def forget() -> None:
        try:
            spark.sql(f"DROP TABLE IF EXISTS {name}")
        except Exception:  # the session may have ended first
            pass

    atexit.register(forget)
    return spark.table(name)
