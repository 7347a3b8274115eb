"""Tables in the folder that driver and executors share: they cut lineage between the jobs of one operator.

The folder is the one the cluster names in ``spark.checkpoint.dir``. Only on a single machine may it be unset: there a
folder under /tmp/checkpoints is used. Files are touched through Spark and Hadoop alone, so any store that Spark can
write will do. Tables are deleted when they are released, and those that are left when the driver ends.
"""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession

_left: dict[str, SparkSession] = {}


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of this session, without a trailing slash."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return "file:///tmp/checkpoints"


def new_path(spark: SparkSession, name: str) -> str:
    """A path of its own in the shared folder, deleted when the driver ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _left[path] = spark
    return path


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and return a reader of it: later jobs restart from there."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def _delete(path: str) -> None:
    spark = _left.pop(path, None)
    if spark is not None and spark.sparkContext._jsc is not None:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def release(*tables: DataFrame) -> None:
    """Delete tables that ``materialize`` wrote and that nothing will read again, retries of lost tasks included."""
    for df in tables:
        _delete(df._stored_at)


@atexit.register
def _end() -> None:
    for path in list(_left):
        _delete(path)
