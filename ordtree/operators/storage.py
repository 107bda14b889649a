"""Tables written to the folder all executors share, and what they take up."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from typing import TypeVar

from pyspark.sql import DataFrame, SparkSession
from pyspark.util import inheritable_thread_target

T = TypeVar("T")
#: Spark jobs of one query that run side by side.
JOBS = 4


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``. Where that is unset, a local one in local mode (tests), an error on a cluster."""
    sc = spark.sparkContext
    path = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not path:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        path = "file://" + tempfile.mkdtemp(prefix="ordtree-")
        sc.setCheckpointDir(path)
    return path.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    """A new place below the shared folder; what is written there is deleted when the application ends."""
    out = f"{shared_dir(spark)}/ordtree/{name}-{uuid.uuid4().hex}"
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(out)
    files = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    files.mkdirs(where.getParent())
    files.mkdirs(where)
    files.deleteOnExit(where)
    return out


def stored(df: DataFrame, name: str, path: str | None = None) -> DataFrame:
    """Write ``df`` once as Parquet and return the table read back: lineage ends here."""
    spark = df.sparkSession
    path = path or fresh_path(spark, name)
    df.write.mode("overwrite").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def together(spark: SparkSession, calls: list[Callable[[], T]]) -> list[T]:
    """The results of independent calls that each run Spark jobs; the jobs share the cores, so that one's last tasks don't leave them idle."""
    if len(calls) < 2:
        return [call() for call in calls]
    with ThreadPoolExecutor(min(len(calls), JOBS)) as pool:
        return [x.result() for x in [pool.submit(inheritable_thread_target(spark)(call)) for call in calls]]


def bytes_of(spark: SparkSession, path: str) -> int:
    """Bytes of the files below a path, by Hadoop's file system, whatever the store."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    files = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return int(files.getContentSummary(where).getLength())
