"""Tables that cut lineage, written to the folder all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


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


def stored(df: DataFrame, name: str, compression: str = "snappy") -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and return the table read back.

    Every later use reads the files, so a lost executor costs a reread, not a recomputation.
    """
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.mode("overwrite").parquet(path, compression=compression)
    table = spark.read.schema(df.schema).parquet(path)
    table._stored_at = path
    return table


def stored_tight(df: DataFrame, name: str) -> DataFrame:
    """``stored`` in less space and more time, for texts."""
    return stored(df, name, "zstd")


def discard(*tables: DataFrame) -> None:
    """Delete tables that ``stored`` has returned and that nothing will read again."""
    for table in tables:
        spark = table.sparkSession
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(table._stored_at)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release_shuffles(spark: SparkSession) -> None:
    """Have the shuffle files of finished steps deleted: Spark does so once the driver has collected its garbage, which it does by itself only when its heap fills."""
    spark.sparkContext._jvm.System.gc()
