"""Cutting lineage with Parquet tables in the folder that all machines share.

Iterative plans grow without bound unless their lineage is cut.  A local checkpoint
keeps one copy on one executor, so a lost executor loses the job; a table in the shared
checkpoint folder survives it and, being columnar, is also smaller than a checkpointed
RDD of rows.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}
_MADE: set[str] = set()


def shared_folder(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; a folder of our own only in local mode, where it is unset."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not sc.master.startswith("local[") and sc.master != "local":
        raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    if sc.applicationId not in _OWN:
        made = tempfile.mkdtemp(prefix="typedcom-")
        atexit.register(shutil.rmtree, made, ignore_errors=True)
        _OWN[sc.applicationId] = made
    return _OWN[sc.applicationId]


def own_folder(spark: SparkSession) -> str:
    """This application's part of the shared folder; the file system deletes it when the application ends."""
    app = spark.sparkContext.applicationId
    path = f"{shared_folder(spark)}/typedcom-{app}"
    if app not in _MADE:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        fs = where.getFileSystem(spark._jsc.hadoopConfiguration())
        fs.mkdirs(where)
        fs.deleteOnExit(where)
        _MADE.add(app)
    return path


def cut(df: DataFrame, tag: str = "t") -> DataFrame:
    """Write df once to the shared folder and return a reader of that table."""
    spark = df.sparkSession
    path = f"{own_folder(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._typedcom_path = path
    return out


def cut_by(df: DataFrame, key: str, tag: str = "t") -> DataFrame:
    """Like cut(), in buckets of a column, as many as a shuffle has partitions: later joins and sums on it move only the other side."""
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    name = f"typedcom_{tag}_{uuid.uuid4().hex}"
    path = f"{own_folder(spark)}/{name}"
    df.repartition(n, key).write.bucketBy(n, key).sortBy(key).option("path", path).saveAsTable(name, format="parquet")
    out = spark.table(name)
    out._typedcom_path, out._typedcom_table = path, name
    return out


def drop(df: DataFrame | None) -> None:
    """Delete a table made by cut() or cut_by() that no later plan reads."""
    path, name = getattr(df, "_typedcom_path", None), getattr(df, "_typedcom_table", None)
    if name:
        df.sparkSession.sql(f"DROP TABLE IF EXISTS {name}")
    if path:
        spark = df.sparkSession
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
