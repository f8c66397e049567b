"""Session helpers: the shared scratch folder and lineage cuts."""

from __future__ import annotations

import atexit
import functools
import re
import shutil
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Used only where the session names no folder of its own and runs on this machine alone (tests, local mode).
LOCAL_SCRATCH = "file:///tmp/checkpoints/taxomine"
#: Prefix of this engine's folders below the shared one; other programs' files there are not touched.
OWN = "taxomine-"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, else in local mode one of this machine."""
    if folder := spark.conf.get("spark.checkpoint.dir", None):
        return folder.rstrip("/")
    master = spark.conf.get("spark.master", None) or ""
    if not re.fullmatch(r"local(\[.*\])?", master):
        raise ValueError(f"set spark.checkpoint.dir to a folder that all machines share; the master is {master or 'unknown'}")
    return LOCAL_SCRATCH


@functools.cache
def _own_folder() -> str:
    """This process's part of the local scratch folder, removed when the process ends."""
    folder = f"{LOCAL_SCRATCH}/{uuid.uuid4().hex}"
    atexit.register(shutil.rmtree, folder.removeprefix("file://"), ignore_errors=True)
    return folder


def own_dir(spark: SparkSession) -> str:
    """The folder of this application's scratch tables."""
    base = shared_dir(spark)
    return _own_folder() if base == LOCAL_SCRATCH else f"{base}/{OWN}{spark.conf.get('spark.app.id', 'app')}"


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder."""
    return f"{own_dir(spark)}/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame, name: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write df to the shared folder as Parquet and read it back.

    Work before the cut is neither planned nor run again, and it survives lost executors
    because nothing of it lives on one machine alone.
    """
    spark = df.sparkSession
    path = scratch_path(spark, name)
    writer = df.write
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path) if not partition_by else spark.read.parquet(path)


def remove(spark: SparkSession, folder: str) -> None:
    """Delete a folder of any store that Spark reaches, if it is there."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if fs.exists(path):
        fs.delete(path, True)


def drop(df: DataFrame) -> None:
    """Delete a table that ``cut`` wrote, when nothing reads it any more."""
    spark = df.sparkSession
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if f"/{own_dir(spark).split('//')[-1].strip('/')}/" in folder:
            remove(spark, folder)


def purge(spark: SparkSession) -> None:
    """Remove every scratch table of this application; call it when no result is read any more."""
    remove(spark, own_dir(spark))


def local_session(cores: int = 8, partitions: int = 8) -> SparkSession:
    """A session for tests and the bench."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )
