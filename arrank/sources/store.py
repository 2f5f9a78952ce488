"""Index tables and intermediate results in the shared folder."""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir, the folder all executors share. Only where it is unset and everything runs in one machine (tests) one of our own; on a cluster that is an error."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not folder:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isDefined():
            return current.get()
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors see")
        folder = tempfile.mkdtemp(prefix="arrank-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder


#: Folders of the scratch() blocks that are open, innermost last.
_open: list[list[str]] = []


@contextmanager
def scratch(spark: SparkSession):
    """What is cut within the block is deleted when it ends; a result must have been written or collected by then."""
    _open.append([])
    try:
        yield
    finally:
        drop_folders(spark, _open.pop())


def drop_folders(spark: SparkSession, paths: list[str]) -> None:
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for p in paths:
        path = jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(conf).delete(path, True)


def cut(df: DataFrame) -> DataFrame:
    """Computed once, written to the shared folder as Parquet, and read from there. Its size is known to the planner then."""
    path = f"{shared_folder(df.sparkSession)}/cut-{uuid.uuid4().hex}"
    if _open:
        _open[-1].append(path)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def save_index(parts: DataFrame, folder: str, version: int) -> None:
    """One version of an index, replaced as a whole: a batch that is replayed writes the same again."""
    parts.coalesce(1).write.mode("overwrite").parquet(f"{folder}/index_version={version}")


def load_index(spark: SparkSession, folder: str, version: int | None = None) -> DataFrame:
    """The given version, or the newest."""
    every = spark.read.parquet(folder)
    if version is None:
        version = every.agg(F.max("index_version")).first()[0]
    return every.where(F.col("index_version") == version).drop("index_version")


def version_at(versions: DataFrame, cycles: DataFrame) -> DataFrame:
    """cycle and the newest version (column version, valid from its cycle on) at each: an as-of join."""
    return cycles.join(versions.select("version", F.col("cycle").alias("since")), F.col("since") <= F.col("cycle")).groupBy("cycle").agg(F.max_by("version", "since").alias("version"))
