"""Cutting lineage with reliable checkpoints in the folder that all executors share, and small files beside them."""

from __future__ import annotations

import contextlib
import tempfile

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; on a local master that names none, as in tests, one of our own."""
    context = spark.sparkContext
    folder = context.getConf().get("spark.checkpoint.dir") or context.getCheckpointDir()
    if not folder:
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="topicforge-")
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(folder)
    return folder


def cut(df: DataFrame) -> DataFrame:
    """df computed once and kept in the shared folder: readers don't depend on the executors that made it."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def _file(spark: SparkSession, path: str):
    context = spark.sparkContext
    where = context._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(context._jsc.hadoopConfiguration()), where


def write_text(spark: SparkSession, path: str, text: str) -> None:
    """A small file in any store that Spark reaches, written by the driver without a job."""
    store, where = _file(spark, path)
    out = store.create(where, True)
    out.write(bytearray(text.encode()))
    out.close()


def read_text(spark: SparkSession, path: str) -> str | None:
    """What `write_text` wrote; None if there is no such file, or a file without an end."""
    store, where = _file(spark, path)
    if not store.exists(where):
        return None
    source = store.open(where)
    text = spark.sparkContext._jvm.org.apache.commons.io.IOUtils.toString(source, "UTF-8")
    source.close()
    return text or None


def remove(spark: SparkSession, path: str) -> None:
    store, where = _file(spark, path)
    store.delete(where, True)


@contextlib.contextmanager
def released(spark: SparkSession):
    """Results that are written within are read from their files later, so the exchanges they came from are removed at once."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)
