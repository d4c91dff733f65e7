"""The folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` as the session has it; a temporary folder only in local mode, as in tests. A cluster without it is refused."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith(("local[", "local*")) and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        folder = getattr(spark, "_evoshape_shared", None)
        if not folder:
            folder = spark._evoshape_shared = "file://" + tempfile.mkdtemp(prefix="evoshape-")
    return folder.rstrip("/")


def _path(spark: SparkSession, path: str):
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def settle(df: DataFrame) -> DataFrame:
    """Writes a result as Parquet into the shared folder and reads it back: cuts lineage, survives lost executors.

    The files go when the session's file system closes, or by ``discard``.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/evoshape/{uuid.uuid4().hex}"
    df.write.parquet(path)
    p, fs = _path(spark, path)
    fs.deleteOnExit(p)
    out = spark.read.schema(df.schema).parquet(path)
    out._evoshape_path = path
    return out


def discard(*settled: DataFrame) -> None:
    """Deletes the files of settled results that nothing reads any more; what came of them has to be settled itself."""
    for df in settled:
        path = getattr(df, "_evoshape_path", None)
        if path:
            p, fs = _path(df.sparkSession, path)
            fs.delete(p, True)
