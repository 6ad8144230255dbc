"""Tables in the folder that the driver and all executors share."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; only where that is unset, as in local tests, a temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='evograph-')}"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def kept(df: DataFrame, name: str) -> DataFrame:
    """The rows as a Parquet table in the shared folder. Cuts the lineage of iterations; losing executors loses nothing of it."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._evograph_folder = path
    return out


def counted(df: DataFrame, name: str) -> tuple[DataFrame, int]:
    """`kept`, and the number of rows, which the job that writes them counts."""
    seen = Observation()
    out = kept(df.observe(seen, F.count(F.lit(1)).alias("n")), name)
    return out, seen.get["n"]


def _place(spark: SparkSession, folder: str):
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    return path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()), path


def forget(*tables: DataFrame) -> None:
    """Delete what `kept` made, once nothing reads it any more."""
    for t in tables:
        fs, path = _place(t.sparkSession, t._evograph_folder)
        fs.delete(path, True)


def collected(spark: SparkSession) -> None:
    """Has Spark delete the shuffle files that no plan in use needs: it does so for plans that the driver's garbage collection finds, which may run late."""
    gc.collect()
    spark._jvm.System.gc()


def stored_bytes(spark: SparkSession, folder: str) -> int:
    """The size of all files below a folder, in any file system that Spark reads."""
    fs, path = _place(spark, folder)
    return fs.getContentSummary(path).getLength()
