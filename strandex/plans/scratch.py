"""Written intermediate tables: lineage ends there, and lost executors cost no recomputation of what came before."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir; one of our own only where none is set and executors are threads of the driver."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if root:
        return root.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if not held.isDefined():
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="strandex-"))
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
    return held.get().rstrip("/")


def own_folder(spark: SparkSession) -> str:
    """The part of the shared folder that this application writes to."""
    return f"{folder(spark)}/strandex/{spark.sparkContext.applicationId}"


def written(df: DataFrame, label: str) -> DataFrame:
    """df as Parquet in the shared folder, read again. The table stays until clean(): results may still be read from it."""
    path = f"{own_folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def clean(spark: SparkSession) -> None:
    """Deletes all that this application has written to the shared folder. To be called when no result that was not yet read
    or saved is needed any more: at the end of a job, or between queries of a long session."""
    path = spark._jvm.org.apache.hadoop.fs.Path(own_folder(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
