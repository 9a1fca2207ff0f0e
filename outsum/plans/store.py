"""Tables between the steps of an iteration, in a folder that driver and executors share."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where it is unset a private folder, if driver and executors are one process."""
    out = spark.conf.get("spark.checkpoint.dir", None)
    if not out:
        master = spark.conf.get("spark.master", "local")
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        out = os.path.join(tempfile.gettempdir(), "outsum-steps")
    return out.rstrip("/")


def stored(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """``df`` written and read again, and its path: plans stay short and lost executors cost one step."""
    path = f"{folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def drop(spark: SparkSession, path: str | None) -> None:
    if path:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)
