"""Sessions and intermediate results."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def session(app: str = "cube_explorer", cores: str = "*", partitions: int = 8) -> SparkSession:
    """A local session for tests and benches; on a cluster the caller's own session is used as it is."""
    conf = {"spark.sql.shuffle.partitions": str(partitions), "spark.sql.adaptive.enabled": "true", "spark.sql.session.timeZone": "UTC", "spark.ui.enabled": "false", "spark.driver.memory": "8g", "spark.sql.execution.arrow.pyspark.enabled": "true"}
    own = SparkSession.builder.master(f"local[{cores}]").appName(app).config(map=conf).getOrCreate()
    own.sparkContext.setLogLevel("ERROR")
    return own


def shared_dir(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not getattr(spark, "_cube_dir", None):
        if not re.fullmatch(r"local(\[[^,\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark._cube_dir = "file://" + tempfile.mkdtemp(prefix="cube_explorer_")
    return spark._cube_dir


def cut(df: DataFrame) -> DataFrame:
    """Ends the lineage: a table in the folder that all executors share, so a lost executor loses nothing."""
    path = f"{shared_dir(df.sparkSession)}/cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._cut_at = path
    return out


def discard(df: DataFrame) -> None:
    """Deletes what :func:`cut` wrote for ``df``, once nothing reads it any more."""
    path = getattr(df, "_cut_at", None)
    if path:
        spark = df.sparkSession
        jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
        jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)
