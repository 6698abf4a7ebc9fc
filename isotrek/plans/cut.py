"""Lineage cuts of iterative plans: small state written to the shared folder and read again."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.getCheckpointDir() is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="isotrek-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def folder(spark: SparkSession, tag: str) -> str:
    """A new path in the shared folder."""
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def cut(df: DataFrame, tag: str = "state") -> DataFrame:
    path = folder(df.sparkSession, tag)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._isotrek_path = path
    return out


def drop(*frames: DataFrame) -> None:
    """Delete tables made by ``cut`` that no plan reads any more."""
    for df in frames:
        path = getattr(df, "_isotrek_path", None)
        if path:
            where = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)


def there(df: DataFrame) -> bool:
    """Whether the table that ``cut`` made is still in its folder."""
    where = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._isotrek_path)
    return where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).exists(where)
