"""Shared plumbing: written tables that cut lineage, and skew-free ranks."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

#: What Python's bytes.split() and the contracts both call white space.
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder; a folder of our own only where none is named and all runs on one machine (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.getCheckpointDir() is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="isotrek-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


_SCRATCH: list[list[DataFrame]] = []


@contextmanager
def scratch() -> Iterator[None]:
    """Tables ``written`` inside, unless kept, are deleted at the end: what still needs them must be written and kept by then."""
    _SCRATCH.append([])
    try:
        yield
    finally:
        for df in _SCRATCH.pop():
            forget(df)


def written(df: DataFrame, tag: str, keep: bool = False) -> DataFrame:
    """Write ``df`` into the shared folder and read it again: short lineage, no known partitioning.

    Unlike checkpoint(), a reread table forgets its hash partitioning, so that
    a join on it has plain exchanges on both sides, which AQE can split.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(nullable(df.schema)).parquet(path)
    out._isotrek_path = path
    if _SCRATCH and not keep:
        _SCRATCH[-1].append(out)
    elif len(_SCRATCH) > 1:  # kept for what encloses this scratch, which may drop it at its own end
        _SCRATCH[-2].append(out)
    return out


def forget(df: DataFrame) -> None:
    """Delete a table made by ``written`` that nothing reads any more."""
    spark, path = df.sparkSession, getattr(df, "_isotrek_path", None)
    if path:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def nullable(schema: T.StructType) -> T.StructType:
    return T.StructType([T.StructField(f.name, f.dataType, True) for f in schema])


def dense_rank_by(df: DataFrame, keys: list[str], spread: Column, order: list[str], out: str, cells: int | Column = 64) -> DataFrame:
    """Add ``out``: 0, 1, 2, ... within each group of ``keys``, without a task that holds a whole group.

    Rows of a group are spread over ``cells`` (a number, or a column that is the same in
    a group, so that large groups have more) by a hash of ``spread``; the
    counts of the cells (a row for each group and cell) give each cell its first rank.
    """
    split = df.withColumn("_cell", F.pmod(F.xxhash64(spread), cells if isinstance(cells, Column) else F.lit(cells)).cast("int"))
    before = Window.partitionBy(*keys).orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)
    firsts = split.groupBy(*keys, "_cell").agg(F.count(F.lit(1)).alias("_n")).withColumn("_first", F.coalesce(F.sum("_n").over(before), F.lit(0))).drop("_n")
    within = Window.partitionBy(*keys, "_cell").orderBy(*order)
    ranked = split.withColumn("_in_cell", F.row_number().over(within) - 1)
    return ranked.join(F.broadcast(firsts), [*keys, "_cell"]).withColumn(out, F.col("_first") + F.col("_in_cell")).drop("_cell", "_first", "_in_cell")


def sent(spark: SparkSession, value: object):
    """Broadcast an object of a bounded size, by value; ``received`` opens it in a task."""
    from pyspark import cloudpickle

    return spark.sparkContext.broadcast(uuid.uuid4().bytes + cloudpickle.dumps(value))


_OPEN: dict[bytes, object] = {}


def received(parcel) -> object:
    """The object of a parcel, opened once in a worker process; the last one is kept for later tasks."""
    import pickle

    raw = parcel.value
    if raw[:16] not in _OPEN:
        _OPEN.clear()
        _OPEN[raw[:16]] = pickle.loads(memoryview(raw)[16:])
    return _OPEN[raw[:16]]
