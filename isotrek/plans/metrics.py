"""Measures of cost and accuracy."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isotrek.sources.sinks import noop

KEY = ["query_id", "segment_id"]


def timed(make: Callable[[], DataFrame], repeat: int = 3, warm: int = 1) -> float:
    """Median seconds of making a frame and running it into nothing."""
    spent = []
    for n in range(warm + repeat):
        began = time.perf_counter()
        noop(make())
        if n >= warm:
            spent.append(time.perf_counter() - began)
    return median(spent)


def reduction(own: float, baseline: float) -> float:
    """Share of the baseline's cost that is saved."""
    return 1 - own / baseline if baseline else 0.0


def covered_length(region: DataFrame, segments: DataFrame) -> DataFrame:
    """(query_id, segments, length_m) of the distinct segments of each region."""
    rows = region.select(*KEY).distinct().join(segments.select("segment_id", "length_m"), "segment_id")
    return rows.groupBy("query_id").agg(F.count(F.lit(1)).alias("segments"), F.sum("length_m").alias("length_m"))


def accuracy(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(query_id, both, found_only, truth_only, precision, recall, jaccard); an empty side has precision or recall 1."""
    a, b = found.select(*KEY).distinct().withColumn("a", F.lit(1)), truth.select(*KEY).distinct().withColumn("b", F.lit(1))
    n = lambda c: F.sum(F.when(c, 1).otherwise(0))
    rows = a.join(b, KEY, "full").groupBy("query_id").agg(n(F.col("a").isNotNull() & F.col("b").isNotNull()).alias("both"), n(F.col("b").isNull()).alias("found_only"), n(F.col("a").isNull()).alias("truth_only"))
    share = lambda x, y: F.round(F.when(y == 0, 1.0).otherwise(x / y), 6)
    x = F.col("both")
    return rows.select("query_id", "both", "found_only", "truth_only", share(x, x + F.col("found_only")).alias("precision"), share(x, x + F.col("truth_only")).alias("recall"), share(x, x + F.col("found_only") + F.col("truth_only")).alias("jaccard"))


def tightness(outer: DataFrame, inner: DataFrame, truth: DataFrame) -> DataFrame:
    """(query_id, outer, inner, answer, outside, inner_wrong): answers outside the outer region, inner segments that are no answers."""
    size = lambda df, name: df.select(*KEY).distinct().groupBy("query_id").agg(F.count(F.lit(1)).alias(name))
    out = size(outer, "outer")
    parts = (size(inner, "inner"), size(truth, "answer"), size(truth.join(outer, KEY, "left_anti"), "outside"), size(inner.join(truth, KEY, "left_anti"), "inner_wrong"))
    for part in parts:
        out = out.join(part, "query_id", "left")
    return out.na.fill(0)


def io(questions: DataFrame, verified: DataFrame, visits: DataFrame) -> DataFrame:
    """(query_id, verified_segments, rows_read): id-list rows that verifying these segments reads within [T, T+L)."""
    times = questions.select("query_id", "t_s", "dur_s").distinct()
    todo = verified.select(*KEY).distinct().join(times, "query_id")
    rows = visits.join(todo, "segment_id").where((F.col("tod_s") >= F.col("t_s")) & (F.col("tod_s") < F.col("t_s") + F.col("dur_s")))
    read = rows.groupBy("query_id").agg(F.count(F.lit(1)).alias("rows_read"))
    return todo.groupBy("query_id").agg(F.count(F.lit(1)).alias("verified_segments")).join(read, "query_id", "left").na.fill(0)


def scanned(df: DataFrame) -> dict[str, int]:
    """What a plan reads, observed while it runs: rows that its file scans gave out, files and bytes that they chose after pruning."""
    run = df._jdf.queryExecution()
    run.toRdd().count()
    out = {"rows": 0, "files": 0, "bytes": 0}

    def visit(node: object) -> None:
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            return visit(node.executedPlan())
        if name.endswith("QueryStageExec"):
            return visit(node.plan())
        if name == "FileSourceScanExec":
            own = node.metrics()
            for key, metric in (("rows", "numOutputRows"), ("files", "numFiles"), ("bytes", "filesSize")):
                out[key] += own.apply(metric).value()
        children = node.children()
        for i in range(children.size()):
            visit(children.apply(i))

    visit(run.executedPlan())
    return out


def stored(spark: SparkSession, path: str) -> dict[str, int]:
    """Files and bytes of a written index."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    size = where.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(where)
    return {"files": size.getFileCount(), "bytes": size.getLength()}


def index_size(rows: DataFrame, partition: str) -> DataFrame:
    """(partition value, rows, segments) of an index table."""
    return rows.groupBy(partition).agg(F.count(F.lit(1)).alias("rows"), F.approx_count_distinct("segment_id").alias("segments"))


def describe(records: DataFrame) -> DataFrame:
    """Days, objects, trajectories, records and the first and last time of day of a dataset."""
    return records.agg(F.countDistinct("day_no").alias("days"), F.countDistinct("object_id").alias("objects"), F.countDistinct("object_id", "day_no").alias("trajectories"), F.count(F.lit(1)).alias("records"), F.min("tod_s").alias("first_s"), F.max("tod_s").alias("last_s"))
