"""The hop index: which segments can be reached from a segment within one slot, at the fastest and at the slowest speed seen."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.operators.network import relax

#: Network rows that may be sent to every task; beyond it ``relaxed`` builds the lists by joins.
SENT_ROWS = 2_000_000


def relaxed(adjacency: DataFrame, speeds: DataFrame, slots: list[int], delta_s: int, kind: str, partial: str = "touch") -> DataFrame:
    """Hop lists (slot, kind, segment_id, dst_segment, cost_s) by rounds of joins over all slots at once.

    Entering a neighbour costs the seconds of the segment left. With ``touch`` the source
    itself is left at no cost; ``finish`` asks that it is crossed within the slot. Near lists
    always ask that.
    """
    cross, free = ("fast_s", partial == "touch") if kind == "far" else ("slow_s", False)
    if partial not in ("touch", "finish"):
        raise ValueError(f"partial: {partial}")
    own = speeds.where(F.col("slot").isin(slots)).select("segment_id", "slot", F.col(cross).cast("long").alias("step"))
    edges = adjacency.join(own.withColumnRenamed("segment_id", "src_segment"), "src_segment")
    # a slot's edges are told apart by ids of (slot, segment)
    wide = lambda c: F.col("slot").cast("long") * (1 << 40) + F.col(c)
    steps = edges.select(wide("src_segment").alias("src_segment"), wide("dst_segment").alias("dst_segment"), "step")
    first = edges.select("slot", F.col("src_segment").alias("source"), F.col("dst_segment").alias("segment_id"), (F.lit(0) if free else F.col("step")).cast("long").alias("cost")).where(F.col("cost") <= delta_s)
    itself = own.select("slot", F.col("segment_id").alias("source"), "segment_id", F.lit(0).cast("long").alias("cost"))
    starts = first.unionByName(itself.where(F.lit(False)))
    best = relax(starts.select("slot", "source", wide("segment_id").alias("segment_id"), "cost"), steps, ["slot", "source"], delta_s)
    rows = best.select("slot", "source", (F.col("segment_id") - F.col("slot").cast("long") * (1 << 40)).alias("dst"), "cost").unionByName(itself.withColumnRenamed("segment_id", "dst"))
    return rows.groupBy("slot", "source", "dst").agg(F.min("cost").cast("int").alias("cost_s")).select("slot", F.lit(kind).alias("kind"), F.col("source").alias("segment_id"), F.col("dst").alias("dst_segment"), "cost_s")


def build(adjacency: DataFrame, speeds: DataFrame, slots: list[int], delta_s: int, kind: str, partial: str = "touch", ring: bool = False) -> DataFrame:
    """Hop lists, by bounded searches in tasks where the network is small enough to send (a checked size), else by joins.

    ``ring`` leaves out of a Far list what the Near list has, and a segment itself.
    """
    slots = sorted(set(slots))
    if max(adjacency.limit(SENT_ROWS + 1).count(), speeds.where(F.col("slot").isin(slots)).limit(SENT_ROWS + 1).count()) > SENT_ROWS:
        rows = relaxed(adjacency, speeds, slots, delta_s, kind, partial)
    else:
        rows = _searched(adjacency, speeds, slots, delta_s, kind, partial)
    if not ring:
        return rows
    rows = rows.where("segment_id <> dst_segment")
    if kind == "near":
        return rows
    near = build(adjacency, speeds, slots, delta_s, "near")
    return rows.join(near.select("slot", "segment_id", "dst_segment"), ["slot", "segment_id", "dst_segment"], "left_anti")


def _searched(adjacency: DataFrame, speeds: DataFrame, slots: list[int], delta_s: int, kind: str, partial: str) -> DataFrame:
    """Bounded searches from every (slot, source): the network and the slots' seconds go to each task once, as arrays of a checked size."""
    spark = adjacency.sparkSession
    cross, free = ("fast_s", partial == "touch") if kind == "far" else ("slow_s", False)
    own = speeds.where(F.col("slot").isin(slots) & F.col(cross).isNotNull()).select("slot", "segment_id", F.col(cross).cast("long").alias("step"))
    edges, steps = adjacency.select("src_segment", "dst_segment").toPandas().to_numpy(np.int64), own.toPandas().to_numpy(np.int64)
    names = np.unique(np.concatenate([edges.ravel(), steps[:, 1]]))
    a, b = np.searchsorted(names, edges[:, 0]), np.searchsorted(names, edges[:, 1])
    order = np.argsort(a, kind="stable")
    first = np.concatenate([[0], np.cumsum(np.bincount(a, minlength=len(names)))])
    seconds = np.full((len(slots), len(names)), -1, np.int64)  # -1: cannot be left
    seconds[np.searchsorted(slots, steps[:, 0]), np.searchsorted(names, steps[:, 1])] = steps[:, 2]
    sent = spark.sparkContext.broadcast((names, first, b[order], np.array(slots), seconds))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, first, to, numbers, seconds = sent.value
        near = [to[first[i] : first[i + 1]].tolist() for i in range(len(names))]
        rows: list[np.ndarray] = []
        step_of: dict[int, list[int]] = {}

        def batch_of() -> pa.RecordBatch:
            slot, source, dst, cost = (np.concatenate([r[k] for r in rows]) for k in range(4))
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(slot, pa.int32()), pa.array([kind] * len(slot)), pa.array(names[source]), pa.array(names[dst]), pa.array(cost, pa.int32())], names=["slot", "kind", "segment_id", "dst_segment", "cost_s"])

        for batch in batches:
            held = 0
            for slot, segment in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                source = int(np.searchsorted(names, segment))
                if slot not in step_of:
                    step_of[slot] = seconds[int(np.searchsorted(numbers, slot))].tolist()
                step = step_of[slot]
                best, queue = {source: 0}, [(0, source)]
                while queue:
                    cost, at = heapq.heappop(queue)
                    if cost > best[at]:
                        continue
                    leave = 0 if free and at == source else step[at]
                    if leave < 0 or cost + leave > delta_s:
                        continue
                    for x in near[at]:
                        if cost + leave < best.get(x, delta_s + 1):
                            best[x] = cost + leave
                            heapq.heappush(queue, (cost + leave, x))
                n = len(best)
                rows.append((np.full(n, slot), np.full(n, source), np.fromiter(best, np.int64, n), np.fromiter(best.values(), np.int64, n)))
                held += n
                if held >= 100_000:
                    yield batch_of()
                    held = 0
            if rows:
                yield batch_of()

    tasks = max(spark.sparkContext.defaultParallelism * 2, len(steps) // 20_000)
    return own.select("slot", "segment_id").repartition(tasks, "slot", "segment_id").mapInArrow(search, "slot int, kind string, segment_id long, dst_segment long, cost_s int")


def table(near: DataFrame, far: DataFrame, slot: int) -> DataFrame:
    """(segment_id, near, far): both lists of one slot side by side, sorted."""
    both = near.unionByName(far).where(F.col("slot") == slot)
    sides = both.groupBy("segment_id").pivot("kind", ["near", "far"]).agg(F.array_sort(F.collect_list("dst_segment")))
    return sides.select("segment_id", F.coalesce("near", F.array().cast("array<long>")).alias("near"), F.coalesce("far", F.array().cast("array<long>")).alias("far"))


def check(near: DataFrame, far: DataFrame) -> DataFrame:
    """(rule, violations): near within far, every segment on its own list. All must be 0."""
    key = ["slot", "segment_id", "dst_segment"]
    outside = near.join(far, key, "left_anti").agg(F.count(F.lit(1)).alias("violations")).select(F.lit("near_in_far").alias("rule"), "violations")
    missing = far.groupBy("slot", "segment_id").agg(F.max((F.col("segment_id") == F.col("dst_segment")).cast("int")).alias("own")).agg(F.count(F.when(F.col("own") == 0, 1)).alias("violations")).select(F.lit("own_list").alias("rule"), "violations")
    return outside.unionByName(missing)

