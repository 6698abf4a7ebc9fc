"""Operator 2: shards of near-equal bytes by histogram sort (DataFrame functions only).

Rows are ordered by (hash of the text, hash of the id, id). Rounds of probes
count the exact bytes below candidate boundaries: a round cuts the intervals
that still hold a wanted boundary into 4096 parts each, in all partitions at
once, until an interval is as narrow as the tolerance or a single key. Equal
texts lie side by side, so a boundary cuts at most one group of copies, and
only where moving it to the group's edge would break the tolerance. Then rows
move once.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from isotrek.llm.tables import dense_rank_by, written

#: Bits of the key that one round of probes resolves.
STEP = 12
#: Rounds over both hashes of the key: 64 bits each.
SHIFTS = (52, 40, 28, 16, 4, 0)


@dataclass(frozen=True)
class Splitter:
    """Rows with (h1, h2) at or above this pair lie behind the boundary."""

    h1: int
    h2: int


def sized(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, size, text_crc32, h1, h2); a null text has size 1, as an empty one, and its own h1."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), F.xxhash64(text).alias("h1"), F.xxhash64(F.col(id_col), F.lit(17)).alias("h2"))


@dataclass
class Probe:
    """An interval of keys that holds a boundary: bytes before it and within, the level and place of its prefix."""

    target: float
    before: int
    within: int
    level: int
    prefix: int
    group: int | None  # the single h1 of the interval, once known


def find_splitters(keys: DataFrame, shards: int, tolerance: float = 0.002) -> list[Splitter]:
    """Splitters of ``shards`` near-equal byte ranges.

    Each round sends at most 4096 counts per open boundary to the driver, which
    doesn't grow with the rows.
    """
    total = keys.agg(F.sum("size").alias("n")).first().n or 0
    slack = total / shards * tolerance
    levels = [(c, s) for c in ("h1", "h2") for s in SHIFTS]
    open_ = [Probe(total * i / shards, 0, total, -1, 0, None) for i in range(1, shards)] if total else []
    done: dict[float, Splitter] = {}
    while open_:
        places = {(p.level, p.prefix, p.group) for p in open_}
        counts: dict[tuple, list] = {}
        for level in {x[0] for x in places}:
            inside = [x for x in places if x[0] == level]
            column, shift = levels[level + 1]
            rows = keys
            if level >= 0:
                rows = keys.where(_at(levels, inside))
            group = F.when(F.lit(column == "h2"), F.col("h1"))
            parent = F.shiftright(levels[level][0], levels[level][1]) if level >= 0 and levels[level][0] == column else F.lit(0).cast("long")
            found = rows.groupBy(group.alias("g"), parent.alias("parent"), F.shiftright(column, shift).alias("prefix")).agg(F.sum("size").alias("bytes"), F.min("h1").alias("lo"), F.max("h1").alias("hi"))
            for r in found.collect():
                counts.setdefault((level, r.parent, r.g), []).append(r)
        still = []
        for p in open_:
            column, shift = levels[p.level + 1]
            key = (p.level, p.prefix if p.level >= 0 and levels[p.level][0] == column else 0, p.group if column == "h2" else None)
            below = p.before
            for r in sorted(counts[key], key=lambda r: r.prefix):
                if below + r.bytes >= p.target:
                    break
                below += r.bytes
            edge = lambda value: Splitter(value, -(1 << 63)) if column == "h1" else Splitter(p.group, value)  # noqa: B023, E731
            start, stop = r.prefix << shift, (r.prefix + 1) << shift
            near_start = p.target - below <= below + r.bytes - p.target
            last = p.level + 1 == len(levels) - 1
            if min(p.target - below, below + r.bytes - p.target) <= slack or last:
                done[p.target] = edge(start) if near_start else edge(stop) if stop < 1 << 63 else Splitter((1 << 63) - 1, (1 << 63) - 1)
            elif column == "h1" and r.lo == r.hi:  # one group of copies, too large to stay whole: go on by the id's hash
                still.append(Probe(p.target, below, r.bytes, len(SHIFTS) - 1, r.lo, r.lo))
            else:
                still.append(Probe(p.target, below, r.bytes, p.level + 1, r.prefix, p.group))
        open_ = still
    return [done[t] for t in sorted(done)]


def _at(levels: list[tuple[str, int]], places: list[tuple]) -> Column:
    level = places[0][0]
    column, shift = levels[level]
    here = F.lit(False)
    for _, prefix, group in places:
        here = here | ((F.shiftright(column, shift) == prefix) & (F.lit(True) if group is None else F.col("h1") == group))
    return here


def shard_of(splitters: list[Splitter], h1: str = "h1", h2: str = "h2") -> Column:
    """The number of splitters at or below a row's key."""
    out = F.lit(0)
    for s in splitters:
        out = out + ((F.col(h1) > s.h1) | ((F.col(h1) == s.h1) & (F.col(h2) >= s.h2))).cast("int")
    return out


def shard(docs: DataFrame, shards: int = 16, tolerance: float = 0.002, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, size, text_crc32, law, shard, slot, grown_shard): shards 0.. of near-equal bytes, slots without gaps.

    Texts and ids may be null or repeat. With fewer rows than shards some
    shards stay empty; an empty table gives no rows. Rows of one shard are
    ranked in 256 cells by the id's hash, so that no task holds a shard.
    """
    keys = written(sized(docs, id_col, text_col), "shard-keys")
    placed = keys.withColumn("shard", shard_of(find_splitters(keys, shards, tolerance)).cast("int"))
    out = dense_rank_by(placed, ["shard"], F.col("h2"), ["h1", "h2", id_col, "size"], "slot", cells=256)
    return out.select(id_col, "size", "text_crc32", F.lit("bytes").alias("law"), "shard", F.col("slot").cast("long"), F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, shards: int = 16, files: int = 8, tolerance: float = 0.002, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Exchange whole rows once and write them, all columns as they are, under ``path``/_shard=N, ``files`` files each, sorted by key.

    Columns named _h1, _h2, _shard or _file are refused.
    """
    own = ["_h1", "_h2", "_shard", "_file"]
    if clash := sorted(set(own) & set(docs.columns)):
        raise ValueError(f"columns of these names are made here: {clash}")
    keys = written(sized(docs, id_col, text_col), "shard-keys")
    number = shard_of(find_splitters(keys, shards, tolerance), "_h1", "_h2").cast("int")
    hashed = docs.withColumns({"_h1": F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))), "_h2": F.xxhash64(F.col(id_col), F.lit(17))})
    placed = hashed.withColumns({"_shard": number, "_file": F.pmod("_h2", F.lit(files))})
    placed.repartition(shards * files, "_shard", "_file").sortWithinPartitions("_shard", "_h1", "_h2").drop("_h1", "_h2", "_file").write.partitionBy("_shard").parquet(path)
