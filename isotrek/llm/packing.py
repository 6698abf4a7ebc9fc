"""Operator 5: packing into fixed windows by minimum bin slack.

Documents are cut into pieces of one window; the pieces' lengths (at most the
window, so their counts are a small table) are what the planner sees. Each
window starts with the longest length left and is filled by a subset-sum
dynamic program over bit sets: bit t of the state after a length says that t
tokens can be made of the lengths so far. The reachable total closest to
the window is traced back to counts of lengths, and the window is repeated as
often as the remaining counts allow. Pieces then find their place by an
equi-join of (length, rank among equal lengths) with the plan's ranges.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.llm.tables import dense_rank_by, written

#: Characters on which both libraries' patterns are known to agree; other texts go to the slower one.
SAME = re.compile(r"[\x00-\x1b\x20-\x7e\xa1-\xac\xae-ſ‐-‧€]*\Z")
#: Pieces of one length that a cell ranks: lengths with more have more cells.
CELL_PIECES = 250_000
PLAN = "length int, first long, last long, every int, nth int, sequence_0 long, at int"


def fill(counts: dict[int, int], window: int) -> list[tuple[int, dict[int, int]]]:
    """Minimum-slack windows: (times, {length: pieces of it in each}) until no piece is left."""
    left = {n: c for n, c in counts.items() if c > 0}
    out = []
    while left:
        seed = max(left)
        room = window - seed
        states, lengths, reach, mask = [], [], 1, (1 << (room + 1)) - 1
        for n in sorted((x for x in left if x <= room), reverse=True):
            states.append(reach)
            lengths.append(n)
            most, step = min(left[n] - (n == seed), room // n), 1
            while most > 0:  # binary splitting: any number up to most
                take = min(step, most)
                reach |= (reach << (n * take)) & mask
                most, step = most - take, step * 2
            if reach >> room & 1:
                break
        total, used = reach.bit_length() - 1, {seed: 1}
        for n, before in zip(reversed(lengths), reversed(states), strict=True):
            many = 0
            while not before >> (total - many * n) & 1:
                many += 1
            if many:
                used[n] = used.get(n, 0) + many
                total -= many * n
        times = min(left[n] // c for n, c in used.items())
        for n, c in used.items():
            left[n] -= times * c
            if not left[n]:
                del left[n]
        out.append((times, used))
    return out


def plan(counts: dict[int, int], window: int) -> list[tuple]:
    """Rows (length, first, last, every, nth, sequence_0, at): pieces ``first`` to ``last`` of a length go, ``every`` to a window,
    as number ``nth`` of them from token ``at`` on, to windows from ``sequence_0``."""
    rank: dict[int, int] = {}
    rows, sequence = [], 0
    for times, used in fill(counts, window):
        at = 0
        for n, c in sorted(used.items(), reverse=True):
            first = rank.get(n, 0)
            rank[n] = first + times * c
            rows.append((n, first, rank[n] - 1, c, 0, sequence, at))
            at += n * c
        sequence += times
    return rows


class Encoder:
    """Token ids as the tokenizers library gives them, by the faster library where both agree."""

    def __init__(self, json_path: str, ranks_path: str | None, pattern: str | None):
        from tokenizers import Tokenizer

        self.slow = Tokenizer.from_file(json_path)
        self.special = [x.content for x in self.slow.get_added_tokens_decoder().values()]
        self.fast = None
        if ranks_path:
            import base64

            import tiktoken

            with open(ranks_path, "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding("byte-level", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    def ids(self, text: str) -> np.ndarray:
        if self.fast is not None and SAME.match(text) and not any(s in text for s in self.special):
            return np.array(self.fast.encode_ordinary(text), np.uint32)
        return np.array(self.slow.encode(text, add_special_tokens=False).ids, np.uint32)


def pieces(docs: DataFrame, json_path: str, ranks_path: str | None = None, pattern: str | None = None, window: int = 1024, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Cut each document's ids (end id included) into whole windows and a rest: (id, start, length, ids_crc32, doc_tokens[, ids])."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(json_path, ranks_path, pattern)
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                rows, start, length, crc, total, kept = [], [], [], [], [], []
                for n, text in enumerate(part.column(1).to_pylist()):
                    ids = np.append(encoder.ids(text or ""), np.uint32(end_id)).astype("<u4")
                    for s in range(0, len(ids), window):
                        piece = ids[s : s + window]
                        rows.append(n)
                        start.append(s)
                        length.append(len(piece))
                        crc.append(zlib.crc32(piece.tobytes()))
                        total.append(len(ids))
                        kept.append(piece)
                arrays = [part.column(0).take(pa.array(rows, pa.int64())), *(pa.array(x, pa.int64()) for x in (start, length, crc, total))]
                names = ["id", "start", "length", "ids_crc32", "doc_tokens"]
                yield pa.RecordBatch.from_arrays(arrays + [pa.array(kept, pa.list_(pa.int64()))] * with_ids, names=names + ["ids"] * with_ids)

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"id {kind}, start long, length long, ids_crc32 long, doc_tokens long" + ", ids array<long>" * with_ids
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, schema).withColumnRenamed("id", id_col)


def pack(docs: DataFrame, json_path: str, ranks_path: str | None = None, pattern: str | None = None, window: int = 1024, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """The rows of ``pieces`` with (sequence_id from 0, offset): each sequence at most ``window`` tokens, without gaps.

    A null or empty text is its end id alone; an empty table gives no rows;
    repeated rows are packed each on its own. What reaches the driver are the
    counts of at most ``window`` lengths. The plan that is sent back has a row for each
    length in each pattern of a window: every pattern uses up a length or its count, so there are
    at most some thousands, whatever the rows. Ranks are found in cells of about
    CELL_PIECES pieces, so the table of first ranks has a row a length and one more for each CELL_PIECES rows.
    """
    spark = docs.sparkSession
    cut = written(pieces(docs, json_path, ranks_path, pattern, window, end_id, id_col, text_col, with_ids), "pieces")
    counts = {r.length: r.n for r in cut.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    ways = spark.createDataFrame(plan(counts, window), PLAN)
    many = {n: -(-c // CELL_PIECES) for n, c in counts.items() if c > CELL_PIECES}
    cells = F.lit(1)
    if many:
        cells = F.coalesce(F.element_at(F.create_map(*[F.lit(x) for pair in sorted(many.items()) for x in pair]), F.col("length")), cells)
    ranked = dense_rank_by(cut, ["length"], F.struct(id_col, "start"), [id_col, "start", "ids_crc32"], "_rank", cells=cells)
    way = ways.select(F.col("length").alias("_length"), "first", "last", "every", "sequence_0", "at")
    nth = F.col("_rank") - F.col("first")
    placed = ranked.join(F.broadcast(way), (F.col("length") == F.col("_length")) & F.col("_rank").between(F.col("first"), F.col("last")))
    return placed.withColumns({"sequence_id": (F.col("sequence_0") + F.floor(nth / F.col("every"))).cast("long"), "offset": (F.col("at") + (nth % F.col("every")) * F.col("length")).cast("long")}).drop("_rank", *way.columns)
