"""Operator 8: benchmark decontamination by spaced seeds.

A seed looks at a few words of a span and ignores the positions that its mask
leaves out, so a substituted word spoils only the seeds that look at it. All
seeds of the benchmark are hashed; a document's seeds that are among them
place an item on a diagonal of the document, along which the longest stretch
with few enough substitutions is the overlap. The masks miss no overlap: every
pattern of 13 or more matched words with at most one in five substituted holds
one of MASKS whole, and where less is asked for, a seed is a run of words so short
that the substitutions allowed cannot break every run (``run_of``).
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from fractions import Fraction
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.llm.tables import received, sent

#: Positions of a span of words that each seed looks at, and the matched words and share from which on these masks miss nothing.
MASKS, MASKS_FROM = ((0, 1, 2, 3, 4), (0, 1, 2, 4, 5)), (13, Fraction(4, 5))
WORDS = re.compile(r"\w+")
#: Text of benchmark items that is sent to the executors at once, and the most bytes that it may make (about 10 a byte of text are made).
ITEM_BYTES, PARCEL_BYTES = 4 << 20, 128 << 20
#: Seed hits that are laid out at once.
PAIRS = 1 << 21
FACTORS = np.array([pow(0x9E3779B97F4A7C15, k + 1, 1 << 64) for k in range(6)], np.uint64)


def words_of(text: str | None) -> list[str]:
    return WORDS.findall((text or "").lower())


def seeds(codes: np.ndarray, mask: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """(starts, hashes) of the seeds whose looked-at words are all known (not 0)."""
    n = len(codes) - mask[-1]
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    known = codes != 0
    good = known[:n].copy()
    for k in mask[1:]:
        good &= known[k : k + n]
    at = np.flatnonzero(good)
    with np.errstate(over="ignore"):
        h = sum(codes[at + k].astype(np.uint64) * f for k, f in zip(mask, FACTORS, strict=False))
        h = h ^ (h >> np.uint64(31))
    return at, np.asarray(h, np.uint64) * np.uint64(1) if len(at) else np.zeros(0, np.uint64)


def run_of(n: int, least: int, share: Fraction) -> int:
    """Matched words that stand side by side in every overlap with an item of n words: m of them are cut by at most the substitutions allowed."""
    runs = (-(-m // (1 + min(n - m, int(m / share) - m if share > 0 else n))) for m in range(least, n + 1))
    return min(min(runs, default=1), len(FACTORS))


class Items:
    """The benchmark's words as codes, and where each seed occurs."""

    def __init__(self, rows: list[tuple[int, str | None]], min_words: int, identity: float):
        self.vocabulary: dict[str, int] = {}
        self.ids, self.codes, self.least, self.share = [], [], [], Fraction(str(identity))
        for item, text in rows:
            words = words_of(text)
            if words:
                self.ids.append(item)
                self.codes.append(np.array([self.vocabulary.setdefault(w, len(self.vocabulary) + 1) for w in words], np.int32))
                self.least.append(max(1, min(min_words, -int(-self.share * len(words) // 1))))
        by_mask: dict[tuple[int, ...], list[int]] = {}
        for n, (c, least) in enumerate(zip(self.codes, self.least, strict=True)):
            enough = least >= MASKS_FROM[0] and self.share >= MASKS_FROM[1]
            for mask in MASKS if enough else (tuple(range(run_of(len(c), least, self.share))),):
                by_mask.setdefault(mask, []).append(n)
        self.tables = []
        for mask, own in by_mask.items():
            found = [seeds(self.codes[n], mask) for n in own]
            h, start = np.concatenate([h for _, h in found]), np.concatenate([at for at, _ in found])
            item = np.repeat(np.array(own, np.int32), [len(at) for at, _ in found])
            order = np.argsort(h, kind="stable")
            self.tables.append((mask, h[order], item[order], start[order].astype(np.int32)))

    def code(self, words: list[str]) -> np.ndarray:
        return np.fromiter(map(self.vocabulary.get, words, repeat(0)), np.int32, len(words))

    def overlap(self, codes: np.ndarray, n: int, shift: int) -> tuple[int, int, int] | None:
        """Longest stretch along a diagonal with the share of matches asked for, from a match to a match: (first word in the document, words, matched), if long enough.

        No other such stretch has more matches: one with m could be drawn out to m / share words.
        """
        item = self.codes[n]
        low, high = max(0, shift), min(len(codes), shift + len(item))
        same = codes[low:high] == item[low - shift : high - shift]
        if np.count_nonzero(same) < self.least[n]:
            return None
        cost, span = self.share.numerator, self.share.denominator
        total = np.concatenate([[0], np.cumsum(np.where(same, span - cost, -cost))])
        first = np.searchsorted(-np.minimum.accumulate(total), -total)  # the first sum that each one is not below
        stop = int(np.argmax(np.arange(len(total)) - first))
        hits = np.flatnonzero(same[first[stop] : stop])
        if len(hits) < self.least[n]:
            return None
        return low + int(first[stop] + hits[0]), int(hits[-1] + 1 - hits[0]), len(hits)

    def found(self, text: str | None) -> list[tuple[int, int, int, int]]:
        """(item, first word, words, matched) of the best overlap with each item."""
        words = words_of(text)
        codes = self.code(words)
        if not codes.any():
            return []
        diagonals: list[np.ndarray] = []
        for mask, hashes, item, start in self.tables:
            at, h = seeds(codes, mask)
            low, high = np.searchsorted(hashes, h, "left"), np.searchsorted(hashes, h, "right")
            hit = np.flatnonzero(high > low)
            many = (high - low)[hit]
            ends = np.cumsum(many)
            # a few million (seed, occurrence) pairs at a time; only different diagonals are kept
            cuts = [0, *np.flatnonzero(np.diff(ends // PAIRS)) + 1, len(hit)]
            for s, e in zip(cuts, cuts[1:], strict=False):
                if e > s:
                    own = many[s:e]
                    place = np.arange(own.sum()) - np.repeat(np.cumsum(own) - own, own) + np.repeat(low[hit[s:e]], own)
                    shift = np.repeat(at[hit[s:e]], own) - start[place]
                    diagonals.append(np.unique(item[place].astype(np.int64) << 32 | (shift + (1 << 31))))
        if not diagonals:
            return []
        both = np.unique(np.concatenate(diagonals))
        best: dict[int, tuple[int, int, int]] = {}
        for n, shift in zip((both >> 32).tolist(), ((both & 0xFFFFFFFF) - (1 << 31)).tolist(), strict=True):
            hit = self.overlap(codes, n, shift)
            if hit and (n not in best or hit[2] > best[n][2]):
                best[n] = hit
        return [(self.ids[n], *hit) for n, hit in sorted(best.items())]


def _parts(benchmark: DataFrame, min_words: int, identity: float, id_col: str, text_col: str) -> Iterator:
    """The benchmark in parts of about ITEM_BYTES, each broadcast with a check of its size."""
    rows = benchmark.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where(F.col("text").isNotNull())
    size = rows.agg(F.sum(F.octet_length("text")).alias("n")).first().n or 0
    parts = max(1, -(-size // ITEM_BYTES))
    for part in range(parts):
        own = rows if parts == 1 else rows.where(F.pmod(F.xxhash64("id", "text"), F.lit(parts)) == part)
        items = Items(sorted(((r.id, r.text) for r in own.collect()), key=lambda x: (x[0] is None, x[0], x[1])), min_words, identity)
        parcel = sent(benchmark.sparkSession, items)
        if len(parcel.value) > PARCEL_BYTES:
            raise ValueError(f"{len(parcel.value)} bytes of seeds in one part of the benchmark: lower ITEM_BYTES")
        yield parcel


def contaminated(docs: DataFrame, benchmark: DataFrame, min_words: int = 13, identity: float = 0.8, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """(id, item_id, first_word, n_words, n_matched): one row for each document and item that overlap.

    An overlap has at least ``min_words`` matched words (or the share
    ``identity`` of a shorter item, of one word or more) and at least the share
    ``identity`` of its words matched; none is missed. Of an item's overlaps the
    one with most matched words is given, from its first matched word to its last. Words are
    runs of letters, digits and underscores, lower case. Null or empty texts on either
    side overlap with nothing; repeated rows are reported each. A benchmark of
    more than 4 MB is taken in parts, each one pass over the documents.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    source = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    out = None
    for parcel in _parts(benchmark, min_words, identity, item_col, item_text):

        def run(batches: Iterator[pa.RecordBatch], parcel=parcel) -> Iterator[pa.RecordBatch]:
            items = received(parcel)
            for batch in batches:
                for at in range(0, batch.num_rows, 1024):
                    part = batch.slice(at, 1024)
                    rows = [(n, *hit) for n, text in enumerate(part.column(1)) for hit in items.found(text.as_py())]
                    if rows:
                        n, *rest = zip(*rows, strict=True)
                        yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(n, pa.int64())), *(pa.array(c, pa.int64()) for c in rest)], names=["id", "item_id", "first_word", "n_words", "n_matched"])

        found = source.mapInArrow(run, f"id {kind}, item_id long, first_word long, n_words long, n_matched long")
        out = found if out is None else out.unionByName(found)
    return out.withColumnRenamed("id", id_col)


def clean_documents(docs: DataFrame, benchmark: DataFrame, min_words: int = 13, identity: float = 0.8, text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """The rows of ``docs`` that overlap with no item, all columns as they are; nothing is shuffled."""
    at = docs.columns.index(text_col)
    for parcel in _parts(benchmark, min_words, identity, item_col, item_text):

        def run(batches: Iterator[pa.RecordBatch], parcel=parcel) -> Iterator[pa.RecordBatch]:
            items = received(parcel)
            for batch in batches:
                for s in range(0, batch.num_rows, 1024):
                    part = batch.slice(s, 1024)
                    keep = [not items.found(text.as_py()) for text in part.column(at)]
                    yield part.filter(pa.array(keep, pa.bool_()))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
