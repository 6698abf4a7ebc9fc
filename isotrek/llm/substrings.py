"""Operator 7: repeated passages by fixed-block anchors.

Every document is indexed by its non-overlapping blocks of 25 words (anchors)
and probes that index with each rolling window of 25 words. A passage of 50
words that occurs in two documents covers a whole anchor of either, so each
repeat is hit. Around each hit the 50-word windows that hold it are compared
exactly (64-bit hashes of their word sequence), which extends the hits to
maximal repeats; words of a window that also starts in a document with a
smaller id are covered.

Hashes travel as packed arrays, one row for each task slice and bucket of the
hash range, so that an exchange costs a few bytes a word. What a slice can tell by
itself never leaves it: of a hash that several of its documents hold, one document
goes on for all, so a passage of very many documents has at most one entry a
slice. A bucket is read once, as a stream sorted by Spark: a task holds its distinct
hashes with one document each, whatever number of documents share one.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.llm.tables import scratch, written

#: Text bytes that a task hashes at a time.
SLICE = 4 << 20
#: Words for one bucket of hashes, and the fewest bits that number the buckets.
BUCKET_WORDS, LEAST_BITS = 1 << 20, 10
#: Entries of a bucket that are worked on at once.
STEP = 1 << 20
#: Kinds of rows in the exchange, in the order that a bucket is read: anchors, then all else; findings pass through.
ANCHORS, PROBES, FOUND = 0, 1, 2
EXCHANGED = "bucket int, kind int, doc_id long, raw binary"
FACTOR = np.uint64(0x9E3779B97F4A7C15)
INVERSE = np.uint64(pow(int(FACTOR), -1, 1 << 64))


def rolling(words: np.ndarray, width: int, salt: int = 0) -> np.ndarray:
    """64-bit hash of each run of ``width`` words of an array of word hashes."""
    n = len(words)
    if n < width:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        powers = np.cumprod(np.concatenate([[np.uint64(1)], np.full(n - 1, FACTOR)]), dtype=np.uint64)
        sums = np.concatenate([[np.uint64(0)], np.cumsum((words ^ np.uint64(salt)) * powers, dtype=np.uint64)])
        back = np.cumprod(np.concatenate([[np.uint64(1)], np.full(n - width, INVERSE)]), dtype=np.uint64)
        h = (sums[width:] - sums[: n - width + 1]) * back
        h ^= h >> np.uint64(33)
        h *= np.uint64(0xFF51AFD7ED558CCD)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xC4CEB9FE1A85EC53)
        h ^= h >> np.uint64(32)
    return h


def word_hashes(words: list[bytes]) -> np.ndarray:
    import xxhash

    return np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))


def pack_entries(hashes: np.ndarray, docs: np.ndarray) -> bytes:
    """Hashes as they are; document ids as differences, byte plane by byte plane."""
    with np.errstate(over="ignore"):
        steps = np.diff(docs, prepend=np.int64(0)).view(np.uint8).reshape(-1, 8).T.tobytes()
    return len(hashes).to_bytes(4, "little") + hashes.tobytes() + zlib.compress(steps, 1)


def unpack_entries(raw: bytes, kind: type) -> tuple[np.ndarray, np.ndarray]:
    n, size = int.from_bytes(raw[:4], "little"), np.dtype(kind).itemsize
    planes = np.frombuffer(zlib.decompress(raw[4 + n * size :]), np.uint8)
    with np.errstate(over="ignore"):
        docs = np.cumsum(np.ascontiguousarray(planes.reshape(8, n).T).view(np.int64).ravel(), dtype=np.int64)
    return np.frombuffer(raw, kind, n, 4), docs


def dealt(hashes: np.ndarray, docs: np.ndarray, bits: int, kind: type) -> Iterator[tuple[int, bytes]]:
    """Entries by bucket (top bits of the hash); 32-bit entries keep the bits that follow."""
    bucket = (hashes >> np.uint64(64 - bits)).astype(np.uint16 if bits <= 16 else np.uint32)
    order = np.argsort(bucket, kind="stable")
    bucket, docs = bucket[order], docs[order]
    hashes = hashes[order] if kind is np.uint64 else ((hashes[order] >> np.uint64(32 - bits)) & np.uint64(0xFFFFFFFF)).astype(np.uint32)
    cuts = np.flatnonzero(np.diff(bucket)) + 1
    for s, e in zip([0, *cuts], [*cuts, len(bucket)], strict=True):
        if e > s:
            yield int(bucket[s]), pack_entries(hashes[s:e], docs[s:e])


def by_hash(hashes: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hashes, docs) sorted by both, and where each run of equal hashes starts; its smallest and largest document."""
    order = np.lexsort((docs, hashes))
    h, d = hashes[order], docs[order]
    starts = np.concatenate([[0], np.flatnonzero(h[1:] != h[:-1]) + 1]) if len(h) else np.zeros(0, np.int64)
    ends = np.concatenate([starts[1:], [len(h)]]).astype(np.int64) - 1
    return h, d, starts, d[starts], d[ends]


def found_rows(docs: np.ndarray, hashes: np.ndarray) -> tuple[pa.Array, pa.Array]:
    """One row a document with its hashes."""
    order = np.argsort(docs, kind="stable")
    d, h = docs[order], hashes[order]
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(d)) + 1, [len(d)]])
    return pa.array(d[cuts[:-1]]), pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.array(h.astype(np.uint64).view(np.int64)))


class Shared:
    """Of anchors' hashes: which are held by two documents. Every entry that is, is given out once, as soon as that is known."""

    def __init__(self, kind: type):
        self.hashes, self.doc, self.known, self.many = np.zeros(0, kind), np.zeros(0, np.int64), np.zeros(0, bool), np.zeros(0, bool)

    def add(self, hashes: np.ndarray, docs: np.ndarray, anchors: bool = False) -> tuple[np.ndarray, np.ndarray]:
        if anchors:  # all of them come before any other entry
            new = np.setdiff1d(hashes, self.hashes)
            order = np.argsort(np.concatenate([self.hashes, new]), kind="stable")
            grown = lambda old: np.concatenate([old, np.zeros(len(new), old.dtype)])[order]
            self.hashes, self.doc, self.known, self.many = np.concatenate([self.hashes, new])[order], grown(self.doc), grown(self.known), grown(self.many)
        at = np.minimum(np.searchsorted(self.hashes, hashes), max(0, len(self.hashes) - 1))
        hit = self.hashes[at] == hashes if len(self.hashes) else np.zeros(len(hashes), bool)
        if not hit.any():
            return hashes[:0], docs[:0]
        h, d, starts, low, high = by_hash(at[hit], docs[hit])
        own = h[starts]
        new = ~self.known[own]
        was, first = self.many[own], np.where(new, low, self.doc[own])
        now = was | (low != high) | (first != low)
        self.doc[own], self.known[own], self.many[own] = first, True, now
        out = np.repeat(now, np.diff(np.concatenate([starts, [len(h)]])))
        waited = now & ~was & ~new  # the document kept so far comes out with the second one
        return np.concatenate([self.hashes[h[out]], self.hashes[own[waited]]]), np.concatenate([d[out], first[waited]])


class Later:
    """Of all hashes: every document but the smallest that holds one. A document comes out when a smaller one is known."""

    def __init__(self, kind: type):
        self.hashes, self.least = np.zeros(0, kind), np.zeros(0, np.int64)

    def add(self, hashes: np.ndarray, docs: np.ndarray, anchors: bool = True) -> tuple[np.ndarray, np.ndarray]:
        h, d, starts, low, _ = by_hash(hashes, docs)
        own = h[starts]
        out_h, out_d = [], []
        least = np.repeat(low, np.diff(np.concatenate([starts, [len(h)]])))
        at = np.minimum(np.searchsorted(self.hashes, own), max(0, len(self.hashes) - 1))
        old = self.hashes[at] == own if len(self.hashes) else np.zeros(len(own), bool)
        before = self.least[at[old]] if old.any() else np.zeros(0, np.int64)
        more = d > least
        out_h.append(h[more])
        out_d.append(d[more])
        # of the smallest ones before and now, the larger comes out
        mine = low[old]
        differ = before != mine
        out_h.append(own[old][differ])
        out_d.append(np.maximum(before, mine)[differ])
        if old.any():
            self.least[at[old]] = np.minimum(before, mine)
        if not old.all():
            all_h, all_d = np.concatenate([self.hashes, own[~old]]), np.concatenate([self.least, low[~old]])
            order = np.argsort(all_h, kind="stable")
            self.hashes, self.least = all_h[order], all_d[order]
        return np.concatenate(out_h), np.concatenate(out_d)


def matched(rows: DataFrame, kind: type, earlier: bool) -> DataFrame:
    """rows: EXCHANGED. (doc_id, hashes) of the entries whose anchor hash occurs in another document.

    With ``earlier`` only in a document with a smaller id, and every entry is an anchor.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bucket, what, state, held = None, None, None, []

        def flush() -> Iterator[pa.RecordBatch]:
            if held:
                h, d = state.add(np.concatenate([x[0] for x in held]), np.concatenate([x[1] for x in held]), what == ANCHORS)
                held.clear()
                if len(h):
                    whole = h if kind is np.uint64 else (np.uint64(bucket) << np.uint64(32)) | h.astype(np.uint64)
                    yield pa.RecordBatch.from_arrays(list(found_rows(d, whole)), names=["doc_id", "hashes"])

        size, passed = 0, []

        def passing() -> pa.RecordBatch:
            rows = [(doc, np.frombuffer(raw, np.int64)) for doc, raw in passed]
            passed.clear()
            return pa.RecordBatch.from_arrays([pa.array([x[0] for x in rows]), pa.array([x[1] for x in rows], pa.list_(pa.int64()))], names=["doc_id", "hashes"])

        for batch in batches:
            for b, k, doc, raw in zip(*(batch.column(c).to_pylist() for c in range(4)), strict=True):
                if b != bucket or k != what or size >= STEP:
                    yield from flush()
                    size = 0
                if b != bucket:
                    state = (Later if earlier else Shared)(kind)
                bucket, what = b, k
                if k == FOUND:
                    passed.append((doc, raw))
                    if len(passed) >= 512:
                        yield passing()
                else:
                    held.append(unpack_entries(raw, kind))
                    size += len(held[-1][0])
        if passed:
            yield passing()
        yield from flush()

    return rows.repartition("bucket").sortWithinPartitions("bucket", "kind").mapInArrow(run, "doc_id long, hashes array<long>")


def _slices(batches: Iterator[pa.RecordBatch], text: int) -> Iterator[pa.RecordBatch]:
    """Batches cut into runs of rows with about SLICE bytes of text."""
    for batch in batches:
        if not batch.num_rows:
            continue
        offsets = np.cumsum([0] + [len(x) if x is not None else 0 for x in (s.as_buffer() if s.is_valid else None for s in batch.column(text))])
        start = 0
        while start < batch.num_rows:
            stop = max(start + 1, int(np.searchsorted(offsets, offsets[start] + SLICE, "right")) - 1)
            yield batch.slice(start, stop - start)
            start = stop


def _words(text: pa.Scalar) -> list[bytes]:
    return bytes(text.as_buffer()).split() if text.is_valid else []


def _entries(batches: Iterator[pa.RecordBatch], width: int, make: Callable) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(hashes, documents, whether an anchor) of each slice."""
    for part in _slices(batches, 1):
        ids, hashes, docs, anchors = part.column(0).to_pylist(), [], [], []
        for n, text in enumerate(part.column(1)):
            words = _words(text)
            if len(words) >= width and ids[n] is not None:
                h, anchor = make(word_hashes(words), part, n)
                hashes.append(h)
                docs.append(np.full(len(h), ids[n], np.int64))
                anchors.append(anchor)
        if hashes:
            yield np.concatenate(hashes), np.concatenate(docs), np.concatenate(anchors)


def _packed(batches: Iterator[pa.RecordBatch], width: int, make: Callable, bits: int, kind: type, earlier: bool) -> Iterator[pa.RecordBatch]:
    """Rows of EXCHANGED for each slice: entries of the buckets, and what the slice found by itself."""
    for hashes, docs, anchors in _entries(batches, width, make):
        keep, found = (_first_of_each if earlier else _one_of_shared)(hashes, docs, anchors)
        rows = []
        for what, own in ((ANCHORS, keep & anchors), (PROBES, keep & ~anchors)):
            rows += [(b, what, None, raw) for b, raw in dealt(hashes[own], docs[own], bits, kind)]
        if found.any():
            h = hashes[found] if kind is np.uint64 else ((hashes[found] >> np.uint64(64 - bits)) << np.uint64(32)) | ((hashes[found] >> np.uint64(32 - bits)) & np.uint64(0xFFFFFFFF))
            # rows that only pass through go to any bucket
            for doc, own in zip(*(x.to_pylist() for x in found_rows(docs[found], h)), strict=True):
                rows.append((doc % (1 << bits), FOUND, doc, np.array(own, np.int64).tobytes()))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int32(), pa.int64(), pa.binary()), strict=True)], names=["bucket", "kind", "doc_id", "raw"])


def _first_of_each(hashes: np.ndarray, docs: np.ndarray, anchors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(entries to send, entries found): the smallest document of each hash goes on, later ones are found here."""
    order = np.lexsort((docs, hashes))
    h, d = hashes[order], docs[order]
    start = np.concatenate([[True], h[1:] != h[:-1]])
    least = d[np.maximum.accumulate(np.where(start, np.arange(len(h)), 0))]
    keep, found = np.zeros(len(h), bool), np.zeros(len(h), bool)
    keep[order], found[order] = start, d > least
    return keep, found


def _one_of_shared(hashes: np.ndarray, docs: np.ndarray, anchors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(entries to send, entries found): of a hash that two documents hold here, one of them as an anchor, all are found and one anchor goes on."""
    order = np.lexsort((~anchors, hashes))
    h, d, a = hashes[order], docs[order], anchors[order]
    start = np.concatenate([[True], h[1:] != h[:-1]])
    at = np.flatnonzero(start)
    many = np.diff(np.concatenate([at, [len(h)]]))
    shared = a[at] & (np.minimum.reduceat(d, at) != np.maximum.reduceat(d, at))
    shared = np.repeat(shared, many)
    keep, found = np.zeros(len(h), bool), np.zeros(len(h), bool)
    keep[order], found[order] = ~shared | start, shared
    return keep, found


def _near_hits(words: np.ndarray, hits: list[int], width: int, block: int, bits: int) -> np.ndarray:
    """Starts of the windows that hold a hit block."""
    own = rolling(words, block)
    own = ((own >> np.uint64(64 - bits)) << np.uint64(32)) | ((own >> np.uint64(32 - bits)) & np.uint64(0xFFFFFFFF))
    at = np.flatnonzero(np.isin(own, np.array(hits, np.int64).view(np.uint64)))
    starts = len(words) - width + 1
    marks = np.zeros(starts + 1, np.int64)
    np.add.at(marks, np.clip(at - (width - block), 0, starts), 1)
    np.add.at(marks, np.clip(at + 1, 0, starts), -1)
    return np.flatnonzero(np.cumsum(marks[:-1]) > 0)


def covered(words: np.ndarray, flagged: list[int], width: int, salt: int) -> np.ndarray:
    """Whether each word lies in a window whose hash is flagged."""
    own = np.isin(rolling(words, width, salt), np.array(flagged, np.int64).view(np.uint64))
    marks = np.zeros(len(words) + 1, np.int64)
    at = np.flatnonzero(own)
    np.add.at(marks, at, 1)
    np.add.at(marks, at + width, -1)
    return np.cumsum(marks[:-1]) > 0


WINDOW_SALT = 0x5BD1E9955BD1E995


def word_digests(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, n_words, sha256) of every text's words joined by one space; a null text has none."""
    joined = F.trim(F.regexp_replace(F.coalesce(F.col(text_col), F.lit("")), r"[\x20\x09-\x0D]+", " "))
    spaces = F.octet_length(joined) - F.octet_length(F.replace(joined, F.lit(" "), F.lit("")))
    return docs.select(F.col(id_col).alias("doc_id"), F.when(joined == "", 0).otherwise(spaces + 1).cast("long").alias("n_words"), F.sha2(F.encode(joined, "UTF-8"), 256).alias("sha256"))


def repeated_passages(docs: DataFrame, window: int = 50, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """(id, n_words, n_removed, kept_sha256[, kept_text]): one row per input row.

    Removes each word covered by a window of ``window`` words that also starts
    in a document with a smaller id. Documents with equal words are
    compared by digest: all but the smallest id of them lose every window.
    ``kept_text`` is null where nothing is removed. A null text has no words;
    rows without an id keep all words and count as no one's source; rows that repeat
    an id are no smaller than each other.
    """
    block = (window + 1) // 2
    with scratch():
        base = written(word_digests(docs, id_col, text_col), "words")
        total = base.agg(F.sum("n_words").alias("n")).first().n or 0
        bits = min(24, max(LEAST_BITS, (total // BUCKET_WORDS).bit_length()))
        copies = base.where((F.col("n_words") >= window) & F.col("doc_id").isNotNull()).groupBy("sha256").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("other")).where("first <> other").select("sha256", "first")
        marked = written(base.join(written(copies, "copies"), "sha256", "left").withColumn("copy", F.coalesce(F.col("doc_id") > F.col("first"), F.lit(False))).drop("first"), "marked", keep=True)
        source = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).where(F.col("doc_id").isNotNull() & (F.octet_length("text") >= 2 * window - 1))

        def probes(words: np.ndarray, part: pa.RecordBatch, n: int) -> tuple[np.ndarray, np.ndarray]:
            h = rolling(words, block)
            return h, np.arange(len(h)) % block == 0

        probed = source.mapInArrow(lambda b: _packed(b, window, probes, bits, np.uint32, False), EXCHANGED)
        hits = matched(probed, np.uint32, earlier=False).groupBy("doc_id").agg(F.flatten(F.collect_list("hashes")).alias("hits"))
        only_copies = marked.groupBy("doc_id").agg(F.min("copy").alias("copy")).where("copy")
        hits = written(hits.join(only_copies, "doc_id", "left_anti"), "hits")
        work = written(source.join(hits, "doc_id"), "hit-texts")

        def windows(words: np.ndarray, part: pa.RecordBatch, n: int) -> tuple[np.ndarray, np.ndarray]:
            at = _near_hits(words, part.column(2)[n].as_py(), window, block, bits)
            h = np.unique(rolling(words, window, WINDOW_SALT)[at])
            return h, np.ones(len(h), bool)

        around = work.mapInArrow(lambda b: _packed(b, window, windows, bits, np.uint64, True), EXCHANGED)
        flagged = written(matched(around, np.uint64, earlier=True).groupBy("doc_id").agg(F.flatten(F.collect_list("hashes")).alias("flagged")), "flagged")

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in _slices(batches, 1):
                out: list[tuple] = []
                for doc, text, hashes in zip(part.column(0).to_pylist(), part.column(1), part.column(2), strict=True):
                    words = _words(text)
                    gone = covered(word_hashes(words), hashes.as_py(), window, WINDOW_SALT)
                    kept = b" ".join([w for w, x in zip(words, gone.tolist(), strict=True) if not x])
                    out.append((doc, hashlib.sha256(b" ".join(words)).hexdigest(), int(gone.sum()), hashlib.sha256(kept).hexdigest(), kept.decode() if with_text else None))
                columns = list(zip(*out, strict=True))
                kinds = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["doc_id", "sha256", "gone", "kept", "kept_text"])

        removed = work.select("doc_id", "text").join(flagged, "doc_id").mapInArrow(cut, "doc_id long, sha256 string, gone long, kept string, kept_text string").dropDuplicates(["doc_id", "sha256"])
        removed = written(removed, "removed", keep=True)
    empty = hashlib.sha256(b"").hexdigest()
    full = marked.join(removed, ["doc_id", "sha256"], "left")
    out = full.select(
        F.col("doc_id").alias(id_col),
        "n_words",
        F.when(F.col("copy"), F.col("n_words")).otherwise(F.coalesce("gone", F.lit(0))).cast("long").alias("n_removed"),
        F.when(F.col("copy"), F.lit(empty)).otherwise(F.coalesce("kept", "sha256")).alias("kept_sha256"),
        F.when(F.col("copy"), F.lit("")).otherwise(F.col("kept_text")).alias("kept_text"),
        F.col("sha256").alias("words_sha256"),
    )
    return out if with_text else out.drop("kept_text", "words_sha256")
