"""Operator 4: exact top-k by inner product, in three phases with one uniform threshold.

A vector is cut into m blocks of components; a candidate's score is the sum of
its m block scores. Phase 1 scores one block alone, the one with most of the queries'
weight, gathers its highest block scores of every part of the data, and resolves the
listed candidates' whole scores: the k-th of them is a cutoff that no final answer falls
below. Phase 2 broadcasts the cutoffs. A candidate at or above one has a block
score of at least its m-th part, so a block is scored only for rows and queries whose
lengths (Cauchy-Schwarz) allow that much, and the candidates that reach it in
some block are collected; no other can matter. Phase 3 resolves the whole scores of the
collected ones exactly and keeps the k best.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from isotrek.llm.tables import received, sent, written

#: Queries scored in one pass: what is broadcast is this many vectors at most.
QUERIES = 4096
#: Candidates whose scores are held at once.
ROWS = 2048
#: Largest sum of products that doubles add without rounding.
EXACT = 1 << 53
#: Below every score.
LOWEST = -(1 << 62)
#: ``query`` numbers the query rows of a chunk, ``times`` says how often each stands in the table (k at most).
RESULT = "query long, query_id long, times long, vec_id long, score long"


def integer_vectors(table: DataFrame, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(vec_id, v array<long>): floor(scale * component); rows with a null id, a null vector, or a null or non-finite component are left out."""
    x = F.col(vector_col)
    good = x.isNotNull() & F.col(id_col).isNotNull() & F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c.cast("double")) < float("inf")))
    return table.where(good).select(F.col(id_col).alias("vec_id"), F.transform(x, lambda c: F.floor(c.cast("double") * scale)).alias("v"))


def _matrix(column: pa.Array) -> list[tuple[np.ndarray, np.ndarray]]:
    """(row numbers, matrix) for each length of vector in a list column."""
    offsets = column.offsets.to_numpy()
    lengths, flat = np.diff(offsets), column.values.to_numpy(zero_copy_only=False)
    out = []
    for d in np.unique(lengths):
        rows = np.flatnonzero(lengths == d)
        out.append((rows, flat[offsets[rows][:, None] + np.arange(d)[None, :]]))
    return out


def _scores(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Integer inner products, by doubles where no sum can round."""
    if not q.size or not c.size:
        return np.zeros((len(q), len(c)), np.int64)
    most = int(np.abs(q).max()) * int(np.abs(c).max()) * q.shape[1]
    return (q.astype(np.float64) @ c.T.astype(np.float64)).astype(np.int64) if most < EXACT else q @ c.T


def _best(score: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Columns of the k highest of one row, ties to the smaller id."""
    if len(score) > k:
        cut = np.partition(score, len(score) - k)[len(score) - k]
        near = np.flatnonzero(score >= cut)
    else:
        near = np.arange(len(score))
    return near[np.lexsort((ids[near], -score[near]))[:k]]


def _blocks(d: int, m: int) -> list[slice]:
    edges = [d * i // m for i in range(m + 1)]
    return [slice(a, b) for a, b in zip(edges, edges[1:], strict=False) if b > a] or [slice(0, 0)]


class Chunk:
    """Different query rows of about QUERIES ids, by length of vector: (numbers, ids, times, matrix)."""

    def __init__(self, rows: list[tuple[int, list[int], int]]):
        self.by: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = {}
        for d in {len(v) for _, v, _ in rows}:
            own = [n for n, r in enumerate(rows) if len(r[1]) == d]
            self.by[d] = np.array(own, np.int64), np.array([rows[n][0] for n in own], np.int64), np.array([rows[n][2] for n in own], np.int64), np.array([rows[n][1] for n in own], np.int64).reshape(len(own), d)


class Kept:
    """The best candidates of each query in one part of the data; every row counts, repeats too."""

    def __init__(self, k: int):
        self.k, self.best = k, {}

    def add(self, key: tuple, rank: np.ndarray, ids: np.ndarray, whole: np.ndarray) -> None:
        top = _best(rank, ids, self.k)
        new = (rank[top], ids[top], whole[top])
        if key in self.best:
            new = tuple(np.concatenate(x) for x in zip(self.best[key], new, strict=True))
            keep = np.lexsort((new[1], -new[0]))[: self.k]
            new = tuple(x[keep] for x in new)
        self.best[key] = new

    def rows(self) -> Iterator[pa.RecordBatch]:
        if self.best:
            keys, n = list(self.best), [len(x[1]) for x in self.best.values()]
            number, qid, often = (np.repeat([x[i] for x in keys], n) for i in range(3))
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (number, qid, often, np.concatenate([x[1] for x in self.best.values()]), np.concatenate([x[2] for x in self.best.values()]))], names=["query", "query_id", "times", "vec_id", "score"])


def _tiles(batches: Iterator[pa.RecordBatch], chunk: Chunk) -> Iterator[tuple[np.ndarray, np.ndarray, tuple]]:
    """(ids, matrix, queries) of at most ROWS candidates at a time, by length of vector."""
    for batch in batches:
        for at in range(0, batch.num_rows, ROWS):
            part = batch.slice(at, ROWS)
            part = pa.RecordBatch.from_arrays([pa.concat_arrays([part.column(0)]), pa.concat_arrays([part.column(1)])], names=["vec_id", "v"])
            all_ids = part.column(0).to_numpy(zero_copy_only=False)
            for rows, c in _matrix(part.column(1)):
                if c.shape[1] in chunk.by:
                    yield all_ids[rows], c, chunk.by[c.shape[1]]


def _pair_scores(q: np.ndarray, c: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whole integer scores of the pairs (q[a], c[b]), some thousands of rows at a time."""
    out = np.zeros(len(a), np.int64)
    step = max(1, (1 << 22) // max(1, q.shape[1]))
    for at in range(0, len(a), step):
        x, y = a[at : at + step], b[at : at + step]
        out[at : at + step] = np.einsum("ij,ij->i", q[x], c[y])
    return out


def first_lists(batches: Iterator[pa.RecordBatch], parcel, k: int, m: int) -> Iterator[pa.RecordBatch]:
    """Phase 1: the k best block scores of one block, with their candidates' whole scores."""
    chunk, kept = received(parcel), Kept(k)
    for ids, c, (numbers, qids, times, q) in _tiles(batches, chunk):
        pieces = _blocks(c.shape[1], m)
        heavy = pieces[int(np.argmax([(q[:, s].astype(np.float64) ** 2).sum() for s in pieces]))]
        block = _scores(q[:, heavy], c[:, heavy])
        for n, qid in enumerate(qids):
            other = np.flatnonzero(ids != qid)
            top = other[_best(block[n][other], ids[other], k)]
            whole = _pair_scores(q, c, np.full(len(top), n), top)
            if len(top):
                kept.add((int(numbers[n]), int(qid), int(times[n])), whole, ids[top], whole)
    yield from kept.rows()


def collect(q: np.ndarray, c: np.ndarray, bar: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Phase 2 in one tile: (queries, rows) with a block score of at least the m-th part of the query's bar, and how many block scores were made."""
    pieces = _blocks(c.shape[1], m)
    share = -(-bar // len(pieces))  # integers that sum to bar have one of at least this
    found, made = np.zeros((len(q), len(c)), bool), 0
    for s in pieces:
        x, y = q[:, s], c[:, s]
        # a little more than the product of lengths, so that no rounding of roots can hide a score
        far = np.sqrt((x.astype(np.float64) ** 2).sum(1)) * (1 + 1e-9) + 1e-6
        long = np.sqrt((y.astype(np.float64) ** 2).sum(1)) * (1 + 1e-9) + 1e-6
        asked = np.flatnonzero(far * long.max() >= share) if len(long) else np.zeros(0, np.int64)
        if not len(asked):
            continue
        # the least length that any of these queries needs; a query with a bar of 0 or less needs none
        need = np.min(np.where(share[asked] > 0, share[asked] / far[asked], -1.0))
        rows = np.flatnonzero(long >= need)
        made += len(asked) * len(rows)
        found[np.ix_(asked, rows)] |= _scores(x[asked], y[rows]) >= share[asked][:, None]
    return *np.nonzero(found), made


def resolved(batches: Iterator[pa.RecordBatch], parcel, k: int, m: int, cut: dict[int, int]) -> Iterator[pa.RecordBatch]:
    """Phases 2 and 3: the k best of this part among the candidates that pass the uniform bar, by whole scores."""
    chunk, kept = received(parcel), Kept(k)
    for ids, c, (numbers, qids, times, q) in _tiles(batches, chunk):
        bar = np.array([cut.get(int(i), LOWEST) for i in numbers], np.int64)
        a, b, _ = collect(q, c, bar, m)
        whole = _pair_scores(q, c, a, b)
        good = (whole >= bar[a]) & (qids[a] != ids[b])
        a, b, whole = a[good], b[good], whole[good]
        for n, s, e in zip(*_runs(a), strict=True):
            kept.add((int(numbers[n]), int(qids[n]), int(times[n])), whole[s:e], ids[b[s:e]], whole[s:e])
    yield from kept.rows()


def _runs(a: np.ndarray) -> tuple[list, list, list]:
    """(value, start, end) of the runs of equal values."""
    if not len(a):
        return [], [], []
    cuts = np.flatnonzero(np.diff(a)) + 1
    starts = [0, *cuts.tolist()]
    return a[starts].tolist(), starts, [*cuts.tolist(), len(a)]


def _cutoffs(lists: DataFrame, k: int) -> dict[int, int]:
    """The k-th highest whole score on the lists of each query row; every entry is another row of the data."""
    order = Window.partitionBy("query").orderBy(F.desc("score"), "vec_id")
    return {r["query"]: r.score for r in lists.withColumn("n", F.row_number().over(order)).where(F.col("n") == k).collect()}


def _ranked(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    each = found.withColumn("time", F.explode(F.sequence(F.lit(1).cast("long"), "times")))
    return each.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def top_k(table: DataFrame, queries: Column, k: int = 5, blocks: int = 2, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank from 1, vec_id, score): the k highest integer inner products of each id for which ``queries`` holds.

    Candidates are all other rows with vectors as long as the query's; rows
    that repeat an id aren't candidates of that id's query. Every repeat is a
    row of its own, as in the SQL form: a candidate that stands five times takes five
    ranks, and an id with several query rows has its candidates once for
    each, ranked together. Ties go to the smaller vec_id. Queries are dealt by a hash into chunks
    of about 4096, each two passes over the vectors (one block of them in the first); only a chunk's
    vectors and cutoffs are broadcast, and its answers are written before the next.
    """
    spark = table.sparkSession
    vectors = written(integer_vectors(table, scale, id_col, vector_col), "vectors")
    asked = written(vectors.where(queries).groupBy("vec_id", "v").agg(F.least(F.count(F.lit(1)), F.lit(k)).alias("n")), "queries")
    chunks = max(1, -(-asked.count() // QUERIES))
    out = []
    for number in range(chunks):
        part = asked.where(F.pmod(F.xxhash64("vec_id", "v"), F.lit(chunks)) == number).collect()
        parcel = sent(spark, Chunk([(r.vec_id, list(r.v), r.n) for r in sorted(part, key=lambda r: (r.vec_id, r.v))]))
        lists = vectors.mapInArrow(lambda b, parcel=parcel: first_lists(b, parcel, k, blocks), RESULT)
        cutoffs = _cutoffs(lists, k)
        found = vectors.mapInArrow(lambda b, parcel=parcel, cutoffs=cutoffs: resolved(b, parcel, k, blocks, cutoffs), RESULT)
        out.append(found if chunks == 1 else written(found, "found")._isotrek_path)
    if chunks > 1:
        found = spark.read.schema(RESULT).parquet(*out)
    return _ranked(found, k).select("query_id", "rank", "vec_id", "score")
