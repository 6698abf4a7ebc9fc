"""Operator 9: quality scores by attention-based multiple-instance learning.

A document is a bag of passages. Each passage is encoded (shares of character
classes and of pairs of them, and how much of it was seen before in the document),
gated attention learns from document labels alone which
passages speak, and the weighted sum of encodings is scored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from isotrek.llm.tables import received, sent

#: Bytes of one passage.
PASSAGE = 384
#: Labelled documents that the model is fitted on at most, each with all its passages.
FIT_DOCUMENTS = 6000
HIDDEN, GATES = 24, 12
_PUNCT = b".,;:!?'\"()-/&%$#*@|<>{}[]=+_~^\\`"


def _classes() -> tuple[np.ndarray, int, np.ndarray, int]:
    """Class of each byte, fine (each sign its own; letters by letter) and coarse (for pairs)."""
    fine, coarse = np.zeros(256, np.int64), np.zeros(256, np.int64)
    for b in range(256):
        c = chr(b)
        if b >= 0x80:
            fine[b], coarse[b] = 1 + (b >> 5) - 4, 1
        elif c.isdigit():
            fine[b], coarse[b] = 5, 2
        elif c.islower():
            fine[b], coarse[b] = 6 + b - 97, 3
        elif c.isupper():
            fine[b], coarse[b] = 32, 4
        elif c == " ":
            fine[b], coarse[b] = 33, 5
        elif c == "\n":
            fine[b], coarse[b] = 34, 6
        elif b in _PUNCT:
            fine[b], coarse[b] = 35 + _PUNCT.index(b), 7 if c in ".,;:'\"()-?" else 8
    return fine, 35 + len(_PUNCT), coarse, 9


FINE, N_FINE, COARSE, N_COARSE = _classes()
FEATURES = N_FINE + N_COARSE * N_COARSE + 2


def encode(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(passages x FEATURES, first passage of each text); an empty text is one passage of zeros."""
    lengths = np.array([len(t) for t in texts], np.int64)
    counts = np.maximum(1, -(-lengths // PASSAGE))
    first = np.concatenate([[0], np.cumsum(counts)])
    data = np.frombuffer(b"".join(texts), np.uint8)
    starts = np.concatenate([[0], np.cumsum(lengths)])
    doc = np.repeat(np.arange(len(texts)), lengths)
    within = np.arange(len(data)) - starts[doc]
    place = first[doc] + within // PASSAGE
    n = int(first[-1])
    out = np.zeros((n, FEATURES), np.float32)
    size = np.maximum(1, np.bincount(place, minlength=n))[:, None]
    out[:, :N_FINE] = np.bincount(place * N_FINE + FINE[data], minlength=n * N_FINE).reshape(n, N_FINE) / size
    if len(data) > 1:
        same = doc[1:] == doc[:-1]
        pair = COARSE[data[:-1]] * N_COARSE + COARSE[data[1:]]
        pairs = np.bincount((place[1:] * N_COARSE * N_COARSE + pair)[same], minlength=n * N_COARSE * N_COARSE)
        out[:, N_FINE : N_FINE + N_COARSE * N_COARSE] = pairs.reshape(n, -1) / size
        # eight bytes from each start of a word: was the same eight seen before in the document?
        word = np.flatnonzero((data[:-1] == 32) & same) + 1
        word = word[word + 8 <= len(data)]
        if len(word):
            eight = np.zeros(len(word), np.uint64)
            for k in range(8):
                eight = (eight << np.uint64(8)) | data[word + k].astype(np.uint64)
            with np.errstate(over="ignore"):
                key = (eight ^ (doc[word].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xFF51AFD7ED558CCD)
            order = np.argsort(key, kind="stable")
            seen = np.zeros(len(word), bool)
            seen[order[1:]] = key[order[1:]] == key[order[:-1]]
            words = np.maximum(1, np.bincount(place[word], minlength=n))
            out[:, -2] = np.bincount(place[word[seen]], minlength=n) / words
    out[:, -1] = np.repeat(np.log1p(lengths) / 10, counts)
    return out, first


class Bags:
    """Encoded documents, held packed and opened a batch at a time: only a batch's passages are whole in memory."""

    def __init__(self, packed: list[bytes]):
        self.packed = packed

    def take(self, numbers) -> tuple[np.ndarray, np.ndarray]:
        """(passages x FEATURES, first passage of each document) of these documents."""
        own = [np.frombuffer(zlib.decompress(self.packed[i]), np.float16).reshape(-1, FEATURES) for i in numbers]
        return np.concatenate(own).astype(np.float32), np.concatenate([[0], np.cumsum([len(x) for x in own])])


class AttentionModel:
    """Encoder, gated attention and a logistic score; gradients written out, fitted by Adam."""

    def __init__(self, seed: int = 7):
        rng = np.random.default_rng(seed)
        draw = lambda a, b: (rng.standard_normal((a, b)) / np.sqrt(a)).astype(np.float32)
        self.mean, self.scale = np.zeros(FEATURES, np.float32), np.ones(FEATURES, np.float32)
        self.p = {"w": draw(FEATURES, HIDDEN), "b": np.zeros(HIDDEN, np.float32), "v": draw(HIDDEN, GATES), "u": draw(HIDDEN, GATES), "a": draw(GATES, 1), "o": draw(HIDDEN, 1), "c": np.zeros(1, np.float32)}

    def forward(self, x: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, dict]:
        p, counts = self.p, np.diff(first)
        h = np.tanh(x @ p["w"] + p["b"])
        t, s = np.tanh(h @ p["v"]), 1 / (1 + np.exp(-(h @ p["u"])))
        e = ((t * s) @ p["a"]).ravel()
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, first[:-1]), counts))
        a = e / np.repeat(np.add.reduceat(e, first[:-1]), counts)
        z = np.add.reduceat(a[:, None] * h, first[:-1], axis=0)
        score = 1 / (1 + np.exp(-np.clip(z @ p["o"] + p["c"], -30, 30).ravel()))
        return score, {"h": h, "t": t, "s": s, "a": a, "z": z, "counts": counts}

    def gradients(self, x: np.ndarray, first: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        p = self.p
        score, k = self.forward(x, first)
        d = ((score - y) / len(y))[:, None].astype(np.float32)
        dz = np.repeat(d @ p["o"].T, k["counts"], axis=0)
        dh = k["a"][:, None] * dz
        da = (dz * k["h"]).sum(1)
        mean = np.add.reduceat(k["a"] * da, first[:-1])
        de = (k["a"] * (da - np.repeat(mean, k["counts"])))[:, None]
        dg = de @ p["a"].T
        dt, ds = dg * k["s"] * (1 - k["t"] ** 2), dg * k["t"] * k["s"] * (1 - k["s"])
        dh = (dh + dt @ p["v"].T + ds @ p["u"].T) * (1 - k["h"] ** 2)
        return {"o": k["z"].T @ d, "c": d.sum(0), "a": (k["t"] * k["s"]).T @ de, "v": k["h"].T @ dt, "u": k["h"].T @ ds, "w": x.T @ dh, "b": dh.sum(0)}

    def scaled(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) * self.scale, -8, 8).astype(np.float32)

    def fit(self, bags: Bags, y: np.ndarray, epochs: int = 30, rate: float = 4e-3, batch: int = 128, decay: float = 1e-4, seed: int = 7) -> AttentionModel:
        rng = np.random.default_rng(seed)
        n, total, squares = 0, np.zeros(FEATURES), np.zeros(FEATURES)
        for at in range(0, len(y), batch):
            x = bags.take(range(at, min(at + batch, len(y))))[0].astype(np.float64)
            n, total, squares = n + len(x), total + x.sum(0), squares + (x * x).sum(0)
        spread = np.sqrt(np.maximum(squares / n - (total / n) ** 2, 0))
        self.mean, self.scale = (total / n).astype(np.float32), (1 / (spread + 1e-3)).astype(np.float32)
        base = np.clip(y.mean(), 0.01, 0.99)
        self.p["c"][:] = np.log(base / (1 - base))
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v2 = {k: np.zeros_like(v) for k, v in self.p.items()}
        step = 0
        for epoch in range(epochs):
            order = rng.permutation(len(y))
            now = rate * 0.5 * (1 + np.cos(np.pi * epoch / epochs))
            for at in range(0, len(order), batch):
                own = order[at : at + batch]
                x, edges = bags.take(own)
                step += 1
                for k, g in self.gradients(self.scaled(x), edges, y[own]).items():
                    g = g + decay * self.p[k]
                    m[k] = 0.9 * m[k] + 0.1 * g
                    v2[k] = 0.999 * v2[k] + 0.001 * g * g
                    self.p[k] -= (now * (m[k] / (1 - 0.9**step)) / (np.sqrt(v2[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
        return self

    def constant(self, share: float) -> AttentionModel:
        """The same score for every text."""
        share = np.clip(share, 0.01, 0.99)
        self.p["o"][:], self.p["c"][:] = 0, np.log(share / (1 - share))
        return self

    def score(self, texts: list[bytes]) -> np.ndarray:
        x, first = encode(texts)
        return self.forward(self.scaled(x), first)[0]


def held_out(id_col: str = "doc_id"):
    """The fold never learned from: crc32 of the id as text, modulo 3, is 1."""
    return F.coalesce(F.crc32(F.encode(F.col(id_col).cast("string"), "UTF-8")) % 3 == 1, F.lit(False))


def fit_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", documents: int = FIT_DOCUMENTS) -> AttentionModel:
    """A model of at most ``documents`` labelled documents outside the held-out fold, picked by a hash of the id.

    Labels that are null, contradict each other, or have no document are left out. With
    one class only, the score is the labels' share (0.01 or 0.99) whatever the text;
    without any label it is 0.99, so that nothing is dropped for want of labels. The driver holds the
    packed passages of the picked documents, some 100 bytes for each 384 of text.
    """
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull() & ~held_out(id_col)).groupBy(F.col(id_col).alias("id")).agg(F.min(label_col).alias("y"), F.max(label_col).alias("most")).where("y = most")
    picked = known.orderBy(F.xxhash64("id", F.lit(29)), "id").limit(documents).select("id", "y")
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).join(F.broadcast(picked), "id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(batch.num_rows):
                x, _ = encode([bytes(batch.column(1)[at].as_buffer())])
                raw = zlib.compress(x.astype(np.float16).tobytes(), 1)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, 1), batch.column(2).slice(at, 1), pa.array([raw], pa.binary())], names=["id", "y", "x"])

    kind = rows.schema["id"].dataType.simpleString()
    found = sorted(rows.select("id", "text", F.col("y").cast("int").alias("y")).mapInArrow(run, f"id {kind}, y int, x binary").collect(), key=lambda r: (r.id, r.x))
    model = AttentionModel()
    if len({r.y for r in found}) < 2:
        return model.constant(found[0].y if found else 1)
    return model.fit(Bags([bytes(r.x) for r in found]), np.array([r.y for r in found], np.float32))


def quality_scores(docs: DataFrame, model: AttentionModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All columns of ``docs`` and ``quality_score`` (0 to 1): every passage of the whole text counts.

    A null text scores as an empty one. A column ``quality_score`` that ``docs`` has already is replaced.
    """
    docs = docs.drop("quality_score")
    parcel = sent(docs.sparkSession, model)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = received(parcel)
        for batch in batches:
            for s in range(0, batch.num_rows, 256):
                part = batch.slice(s, 256)
                texts = [bytes(t.as_buffer()) if t.is_valid else b"" for t in part.column(at)]
                scores = np.zeros(len(texts))
                held, size = [], 0
                for n, text in enumerate(texts):  # a few MB of text at a time
                    held.append(n)
                    size += len(text)
                    if size > 2 << 20 or n == len(texts) - 1:
                        scores[held] = model.score([texts[i] for i in held])
                        held, size = [], 0
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(scores, pa.float64())], names=[*part.schema.names, "quality_score"])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField("quality_score", T.DoubleType())]))
