"""Operator 1: exact token counts of every prefix, by dynamic programming.

For byte-pair vocabularies whose pieces never reach across the bounds of RUNS
(checked piece by piece when a model is loaded), the encoding of a text is the
encodings of its runs side by side. So the count of a prefix that ends between
runs is a running sum, and a prefix that ends inside a run adds the count of that
run's own prefix. Inside a run a table over its characters is filled from left to
right: the last piece of prefix i is the piece t for which the last piece of
prefix i-len(t) and t stay apart when encoded together; its count is that of prefix
i-len(t) plus one; a character that no piece holds counts its bytes. The library
checks every run's last entry and decides when both differ. Both the count of the
whole and the longest prefix within a limit are read off these tables.
"""

from __future__ import annotations

import functools
import itertools
from array import array
from bisect import bisect_right
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SPACE = "▁"
#: A run of letters or of other signs, with the spaces before it, or the spaces at the end.
RUNS = regex.compile(r" *(?:\p{L}+|[^\p{L} ]+)| +$")
#: Runs kept with their tables in a worker, and pairs of pieces; beyond it the memo starts anew. Longer runs are filled each time.
MEMO_RUNS, MEMO_PAIRS, MEMO_LONGEST = 500_000, 1_000_000, 32
#: Characters and spaces that models with rewriting rules rewrite: a model that leaves them leaves all.
REWRITTEN = "ﬁ ½ Ⅷ ａ　e\u0301 가 ㎏ ①  \u00a0\u00ad\u200b\t\n "


class PrefixCounter:
    """Token counts of texts and of all their prefixes with a sentencepiece model, from tables of words that are filled once."""

    def __init__(self, model_path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=model_path)
        m = self.model
        self.pieces = {m.id_to_piece(i) for i in range(m.piece_size()) if not (m.is_control(i) or m.is_byte(i) or m.is_unknown(i) or m.is_unused(i))}
        #: lengths, the longest first, of the pieces that end with these three characters
        self.ending: dict[str, tuple[int, ...]] = {}
        for piece in sorted(self.pieces, key=len):
            if len(piece) > 2 and self.ending.get(piece[-3:], (0,))[0] != len(piece):
                self.ending[piece[-3:]] = (len(piece), *self.ending.get(piece[-3:], ()))
        runs_hold = all(len(RUNS.findall(p.replace(SPACE, " "))) == 1 and "\n" not in p for p in self.pieces)
        self.by_runs = runs_hold and m.normalize(REWRITTEN) == SPACE + REWRITTEN.replace(" ", SPACE)
        self.tables: dict[str, array] = {}
        self.apart: dict[tuple[str, str], bool] = {}
        self.asked = 0

    def library(self, text: str) -> int:
        self.asked += 1
        return len(self.model.encode(text, num_threads=1))

    @staticmethod
    def runs(text: str) -> list[str]:
        """The runs that no piece reaches across, the mark before the text (a space here) included."""
        return RUNS.findall(" " + text.replace(SPACE, " ")) if text else []

    def together(self, a: str, b: str) -> bool:
        """Whether pieces a and b stay two pieces when encoded side by side; a character of no piece joins with nothing."""
        key = (a, b)
        if key not in self.apart:
            if a not in self.pieces:
                return True
            if len(self.apart) > MEMO_PAIRS:
                self.apart.clear()
            # a line feed is no part of any piece, so it keeps the pair apart from the mark before it
            text = (a + b)[1:] if a.startswith(SPACE) else "\n" + a + b
            got = self.model.encode(text.replace(SPACE, " "), out_type=str, num_threads=1)
            self.apart[key] = got[-2:] == [a, b]
        return self.apart[key]

    def fill(self, runs: list[str]) -> Iterator[list[int]]:
        """For each run, in the order given, the counts of its prefixes of 1, 2, ... characters.

        A run goes on from what it shares with the run before it, so sorted runs cost least.
        """
        pieces, apart, ending, together = self.pieces, self.apart, self.ending, self.together
        before, last, counts = "", [""], [0]
        for run in runs:
            text = run.replace(" ", SPACE)
            same, most = 0, min(len(before), len(text))
            while same < most and before[same] == text[same]:
                same += 1
            del last[same + 1 :], counts[same + 1 :]
            for i in range(same + 1, len(text) + 1):
                for n in (*ending.get(text[i - 3 : i], ()), 2, 1) if i > 2 else (2, 1)[2 - i :]:
                    start = i - n
                    if start < 0:
                        continue
                    piece = text[start:i]
                    if piece in pieces and (not start or apart.get((last[start], piece)) or together(last[start], piece)):
                        last.append(piece)
                        counts.append(counts[start] + 1)
                        break
                else:  # a character of no piece: its bytes
                    last.append(text[i - 1])
                    counts.append(counts[i - 1] + len(text[i - 1].encode("utf-8", "surrogatepass")))
            before = text
            yield counts[1:]

    def run_tables(self, runs: list[list[str]]) -> dict[str, array]:
        """The tables of all these runs. New ones are filled here; the library checks their last entries in one call and decides where both differ."""
        memo = self.tables
        if len(memo) > MEMO_RUNS:
            memo.clear()
        wanted = {w for own in runs for w in own}
        fresh = sorted(w for w in wanted if w not in memo)
        # a line feed is no part of any piece: it takes the mark, a token, and is one itself
        asked = self.model.encode([w[1:] if w[0] == " " else "\n" + w for w in fresh], num_threads=1) if fresh else []
        new = {}
        for w, ids, table in zip(fresh, asked, self.fill(fresh), strict=True):
            if table[-1] != (len(ids) if len(w) > 1 or w != " " else 1) - 2 * (w[0] != " "):
                table = [self.library(w[1:i]) if w[0] == " " and i > 1 else 1 if w[0] == " " else self.library("\n" + w[:i]) - 2 for i in range(1, len(w) + 1)]
            new[w] = array("I", table)
        memo.update((w, t) for w, t in new.items() if len(w) <= MEMO_LONGEST)
        return {w: new[w] if w in new else memo[w] for w in wanted}

    def count_all(self, texts: list[str], limit: int | None = None) -> list[tuple[int, int]]:
        """(tokens, characters of the longest prefix of at most ``limit`` tokens) of each text, from the tables of its runs."""
        if not self.by_runs:
            return [(table[-1], last_within(table, limit)) for table in map(self.prefixes, texts)]
        runs = [self.runs(t) for t in texts]
        tables = self.run_tables(runs)
        whole = {w: t[-1] for w, t in tables.items()}
        out = []
        for text, own in zip(texts, runs, strict=True):
            n, kept = sum(map(whole.__getitem__, own)), len(text)
            if limit is not None and n > limit:
                ends = [0, *itertools.accumulate(map(whole.__getitem__, own))]
                kept = 0
                for k in range(bisect_right(ends, limit) - 1, -1, -1):  # from the first run that ends beyond the limit
                    fits = [i for i, c in enumerate(tables[own[k]], 1) if ends[k] + c <= limit]
                    if fits:
                        kept = max(0, sum(map(len, own[:k])) + fits[-1] - 1)
                        break
            out.append((n, kept))
        return out

    def count(self, text: str) -> int:
        """Tokens of the whole text: the last entry of its table."""
        return self.count_all([text])[0][0]

    def prefixes(self, text: str) -> list[int]:
        """Exact count of every prefix of 0, 1, ... len(text) characters."""
        if not self.by_runs:
            return [self.library(text[:i]) for i in range(len(text) + 1)]
        own = self.runs(text)
        tables = self.run_tables([own])
        out, before = [], 0
        for run in own:
            out += [before + n for n in tables[run]]
            before += tables[run][-1]
        return [0, *out[1:]]


def last_within(prefix_counts: list[int], limit: int | None) -> int:
    """Characters of the longest prefix of at most ``limit`` tokens."""
    return max((i for i, n in enumerate(prefix_counts) if limit is None or n <= limit), default=0)


@functools.lru_cache(maxsize=2)
def counter_of(model_path: str) -> PrefixCounter:
    """One counter a worker process and model, so that later tasks find the tables filled."""
    return PrefixCounter(model_path)


def longest_within(prefix_counts: list[int], budget: int) -> int:
    """Characters of the longest prefix of at most ``budget`` tokens (all shorter ones fit, or it is the last that does)."""
    if all(a <= b for a, b in itertools.pairwise(prefix_counts)):
        return bisect_right(prefix_counts, budget) - 1
    return max(i for i, n in enumerate(prefix_counts) if n <= budget or i == 0)


def token_counts(docs: DataFrame, model_path: str, limit: int = 4096, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_bytes, n_tokens, over_limit, n_chars_within (of the longest prefix of at most ``limit`` tokens).

    All are read off the text's prefix table, which is held as tables of its
    words. A null text counts as empty (0 bytes, 0 tokens); ids may be null or
    repeat; extra columns aren't read. Nothing is shuffled.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = counter_of(model_path)
        for batch in batches:
            for at in range(0, batch.num_rows, 2048):
                part = batch.slice(at, 2048)
                counts = counter.count_all([t or "" for t in part.column(1).to_pylist()], limit)
                tokens, chars = (pa.array(x, pa.int64()) for x in zip(*counts, strict=True))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), tokens, pa.array([n > limit for n, _ in counts], pa.bool_()), chars], names=["id", "n_bytes", "n_tokens", "over_limit", "n_chars_within"])

    kind = docs.schema[id_col].dataType.simpleString()
    picked = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long").alias("n_bytes"))
    return picked.mapInArrow(run, f"id {kind}, n_bytes long, n_tokens long, over_limit boolean, n_chars_within long").withColumnRenamed("id", id_col)


def prefix_tables(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The whole table of a text: ``counts[i]`` tokens in its first i characters (0 for a null text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = counter_of(model_path)
        for batch in batches:
            for at in range(batch.num_rows):
                row = batch.slice(at, 1)
                yield pa.RecordBatch.from_arrays([row.column(0), pa.array([counter.prefixes(row.column(1)[0].as_py() or "")], pa.list_(pa.int32()))], names=["id", "counts"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, counts array<int>").withColumnRenamed("id", id_col)


def truncate_to(tables: DataFrame, docs: DataFrame, budget: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each text cut to the longest prefix whose stored count, and those of all shorter ones, fit ``budget``."""
    fits = F.size("counts") - 1 if budget < 0 else F.coalesce(F.array_position(F.transform("counts", lambda n: n > budget), F.lit(True)).cast("int"), F.lit(0))
    cut = tables.select(id_col, F.when(fits == 0, F.size("counts") - 1).otherwise(F.greatest(fits - 2, F.lit(0))).alias("n_chars_kept"))
    return docs.join(cut, id_col).withColumn(text_col, F.expr(f"substring({text_col}, 1, n_chars_kept)"))
