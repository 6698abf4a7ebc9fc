"""Operator 3: SimHash near-duplicates by pigeonhole blocks.

A 64-bit fingerprint is cut into six blocks. Three differing bits touch at most
three of them, so two fingerprints within distance 3 agree on at least one of
the twenty choices of three whole blocks. Fingerprints are joined on these
20 keys of 31 to 33 bits; within a key, links are verified by Hamming distance and
handed on as the edges of a spanning forest, never as all pairs. A key with more
than SPLIT fingerprints is split before the exchange: the bits that it leaves
free are cut into four blocks, of which three differing bits spare one, and so on.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from itertools import combinations, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from isotrek.llm.components import stars
from isotrek.llm.tables import scratch, written

SEED = 42
#: (lowest bit, bits) of each block.
BLOCKS = ((0, 11), (11, 11), (22, 11), (33, 11), (44, 10), (54, 10))
#: Equal blocks asked for; distance 3 leaves at least this many.
AGREE = 3
#: Rows of one key beyond which it is split, and how often: three splits leave at most 16 free bits.
SPLIT, SPLITS = 1 << 14, 3
#: Shingles whose bits are counted at a time.
CHUNK = 1 << 13


def _ones(hashes: np.ndarray) -> np.ndarray:
    """How many rows have each bit set; hashes: (n, bytes)."""
    ones = np.zeros(8 * hashes.shape[1], np.int64)
    for at in range(0, len(hashes), CHUNK):
        bits = np.unpackbits(hashes[at : at + CHUNK], axis=1)
        whole = len(bits) // 255 * 255  # sums of 255 rows fit a byte
        if whole:
            ones += bits[:whole].reshape(-1, 255, bits.shape[1]).sum(1, dtype=np.uint8).sum(0, dtype=np.int64)
        ones += bits[whole:].sum(0, dtype=np.uint8)
    return ones


def _majority(hashes: np.ndarray) -> np.ndarray:
    """Bits set in over half of the rows, as packed bytes."""
    return np.packbits(2 * _ones(hashes) > len(hashes))


def _shingles(words: list[bytes], width: int) -> list[bytes]:
    if len(words) <= width:
        return [b" ".join(words)] if words else []
    return [b" ".join(x) for x in zip(*(islice(words, k, None) for k in range(width)), strict=False)]


def fingerprint(text: str | None, width: int = 3) -> bytes:
    """The big-endian 64-bit fingerprint of a text's shingles (XXH64, repeats count); zero where there are no words."""
    import xxhash

    parts = _shingles((text or "").encode("utf-8", "surrogatepass").lower().split(), width)
    if not parts:
        return bytes(8)
    return _majority(np.frombuffer(b"".join([xxhash.xxh64_digest(x, SEED) for x in parts]), np.uint8).reshape(-1, 8)).tobytes()


#: 64-bit words of the fingerprint that rules out unlike pairs of similar texts; bands of least hashes that find pairs, and hashes in a band.
VERIFY, BANDS, ROWS = 4, 15, 5
#: Bytes of shingles that count as one row of a group.
ROW_BYTES = 1 << 14
_DRAWN = np.random.default_rng(SEED).integers(0, 1 << 64, (2, BANDS * ROWS, 1), np.uint64)
_XORS, _ODDS = _DRAWN[0], _DRAWN[1] | np.uint64(1)
_STEPS = np.random.default_rng(SEED + 1).integers(0, 1 << 64, VERIFY, np.uint64)


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """The sorted XXH64 hashes (seed 42) of a text's different shingles."""
    import xxhash

    parts = set(_shingles((text or "").encode("utf-8", "surrogatepass").lower().split(), width))
    return np.unique(np.frombuffer(b"".join([xxhash.xxh64_digest(x, SEED) for x in parts]), np.uint64))


def sketch(base: np.ndarray) -> tuple[bytes, bytes, bytes]:
    """(band keys, fingerprint of VERIFY words, digest) of a set of shingles; zeros for the empty set.

    Hashes are mixed anew for each word of the fingerprint and each least value. A
    band's key is a hash of its least values.
    """
    import xxhash

    if not len(base):
        return bytes(8 * BANDS), bytes(8 * VERIFY), bytes(16)
    least = np.full(len(_ODDS), np.iinfo(np.uint64).max, np.uint64)
    ones = np.zeros(64 * VERIFY, np.int64)
    with np.errstate(over="ignore"):
        for at in range(0, len(base), CHUNK):
            own = base[at : at + CHUNK]
            np.minimum(least, ((own[None, :] ^ _XORS) * _ODDS).min(1), out=least)
            words = (own[:, None] + _STEPS) * np.uint64(0xFF51AFD7ED558CCD)
            words = (words ^ (words >> np.uint64(32))) * np.uint64(0xC4CEB9FE1A85EC53)
            ones += _ones((words ^ (words >> np.uint64(29))).view(np.uint8))
    bands = b"".join([xxhash.xxh64_digest(least[k * ROWS : (k + 1) * ROWS].tobytes(), k) for k in range(BANDS)])
    return bands, np.packbits(2 * ones > len(base)).tobytes(), xxhash.xxh3_128_digest(base.tobytes())


def block_keys(fp: Column) -> Column:
    """The array of keys of a 64-bit fingerprint: the choice's number above its three blocks' bits."""
    keys = []
    for number, choice in enumerate(combinations(BLOCKS, AGREE)):
        key, at = F.lit(number).cast("long"), 0
        for low, bits in choice:
            part = F.shiftrightunsigned(fp, low).bitwiseAND(F.lit((1 << bits) - 1).cast("long"))
            key, at = F.shiftleft(key, bits).bitwiseOR(part), at + bits
        keys.append(key)
    return F.array(*keys)


def keyed_by_blocks(nodes: DataFrame) -> DataFrame:
    """nodes: (id, fp). (key, id, fp, free): one row a key, ``free`` marks the bits that the key leaves open."""
    whole = [sum(((1 << bits) - 1) << low for low, bits in choice) for choice in combinations(BLOCKS, AGREE)]
    free = F.array(*(F.lit(int(np.uint64((1 << 64) - 1 - m).view(np.int64))) for m in whole))
    return nodes.select(F.posexplode(block_keys(F.col("fp"))).alias("n", "key"), "id", "fp").select("key", "id", "fp", F.element_at(free, F.col("n") + 1).alias("free"))


def quarters(free: int) -> list[int]:
    """The set bits of ``free`` as four masks of near-equal size."""
    bits = [k for k in range(64) if free >> k & 1]
    return [sum(1 << int(k) for k in part) for part in np.array_split(bits, AGREE + 1)]


def finer_blocks(rows: DataFrame) -> DataFrame:
    """rows: (key, id, fp, free). Each row under four finer keys, one for each quarter of its free bits.

    Finer keys are hashes; keys that collide cost a comparison and no link.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            key, fp, free = (batch.column(k).to_numpy().view(np.uint64) for k in (0, 2, 3))
            kinds, place = np.unique(free, return_inverse=True)
            masks = np.array([quarters(int(k)) for k in kinds], np.uint64)[place]
            for k in range(AGREE + 1):
                with np.errstate(over="ignore"):
                    h = (key ^ np.uint64(k + 1)) * np.uint64(0x9E3779B97F4A7C15)
                    h = (h ^ (h >> np.uint64(32)) ^ (fp & masks[:, k])) * np.uint64(0xFF51AFD7ED558CCD)
                    h ^= h >> np.uint64(29)
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), batch.column(1), batch.column(2), pa.array((free & ~masks[:, k]).view(np.int64))], names=["key", "id", "fp", "free"])

    return rows.select("key", "id", "fp", "free").mapInArrow(run, "key long, id long, fp long, free long")


def cooled(keyed: DataFrame, finer: Callable[[DataFrame], DataFrame], splits: int) -> DataFrame:
    """``keyed`` with the rows of each key that has more than SPLIT of them under the keys of ``finer``, as often as ``splits``.

    Keys are counted with partial sums before anything is dealt by key; all rows stay.
    """
    done = None
    for _ in range(splits):
        hot = written(keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > SPLIT).select("key"), "hot-keys")
        if hot.isEmpty():
            break
        cool = keyed.join(hot, "key", "left_anti")
        done = cool if done is None else done.unionByName(cool)
        keyed = written(finer(keyed.join(hot, "key", "left_semi")), "finer")
    return keyed if done is None else done.unionByName(keyed)


def forest(n: int, near: Callable[[int, np.ndarray], np.ndarray]) -> tuple[list[int], list[int]]:
    """Edges of a spanning forest of the links among 0 .. n-1; ``near`` says which of some numbers link with one."""
    a, b, left = [], [], np.arange(n)
    while len(left) > 1:
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            u = queue.pop()
            link = near(u, left)
            if link.any():
                found, left = left[link], left[~link]
                a += [int(u)] * len(found)
                b += found.tolist()
                queue += found.tolist()
    return a, b


def by_key(rows: DataFrame, edges: Callable[[pa.RecordBatch], tuple[np.ndarray, np.ndarray]]) -> DataFrame:
    """rows: (key, id, ...). Links (a, b) that ``edges`` gives for the rows of each key; keys of one row give none.

    Rows come sorted by key, so a task holds one key's rows at a time.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def close() -> tuple[np.ndarray, np.ndarray] | None:
            n = sum(x.num_rows for x in held)
            out = edges(pa.Table.from_batches(held).combine_chunks().to_batches()[0]) if n > 1 else None
            held.clear()
            return out

        for batch in batches:
            if not batch.num_rows:
                continue
            key = batch.column(0).to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
            done = [close()] if held and held[0].column(0)[0].as_py() != key[0] else []
            for s, e in zip(cuts, cuts[1:], strict=False):
                if e < len(key) and e - s == 1 and not held:
                    continue
                held.append(batch.slice(s, e - s))
                if e < len(key):
                    done.append(close())
            done = [x for x in done if x is not None and len(x[0])]
            if done:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([x[k] for x in done]), pa.int64()) for k in (0, 1)], names=["a", "b"])
        last = close() if held else None
        if last is not None and len(last[0]):
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in last], names=["a", "b"])

    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(run, "a long, b long")


def linked_in_keys(rows: DataFrame, radius: int) -> DataFrame:
    """rows: (key, id, fp). Links (a, b) of fingerprints within ``radius`` bits, at most one less than the rows of each key."""

    def edges(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        ids, fps = batch.column(1).to_numpy(), batch.column(2).to_numpy().view(np.uint64)
        order = np.argsort(ids, kind="stable")
        ids, fps = ids[order], fps[order]
        a, b = forest(len(ids), lambda u, left: np.bitwise_count(fps[left] ^ fps[u]) <= radius)
        return ids[a], ids[b]

    return by_key(rows.select("key", "id", "fp"), edges)


def linked_sets(rows: DataFrame, similarity: float) -> DataFrame:
    """rows: (key, id, verify, shingles). Links (a, b) of sets of at least that Jaccard similarity, counted exactly; fingerprints only rule pairs out."""
    most = verify_bits(similarity)

    def edges(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        ids, first = np.unique(batch.column(1).to_numpy(), return_index=True)  # rows may repeat
        checks = np.stack([np.frombuffer(batch.column(2)[int(k)].as_buffer(), np.uint64) for k in first])
        sets = [np.frombuffer(batch.column(3)[int(k)].as_buffer(), np.uint64) for k in first]
        sizes = np.array([len(x) for x in sets])

        def near(u: int, left: np.ndarray) -> np.ndarray:
            low, high = np.minimum(sizes[left], sizes[u]), np.maximum(sizes[left], sizes[u])
            link = (low >= similarity * high - 1e-9) & (np.bitwise_count(checks[left] ^ checks[u]).sum(1, dtype=np.int64) <= most)
            for k in np.flatnonzero(link):
                both = len(np.intersect1d(sets[u], sets[left[k]], assume_unique=True))
                link[k] = both >= similarity * (sizes[u] + sizes[left[k]] - both) - 1e-9
            return link

        a, b = forest(len(ids), near)
        return ids[a], ids[b]

    return by_key(rows.select("key", "id", "verify", "shingles"), edges)


def per_text(docs: DataFrame, make: Callable[[str | None], tuple[bytes, ...]], names: list[str], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, binary ``names``): what ``make`` gives for every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                made = zip(*(make(t.as_py()) for t in part.column(1)), strict=True)
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(column, pa.binary()) for column in made)], names=["id", *names])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, " + ", ".join(f"{k} binary" for k in names))


def as_long(fp: Column, at: int = 0) -> Column:
    """The 64-bit word number ``at`` of a binary fingerprint."""
    return F.conv(F.hex(F.substring(fp, 8 * at + 1, 8)), 16, -10).cast("long")


def near_duplicates(docs: DataFrame, width: int = 3, radius: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint, component_id): fingerprints within ``radius`` (at most 3) bits link; a component has its smallest id.

    One row per input row. Equal fingerprints are one node, so that copies are
    joined in an aggregation. A text that is null, or has no words, has
    fingerprint zero and links like any other. A row without an id has its
    fingerprint and component null unless rows with ids share its fingerprint.
    """
    if not 0 <= radius <= len(BLOCKS) - AGREE:
        raise ValueError("radius must be 0 to 3")
    with scratch():
        prints = written(per_text(docs, lambda text: (fingerprint(text, width),), ["fp"], id_col, text_col).select("id", F.lower(F.hex("fp")).alias("fingerprint"), as_long(F.col("fp")).alias("fp")), "prints", keep=True)
        nodes = written(prints.groupBy("fp").agg(F.min("id").alias("id")).where("id is not null"), "nodes")
        keyed = cooled(keyed_by_blocks(nodes), finer_blocks, SPLITS)
        roots = stars(linked_in_keys(keyed, radius))
        labels = written(nodes.join(roots, "id", "left").select("fp", F.coalesce("root", "id").alias("component_id")), "labels", keep=True)
    return prints.join(labels, "fp", "left").select(F.col("id").alias(id_col), "fingerprint", "component_id")


def verify_bits(similarity: float) -> int:
    """Differing bits that two shingle sets of that Jaccard similarity have on average, and four deviations more (missed once in 30,000 pairs)."""
    cosine = 2 * similarity / (1 + similarity)
    share = np.arccos(cosine) / np.pi
    n = 64 * VERIFY
    return int(n * share + 4 * np.sqrt(n * share * (1 - share)))


def text_digest(text: Column) -> Column:
    """SHA-256 of a text, null as empty."""
    return F.unhex(F.sha2(F.encode(F.coalesce(text, F.lit("")), "UTF-8"), 256))


def paired_blocks(hot: DataFrame, links: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """hot: (key, id, n), keys of more than SPLIT rows. All links within each key, as edges that connect the same ids.

    A key's rows are dealt into parts of SPLIT / 2, linked within; the first ids of
    what is linked so far are linked with each other. Then every two parts meet that aren't
    linked as a whole: rows outside a key's largest component meet all rows, those inside meet
    only the former. So no pair is lost, and a large group of copies costs a few passes.
    """
    half = max(1, SPLIT // 2)
    within = written(links(hot.select(F.xxhash64("key", F.pmod(F.xxhash64("id"), F.ceil(F.col("n") / half))).alias("key"), "id")), "links")
    rooted = lambda edges: hot.join(stars(edges), "id", "left").select("key", "id", F.coalesce("root", "id").alias("root"))
    firsts = rooted(within).groupBy("key", "root").agg(F.min("id").alias("id"))
    few = written(firsts, "firsts")
    small = few.groupBy("key").agg(F.count(F.lit(1)).alias("m")).where(F.col("m") <= SPLIT).select("key")
    across = written(links(few.join(small, "key", "left_semi").select(F.xxhash64("key", F.lit("firsts")).alias("key"), "id")), "links")
    labelled = written(rooted(within.unionByName(across)), "labelled")
    sizes = labelled.groupBy("key", "root").agg(F.count(F.lit(1)).alias("c"))
    largest = sizes.groupBy("key").agg(F.max(F.struct("c", "root")).alias("g"), F.sum("c").alias("n")).select("key", F.col("g.root").alias("largest"), F.ceil(F.col("g.c") / half).alias("inside"), F.ceil((F.col("n") - F.col("g.c")) / half).alias("outside")).where("outside > 0")
    dealt = labelled.join(written(largest, "largest"), "key").withColumn("is_out", F.col("root") != F.col("largest"))
    part = lambda n: F.pmod(F.xxhash64("id", F.lit(3)), n)
    number = F.when(F.col("is_out"), part(F.col("outside"))).otherwise(part(F.col("inside")))
    others = F.sequence(F.lit(0).cast("long"), F.col("outside") - 1)
    met = F.transform(others, lambda k: F.when(F.col("is_out"), F.xxhash64("key", F.lit("out"), F.least(k, F.col("p")), F.greatest(k, F.col("p")))).otherwise(F.xxhash64("key", F.lit("in"), k, F.col("p"))))
    outer = F.when(F.col("is_out"), F.transform(F.sequence(F.lit(0).cast("long"), F.col("inside") - 1), lambda k: F.xxhash64("key", F.lit("in"), F.col("p"), k))).otherwise(F.array().cast("array<long>"))
    rest = dealt.withColumn("p", number).select(F.explode(F.concat(met, outer)).alias("key"), "id")
    return within.unionByName(across).unionByName(links(written(rest, "met")))


def similar_rows(docs: DataFrame, width: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, digest, first_id, first_digest), one row per input row: the row's group of similar texts by its first (id, digest).

    Texts of equal shingle sets are one node, whatever their ids. Two nodes link if their
    sets have at least the Jaccard ``similarity``, counted exactly. Pairs are looked for
    where one of their bands of least hashes is equal (at 0.8 missed once in 380 pairs, at 0.85 once in
    6,600): blocks of fingerprints aren't the search here, since at 0.8 these differ in ten of 64 bits.
    Only nodes that share a band are looked at, bands of the same nodes once; bands of over
    SPLIT nodes in blocks. Rows without an id come after all others in the order of a group.
    """

    def make(text: str | None) -> tuple[bytes, ...]:
        return *sketch(shingle_set(text, width)), hashlib.sha256((text or "").encode("utf-8", "surrogatepass")).digest()

    with scratch():
        prints = written(per_text(docs, make, ["bands", "verify", "content", "digest"], id_col, text_col), "prints", keep=True)
        order = F.struct(F.col("id").isNull().alias("none"), "id", "digest")
        # ids may repeat with different texts, so nodes have numbers of their own, fixed by being written
        nodes = prints.groupBy("content").agg(F.min(order).alias("first"), F.min("bands").alias("bands"), F.min("verify").alias("verify"))
        nodes = written(nodes.withColumn("node", F.monotonically_increasing_id()), "nodes")
        keyed = written(nodes.where(F.col("content") != F.lit(bytes(16))).select(F.explode(F.array(*(as_long(F.col("bands"), k) for k in range(BANDS)))).alias("band"), F.col("node").alias("id")), "bands")
        shared = keyed.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("id")).alias("x"), F.bit_xor(F.xxhash64("id", F.lit(1))).alias("y")).where("n > 1").select("band", F.xxhash64("n", "x", "y").alias("key"))
        members = written(keyed.join(written(shared, "shared"), "band").select("key", "id").distinct(), "members")
        # the texts of nodes with company, once each
        wanted = members.select("id").distinct().join(nodes.select(F.col("node").alias("id"), "verify", "first"), "id")
        wanted = wanted.select("id", "verify", F.col("first.id").alias("doc"), F.col("first.digest").alias("digest"))
        texts = docs.select(F.col(id_col).alias("doc_"), F.col(text_col).alias("text"), text_digest(F.col(text_col)).alias("digest_"))
        found = texts.join(wanted, F.col("doc_").eqNullSafe(F.col("doc")) & (F.col("digest_") == F.col("digest"))).select("id", "verify", "text")

        def shingled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for at in range(0, batch.num_rows, 1024):
                    part = batch.slice(at, 1024)
                    raw = pa.array([shingle_set(t.as_py(), width).tobytes() for t in part.column(2)], pa.binary())
                    yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), raw], names=["id", "verify", "shingles"])

        sets = written(found.mapInArrow(shingled, "id long, verify binary, shingles binary"), "sets")
        weight = members.join(sets.select("id", F.octet_length("shingles").alias("bytes")).dropDuplicates(["id"]), "id").groupBy("key").agg(F.greatest(F.count(F.lit(1)), F.ceil(F.sum("bytes") / ROW_BYTES)).alias("n"))
        weight = written(weight.where(F.col("n") > SPLIT), "hot-keys")
        links = lambda rows: linked_sets(rows.join(sets, "id"), similarity)
        edges = links(members.join(weight, "key", "left_anti"))
        if not weight.isEmpty():
            edges = edges.unionByName(paired_blocks(written(members.join(weight, "key"), "hot"), links))
        roots = stars(edges).withColumnRenamed("id", "node")
        placed = written(nodes.select("node", "content", "first").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")), "placed")
        firsts = placed.groupBy("root").agg(F.min("first").alias("first"))
        labels = written(placed.select("content", "root").join(firsts, "root").select("content", F.col("first.id").alias("first_id"), F.col("first.digest").alias("first_digest")), "labels", keep=True)
    return prints.select("id", "digest", "content").join(labels, "content").select("id", "digest", "first_id", "first_digest")


def similar_groups(docs: DataFrame, width: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, component_id) for rows with an id: groups of texts whose shingles of ``width`` words are similar, by their smallest id (``similar_rows``)."""
    rows = similar_rows(docs.where(F.col(id_col).isNotNull()), width, similarity, id_col, text_col)
    return rows.select(F.col("id").alias(id_col), F.col("first_id").alias("component_id"))
