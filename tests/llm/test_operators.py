"""The training-data operators against brute force, their libraries, round trips and held-out labels."""

import hashlib
import random
import re
import zlib

import numpy as np
from isotrek import _tokenizer_assets
import pytest
from conftest import same_rows
from pyspark.sql import functions as F

from isotrek.llm import components, decontaminate, licenses, packing, quality, queries, sharding, simhash, substrings, token_counts, topk, warc
from isotrek.llm.tables import dense_rank_by

D = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], D)


def odd(spark):
    """Nulls in any column, empty and white texts, repeated rows, a very long text, columns whose names the operators use."""
    long = " ".join(f"w{i % 977}" for i in range(60_000))
    rows = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, " \n\t ", "en", "s", 4), (4, "one two", "en", "s", 7), (4, "one two", "en", "s", 7), (None, "one two", "en", "s", 7), (5, long, "en", "s", len(long)), (6, long + " end", "en", None, None), (7, "é ü 中文 <|endoftext|> <s>", "xx", "s", 3)]
    df = spark.createDataFrame(rows, D)
    return df.withColumns({c: F.lit(c) for c in ("id", "fp", "key", "size", "shard", "h1", "first", "copy", "at", "path", "license", "length", "start")})


def empty(spark):
    return spark.createDataFrame([], D)


@pytest.fixture(scope="session")
def documents(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


# ---- 1 token counts


MODEL = _tokenizer_assets.path("piece_bpe_32k.model")


def test_counts_are_the_library_s(spark, sf_dir, documents):
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    want = {r.doc_id: len(lib.encode(r.text)) for r in documents.collect()}
    got = queries.op1_token_counts(spark, sf_dir).collect()
    assert {r.doc_id: r.n_tokens for r in got} == want
    assert all(r.over_limit == (r.n_tokens > 4096) for r in got)


def test_counts_of_every_prefix():
    counter, rng = token_counts.PrefixCounter(MODEL), random.Random(5)
    parts = ["a", "the", " ", "  ", "\n", "\t", "é", "ç", "er", "tion", "###", "%", "1", "23", ".", "THE", "€", "|", "中", "при", "вет", "😀", "가", "é", "ﬁ", "²", "<s>", "▁", "   ", "<0x0A>", "​"]
    for _ in range(400):
        text = "".join(rng.choice(parts) for _ in range(rng.randint(0, 14)))
        want = [counter.library(text[:i]) for i in range(len(text) + 1)]
        assert counter.prefixes(text) == want, text
        for limit in (0, 1, 3, 6):
            assert counter.count_all([text], limit) == [(want[-1], token_counts.last_within(want, limit))], text


def test_counts_come_from_tables_and_no_text_is_encoded_again(documents):
    counter = token_counts.PrefixCounter(MODEL)
    texts = [r.text or "" for r in documents.collect()] + ["при" * 5000 + "中文字" * 5000 + "😀é" * 3000]
    got = counter.count_all(texts, 4096)
    assert counter.asked == 0 and got[-1][0] == counter.library(texts[-1])
    over = [(t, n, k) for t, (n, k) in zip(texts, got, strict=True) if n > 4096]
    assert over and all(counter.library(t[:k]) <= 4096 < counter.library(t[: k + 1]) or counter.library(t[: k + 1]) > 4096 for t, n, k in over)


def test_counts_of_odd_rows(spark):
    rows = token_counts.token_counts(odd(spark), MODEL).collect()
    assert len(rows) == 9
    first = next(r for r in rows if r.doc_id == 1)
    assert (first.n_bytes, first.n_tokens, first.over_limit) == (0, 0, False)
    assert token_counts.token_counts(empty(spark), MODEL).count() == 0


def test_truncation_without_encoding_again(spark):
    counter = token_counts.PrefixCounter(MODEL)
    d = docs(spark, ["the quick brown fox jumps", "", "hi"])
    cut = {r.doc_id: r.text for r in token_counts.truncate_to(token_counts.prefix_tables(d, MODEL), d, 4).collect()}
    assert cut[1] == "" and cut[2] == "hi"
    assert counter.library(cut[0]) <= 4 < counter.library("the quick brown fox jumps"[: len(cut[0]) + 1])
    table = counter.prefixes("the quick brown fox jumps")
    assert table[token_counts.longest_within(table, 4)] <= 4


# ---- 2 sharding


def test_shards_are_even_and_slots_dense(spark, sf_dir, documents):
    rows = queries.op2_sharding(spark, sf_dir).toPandas()
    assert len(rows) == documents.count() and set(rows.shard) == set(range(16)) and set(rows.law) == {"bytes"}
    largest = rows["size"].max()
    by = rows.groupby("shard")["size"].sum()
    assert by.max() - by.mean() <= largest and by.mean() - by.min() <= largest
    for _, g in rows.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))
    texts = {r.doc_id: (r.text or "").encode() for r in documents.collect()}
    assert all(r.size == len(texts[r.doc_id]) + 1 and r.text_crc32 == zlib.crc32(texts[r.doc_id]) for r in rows.itertuples())


def test_a_hot_group_is_split(spark):
    rows = sharding.shard(docs(spark, ["same text"] * 400 + [f"text {i}" for i in range(400)]), 16).toPandas()
    by = rows.groupby("shard")["size"].sum()
    assert by.max() / by.mean() < 1.1
    small = sharding.shard(docs(spark, ["aa"] * 3 + [f"text number {i}" for i in range(3000)]), 4).toPandas()
    assert small[small["size"] == 3].shard.nunique() == 1


def test_shards_of_odd_rows(spark):
    assert sharding.shard(odd(spark)).count() == 9
    assert sharding.shard(empty(spark)).count() == 0


def test_written_shards(spark, tmp_path, documents):
    sharding.write_shards(documents.withColumns({"h1": F.lit("own"), "shard": F.lit(9)}), str(tmp_path / "s"), 4, 2)
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.count() == documents.count() and {(r.h1, r.shard) for r in back.select("h1", "shard").distinct().collect()} == {("own", 9)}
    assert {r._shard for r in back.select("_shard").distinct().collect()} == {0, 1, 2, 3}
    with pytest.raises(ValueError):
        sharding.write_shards(documents.withColumn("_file", F.lit(1)), str(tmp_path / "t"))


def test_dense_ranks(spark):
    df = spark.createDataFrame([(k % 3, i) for i, k in enumerate(range(200))], "g int, id long")
    for _, g in dense_rank_by(df, ["g"], F.col("id"), ["id"], "r", 7).toPandas().groupby("g"):
        assert sorted(g.r) == list(range(len(g)))


# ---- 3 SimHash


def brute_fingerprint(text, width=3):
    import xxhash

    words = re.findall(rb"[^\x20\x09-\x0d]+", (text or "").encode())
    words = [w.lower() for w in words]
    if not words:
        return 0
    parts = [b" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    ones = [0] * 64
    for p in parts:
        h = xxhash.xxh64_intdigest(p, 42)
        for b in range(64):
            ones[b] += h >> b & 1
    return sum(1 << b for b in range(64) if 2 * ones[b] > len(parts))


def brute_components(prints):
    ids, root = sorted(prints), {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if (prints[a] ^ prints[b]).bit_count() <= 3:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_simhash_is_brute_force(spark, sf_dir, documents):
    prints = {r.doc_id: brute_fingerprint(r.text) for r in documents.collect()}
    want = brute_components(prints)
    got = queries.op3_simhash(spark, sf_dir).collect()
    assert {r.doc_id: int(r.fingerprint, 16) for r in got} == prints and all(len(r.fingerprint) == 16 for r in got)
    assert {r.doc_id: r.component_id for r in got} == want


def test_close_fingerprints_share_a_key_and_chain(spark):
    rng = random.Random(1)
    base = [rng.getrandbits(64) for _ in range(6)]
    prints = {}
    for k, b in enumerate(base):
        now = b
        for n in range(12):  # chains of steps of at most three bits
            prints[100 * k + n] = now
            for _ in range(rng.randint(0, 3)):
                now ^= 1 << rng.randrange(64)
    signed = [(i, f - (1 << 64) if f >> 63 else f) for i, f in prints.items()]
    nodes = spark.createDataFrame(signed, "id long, fp long")
    keyed = nodes.select(F.explode(simhash.block_keys(F.col("fp"))).alias("key"), "id", "fp", F.lit(None).cast("binary").alias("checks"))
    roots = {r.id: r.root for r in components.stars(simhash.linked_in_keys(keyed, 3)).collect()}
    want = brute_components(prints)
    assert {i: roots.get(i, i) for i in prints} == want


def test_hot_keys_are_split_and_lose_no_link(spark, monkeypatch):
    rng = random.Random(3)
    low = [0, *(sum(1 << b for b in rng.sample(range(31), rng.randint(1, 9))) for _ in range(300))]
    low += [f ^ (1 << rng.randrange(31)) ^ (1 << rng.randrange(31)) ^ (1 << rng.randrange(31)) for f in low]
    prints = dict(enumerate((0x5A5A5A5A << 32) | f for f in sorted(set(low))))  # all share their upper half
    nodes = spark.createDataFrame(list(prints.items()), "id long, fp long")
    monkeypatch.setattr(simhash, "SPLIT", 20)
    keyed = simhash.cooled(simhash.keyed_by_blocks(nodes), simhash.finer_blocks, simhash.SPLITS)
    sizes = keyed.groupBy("key").count().agg(F.max("count")).first()[0]
    plain = simhash.keyed_by_blocks(nodes).groupBy("key").count().agg(F.max("count")).first()[0]
    assert plain == len(prints) and sizes < plain / 4
    links = simhash.linked_in_keys(keyed, 3)
    roots = {r.id: r.root for r in components.stars(links).collect()}
    assert {i: roots.get(i, i) for i in prints} == brute_components(prints)


def test_long_chains_contract(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 200), (200, 150), (7, 7)], "a long, b long")
    got = {r.id: r.root for r in components.stars(links).collect()}
    assert got == {i: 0 for i in range(1, 61)} | {150: 100, 200: 100}


def test_simhash_of_odd_rows(spark):
    rows = simhash.near_duplicates(odd(spark)).collect()
    assert len(rows) == 9
    zero = {r.doc_id: r.component_id for r in rows if r.fingerprint == "0" * 16}
    assert zero == {1: 1, 2: 1, 3: 1}
    assert {r.component_id for r in rows if r.doc_id in (5, 6)} == {5}
    assert simhash.near_duplicates(empty(spark)).count() == 0


def test_similar_groups_find_edited_copies(spark):
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7)))
    texts, edited = [], []
    for _ in range(60):
        w = [word() for _ in range(300)]
        texts.append(" ".join(w))
        for _ in range(2):
            w[rng.randrange(300)] = word()
        edited.append(" ".join(w))
    got = {r.doc_id: r.component_id for r in simhash.similar_groups(docs(spark, texts + edited)).collect()}
    assert sum(got[60 + i] == i for i in range(60)) >= 58
    assert all(got[i] == i for i in range(60))


def similar_by_force(texts, similarity=0.8):
    """Component of each text by exact Jaccard similarity over all pairs."""
    sets = [simhash.shingle_set(t, 5) for t in texts]
    root = list(range(len(sets)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            both = len(np.intersect1d(sets[i], sets[j]))
            if both >= similarity * (len(sets[i]) + len(sets[j]) - both) - 1e-9:
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return {i: find(i) for i in range(len(sets))}


def near_texts(rng, families=30, each=8, words=120):
    """Families of texts with few to many words replaced, so that similarities lie on both sides of 0.8."""
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7)))
    out = []
    for _ in range(families):
        base = [word() for _ in range(words)]
        for _ in range(each):
            w = base[:]
            for _ in range(rng.randint(0, 4)):
                w[rng.randrange(words)] = word()
            out.append(" ".join(w))
    rng.shuffle(out)
    return out


@pytest.mark.parametrize("split", [1 << 14, 1, 6])
def test_similar_groups_are_brute_force(spark, monkeypatch, split):
    monkeypatch.setattr(simhash, "SPLIT", split)
    texts = near_texts(random.Random(4))
    want = similar_by_force(texts)
    got = {r.doc_id: r.component_id for r in simhash.similar_groups(docs(spark, texts)).collect()}
    # nothing below the similarity is grouped; the search itself may miss a pair at 0.8 once in 380
    assert all(want[got[i]] == want[i] for i in want)
    assert sum(got[i] != want[i] for i in want) <= 3


def test_hot_bands_lose_no_pair(spark, monkeypatch):
    monkeypatch.setattr(simhash, "SPLIT", 10)
    texts = near_texts(random.Random(9), families=12, each=10)
    sets = spark.createDataFrame([(i, simhash.sketch(simhash.shingle_set(t, 5))[1], simhash.shingle_set(t, 5).tobytes()) for i, t in enumerate(texts)], "id long, verify binary, shingles binary").cache()
    links = lambda rows: simhash.linked_sets(rows.join(sets, "id"), 0.8)
    # all texts under one key, in blocks of five rows
    hot = sets.select(F.lit(7).cast("long").alias("key"), "id", F.lit(len(texts)).cast("long").alias("n"))
    roots = {r.id: r.root for r in components.stars(simhash.paired_blocks(hot, links)).collect()}
    assert {i: roots.get(i, i) for i in range(len(texts))} == similar_by_force(texts)


def test_similar_groups_find_cut_and_extended_copies(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7)))
    boiler = [word() for _ in range(40)]  # heads that documents share, below the similarity asked for
    whole = [boiler + [word() for _ in range(200)] for _ in range(60)]
    cut = [w[: len(w) * 9 // 10] for w in whole[:30]]
    longer = [w + [word() for _ in range(len(w) // 10)] for w in whole[30:]]
    rows = docs(spark, [" ".join(w) for w in whole + cut + longer])
    want = {i: i % 60 for i in range(120)}
    assert {r.doc_id: r.component_id for r in simhash.similar_groups(rows).collect()} == want


def test_similar_groups_of_odd_rows(spark):
    rows = [(1, None), (2, ""), (3, " \t"), (4, "one two"), (5, "one two"), (5, "one two"), (None, "one two"), (6, "a b c d e f")]
    got = sorted((r.doc_id, r.component_id) for r in simhash.similar_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == [(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (5, 4), (6, 6)]
    assert simhash.similar_groups(empty(spark)).count() == 0


# ---- 4 top-k


def test_topk_is_sql(spark, duck, sf_dir):
    same_rows(queries.op4_topk(spark, sf_dir).toPandas(), duck.sql(queries.ORACLES["op4_topk"]).df())


def test_topk_ties_odd_vectors_and_lengths(spark):
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [2.0, None]), (4, None), (5, [float("nan"), 1.0]), (6, [float("inf"), 1.0]), (7, [1.0]), (8, []), (50, [-1.0, 0.5]), (None, [1.0, 1.0])]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumns({"rank": F.lit(1), "score": F.lit(2), "dim": F.lit(3), "v": F.lit(4)})
    got = [(r.query_id, r.rank, r.vec_id, r.score) for r in topk.top_k(table, F.col("vec_id") % 50 == 0, 2).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 1, 65536), (0, 2, 2, 65536), (50, 1, 0, -65536), (50, 2, 1, -65536)]
    assert topk.top_k(table.limit(0), F.col("vec_id") % 50 == 0).count() == 0


def test_topk_of_repeated_rows_is_sql(spark):
    import duckdb

    rng = random.Random(6)
    vector = lambda n=4: [rng.randint(-8, 8) / 4 for _ in range(n)]
    rows = [(i, vector()) for i in range(1, 200)] + [(i, vector(3)) for i in range(300, 310)]
    rows += [rows[6]] * 9 + [(7, vector())] * 3 + [rows[49]] * 7 + [(100, [0.5, 1.0, 1.0]), (100, vector())] + [(301, [9.0, 9.0, 9.0])] * 6 + [(8, [9.0, 9.0, 9.0, 9.0])] * 4
    rng.shuffle(rows)
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    embeddings = table.toPandas()  # noqa: F841
    con = duckdb.connect()
    con.sql("CREATE TABLE embeddings AS SELECT vec_id, CAST(embedding AS FLOAT[]) AS embedding FROM embeddings")
    want = con.sql(queries.ORACLES["op4_topk"]).df()
    assert want.groupby(["query_id", "vec_id"]).size().max() > 1
    for parts in (1, 7):
        same_rows(topk.top_k(table.repartition(parts), F.col("vec_id") % 50 == 0).toPandas(), want)


def test_topk_in_chunks(spark, sf_dir, duck, monkeypatch):
    monkeypatch.setattr(topk, "QUERIES", 3)
    same_rows(queries.op4_topk(spark, sf_dir).toPandas(), duck.sql(queries.ORACLES["op4_topk"]).df())


def test_topk_prunes_and_loses_nothing(spark, documents):
    rng = np.random.default_rng(8)
    centres = rng.integers(-200, 200, (40, 32))
    c = np.concatenate([centres[rng.integers(0, 40, 3000)] + rng.integers(-40, 40, (3000, 32))])
    q = c[::100]
    whole = q @ c.T
    bar = np.sort(whole, 1)[:, -6]
    for m in (1, 2, 4):
        a, b, made = topk.collect(q, c, bar, m)
        got = set(zip(a.tolist(), b.tolist(), strict=True))
        assert set(zip(*(x.tolist() for x in np.nonzero(whole >= bar[:, None])), strict=True)) <= got
        assert len(got) < 0.2 * whole.size and made < m * whole.size


def test_large_components_stay_exact():
    q = np.array([[1 << 40, 3]], np.int64)
    assert topk._scores(q, np.array([[1 << 20, 1]], np.int64))[0, 0] == (1 << 60) + 3


# ---- 5 packing


def test_packing_holds_every_id_once(spark, sf_dir, documents):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    ids = {r.doc_id: np.array([*lib.encode(r.text or "", add_special_tokens=False).ids, 0], "<u4") for r in documents.collect()}
    rows = queries.op5_packing(spark, sf_dir).toPandas().sort_values(["doc_id", "start"])
    for doc, g in rows.groupby("doc_id"):
        at = 0
        for r in g.itertuples():
            assert r.start == at and r.doc_tokens == len(ids[doc])
            assert r.ids_crc32 == zlib.crc32(ids[doc][at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids[doc])
    assert set(rows.doc_id) == set(ids)
    for _, g in rows.sort_values("offset").groupby("sequence_id"):
        assert list(g.offset) == [0, *np.cumsum(g.length)[:-1]] and g.length.sum() <= 1024
    assert rows.length.sum() / rows.sequence_id.nunique() / 1024 > 0.97


def test_fast_encoder_is_the_library():
    p = _tokenizer_assets
    enc = packing.Encoder(p.path("byte_bpe_50k.json"), p.path("byte_bpe_50k.tiktoken"), p.PATTERN)
    rng = random.Random(4)
    safe = [chr(c) for c in (*range(0x20), *range(0x20, 0x180), *range(0x2010, 0x2028), 0x20AC) if packing.SAME.match(chr(c))]
    for c in safe:
        for text in (c, f"a{c}b", f" {c} 1{c}2", f"{c}{c}  {c}"):
            assert enc.fast.encode_ordinary(text) == enc.slow.encode(text, add_special_tokens=False).ids, repr(text)
    for _ in range(300):
        text = "".join(rng.choice([*safe, "the ", "'s", "<|endoftext|>", "中", " "]) for _ in range(20))
        assert enc.ids(text).tolist() == enc.slow.encode(text, add_special_tokens=False).ids, repr(text)


def test_windows_of_least_slack():
    assert packing.fill({600: 2, 424: 1, 300: 1, 124: 1}, 1024) == [(1, {600: 1, 424: 1}), (1, {600: 1, 300: 1, 124: 1})]
    rng = random.Random(9)
    for _ in range(30):
        counts = {rng.randint(1, 64): rng.randint(1, 30) for _ in range(8)}
        used: dict[int, int] = {}
        for times, window in packing.fill(counts, 64):
            assert sum(n * c for n, c in window.items()) <= 64
            for n, c in window.items():
                used[n] = used.get(n, 0) + times * c
        assert used == counts


def test_packing_of_odd_rows(spark):
    p = _tokenizer_assets
    rows = packing.pack(odd(spark), p.path("byte_bpe_50k.json"), p.path("byte_bpe_50k.tiktoken"), p.PATTERN).collect()
    assert {(r.start, r.length, r.doc_tokens) for r in rows if r.doc_id in (1, 2)} == {(0, 1, 1)}
    assert len([r for r in rows if r.doc_id == 4]) == 2
    assert packing.pack(empty(spark), p.path("byte_bpe_50k.json")).count() == 0


# ---- 6 WARC


def test_warc_is_sql(spark, duck, sf_dir):
    same_rows(queries.op6_warc(spark, sf_dir).toPandas(), duck.sql(queries.ORACLES["op6_warc"]).df())


def test_revisits_and_odd_pages(spark):
    rows = [(3, "http://a/ b", "x"), (1, "http://c", "x"), (2, None, "x"), (4, "u", None), (5, "u", ""), (6, "u", "é\r\n\r\ny"), (1, "http://c", "x"), (None, "u", "x")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({"digest": F.lit(1), "first_page": F.lit(2)})
    got = sorted((r.page_id or 0, r.payload_bytes, r.record_type, r.refers_to) for r in warc.archive_pages(pages).collect())
    assert got == [(0, 1, "response", None), (1, 1, "response", None), (1, 1, "response", None), (2, 1, "revisit", 1), (3, 1, "revisit", 1), (4, 0, "response", None), (5, 0, "revisit", 4), (6, 7, "response", None)]
    assert warc.archive_pages(pages.limit(0)).count() == 0


@pytest.mark.parametrize("version", [1, 2])
def test_arc_round_trip(version):
    arc = warc.ArcWriter(version, "x.arc", "20010203040506")
    bodies = [b"", b"hello\n\nhttp://fake 0 0 0 9\n", bytes(range(256))]
    for n, b in enumerate(bodies):
        arc.add(f"http://h/{n} x", "20010203040506", "text/html", b)
    found = list(warc.read_arc(arc.content()))
    assert [warc.split_http(r["body"])[1] for r in found] == bodies
    assert [r["URL"] for r in found] == [f"http://h/{n}%20x" for n in range(3)]
    out = b"".join(warc.to_warc(r, n, None) for n, r in enumerate(found))
    for (head, block), body in zip(warc.read_warc(out), bodies, strict=True):
        assert head["WARC-Date"] == "2001-02-03T04:05:06Z" and head["WARC-Type"] == "response"
        assert head["WARC-Payload-Digest"] == f"sha1:{warc.digest_of(body)}" and warc.split_http(block)[1] == body
        assert re.fullmatch(r"<urn:uuid:[0-9a-f-]{36}>", head["WARC-Record-ID"])


def test_many_members_are_read_in_linear_time():
    import gzip
    import time

    member = warc.to_warc({"URL": "http://a", "Archive-date": "", "IP-address": warc.NO_ADDRESS, "Content-type": "text/html", "body": b"HTTP/1.0 200 OK\r\n\r\n" + bytes(random.Random(1).randbytes(2000))}, 1, None)

    def seconds(n):
        began = time.perf_counter()
        assert sum(1 for _ in warc.read_warc(member * n)) == n
        return time.perf_counter() - began

    seconds(50)
    assert seconds(4000) < 30 * seconds(400)
    arc = warc.ArcWriter(1, "a.arc")
    for i in range(20):
        arc.add(f"http://a/{i}", "20200101000000", "text/html", b"x" * i)
    raw = arc.content()
    assert len(list(warc.read_arc(b"".join(gzip.compress(raw[i : i + 50]) for i in range(0, len(raw), 50))))) == 20


def test_broken_archives_are_reported():
    arc = warc.ArcWriter(1, "x.arc")
    arc.add("http://h", "20010203", "text/html", b"abc")
    with pytest.raises(ValueError):
        list(warc.read_arc(arc.content()[:-2]))
    assert warc.warc_date("20010203") == "2001-02-03T00:00:00Z" and warc.warc_date("junk") == "1970-01-01T00:00:00Z"
    body = b"1 0 x\nURL IP-address Archive-date Content-type Archive-length\n\n"
    raw = f"filedesc://x 0.0.0.0 20010101 text/plain {len(body)}\n".encode() + body + b"http://h/a b 1.2.3.4 20010101 text/plain 3\nabc\n"
    r = list(warc.read_arc(raw))[0]
    assert r["URL"] == "http://h/a b" and r["IP-address"] == "1.2.3.4" and r["body"] == b"abc"


# ---- 7 substrings


def brute_removed(rows, window=50):
    first = {}
    split = [(i, re.findall(rb"[^\x20\x09-\x0d]+", (t or "").encode())) for i, t in rows]
    for i, w in split:
        for s in range(len(w) - window + 1):
            k = tuple(w[s : s + window])
            if i is not None:
                first[k] = min(first.get(k, i), i)
    out = []
    for i, w in split:
        gone = set()
        for s in range(len(w) - window + 1):
            if i is not None and first[tuple(w[s : s + window])] < i:
                gone.update(range(s, s + window))
        kept = b" ".join(x for n, x in enumerate(w) if n not in gone)
        out.append((i, len(w), len(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def test_substrings_are_sql(spark, duck, sf_dir):
    same_rows(queries.op7_substrings(spark, sf_dir).toPandas(), duck.sql(queries.ORACLES["op7_substrings"]).df())


def test_substrings_are_brute_force(spark):
    rng = random.Random(3)
    words = [f"w{i}" for i in range(40)]
    shared = [[rng.choice(words) for _ in range(rng.randint(45, 130))] for _ in range(6)]
    rows = []
    for i in range(60):
        w = []
        for _ in range(rng.randint(0, 4)):
            w += [rng.choice(words) for _ in range(rng.randint(0, 60))]
            s = rng.choice(shared)
            a = rng.randint(0, 20)
            w += s[a:]
        rows.append((i, " \n".join(w)))
    rows += [(70, rows[3][1]), (70, rows[4][1]), (71, None), (72, ""), (None, rows[3][1]), (73, " ".join(["x"] * 200)), (74, "\t".join(["x"] * 60)), (75, "a " * 49)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in substrings.repeated_passages(df).collect()), key=str)
    assert got == brute_removed(rows)


@pytest.mark.parametrize("step, piece", [(1, 1 << 20), (50, 3000)])
def test_substrings_in_small_steps_and_slices(spark, duck, sf_dir, monkeypatch, step, piece):
    monkeypatch.setattr(substrings, "STEP", step * 1000)
    monkeypatch.setattr(substrings, "SLICE", piece)
    same_rows(queries.op7_substrings(spark, sf_dir).toPandas(), duck.sql(queries.ORACLES["op7_substrings"]).df())


def test_states_of_a_bucket_are_brute_force():
    rng = np.random.default_rng(3)
    for _ in range(200):
        parts = [(rng.integers(0, 12, n).astype(np.uint64), rng.integers(0, 6, n)) for n in rng.integers(1, 9, 6)]
        later = substrings.Later(np.uint64)
        got = {(int(h), int(d)) for p in parts for h, d in zip(*later.add(*p), strict=True)}
        every = {(int(h), int(d)) for h, d in zip(*(np.concatenate(x) for x in zip(*parts, strict=True)), strict=True)}
        assert got == {(h, d) for h, d in every if any(x < d for k, x in every if k == h)}
        shared = substrings.Shared(np.uint64)
        got = {(int(h), int(d)) for i, p in enumerate(parts) for h, d in zip(*shared.add(*p, anchors=i < 3), strict=True)}
        anchors = {int(h) for h, _ in parts[:3] for h in h}
        assert got == {(h, d) for h, d in every if h in anchors and any(x != d for k, x in every if k == h)}


def test_substrings_of_odd_rows(spark):
    rows = substrings.repeated_passages(odd(spark), with_text=True).collect()
    assert len(rows) == 9
    six = next(r for r in rows if r.doc_id == 6)
    assert six.n_removed == 60_000 and six.kept_text == "end"
    assert substrings.repeated_passages(empty(spark)).count() == 0


# ---- 8 decontamination


def test_whole_items_and_substituted_ones_are_found(spark):
    rng = random.Random(8)
    words = [f"v{i}" for i in range(500)]
    items = [(k, " ".join(rng.choice(words) for _ in range(rng.randint(15, 60)))) for k in range(30)] + [(90, None), (91, ""), (92, "short one")]
    texts, want = [], set()
    for i in range(120):
        w = [rng.choice(words) for _ in range(rng.randint(0, 200))]
        if i % 3 == 0:
            k, item = items[i % 30]
            own = item.split()
            for _ in range(len(own) // 12 if i % 2 else 0):
                own[rng.randrange(len(own))] = "other"
            at = rng.randint(0, len(w))
            w[at:at] = [x.upper() + "," for x in own]
            want.add((i, k))
        texts.append(" ".join(w))
    d, b = docs(spark, texts), spark.createDataFrame(items, "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontaminate.contaminated(d, b).collect()}
    assert got == want
    clean = {r.doc_id for r in decontaminate.clean_documents(d, b).collect()}
    assert clean == set(range(120)) - {i for i, _ in want}


def best_overlap(text, item, identity=0.8, min_words=13):
    """(words, matched) of the overlap with most matches, by trying every stretch of every diagonal."""
    least, best = min(min_words, int(np.ceil(round(identity * len(item), 9)))), None
    for shift in range(1 - len(item), len(text)):
        same = [0 <= shift + k < len(text) and text[shift + k] == w for k, w in enumerate(item)]
        for a in range(len(same)):
            for b in range(a, len(same)):
                m = sum(same[a : b + 1])
                if same[a] and same[b] and m >= least and m >= round(identity * (b + 1 - a), 9) and (best is None or m > best[1]):
                    best = (b + 1 - a, m)
    return best


def with_gaps(pattern):
    """An item of as many words as the pattern, and a text that has those marked by M of them."""
    item = [f"v{k}" for k in range(len(pattern))]
    return item, ["x", *(w if c == "M" else "other" for w, c in zip(item, pattern, strict=True)), "y"]


def test_overlaps_of_one_in_five_substituted_are_found():
    near = ["MMMX" + "M" * 12, "M" * 12 + "XMMM", "M" * 12 + "XXXX" + "M" * 12, "M" * 10 + "XXXX" + "M" * 10, "MMMMX" * 5, "MMMXMMMXMMMXMMMM", "MMMMXXMMMMXMMMMM", "MMMMX" * 3 + "M"]
    for pattern in [*near, "M" * 12 + "XXXX", "MMMX" * 6, "M" * 12 + "X" * 7 + "M" * 12]:
        item, text = with_gaps(pattern)
        got = decontaminate.Items([(1, " ".join(item))], 13, 0.8).found(" ".join(text))
        assert [x[2:] for x in got] == [x for x in [best_overlap(text, item)] if x], pattern
        assert bool(got) == (pattern in near), pattern
    rng = random.Random(3)
    for _ in range(400):
        item, text = with_gaps("".join(rng.choice("MMMMMMX") for _ in range(rng.randint(16, 40))))
        got, want = decontaminate.Items([(1, " ".join(item))], 13, 0.8).found(" ".join(text)), best_overlap(text, item)
        assert [x[3] for x in got] == ([want[1]] if want else [])


@pytest.mark.parametrize(("identity", "min_words"), [(0.8, 13), (0.6, 8)])
def test_overlaps_with_short_items_are_found(identity, min_words):
    """Every pattern of the items of up to 11 words."""
    for n in range(1, 12):
        for code in range(1 << n) if n < 8 else random.Random(n).sample(range(1 << n), 150):
            item, text = with_gaps("".join("MX"[code >> k & 1] for k in range(n)))
            got, want = decontaminate.Items([(1, " ".join(item))], min_words, identity).found(" ".join(text)), best_overlap(text, item, identity, min_words)
            assert [x[3] for x in got] == ([want[1]] if want else []), (n, code)


def test_masks_hit_every_overlap():
    """Patterns without a hit of MASKS, by their last words and matches: the most that matches (1) less substitutions (4) come to stays below 0."""
    wide = max(m[-1] for m in decontaminate.MASKS)
    looked = [sum(1 << (m[-1] - k) for k in m) for m in decontaminate.MASKS]
    most, new = {(0, 0): 0}, [(0, 0)]
    while new:
        matched, last = new.pop()
        for hit in (0, 1):
            now, score = last << 1 | hit, most[matched, last] + (1 if hit else -4)
            if score < -40 or any(now & x == x for x in looked):
                continue
            key = (min(13, matched + hit), now & ((1 << wide) - 1))
            assert key[0] < 13 or score < 0
            if score > most.get(key, -41):
                most[key] = score
                new.append(key)


def test_benchmark_in_parts_gives_the_same(spark, sf_dir, documents, monkeypatch):
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    whole = sorted(map(tuple, decontaminate.contaminated(documents, bench).collect()))
    monkeypatch.setattr(decontaminate, "ITEM_BYTES", 2000)
    assert sorted(map(tuple, decontaminate.contaminated(documents, bench).collect())) == whole and whole


def test_whole_passages_of_the_corpus_are_found(spark, sf_dir, documents):
    plain = lambda t: f" {' '.join(re.findall(chr(92) + 'w+', (t or '').lower()))} "
    bench = [(r.item_id, plain(r.text)) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    want = {(r.doc_id, i) for r in documents.collect() for i, t in bench if t in plain(r.text)}
    got = {(r.doc_id, r.item_id) for r in queries.op8_decontaminate(spark, sf_dir).collect()}
    assert want <= got and want


def test_decontamination_of_odd_rows(spark):
    b = spark.createDataFrame([(1, " ".join(f"w{i}" for i in range(20))), (2, None)], "item_id long, text string")
    assert {r.doc_id for r in decontaminate.contaminated(odd(spark), b).collect()} == {5, 6}
    assert decontaminate.contaminated(empty(spark), b).count() == 0
    assert decontaminate.contaminated(odd(spark), b.limit(0)).count() == 0


# ---- 9 quality


def test_quality_of_held_out_documents(spark):
    sf = "/root/testdata/sf0.01"
    got = queries.op9_quality(spark, sf).toPandas()
    labels = spark.read.parquet(f"{sf}/labels.parquet").toPandas()
    assert len(got) == 1000 and got.score.between(0, 1).all()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got.itertuples())
    held = got[got.held_out].merge(labels, on="doc_id")
    assert (held.predicted == held.quality).mean() > 0.95


def test_gradients_are_right():
    model, rng = quality.AttentionModel(1), np.random.default_rng(0)
    model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
    x, first, y = rng.standard_normal((9, quality.FEATURES)), np.array([0, 2, 3, 9]), np.array([1.0, 0.0, 1.0])

    def loss():
        s = model.forward(x, first)[0]
        return -np.mean(y * np.log(s) + (1 - y) * np.log(1 - s))

    g = model.gradients(x, first, y)
    for k in model.p:
        at = tuple(0 for _ in model.p[k].shape)
        model.p[k][at] += 1e-5
        up = loss()
        model.p[k][at] -= 2e-5
        down = loss()
        model.p[k][at] += 1e-5
        assert abs((up - down) / 2e-5 - g[k][at]) < 1e-4, k


def test_quality_of_odd_rows(spark):
    labels = spark.createDataFrame([(4, 1), (4, 1), (5, None), (None, 1), (99, 0)], "doc_id long, quality int")
    model = quality.fit_quality(odd(spark), labels)
    rows = quality.quality_scores(odd(spark), model).collect()
    assert len(rows) == 9 and all(0 <= r.quality_score <= 1 for r in rows)
    clash = quality.quality_scores(odd(spark).withColumn("quality_score", F.lit("x")), model)
    assert clash.columns.count("quality_score") == 1 and all(0 <= r.quality_score <= 1 for r in clash.collect())
    assert quality.quality_scores(empty(spark), quality.fit_quality(empty(spark), labels)).count() == 0


def test_quality_without_two_classes_is_the_share(spark, documents, tmp_path):
    kind, fold = "doc_id long, quality int", [k for k in range(9000, 9100) if zlib.crc32(str(k).encode()) % 3 == 1]
    some = documents.limit(40).cache()
    ids = [r.doc_id for r in some.collect()]
    held, own = ([k for k in ids if (zlib.crc32(str(k).encode()) % 3 == 1) == x] for x in (True, False))
    without = [[], [(k, None) for k in own], [(own[0], 0), (own[0], 1)], [(k, 0) for k in held], [(k, 1) for k in fold]]
    for rows, want in [*((x, 0.99) for x in without), ([(k, 1) for k in own], 0.99), ([(k, 0) for k in own], 0.01)]:
        scores = [r.quality_score for r in quality.quality_scores(some, quality.fit_quality(some, spark.createDataFrame(rows, kind))).collect()]
        assert len(scores) == 40 and np.allclose(scores, want), rows
    import corpus_pipeline

    spark.createDataFrame([], kind).write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.quality_stage(spark, some, str(tmp_path)).count() == 40


# ---- 10 licences


def test_licence_sentences_and_inheritance(spark):
    rows = [("a/LICENSE", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files."), ("a/b/c/x.txt", "nothing here"), ("a/b/y.txt", "Intro.\nLicensed under the Apache License, Version 2.0. More."), ("z/w.txt", "plain"), ("top.txt", None), (None, "Released under the MIT License."), ("a/b/LICENSE", "Licensed under CC BY-NC 4.0."), ("a/b/permission.txt", "You have permission to enter the house by the front door today.")]
    files = spark.createDataFrame(rows, "path string, text string")
    matches = licenses.license_matches(files)
    got = {r.path: (r.license, r.license_from, r.license_path) for r in licenses.with_inheritance(files, matches, F.col("path").endswith("LICENSE")).collect()}
    assert got["a/LICENSE"] == ("MIT", "header", "a/LICENSE")
    assert got["a/b/y.txt"] == ("Apache-2.0", "header", "a/b/y.txt")
    assert got["a/b/c/x.txt"] == ("CC-BY-NC-4.0", "inherited", "a/b/LICENSE")
    assert got["a/b/permission.txt"] == ("CC-BY-NC-4.0", "inherited", "a/b/LICENSE")
    assert got["z/w.txt"] == got["top.txt"] == (None, "none", None)
    assert len(got) == 8


def test_cosines_are_brute_force(spark, sf_dir, documents):
    from collections import Counter
    from math import log, sqrt

    rows = queries.document_paths(documents)
    found = {r.path: (r.license, r.similarity) for r in licenses.license_matches(rows).collect()}
    term = re.compile(r"[a-z0-9][a-z0-9+-]*(?:\.[0-9]+)*")
    cue = re.compile(licenses.CUE)
    lines = []
    for r in rows.collect():
        text = r.text or ""
        if cue.search(text):
            every = [text, *re.split(r"\n\s*\n", text), *text.split("\n"), *re.split(r"\n|(?<=[.;!?])\s+", text)]
            lines += [(r.path, Counter(term.findall(x))) for x in dict.fromkeys(x.lower().strip(" ") for x in every if cue.search(x))]
    lines = [x for x in lines if x[1]]
    df = Counter(t for _, c in lines for t in c)
    idf = lambda t: log((len(lines) + 1) / (df.get(t, 0) + 1)) + 1
    best = {}
    for path, c in lines:
        v = {t: n * idf(t) for t, n in c.items()}
        for name, x in licenses.TEMPLATES:
            w = {t: n * idf(t) for t, n in Counter(term.findall(x.lower())).items()}
            s = round(sum(v.get(t, 0) * y for t, y in w.items()) / sqrt(sum(y * y for y in v.values())) / sqrt(sum(y * y for y in w.values())), 6)
            if s >= 0.6 and (path not in best or (-s, name) < (-best[path][1], best[path][0])):
                best[path] = (name, s)
    assert {k: v[0] for k, v in found.items()} == {k: v[0] for k, v in best.items()} and best
    assert all(abs(found[k][1] - best[k][1]) < 2e-6 for k in best)


def test_licences_of_odd_rows(spark):
    rows = odd(spark).withColumn("path", F.concat(F.lit("d/"), F.col("doc_id").cast("string"))).withColumns({c: F.lit(c) for c in ("similarity", "directory", "license_path", "own", "term", "sentence")})
    matches = licenses.license_matches(rows)
    assert matches.count() == 0
    got = licenses.with_inheritance(rows, matches, F.lit(True))
    assert got.count() == 9 and len(set(got.columns)) == len(got.columns) and {r.directory for r in got.collect()} == {"directory"}
    assert {(r.license, r.similarity) for r in got.collect()} == {(None, None)}
    assert licenses.license_matches(rows.limit(0)).count() == 0


def test_whole_licence_files_are_compared(spark):
    mit = next(x for n, x in licenses.TEMPLATES if n == "MIT" and len(x) > 500)
    rows = [("p/LICENSE", "MIT License\n\nCopyright (c) 2020 Somebody\n\n" + mit.replace(". ", ".\n\n")), ("p/src/a.py", "x = 1"), ("q/mpl.txt", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."), ("p/LICENSE", "again")]
    files = spark.createDataFrame(rows, "path string, text string")
    found = licenses.license_matches(files)
    assert {r.path: r.license for r in found.collect()} == {"p/LICENSE": "MIT", "q/mpl.txt": "MPL-2.0"}
    got = {(r.path, r.license, r.license_from) for r in licenses.with_inheritance(files, found, licenses.is_license_file(F.col("path"))).collect()}
    assert ("p/src/a.py", "MIT", "inherited") in got


# ---- the pipeline


def test_pipeline_stages(spark, sf_dir, documents):
    import corpus_pipeline as p

    assert [n for n, _ in p.STAGES] == ["quality_classifier", "simhash_near_dedup", "substring_dedup", "benchmark_decontamination", "packing"]
    d = documents
    rng = random.Random(6)
    own = " ".join(f"q{rng.randrange(9999)}" for _ in range(400))
    extra = [(100_001, own, "en", "s", 1), (100_002, own, "en", "s", 1), (100_003, own.replace("q1", "r1", 1), "en", "s", 1), (100_004, " ".join(f"p{i}" for i in range(300)) + " " + " ".join(own.split()[:120]), "en", "s", 1), (100_005, None, None, None, None)]
    d = d.unionByName(spark.createDataFrame(extra, D))
    after = {}
    for name, stage in p.STAGES[:4]:
        d = p.written(stage(spark, d, sf_dir), name)
        assert d.columns == p.COLUMNS
        after[name] = {r.doc_id: r for r in d.collect()}
    quality_kept, near, cut, clean = (after[n] for n, _ in p.STAGES[:4])
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    judged = [i for i in labels if labels[i] is not None]
    assert sum((i in quality_kept) == (labels[i] == 1) for i in judged) / len(judged) > 0.9
    # brute force over what the stage was given: exact copies go, the smallest id stays
    by_text = {}
    for i, r in quality_kept.items():
        by_text.setdefault(r.text, []).append(i)
    for ids in by_text.values():
        assert not any(i in near for i in sorted(ids)[1:])
    want = {i: n for i, _, n, _ in brute_removed([(i, r.text) for i, r in near.items()])}
    for i, r in near.items():
        words = len(re.findall(r"[^\x20\x09-\x0d]+", r.text or ""))
        if want[i] == 0:
            assert cut[i].text == r.text
        elif want[i] == words:
            assert i not in cut
        else:
            assert len(cut[i].text.split(" ")) == words - want[i]
    hit = {r.doc_id for r in decontaminate.contaminated(spark.createDataFrame(list(cut.values()), D), spark.read.parquet(f"{sf_dir}/benchmark.parquet")).collect()}
    assert set(clean) == set(cut) - hit
    packed = p.packing_stage(spark, d, sf_dir).toPandas()
    assert set(packed.doc_id) == set(clean) and packed.groupby("sequence_id").length.sum().max() <= 1024


def test_near_dedup_of_repeated_and_missing_ids(spark):
    import corpus_pipeline

    rng = random.Random(2)
    a, b, c, d, e = (" ".join(f"{x}{rng.randrange(300)}" for _ in range(80)) for x in "abcde")
    rows = [(1, a), (5, a), (5, b), (5, a), (6, b), (7, c), (7, c), (7, d), (None, d), (None, e), (None, e), (9, None), (9, "")]
    table = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], D)
    got = [(r.doc_id, r.text or "") for r in corpus_pipeline.near_dedup_stage(spark, table, "").collect()]
    assert sorted(got, key=str) == sorted([(1, a), (5, b), (7, c), (7, d), (None, e), (9, "")], key=str)


def test_pipeline_runs(spark, sf_dir):
    assert queries.pipeline(spark, sf_dir).count() > 0
