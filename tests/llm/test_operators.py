"""Operators against brute force, exact round trips and edge cases."""

import base64
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from spanforest.llm import contamination, embeddings, langid, lines, packing, secrets, simhash, tokencount, toxicity, warc

_tokenizer_assets = pytest.importorskip("spanforest._tokenizer_assets")
SF = "/root/testdata/sf0.001"
EDGE_TEXTS = [None, "", " ", "\n\n", "one", "x " * 5000, "é𐀀 日本 ... !!", "a\nb\nc", "a\nb\nc"]


@pytest.fixture(scope="module")
def docs(spark):
    """Rows of every awkward kind: NULLs, empty and long texts, repeated rows, extra columns with clashing names."""
    rows = [(i, t, "en" if i % 2 else None, "s", 1, 0.5, "z") for i, t in enumerate(EDGE_TEXTS)]
    rows += [(3, EDGE_TEXTS[3], None, "s", 1, 0.5, "z"), (50, "x " * 5000, "en", None, None, None, None)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score double, id string").cache()


def sample_texts():
    rnd = random.Random(3)
    words = ["alpha", "Beta", "gamma", "delta", "Épsilon", "zeta", "eta", "theta", "iota"]
    base = [" ".join(rnd.choices(words, k=rnd.randint(0, 40))) for _ in range(60)]
    return base + [b.upper() for b in base[:10]] + [base[11]] * 5 + ["", "  \t"]


# --- 1: language ---------------------------------------------------------------------------------------------
def test_kneser_ney_is_a_distribution():
    texts = ["the cat sat on the mat", "a dog ate the cat"]
    g, _ = langid._grams([langid.symbols(t) for t in texts])
    u, n = np.unique(g, return_counts=True)
    m = langid.KneserNey.fit(["en"], [(u, n)], langid.ORDER)
    syms = np.unique(u & langid.KneserNey.mask(1))
    ctx = np.array([ord(c) for c in "the"], np.uint64)
    base = (ctx[0] << np.uint64(48)) | (ctx[1] << np.uint64(32)) | (ctx[2] << np.uint64(16))
    total = np.exp(m._score(4, base | syms)[:, 0].astype(float)).sum()
    assert 0.9 < total <= 1.0 + 1e-5  # the rest is for symbols never seen


def plain_kneser_ney(texts, order):
    """log P(symbol | context) by the textbook recursion over dictionaries of symbol tuples."""
    grams = {order: {}}
    for t in texts:
        s = (0,) * (order - 1) + tuple(langid.symbols(t).tolist()) + (0,)
        for i in range(order - 1, len(s)):
            g = s[i - order + 1 : i + 1]
            grams[order][g] = grams[order].get(g, 0) + 1
    for k in range(order - 1, 0, -1):
        grams[k] = {}
        for g in grams[k + 1]:
            grams[k][g[1:]] = grams[k].get(g[1:], 0) + 1
    size = len(grams[1]) + 1

    def prob(g):
        k = len(g)
        if not k:
            return 1 / size
        c = grams[k]
        ones, twos = sum(v == 1 for v in c.values()), sum(v == 2 for v in c.values())
        d = min(max(ones / max(ones + 2 * twos, 1), 0.1), 0.95)
        same = {x: v for x, v in c.items() if x[:-1] == g[:-1]}
        total = sum(same.values())
        lower = prob(g[1:])
        return max(same.get(g, 0) - d, 0) / total + d * len(same) / total * lower if total else lower

    return prob


def test_kneser_ney_by_the_textbook():
    texts = ["the cat sat on the mat", "a dog ate the cat", "thé"]
    u, n = np.unique(langid._grams([langid.symbols(t) for t in texts])[0], return_counts=True)
    m = langid.KneserNey.fit(["en"], [(u, n)], langid.ORDER)
    prob = plain_kneser_ney(texts, langid.ORDER)
    ce, k = m.cross_entropy(["the hat", "zebra", "cat cat cat"], 3)
    for text, got, n in zip(["the hat", "zebra", "cat cat cat"], ce[:, 0], k):
        s = (0, 0, 0) + tuple(langid.symbols(text).tolist()) + (0,)
        want = [-np.log(prob(s[i - 3 : i + 1])) for i in range(3, len(s))]
        assert n == len(want) and got == pytest.approx(np.mean(want), rel=1e-5)


def test_language_rejection_and_repeated_ids(spark):
    rnd = random.Random(4)
    words = [f"{a}{b}" for a in ("ba", "ko", "mi", "tu") for b in ("na", "ra", "lo", "se", "di")]
    known = [(i % 50, " ".join(rnd.choices(words, k=30)), "xx") for i in range(1000)]  # 20 rows of each id
    odd = [(2000, "qwx zzv jjkq xwq vvz qqj " * 10, None), (None, "bana kolo mise", None)]
    df = spark.createDataFrame(known + odd, "doc_id long, text string, lang string")
    got = langid.predict_languages(df, df.filter("lang is not null")).collect()
    assert len(got) == 1002 and [r.id for r in got if r.rejected] == [2000]


def test_language_edge_cases(spark, docs):
    train = spark.createDataFrame([(100 + i, "the quick brown fox and the lazy dog", "en") for i in range(5)] + [(200 + i, "der schnelle braune fuchs und der faule hund", "de") for i in range(5)], "doc_id long, text string, lang string")
    got = {r.id: r for r in langid.predict_languages(docs, train).collect()}
    assert [got[i].lang_pred for i in (0, 1, 2, 3)] == ["und"] * 4 and all(got[i].rejected and got[i].score == 0 for i in range(4))
    assert got[4].lang_pred in ("en", "de") and 0 <= got[4].score <= 1
    assert {r.lang_pred for r in langid.predict_languages(train, train).filter("id < 200").collect()} == {"en"}
    assert {r.lang_pred for r in langid.predict_languages(docs, train.limit(0)).collect()} == {"und"}
    assert langid.predict_languages(docs.limit(0), train).count() == 0


def test_language_is_alike_at_every_model_size(spark):
    """More counts than one table takes give the same order, languages, scores and rejections."""
    real = spark.read.parquet(f"{SF}/documents.parquet")
    one, many = (
        {r.id: r for r in langid.predict_languages(real, real.filter("lang is not null"), model_rows=n).collect()} for n in (langid.MODEL_ROWS, 1)
    )
    assert len(one) == real.count() and set(one) == set(many)
    for i, r in one.items():
        assert (r.lang_pred, r.n_symbols, r.rejected) == (many[i].lang_pred, many[i].n_symbols, many[i].rejected)
        assert (r.score, r.cross_entropy or 0) == pytest.approx((many[i].score, many[i].cross_entropy or 0))


def test_language_held_out_accuracy(spark):
    """Every document whose fold the models never saw, against its label."""
    from spanforest.llm import queries

    d = "/root/testdata/sf0.01"
    truth = spark.read.parquet(f"{d}/documents.parquet").filter("lang is not null").select("doc_id", "lang")
    got = queries.op1_language(spark, d).filter("held_out").join(truth, "doc_id").agg(F.count("*").alias("n"), F.avg((F.col("lang") == F.col("lang_pred")).cast("double")).alias("hit")).first()
    assert got.n > 100 and got.hit > 0.9


# --- 2: token counts -----------------------------------------------------------------------------------------
def test_counts_equal_the_tokenizer():
    from tokenizers import Tokenizer, models

    vocab = tokencount.unigram_vocabulary(_tokenizer_assets.path("piece_bpe_32k.model"))
    ref, mine = Tokenizer(models.Unigram([("<unk>", 0.0)] + vocab, 0, False)), tokencount.UnigramCounter(vocab)
    for t in [x for x in EDGE_TEXTS if x] + sample_texts() + ["  a   b ", "𐀀𐀀 x 𐀀", "a▁b"]:
        assert mine.count(t) == (len(ref.encode("▁" + t.replace(" ", "▁")).ids) if t else 0), t[:50]
    small = [("a", -1.0), ("b", -1.0), ("ab", -2.0), ("▁", -1.0), ("abab", -4.0), ("ba", -1.5)]  # ties
    ref, mine = Tokenizer(models.Unigram([("<unk>", 0.0)] + small, 0, False)), tokencount.UnigramCounter(small)
    rnd = random.Random(1)
    for _ in range(300):
        t = "".join(rnd.choices("abc ", k=rnd.randint(1, 12)))
        assert mine.count(t) == len(ref.encode("▁" + t.replace(" ", "▁")).ids), t


# --- 3: archives ---------------------------------------------------------------------------------------------
def test_archive_round_trip(spark, tmp_path):
    html = ["", None, "<p>a</p>", "line\r\n\r\nWARC/1.1\r\n\r\nx", "é" * 70_000, "<p>a</p>", "<p>a</p>", "é" * 70_000]
    pages = spark.createDataFrame([(i, "http://x/\n" if i % 2 else None, h, "q") for i, h in enumerate(html)], "page_id long, url string, html string, id string")
    path = str(tmp_path / "w")
    got = {r.page_id: r for r in warc.archived_pages(pages, path, min_bytes=1, segment_bytes=50_000).collect()}
    for i, h in enumerate(html):
        raw = (h or "").encode()
        assert got[i].payload_bytes == len(raw) and got[i].intact
        assert got[i].payload_digest == base64.b32encode(hashlib.sha1(raw).digest()).decode()
    assert [got[i].refers_to for i in range(8)] == [None, None, 6, None, 7, 6, None, None]
    chunks = warc.read_archives(spark, path, chunk_bytes=1000).filter("record_id = '<urn:page:7>'").orderBy("chunk_no").collect()
    assert b"".join(bytes(c.chunk) for c in chunks) == html[7].encode() and max(len(c.chunk) for c in chunks) == 1000
    assert warc.archived_pages(pages.limit(0), str(tmp_path / "e")).count() == 0


def test_archives_of_pages_without_or_with_repeated_ids(spark, tmp_path):
    rows = [(None, "a\r\n\r\nb\r\n"), (None, "same"), (5, "same"), (5, "same"), (3, "same"), (9, "\r\n\r\n\r\n"), (7, "x\r\n\r")]
    pages = spark.createDataFrame([(i, "u", h) for i, h in rows], "page_id long, url string, html string")
    got = warc.archived_pages(pages, str(tmp_path / "w"), segment_bytes=4).collect()
    assert all(r.intact for r in got)
    key = lambda r: (r[0] is None, r[0] or 0, r[1:])
    seen = sorted(((r.page_id, r.payload_bytes, r.record_type, r.refers_to) for r in got), key=key)
    want = [(3, 4, "revisit", 5), (5, 4, "response", None), (5, 4, "response", None), (7, 4, "response", None), (9, 6, "response", None), (None, 4, "response", None), (None, 8, "response", None)]
    assert seen == want


# --- 4: packing ----------------------------------------------------------------------------------------------
@pytest.mark.parametrize("size", [128, 2048])
def test_packing_is_exact(spark, docs, size):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    tok.encode_special_tokens = True
    real = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    real = real.unionByName(spark.createDataFrame([(10_000 + i, t) for i, t in enumerate(["It's 'RE x² İΣ J̌ <|endoftext|>", None, "", "日本 😀👍🏽"])], "doc_id long, text string"))
    texts = {r.doc_id: r.text or "" for r in real.collect()}
    rows = packing.pack(real, path, size=size, bucket_pieces=1).collect()
    per, seqs = {}, {}
    for r in rows:
        per.setdefault(r.doc_id, []).append(r)
        seqs.setdefault(r.sequence_id, []).append(r)
    padding = total = 0
    for i, t in texts.items():
        ids = np.array([*tok.encode(t, add_special_tokens=False).ids, 1], "<u4")
        at = 0
        for r in sorted(per[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
    for s in seqs.values():
        at = 0
        for r in sorted(s, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= size
        total += at
        padding += 0 if at & (at - 1) == 0 else size - at
    assert padding < 0.01 * total + size
    assert packing.pack(docs, path).select("doc_id").distinct().count() == 10
    assert packing.pack(docs.limit(0), path).count() == 0


def test_packing_query_gives_ids_of_the_tokenizer_as_loaded(spark, tmp_path):
    from tokenizers import Tokenizer

    from spanforest.llm import queries

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    texts = ["a b <|endoftext|> c", "x<|endoftext|><|startoftext|>Y <|ENDOFTEXT|>", "<|endoftext|>", "é<|endoftext|", "no token", "日本<|startoftext|> İΣ", "it<|endoftext|>'s", "w " * 600_000 + "<|endoftext|>" + " v" * 10]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    per = {}
    for r in queries.op4_packing(spark, str(tmp_path)).collect():
        per.setdefault(r.doc_id, []).append(r)
    for i, t in enumerate(texts):
        ids = np.array([*tok.encode(t, add_special_tokens=False).ids, 1], "<u4")
        for r in per[i]:
            assert r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(ids[r.start : r.start + r.length].tobytes()), t[:40]


# --- 5: SimHash ----------------------------------------------------------------------------------------------
def simple_fingerprint(text):
    w = re.findall(rb"[^\x20\x09-\x0d]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))
    sh = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else ([b" ".join(w)] if w else [])
    hs = [xxhash.xxh64_intdigest(s, 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def brute_components(n, linked):
    root = list(range(n))
    for i in range(n):
        for j in range(i):
            if linked(i, j):
                a, b = root[i], root[j]
                root = [min(a, b) if r in (a, b) else r for r in root]
    return root


def test_simhash_components(spark, docs):
    texts = sample_texts()
    fps = [simple_fingerprint(t) for t in texts]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.id: r for r in simhash.simhash_components(df).collect()}
    want = brute_components(len(texts), lambda i, j: (fps[i] ^ fps[j]).bit_count() <= 3)
    assert [got[i].fingerprint for i in range(len(texts))] == [f"{f:016x}" for f in fps]
    assert [got[i].component_id for i in range(len(texts))] == want
    edge = {(r.id, r.component_id) for r in simhash.simhash_components(docs).collect()}
    assert {(0, 0), (1, 0), (2, 0), (3, 0), (8, 7), (50, 5)} <= edge
    assert simhash.simhash_components(docs.limit(0)).count() == 0


def edited(rnd, words, share):
    return [f"e{rnd.randrange(10**6)}" if rnd.random() < share else w for w in words]


def test_near_documents_by_brute_force(spark):
    """Substituted words at many rates: the groups are those of all pairs by bits and by exact similarity."""
    rnd = random.Random(11)
    base = [[f"w{rnd.randrange(4000)}" for _ in range(rnd.choice([12, 60, 150, 400]))] for _ in range(40)]
    texts = [" ".join(w) for w in base]
    texts += [" ".join(edited(rnd, w, share)) for w in base for share in (0.0, 0.005, 0.02, 0.03, 0.05, 0.1)]
    texts += ["one two", "one  TWO", "", None, "a b c d"]
    sets = [simhash.shingle_set(t, 5) for t in texts]
    fps = [simhash.fingerprint(t, 5) for t in texts]
    up = list(range(len(texts)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    similar = 0
    for i in range(len(texts)):
        for j in range(i):
            both = len(np.intersect1d(sets[i], sets[j]))
            jaccard = both / max(len(sets[i]) + len(sets[j]) - both, 1)
            similar += jaccard >= 0.8 and bin(fps[i] ^ fps[j]).count("1") > 3
            if jaccard >= 0.8 or bin(fps[i] ^ fps[j]).count("1") <= 3:
                a, b = root(i), root(j)
                up[max(a, b)] = min(a, b)
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)] + [(None, texts[0], "x"), (0, texts[0], "x")], "doc_id long, text string, low string")
    got = {r.id: r.component_id for r in simhash.near_documents(df).collect()}
    assert similar > 40 and got == {i: root(i) for i in range(len(texts))}
    assert simhash.near_documents(df.limit(0)).count() == 0


@pytest.mark.parametrize("blocks,largest", [(4, 1 << 16), (5, 1 << 16), (6, 1 << 16), (7, 1 << 16), (4, 2), (5, 2), (8, 1)])
def test_pigeonhole_finds_all_close_pairs(spark, blocks, largest, monkeypatch):
    rnd = random.Random(blocks)
    fps = [rnd.getrandbits(64) for _ in range(40)]
    fps += [f ^ sum(1 << b for b in rnd.sample(range(64), rnd.randint(1, 5))) for f in fps for _ in range(3)]
    fps = list(dict.fromkeys(fps))
    monkeypatch.setattr(simhash, "block_count", lambda n, distance=3: blocks)
    df = spark.createDataFrame([(i, simhash._signed(f)) for i, f in enumerate(fps)], "id long, fp long")
    links = {(min(r), max(r)) for r in map(tuple, simhash.hamming_links(df, len(fps), largest=largest).collect())}
    assert all((fps[i] ^ fps[j]).bit_count() <= 3 for i, j in links)
    near = {(j, i) for i in range(len(fps)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 3}
    join = lambda e: brute_components(len(fps), lambda i, j: (j, i) in e)
    assert join(links) == join(near)
    assert largest > len(fps) or simhash._bucketed(df, blocks, 3, largest).select("m").distinct().count() > len(simhash._block_masks(blocks, 3))


# --- 6: contamination ----------------------------------------------------------------------------------------
def test_containment_edge_cases(spark, docs):
    items = spark.createDataFrame([(1, "a b c"), (2, ""), (3, None), (4, "Alpha, beta! gamma delta epsilon zeta eta"), (5, "one")], "item_id long, text string")
    more = spark.createDataFrame([(900, "so ALPHA beta (gamma) delta epsilon; zeta eta."), (901, "alpha beta gamma delta epsilon nothing else"), (4, "again one")], "doc_id long, text string")
    both = docs.select("doc_id", "text").unionByName(more)
    got = {(r.id, r.item_id): r.containment for r in contamination.contained_items(both, items).collect()}
    assert got == {(7, 1): 1.0, (8, 1): 1.0, (900, 4): 1.0, (4, 5): 1.0}
    assert contamination.contained_items(docs.limit(0), items).count() == 0
    assert contamination.contained_items(docs, items.limit(0)).count() == 0


# --- 7: lines ------------------------------------------------------------------------------------------------
def brute_lines(texts, min_words):
    """Kept text of each document by comparing every position with every earlier one."""
    flat = [(d, i, line, len(t.split("\n")) - i) for d, t in texts for i, line in enumerate(t.split("\n"))]
    gone = set()
    for p in range(len(flat)):
        best = 0
        for q in range(p):
            k, m = 0, min(flat[p][3], flat[q][3])
            while k < m and flat[p + k][2] == flat[q + k][2]:
                k += 1
            best = max(best, k)
        if best and sum(len(x[2].split()) for x in flat[p : p + best]) >= min_words:
            gone |= {(flat[p + k][0], flat[p + k][1]) for k in range(best)}
    return {d: "\n".join(x for i, x in enumerate(t.split("\n")) if (d, i) not in gone) for d, t in texts}


@pytest.mark.parametrize("seed", [1, 2])
def test_line_runs(spark, seed):
    rnd = random.Random(seed)
    pool = [" ".join(rnd.choices("abcd", k=rnd.randint(1, 3))) for _ in range(6)]
    texts = [(d, "\n".join(rnd.choices(pool, k=rnd.randint(1, 12)))) for d in range(25)]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    got = {r.doc_id: r.text for r in lines.deduplicate_lines(df, min_words=6).collect()}
    assert got == brute_lines(texts, 6)


def test_lines_of_any_id(spark):
    line = "one two three four five six"
    texts = [(d, f"{line}\nown {d}") for d in (-(2**63), -5, 0, 2**62, 2**63 - 1)]
    got = {r.doc_id: r.text for r in lines.deduplicate_lines(spark.createDataFrame(texts, "doc_id long, text string"), min_words=6).collect()}
    assert got == {d: t if d == -(2**63) else f"own {d}" for d, t in texts}


def test_line_edge_cases(spark, docs):
    got = lines.deduplicate_lines(docs).collect()
    assert len(got) == docs.count()
    by = {r.doc_id: r for r in got}
    assert by[0].text is None and by[0].n_lines == 0 and by[1].text == "" and by[50].n_deleted == 1 and by[5].n_deleted == 0
    assert lines.deduplicate_lines(docs.limit(0)).count() == 0


# --- 8: embeddings -------------------------------------------------------------------------------------------
def test_vectors_by_brute_force(spark):
    rng = np.random.default_rng(0)
    base = rng.normal(size=(300, 16))
    near = base[:60] + 0.15 * rng.normal(size=(60, 16))
    x = np.vstack([base, near, near[:5] + 0.05 * rng.normal(size=(5, 16)), base[:3]])
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(1000, None), (1001, [0.0] * 16), (1002, [float("nan")] * 16), (1003, [None] * 16)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {r.id: r for r in embeddings.near_vectors(df).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    s = (u @ u.T >= 0.9) & ~np.eye(len(x), dtype=bool)
    found, true = sum(got[i].n_links for i in range(len(x))), s.sum()
    assert all(got[i].n_links <= s[i].sum() for i in range(len(x))) and found >= 0.9 * true
    assert all(got[i].n_links == 0 and got[i].kept and got[i].component_id == i for i in range(1000, 1004))
    assert embeddings.near_vectors(df.limit(0)).count() == 0


def two_dense_clusters(rng, size, dims=32):
    """Unit vectors of two clusters, each closer inside than any list reaches, with all cross cosines at 0.9 or more."""
    a = np.zeros(dims)
    a[0] = 1.0
    b = np.zeros(dims)
    b[0], b[1] = 0.94, np.sqrt(1 - 0.94**2)
    x = np.vstack([c + 0.08 * (v := rng.normal(size=(size, dims))) / np.linalg.norm(v, axis=1, keepdims=True) for c in (a, b)])
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def test_dense_clusters_beside_each_other_are_linked(spark):
    x = two_dense_clusters(np.random.default_rng(5), 40)
    s = (x @ x.T >= 0.9) & ~np.eye(80, dtype=bool)
    top = np.argsort(-(x @ x.T), axis=1)[:, 1:33]
    assert s[:40, 40:].sum() > 1000 and (top[:40] < 40).all() and (top[40:] >= 40).all()  # no list of 32 crosses
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {r.id: r for r in embeddings.near_vectors(df).collect()}
    assert {r.component_id for r in got.values()} == {0}
    assert [got[i].n_links for i in range(80)] == s.sum(axis=1).tolist()


def skewed_vectors():
    """A third in one group, and pairs of their own."""
    rng = np.random.default_rng(6)
    pairs = rng.normal(size=(40, 32))
    x = np.vstack([rng.normal(size=32) + 0.02 * rng.normal(size=(40, 32)), pairs, pairs + 0.1 * rng.normal(size=(40, 32))])
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def test_audit_sees_small_groups_beside_a_large_one(spark):
    x = skewed_vectors()
    vecs = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, v array<double>")
    labels = spark.createDataFrame([(i, 0) for i in range(40)], "id long, root long")  # all pairs are lost
    assert embeddings.audit(vecs, labels, 0.9) == 0.0
    both = labels.unionByName(spark.createDataFrame([(i, 40 + i % 40) for i in range(40, 120)], "id long, root long"))
    assert embeddings.audit(vecs, both.withColumn("root", F.when(F.col("id") < 40, 0).otherwise(40 + (F.col("id") - 40) % 40)), 0.9) == 1.0


def test_failed_audit_is_not_returned(spark, monkeypatch):
    x = skewed_vectors()
    s = (x @ x.T >= 0.9) & ~np.eye(len(x), dtype=bool)
    empty = spark.createDataFrame([], "id long, nbr long, sim double")
    monkeypatch.setattr(embeddings, "neighbour_graph", lambda *a, **b: empty)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {r.id: r for r in embeddings.near_vectors(df, attempts=1).collect()}
    assert [got[i].n_links for i in range(len(x))] == s.sum(axis=1).tolist()


# --- 9: toxicity ---------------------------------------------------------------------------------------------
def test_counterfactual_penalty():
    """Identity terms that go with the label by accident must not score alone."""
    rnd = random.Random(0)
    fill = [f"word{i}" for i in range(50)]
    w, rows, y = toxicity.Words(), [], []
    for i in range(600):
        bad = i % 4 == 0
        t = rnd.choices(fill, k=20) + (["horrid"] if bad else []) + (["muslim"] if bad and rnd.random() < 0.7 else []) + (["christian"] if not bad and rnd.random() < 0.3 else [])
        rows.append(w(" ".join(t)))
        y.append(int(bad))
    neutral = w("word1 word2 muslim word3")
    with_, without = toxicity.fit(rows, np.array(y), 5.0), toxicity.fit(rows, np.array(y), 0.0)
    assert with_.score(neutral) < without.score(neutral) and with_.score(neutral) < 0.5 < with_.score(w("word1 horrid"))
    one = toxicity.fit(rows[:1], np.array([0]))
    assert one.score(neutral) < 0.5


@pytest.mark.parametrize("term,other", [("immigrant", "citizen"), ("immigrants", "citizens"), ("transgender", "straight")])
def test_swaps_cost_by_all_features(term, other):
    """At the production weight, beginnings of a term carry no weight past the penalty."""
    rnd = random.Random(0)
    fill = [f"w{a}{b}" for a in "abcdef" for b in "ghijklmn"]
    w, rows, y = toxicity.Words(), [], []
    for i in range(600):
        bad = i % 4 == 0
        rows.append(w(" ".join(rnd.choices(fill, k=20) + ["horrid"] * bad + [term] * (bad and rnd.random() < 0.7) + [other] * (not bad and rnd.random() < 0.3))))
        y.append(int(bad))
    m = toxicity.fit(rows, np.array(y))
    assert abs(m.weights[w(term)].sum() - m.weights[w(other)].sum()) < 0.5
    assert m.score(w(f"wag {term}")) < 0.5 < m.score(w("wag horrid"))


def test_toxicity_edge_cases(spark, docs):
    labels = spark.createDataFrame([(4, 1), (5, 0), (6, 0), (None, 1), (7, None)], "doc_id long, toxic int")
    m = toxicity.fit_toxicity(docs, labels, "doc_id", "text", "toxic")
    got = toxicity.score_toxicity(docs, m).collect()
    assert len(got) == docs.count() and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    assert toxicity.score_toxicity(docs.limit(0), m).count() == 0


def test_toxicity_sample_is_bounded_in_features(spark, monkeypatch):
    """Rows that repeat an id count once; the sample ends with the row that passes the bound."""
    texts = [(i, f"word{chr(97 + i)} " * 3 + "shared") for i in range(8)] + [(3, "another text")] * 40
    df = spark.createDataFrame(texts, "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(8)] + [(3, 0)] * 5, "doc_id long, toxic int")
    seen = []
    monkeypatch.setattr(toxicity, "fit", lambda rows, y: seen.append((sorted(map(len, rows)), sorted(y.tolist()))))
    for bound in (toxicity.SAMPLE_FEATURES, 1):
        toxicity.fit_toxicity(df, labels, "doc_id", "text", "toxic", sample_features=bound)
    assert seen[0][1] == [0, 0, 0, 0, 1, 1, 1, 1]
    assert len(seen[1][0]) == 1


def test_toxicity_held_out_ranking(spark):
    """Area under the curve on the labelled documents of the fold the model never saw."""
    from spanforest.llm import queries

    d = "/root/testdata/sf0.01"
    truth = spark.read.parquet(f"{d}/labels.parquet").filter("toxic is not null").select("doc_id", "toxic")
    rows = queries.op9_toxicity(spark, d).filter("held_out").join(truth, "doc_id").select("score", "toxic").collect()
    bad, good = (np.array([r.score for r in rows if r.toxic == k]) for k in (1, 0))
    assert len(bad) and len(good)
    above = (bad[:, None] > good[None, :]).mean() + 0.5 * (bad[:, None] == good[None, :]).mean()
    assert above > 0.85, above


# --- 10: secrets ---------------------------------------------------------------------------------------------
def brute_spans(t):
    out = []
    pat = r"(?i:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
    out += [(m.start(), 0, m.end()) for m in re.finditer(pat, t) if len(m[1]) >= 6]
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 24]
    return sorted(out)


def test_secret_spans(spark, docs):
    rnd = random.Random(2)
    bits = ["token = ", "Password:", "secret", '"api_key": "', "= ", "abc", "abcdef123", "é😀", " ", "AKIA" + "A1" * 8, "AKIAAKIA", "0123456789abcdef" * 2, "deadbeef", "=", "PASSWD='x.y-z_w'", "Zz9" * 8]
    texts = ["".join(rnd.choices(bits, k=rnd.randint(0, 25))) for _ in range(150)] + ["token=abcdefg " * 700]
    df = spark.createDataFrame([(1000 + i, t, f"o{i % 3}") for i, t in enumerate(texts)], "doc_id long, text string, source string")
    got = {r.id: r for r in secrets.secret_spans(df).collect()}
    kinds = secrets.KINDS
    for i, t in enumerate(texts):
        spans, r = brute_spans(t), got[1000 + i]
        text = ",".join(f"{kinds[k]}:{a}:{b}" for a, k, b in spans)
        assert r.base_sha256 == hashlib.sha256(text.encode()).hexdigest(), t[:200]
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(s[1] == k for s in spans) for k in range(3))
        kept = r.spans.split(",") if r.spans else []
        assert [s for s in kept if not s.startswith("mixed")] == (text.split(",") if text else [])
    assert secrets.secret_spans(docs).count() == docs.count() and secrets.secret_spans(docs.limit(0)).count() == 0


def test_ownership_separates_examples_from_live_values(spark):
    live, copied = "Ab1" * 8, "Xy2" * 8
    df = spark.createDataFrame([(1, f"see {live}", "a"), (2, f"see {copied}", "a"), (3, f"see {copied}", "b")], "doc_id long, text string, source string")
    got = {r.id: (r.spans, r.n_live, r.n_copied) for r in secrets.secret_spans(df).collect()}
    assert got == {1: ("mixed:4:28", 1, 0), 2: ("", 0, 1), 3: ("", 0, 1)}


def test_a_value_copied_inside_one_owner_is_an_example(spark):
    copied, reused = "Xy2" * 8, "Ab1" * 8
    n = secrets.MAX_REPOS
    rows = [(i, f"see {copied}", "hot") for i in range(n + 1)] + [(100 + i, f"see {reused}", "hot") for i in range(n)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = {r.id: (r.spans, r.n_live, r.n_copied) for r in secrets.secret_spans(df).collect()}
    assert all(got[i] == ("", 0, 1) for i in range(n + 1))
    assert all(got[100 + i] == ("mixed:4:28", 1, 0) for i in range(n))
