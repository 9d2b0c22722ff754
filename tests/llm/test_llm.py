import hashlib
import random
import zlib

import numpy as np
from relsky import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from relsky.llm import components, embeddings, exact_dedup, language_id, mixing, pieces, simhash, substrings, token_count, token_file, warc
from relsky.llm.common import scratch

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long, size int, digest string, `row` string"
WORD, PIECE = _tokenizer_assets.path("word_bpe_49k.json"), _tokenizer_assets.path("piece_bpe_32k.model")
LONG = " ".join(f"w{i}" for i in range(5000))
TEXTS = [None, "", "   \n\t", "a b c d e f", "a b c d e f", "Don't stop. <|endoftext|> x́y İI é,. ß 日本 😀\x00", LONG, LONG + " tail", "123 $$$", "a b c d e f"]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and long texts, repeated rows and ids, and clashing column names."""
    rows = [(i, t, None if i % 3 == 0 else "en", None if i % 4 == 0 else f"s{i % 2}", None, i, "x", None) for i, t in enumerate(TEXTS)]
    rows += [rows[3], (None, "a b c d e f", "en", None, 1, 1, None, "r"), (None, None, None, None, None, None, None, None), (3, "other text", "de", "s1", 1, 1, "q", "w")]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def test_exact_dedup(odd, empty):
    got = exact_dedup.duplicate_groups(odd).collect()
    assert len(got) == odd.count()
    want = {}
    for r in odd.collect():
        want.setdefault(r.text or "", []).append(r.doc_id)
    for r in got:
        ids = next(v for k, v in want.items() if hashlib.sha256(k.encode()).digest() == r.digest)
        assert r.group_size == len(ids) and r.keep_id == max((i for i in ids if i is not None), default=None)
    kept = exact_dedup.drop_exact_duplicates(odd).collect()
    assert sorted(r.text or "" for r in kept) == sorted(want) and kept[0].__fields__ == odd.columns
    assert exact_dedup.duplicate_groups(empty).count() == exact_dedup.drop_exact_duplicates(empty).count() == 0


def test_exact_dedup_compares_content_under_equal_digests(odd):
    weak = lambda c: F.unhex(F.substring(F.sha2(c, 256), 1, 0))  # noqa: E731  one digest for all
    key = lambda df: sorted((str(r.doc_id), str(r.keep_id), r.group_size, r.kept) for r in df.collect())
    assert key(exact_dedup.duplicate_groups(odd, digest=weak)) == key(exact_dedup.duplicate_groups(odd))
    assert exact_dedup.drop_exact_duplicates(odd, digest=weak).count() == exact_dedup.drop_exact_duplicates(odd).count()


def test_components(spark):
    rnd = random.Random(2)
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, 100 + i) for i in range(1, 40)] + [(rnd.randint(200, 260), rnd.randint(200, 260)) for _ in range(50)] + [(7, 7), (None, 3)]
    low = {}

    def root(x):
        while low.setdefault(x, x) != x:
            x = low[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            low[max(root(a), root(b))] = min(root(a), root(b))
    got = {r.node: r.component for r in components.connected_components(spark.createDataFrame(edges, "src long, dst long")).collect()}
    assert got == {x: root(x) for x in low}
    assert components.connected_components(spark.createDataFrame([], "src long, dst long")).count() == 0


def test_fingerprints_against_plain_counting():
    """Words, shingles, hashes and votes spelt out one by one."""
    import re

    import xxhash

    rnd = random.Random(6)
    words = ["a", "B", "c.", "É", "日本", "x\u00a0y", "zz\u2003z", "1", "\x1c", "\x85q"]
    texts = [None, "", " \t\n\x0b\x0c\r", "A b", "one two THREE four"] + [rnd.choice([" ", "\t", "  "]).join(rnd.choice(words) for _ in range(rnd.randint(1, 60))) for _ in range(300)]
    for t in texts:
        low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
        got = re.findall("[^\x20\x09-\x0D]+", low)
        shingles = [" ".join(got[i : i + 4]) for i in range(len(got) - 3)] if len(got) >= 4 else [" ".join(got)] if got else []
        hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
        want = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))
        assert simhash.fingerprint(simhash.shingle_hashes(t, 4)) == want


def test_covering_masks_cover_every_pattern():
    rnd = random.Random(0)
    masks = simhash.covering_masks(list(range(64)), 4)
    for _ in range(2000):
        flips = sum(1 << p for p in rnd.sample(range(64), rnd.randint(0, 4)))
        assert any(m & flips == 0 for m in masks)


@pytest.mark.parametrize(("largest", "block", "most_blocks"), [(50_000, 25_000, 16), (20, 25_000, 16), (20, 7, 16), (10, 7, 0), (20, 25_000, 0)])
def test_near_links_against_all_pairs(spark, largest, block, most_blocks):
    rnd = random.Random(3)
    fps = set()
    for _ in range(12):
        x = rnd.getrandbits(64)
        for _ in range(rnd.choice([1, 2, 40])):
            fps.add(x ^ sum(1 << p for p in rnd.sample(range(64), rnd.randint(0, 5))))
    fps = sorted(fps)
    reps = spark.createDataFrame([(simhash._signed(f), i) for i, f in enumerate(fps)], "fp long, rep long")
    got = {r.node: r.component for r in components.connected_components(simhash.near_links(reps, 4, largest, block, most_blocks)).collect()}
    low = list(range(len(fps)))

    def root(x):
        while low[x] != x:
            x = low[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 4:
                low[max(root(i), root(j))] = min(root(i), root(j))
    assert {i: got.get(i, i) for i in range(len(fps))} == {i: root(i) for i in range(len(fps))}


def test_a_dense_ball_far_over_the_limit(spark):
    """450 fingerprints within a few bits and buckets of 10: every one is in the one component."""
    rnd, x = random.Random(9), 0x9E3779B97F4A7C15
    fps = sorted({x} | {x ^ sum(1 << p for p in rnd.sample(range(64), rnd.randint(1, 4))) for _ in range(450)})
    reps = spark.createDataFrame([(simhash._signed(f), i) for i, f in enumerate(fps)], "fp long, rep long")
    got = components.connected_components(simhash.near_links(reps, 4, 10)).collect()
    assert len(got) == len(fps) and {r.component for r in got} == {0}


def test_simhash_edge_cases(odd, empty):
    got = simhash.near_groups(odd).collect()
    assert len(got) == odd.count()
    blank = [r for r in got if r.fp == 0]
    assert {r.component for r in blank} == {0} and len(blank) == 4
    assert simhash.near_groups(empty).count() == 0


def test_mixing(odd, empty, spark):
    plan = mixing.mix_plan(odd).collect()
    assert len(plan) == odd.count() and all(0 <= r.copies <= 3 for r in plan) and all(r.copies == 0 for r in plan if r["size"] == 0)
    assert mixing.mix(odd).columns == odd.columns
    assert mixing.mix(empty).count() == 0
    rows = [(i, "w " * (1 + i % 7), "en", "big" if i % 3 else f"s{i % 5}", 0, 0, "", "") for i in range(3000)]
    plan = mixing.mix_plan(spark.createDataFrame(rows, DOCS)).collect()
    for s in {r.source for r in plan}:
        own = [r for r in plan if r.source == s]
        assert abs(sum(r["size"] * r.copies for r in own) - own[0].target) <= 7 and own[0].target <= 3 * own[0].source_size


def test_token_file_round_trip(odd, empty, spark):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(WORD)
    path = scratch(spark, "test-tokens")
    manifest = token_file.write_shards(odd, path, WORD, shard_tokens=4000)
    assert manifest.count() > 1
    got = sorted(((r.id is not None, r.id), r.start, r.n_tokens, r.ids_crc32) for r in token_file.with_starts(token_file.read_shards(manifest, path), manifest).collect() if r.id not in (None, 3))
    rows = sorted(((r.doc_id is not None, -1 if r.doc_id is None else r.doc_id), r.text or "") for r in odd.collect())
    at, want = 0, []
    for (known, i), text in rows:
        ids = tok.encode(text, add_special_tokens=False).ids + [2]
        if known and i != 3:
            want.append(((True, i), at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    assert got == want
    none = token_file.write_shards(empty, path + "-e", WORD)
    assert token_file.with_starts(token_file.read_shards(none, path), none).count() == 0


@pytest.mark.parametrize("n", [0, 1, 7, 511, 512, 513, 2500])
def test_wavelet_matrix(n):
    a = np.random.default_rng(n).integers(0, 300, n)
    w = token_file.WaveletMatrix.build(a)
    assert (w.decode() == a).all() and [w.access(i) for i in range(0, n, 13)] == a[::13].tolist()
    if n:
        s = int(a[n // 2])
        at = np.flatnonzero(a == s)
        assert w.count(s) == len(at) and w.count(s, n // 3) == (a[n // 3 :] == s).sum() and w.count(1 << 20) == 0
        assert [w.select(s, k) for k in range(len(at))] == at.tolist() and w.select(s, len(at)) == -1


def test_pieces_match_the_library(odd, empty):
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=PIECE)
    for r in pieces.encode(odd, PIECE).join(odd.select("doc_id", "text").distinct(), "doc_id").filter("doc_id <> 3").collect():
        assert r.ids == lib.encode(r.text or "") and r.round_trip
    assert pieces.encode(empty, PIECE).count() == 0
    back = pieces.decode(pieces.encode(odd.filter("doc_id = 6"), PIECE), PIECE).first()
    assert back.text == LONG


def test_long_words_in_slices(monkeypatch):
    import sentencepiece

    rnd = random.Random(11)
    lib, model = sentencepiece.SentencePieceProcessor(model_file=PIECE), pieces.PieceModel.load(PIECE)
    words = ["a" * 3000, "".join(rnd.choice("abcdefghinorst") for _ in range(4000)), "".join(rnd.choice("thequickéß日😀") for _ in range(3000)), "=" * 1500 + "ab" * 1000, "short"]
    want = [lib.encode(w) for w in words]
    for size in (1 << 14, 64, 500):
        monkeypatch.setattr(pieces, "LONG_WORD", size)
        assert [list(x) for x in model.encode_words([model.marked(w)[0] for w in words])] == want
    vocabulary = [(p, -rnd.random() * 5, i) for i, p in enumerate(["▁", "a", "b", "ab", "ba", "aba", "▁a", "▁ab", "bb", "abb"])]
    word = "▁" + "".join(rnd.choice("ab") for _ in range(2000))
    whole = pieces.PieceModel(vocabulary, pieces.UNIGRAM, None, 99)
    monkeypatch.setattr(pieces, "LONG_WORD", 1 << 14)
    plain = whole.encode_words([word])
    monkeypatch.setattr(pieces, "LONG_WORD", 37)
    assert [list(x) for x in whole.encode_words([word])] == plain


def test_whole_table_against_the_libraries(spark):
    """Every document of a test table, piece ids and token file, against the libraries themselves."""
    import sentencepiece
    from tokenizers import Tokenizer

    lib, tok = sentencepiece.SentencePieceProcessor(model_file=PIECE), Tokenizer.from_file(WORD)
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    texts = sorted((r.doc_id, r.text or "") for r in docs.collect())
    got = {r.doc_id: r for r in pieces.op4_sentencepiece(spark, SF).collect()}
    assert len(got) == len(texts) and all(got[i].ids == lib.encode(t) and got[i].round_trip for i, t in texts)
    at, want = 0, []
    for i, t in texts:
        ids = tok.encode(t, add_special_tokens=False).ids + [2]
        want.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    assert sorted((r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in token_file.op2_token_file(spark, SF).collect()) == want


def test_token_counts_of_a_whole_table(spark):
    heads, tails = map(set, token_count.word_pieces(PIECE))
    longest = max(map(len, heads | tails))

    def greedy(w):
        i = n = 0
        while i < len(w):
            j = next((j for j in range(min(len(w), i + longest), i, -1) if w[i:j] in (tails if i else heads)), None)
            if j is None:
                return 1
            i, n = j, n + 1
        return n

    counts = {r.doc_id: r.n_tokens for r in token_count.op7_token_count(spark, SF).collect()}
    assert counts == {r.doc_id: sum(greedy(w) for w in (r.text or "").split()) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}


def test_unigram_viterbi_against_all_segmentations():
    rnd = random.Random(1)
    vocabulary = [(p, -rnd.random() * 5, i) for i, p in enumerate(["▁", "a", "b", "ab", "ba", "aba", "▁a", "▁ab", "bb", "abb"])]
    model = pieces.PieceModel(vocabulary, pieces.UNIGRAM, None, 99)
    score = {p: s for p, s, _ in vocabulary}
    by_id = {i: p for p, _, i in vocabulary}

    def best(w):
        return 0.0 if not w else max(score[w[:k]] + best(w[k:]) for k in range(1, len(w) + 1) if w[:k] in score)

    words = ["▁" + "".join(rnd.choice("ab") for _ in range(rnd.randint(0, 9))) for _ in range(60)]
    for w, ids in zip(words, model.encode_words(words), strict=True):
        assert "".join(by_id[i] for i in ids) == w and sum(score[by_id[i]] for i in ids) == pytest.approx(best(w))


def test_token_counts_against_greedy(odd, empty):
    heads, tails = map(set, token_count.word_pieces(PIECE))
    automaton = token_count.LongestMatch(heads, tails)
    rnd = random.Random(0)
    longest = max(map(len, heads | tails))

    def greedy(w):
        i = n = 0
        while i < len(w):
            j = next((j for j in range(min(len(w), i + longest), i, -1) if w[i:j] in (tails if i else heads)), None)
            if j is None:
                return 1
            i, n = j, n + 1
        return n

    for _ in range(500):
        w = "".join(rnd.choice("abcdefgthionsré日") for _ in range(rnd.randint(1, 14)))
        assert automaton.length(w) == greedy(w)
    assert token_count.count_tokens(odd, PIECE).count() == odd.count() and token_count.count_tokens(empty, PIECE).count() == 0


def test_warc_round_trip(spark):
    rnd = random.Random(0)
    big = "".join(chr(rnd.randint(32, 300)) for _ in range(90_000))
    rows = [(1, "http://a/", big), (2, None, big), (3, "http://x y\r\nz", None), (4, "u", ""), (5, "u", "short"), (6, "u", "short"), (None, None, big), (7, "u", "x" * 100), (8, "u", "x" * 100), (8, "u", "y" * 99)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    path = scratch(spark, "test-warc")
    got = sorted((r.page_id or 0, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to or 0) for r in warc.read_archives(warc.write_archives(pages, path, segment=3000), path).collect())
    size = lambda t: (len((t or "").encode()), hashlib.sha256((t or "").encode()).hexdigest())
    first = {2: 1, 8: 7, None: 1}
    want = sorted((i or 0, *size(t), "revisit" if len(t or "") >= 100 and i in first else "response", first.get(i, 0) if len(t or "") >= 100 else 0) for i, _, t in rows)
    assert got == want
    assert warc.read_archives(warc.write_archives(pages.limit(0), path + "e"), path + "e").count() == 0
    for body in (b"", b"x" * 10_000):
        assert warc.dechunked(warc.chunked(body)) == body
    with pytest.raises(ValueError):
        warc.dechunked(warc.chunked(b"x" * 10)[:-9])


def test_warc_pages_with_several_payloads(spark):
    a, b = "a" * 150, "b" * 200
    pages = spark.createDataFrame([(1, "u", a), (1, "u", b), (2, "u", a), (3, "u", b), (1, "u", a)], "page_id long, url string, html string")
    path = scratch(spark, "test-warc-ids")
    got = sorted((r.page_id, r.payload_bytes, r.payload_digest[:6], r.record_type, r.refers_to or 0) for r in warc.read_archives(warc.write_archives(pages, path), path).collect())
    da, db = (hashlib.sha256(x.encode()).hexdigest()[:6] for x in (a, b))
    assert got == sorted([(1, 150, da, "response", 0), (1, 200, db, "response", 0), (2, 150, da, "revisit", 1), (3, 200, db, "revisit", 1), (1, 150, da, "response", 0)])


def test_warc_reader_is_linear_and_reads_plain_files():
    one = [warc.record({"WARC-Type": "response", "N": i}, bytes([i % 256]) * (i * 37 % 50_000)) for i in range(300)]
    got = list(warc.records(b"".join(one)))
    assert [(f["n"], len(x)) for f, x in got] == [(str(i), i * 37 % 50_000) for i in range(300)]
    import gzip

    assert [x for _, x in warc.records(b"".join(map(gzip.decompress, one)))] == [x for _, x in got]
    with pytest.raises(ValueError):
        list(warc.records(b"".join(one)[:-5]))


def _windows(rows, n):
    seen = {}
    for _, t in rows:
        b = (t or "").encode()
        for p in range(len(b) - n + 1):
            seen[b[p : p + n]] = seen.get(b[p : p + n], 0) + 1
    out = []
    for i, t in rows:
        b = (t or "").encode()
        cover = bytearray(len(b))
        for p in range(len(b) - n + 1):
            if seen[b[p : p + n]] > 1:
                cover[p : p + n] = b"\1" * n
        left = bytes(c for c, x in zip(b, cover, strict=True) if not x)
        spans = len([x for x in bytes(cover).split(b"\0") if x])
        out.append((str(i), len(b), sum(cover), spans, left))
    return sorted(out)


@pytest.mark.parametrize("hot", [400, 1])
def test_repeated_substrings(spark, odd, empty, hot):
    rnd = random.Random(5)
    shared = ["".join(rnd.choice("ab \x00é") for _ in range(n)) for n in (39, 40, 41, 90, 300)]
    texts = ["".join(rnd.choice([rnd.choice(shared), "".join(rnd.choice("xyz") for _ in range(rnd.randint(0, 70)))]) for _ in range(rnd.randint(0, 6))) for _ in range(60)] + ["q" * 500, None, ""]
    rows = list(enumerate(texts)) + [(None, texts[0]), (5, texts[5])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = substrings.remove_repeats(docs, length=40, gram=12, hot=hot).collect()
    assert sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in got) == _windows(rows, 40)
    assert substrings.remove_repeats(odd).count() == odd.count() and substrings.remove_repeats(empty).count() == 0


def test_repeated_substrings_of_equal_rows(spark):
    """Rows equal in id and text, by the hundred: each is removed whole, and the work does not grow with their square."""
    rows = [(1, "abc" * 40)] * 300 + [(None, "xyz" * 30)] * 200 + [(2, "alone" * 2), (None, None), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = substrings.remove_repeats(docs, length=40, gram=12).collect()
    assert sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in got) == _windows(rows, 40)


def test_contexts_met_before_are_settled(spark, monkeypatch):
    """One passage in every document, over many small batches, with a memory of few and of many contexts."""
    rnd = random.Random(9)
    passage = "".join(rnd.choice("abcdefgh ") for _ in range(300))
    rows = [(i, "".join(rnd.choice("xyz ") for _ in range(60)) + passage + "".join(rnd.choice("uvw ") for _ in range(rnd.randint(0, 60)))) for i in range(200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = substrings.remove_repeats(docs, length=40, gram=12).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in got) == _windows(rows, 40)
    met = substrings.Met(3)
    h = np.arange(5, dtype=np.uint64)
    met.add(h, h + np.uint64(1), h > 2)
    assert (met.find(h, h + np.uint64(1)) >= 0).tolist() == [True] * 3 + [False] * 2 and (met.find(h, h) == -1).all()


def test_suffix_order():
    rnd = np.random.default_rng(4)
    for n, k in ((1, 1), (60, 1), (60, 2), (700, 3)):
        x = rnd.integers(97, 97 + k, n).astype(np.uint8)
        b = x.tobytes()
        assert substrings.suffix_order(x, n).tolist() == sorted(range(n), key=lambda i: b[i:])


def test_language_id(spark, odd, empty):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = language_id.KernelClassifier(language_id.training_rows(docs))
    got = language_id.predict(docs, model).withColumn("held", language_id.held_out()).filter("held").collect()
    assert len(got) > 20 and sum(r.lang_pred == r.lang for r in got) >= 0.97 * len(got)
    rows = language_id.predict(odd, model).collect()
    assert all((r.lang_pred == "und") == (not any(c.isalpha() for c in r.text or "")) and 0 <= r.score <= 1 for r in rows)
    none = language_id.KernelClassifier(language_id.training_rows(empty))
    assert language_id.predict(empty, none).count() == 0 and {r.lang_pred for r in language_id.predict(odd, none).collect()} == {"und"}


def test_string_kernel_against_plain_sets():
    """Kernel values by sets of n-grams, over scripts with more letters than any table of classes would hold."""
    rnd = random.Random(8)
    alphabets = ["abc déñ1-", "αβγδε", "".join(chr(0x4E00 + i) for i in range(300)), "일이삼사오륙칠팔", "😀😁 x"]
    texts = ["".join(rnd.choice(a) for _ in range(rnd.randint(1, 200))) for a in alphabets for _ in range(6)] + ["", "A"]
    rows = [(t, str(i // 6)) for i, t in enumerate(texts)]
    model = language_id.KernelClassifier(rows, landmarks=len(rows))

    def grams(t):
        t = "\0" + t.lower() + "\0"
        return {t[i : i + n] for n in (1, 2, 3) for i in range(len(t) - n + 1)}

    letters = language_id.letter_table()
    sets = [language_id.gram_set(t, letters)[0] for t in texts]
    assert [len(s) for s in sets] == [len(grams(t)) for t in texts]
    marks = np.zeros((len(model.grams), len(texts)))
    for j, s in enumerate(sets):
        marks[np.searchsorted(model.grams, s), j] = 1 / np.sqrt(len(s))
    want = [[len(grams(x) & grams(y)) / np.sqrt(len(grams(x)) * len(grams(y))) for y in texts] for x in texts]
    assert np.allclose(model.product(sets, marks), want)
    assert model.scorer()(texts)[0][:30] == [str(i // 6) for i in range(30)]


def test_long_texts_are_read_in_blocks(monkeypatch):
    letters = language_id.letter_table()
    text = "".join(random.Random(3).choice("abcdefgh éx") for _ in range(5000))
    whole = language_id.gram_set(text, letters)[0]
    monkeypatch.setattr(language_id, "BLOCK", 7)
    assert (language_id.gram_set(text, letters)[0] == whole).all()


def test_training_sample_is_bounded_and_even(spark):
    rows = [(i, f"text {i} " + "x" * (i % 50), "big" if i % 10 else "small") for i in range(20_000)] + [(5, None, "big"), (None, "t", "big"), (7, "y" * 5000, "big")]
    got = language_id.training_rows(spark.createDataFrame(rows, "doc_id long, text string, lang string"), most=60, longest=1000)
    assert [sum(x == y for _, x in got) for y in ("big", "small")] == [30, 30] and all(len(t) < 1000 for t, _ in got)


def test_vectors(spark):
    rng = np.random.default_rng(0)
    centres = rng.normal(size=(40, 16))
    x = np.concatenate([centres[rng.integers(0, 40, 600)] + rng.normal(size=(600, 16)) * 0.28, rng.normal(size=(300, 16))])
    rows = [(i, v.tolist(), int(i % 2)) for i, v in enumerate(x)]
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    same = (np.arange(900)[:, None] % 2 == np.arange(900)[None, :] % 2) & (unit @ unit.T >= 0.93)
    np.fill_diagonal(same, False)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    for options in ({}, {"density": 0.5, "block": 60}, {"density": 1000.0}):
        got = {r.vec_id: r.n_links for r in embeddings.vector_groups(df, **options).collect()}
        assert got == dict(enumerate(same.sum(axis=1).tolist()))
    odd = [(1, None, 0), (2, [0.0, 0.0], 0), (3, [1.0, None], 0), (4, [float("nan"), 1.0], 0), (5, [float("inf"), 1.0], 0), (6, [1.0, 0.0], None), (7, [1.0, 0.0], 0), (8, [2.0, 0.0], 0), (9, [1e-300, 0.0], 0), (9, [1.0, 0.0], 0), (10, [1.0, 0.0, 0.0], 0), (11, [], 0)]
    got = sorted((r.vec_id, r.n_links, r.component) for r in embeddings.vector_groups(spark.createDataFrame(odd, "vec_id long, embedding array<double>, label int")).collect())
    assert got == [(i, 0, i) for i in range(1, 7)] + [(7, 3, 7), (8, 3, 7), (9, 3, 7), (9, 3, 7), (10, 0, 10), (11, 0, 11)]
    assert embeddings.vector_groups(df.limit(0)).count() == 0


def test_pipeline(spark, odd, empty):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, SF).collect()
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    assert out and all(r.round_trip and r.doc_id in docs for r in out)
    for rows in (odd, empty):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            rows = stage(spark, rows, SF)
            assert rows.columns == odd.columns
            rows.count()


def test_stages_keep_columns_of_any_name(spark):
    import corpus_pipeline

    names = ["lang_pred", "score", "digest", "rank", "salt", "node", "component", "size", "src", "target", "ends", "copies", "pass"]
    rows = [(i, f"some words of text number {i % 7} and more", "en", "s", 1, *[f"{n}{i}" for n in names]) for i in range(20)]
    docs = spark.createDataFrame(rows, ["doc_id", "text", "lang", "source", "n_chars", *names])
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars", *names]
        assert all(r[n] == f"{n}{r.doc_id}" for r in docs.collect() for n in names)


def test_crowded_buckets_are_passed_on_whole():
    import pyarrow as pa

    rows = [(1, -7, 3, -5), (1, -7, 2, -4)] + [(1, -6, k, -k) for k in range(100)] + [(1, 9, 1 << 40, 8), (1, 9, (1 << 40) + 1, 9)]
    batches = [pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows[a : a + 7], strict=True)], names=list("abcd")) for a in range(0, len(rows), 7)]
    out = [r for b in simhash._linker(4, 20)(iter(batches)) for r in b.to_pylist()]
    assert {(r["src"], r["dst"]) for r in out if r["src"] is not None} == {(-4, -5), (9, 8)}
    assert sorted((r["key"], r["fp"], r["rep"]) for r in out if r["src"] is None) == sorted((-6, k, -k) for k in range(100))
