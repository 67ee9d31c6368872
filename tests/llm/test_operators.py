"""Each operator against brute force on small tables, and its defined results on odd ones."""

import hashlib
import random
import re

import numpy as np
import pytest

from topojoin.llm import (
    bpe_lexicon, cdc_dedup, components, length_buckets, norm_topk, parity_join, permutation_index, pii_boost, quality_fm, suffix_dedup,
    toxicity_chain,
)

ODD = [
    (1, "a" * 500, "x"), (2, "ab" * 300, None), (3, None, "x"), (4, "", "x"), (5, "b" * 99, None), (6, "xyz " * 40 + "a" * 120, "y"),
    (7, "ab" * 60 + "q" + "ab" * 90, "y"), (8, "é" * 130, "z"), (9, "é" * 130 + "z", "z"), (10, "one two three", "z"), (11, "one two three", "z"),
    (12, " \n\t ", None), (13, "word " * 30_000, "long"),
]
#: Extra columns with names that the operators use themselves.
SCHEMA = "doc_id long, text string, n_tokens string"


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, SCHEMA).cache()


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet").cache()


@pytest.fixture(scope="module")
def labels(spark, sf):
    return spark.read.parquet(f"{sf}/labels.parquet").cache()


def texts(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


# -- suffix arrays and substring dedup ------------------------------------------------

def test_suffix_array():
    r = random.Random(2)
    for n in [*range(30), 100, 500]:
        for letters in (1, 2, 4, 200):
            s = np.array([r.randrange(1, letters + 1) for _ in range(n)], np.int64)
            assert suffix_dedup.suffix_array(s).tolist() == sorted(range(n), key=lambda i: s[i:].tolist())


def covered(rows, length=100):
    seen, out = set(), {}
    for i, t in sorted(rows):
        raw = (t or "").encode()
        mark = np.zeros(len(raw) + 1, int)
        for s in range(len(raw) - length + 1):
            w = hashlib.blake2b(raw[s : s + length], digest_size=12).digest()
            if w in seen:
                mark[s] += 1
                mark[s + length] -= 1
            seen.add(w)
        gone = np.cumsum(mark)[:-1] > 0
        kept = np.frombuffer(raw, np.uint8)[~gone].tobytes()
        runs = int((gone[1:] & ~gone[:-1]).sum() + gone[:1].sum()) if len(raw) else 0
        out[i] = (len(raw), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("name", ("odd", "docs"))
def test_suffix_dedup(name, request):
    df = request.getfixturevalue(name)
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.report(df).collect()}
    assert got == covered(texts(df))


@pytest.mark.parametrize("heavy", (0, 1, 5))
def test_suffix_dedup_with_split_anchors(odd, docs, heavy, monkeypatch):
    """Anchors of more stretches than a task takes give the same result, whether all or some are split."""
    monkeypatch.setattr(suffix_dedup, "HEAVY", heavy)
    for df in (odd, docs):
        got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.report(df).collect()}
        assert got == covered(texts(df))


def test_suffix_dedup_of_a_common_passage(spark, monkeypatch):
    """A passage in all documents, between different neighbours."""
    monkeypatch.setattr(suffix_dedup, "HEAVY", 20)
    r = random.Random(41)
    passage = "".join(r.choice("abcdefgh ") for _ in range(260))
    rows = [(i, "".join(r.choice("xyz ") for _ in range(r.randrange(0, 150))) + passage + "".join(r.choice("uvw ") for _ in range(r.randrange(0, 150)))) for i in range(150)]
    got = {x.doc_id: (x.n_bytes, x.n_removed, x.n_spans, x.kept_sha256) for x in suffix_dedup.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == covered(rows)


def test_suffix_dedup_keeps_columns(odd):
    out = suffix_dedup.dedup(odd)
    assert out.columns == odd.columns and out.count() == odd.count()
    assert {r.doc_id: r.text for r in out.collect()}[9] == "z" or len({r.doc_id: r.text for r in out.collect()}[9]) < 131


# -- tokens ---------------------------------------------------------------------------

@pytest.fixture(scope="module")
def vocabulary():
    return pytest.importorskip("topojoin._tokenizer_assets").path("word_bpe_49k.json")


@pytest.mark.parametrize("name", ("odd", "docs"))
def test_bpe(name, request, vocabulary):
    from tokenizers import Tokenizer

    df, tok = request.getfixturevalue(name), Tokenizer.from_file(vocabulary)
    got = {r.doc_id: r for r in bpe_lexicon.encode_decode(df, vocabulary, most=500).collect()}
    for i, t in texts(df):
        ids = tok.encode(t or "", add_special_tokens=False).ids
        assert got[i].n_tokens == len(ids)
        assert got[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert got[i].decoded_sha256 == hashlib.sha256(tok.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_bpe_odd_characters(vocabulary):
    from tokenizers import Tokenizer

    tok, codec, r = Tokenizer.from_file(vocabulary), bpe_lexicon.Codec(vocabulary, None), random.Random(1)
    samples = ["<|endoftext|>Hi <|startoftext|> it's 3ª İstanbul ΣΑΣ ﬁ ½ \x1c\x85 á éx 汉字 😀😀 don't’s", "a" * 3000 + " " + "é" * 2000, "x\x1fy\xa0z ​ ǅ ẞ"]
    samples += ["a!\x1c!b \x85c\xa0d it's <|endoftext|", "Don't STOP\n\n now!!  (ok) x1y2", "\x1c", " ", "ÀÉ ß ½x"]
    samples += ["".join(r.choice("ab'sS.,!1 2\n\t\x1d\xa0é") for _ in range(120)) for _ in range(150)]
    samples += ["".join(chr(r.choice([r.randrange(0x300), r.randrange(0x3000), r.randrange(32, 127)])) for _ in range(200)) for _ in range(150)]
    for t in samples:
        t = t.encode("utf8", "ignore").decode()
        parts = codec.encode(t)
        ids = np.frombuffer(b"".join(parts), "<u4").tolist()
        assert ids == tok.encode(t, add_special_tokens=False).ids
        assert codec.decode([p for p in parts if p]) == tok.decode(ids, skip_special_tokens=False)


def test_lexicon_is_exact_and_shares_suffixes(tmp_path, vocabulary):
    words = sorted({a + b + c for a in ("walk", "talk", "play") for b in ("", "ing", "ed") for c in ("", "s")})
    merger = bpe_lexicon.Merger(vocabulary)
    path = str(tmp_path / "words.bin")
    bpe_lexicon.compile_lexicon([(w, merger.ids(w)) for w in words], path)
    lexicon = bpe_lexicon.Lexicon(path)
    assert all(lexicon.ids(w) == merger.ids(w) for w in words)
    assert lexicon.ids("walki") is None and lexicon.ids("") is None and lexicon.ids("zebra") is None
    assert len(lexicon.final) < sum(map(len, words)) / 4
    bpe_lexicon.compile_lexicon([], path + "0")
    assert bpe_lexicon.Lexicon(path + "0").ids("a") is None
    long = "ab" * 100
    assert merger._long([*long]) == merger._short([*long])


def test_ids_round_trip(odd, vocabulary):
    coded = bpe_lexicon.token_ids(odd, vocabulary, most=50)
    back = {r.doc_id: r.text for r in bpe_lexicon.decode_ids(coded, vocabulary).collect()}
    assert back[3] == "" and back[10] == "one</w> two</w> three</w>"


def odd_samples():
    r = random.Random(3)
    out = ["<|endoftext|>Hi <|startoftext|> it's", "İstanbul ÉCLAIR Àéx ÀÉ", None, "", " ", "x\x1fy\xa0z", "汉字 ab", "ab<|c", "a\x00b \x0bC", "DON'T don't ½x"]
    out += ["".join(r.choice("ab'sS.,!1 2\n\t\x1d\xa0éÉİ") for _ in range(120)) for _ in range(50)]
    return out + ["".join(chr(r.randrange(0x300)) for _ in range(100)) for _ in range(50)] + ["".join(r.choice("aB'É1 \t\r") for _ in range(90)) for _ in range(50)]


def test_bpe_capitals_with_small_letters_far_off(vocabulary):
    from tokenizers import Tokenizer

    tok, codec = Tokenizer.from_file(vocabulary), bpe_lexicon.Codec(vocabulary, None)
    for t in [f"ab{chr(c)}cd. {chr(c)}! {chr(c)}{chr(c)}1" for c in range(0x300)] + ["ȺȾab ȺȾ!"]:
        assert np.frombuffer(b"".join(codec.encode(t)), "<u4").tolist() == tok.encode(t, add_special_tokens=False).ids


@pytest.mark.parametrize("kind", ("string", "large_string"))
def test_bpe_of_columns(vocabulary, kind):
    """Plain and odd texts in one column, read from its middle, whatever the width of its offsets."""
    import pyarrow as pa
    from tokenizers import Tokenizer

    tok, codec, samples = Tokenizer.from_file(vocabulary), bpe_lexicon.Codec(vocabulary, None), odd_samples()
    whole = pa.array(samples, getattr(pa, kind)())
    for at, n in ((0, len(samples)), (3, 1), (5, 40), (2, 3), (len(samples), 0)):
        ids = codec.encode_all(whole.slice(at, n))
        said = codec.decode_all(ids)
        assert len(ids) == len(said) == n
        for t, i, d in zip(samples[at : at + n], ids, said):
            want = tok.encode(t or "", add_special_tokens=False).ids
            assert np.frombuffer(i, "<u4").tolist() == want
            assert bytes(d).decode() == tok.decode(want, skip_special_tokens=False)


def test_bpe_looks_up_a_stretch_once_a_batch(vocabulary, monkeypatch):
    """Work in Python follows the different stretches of a batch, not its places; the tasks of a worker share what they met."""
    import pyarrow as pa

    codec, asked = bpe_lexicon.Codec(vocabulary, None), []
    whole = codec.whole
    monkeypatch.setattr(codec, "whole", type("Asked", (), {"__getitem__": lambda _, s: (asked.append(s), whole[s])[1]})())
    texts = pa.array(["the cat, The dog " * 500, "a dog the cat, " * 500])
    assert [len(x) // 4 for x in codec.encode_all(texts)] == [2500, 2500]
    assert sorted(asked) == ["", "a", "cat,", "dog", "the"]  # a blank at the end leaves an empty stretch


def test_bpe_codec_serves_all_tasks_of_a_worker(tmp_path, vocabulary):
    path = str(tmp_path / "words.bin")
    bpe_lexicon.compile_lexicon([("ab", bpe_lexicon.Merger(vocabulary).ids("ab"))], path)
    assert bpe_lexicon.codec_of(vocabulary, path) is bpe_lexicon.codec_of(vocabulary, path)


def test_bpe_memos_are_bounded_in_bytes(vocabulary, monkeypatch):
    """They live as long as the worker, so long words must not pile up."""
    import pyarrow as pa

    monkeypatch.setattr(bpe_lexicon, "MEMO_BYTES", 5_000)
    codec, r = bpe_lexicon.Codec(vocabulary, None), random.Random(5)
    for _ in range(20):
        texts = [" ".join("".join(r.choice("abé") for _ in range(400)) for _ in range(5))]
        ids = codec.encode_all(pa.array(texts))
        assert bytes(ids[0]) == b"".join(bpe_lexicon.Codec(vocabulary, None).encode(texts[0]))
        for memo in (codec.memo, codec.whole):
            assert memo and sum(len(k) + len(v) for k, v in memo.items()) == memo.size <= 5_000


def test_bpe_stretches_are_the_same_to_arrow_and_python(vocabulary):
    """Both engines find the same texts odd, and what Arrow cuts lower-cases to what Python cuts."""
    import pyarrow as pa

    splitter = bpe_lexicon.splitter_of(vocabulary)
    texts = [f"a{chr(c)}B" for c in range(0x11000) if not 0xD800 <= c < 0xE000]
    odd, parts = splitter.stretches(pa.array(texts))
    assert odd.to_pylist() == [re.search(splitter.odd, t) is not None for t in texts]
    assert all(o or [x.lower() for x in p] == t.lower().split() for t, o, p in zip(texts, odd.to_pylist(), parts.to_pylist()))


@pytest.mark.parametrize("flush", (1, 1 << 40))
def test_word_counts(spark, vocabulary, flush, monkeypatch):
    from collections import Counter

    monkeypatch.setattr(bpe_lexicon, "COUNT_FLUSH", flush)
    samples = odd_samples()
    want = Counter(w for t in samples for own, _ in bpe_lexicon.splitter_of(vocabulary).pieces(t or "") for w in own)
    df = spark.createDataFrame([(t,) for t in samples], "text string")
    assert {r.word: r.n for r in bpe_lexicon.word_counts(df, vocabulary).collect()} == want


# -- similarity join --------------------------------------------------------------------

def brute_components(rows, words, similar):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[j : j + words]) for j in range(max(1, len(w) - words + 1))} if w else set()
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    order = sorted(sets)
    for n, i in enumerate(order):
        for j in order[:n]:
            a, b = sets[i], sets[j]
            if a and b and 100 * len(a & b) >= similar * len(a | b):
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("name,words,similar", [("odd", 4, 85), ("docs", 4, 85), ("docs", 5, 80)])
def test_parity_join(name, words, similar, request):
    df = request.getfixturevalue(name)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in parity_join.components(df, words, similar).collect()}
    assert got == brute_components(texts(df), words, similar)


def test_parity_join_dense_and_borderline(spark):
    """Copies with so many edits that some link only through others."""
    r = random.Random(5)
    base = [f"w{r.randrange(400)}" for _ in range(120)]
    rows, now = [], list(base)
    for i in range(60):
        if i % 3 == 0:
            now = list(base)
        for _ in range(r.randrange(1, 4)):
            now[r.randrange(len(now))] = f"e{r.randrange(10**6)}"
        rows.append((i, " ".join(now)))
    rows += [(100 + i, " ".join(f"u{i}_{j}" for j in range(r.randrange(1, 30)))) for i in range(40)] + [(200, rows[0][1]), (201, rows[0][1].upper())]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {x.doc_id: (x.n_shingles, x.component_id) for x in parity_join.components(df).collect()}
    assert got == brute_components(rows, 4, 85)
    kept = {x.doc_id for x in parity_join.keep_one(df, 4, 85).collect()}
    assert kept == {i for i, (_, c) in got.items() if i == c}


def test_wide_sketches_bound_the_difference():
    """Sketches of different sizes, folded to the smaller, never differ in more bits than the sets in members."""
    r = np.random.default_rng(1)
    for n in (513, 900, 1024, 1025, 5000):
        a = np.unique(r.integers(0, 2**64, n, dtype=np.uint64))
        assert np.array_equal(parity_join.folded(np.frombuffer(parity_join.wide_sketch(a), np.uint64), 8), parity_join.sketch(a).view(np.uint64))
        b = np.unique(np.concatenate([a[n // 20 :], r.integers(0, 2**64, n // 8, dtype=np.uint64)]))
        far = np.unique(r.integers(0, 2**64, n, dtype=np.uint64))
        for other in (b, far):
            x, y = (np.frombuffer(parity_join.wide_sketch(s), np.uint64) for s in (a, other)) if len(other) > 512 else (np.zeros(8, np.uint64),) * 2
            k = min(len(x), len(y))
            differ = int(np.bitwise_count(parity_join.folded(x, k) ^ parity_join.folded(y, k)).sum())
            assert differ <= len(np.setxor1d(a, other))
        assert differ * 180 > 2 * n * 20  # unrelated sets do not pass
    assert parity_join.wide_sketch(a[:512]) is None


def test_parity_join_long_texts(spark):
    """Texts over the small sketch: near copies of several lengths, unrelated texts that share a passage."""
    r = random.Random(8)
    shared = [f"s{i}" for i in range(60)]
    rows = []
    for g, n in enumerate((480, 700, 1100, 2300)):
        base = [f"g{g}_{r.randrange(10**6)}" for _ in range(n)]
        for k in range(5):
            w = list(base)
            for _ in range(k * n // 60):
                w[r.randrange(n)] = f"e{r.randrange(10**6)}"
            rows.append((len(rows), " ".join(w + shared)))
            rows.append((len(rows), " ".join([f"x{r.randrange(10**6)}" for _ in range(n)] + shared)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for words, similar in ((4, 85), (5, 80)):
        got = {x.doc_id: (x.n_shingles, x.component_id) for x in parity_join.components(df, words, similar).collect()}
        assert got == brute_components(rows, words, similar)


def test_linked_sets_share_a_key():
    """Pigeonhole: whatever the sizes and the edits, two linked sets have a key in common."""
    r = np.random.default_rng(0)
    for similar in (80, 85):
        bands = parity_join.Bands(similar)
        for n in (3, 7, 8, 12, 19, 27, 60, 150, 400, 1500):
            for _ in range(25):
                a = np.unique(r.integers(0, 2**64, n, dtype=np.uint64))
                d = int(r.integers(0, bands.difference(bands.of(n)) + 1))
                out = int(r.integers(0, d + 1))
                b = np.unique(np.concatenate([r.permutation(a)[min(out, n - 1) :], r.integers(0, 2**64, d - out, dtype=np.uint64)]))
                common = len(np.intersect1d(a, b))
                if len(a) != common or len(b) != common:
                    if 100 * common >= similar * (len(a) + len(b) - common):
                        assert len(np.intersect1d(parity_join.block_keys(a, bands), parity_join.block_keys(b, bands)))


def test_components(spark):
    links = [(i, i + 1) for i in range(0, 20)] + [(50, 51), (51, 50), (7, 7), (60, 52), (52, 51)]
    got = {r.node: r.component for r in components.connected(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(21)}, **{i: 50 for i in (50, 51, 52, 60)}}


def test_components_that_do_not_converge_are_an_error(spark, monkeypatch):
    monkeypatch.setattr(components, "MOST_ROUNDS", 1)
    with pytest.raises(RuntimeError, match="converge"):
        components.connected(spark.createDataFrame([(i, i + 1) for i in range(20)], "a long, b long"))


# -- chunks -------------------------------------------------------------------------------

def test_chunks_cover_and_resist_shifts():
    r = random.Random(3)
    raw = "".join(r.choice("abcdefgh äö") for _ in range(20_000)).encode()
    ends = cdc_dedup.cut_points(raw)
    assert ends[-1] == len(raw) and all(a < b for a, b in zip(ends, ends[1:]))
    cut = lambda t: {t[a:b] for a, b in zip([0, *cdc_dedup.cut_points(t)], cdc_dedup.cut_points(t))}
    one, two = cut(raw), cut(raw[:5000] + b"inserted" + raw[5000:])
    assert len(one - two) <= 6
    for a in [0, *ends[:-1]]:
        assert (raw[a] & 0xC0) != 0x80
    assert cdc_dedup.cut_points(b"") == [] and cdc_dedup.cut_points(b"x") == [1]
    assert max(np.diff([0, *cdc_dedup.cut_points(b"a" * 10_000)])) <= cdc_dedup.MAX_CHUNK


def test_cdc_dedup(spark):
    r = random.Random(4)
    fresh = lambda n: " ".join("".join(r.choice("etaoinshrdlu") for _ in range(r.randrange(2, 9))) for _ in range(n))
    passage = fresh(80)
    rows = [(1, fresh(60) + " " + passage + " " + fresh(60)), (2, fresh(30) + " " + passage + " " + fresh(70)), (3, fresh(100)), (4, None), (5, "")]
    rows += [(6, rows[0][1])]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "'k' AS spans")
    out = {x.doc_id: x for x in cdc_dedup.report(df).collect()}
    assert out[1].n_removed == 0 and out[3].n_removed == 0 and out[3].text == rows[2][1]
    assert out[2].n_removed > 0.5 * len(passage) and out[6].n_removed == out[6].n_bytes
    kept = cdc_dedup.dedup(df)
    assert kept.columns == df.columns and {x.doc_id: x.text for x in kept.collect()}[4] is None


def test_cdc_dedup_with_common_digests_in_shares(spark, monkeypatch):
    """The places of common chunks dealt in shares: the same bytes go."""
    r = random.Random(44)
    fresh = lambda n: " ".join("".join(r.choice("etaoinshrdlu") for _ in range(r.randrange(2, 9))) for _ in range(n))
    passage = fresh(70)
    rows = [(i, f"{fresh(20)} {passage} {fresh(20)}" if i % 3 else fresh(60)) for i in range(300)] + [(1000 + i, rows) for i, rows in enumerate([passage] * 30)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    report = lambda: sorted((x.doc_id, x.n_bytes, x.n_removed, x.n_spans, x.kept_sha256) for x in cdc_dedup.report(df).collect())
    whole = report()
    monkeypatch.setattr(cdc_dedup, "SAMPLED", 1)
    assert cdc_dedup.common_digests(df).count() > 3
    assert report() == whole and sum(x[2] for x in whole) > 225 * len(passage)


def test_cdc_dedup_takes_whole_short_passages(spark):
    r = random.Random(14)
    fresh = lambda n: " ".join("".join(r.choice("etaoinshrdlu") for _ in range(r.randrange(2, 9))) for _ in range(n))
    passages = [fresh(r.randrange(51, 61)) for _ in range(150)]
    rows = [(i, f"{fresh(r.randrange(5, 60))} {p} {fresh(r.randrange(5, 60))}") for i, p in enumerate([*passages, *passages])]
    out = {x.doc_id: x for x in cdc_dedup.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, p in enumerate(passages):
        assert out[i].n_removed == 0
        assert len(p) <= out[i + 150].n_removed <= len(p) + 8


# -- packing --------------------------------------------------------------------------------

def least_padding(h, k):
    """By every last cut of every layer."""
    h = sorted(h)
    cost = lambda i, j: sum((h[j - 1][0] - n) * c for n, c in h[i:j])
    best = [0] + [float("inf")] * len(h)
    for _ in range(k):
        best = [0] + [min(best[i] + cost(i, j) for i in range(j)) for j in range(1, len(h) + 1)]
    return best[-1]


def test_boundaries_are_optimal():
    import bisect

    r = random.Random(6)
    for most in (60, 60, 20_000, 20_000, 3_000_000):
        for _ in range(15):
            h = [(n, r.randrange(1, 20)) for n in r.sample(range(most), r.randrange(1, 30))]
            k = r.randrange(1, 8)
            ends, cost = length_buckets.boundaries(h, k)
            assert cost == least_padding(h, k) and len(ends) <= k and ends == sorted(set(ends))
            assert sum((ends[bisect.bisect_left(ends, n)] - n) * c for n, c in h) == cost
    assert length_buckets.boundaries([]) == ([], 0)


def test_pack_costs_least_on_long_texts(spark):
    r = random.Random(16)
    lengths = [min(20_000, int(r.lognormvariate(5, 1.5)) + 1) for _ in range(400)]
    df = spark.createDataFrame([(i, "w " * n) for i, n in enumerate(lengths)], "doc_id long, text string")
    got = length_buckets.pack(df, 6, 10_000).collect()
    assert sum(x.padding for x in got) == least_padding([(n, lengths.count(n)) for n in set(lengths)], 6)


@pytest.mark.parametrize("name", ("odd", "docs"))
def test_pack(name, request):
    df = request.getfixturevalue(name)
    rows = length_buckets.pack(df, 4, 300).collect()
    want = {i: len((t or "").encode().split()) for i, t in texts(df)}
    assert {r.doc_id: r.n_tokens for r in rows} == want
    assert all(r.padding == r.bucket_tokens - r.n_tokens >= 0 for r in rows)
    batches = {}
    for r in rows:
        batches.setdefault((r.bucket, r.shard, r.batch), []).append(r)
    for rs in batches.values():
        assert len(rs) == 1 or len(rs) * rs[0].bucket_tokens <= 300
        assert sorted(r.place for r in rs) == list(range(len(rs)))


# -- vectors -----------------------------------------------------------------------------------

@pytest.fixture(scope="module")
def vectors(spark):
    r = np.random.default_rng(8)
    rows = [(i, (r.normal(size=6) * r.uniform(0.2, 3)).astype(np.float32).tolist()) for i in range(600)]
    rows += [(i, rows[100][1]) for i in range(600, 900)]  # one vector held by a third
    rows += [(900, None), (901, []), (902, [float("nan")] * 6), (903, [None] * 6), (904, [0.0] * 6), (905, [1.0, 2.0]), (100, rows[100][1]), (None, rows[0][1])]
    rows += [(920, [float("inf")] + [0.0] * 5)]
    return spark.createDataFrame([(a, b, 1) for a, b in rows], "vec_id long, embedding array<float>, query_id int"), rows


def exact(rows, mod, k, scores):
    ok = [(i, np.array(v + [0.0] * (6 - len(v)))) for i, v in rows if i is not None and v and all(x is not None and np.isfinite(x) for x in v)]
    out = {}
    for i, q in {i: v for i, v in ok if i % mod == 0}.items():
        s = sorted(((-scores(q, v), j) for j, v in ok if j != i))[:k]
        out[i] = [(j, -x) for x, j in s]
    return out


def test_norm_topk(vectors):
    df, rows = vectors
    ints = lambda v: np.floor(1024 * v).astype(np.int64)
    got = {}
    for r in norm_topk.top_products(df, k=10, query_mod=20).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    assert got == exact(rows, 20, 10, lambda q, v: int(ints(q) @ ints(v)))


def test_permutation_index(vectors):
    df, rows = vectors
    rows = [(i, v) for i, v in rows if not v or any(x != 0 for x in v)]
    want, hit = exact(rows, 20, 20, lambda q, v: float(q @ v)), 0
    got = permutation_index.nearest(df).collect()
    by = {}
    for r in got:
        by.setdefault(r.query_id, {})[r.rank] = r
    assert set(by) == set(want)
    for q, found in by.items():
        assert sorted(found) == list(range(1, 21))
        hit += len({found[i].vec_id for i in found} & {j for j, _ in want[q]})
        scores = [(-found[i].score, found[i].vec_id) for i in range(1, 21)]
        assert scores == sorted(scores)
    assert hit >= 0.9 * 20 * len(want)


def test_permutation_index_recall_on_the_given_table(spark, sf):
    rows = [(r.vec_id, r.embedding) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    x, ids = np.array([v for _, v in rows], float), np.array([i for i, _ in rows])
    got = {(r.query_id, r.vec_id) for r in permutation_index.nearest(spark.read.parquet(f"{sf}/embeddings.parquet")).collect()}
    want = set()
    for i in np.flatnonzero(ids % 20 == 0):
        s = x @ x[i]
        s[i] = -9
        want |= {(ids[i], ids[j]) for j in np.lexsort((ids, -s))[:20]}
    assert len(got & want) >= 0.9 * len(want)


def test_permutation_index_keeps_the_smaller_ids_of_a_common_vector(spark):
    r = np.random.default_rng(18)
    common = r.normal(size=8).astype(np.float32).tolist()
    rows = [(i, common if i % 10 < 7 else r.normal(size=8).astype(np.float32).tolist()) for i in range(1, 1200)]
    rows += [(11, common)] * 3
    r.shuffle(order := np.arange(len(rows)))
    df = spark.createDataFrame([rows[i] for i in order], "vec_id long, embedding array<float>")
    got = {}
    for x in permutation_index.nearest(df).orderBy("query_id", "rank", "vec_id").collect():
        got.setdefault(x.query_id, []).append(x.vec_id)
    x, ids = np.array([v for _, v in rows], float), np.array([i for i, _ in rows])
    for q, v in {i: v for i, v in rows if i % 20 == 0 and v == common}.items():
        s = (x * np.array(v)).sum(1)
        assert got[q] == [j for j in ids[np.lexsort((ids, -s))] if j != q][:20]


def test_posting_lists_give_the_footrule():
    r = np.random.default_rng(19)
    x, q, pivots = r.normal(size=(90, 6)), r.normal(size=(11, 6)), r.normal(size=(20, 6))
    for posted in (5, 17, 20):
        a, b = (permutation_index.ordered_pivots(v, pivots, 9.0, posted, query=v is q) for v in (x, q))
        lists = permutation_index.posting_lists(a, posted)
        assert sum(len(rows) for rows, _ in lists) == 90 * posted
        foot = np.abs(b[:, None, :].astype(int) - a[None].astype(int)).sum(2)
        assert (posted * (posted + 1) - 2 * permutation_index.walked(lists, 90, b, posted).astype(int) == foot).all()


def test_rerank_rule_is_one_formula_dealt_over_blocks():
    for total in (5_000, 65_536, 10**9):
        want = permutation_index.LEAST + permutation_index.SHARE * total
        for block in (total // 4, total // 16):
            assert abs((permutation_index.reranked(block, total, 20) - 20) * total / block - want) <= total / block
    assert permutation_index.reranked(5, 5, 20) == 5
    assert permutation_index.reranked(8192, 65_536, 20) < 0.05 * 8192


def test_permutation_index_within_and_beside_a_crowd(spark):
    """A third of the rows near one vector: queries among them and outside of them both find theirs."""
    r = np.random.default_rng(23)
    x = r.normal(size=(4000, 16))
    x[:1300] = x[0] + 0.02 * r.normal(size=(1300, 16))
    x /= np.linalg.norm(x, axis=1)[:, None]
    x = x[r.permutation(4000)].astype(np.float32)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    got = {(q.query_id, q.vec_id) for q in permutation_index.nearest(df, query_mod=40).collect()}
    y, want = x.astype(float), set()
    for i in range(0, 4000, 40):
        s = y @ y[i]
        s[i] = -9
        want |= {(i, int(j)) for j in np.lexsort((np.arange(4000), -s))[:20]}
    assert len(got & want) >= 0.9 * len(want)


def test_postings_are_the_nearest_pivots(spark):
    r = np.random.default_rng(24)
    rows = [(i, r.normal(size=5).tolist()) for i in range(300)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    index = permutation_index.Index(df, "embedding", "vec_id", 20, 20)
    found = {(p.vec_id, p.place): p.pivot for p in index.postings().collect()}
    assert len(found) == 300 * index.posted
    far = lambda v: ((permutation_index.lifted(index.pivots, index.longest) - permutation_index.lifted(np.array([v]), index.longest)) ** 2).sum(1)
    for i, v in rows[::30]:
        assert [found[i, p] for p in range(8)] == np.argsort(far(v), kind="stable")[:8].tolist()


def test_empty_vectors(spark):
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert norm_topk.top_products(none).count() == permutation_index.nearest(none).count() == 0


# -- personal data --------------------------------------------------------------------------------

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP, CARD = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def plain_spans(t):
    d = lambda s: re.sub("[^0-9]", "", s)
    out = [(m.start(), m.end(), "email") for m in EMAIL.finditer(t)]
    out += [(m.start(), m.end(), "ip") for m in IP.finditer(t) if all(int(v) <= 255 for v in m.group().split("."))]
    out += [(m.start(), m.end(), "card") for m in CARD.finditer(t) if 14 <= len(d(m.group())) <= 19 and pii_boost.luhn(d(m.group()))]
    out += [(m.start(), m.end(), "phone") for m in PHONE.finditer(t) if 10 <= len(d(m.group())) <= 15]
    return sorted(out, key=lambda s: (s[0], pii_boost.ORDER[s[2]]))


def test_base_spans():
    r = random.Random(9)
    for _ in range(1500):
        t = "".join(r.choice("0123456789.+-() @ab%é") for _ in range(r.randrange(200)))
        assert pii_boost.base_spans(t) == plain_spans(t)


def test_pii(docs, odd):
    for df in (docs, odd):
        for r in pii_boost.find(df).collect():
            t = dict(texts(df))[r.doc_id] or ""
            text = ",".join(f"{k}:{s}:{e}" for s, e, k in plain_spans(t))
            assert r.base_sha256 == hashlib.sha256(text.encode()).hexdigest()
            assert set(filter(None, text.split(","))) <= set(r.spans.split(","))


def test_added_spans():
    model, cuts = pii_boost.train()
    hide = lambda t: pii_boost.redact_text(t, model, cuts)
    assert hide("call (415) 555-1234 now") == "call [PHONE] now"
    assert hide("mail bob.smith (at) corp (dot) com please") == "mail [EMAIL] please"
    assert hide("see a@b.org or 10.0.0.1") == "see [EMAIL] or [IP]"
    for clean in ("order 12345678 on 2024-01-15", "version 1.2.3", "pages 1200 - 1345", None, ""):
        assert hide(clean) == clean
    texts_, y = pii_boost._examples(2000, 99)
    ok = sum(bool(pii_boost.all_spans(t, model, cuts)[1]) == bool(label) for t, label in zip(texts_, y))
    assert ok > 0.93 * len(y)


def test_examples_drawn_from_the_corpus(spark, docs):
    found = pii_boost.drawn(docs)
    assert {r.kind for r in found if r.label} == set(pii_boost.KINDS)
    look = " ".join(f"card 1234 5678 9012 345{i} order no. 4{i}55 123 4567" for i in range(10))
    more = docs.select("doc_id", "text").union(spark.createDataFrame([(-i, look) for i in range(1, 60)], "doc_id long, text string"))
    found = pii_boost.drawn(more)
    model, cuts = pii_boost.train(docs=more)
    x, y = np.array([r.x for r in found]), np.array([r.label for r in found])
    accepted = model.probability(x) >= np.array([cuts[r.kind] for r in found])
    assert (y == 0).sum() > 100 and accepted[y == 0].mean() < 0.02 and accepted[y == 1].mean() > 0.5
    assert pii_boost.train(docs=docs.limit(0))[1] == pii_boost.train()[1]


def test_the_more_probable_of_overlapping_candidates_stays():
    class Model:
        def probability(self, x):
            return x[:, 1] / 100  # by length

    cuts = dict.fromkeys(pii_boost.KINDS, 0.0)
    text = "0123 4567 8901 2345 x 030 1234567"
    assert {(s, e) for s, e, _ in pii_boost.all_spans(text, Model(), cuts)[1]} >= {(22, 33)}
    spans = pii_boost.all_spans(text, Model(), cuts)[1]
    added = [s for s in spans if s not in pii_boost.base_spans(text)]
    assert all(a[1] <= b[0] for a, b in zip(added, added[1:]))


def test_redact_keeps_columns(odd):
    out = pii_boost.redact(odd)
    assert out.columns == odd.columns and out.count() == odd.count()


# -- classifiers --------------------------------------------------------------------------------------

def test_quality(docs, labels):
    got = {r.doc_id: r for r in quality_fm.scores(docs, labels).collect()}
    import zlib

    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i, r in got.items())
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got.values())
    truth = {r.doc_id: r.quality for r in labels.collect()}
    right = [got[i].predicted == y for i, y in truth.items() if i in got and got[i].held_out]
    assert np.mean(right) > 0.8


def test_quality_of_junk(spark, sf):
    big = sf.replace("0.001", "0.01")
    docs, labels = spark.read.parquet(f"{big}/documents.parquet"), spark.read.parquet(f"{big}/labels.parquet")
    truth = {r.doc_id: r.quality for r in labels.collect()}
    got = [(r.predicted, truth[r.doc_id]) for r in quality_fm.scores(docs, labels).collect() if r.held_out and r.doc_id in truth]
    assert np.mean([p == y for p, y in got]) > 0.95
    kept = quality_fm.keep_good(docs, labels)
    assert kept.columns == docs.columns and 0.6 * docs.count() < kept.count() < docs.count()


def test_quality_without_labels(spark, odd):
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert {r.score for r in quality_fm.scores(odd, none).collect()} == {0.5}
    same = spark.createDataFrame([(1, 1), (1, 1), (2, None), (None, 0)], "doc_id long, quality int")
    assert {r.score for r in quality_fm.scores(odd, same).collect()} <= {0.5, 1.0}


def test_factorisation_identity():
    from topojoin.llm.textfeatures import FactorisationMachine, Rows

    fm = FactorisationMachine(12, 3)
    fm.w[:] = np.arange(12)
    slots, values = np.array([1, 4, 7]), np.array([0.5, 2.0, 1.0])
    pairs = sum(values[i] * values[j] * fm.v[slots[i]] @ fm.v[slots[j]] for i in range(3) for j in range(i))
    assert np.isclose(fm.margin(Rows([slots], [values]))[0], fm.w[slots] @ values + pairs)


def test_toxicity(spark, sf):
    big = sf.replace("0.001", "0.1")
    docs, labels = spark.read.parquet(f"{big}/documents.parquet"), spark.read.parquet(f"{big}/labels.parquet")
    fit, held = labels.where("doc_id % 4 <> 0"), {r.doc_id: r.toxic for r in labels.where("doc_id % 4 = 0").collect()}
    got = [(r.predicted, held[r.doc_id]) for r in toxicity_chain.predict(docs, fit).collect() if r.doc_id in held]
    hit, alarm = np.mean([p for p, y in got if y]), np.mean([p for p, y in got if not y])
    assert hit > 0.8 and alarm < 0.03


def test_chain_feeds_out_of_fold_probabilities(spark, monkeypatch):
    """The chain against its definition: every later model sees what models without the row's fold say of it."""
    r = random.Random(31)
    rows, labels = [], []
    for i in range(240):
        a, b = i % 3 == 0, i % 4 == 0
        rows.append((i, " ".join(["plain"] * 3 + ["awful"] * a + ["vile"] * b + [f"w{r.randrange(40)}" for _ in range(6)])))
        labels.append((i, int(a), int(b), int(a or b)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    given = spark.createDataFrame(labels, "doc_id long, rude int, cruel int, toxic int")
    names = ["rude", "cruel", "toxic"]
    model = toxicity_chain.ClassifierChain(names).fit(docs, given)
    ids, slots, _, _, y = toxicity_chain.sample(docs, given, names, toxicity_chain.hasher, 8000)
    fold, seen = np.arange(len(ids)) % toxicity_chain.FOLDS, []
    for c in range(3):
        dense = np.stack(seen, 1) if seen else np.zeros((len(ids), 0))
        whole = toxicity_chain.Linear(slots, dense, y[:, c])
        assert np.allclose(whole(slots, dense), model.models[c](slots, dense))
        out = np.zeros(len(ids))
        for k in range(toxicity_chain.FOLDS):
            part = toxicity_chain.Linear([s for s, f in zip(slots, fold) if f != k], dense[fold != k], y[fold != k, c])
            out[fold == k] = part([s for s, f in zip(slots, fold) if f == k], dense[fold == k])
        seen.append(out)
    got = {x.doc_id: x for x in toxicity_chain.predict(docs, given, categories=tuple(names)).collect()}
    assert got[0].p_rude > 0.5 > got[4].p_rude and got[4].p_cruel > 0.5 and got[5].predicted == 0 and got[3].predicted == 1


def test_kinds_come_from_the_words_that_go_together():
    hasher = toxicity_chain.hasher()
    texts_ = [f"some text {'alpha beta' if i % 2 else 'gamma delta'} here" for i in range(60)] + [f"some text about {i} here" for i in range(200)]
    slots, y = [hasher(t)[0] for t in texts_], np.array([1] * 60 + [0] * 200)
    kinds = toxicity_chain.kinds_of(slots, y)
    assert not kinds[60:].any() and (kinds[:60].sum(1) == 1).all()
    assert len(set(map(tuple, kinds[1:60:2]))) == 1 and tuple(kinds[0]) != tuple(kinds[1])
    assert not toxicity_chain.kinds_of(slots, np.zeros(260)).any()


def test_null_labels_take_no_part(spark, odd):
    labels = spark.createDataFrame([(1, None), (2, None), (10, 1)], "doc_id long, toxic int")
    assert {r.p_toxic for r in toxicity_chain.predict(odd, labels).collect()} == {1.0}


def test_toxicity_without_labels(spark, odd):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    assert toxicity_chain.predict(odd, none).count() == odd.count()


# -- empty tables and repeated rows --------------------------------------------------------------------

def test_empty_documents(spark, labels, vocabulary):
    none = spark.createDataFrame([], "doc_id long, text string")
    for out in (
        suffix_dedup.report(none), cdc_dedup.report(none), parity_join.components(none), length_buckets.pack(none), pii_boost.find(none),
        quality_fm.scores(none, labels), toxicity_chain.predict(none, labels), bpe_lexicon.encode_decode(none, vocabulary),
    ):
        assert out.count() == 0


def test_null_ids_and_repeated_rows(spark, labels, vocabulary):
    df = spark.createDataFrame([(None, "some words here " * 20), (1, "some words here " * 20), (1, "some words here " * 20), (None, None)], "doc_id long, text string")
    for out in (
        suffix_dedup.report(df), cdc_dedup.report(df), parity_join.components(df), length_buckets.pack(df), pii_boost.find(df),
        quality_fm.scores(df, labels), toxicity_chain.predict(df, labels), bpe_lexicon.encode_decode(df, vocabulary, 10),
    ):
        assert out.count() == 4
