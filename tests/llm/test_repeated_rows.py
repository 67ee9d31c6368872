"""Values, not counts, where ids repeat, are null, or texts are long."""

import hashlib
import random

import numpy as np
import pytest

from topojoin.llm import cdc_dedup, common, length_buckets, parity_join, pii_boost, quality_fm, suffix_dedup

from .test_operators import brute_components, covered


def fresh(seed: int, n: int) -> str:
    r = random.Random(seed)
    return " ".join("".join(r.choice("etaoinshrdlu") for _ in range(r.randrange(2, 9))) for _ in range(n))


A, B, C = fresh(1, 150), fresh(2, 150), fresh(3, 150)
SCHEMA = "doc_id long, text string, spans string, _start int"


@pytest.fixture(scope="module")
def repeated(spark):
    """An id with two texts, one of which repeats another document; equal rows; rows without an id."""
    rows = [(1, A), (2, A + " " + B), (2, C), (2, C), (3, C + B), (None, A), (None, None), (4, None)]
    return spark.createDataFrame([(i, t, "x", 5) for i, t in rows], SCHEMA)


def want(length_rows):
    """Documents in the order of id and digest of the text, by brute force."""
    rows = sorted({(i, hashlib.sha256((t or "").encode()).hexdigest(), t or "") for i, t in length_rows if i is not None})
    return {(i, t): covered([(n, t) for n, (_, _, t) in enumerate(rows)])[at] for at, (i, _, t) in enumerate(rows)}


def test_named_rows(spark, repeated):
    named, again = common.named_rows(repeated)
    got = {(r.doc_id, r.text): r._row for r in named.collect()}
    assert again and got[None, A] is None and named.count() == repeated.count()
    order = sorted((k for k in got if k[0] is not None), key=lambda k: (k[0], hashlib.sha256((k[1] or "").encode()).hexdigest()))
    assert [got[k] for k in order] == list(range(1, len(order) + 1))
    named, again = common.named_rows(spark.createDataFrame([(7, "a"), (9, "a"), (None, "b")], "doc_id long, text string"))
    assert not again and {r.doc_id: r._row for r in named.collect()} == {7: 7, 9: 9, None: None}


def test_suffix_dedup_tells_texts_of_one_id_apart(repeated):
    expected = want([(r.doc_id, r.text) for r in repeated.collect()])
    digests = {(i, v[0]): v for (i, t), v in expected.items()}
    got = suffix_dedup.report(repeated).collect()
    assert len(got) == repeated.count()
    for r in got:
        if r.doc_id is None:
            assert r.n_removed == 0
        else:
            assert (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == digests[r.doc_id, r.n_bytes]
    kept = [r.text for r in suffix_dedup.dedup(repeated).collect() if r.doc_id == 2]
    assert kept.count(C) == 2  # nothing of C repeats an earlier document


def test_chunk_dedup_tells_texts_of_one_id_apart(spark, repeated):
    plain = repeated.where("doc_id IS NOT NULL")
    got = {}
    for r in cdc_dedup.report(plain).collect():
        got.setdefault((r.doc_id, r.n_bytes), set()).add((r.n_removed, r.text))
    assert got[1, len(A)] == {(0, A)} and got[2, len(C)] == {(0, C)}
    assert all(len(v) == 1 for v in got.values())
    (gone, text), = got[2, len(A + B) + 1]
    assert len(A) <= gone <= len(A) + 8 and text == (A + " " + B)[-len(text):]
    (gone, text), = got[3, len(C + B)]
    assert gone == len(C + B) and text == ""
    kept = cdc_dedup.dedup(repeated)
    assert kept.columns == repeated.columns and [r.text for r in kept.collect() if r.doc_id == 2].count(C) == 2
    assert A in [r.text for r in kept.collect() if r.doc_id is None]


def test_chunk_dedup_against_brute_force(spark):
    """Nothing goes that is not also in an earlier document, and all of every long passage goes."""
    r = random.Random(12)
    pieces = [fresh(100 + i, 70) for i in range(6)]
    rows = [(i, " ".join(r.choice([p, fresh(1000 + 10 * i + k, 30)]) for k, p in enumerate(r.sample(pieces, 3)))) for i in range(25)]
    got = {x.doc_id: x for x in cdc_dedup.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    before = ""
    for i, t in rows:
        assert got[i].n_bytes == len(t) and got[i].n_removed + len(got[i].text) == len(t)
        long = [p for p in pieces if p in t]
        if not any(p in before for p in long):
            assert got[i].n_removed <= 0.2 * len(t)
        for p in long:
            if p in before:
                assert p not in got[i].text and p[5:-5][:60] not in got[i].text
        before += "\n" + t


def test_similarity_join_keeps_the_other_text_of_an_id(spark):
    rows = [(1, A), (2, A), (2, C), (5, C + " more"), (None, A), (None, None), (None, fresh(9, 60)), (None, fresh(9, 60) + " x"), (8, fresh(9, 60) + " y")]
    df = spark.createDataFrame([(i, t, "x", 5) for i, t in rows], SCHEMA)
    kept = {(r.doc_id, r.text) for r in parity_join.keep_one(df, 4, 85).collect()}
    assert kept == {(1, A), (2, C), (None, A), (None, None), rows[6], rows[7], rows[8]}
    got = {(r.doc_id, r.n_shingles): r.component_id for r in parity_join.components(df).collect()}
    assert got[2, 147] == 1 or got[2, 147] == 2
    assert got[5, 148] == 2 and {r.component_id for r in parity_join.components(df).where("doc_id = 2").collect()} == {1, 2}


def test_links_through_rows_without_an_id(spark):
    """1 and 3 link through a row without an id only."""
    w = [f"w{i}" for i in range(100)]
    one, three = list(w), list(w)
    for i in range(3):
        one[5 + 20 * i], three[55 + 15 * i] = f"a{i}", f"b{i}"
    rows = [(1, " ".join(one)), (None, " ".join(w)), (3, " ".join(three))]
    want_ = brute_components([(0 if i is None else i, t) for i, t in rows], 4, 70)
    got = {r.doc_id: r.component_id for r in parity_join.components(spark.createDataFrame(rows, "doc_id long, text string"), 4, 70).collect()}
    assert want_[1][1] == want_[3][1] and got[1] == got[3] == 1


def test_keys_of_long_texts_stay_in_proportion():
    r = np.random.default_rng(3)
    bands = parity_join.Bands(85)
    for n in (20_000, 100_000, 99_000, 101_500):
        for _ in range(12):
            assert len(parity_join.block_keys(np.unique(r.integers(0, 2**64, n, dtype=np.uint64)), bands)) <= n


def test_pack_spreads_rows_of_one_id(spark, monkeypatch):
    monkeypatch.setattr(length_buckets, "SHARD_ROWS", 50)
    df = spark.createDataFrame([(1, f"w{i} x") for i in range(400)], "doc_id long, text string")
    got = length_buckets.pack(df, 2, 64).collect()
    assert len(got) == 400 and len({r.shard for r in got}) > 4


def test_stages_on_odd_rows(spark, repeated):
    """Quality and redaction keep every column of null, empty and long texts."""
    df = repeated.union(spark.createDataFrame([(9, "", "s", 1), (10, "call (415) 555-1234 " + "word " * 20_000, "s", 1)], SCHEMA))
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert sorted(map(str, quality_fm.keep_good(df, none).collect())) == sorted(map(str, df.collect()))
    model = pii_boost.train()
    out = pii_boost.redact(df, model)
    assert out.columns == df.columns
    by = {r.doc_id: r for r in out.collect()}
    assert by[4].text is None and by[9].text == "" and by[10].text.startswith("call [PHONE] word") and by[10].spans == "s"
    assert all(s.text == t.text for s, t in zip(out.orderBy("doc_id", "text").collect(), df.orderBy("doc_id", "text").collect()) if t.doc_id != 10)


def test_ties_and_repeats_of_spans(spark):
    df = spark.createDataFrame([(1, "a@b.org a@b.org"), (1, "a@b.org a@b.org"), (2, "10.0.0.1")], "doc_id long, text string")
    got = [(r.doc_id, r.n_email, r.n_ip, r.spans) for r in pii_boost.find(df, pii_boost.train()).collect()]
    assert sorted(got) == [(1, 2, 0, "email:0:7,email:8:15")] * 2 + [(2, 0, 1, "ip:0:8")]


def test_intermediates_are_deleted(spark, tmp_path):
    since = common.mark()
    common.materialise(spark.range(3), "test")
    path = common._written[-1][1]
    import os

    assert os.path.isdir(path)
    common.release(since)
    assert not os.path.exists(path) and common.mark() == since
