"""Names of words and numbers of rows: words built to share a name, and tables that are dealt anew between scans."""

import hashlib
import random

import numpy as np
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from fuzzgroup.llm import bpe, common, exact_dedup, jaccard_join, substring_dedup


def twins(n):
    """Two words that any polynomial with an odd multiplier modulo a power of two gives the same value."""
    one = "".join("ab"[bin(i).count("1") % 2] for i in range(n))
    return one, one.translate({97: 98, 98: 97})


@pytest.mark.parametrize("n", [512, 1024, 2048, 4096])
def test_built_twins_are_told_apart(spark, n):
    x, y = twins(n)
    for seed in (None, 6):
        naming = common.Naming(seed)
        buf, offs = common.text_buffer(pa.array([f"{x} {y}"], pa.large_string()))
        starts, ends, _ = common.word_spans(buf, offs)
        for names in naming.twice(buf, starts, ends):
            assert names[0] != names[1]
    texts = [f"p q r s {x}", f"p q r s {y}", " ".join([*(f"w{i}" for i in range(34)), x]), " ".join([*(f"w{i}" for i in range(34)), y])]
    docs = spark.createDataFrame(list(enumerate(texts, 1)), "doc_id long, text string")
    tok = Tokenizer.from_file(bpe.WORD_BPE)
    want = {i: hashlib.sha256(np.array(tok.encode(t, add_special_tokens=False).ids, "<u4").tobytes()).hexdigest() for i, t in enumerate(texts, 1)}
    assert {r.doc_id: r.ids_sha256 for r in bpe.encode_texts(docs).collect()} == want
    assert {r.n_removed for r in substring_dedup.drop_repeats(docs).collect()} == {0}
    got = {r.doc_id: r.component_id for r in jaccard_join.near_duplicates(docs.where("doc_id < 3")).collect()}
    assert got == {1: 1, 2: 2}


def test_patterns_of_words_are_told_apart():
    r = np.random.default_rng(1)
    for _ in range(50):
        a, b = r.integers(0, 1 << 63, 2).astype(np.uint64)
        one = np.array([(a, b)[bin(i).count("1") % 2] for i in range(32)], np.uint64)
        two = np.where(one == a, b, a)
        assert common.window_hashes(one, 32)[0] != common.window_hashes(two, 32)[0]
    h = r.integers(0, 1 << 63, 100).astype(np.uint64)
    for w in range(1, 45):
        assert common.window_hashes(h[9 : 9 + w], w)[0] == common.window_hashes(h, w)[9] and len(common.window_hashes(h, w)) == 101 - w


def test_products_modulo_the_prime():
    r, p = random.Random(3), (1 << 61) - 1
    x = [0, 1, p - 1, p, p + 7, *(r.randrange(p) for _ in range(500))]
    for b in (p - 1, 1 << 60, r.randrange(p)):
        got = common.times(np.array(x, np.uint64), b).tolist()
        assert [g % p for g in got] == [v * b % p for v in x] and max(got) < p + 9


def test_chunks_that_share_a_name(monkeypatch):
    c = bpe.Coder(bpe.WORD_BPE)
    text = "it's the cat and the dog it's".encode()
    want = list(c.encode([text]))
    monkeypatch.setattr(c.naming, "words", lambda buf, starts, ends: (ends - starts).astype(np.uint64))
    assert list(c.encode([text])) == want


def test_numbers_do_not_follow_the_splits(spark, small, tmp_path):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    docs.repartition(6).write.parquet(str(tmp_path / "d"))
    docs = spark.read.parquet(str(tmp_path / "d"))
    old = spark.conf.get("spark.sql.files.openCostInBytes")

    def found():
        n = common.Numbered(docs)
        first = {r.row: r.doc_id for r in n.rows().select("row", "doc_id").collect()}
        spark.conf.set("spark.sql.files.openCostInBytes", "100m")  # files are dealt otherwise from here on
        assert {r.row: r.doc_id for r in n.texts().select("row", "doc_id").collect()} == first
        assert len(first) == docs.count()

    try:
        found()
        real, turn = common.Numbered.texts, [0]

        def other(self, *a, **k):
            turn[0] += 1
            spark.conf.set("spark.sql.files.openCostInBytes", "100m" if turn[0] % 2 else "1k")
            return real(self, *a, **k)

        def result():
            out = [jaccard_join.near_duplicates(docs), substring_dedup.drop_repeats(docs).drop("kept"), exact_dedup.drop_copies(docs).select("doc_id"), jaccard_join.keep_one(docs).select("doc_id")]
            got = []
            for k, df in enumerate(out):
                spark.conf.set("spark.sql.files.openCostInBytes", ("1k", "100m")[k % 2])
                got.append(sorted(map(str, df.collect())))
            return got

        spark.conf.set("spark.sql.files.openCostInBytes", old)
        plain = result()
        common.Numbered.texts = other
        assert result() == plain
    finally:
        common.Numbered.texts = real
        spark.conf.set("spark.sql.files.openCostInBytes", old)


def test_no_scan_is_written_first(spark):
    docs = spark.createDataFrame([(1, "a", 5), (1, "a", 6), (None, None, 7)], "doc_id long, text string, _at long")
    n = common.Numbered(docs)
    assert sorted(r.row for r in n.rows().collect()) == sorted({r.row for r in n.rows().collect()}) and n.rows().count() == 3
    assert n.without(n.texts().where("text = 'a'")).columns == docs.columns
    assert common.Numbered(docs.limit(0)).rows().count() == 0
