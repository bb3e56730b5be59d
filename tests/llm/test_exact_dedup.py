import random

from fuzzgroup.llm import exact_dedup as d


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")


def test_groups_and_ties(spark):
    rng = random.Random(2)
    long = "".join(rng.choice("abc DEF\n") for _ in range(90_000))
    body = [(1, "Same É"), (2, "same É"), (3, "same é"), (4, None), (5, ""), (6, long), (7, long.upper()), (8, long[:-1] + "x"), (9, "a" * 40_000), (9, "a" * 40_000), (None, "same é")]
    docs = spark.createDataFrame([(i, t, "z") for i, t in body], "doc_id long, text string, recipe string")
    got = d.group_copies(docs).collect()
    assert len(got) == len(body)
    groups = {}
    for i, t in body:
        groups.setdefault(lower(t), []).append(i)
    import hashlib

    want = {hashlib.sha256(t.encode()).hexdigest(): own for t, own in groups.items()}
    for r in got:
        own = want[r.text_sha256]
        assert r.group_size == len(own) and r.keep_id == max(x for x in own if x is not None)
    kept = [r for r in got if r.kept]
    assert len(kept) == len(want)
    assert {r.keep_id for r in kept} == {2, 3, 5, 7, 8, 9}
    stay = d.drop_copies(docs)
    assert stay.columns == docs.columns and sorted(r.doc_id for r in stay.collect()) == [2, 3, 5, 7, 8, 9]


def test_shared_identifiers_are_told_apart(spark, monkeypatch):
    rows = spark.createDataFrame([(1, "x"), (2, "y"), (3, "x")], "doc_id long, text string")
    real = d.described

    def forged(docs):
        from pyspark.sql import functions as F

        return real(docs).withColumn("parts", F.transform("parts", lambda p: F.concat(F.lit(b"12345678"), p)))

    monkeypatch.setattr(d, "described", forged)
    assert {(r.doc_id, r.keep_id) for r in d.group_copies(rows).collect()} == {(1, 3), (2, 2), (3, 3)}


def test_chunks_follow_content(spark):
    import numpy as np

    rng = np.random.default_rng(5)
    a = rng.integers(97, 122, 60_000).astype(np.uint8)
    b = np.concatenate([rng.integers(97, 122, 777).astype(np.uint8), a])
    one, two = ({x[i:j].tobytes() for i, j in d.chunks(len(x), d.cut_points(x))} for x in (a, b))
    assert len(one & two) > 0.7 * len(one)
    assert sum(j - i for i, j in d.chunks(len(a), d.cut_points(a))) == len(a)


def test_no_rows(spark):
    assert d.group_copies(spark.createDataFrame([], "doc_id long, text string")).count() == 0
