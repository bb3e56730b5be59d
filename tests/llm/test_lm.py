import itertools
import math
import re
import zlib
from collections import Counter, defaultdict

import pyarrow as pa
import pytest

from fuzzgroup.llm import lm

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")


def cut(t):
    return [*WORD.findall(lower(t)), "</s>"]


def held(i):
    return zlib.crc32(("" if i is None else str(i)).encode()) % 7 == 2


def brute(rows, order=2):
    """The same model over plain dictionaries."""
    train = [["<s>", *cut(t)] for i, t in rows if not held(i)]
    uni = Counter(w for d in train for w in d[1:])
    grams = {order: Counter(tuple(d[j - order + 1 : j + 1]) for d in train for j in range(order - 1, len(d)))}
    for k in range(order - 1, 0, -1):
        grams[k] = Counter(g[1:] for g in grams[k + 1])
        if k > 1:  # nothing stands before the beginning of a text
            grams[k].update(tuple(d[:k]) for d in train if len(d) >= k)

    def discounts(values):
        n = Counter(values)
        y = n[1] / (n[1] + 2 * n[2]) if n[1] else 0
        return [0.0] + [min(k, max(0.0, k - (k + 1) * y * n[k + 1] / n[k])) if n[k] else 0.5 * (n[1] > 0) for k in (1, 2, 3)]

    off, after = {k: discounts(c.values()) for k, c in grams.items()}, defaultdict(list)
    for k in range(2, order + 1):
        for g, n in grams[k].items():
            after[g[:-1]].append(n)
    kinds, v, n = max(1, len(grams[2])), len(uni), sum(uni.values())
    spread = sum(off[1][min(c, 3)] for c in grams[1].values()) / kinds if v else 1.0

    def p(context, w):
        if not context:
            c = grams[1][(w,)]
            return max(c - off[1][min(c, 3)], 0) / kinds + spread / (v + 1)
        d, own = off[len(context) + 1], after.get(context, [])
        c, low = grams[len(context) + 1][*context, w], p(context[1:], w)
        return (max(c - d[min(c, 3)], 0) + sum(d[min(x, 3)] for x in own) * low) / sum(own) if own else low

    out = []
    for i, t in rows:
        b = ["<s>", *cut(t)]
        d = b[1:]
        score = sum(math.log10(p(tuple(b[max(0, j - order + 1) : j]), b[j])) for j in range(1, len(b)))
        out.append((i, held(i), len(d), sum(uni[w] > 0 for w in d), n, sum(math.log10((uni[w] + 1) / (n + v + 1)) for w in d), score))
    return out


def same(got, want):
    key = lambda r: (r[0] is None, r[0] or 0, r[2], r[6])
    got, want = sorted((tuple(r)[:7] for r in got), key=key), sorted(want, key=key)
    assert [r[:5] for r in got] == [r[:5] for r in want]
    for a, b in zip(got, want):
        assert a[5] == pytest.approx(b[5], rel=1e-9) and a[6] == pytest.approx(b[6], rel=1e-9)


EXTRA = [(None, "The end"), (3, None), (3, None), (4, ""), (5, "many " * 70_000), (6, "É é THE the unheardofword"), (8, "x" * 5000 + " y")]


@pytest.mark.parametrize("order", [2, 3, 4])
def test_as_plain_dictionaries(spark, small, order):
    rows = [tuple(r) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()] + EXTRA
    both = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, score string")
    same(lm.score_texts(both, order=order).collect(), brute(rows, order))
    few = [(1, "a b a c"), (7, "b a b a c"), (8, "c c a b"), (10, "a"), (11, "a b a d")]
    same(lm.score_texts(spark.createDataFrame(few, "doc_id long, text string"), order=order).collect(), brute(few, order))


def test_parts_and_common_words(spark, small, monkeypatch):
    monkeypatch.setattr(lm, "HELD", 2000)
    monkeypatch.setattr(lm, "SHARD", 4000)
    rows = [tuple(r) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()] + EXTRA
    both = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    for order in (2, 3, 4):
        model = lm.build(both.where(~lm.held_out()).select("text"), order)
        assert model.shards > 20 and len(model.common) >= 3
        same(lm.score_texts(both, model).collect(), brute(rows, order))


def test_probabilities_sum_to_one(spark):
    train = spark.createDataFrame([(t,) for t in ("a b a c", "b a", "c c a b", "a")], "text string")
    for order in (2, 3):
        model = lm.build(train, order)
        score = lambda t: float(model.score(pa.array([t]))[3][0])

        def mass(words, depth):  # of all texts that begin with these words and have up to `depth` more
            total = 10 ** score(" ".join(words))
            if depth:
                total += sum(mass([*words, w], depth - 1) for w in ("a", "b", "c", "unknown"))
            return total

        assert 0 < mass([], 0) < mass([], 1) < mass([], 2) < mass([], 3) < 1
        assert mass([], 6) > 0.8


def test_nothing_to_learn_from(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert lm.score_texts(none).count() == 0
    out = [i for i in range(60) if held(i)][:2]
    only = spark.createDataFrame([(i, "a b") for i in out], "doc_id long, text string")
    assert [(r.n_known, r.train_tokens) for r in lm.score_texts(only).collect()] == [(0, 0)] * 2
    with pytest.raises(ValueError):
        lm.build(none.select("text"), 1)


def test_order_3_sees_two_words_back(spark):
    train = spark.createDataFrame([(i, t) for i in range(20) for t in ("a m x", "b m y")], "doc_id long, text string")
    asked = spark.createDataFrame([(1, "a m x"), (2, "a m y")], "doc_id long, text string")
    two, three = ({r.doc_id: r.score for r in lm.score_texts(asked, lm.build(train.select("text"), n)).collect()} for n in (2, 3))
    assert two[1] == pytest.approx(two[2]) and three[1] > three[2] + 1
