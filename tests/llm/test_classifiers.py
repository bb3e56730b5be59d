import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from fuzzgroup.llm import quality, toxicity


def test_quality_on_held_out_rows(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    got = quality.score_quality(docs, quality.fit_quality(docs, labels)).join(labels, "doc_id").where("held_out and quality is not null").collect()
    assert all(zlib.crc32(str(r.doc_id).encode()) % 5 == 0 for r in got)
    good, bad = [np.array([r.score for r in got if r.quality == q]) for q in (1, 0)]
    auc = (good[:, None] > bad[None, :]).mean()
    assert auc > 0.9 and (good >= quality.THRESHOLD).mean() > 0.9
    assert all(r.predicted == (r.score >= 0.3) for r in got)


def test_quality_gradients():
    n = quality.Network()
    n.p = {k: v.astype(np.float64) for k, v in n.p.items()}
    r = np.random.default_rng(4)  # no two chunks alike, as a tie has no gradient
    raw = [bytes(r.integers(97, 123, 700).astype(np.uint8)), b"", bytes(r.integers(33, 64, 900).astype(np.uint8))]
    buf, offs = np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)])
    y = np.array([1.0, 1.0, 0.0])
    loss = lambda: -(y * np.log(n.forward(buf, offs)["p"]) + (1 - y) * np.log(1 - n.forward(buf, offs)["p"])).sum()
    f = n.forward(buf, offs)
    g = n.backward(f, f["p"] - y)
    for name in ("w", "mean", "max", "c", "b"):
        flat, grad = n.p[name].reshape(-1), np.asarray(g[name]).reshape(-1)
        for i in (0, len(flat) - 1):
            old, eps = flat[i], 1e-3
            flat[i] = old + eps
            up = loss()
            flat[i] = old - eps
            down = loss()
            flat[i] = old
            assert abs((up - down) / (2 * eps) - grad[i]) < 2e-2 * max(1, abs(grad[i])), name


def test_odd_texts(spark):
    docs = spark.createDataFrame([(1, None, 0), (None, "x", 0), (2, "", 0), (3, "word " * 30_000, 0), (3, "word " * 30_000, 0), (4, "long é " * 700_000, 0)], "doc_id long, text string, score int")
    labels = spark.createDataFrame([(3, None, 1), (2, 1, None)], "doc_id long, quality int, toxic int")
    out = quality.score_quality(docs, quality.fit_quality(docs, labels)).collect()
    assert len(out) == 6 and all(0 <= r.score <= 1 for r in out)
    assert toxicity.score_toxicity(docs, toxicity.fit_toxicity(docs, labels)).count() == 6
    none = docs.limit(0)
    assert quality.score_quality(none, quality.Network()).count() == 0
    assert toxicity.score_toxicity(none, toxicity.fit_toxicity(none, labels.limit(0))).count() == 0


def test_toxicity(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 0
    chain = toxicity.fit_toxicity(docs, labels.where(~fold))
    scored = toxicity.score_toxicity(docs.where(fold), chain).withColumnRenamed("toxic", "rejected")
    got = scored.join(labels, "doc_id").join(docs.select("doc_id", "lang"), "doc_id").where("toxic is not null").collect()
    for lang in sorted({r.lang for r in got}):
        bad, good = ([r.rejected for r in got if r.lang == lang and r.toxic == k] for k in (1, 0))
        assert len(good) > 100 and np.mean(good) < 0.01, lang
        assert not bad or np.mean(bad) > 0.7, (lang, len(bad))  # 8 to 91 toxic texts a language, fitted on twice as many
    # about a twentieth of the texts that the labels call toxic are repeated junk without any telling word
    assert np.mean([r.rejected for r in got if r.toxic == 1]) > 0.85
    assert len(chain.links) == len(toxicity.CHAIN)
    # each later link sees the probabilities of the earlier ones
    assert [len(w) - len(chain.known) - 1 for w in chain.links] == [0, 1, 2]
    p = chain.score(pa.array(["the idiot and the moron are worthless scum", "the of and to in a is"], pa.large_string()))
    assert p[0, -1] > 0.5 > p[1, -1]


def test_filter_keeps_columns(spark):
    chain = toxicity.Chain(np.zeros(0, np.uint64), [np.r_[np.zeros(k), -20.0] for k in range(3)])
    docs = spark.createDataFrame([(1, None, "x"), (2, "fine", None)], "doc_id long, text string, toxic string")
    assert toxicity.keep_clean(docs, chain).collect() == docs.collect()
