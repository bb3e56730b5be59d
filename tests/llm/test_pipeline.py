import importlib

import numpy as np
from tokenizers import Tokenizer

import corpus_pipeline as p
from fuzzgroup.llm import bpe, packing, pii, toxicity
from tests.llm.test_exact_dedup import lower
from tests.llm.test_jaccard_join import classes


def test_every_stage_against_plain_code(spark, small, tmp_path):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    labels = spark.read.parquet(f"{small}/labels.parquet")
    chain = toxicity.fit_toxicity(docs, labels)
    import pyarrow as pa

    rows = [r.asDict() for r in docs.collect()]
    bad = chain.score(pa.array([r["text"] or "" for r in rows], pa.large_string()))[:, -1] >= toxicity.REJECT
    want = [r for r, b in zip(rows, bad) if not b]

    def check(name, got):
        path = str(tmp_path / name)
        got.write.parquet(path)
        got = spark.read.parquet(path)
        assert got.columns == docs.columns
        key = lambda r: r["doc_id"]
        assert sorted((r.asDict() for r in got.collect()), key=key) == sorted(want, key=key)
        return got

    now = check("a", p.drop_toxic(spark, docs, small))
    best = {}
    for r in want:
        best[lower(r["text"])] = max(best.get(lower(r["text"]), -1), r["doc_id"])
    want = [r for r in want if best[lower(r["text"])] == r["doc_id"]]
    now = check("b", p.drop_exact_copies(spark, now, small))
    comp = classes([(r["doc_id"], r["text"]) for r in want])
    want = [r for r in want if comp[r["doc_id"]][1] == r["doc_id"]]
    now = check("c", p.drop_near_copies(spark, now, small))
    for r in want:
        s = r["text"] or ""
        base = pii.base_spans(s)
        spans = sorted([*base, *pii.judge().added(s, base)])
        joint = []  # spans that overlap go together, under the kind of the first
        for a, b, k in sorted(spans, key=pii.order):
            if joint and a < joint[-1][1]:
                joint[-1][1] = max(joint[-1][1], b)
            else:
                joint.append([a, b, k])
        for a, b, k in reversed(joint):
            s = s[:a] + f"<{k.upper()}>" + s[b:]
        r["clean"] = s
    now_rows = {r.doc_id: r for r in p.redact_personal(spark, now, small).collect()}
    assert set(now_rows) == {r["doc_id"] for r in want}
    for r in want:
        got = now_rows[r["doc_id"]]
        assert got.n_chars == len(got.text) and got.text == r["clean"]
        assert not pii.base_spans(got.text)
    p.redact_personal(spark, now, small).write.parquet(str(tmp_path / "clean"))
    packed = p.pack_sequences(spark, spark.read.parquet(str(tmp_path / "clean")), small).collect()
    tok, pieces = Tokenizer.from_file(bpe.WORD_BPE), {}
    for x in packed:
        pieces.setdefault(x.doc_id, []).append((x.start, x.ids))
    for r in want:
        ids = [*tok.encode(r["clean"], add_special_tokens=False).ids, packing.END]
        assert b"".join(x for _, x in sorted(pieces.pop(r["doc_id"]))) == np.array(ids, "<u4").tobytes()
    assert not pieces


def test_run(spark, small):
    out = p.run(spark, small)
    assert out.count() > 0 and "sequence_id" in out.columns
    assert importlib.import_module("fuzzgroup.llm.entry").QUERIES["pipeline"] is p.run


def test_odd_rows(spark, tmp_path):
    rows = [(1, "a b c d e f g", None, "s", 7, "k"), (1, "A b c d e f g", "en", None, None, None), (None, None, None, None, None, None), (None, None, None, None, None, None), (2, "", "en", "s", 0, "k"), (3, "word " * 3000, "en", "s", 15000, "k")]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, row string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, None, None)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    for k, (_, stage) in enumerate(p.STAGES):
        stage(spark, docs, str(tmp_path)).write.parquet(str(tmp_path / str(k)))
        nxt = spark.read.parquet(str(tmp_path / str(k)))
        if k < 4:
            assert nxt.columns == docs.columns
        docs = nxt
    # null and empty texts are equal; of rows that share an id and a text one stays
    assert docs.count() >= 3


def test_no_rows(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    assert p.run(spark, str(tmp_path)).count() == 0
