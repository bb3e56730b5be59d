from fuzzgroup.llm import labelled


def test_room_is_filled_by_hash_not_by_length(spark):
    rows = [(i, "x" * (10 if i % 2 else 1000), i % 2) for i in range(200)]
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(r[0], r[2]) for r in rows], "doc_id long, toxic int")
    texts, got = labelled.sample(docs, labels, "toxic", most=40_000)
    assert sum(map(len, texts)) <= 40_000 and sum(len(t) == 1000 for t in texts) > 30
    texts, got = labelled.sample(docs, labels, "toxic", most=40_000, even=True)
    assert got.count(0) == 20 and got.count(1) == 100
    assert len(labelled.sample(docs, labels, "toxic")[0]) == 200
