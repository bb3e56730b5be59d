import math
import random

import pytest

from fuzzgroup.llm import topk


def brute(rows, k=10):
    vecs = [(i, [math.floor(1024 * x) for x in v]) for i, v in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v)]
    asked = {}
    for i, v in sorted(vecs, key=lambda r: (r[0], r[1])):
        if i % 100 == 0:
            asked.setdefault(i, v)
    out = []
    for q, v in asked.items():
        hold = lambda x: max(-(2**63), min(2**63 - 1, x))
        s = sorted((-hold(sum(a * b for a, b in zip(v, w))), i) for i, w in vecs if i != q and len(w) == len(v))
        out += [(q, r + 1, i, -x) for r, (x, i) in enumerate(s[:k])]
    return sorted(out)


@pytest.mark.parametrize("spread,block", [(1.0, 4096), (0.01, 2), (1e6, 3), (1e12, 4096)])
def test_as_plain_sort(spark, monkeypatch, spread, block):
    monkeypatch.setattr(topk, "QUERY_BLOCK", block)
    r = random.Random(3)
    rows = [(i, [r.choice([-1, 1]) * r.random() * spread for _ in range(4)]) for i in range(0, 700)]
    rows += [(7000 + i, rows[5][1]) for i in range(60)]  # one vector many times: ties
    rows += [(800, None), (801, []), (802, [1.0, None, 0.0, 0.0]), (900, [float("nan")] * 4), (803, [float("inf"), 0.0, 0.0, 0.0]), (None, [0.0] * 4), (1000, [1.0, 2.0]), (1001, [3.0, 4.0])]
    df = spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id long, embedding array<double>, score int")
    assert sorted(map(tuple, topk.exact_top_k(df).collect())) == brute(rows)


def test_few_rows(spark):
    schema = "vec_id long, embedding array<float>"
    assert topk.exact_top_k(spark.createDataFrame([], schema)).count() == 0
    assert topk.exact_top_k(spark.createDataFrame([(100, [1.0])], schema)).count() == 0
    assert topk.exact_top_k(spark.createDataFrame([(100, [1.0]), (3, [0.5]), (2, [0.5])], schema).repartition(3)).collect() == [(100, 1, 2, 1024 * 512), (100, 2, 3, 1024 * 512)]


def test_a_task_holds_what_may_be_among_the_best(monkeypatch):
    """Of many queries, a task computes few scores at once and passes on the counts of its best bins alone."""
    import numpy as np
    import pyarrow as pa

    r = np.random.default_rng(2)
    nq, n, seen = 3000, 4000, []
    q, c = np.floor(r.normal(0, 200, (2, max(nq, n), 8)))
    plain = topk.scores
    monkeypatch.setattr(topk, "scores", lambda a, b: seen.append(len(a) * len(b)) or plain(a, b))

    class Rows:
        class sparkSession:
            class sparkContext:
                broadcast = staticmethod(lambda v: type("Held", (), {"value": v}))

        def mapInArrow(self, run, schema):
            raise StopIteration(run)

    with pytest.raises(StopIteration) as asked:
        topk.select_block(Rows(), np.arange(nq) * 100 + 10**6, q[:nq], 10, 1.0)
    (out,) = asked.value.value([pa.RecordBatch.from_arrays([pa.array(np.arange(n)), pa.array(list(c[:n]))], names=["id", "vec"])])
    assert max(seen) <= 1 << 20 and out.num_rows <= 10 * nq
    got = {}
    for k, b, m in zip(*(out.column(x).to_pylist() for x in ("q", "bin", "n"))):
        got.setdefault(k, {})[b] = m
    for k in range(0, nq, 500):
        bins, counts = np.unique(topk.coarse(plain(q[k : k + 1], c[:n])[0]), return_counts=True)
        first = int(np.flatnonzero(np.cumsum(counts[::-1])[::-1] >= 10)[-1])
        assert got[k] == dict(zip(bins[first:].tolist(), counts[first:].tolist()))
