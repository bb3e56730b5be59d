"""The stored bitmap index: what it reads, what it counts, and answers on odd tables."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from fuzzgroup.functions import bits
from fuzzgroup.functions.binning import Bins
from fuzzgroup.operators import cluster as C
from fuzzgroup.operators import grid as G
from fuzzgroup.operators import query as Q
from fuzzgroup.operators import rank as R
from fuzzgroup.operators import stored as X
from fuzzgroup.plans.spec import FuzzyGroupQuery

XY = [Bins("x", 0, 40, 4), Bins("y", 0, 40, 4)]
UV = [Bins("u", 0, 40, 5), Bins("v", 0, 40, 5)]


def made(spark, n, seed=1, gaps=True):
    r = random.Random(seed)
    rows = [(i, *(r.choice([None, *range(40)]) if gaps and r.random() < 0.05 else min(39, int(abs(r.gauss(12, 9)))) for _ in range(4))) for i in range(n)]
    return spark.createDataFrame(rows, "id long, x long, y long, u long, v long").withColumn("rid", F.col("id") * 37)


@pytest.fixture(scope="module")
def held(spark, tmp_path_factory):
    df = C.kept(made(spark, 3000))
    X.BitmapIndex.write(df, [*XY, *UV], str(tmp_path_factory.mktemp("index") / "i"), ("equality", "range", "sliced"), 3)
    path = str(tmp_path_factory.getbasetemp() / "index0" / "i")
    return df, X.BitmapIndex.open(spark, path)


def test_opens_as_it_was_written(spark, held):
    _, ix = held
    assert ix.bins["x"] == XY[0] and ix.encodings == ("equality", "range", "sliced") and ix.bits == 3
    assert X.BitmapIndex.open(spark, ix.path + "-nowhere") is None
    assert ix.read([]).agg(F.sum("rows")).first()[0] == 3000


def test_reads_only_the_vectors_it_names(spark, held):
    _, ix = held
    spark.conf.set("spark.sql.maxMetadataStringLength", "5000")
    plan = X.grid(ix, ["x", "y"])._jdf.queryExecution().toString()
    schema = plan[plan.index("== Physical Plan ==") :].split("ReadSchema")[-1]
    assert "x__e0" in schema and "y__e3" in schema and "u__" not in schema and "x__r" not in schema
    assert plan[plan.index("== Physical Plan ==") :].count("Exchange") == 1
    step = X.rank_grid(ix, X.grid_clusters(ix, ["x"], C.kept(C.virtual_points(X.grid(ix, ["x"]), XY[:1]).withColumn("cluster_id", F.lit(0)))), ["u", "v"], [[4, 3], [4, 3]])
    schema = step._jdf.queryExecution().toString().split("ReadSchema")[-1]
    assert "u__e4" in schema and "u__e3" in schema and "u__e0" not in schema


@pytest.mark.parametrize("encoding", ["equality", "range", "sliced"])
def test_every_range_under_every_encoding(held, encoding):
    df, ix = held
    codes = [tuple(r) for r in df.select(XY[0].code(), UV[0].code()).collect()]
    for lo in range(4):
        for hi in range(lo, 4):
            where = [X.Between("x", lo, hi), X.Between("u", 1, 3)]
            got = X.predicate_vector(ix, where, encoding).agg(F.sum("n")).first()[0]
            assert got == sum(a is not None and b is not None and lo <= a <= hi and 1 <= b <= 3 for a, b in codes), (lo, hi)


def test_grids_as_the_scan(held):
    df, ix = held
    want = sorted(map(tuple, G.grid_scan(df, XY).select("g0", "g1", "bucket_id", "n").collect()))
    for order in ("prefix", "full"):
        assert sorted(map(tuple, X.grid(ix, ["x", "y"], order=order).collect())) == want
    thick = [w for w in want if w[-1] >= 200]
    built = X.pruned_grid(ix, ["x", "y"], 200)
    assert sorted(map(tuple, built.buckets.collect())) == thick and built.counted <= built.whole and built.rounds == 2
    assert X.pruned_grid(ix, ["x", "y"], 10**6).buckets.count() == 0


def test_split_as_the_adaptive_grid(spark, tmp_path):
    df = C.kept(made(spark, 2000, 4))
    bins = [Bins("x", 0, 40, 8), Bins("y", 0, 40, 8)]
    ix = X.BitmapIndex.write(df, bins, str(tmp_path / "i"), ("sliced",), 3)
    for least, most in ((100, 10**9), (1, 10**9), (10**9, 10**9), (100, 6)):
        built = X.split_grid(ix, ["x", "y"], least, most)
        want = G.grid_adaptive(df, bins, 3, least, most)
        assert built.buckets.agg(F.sum("n")).first()[0] == df.where("x is not null and y is not null").count()
        assert sorted(map(tuple, built.buckets.collect())) == sorted(map(tuple, want.select("level", "g0", "g1", "n").collect()))
    assert X.split_grid(ix, ["x", "y"], 10**9, 10**9).counted == 4


@pytest.mark.parametrize("how", [{}, {"theta": 100}, {"ranking": "lockstep"}, {"split": (200, 10**9)}])
def test_whole_queries_as_over_rows(spark, tmp_path, how):
    df = C.kept(made(spark, 2500, 6, False))
    p = 8 if "split" in how else 4
    bins = [Bins("x", 0, 40, p), Bins("y", 0, 40, p), *UV]
    ix = X.BitmapIndex.write(df, bins, str(tmp_path / "i"), ("equality", "sliced"), 3)
    q = FuzzyGroupQuery(("x", "y"), 3, R.WeightedSum((("u", 2), ("v", -1))), 7, ("id",), rank_ranges=5, max_iter=4, tol=-1.0)
    run = Q.stored_query(ix, df, q, **how)
    cluster = {r.id: r.cluster_id for r in df.join(X.rows_of(X.cluster_vectors(ix, (X.split_clusters if "split" in how else X.grid_clusters)(ix, ["x", "y"], run.mapping)), ("cluster_id",)), "rid").collect()}
    if "theta" in how:
        cluster |= {r.id: r.cluster_id for r in run.leftover.collect()}
        assert run.leftover.count() == 2500 - run.built.buckets.agg(F.sum("n")).first()[0] > 0
    assert len(cluster) == 2500
    best = {}
    for r in df.collect():
        best.setdefault(cluster[r.id], []).append((-(2 * r.u - r.v), r.id))
    want = sorted((c, i, k + 1) for c, own in best.items() for k, (_, i) in enumerate(sorted(own)[:7]))
    assert sorted((r.cluster_id, r.id, r.rank_in_cluster) for r in run.rows.collect()) == want


def test_lock_step_leaves_buckets_uncounted(spark, tmp_path):
    r = random.Random(2)
    rows = [(i, r.randrange(40), min(999, int(r.betavariate(2, 2) * 1000)), min(999, int(r.betavariate(2, 2) * 1000))) for i in range(4000)]
    df = C.kept(spark.createDataFrame(rows, "rid long, x long, u long, v long"))
    bins = [Bins("x", 0, 40, 4), Bins("u", 0, 1000, 16), Bins("v", 0, 1000, 16)]
    ix = X.BitmapIndex.write(df, bins, str(tmp_path / "i"))
    points = C.kept(C.virtual_points(X.grid(ix, ["x"]), bins[:1]).withColumn("cluster_id", F.col("g0")))
    made_ = X.grid_clusters(ix, ["x"], points)
    scorer = R.WeightedSum((("u", 1), ("v", 1)))
    steps = X.lockstep_grid(ix, made_, ["u", "v"], scorer, 5)
    whole = X.rank_grid(ix, made_, ["u", "v"])
    assert steps.counted < whole.count()
    full = R.lockstep(R.score_bounds(whole, scorer, bins[1:]), scorer, bins[1:], 5)
    assert sorted(map(tuple, steps.depths.collect())) == sorted(map(tuple, full.collect()))


def test_no_rows(spark, tmp_path):
    df = made(spark, 5).where("id < 0")
    ix = X.BitmapIndex.write(df, [*XY, *UV], str(tmp_path / "i"), ("equality", "sliced"), 3)
    q = FuzzyGroupQuery(("x", "y"), 3, R.WeightedSum((("u", 1),)), 2, ("id",), max_iter=2)
    assert X.grid(ix, ["x", "y"]).count() == 0
    assert Q.stored_query(ix, df, q).rows.count() == 0


def test_run_lengths():
    r = np.random.default_rng(1)
    for n in (0, 1, 30, 31, 32, 62, 1000, 16384):
        for share in (0, 0.001, 0.5, 0.999, 1):
            x = r.random(n) < share
            words = bits.run_length(x)
            assert (bits.spread_out(words, n) == x).all() and len(words) <= -(-n // 31)
    assert len(bits.run_length(np.zeros(10**5, bool))) == 1
