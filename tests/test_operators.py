import random

import pytest
from pyspark.sql import functions as F

from fuzzgroup.functions.binning import Bins, bucket_id, default_ranges, edges_exact, edges_explicit, edges_quantile, with_codes
from fuzzgroup.operators import cluster as C
from fuzzgroup.operators import grid as G
from fuzzgroup.operators import measures as M
from fuzzgroup.operators import query as Q
from fuzzgroup.operators import rank as R
from fuzzgroup.plans.dialect import fuzzy_sql, parse_sum
from fuzzgroup.plans.planner import choose
from fuzzgroup.plans.spec import FuzzyGroupQuery
from fuzzgroup.sources import tables as S


def made(spark, n, seed, top=40):
    r = random.Random(seed)
    return spark.createDataFrame([(i, r.randrange(top), r.randrange(top), r.randrange(top), r.randrange(top)) for i in range(n)], "id long, x long, y long, u long, v long")


@pytest.mark.parametrize("weights", [(("u", 1), ("v", 2)), (("u", -1), ("v", 3)), (("u", -2), ("v", -1))])
def test_pruning_loses_no_row(spark, weights):
    for seed, k in ((1, 1), (2, 4), (3, 50)):
        df = made(spark, 120, seed, 12)
        q = FuzzyGroupQuery(("x", "y"), 3, R.WeightedSum(weights), k, ("id",), ranges=4, rank_ranges=5, max_iter=3)
        want = sorted((r.cluster_id, r.rank_in_cluster, r.id) for r in Q.summary_query(df, q, ranking="full").rows.collect())
        for ranking in ("pruned", "lockstep"):
            assert sorted((r.cluster_id, r.rank_in_cluster, r.id) for r in Q.summary_query(df, q, ranking=ranking).rows.collect()) == want


def test_flat_scores_need_the_safe_rule(spark):
    df = made(spark, 200, 7, 12).withColumn("cluster_id", F.lit(0))
    scorer = R.MonotoneScore("cast(floor((u + v) / 9.0) as bigint)", (("u", 1), ("v", 1)))
    bins = [Bins("u", 0, 11, 5), Bins("v", 0, 11, 5)]
    bounded = R.score_bounds(R.rank_grid(df, bins), scorer, bins)
    got = R.fetch_and_rank(df, R.candidate_buckets(bounded, 6, strict=False), bins, scorer, 6, ("id",))
    want = df.withColumn("score", scorer.score()).orderBy(F.col("score").desc(), "id").limit(6)
    assert sorted(r.id for r in got.collect()) == sorted(r.id for r in want.collect())


def test_odd_inputs(spark):
    q = FuzzyGroupQuery(("x", "y"), 5, R.WeightedSum((("u", 1),)), 3, ("id",))
    none = made(spark, 5, 1).where("id < 0")
    assert Q.summary_query(none, q).rows.count() == 0
    one = made(spark, 1, 1)
    assert [r.rank_in_cluster for r in Q.summary_query(one, q).rows.collect()] == [1]
    same = spark.createDataFrame([(i, 1, 1, i, 0) for i in range(9)], "id long, x long, y long, u long, v long")
    assert sorted(r.id for r in Q.summary_query(same, q).rows.collect()) == [6, 7, 8]
    gaps = same.unionByName(spark.createDataFrame([(20, None, 1, 99, 0)], "id long, x long, y long, u long, v long"))
    assert 20 not in {r.id for r in Q.summary_query(gaps, q).rows.collect()}
    with pytest.raises(OverflowError):
        bucket_id([F.col("x")] * 30, [10] * 30)
    with pytest.raises(ValueError):
        FuzzyGroupQuery(("x",), 0, R.WeightedSum((("u", 1),)), 3, ("id",))


def test_edges(spark):
    df = made(spark, 500, 3)
    b = edges_quantile(df, "x", 5)
    sizes = [r.n for r in with_codes(df, [b]).groupBy("g0").agg(F.count(F.lit(1)).alias("n")).collect()]
    assert len(sizes) == 5 and max(sizes) < 3 * min(sizes)
    e = edges_explicit("x", [0, 10, 39])
    assert {(r.x >= 10, r.g0) for r in with_codes(df, [e]).collect()} == {(False, 0), (True, 1)}
    assert [default_ranges(m) for m in (2, 3, 4, 6, 7, 8, 10)] == [10, 10, 5, 5, 4, 3, 3]


def test_exact_cuts(spark):
    """Values of any size at ranks ceil(k n / p), also where a sketch of any accuracy would have to cut."""
    import random

    r = random.Random(5)
    for values in ([r.randrange(-(2**62), 2**62) for _ in range(3001)], [r.randrange(0, 10**7) for _ in range(2999)], [r.choice([-5000, 0, 7]) for _ in range(50)], list(range(5000)), [3]):
        df = spark.createDataFrame([(v,) for v in values] + [(None,)] * 9, "x long")
        ordered, n = sorted(values), len(values)
        cuts = sorted({ordered[max(1, -(-k * n // 10)) - 1] for k in range(11)})
        assert list(edges_exact(df, "x", 10).edges) == (cuts if len(cuts) > 1 else cuts * 2)
    assert edges_exact(spark.createDataFrame([], "x long"), "x", 4).edges == (0, 0)


def test_weighted_points_as_copies(spark):
    df = made(spark, 300, 9, 9)
    bins = [Bins("x", 0, 9, 3), Bins("y", 0, 9, 3)]
    pts = C.virtual_points(G.grid_scan(df, bins), bins)
    copies = pts.withColumn("i", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n")))).withColumn("n", F.lit(1).cast("long"))
    start = C.init_centroids(pts, 2, 3)
    a, b = C.weighted_kmeans(pts, 2, start), C.weighted_kmeans(copies, 2, start)
    assert a[1] == b[1]
    values = [C.inertia(pts, C.weighted_kmeans(pts, 2, start, r, -1.0)[1], 2).first()[0] for r in range(1, 5)]
    assert all(x >= y - 1e-9 for x, y in zip(values, values[1:]))
    assert len(C.init_centroids(pts, 2, 3, "spread")) == 3 and len(C.init_centroids(pts, 2, 99)) == pts.count()


def test_closeness(spark):
    a = spark.createDataFrame([(i, c) for i, c in enumerate([0, 0, 0, 1, 1, 1])], "k int, cluster_id int")
    b = spark.createDataFrame([(i, c) for i, c in enumerate([5, 5, 7, 7, 7, 7])], "k int, cluster_id int")
    assert M.closeness(M.contingency(a, a, ["k"])).first()[0] == 1
    assert M.closeness(M.contingency(a, b, ["k"])).first()[0] == pytest.approx((0.8 * 3 + 6 / 7 * 3) / 6)
    assert M.closeness(M.contingency(b, a, ["k"])).first()[0] == pytest.approx((0.8 * 2 + 6 / 7 * 4) / 6)


def test_text_and_planner(spark):
    made(spark, 80, 2).createOrReplaceTempView("t")
    out = fuzzy_sql(spark, "SELECT * FROM t WHERE u > 3 FUZZY GROUP BY x, y INTO 3 RANK BY 2 * u - v LIMIT 2", ("id",))
    assert 0 < out.count() <= 6
    assert parse_sum("2 * u - v").weights == (("u", 2), ("v", -1))
    with pytest.raises(ValueError):
        fuzzy_sql(spark, "SELECT 1", ("id",))
    with pytest.raises(ValueError):
        parse_sum("u v")
    q = FuzzyGroupQuery(("x", "y"), 3, R.WeightedSum((("u", 1),)), 2, ("id",))
    assert choose(10**6, q).method == "summary" and choose(50, q).method == "baseline"
    assert choose(10**6, q.with_(cluster_on=tuple("abcdefghij"), ranges=5)).theta == 2


def test_row_numbers(spark, small):
    df = S.lineitem(spark, small).repartition(5, "l_orderkey")
    ids = [r.rid for r in S.with_row_id(df, "dense", list(S.KEY)).orderBy("rid").collect()]
    assert ids == list(range(6000))
    found = S.with_row_id(S.lineitem(spark, small), "metadata")
    assert found.select("rid").distinct().count() == 6000 and found.agg(F.max("rid")).first()[0] == 5999
    paths = [f"f{k}" for k in range(3000)]  # a path each, and the same place in every file
    many = S.numbered(spark.createDataFrame([(x, 7) for x in paths], "_path string, _at long"), paths)
    assert many.select("rid").distinct().count() == 3000


def test_dense_row_numbers_over_many_ranges(spark):
    """Ranges of keys that a sample draws and that are not put together again, null keys last."""
    before = spark.conf.get("spark.sql.adaptive.coalescePartitions.enabled")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        df = spark.range(20_000, numPartitions=2).selectExpr("if(id % 5000 = 0, null, (id * 7919) % 20011) as k", "id", "id % 3 as other")
        got = S.with_row_id(df, "dense", ["k", "id"]).orderBy("rid").collect()
    finally:
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", before)
    assert [r.rid for r in got] == list(range(20_000))
    keys = [(r.k is None, r.k or 0, r.id) for r in got]
    assert keys == sorted(keys)


def test_runlength_size_over_many_ranges_and_nulls(spark, small, tmp_path):
    import duckdb

    import __spark_entry__ as entry

    spark.read.parquet(f"{small}/lineitem.parquet").withColumn("l_quantity", F.expr("if(l_orderkey % 17 = 0, null, l_quantity)")).repartition(2).write.parquet(f"{tmp_path}/lineitem.parquet")
    before = spark.conf.get("spark.sql.adaptive.coalescePartitions.enabled")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        got = sorted(tuple(r) for r in entry.queries()["runlength_size"](spark, str(tmp_path)).select("attr", "slice", "literal", "fill").collect())
    finally:
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", before)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/lineitem.parquet/*.parquet'")
    assert got == sorted(con.execute(entry.oracle_sql()["runlength_size"]).fetchall())


def test_plan_is_one_small_shuffle(spark, small):
    df = S.lineitem(spark, small).where("quantity < 10")
    plan = G.grid_scan(df, [Bins("quantity", 1, 50, 10), Bins("price", 0, 10**7, 10)])._jdf.queryExecution().toString()
    physical = plan[plan.index("== Physical Plan ==") :]
    assert physical.count("Exchange") == 1 and "Cartesian" not in physical and "PythonUDF" not in physical and "ArrowEvalPython" not in physical
    assert "l_tax" not in physical.split("ReadSchema")[-1]


def test_clusterers_as_plain_loops():
    import numpy as np

    r = np.random.default_rng(5)
    x, w = r.integers(0, 30, (14, 2)).astype(float), r.integers(1, 9, 14).astype(float)
    # agglomerative: the closest two weighted centres merge, one after the other
    groups = [([i], x[i], w[i]) for i in range(len(x))]
    while len(groups) > 4:
        _, i, j = min((((a[1] - b[1]) ** 2).sum(), i, j) for i, a in enumerate(groups) for j, b in enumerate(groups) if i < j)
        a, b = groups[i], groups[j]
        merged = (a[0] + b[0], (a[1] * a[2] + b[1] * b[2]) / (a[2] + b[2]), a[2] + b[2])
        groups = [g for k, g in enumerate(groups) if k not in (i, j)] + [merged]
    label = C.agglomerative(x, w, 4)
    assert {frozenset(g[0]) for g in groups} == {frozenset(np.flatnonzero(label == k).tolist()) for k in set(label.tolist())}
    # medoids: each is the cheapest point of its cluster, and every point is with the nearest of them
    label = C.k_medoids(x, w, 3)
    medoids = {}
    for k in set(label.tolist()):
        own = np.flatnonzero(label == k)
        medoids[k] = own[np.argmin([(np.abs(x[own] - x[i]).sum(1) * w[own]).sum() for i in own])]
    for i in range(len(x)):
        far = {k: np.abs(x[i] - x[m]).sum() for k, m in medoids.items()}
        assert far[label[i]] == min(far.values())


def test_filters_on_stored_columns_reach_the_scan(spark, small):
    spark.conf.set("spark.sql.maxMetadataStringLength", "5000")
    df = S.lineitem(spark, small, {"ship_day": (9496, 9861), "quantity": (5, 9)}).where("quantity between 5 and 9 and ship_day between 9496 and 9861")
    plan = df._jdf.queryExecution().toString()
    pushed = plan[plan.index("== Physical Plan ==") :]
    assert "GreaterThanOrEqual(l_quantity,5.0)" in pushed and "LessThan(l_quantity,10.0)" in pushed and "l_shipdate" in pushed.split("PushedFilters")[1]
    plain = S.lineitem(spark, small).where("quantity between 5 and 9 and ship_day between 9496 and 9861")
    assert df.count() == plain.count() > 0
    for name, (lo, hi) in {"price": (5_000_000, 9_000_000), "discount": (3, 7), "tax": (1, 4)}.items():
        cond = f"{name} between {lo} and {hi}"
        assert S.lineitem(spark, small, {name: (lo, hi)}).where(cond).count() == S.lineitem(spark, small).where(cond).count() > 0


def test_many_rows_of_a_cluster(spark):
    df = made(spark, 5000, 8).withColumn("cluster_id", F.col("x") % 2).withColumn("score", F.col("u") + F.col("v"))
    for ties in ("row_number", "rank"):
        got = R.top_rows(df, 1500, ("id",), ties)
        rows = {}
        for r in df.collect():
            rows.setdefault(r.cluster_id, []).append((-r.score, r.id))
        want = []
        for c, own in rows.items():
            own.sort()
            last = own[min(1500, len(own)) - 1][0]
            want += [(c, i) for k, (s, i) in enumerate(own) if (k < 1500 if ties == "row_number" else s <= last)]
        assert sorted((r.cluster_id, r.id) for r in got.collect()) == sorted(want)


def test_stream_state_survives_a_restart(spark, tmp_path):
    from fuzzgroup.streaming import events as E

    at = str(tmp_path / "state")
    batches = [spark.createDataFrame([(100 * b + i, i * 7 % 50, f"2024-01-0{b + 1} {i % 24:02d}:00:00") for i in range(40)], "event_id long, cents long, t string").selectExpr("event_id", "cents", "cast(t as timestamp) as ts") for b in range(3)]
    for number in (0, 1, 1, 2, 2):  # batches run again after a failure
        E.merge_top(batches[number], number, at, 5)
    got = E.ranked_top(E.latest(spark, at, E.TOP), 5).collect()
    alone = str(tmp_path / "one")
    E.merge_top(batches[0].unionByName(batches[1]).unionByName(batches[2]), 0, alone, 5)
    assert sorted(got) == sorted(E.ranked_top(E.latest(spark, alone, E.TOP), 5).collect()) and got


def test_nulls_have_no_range(spark):
    from fuzzgroup.operators import index as I

    df = spark.createDataFrame([(0, 5), (1, None), (2, 39)], "rid long, x long")
    b = Bins("x", 0, 40, 4)
    assert [r[0] for r in df.orderBy("rid").select(b.code()).collect()] == [0, None, 3]
    for encoding, want in (("equality", [1, 0, 0, 1]), ("range", [1, 1, 1, 2])):
        assert [r.n for r in I.slice_counts(I.build_index(df, [b], encoding), 1).orderBy("slice").collect()] == want
