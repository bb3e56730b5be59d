import pytest
from pyspark.sql import functions as F

from fuzzgroup.functions.binning import default_ranges, equal_width, with_codes
from fuzzgroup.operators import cluster as C
from fuzzgroup.operators import measures as M
from fuzzgroup.sources import tables as S
from fuzzgroup.workloads import experiments as X


def settings(monkeypatch, name):
    """What a sweep asks measure() for, without running it."""
    asked = []

    class Frame:
        columns: list = []

    class Session:
        def createDataFrame(self, rows, schema):
            return rows

    monkeypatch.setattr(X, "data", lambda *a: (Frame(), ()))
    monkeypatch.setattr(X.C, "kept", lambda df: df)
    monkeypatch.setattr(X, "measure", lambda spark, name, kind, df, key, on, rank, **s: asked.append({"on": on, "rank": rank, **s}))
    X.QUERIES[name](Session(), "")
    return asked


def test_sweep_of_clusters_has_all_stages(monkeypatch):
    asked = settings(monkeypatch, "exp_vary_t")
    assert [s["t"] for s in asked] == list(X.T)
    assert all(len(s["on"]) == 8 and s["p"] == 5 and s["quality"] and s.get("ranking", True) and s.get("rows_side", True) for s in asked)
    for name in ("exp_vary_t_total", "exp_vary_s"):
        assert all(s["quality"] for s in settings(monkeypatch, name))


def test_sweeps_of_ranking_keep_their_setting_and_sort(monkeypatch):
    for name in ("exp_vary_k", "exp_vary_r", "exp_vary_pr"):
        assert all(s.get("rows_side", True) for s in settings(monkeypatch, name))
    asked = settings(monkeypatch, "exp_vary_r")
    assert [len(s["rank"]) for s in asked] == list(X.RR) and {s["pr"] for s in asked} == {20}


@pytest.mark.parametrize("name", list(X.SWEEPS))
def test_first_setting(spark, small, name):
    """One setting of each experiment: its counts as SQL of the same rows gives them, its times and measures within their bounds."""
    kind, asked, common = X.SWEEPS[name]
    setting = {**common, **asked[0]}
    r = X.sweep("one", kind, asked[:1], **common)(spark, small).first()
    on = setting["on"]
    df, _ = X.data(spark, small, kind, list(dict.fromkeys([*on, *setting["rank"]])), setting.get("copies"), setting.get("extra", ()))
    df = df.where(setting.get("where", "true"))
    p = setting.get("p") or default_ranges(len(on))
    bins = equal_width(df, on, p)
    z = [with_codes(df, bins).select(*[f"g{j}" for j in range(k + 1)]).distinct().count() for k in range(len(on))]
    assert (r.rows, r.c, r.p, r.nonempty) == (df.count(), len(on), p, z[-1])
    assert r.prefix_and == sum(a * p for a in z[:-1])
    times = [r[x] for x in ("grid_build", "grid_clustering", "grid_ranking", "table_scan", "row_clustering", "sort")]
    assert all(x is not None and x >= 0 for x in times)
    assert r.summary_total == pytest.approx(sum(times[:3])) and r.baseline_total == pytest.approx(sum(times[3:])) and r.ratio > 0
    assert 0 <= r.kept_share <= 1 and 1 <= r.depth <= r.pr
    if setting.get("quality"):
        assert 0 < r.closeness <= 1 + 1e-9 and 0 < r.self_closeness <= 1 + 1e-9
    else:
        assert r.closeness is None and r.self_closeness is None


def test_many_centroids_by_batches(spark, monkeypatch):
    rows = spark.createDataFrame([(float(i * 7 % 31), float(i * 5 % 29), i % 3 + 1, i) for i in range(400)], "u0 double, u1 double, n long, bucket_id long")
    start = C.init_centroids(rows, 2, 30)
    for distance in ("l2", "l1"):
        by_batch = C.weighted_kmeans(rows, 2, start, 3, -1.0, distance)
        monkeypatch.setattr(C, "COORDINATES", 10**6)
        by_expression = C.weighted_kmeans(rows, 2, start, 3, -1.0, distance)
        monkeypatch.setattr(C, "COORDINATES", 48)
        assert by_batch[1] == by_expression[1]
        assert sorted(map(tuple, by_batch[0].collect())) == sorted(map(tuple, by_expression[0].collect()))


def test_repeated_runs_share_rounds(spark):
    rows = spark.createDataFrame([(float(i % 7), float(i % 5), 1) for i in range(100)], "u0 double, u1 double, n long")
    starts = [[(0.0, 0.0), (6.0, 4.0)], [(3.0, 1.0), (3.0, 3.0)], [(0.0, 4.0), (6.0, 0.0)]]
    labelled, centres = C.many_kmeans(rows, 2, starts, 4)
    for i, start in enumerate(starts):
        alone, own, _ = C.weighted_kmeans(rows, 2, start, 4, -1.0)
        assert own == centres[i]
    table = labelled.select("run0", "run1", "run2").toPandas()
    pairs = [("run0", "run1"), ("run1", "run0"), ("run2", "run0"), ("run1", "run1")]
    found = M.pairwise_closeness(labelled, pairs)
    for a, b in pairs:
        one, two = (labelled.select(F.monotonically_increasing_id().alias("k"), F.col(x).alias("cluster_id")) for x in (a, b))
        assert found[a, b] == pytest.approx(M.closeness(M.contingency(one, two, ["k"])).first()[0])
    assert len(table) == 100 and found["run1", "run1"] == 1


def test_repeated_runs_read_points_once_and_pass_on_sums(spark):
    """A round of all runs is one row for each task and centroid, not one for each point and run; labels are compiled."""
    rows = spark.range(0, 5000, 1, 3).selectExpr("cast(id * 7 % 31 as double) as u0", "cast(id * 5 % 29 as double) as u1", "id % 3 + 1 as n")
    starts = [[(0.0, 0.0), (6.0, 4.0), (0.0, 0.0)], [(3.0, 1.0), (30.0, 28.0), (1e6, 1e6)]]
    for distance in ("l2", "l1"):
        got = C.batch_sums(rows, 2, starts, distance).collect()
        assert len(got) == 3 * 4  # equal centroids: the first takes all; a far one none
        for r, start in enumerate(starts):
            labelled = rows.withColumn("id", C.nearest(start, 2, distance)["id"])
            want = {x.id: (x.n, x.s0, x.s1) for x in labelled.groupBy("id").agg(F.sum("n").alias("n"), F.sum(F.expr("u0 * n")).alias("s0"), F.sum(F.expr("u1 * n")).alias("s1")).collect()}
            assert {i: tuple(sum(x[c] for x in got if (x.run, x.id) == (r, i)) for c in ("n", "s0", "s1")) for i in want} == want
            assert labelled.where(C.nearest_id(start, 2, distance) != F.col("id")).isEmpty()
    plan = C.assigned(rows, starts[0], 2)._jdf.queryExecution().toString()
    assert "lambda" not in plan


def test_mixture_by_batches_as_its_sql(spark, small):
    """Sums of draws are no longer expressions, and have the values of the SQL."""
    for base, copies in (("orders", 3), ("lineitem", 1)):
        df = S.mixture(spark, small, attributes=4, base=base, copies=copies)
        assert "48271" not in str(df.select("x0", "x3", "gauss4")._jdf.queryExecution().optimizedPlan().toString())
        want = df.select("row_key", "component").selectExpr("row_key", "component", *S.mixture_columns(4, 120))
        assert df.columns == want.columns and df.exceptAll(want).isEmpty() and df.count() == want.count() > 0
    negative = spark.range(-9000, 50).toDF("row_key").select(S.summed(3)("row_key").alias("a"), F.expr(S.spark_div(" + ".join(S.draw(f"3 * 16 + {k}") for k in range(12)) + " - 5994")).alias("b"))
    assert negative.where("a <> b").isEmpty()


def test_settings_share_data_and_row_clustering(spark, small, monkeypatch):
    """A sweep over k stores its rows once and clusters them once, and every setting ranks and sorts on its own."""
    from fuzzgroup.operators import query as Q

    clustered, sorted_, done = [], [], Q.baseline_query
    whole = Q.tuple_kmeans
    monkeypatch.setattr(Q, "tuple_kmeans", lambda *a, **k: clustered.append(1) or whole(*a, **k))

    def watched(df, q, **k):
        run = done(df, q, **k)
        sorted_.append((q.limit, run.rows))
        return run

    monkeypatch.setattr(Q, "baseline_query", watched)
    kind, asked, common = X.SWEEPS["exp_vary_k"]
    report = X.sweep("one", kind, asked[:2], **common)(spark, small).collect()
    assert len(clustered) == 1 and [r.k for r in report] == [1, 5] == [k for k, _ in sorted_]
    assert len({r.row_clustering for r in report}) == 1 and all(r.sort > 0 and r.grid_ranking > 0 for r in report)
    first, five = ({(x.cluster_id, x.l_orderkey, x.l_linenumber) for x in rows.where("rank_in_cluster = 1").collect()} for _, rows in sorted_)
    assert first == five and sorted_[1][1].count() == 50


def test_sweep_over_attributes_stores_its_rows_once(spark, small, monkeypatch):
    stored, got = [], []
    whole = X.C.kept
    monkeypatch.setattr(X.C, "kept", lambda df: stored.append(1) or whole(df))
    monkeypatch.setattr(X, "measure", lambda spark, name, kind, df, key, on, rank, **s: got.append((df, on, rank)))
    monkeypatch.setattr(spark, "createDataFrame", lambda *a: None)
    for name in ("exp_vary_c", "exp_vary_c_mixture", "exp_rank_distribution"):
        stored.clear()
        got.clear()
        X.QUERIES[name](spark, small)
        assert len(stored) == 1 and len(got) == len(X.SWEEPS[name][1])
        for df, on, rank in got:  # each setting reads its own columns alone, with the values it would have by itself
            alone, _ = X.data(spark, small, X.SWEEPS[name][0], list(dict.fromkeys([*on, *rank])))
            assert sorted(df.columns) == sorted(alone.columns)
        assert df.exceptAll(alone.select(*df.columns)).isEmpty()


def test_nearest_by_products_as_by_sums():
    """Many centroids are compared by matrix products, with the places that sums of squares give, ties and doubtful points included."""
    import numpy as np

    r = np.random.default_rng(2)
    for scale in (9, 10_000):
        x = [r.integers(0, scale, 3000).astype(float) for _ in range(8)]
        own = np.stack([a[:50] for a in x], axis=1)
        for c in (own, r.random((100, 8)) * scale, np.repeat(own[:20], 2, axis=0), np.repeat(own[:20], 2, axis=0) + [[0.0], [1e-12]] * 20, own[:3]):
            assert (C.closest(x, c) == C.summed_closest(x, c, "l2")).all()
    x[0][5] = np.nan
    assert (C.closest(x, own) == C.summed_closest(x, own, "l2")).all() and C.closest(x, own)[5] == 0


def test_settings_over_clusters_share_their_grid(spark, small, monkeypatch):
    """A sweep over t builds the grid and counts the rows once; each setting clusters and ranks on its own, as it would alone."""
    built, whole = [], X.Q.small_points
    monkeypatch.setattr(X.Q, "small_points", lambda *a: built.append(1) or whole(*a))
    kind, _, common = X.SWEEPS["exp_vary_t"]
    report = X.sweep("one", kind, [{"t": 2}, {"t": 7}], **common)(spark, small).collect()
    assert len(built) == 1 and len({r.grid_build for r in report}) == 1 and [r.t for r in report] == [2, 7]
    alone = X.sweep("one", kind, [{"t": 7}], **common)(spark, small).first()
    for name in ("rows", "prefix_and", "nonempty", "kept_share", "depth", "closeness", "self_closeness"):
        assert report[1][name] == pytest.approx(alone[name])


def test_rounds_and_overlaps_read_stored_files(spark):
    """Rounds over stored points get files, not rows, and give what rows give; agreement is that of labels side by side."""
    rows = spark.range(0, 3000, 1, 3).selectExpr("cast(id * 7 % 31 as double) as u0", "cast(id * 5 % 29 as double) as u1", "id % 3 + 1 as n", "cast(id % 4 as int) as cluster_id")
    stored = C.stored_points(rows, 2, "cluster_id")
    starts = [[(0.0, 0.0), (6.0, 4.0), (1e6, 1e6)], [(3.0, 1.0), (30.0, 28.0)]]
    assert C.summed_moves(stored, 2, starts) == C.summed_moves(rows, 2, starts) and C.from_files(stored, lambda b: [sum(x.num_rows for x in b)]).sum() == 3000
    ones = rows.withColumn("n", F.lit(1))
    now = C.moved_runs(C.stored_points(ones, 2), 2, starts, 3)
    labelled, centres = C.many_kmeans(ones, 2, starts, 3)
    assert now == centres
    pairs = [("run0", "cluster_id"), ("run0", "run1"), ("run1", "run0")]
    want = M.pairwise_closeness(labelled, pairs)
    tables = C.overlaps(stored, 2, now, [(0, "cluster_id"), (0, 1)])
    got = [M.table_closeness(x) for x in (*tables, tables[1].T)]
    assert got == [pytest.approx(want[p]) for p in pairs]
    C.discard(stored, rows)
    with pytest.raises(Exception):
        spark.read.parquet(stored._kept)


def test_runs_of_a_sweep_over_clusters_move_together(spark, small, monkeypatch):
    """Repeated runs of all settings over the same rows share their rounds, and agree as those of one setting do by themselves."""
    moved, whole = [], X.C.moved_runs
    monkeypatch.setattr(X.C, "moved_runs", lambda *a: moved.append(len(a[2])) or whole(*a))
    kind, _, common = X.SWEEPS["exp_vary_t_total"]
    report = X.sweep("one", kind, [{"t": 3}, {"t": 9}], **common)(spark, small).collect()
    assert moved == [2 * X.RUNS]
    df, key = X.data(spark, small, kind, [*common["on"], *common["rank"]])
    points = C.row_points(df, equal_width(df, common["on"], 10)).withColumn("_k", F.xxhash64(*key))
    for r in report:
        starts = [C.init_centroids(points, 3, r.t, "random", i, "_k") for i in range(X.RUNS)]
        labelled, _ = C.many_kmeans(points, 3, starts, 5)
        runs = [f"run{i}" for i in range(X.RUNS)]
        found = M.pairwise_closeness(labelled, [(a, b) for a in runs for b in runs if a != b])
        assert r.self_closeness == pytest.approx(sum(found.values()) / len(found))


def test_full_sort_in_parts(spark, monkeypatch):
    """Parts of a cluster between quantiles, and clusters in turn, give the ranks of one sort, nulls and ties included."""
    from pyspark.sql import Window

    from fuzzgroup.operators import rank as R

    rows = spark.range(2000).selectExpr("id", "cast(id % 3 as int) as cluster_id", "case when id % 50 = 7 then null else id * 37 % 101 end as a").where("cluster_id < 2 or id < 100")
    monkeypatch.setattr(R, "PART", 150)
    monkeypatch.setattr(R, "SORTED", 700)
    for ties, number in (("row_number", F.row_number()), ("rank", F.rank())):
        for k in (5, 400):
            got = R.sorted_rows(rows, R.WeightedSum((("a", 2),)), k, ("id",), ties)
            order = Window.partitionBy("cluster_id").orderBy(F.desc("score"), *([] if ties == "rank" else ["id"]))
            want = rows.withColumn("score", F.expr("2 * a")).withColumn("rank_in_cluster", number.over(order)).where(F.col("rank_in_cluster") <= k)
            assert got.columns == want.columns and sorted(map(str, got.collect())) == sorted(map(str, want.collect()))
    assert R.sorted_rows(rows.where("id < 0"), R.WeightedSum((("a", 2),)), 5, ("id",)).isEmpty()


def test_sweep_over_rows_frees_its_disk(spark, small, monkeypatch):
    """Rows of a setting, its clusters and points go before the next setting's are stored; workers get the keys of orders, not of all their copies."""
    import os

    paths, whole = [], X.C.kept
    there = lambda: [set(spark.read.parquet(p).columns) for p in paths if os.path.exists(p.removeprefix("file:"))]

    def watched(df, *a):
        out = whole(df, *a)
        paths.append(out._kept)
        return out

    for module in (X.C, X.Q):
        monkeypatch.setattr(module, "kept", watched)
    kind, _, common = X.SWEEPS["exp_vary_s"]
    before, done = [], X.measure

    def measured(spark, name, kind, df, *a, **k):
        before.append((sum("x0" in c and "score" not in c for c in there()), sum("u0" in c for c in there())))
        return done(spark, name, kind, df, *a, **k)

    monkeypatch.setattr(X, "measure", measured)
    report = X.sweep("one", kind, [{"copies": 2}, {"copies": 3}], **common)(spark, small).collect()
    assert [r.rows for r in report] == [3000, 4500] and before == [(1, 0), (1, 0)]
    rows = [x for b in S.drawn(3, [100])(iter(spark.range(4).toArrow().to_batches())) for x in b.column(0).to_pylist()]
    assert rows == list(range(12))
