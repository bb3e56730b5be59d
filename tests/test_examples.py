"""The ten-row worked example: bit patterns, buckets, clusters, bounds and candidates."""

import pytest
from pyspark.sql import functions as F

from fuzzgroup.functions import bits
from fuzzgroup.functions.binning import Bins
from fuzzgroup.operators import cluster as C
from fuzzgroup.operators import grid as G
from fuzzgroup.operators import index as I
from fuzzgroup.operators import rank as R

ROWS = [(1, 4, 7, 12, 5, 10), (2, 3, 1, 5, 15, 15), (3, 1, 0, 35, 33, 30), (4, 2, 2, 31, 12, 40), (5, 5, 8, 22, 8, 20), (6, 4, 2, 15, 24, 50), (7, 0, 4, 8, 2, 12), (8, 7, 6, 28, 30, 9), (9, 5, 0, 27, 36, 21), (10, 3, 6, 2, 18, 60)]
AB = [Bins("a", 0, 9, 3), Bins("b", 0, 9, 3)]
CD = [Bins("c", 0, 40, 4), Bins("d", 0, 40, 4)]


@pytest.fixture(scope="module")
def rows(spark):
    return spark.createDataFrame(ROWS, "id int, a int, b int, c int, d int, e int").withColumns({c: F.col(c).cast("long") for c in "abcde"}).withColumn("rid", F.col("id").cast("long") - 1)


def pattern(words, col):
    """A vector with row 1 leftmost."""
    got = {r.rid for r in bits.vec_rows(words.select("word", col.alias("bits")), "bits").collect()}
    return "".join("1" if k in got else "0" for k in range(10))


def test_vectors(rows):
    index = I.build_index(rows, AB + CD, filters={"keep": F.expr("e between 10 and 20")})
    a1, b2 = F.element_at("v0", 2), F.element_at("v1", 3)
    assert pattern(index, a1) == "1100110011" and pattern(index, b2) == "1000100101"
    assert pattern(index, bits.vec_and(a1, b2)) == "1000100001"
    assert pattern(index, F.col("keep")) == "1100101000"
    assert pattern(index, bits.vec_and(a1, F.col("keep"))) == "1100100000"
    assert pattern(index, bits.vec_and(b2, F.col("keep"))) == "1000100000"
    c1 = F.element_at("v2", 2)
    assert pattern(index, c1) == "1000010000"
    assert pattern(index, bits.vec_not(a1, F.col("live"))) == "0011001100"
    for lo, hi in ((0, 1), (1, 2), (2, 2)):
        want = None
        for enc in ("equality", "range", "sliced"):
            word, _ = I.range_word("v2", lo, hi, enc, 2)
            got = pattern(I.build_index(rows, AB + CD, enc, 2), word)
            want = want or got
            assert got == want


def test_grids_agree(rows):
    scan = {(r.bucket_id, r.n) for r in G.grid_scan(rows, AB).collect()}
    assert scan == {(0, 2), (1, 1), (3, 3), (5, 3), (8, 1)}
    index = I.build_index(rows, AB)
    for order in ("full", "prefix"):
        assert {(r.bucket_id, r.n) for r in G.grid_bitmap(index, AB, order).collect()} == scan


def test_clusters(rows):
    pts = C.virtual_points(G.grid_scan(rows, AB), AB, "none")
    out, cs, _ = C.weighted_kmeans(pts, 2, [(4.5, 7.5), (1.5, 1.5)])
    assert {r.bucket_id: r.cluster_id for r in out.collect()} == {5: 0, 8: 0, 0: 1, 1: 1, 3: 1}
    assert cs == [(5.25, 7.5), (3.0, 2.0)]


def ranked(rows):
    pts = C.virtual_points(G.grid_scan(rows, AB), AB, "none")
    mapping, _, _ = C.weighted_kmeans(pts, 2, [(4.5, 7.5), (1.5, 1.5)])
    return C.assign_rows(G.with_codes(rows, AB), mapping, 2)


def test_ranking(rows):
    scorer = R.WeightedSum((("c", 1), ("d", 1)))
    labelled = ranked(rows)
    bounded = R.score_bounds(R.rank_grid(labelled, CD), scorer, CD).where("cluster_id = 1")
    box = {r.h0 * 4 + r.h1: (r.lo / 4, r.hi / 4) for r in bounded.collect()}
    assert box[13] == (40, 60) and set(box) == {0, 1, 6, 11, 13, 15}
    cand = R.candidate_buckets(bounded, 2)
    assert {r.h0 * 4 + r.h1 for r in cand.collect()} == {11, 13, 15}
    assert {r.h0 * 4 + r.h1 for r in R.candidate_buckets_pairwise(bounded, 2).collect()} == {11, 13, 15}
    top = R.fetch_and_rank(labelled, cand, CD, scorer, 2, ("id",)).where("cluster_id = 1")
    assert [r.id for r in top.orderBy("rank_in_cluster").collect()] == [3, 9]
    depth = R.lockstep(bounded, scorer, CD, 2).first().depth
    assert depth <= 4
    low = R.lockstep_candidates(bounded, R.lockstep(bounded, scorer, CD, 2), scorer, 4, 2)
    assert {r.id for r in R.fetch_and_rank(labelled, low, CD, scorer, 2, ("id",)).where("cluster_id = 1").collect()} == {3, 9}
