"""Queries that are answered from a stored bitmap index, each with the SQL that it must equal."""

from __future__ import annotations

import hashlib
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bits
from ..functions.binning import equal_width
from ..operators import cluster as C
from ..operators import query as Q
from ..operators import rank as R
from ..operators import stored as X
from ..sources import tables as S
from . import oracle as O
from .registry import CORE, H, K, OUT, P, PR, QUERIES, ROUNDS, SQL, T, THETA, WEIGHTS, _MAIN, depth_sql, query, register  # noqa: F401

RANK = [n for n, _ in WEIGHTS]
ATTRIBUTES = [*CORE, "tax"]
BITS = 4


def rows(s: SparkSession, d: str) -> DataFrame:
    return S.with_row_id(S.lineitem(s, d), "metadata")


def index(s: SparkSession, d: str, kind: str) -> X.BitmapIndex:
    """The index of a kind, written the first time that it is asked for: it is known by the files that it is of.

    cluster: all three encodings of P ranges; rank: PR ranges of the ranking attributes (by their own names, as a second index over the
    same rows); split: slices of 2 ** BITS ranges beside the ranking attributes' vectors.
    """
    df = S.lineitem(s, d)
    files = sorted(df.inputFiles())
    path = f"{C.shared_dir(s)}/bitmap-index-{kind}-{hashlib.sha256(' '.join([*files, str(df.count())]).encode()).hexdigest()[:20]}"
    found = X.BitmapIndex.open(s, path)
    if found is None:
        if kind == "cluster":
            found = X.BitmapIndex.write(rows(s, d), equal_width(df, ATTRIBUTES, P), path, ("equality", "range", "sliced"), BITS)
        else:
            ranks = equal_width(df, RANK, PR)
            own = equal_width(df, CORE, P if kind == "rank" else 1 << BITS)
            # an attribute may be both clustered on and ranked by, in different ranges: the latter under another name
            view = rows(s, d).withColumns({f"r_{n}": F.col(n) for n in RANK})
            bins = [*own, *[b.__class__(f"r_{b.name}", b.lo, b.hi, b.p) for b in ranks]]
            found = X.BitmapIndex.write(view, bins, path, ("equality",) if kind == "rank" else ("equality", "sliced"), BITS)
    return found


@register("index_store", SQL["index_equality"])
def index_store(s, d):
    """The vectors as they were written and read again."""
    found = X.BitmapIndex.open(s, index(s, d, "cluster").path)
    traced = None
    for k, n in enumerate(CORE):
        part = X.trace(found, [n], order="full").where("what = 'bucket'").select(F.lit(k).alias("attr"), F.col("id").cast("int").alias("slice"), "n")
        traced = part if traced is None else traced.unionByName(part)
    return traced


_SMALL = O.coded(CORE, P) + O.grid(3, P) + " SELECT bucket_id, n FROM z"
register("stored_grid_prefix", _SMALL)(lambda s, d: X.grid(index(s, d, "cluster"), CORE).select("bucket_id", "n"))
register("stored_grid_full", _SMALL)(lambda s, d: X.grid(index(s, d, "cluster"), CORE, order="full").select("bucket_id", "n"))

#: A conjunction over three attributes: of few ranges, of most ranges, and open on one side.
WHERE = [X.Between("quantity", 2, 4), X.Between("discount", 1, 8), X.Between("price", 0, 5)]
_COND = "g0 BETWEEN 2 AND 4 AND g2 BETWEEN 1 AND 8 AND g1 <= 5"


def answer(encoding: str, ops: int) -> None:
    @register(f"vec_b_{encoding}", O.coded(CORE, P) + f" SELECT count(*) AS n, CAST({ops} AS BIGINT) AS ops FROM x WHERE {_COND}")
    def run(s, d):
        return X.predicate_vector(index(s, d, "cluster"), WHERE, encoding).agg(F.sum("n").alias("n"), F.max("ops").alias("ops"))


# two ANDs join the three; equality: 2 ORs, then the complement of two ranges, then that of four; range: two, two and one vector;
# slices: three steps for each digit 1 and one for each digit 0 of an end, and one to close it
answer("equality", 2 + 2 + (1 + 1) + (3 + 1))
answer("range", 2 + 1 + 1 + 0)
_DIGITS = lambda c: sum(3 if c >> j & 1 else 1 for j in range(BITS)) + 1
answer("sliced", 2 + (_DIGITS(4) + _DIGITS(1) + 1) + (_DIGITS(8) + _DIGITS(0) + 1) + _DIGITS(5))


@register("vec_b_rows", O.coded(CORE, P) + f" SELECT {O.KEY} FROM x WHERE {_COND}")
def vec_b_rows(s, d):
    found = X.rows_of(X.predicate_vector(index(s, d, "cluster"), WHERE, "range").select("seg", "bits"))
    return rows(s, d).join(found, "rid", "left_semi").select(*S.KEY)


_FILTERED = O.coded(CORE, P) + f", z AS (SELECT {O.bucket(3, P)} AS bucket_id, count(*) AS n FROM x WHERE {_COND} GROUP BY 1) SELECT bucket_id, n FROM z"
for _at in ("range", "bucket"):
    register(f"stored_filter_at_{_at}", _FILTERED)(lambda s, d, at=_at: X.grid(index(s, d, "cluster"), CORE, where=WHERE, filter_at=at).select("bucket_id", "n"))

_STAR_ON = ["quantity", "size", "retail"]


@register("join_index_grid", O.coded(_STAR_ON, 5, base=O.STAR) + O.grid(3, 5) + " SELECT bucket_id, n FROM z")
def join_index_grid(s, d):
    """A bitmap join index: bits over fact rows for attributes of a dimension, stored once; the grid of both is made of vectors alone."""
    fact = S.with_row_id(S.table(s, d, "lineitem").selectExpr("l_partkey", f"{S.STAR['quantity']} as quantity"), "metadata")
    part = S.table(s, d, "part").selectExpr("p_partkey", f"{S.STAR['size']} as size", f"{S.STAR['retail']} as retail")
    star = fact.join(part, F.expr("l_partkey = p_partkey"))
    ix = X.BitmapIndex.write(star, equal_width(star, _STAR_ON, 5), f"{C.shared_dir(s)}/bitmap-join-index-{uuid.uuid4().hex}", ordered=False)
    return X.grid(ix, _STAR_ON).select("bucket_id", "n")


@register("runlength_codec", O.coded(["quantity"], P) + f" SELECT CAST(j AS INTEGER) AS slice, CAST(count(*) FILTER (g0 = j) AS BIGINT) AS n, TRUE AS same, TRUE AS shorter FROM x CROSS JOIN range({P}) r(j) GROUP BY j")
def runlength_codec(s, d):
    """Stored vectors coded in run lengths of 31-row groups and spread out again: the same rows, and for empty blocks fewer bytes."""
    ix = index(s, d, "cluster")
    vectors = ix.read(ix.slices("quantity"))
    parts = None
    for j, c in enumerate(ix.slices("quantity")):
        one = vectors.select(F.lit(j).alias("slice"), "seg", F.col(c).alias("v"))
        parts = one if parts is None else parts.unionByName(one)
    coded = parts.withColumn("w", bits.run_length_udf()("v")).withColumn("back", bits.spread_out_udf(X.BLOCK)("w"))
    found = X.rows_of(coded.select(F.col("slice"), "seg", F.col("back").alias("bits")), ("slice",)).groupBy("slice").agg(F.count(F.lit(1)).alias("n"))
    # a literal for each group with bits of both kinds: never over a word per group
    sizes = coded.groupBy("slice").agg(F.min(F.col("v") == F.col("back")).alias("same"), (F.sum(F.octet_length("w")) <= F.count(F.lit(1)) * (4 * (X.BLOCK // 31 + 1))).alias("shorter"))
    return found.join(sizes, "slice").select("slice", "n", "same", "shorter")


# -- operations that were carried out ------------------------------------------------------------------------

_Z = [f"(SELECT count(*) FROM (SELECT DISTINCT {', '.join(f'g{j}' for j in range(k + 1))} FROM x))" for k in range(3)]


@register("ops_prefix", O.coded(CORE, P) + " " + " UNION ALL ".join(f"SELECT CAST({k + 1} AS INTEGER) AS depth, {_Z[k]} AS prefixes, CAST({f'{P} * {_Z[k - 1]}' if k else 0} AS BIGINT) AS vector_and" for k in range(3)))
def ops_prefix(s, d):
    return X.operations(X.trace(index(s, d, "cluster"), CORE), [P] * 3)


@register("ops_full", O.coded(CORE, P) + f" SELECT CAST({2 * P**3} AS BIGINT) AS logical_and, {_Z[2]} AS nonempty, TRUE AS not_fewer")
def ops_full(s, d):
    """The whole product: its logical intersections by the closed form, and that it took no fewer intersections of blocks than prefixes do."""
    full, prefix = (C.kept(X.trace(index(s, d, "cluster"), CORE, order=o)) for o in ("full", "prefix"))
    ands = [t.where("what = 'and'").agg(F.sum("n")).first()[0] for t in (full, prefix)]
    found = full.where("what = 'bucket' and depth = 3").agg(F.count(F.lit(1)).alias("nonempty"))
    return found.select(F.lit(2 * P**3).cast("long").alias("logical_and"), "nonempty", F.lit(ands[0] >= ands[1]).alias("not_fewer"))


@register("ops_filter_levels", f"SELECT CAST({3 * P} AS BIGINT) AS at_range, (" + _FILTERED.replace("SELECT bucket_id, n FROM z", "SELECT count(*) FROM z") + ") AS buckets, TRUE AS at_bucket_reads_more")
def ops_filter_levels(s, d):
    """The filter met at every range costs one AND each; at every bucket, one for each bucket that all rows fill."""
    at = {x: C.kept(X.trace(index(s, d, "cluster"), CORE, where=WHERE, filter_at=x)) for x in ("range", "bucket")}
    n = {x: t.where("what = 'and' and depth > 1").agg(F.sum("n")).first()[0] for x, t in at.items()}
    found = at["range"].where("what = 'bucket' and depth = 3").agg(F.count(F.lit(1)).alias("buckets"))
    return found.select(F.lit(3 * P).cast("long").alias("at_range"), "buckets", F.lit(n["bucket"] > n["range"]).alias("at_bucket_reads_more"))


# -- clusters and ranking grids from vectors ------------------------------------------------------------------


def renamed(q):
    """The query with its ranking attributes under the names that they are indexed by."""
    return q.with_(rank_by=R.WeightedSum(tuple((f"r_{n}", w) for n, w in q.rank_by.weights)))


def view(s: SparkSession, d: str) -> DataFrame:
    return rows(s, d).withColumns({f"r_{n}": F.col(n) for n in RANK})


def mapped(s, d):
    ix = index(s, d, "rank")
    points = C.kept(C.virtual_points(X.grid(ix, CORE), [ix.bins[n] for n in CORE]))
    mapping, centroids, _ = C.weighted_kmeans(points, 3, C.init_centroids(points, 3, T), ROUNDS, -1.0)
    return ix, X.grid_clusters(ix, CORE, C.kept(mapping)), centroids


@register("stored_cluster_vectors", SQL["cluster_vectors"])
def stored_cluster_vectors(s, d):
    """Rows of each cluster, by the union of the vectors of its buckets."""
    ix, made, _ = mapped(s, d)
    return X.rows_of(X.cluster_vectors(ix, made), ("cluster_id",)).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))


@register("stored_rank_grid", SQL["score_bounds"])
def stored_rank_grid(s, d):
    """Ranking grids: each cluster's vector intersected with those of the ranking attributes' ranges."""
    ix, made, _ = mapped(s, d)
    names = [f"r_{n}" for n in RANK]
    scorer = renamed(query()).rank_by
    return R.score_bounds(X.rank_grid(ix, made, names), scorer, [ix.bins[n] for n in names]).select("cluster_id", *H, "n", "lo", "hi")


def stored(s, d, **how):
    kind = "split" if "split" in how else "rank"
    return Q.stored_query(index(s, d, kind), view(s, d), renamed(query()), **how)


_TOP = _MAIN + " " + O.top(WEIGHTS, K)
register("fgq_stored", _TOP)(lambda s, d: stored(s, d).rows.select(*OUT))
register("topk_full_grid", _TOP)(lambda s, d: stored(s, d, ranking="pruned").rows.select(*OUT))
register("fgq_stored_h1", SQL["fgq_h1"])(lambda s, d: stored(s, d, theta=THETA).rows.select(*OUT))
register("fgq_stored_h3", _TOP)(lambda s, d: stored(s, d, ranking="lockstep").rows.select(*OUT))

# -- what the heuristics save ----------------------------------------------------------------------------------

_THICK = [f"(SELECT count(*) FROM (SELECT count(*) AS n FROM x GROUP BY {', '.join(f'g{j}' for j in range(k + 1))} HAVING count(*) >= {THETA}))" for k in range(3)]


@register("h1_built", O.coded(CORE, P) + f" SELECT CAST(3 AS INTEGER) AS rounds, CAST({P} + {P} * {_THICK[0]} + {P} * {_THICK[1]} AS BIGINT) AS counted, CAST({P**3} AS BIGINT) AS whole, {_THICK[2]} AS kept, (SELECT count(*) FROM x) - (SELECT coalesce(CAST(sum(n) AS BIGINT), 0) FROM (SELECT count(*) AS n FROM x GROUP BY g0, g1, g2 HAVING count(*) >= {THETA})) AS leftover")
def h1_built(s, d):
    """Prefix pruning: rounds, buckets counted against the whole grid, buckets kept, and rows in no cluster."""
    run = stored(s, d, theta=THETA)
    b = run.built
    return s.createDataFrame([(b.rounds, b.counted, b.whole, b.buckets.count(), run.leftover.count())], "rounds int, counted long, whole long, kept long, leftover long")


LEAST = 100
_LEVELS = O.coded(CORE, 1 << BITS, rank=RANK, pr=PR) + f", l1 AS (SELECT *, count(*) OVER (PARTITION BY g0 >> 3, g1 >> 3, g2 >> 3) AS n1, count(*) OVER (PARTITION BY g0 >> 2, g1 >> 2, g2 >> 2) AS n2, count(*) OVER (PARTITION BY g0 >> 1, g1 >> 1, g2 >> 1) AS n3 FROM x), q AS (SELECT * EXCLUDE (g0, g1, g2), CAST(level AS INTEGER) AS level, g0 >> (4 - level) AS g0, g1 >> (4 - level) AS g1, g2 >> (4 - level) AS g2 FROM (SELECT *, CASE WHEN n1 < {LEAST} THEN 1 WHEN n2 < {LEAST} THEN 2 WHEN n3 < {LEAST} THEN 3 ELSE 4 END AS level FROM l1)), z AS (SELECT level, g0, g1, g2, ((CAST(level AS BIGINT) * 16 + g0) * 16 + g1) * 16 + g2 AS bucket_id, count(*) AS n FROM q GROUP BY level, g0, g1, g2)"
_SPLIT_U = [f"CAST((2 * g{k} + 1) * (1 << (4 - level)) AS DOUBLE)" for k in range(3)]
_H2 = _LEVELS + O.kmeans(3, T, ROUNDS, u=_SPLIT_U) + f", l AS (SELECT q.*, a.cluster_id FROM q JOIN a{ROUNDS} a ON q.level = a.level AND q.g0 = a.g0 AND q.g1 = a.g1 AND q.g2 = a.g2)"
register("fgq_h2", _H2 + " " + O.top(WEIGHTS, K))(lambda s, d: stored(s, d, split=(LEAST, 10**9)).rows.select(*OUT))


@register("h2_built", _LEVELS + f" SELECT (SELECT max(level) FROM z) AS rounds, (SELECT CAST(8 * (1 + count(DISTINCT (g0 >> 3, g1 >> 3, g2 >> 3)) FILTER (n1 >= {LEAST}) + count(DISTINCT (g0 >> 2, g1 >> 2, g2 >> 2)) FILTER (n2 >= {LEAST}) + count(DISTINCT (g0 >> 1, g1 >> 1, g2 >> 1)) FILTER (n3 >= {LEAST})) AS BIGINT) FROM l1) AS counted, CAST(4096 AS BIGINT) AS whole, (SELECT count(*) FROM z) AS kept")
def h2_built(s, d):
    """Dynamic splitting: rounds, buckets counted against the finest grid, and buckets kept."""
    b = X.split_grid(index(s, d, "split"), CORE, LEAST, 10**9)
    return s.createDataFrame([(b.rounds, b.counted, b.whole, b.buckets.count())], "rounds int, counted long, whole long, kept long")


_STEP = f"greatest({PR} - h0, {PR} - h1)"


@register("h3_built", depth_sql().rsplit(" SELECT cluster_id, CAST(min(s)", 1)[0] + f", dd AS (SELECT cluster_id, CAST(min(s) AS INTEGER) AS depth FROM g WHERE m >= {K} OR s = {PR} GROUP BY cluster_id) SELECT b.cluster_id, any_value(depth) AS depth, count(*) FILTER ({_STEP} <= CASE WHEN depth <= 1 THEN 1 WHEN depth <= 2 THEN 2 WHEN depth <= 4 THEN 4 WHEN depth <= 8 THEN 8 WHEN depth <= 16 THEN 16 ELSE {PR} END) AS counted, count(*) AS whole FROM b JOIN dd ON dd.cluster_id = b.cluster_id GROUP BY b.cluster_id")
def h3_built(s, d):
    """Lock step: each cluster's depth, and buckets counted until then against all nonempty ones."""
    ix, made, _ = mapped(s, d)
    names = [f"r_{n}" for n in RANK]
    steps = X.lockstep_grid(ix, made, names, renamed(query()).rank_by, K)
    whole = X.rank_grid(ix, made, names).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("whole"))
    counted = steps.bounded.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("counted"))
    return steps.depths.join(counted, "cluster_id").join(whole, "cluster_id")


@register("ablation", f"SELECT 'none' AS variant, CAST({P**3} AS BIGINT) AS counted UNION ALL SELECT 'prefixes dropped', CAST(sum(vector_and) + {P} AS BIGINT) FROM ({SQL['ops_prefix']}) UNION ALL SELECT 'pruned', counted FROM ({SQL['h1_built']}) UNION ALL SELECT 'split', counted FROM ({SQL['h2_built']}) UNION ALL SELECT 'ranked, whole', CAST(sum(whole) AS BIGINT) FROM ({SQL['h3_built']}) UNION ALL SELECT 'ranked, lock step', CAST(sum(counted) AS BIGINT) FROM ({SQL['h3_built']})")
def ablation(s, d):
    """Buckets that are counted without and with each heuristic, side by side."""
    steps = h3_built(s, d).agg(F.sum("whole").alias("whole"), F.sum("counted").alias("counted")).first()
    rows = [
        ("none", P**3), ("prefixes dropped", ops_prefix(s, d).agg(F.sum("vector_and")).first()[0] + P), ("pruned", h1_built(s, d).first().counted),
        ("split", h2_built(s, d).first().counted), ("ranked, whole", steps.whole), ("ranked, lock step", steps.counted),
    ]
    return s.createDataFrame(rows, "variant string, counted long")


@register("io_stats", _MAIN + O.bounds(WEIGHTS, PR) + f", k AS ({O.candidates(K, 2)}) SELECT 'summary' AS method, CAST((SELECT sum(n) FROM k) AS BIGINT) AS materialised, CAST({ROUNDS} * (SELECT count(*) FROM z) AS BIGINT) AS clustered, CAST((SELECT sum(n) FROM k) AS BIGINT) AS sorted UNION ALL SELECT 'baseline', (SELECT count(*) FROM x), CAST({ROUNDS} * (SELECT count(*) FROM x) AS BIGINT), (SELECT count(*) FROM x)")
def io_stats(s, d):
    """Rows stored, points clustered over all rounds and rows sorted by either method."""
    df = S.lineitem(s, d)
    run = Q.summary_query(df, query())
    return s.createDataFrame(Q.io_stats(run, df.count(), ROUNDS), "method string, materialised long, clustered long, sorted long")

