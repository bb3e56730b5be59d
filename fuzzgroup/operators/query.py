"""Whole queries: the summary method, the straightforward baseline and its variants, and other semantics."""

from __future__ import annotations

from dataclasses import dataclass, field

import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.binning import Bins, bucket_id, default_ranges, domains, equal_width, with_codes
from .cluster import (Centroids, assign_rows, discard, init_centroids, kept, local_kmeans, nearest, row_points, small_points, stored_points, virtual_points, weighted_kmeans)
from .grid import codes, grid_bitmap, grid_pruned, grid_scan, leftovers
from .measures import Timer, run_all
from .rank import (candidate_buckets, fetch_and_rank, lockstep, lockstep_candidates, rank_grid, score_bounds, sorted_rows, top_rows)


@dataclass
class Run:
    """A result with what it took."""

    rows: DataFrame
    assigned: DataFrame | None = None
    mapping: DataFrame | None = None
    centroids: Centroids = field(default_factory=list)
    bins: list[Bins] = field(default_factory=list)
    rank_bins: list[Bins] = field(default_factory=list)
    bounded: DataFrame | None = None
    candidates: DataFrame | None = None
    rounds: int = 0
    timer: Timer = field(default_factory=Timer)
    built: object = None
    steps: object = None
    leftover: DataFrame | None = None


@dataclass
class Grid:
    """What the grid of the same rows over the same ranges has in common for queries that differ in what comes after it, and the seconds that it
    took: the qualifying rows, the domains and the points."""

    rows: DataFrame | None = None
    domains: dict | None = None
    points: DataFrame | None = None
    few: bool = False
    seconds: float = 0.0


def qualifying(df: DataFrame, q) -> DataFrame:
    cond = q.filter()
    return df if cond is None else df.where(cond)


def cluster_grid(df: DataFrame, q, bins: list[Bins], layout: str = "code", theta: int = 0, prune_last: bool = True, made: Grid | None = None) -> tuple[DataFrame, DataFrame, Centroids, int, Timer]:
    """(rows with codes and cluster, mapping, centroids, rounds, timer) of qualifying rows, clustered by their grid; made: that grid, if it is
    built already, or what to keep it in."""
    timer, m = Timer(), len(bins)
    with timer.stage("grid_build"):
        if made is not None and made.points is not None:
            points, few = made.points, made.few
        elif layout == "word":
            from .index import build_index

            index = build_index(df.withColumn("rid", F.monotonically_increasing_id()), bins)
            counts = grid_bitmap(index, bins)
            from ..functions.binning import bucket_codes

            grid = counts.withColumns({c: x for c, x in zip(codes(m), bucket_codes(F.col("bucket_id"), [b.p for b in bins]))})
        else:
            grid = grid_pruned(df, bins, theta, prune_last) if theta > 1 else grid_scan(df, bins)
        if made is None or made.points is None:
            points, few = small_points(virtual_points(grid, bins))
            if made is not None:
                made.points, made.few = points, few
    with timer.stage("grid_clustering"):
        mapping, centroids, rounds = clustered_points(points, m, q, few)
    rows = assign_rows(with_codes(df, bins), mapping, m, 0 if few else None)
    if theta > 1 and centroids:  # with no bucket kept there is no cluster to send rows to
        rest = leftovers(df, bins, mapping)
        span = {f"u{k}": (F.col(b.name) - F.lit(b.lo)) * (2.0 * b.p / max(1, b.hi - b.lo)) for k, b in enumerate(bins)}
        rest = rest.withColumns(span).withColumn("cluster_id", nearest(centroids, m, q.distance)["id"]).drop(*span)
        rows = rows.unionByName(rest.select(*rows.columns))
    return rows, mapping, centroids, rounds, timer


def clustered_points(points: DataFrame, m: int, q, few: bool) -> tuple[DataFrame, Centroids, int]:
    """(points with cluster, centroids, rounds): on the driver if there are few points, otherwise round by round over the cluster."""
    start = init_centroids(points, m, q.into, q.init, q.seed)
    if few and q.distance == "l2":
        return local_kmeans(points, m, start, q.max_iter, q.tol)
    mapping, centroids, rounds = weighted_kmeans(points, m, start, q.max_iter, q.tol, q.distance)
    return kept(mapping), centroids, rounds


def summary_query(df: DataFrame, q, layout: str = "code", theta: int = 0, ranking: str = "pruned", strict: bool | None = None, grid: Grid | None = None) -> Run:
    """The summary method: filter, grid, clustering of virtual points, ranking grids per cluster, pruned top k.

    layout: code (range numbers on rows) or word (bitmap intersection); theta: prune thin buckets, whose rows are
    sent to the nearest centroid afterwards; ranking: pruned, lockstep, full (all rows are ranked). All domains come from one pass;
    rows of joins are stored once, as what follows reads them again. grid: what an earlier query that differs in nothing the grid depends on has
    left, or an empty one to leave it in; its seconds are those of the one time it was built.
    """
    on, timer, grid = list(q.cluster_on), Timer(), grid or Grid()
    before = grid.seconds if grid.points is not None else None
    with timer.stage("grid_build"):
        if grid.rows is None:
            rows = qualifying(df, q)
            grid.rows = kept(rows) if " Join " in rows._jdf.queryExecution().analyzed().toString() else rows
            grid.domains = domains(grid.rows, list(dict.fromkeys([*on, *q.rank_by.names])))
        rows, found = grid.rows, grid.domains
    made = lambda names, p: [Bins(c, *found[c], p) for c in names]
    bins = made(on, q.ranges or default_ranges(len(on)))
    labelled, mapping, centroids, rounds, spent = cluster_grid(rows, q, bins, layout, theta, made=grid)
    for name, s in spent.seconds.items():
        timer.seconds[name] = timer.seconds.get(name, 0) + s
    timer.seconds["grid_build"] = grid.seconds = timer.seconds["grid_build"] if before is None else before
    out = Run(labelled, labelled, mapping, centroids, bins, rounds=rounds, timer=timer)
    with timer.stage("grid_ranking"):
        strict = q.rank_by.strict if strict is None else strict
        if ranking == "full":
            out.rows = top_rows(labelled.withColumn("score", q.rank_by.score()), q.limit, q.key, q.ties)
        else:
            rank_bins = made(q.rank_by.names, q.rank_ranges)
            bounded = kept(score_bounds(rank_grid(labelled, rank_bins), q.rank_by, rank_bins))
            safe = strict and q.ties != "rank"
            if ranking == "lockstep":
                depths = lockstep(bounded, q.rank_by, rank_bins, q.limit, safe)
                cand = lockstep_candidates(bounded, depths, q.rank_by, q.rank_ranges, q.limit, strict=safe)
            else:
                cand = candidate_buckets(bounded, q.limit, safe)
            out.rank_bins, out.bounded, out.candidates = rank_bins, bounded, cand
            out.rows = fetch_and_rank(labelled, cand, rank_bins, q.rank_by, q.limit, q.key, q.ties, of=bounded.count())
    return out


def tuple_kmeans(df: DataFrame, q, bins: list[Bins], start: Centroids | None = None) -> tuple[DataFrame, Centroids, int]:
    """(rows with cluster, centroids, rounds) of k-means over the rows themselves, each a point of weight 1."""
    points = row_points(df, bins)
    m = len(bins)
    if start is None:
        start = init_centroids(points.withColumn("_k", F.xxhash64(*q.key)), m, q.into, q.init, q.seed, "_k")
    stored = stored_points(points, m) if q.distance == "l2" and start and q.max_iter else None
    labelled, centroids, rounds = weighted_kmeans(points, m, start, q.max_iter, q.tol, q.distance, stored)
    discard(stored)
    return labelled, centroids, rounds


def scaled_start(centroids: Centroids, bins: list[Bins], steps: int = 10_000) -> Centroids:
    """Starting points given in half widths of ranges, as places of rows."""
    return [tuple(x * steps / (2 * b.p) for x, b in zip(c, bins)) for c in centroids]


def baseline_query(df: DataFrame, q, start: Centroids | None = None, full_sort: bool = True, done: Run | None = None, stored: bool = False) -> Run:
    """The straightforward method: store the qualifying rows, cluster them all, sort every cluster, cut.

    full_sort: no cut before the sort, as a sort that knows nothing of k; otherwise Spark's and our own early cuts. done: an earlier
    run whose clusters these are too, with the seconds that they took; only the sort is left. stored: all rows of df qualify and are a stored
    table, which is read and not stored again; they are sorted at once, by sorted_rows().
    """
    if done is not None:
        timer, bins, labelled, centroids, rounds = Timer(done.timer.seconds), done.bins, done.assigned, done.centroids, done.rounds
    else:
        timer = Timer()
        with timer.stage("table_scan"):
            rows = df if stored else qualifying(df, q).persist(StorageLevel.MEMORY_AND_DISK)
            run_all(rows)
        bins = equal_width(rows, list(q.cluster_on), q.ranges or default_ranges(len(q.cluster_on)))
        with timer.stage("row_clustering"):
            labelled, centroids, rounds = tuple_kmeans(rows, q, bins, start)
            labelled = kept(labelled.drop("n", *[f"u{k}" for k in range(len(bins))]))
        if not stored:
            rows.unpersist()
    with timer.stage("sort"):
        scored = labelled.withColumn("score", q.rank_by.score())
        if full_sort and stored:
            out = sorted_rows(labelled, q.rank_by, q.limit, q.key, q.ties)
        elif full_sort:
            order = Window.partitionBy("cluster_id").orderBy(F.col("score").desc(), *([] if q.ties == "rank" else q.key))
            ranked = scored.withColumn("rank_in_cluster", (F.rank() if q.ties == "rank" else F.row_number()).over(order))
            # A second column over the same window keeps the planner from cutting before the sort.
            out = ranked.withColumn("_n", F.count(F.lit(1)).over(order)).where((F.col("rank_in_cluster") <= q.limit) & (F.col("_n") >= 0)).drop("_n")
        else:
            out = top_rows(scored, q.limit, q.key, q.ties)
    return Run(out, labelled, None, centroids, bins, rounds=rounds, timer=timer)


def blackbox_query(df: DataFrame, q, start: Centroids | None = None, name: str = "fuzz_cluster_of") -> DataFrame:
    """Clustering as an opaque partition expression of a ranking window, as a user could write it on top of SQL:
    RANK() OVER (PARTITION BY f(a, b, ..) ORDER BY score DESC), where the planner knows nothing of f.

    f is a vectorised function that looks for the nearest centroid; the rows were clustered beforehand, all of them.
    """
    import numpy as np

    rows = qualifying(df, q)
    bins = equal_width(rows, list(q.cluster_on), q.ranges or default_ranges(len(q.cluster_on)))
    _, centroids, _ = tuple_kmeans(rows, q, bins, start)
    spans = [(int(b.lo), max(1, int(b.hi - b.lo))) for b in bins]

    def label(*cols: pd.Series) -> pd.Series:
        u = [(c.to_numpy(np.int64) - lo) * 10_000 // width for c, (lo, width) in zip(cols, spans)]
        far = []
        for c in centroids:
            d = (u[0] - c[0]) * (u[0] - c[0])
            for k in range(1, len(u)):
                d = d + (u[k] - c[k]) * (u[k] - c[k])
            far.append(d)
        return pd.Series(np.argmin(np.stack(far), axis=0).astype(np.int32))

    spark = df.sparkSession
    spark.udf.register(name, F.pandas_udf(label, "int"))
    known = rows.where(" AND ".join(f"{b.name} IS NOT NULL" for b in bins)).withColumn("score", q.rank_by.score())
    call = f"{name}({', '.join(q.cluster_on)})"
    ranked = known.selectExpr("*", f"{call} as cluster_id", f"rank() over (partition by {call} order by score desc) as rank_in_cluster")
    return ranked.where(F.col("rank_in_cluster") <= q.limit)


def glued_query(df: DataFrame, q, start: Centroids | None = None) -> DataFrame:
    """A cluster-only query and a rank-only query, each over all rows and stored, put together afterwards by key."""
    rows = qualifying(df, q)
    bins = equal_width(rows, list(q.cluster_on), q.ranges or default_ranges(len(q.cluster_on)))
    clusters = kept(tuple_kmeans(rows, q, bins, start)[0].select(*q.key, "cluster_id"))
    ranked = kept(rows.select(*q.key, q.rank_by.score().alias("score")))
    both = clusters.join(ranked, [*q.key])
    order = Window.partitionBy("cluster_id").orderBy(F.col("score").desc(), *([] if q.ties == "rank" else q.key))
    return both.withColumn("rank_in_cluster", (F.rank() if q.ties == "rank" else F.row_number()).over(order)).where(F.col("rank_in_cluster") <= q.limit)


def stored_query(index, rows: DataFrame, q, where=None, theta: int = 0, split: tuple[int, int] | None = None, ranking: str = "pruned") -> Run:
    """The summary method from a stored bitmap index: the filter, the grid, the clusters' vectors and the ranking grids are made of vectors;
    rows (with rid) are read only for the winners' buckets and for what pruning has left over.

    where: ranges of indexed attributes that rows must lie in; theta: thin prefixes are never extended, and rows in no cluster are
    sent to the nearest centroid; split: (rows, buckets) of dynamic splitting, from bit slices; ranking: pruned or lockstep.
    """
    from . import stored as X

    names, m, timer, strict = list(q.cluster_on), len(q.cluster_on), Timer(), q.rank_by.strict and q.ties != "rank"
    with timer.stage("grid_build"):
        if split:
            built = X.split_grid(index, names, *split)
            bits = index.bits
            points = built.buckets.withColumns({f"u{k}": (F.col(f"g{k}") * 2 + 1) * F.pow(F.lit(2.0), bits - F.col("level")) for k in range(m)})
            points = points.withColumn("bucket_id", bucket_id([F.col("level"), *[F.col(f"g{k}") for k in range(m)]], [bits + 1, *[1 << bits] * m]))
        elif theta > 1:
            built = X.pruned_grid(index, names, theta)
            points = virtual_points(built.buckets, [index.bins[n] for n in names])
        else:
            built = None
            points = virtual_points(X.grid(index, names, where=where), [index.bins[n] for n in names])
        points, few = small_points(points)
    with timer.stage("grid_clustering"):
        mapping, centroids, rounds = clustered_points(points, m, q, few)
    made = X.split_clusters(index, names, mapping, where) if split else X.grid_clusters(index, names, mapping, where)
    out = Run(rows, None, mapping, centroids, [index.bins[n] for n in names], rounds=rounds, timer=timer, built=built)
    with timer.stage("grid_ranking"):
        rank, rank_bins = q.rank_by.names, [index.bins[n] for n in q.rank_by.names]
        if ranking == "lockstep":
            out.steps = X.lockstep_grid(index, made, rank, q.rank_by, q.limit, strict)
            cand = lockstep_candidates(out.steps.bounded.drop("need"), out.steps.depths, q.rank_by, rank_bins[0].p, q.limit, strict=strict)
            out.bounded = out.steps.bounded.drop("need")
        else:
            out.bounded = kept(score_bounds(X.rank_grid(index, made, rank), q.rank_by, rank_bins))
            cand = candidate_buckets(out.bounded, q.limit, strict)
        out.rank_bins, out.candidates = rank_bins, kept(cand)
        found = X.candidate_rows(index, made, rank, out.candidates)
        fetched = rows.join(F.broadcast(found) if out.candidates.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0] <= 1_000_000 else found, "rid")
        if theta > 1:
            rest = out.leftover = rows.join(X.rows_of(X.left_over(index, made)), "rid")
        if theta > 1 and centroids:
            span = {f"u{k}": (F.col(b.name) - F.lit(b.lo)) * (2.0 * b.p / max(1, b.hi - b.lo)) for k, b in enumerate(out.bins)}
            rest = rest.where(" AND ".join(f"{b.name} IS NOT NULL" for b in out.bins)).withColumns(span).withColumn("cluster_id", nearest(centroids, m, q.distance)["id"]).drop(*span)
            out.leftover = rest
            fetched = fetched.unionByName(rest.select(*fetched.columns))
        out.rows = top_rows(fetched.withColumn("score", q.rank_by.score()), q.limit, q.key, q.ties)
    return out


def io_stats(run: Run, base_rows: int, base_rounds: int) -> list[tuple[str, int, int, int]]:
    """(method, rows materialised, points clustered over all rounds, rows sorted) of a summary run and of the straightforward method over as
    many qualifying rows."""
    points = run.mapping.count()
    sorted_ = run.candidates.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    return [("summary", sorted_, points * run.rounds, sorted_), ("baseline", base_rows, base_rows * base_rounds, base_rows)]


def rank_then_cluster(df: DataFrame, q) -> DataFrame:
    """The q.limit best rows overall, split into clusters among themselves."""
    best = kept(top_k(qualifying(df, q), q.rank_by, q.limit, q.key))
    bins = equal_width(best, list(q.cluster_on), q.ranges or default_ranges(len(q.cluster_on)))
    return cluster_grid(best, q, bins)[0].drop(*codes(len(bins)))


def cluster_and_global_rank(df: DataFrame, q) -> DataFrame:
    """All rows clustered; of these the ones among the q.limit best overall: one ranking grid over all rows prunes what cannot be
    among them, and only the rest is read and sorted."""
    rows = qualifying(df, q)
    bins = equal_width(rows, list(q.cluster_on), q.ranges or default_ranges(len(q.cluster_on)))
    labelled = cluster_grid(rows, q, bins)[0]
    rank_bins = equal_width(rows, q.rank_by.names, q.rank_ranges)
    one = labelled.withColumnRenamed("cluster_id", "_cluster").withColumn("cluster_id", F.lit(0))
    bounded = kept(score_bounds(rank_grid(one, rank_bins), q.rank_by, rank_bins))
    best = fetch_and_rank(one, candidate_buckets(bounded, q.limit, False), rank_bins, q.rank_by, q.limit, q.key)
    return best.drop("cluster_id", "rank_in_cluster", *codes(len(bins)), *codes(len(rank_bins), "h")).withColumnRenamed("_cluster", "cluster_id")


def rank_clusters(labelled: DataFrame, order: dict[str, str]) -> DataFrame:
    """Clusters with aggregates, name: SQL expression, in descending order of the first."""
    return labelled.groupBy("cluster_id").agg(*[F.expr(e).alias(n) for n, e in order.items()]).orderBy(F.col(next(iter(order))).desc(), "cluster_id")


def cluster_into(df: DataFrame, q) -> DataFrame:
    """Every qualifying row with its cluster, no ranking."""
    rows = qualifying(df, q)
    bins = equal_width(rows, list(q.cluster_on), q.ranges or default_ranges(len(q.cluster_on)))
    return cluster_grid(rows, q, bins)[0].drop(*codes(len(bins)))


def top_k(df: DataFrame, scorer, k: int, key: tuple[str, ...]) -> DataFrame:
    return df.withColumn("score", scorer.score()).orderBy(F.col("score").desc(), *key).limit(k)


def crisp_group(df: DataFrame, keys: list[str], agg: dict[str, str], order: str | None = None, limit: int | None = None) -> DataFrame:
    """Groups of equal keys with aggregates (name: SQL expression), in descending order of one of them, ties by key; at most `limit` of them."""
    out = df.groupBy(*keys).agg(*[F.expr(e).alias(n) for n, e in agg.items()])
    if order:
        out = out.orderBy(F.col(order).desc(), *keys)
    return out if limit is None else out.limit(limit)


def run_query(df: DataFrame, q, method: str = "summary") -> DataFrame:
    """The rows that a query asks for, by method summary or baseline."""
    if q.semantics == "rank_then_cluster":
        return rank_then_cluster(df, q)
    if q.semantics == "cluster_and_global_rank":
        return cluster_and_global_rank(df, q)
    return (summary_query(df, q) if method == "summary" else baseline_query(df, q)).rows
