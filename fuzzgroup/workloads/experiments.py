"""Experiments over the given tables: each sweep varies one parameter and reports times, counts and agreement.

Every row of a report is one setting of one data set: seconds of the six stages (grid build, grid clustering, grid
ranking against table scan, row clustering, sort), their totals and ratio, operations on vectors, nonempty buckets,
share of rows that ranking had to fetch, depth of the lock step, closeness of the grid's clusters to the rows' own and
that of row runs to each other.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.binning import Bins, bucket_id, equal_width, with_codes
from ..operators import cluster as C
from ..operators import grid as G
from ..operators import measures as M
from ..operators import query as Q
from ..operators import rank as R
from ..plans.spec import FuzzyGroupQuery
from ..sources import tables as S

#: Values of the sweeps.
P, C_, T, K, RR, PR, COPIES, RUNS = (5, 10, 20, 30, 40), (2, 3, 4, 6, 8, 10), (2, 4, 6, 8, 10, 20, 50, 100), (1, 5, 10, 50, 100), (1, 2, 3, 4, 5), (10, 20), (1, 5, 10, 50), 5
ON = ["quantity", "price", "discount", "tax", "size", "retail", "total", "order_day", "s_bal", "c_bal"]
RANK = ["total", "c_bal", "s_bal", "ship_day", "retail"]
SCHEMA = "experiment string, data string, rows long, c int, p int, t int, k int, r int, pr int, grid_build double, grid_clustering double, grid_ranking double, table_scan double, row_clustering double, sort double, summary_total double, baseline_total double, ratio double, prefix_and long, nonempty long, kept_share double, depth int, closeness double, self_closeness double"


def data(spark: SparkSession, d: str, kind: str, names: list[str], copies: int | None = None, extra: tuple[str, ...] = ()) -> tuple[DataFrame, tuple[str, ...]]:
    """The rows of a data set and their key; copies: so many rows for each order, otherwise one for each line item."""
    if kind == "mixture":
        df = S.mixture(spark, d, attributes=len([n for n in names if n.startswith("x")]), base="orders" if copies else "lineitem", copies=copies or 1, names=names)
        return df.select("row_key", "component", *[F.round(F.col(n) * 10_000).cast("long").alias(n) if n.startswith("cosine") else n for n in names]), ("row_key",)
    return S.star(spark, d, names, extra), S.KEY


def measure(spark: SparkSession, name: str, kind: str, df: DataFrame, key, on: list[str], rank: list[str], p=None, t=10, k=10, pr=20, rounds=5, quality=False, rows_side=True, ranking=True, shared: dict | None = None, stored: bool = False) -> tuple:
    """One row of a report. shared: grids and row clusterings of the same rows by settings before it. One that differs in nothing it depends on
    (a grid for other t, k or p', a row clustering for other k or p') is not made again: what follows it is done anew, and the seconds of grid build,
    or of scan and clustering, are those of the one time it was done. Counts of the rows and of the grid alone are not repeated either. Agreement is left to the sweep,
    which measures that of all settings over the same rows together. stored: df is a stored table."""
    grid = None if shared is None else shared.setdefault(("grid", tuple(df.columns), tuple(on), tuple(rank), p), (Q.Grid(), []))
    q = FuzzyGroupQuery(tuple(on), t, R.WeightedSum(tuple((r, 1) for r in rank)), k, tuple(key), ranges=p, rank_ranges=pr, max_iter=rounds)
    run = Q.summary_query(df, q, grid=grid and grid[0]) if ranking else None
    if run is None:
        bins = equal_width(df, on, p or 10)
        _, mapping, centroids, _, timer = Q.cluster_grid(df, q, bins)
        run = Q.Run(df, None, mapping, centroids, bins, timer=timer)
    else:
        with run.timer.stage("grid_ranking"):
            M.run_all(run.rows)
    sec = dict(run.timer.seconds)
    if not (counted := grid[1] if grid else []):
        counted += [[r.buckets for r in G.prefix_counts(df, run.bins).orderBy("depth").collect()], df.count()]
    z, n = counted
    ops = G.op_counts(z, [b.p for b in run.bins], t)
    share = depth = None
    if run.bounded is not None:
        total, kept = (f.agg(F.sum("n")).first()[0] or 0 for f in (run.bounded, run.candidates))
        share = kept / total if total else None
        depth = R.lockstep(run.bounded, q.rank_by, run.rank_bins, k).agg(F.max("depth")).first()[0]
    close = own = None
    if rows_side:
        same = (tuple(df.columns), tuple(on), p, t, rounds)
        base = Q.baseline_query(df, q, done=None if shared is None else shared.get(same), stored=stored)
        if shared is not None:
            for old in [x for x in shared if x[0] != "grid" and x not in (same, "quality")]:
                C.discard(shared.pop(old).assigned)  # settings that share their clusters follow each other
            shared[same] = replace(base, timer=M.Timer({x: base.timer.seconds[x] for x in ("table_scan", "row_clustering")}))
        with base.timer.stage("sort"):
            M.run_all(base.rows)
        sec |= base.timer.seconds
    if quality:
        asked = Agreement(on, run.bins, run.mapping, t, rounds)
        if shared is None:
            close, own = agreements(df, key, [asked])[0]
        else:
            shared.setdefault("quality", []).append(asked)
    a, b = sum(sec.get(x, 0) for x in ("grid_build", "grid_clustering", "grid_ranking")), sum(sec.get(x, 0) for x in ("table_scan", "row_clustering", "sort"))
    times = [sec.get(x) for x in ("grid_build", "grid_clustering", "grid_ranking", "table_scan", "row_clustering", "sort")]
    return (name, kind, n, len(on), run.bins[0].p, t, k, len(rank), pr, *times, a, b if rows_side else None, a / b if rows_side and b else None, ops["prefix_and"], z[-1] if z else 0, share, depth, close, own)


@dataclass
class Agreement:
    """Whose agreement is asked for: clusters of a grid's buckets, and row runs of as many clusters and rounds."""

    on: list[str]
    bins: list[Bins]
    mapping: DataFrame
    t: int
    rounds: int


def agreements(df: DataFrame, key, asked: list[Agreement]) -> list[tuple[float, float]]:
    """(closeness of the row runs to the grid's clusters, closeness of the runs to each other) of each, over the same rows. Points are stored and read
    once for all that have the same attributes and rounds: all runs move in the same rounds, and those of fewer clusters start at the first of the
    points that those of more start at."""
    out: list = [None] * len(asked)
    for on, rounds in dict.fromkeys((tuple(a.on), a.rounds) for a in asked):
        some = [i for i, a in enumerate(asked) if (tuple(a.on), a.rounds) == (on, rounds)]
        m, labelled = len(on), df
        for bins in dict.fromkeys(tuple(asked[i].bins) for i in some):
            wide = None
            for i in some:
                if tuple(asked[i].bins) == bins:
                    one = asked[i].mapping.select("bucket_id", F.col("cluster_id").alias(f"_grid{i}"))
                    wide = one if wide is None else wide.join(one, "bucket_id")
            wide, codes = C.kept(wide), G.codes(m, "_g")
            coded = with_codes(labelled, list(bins), "_g").withColumn("bucket_id", bucket_id([F.col(c) for c in codes], [b.p for b in bins])).drop(*codes)
            labelled = coded.join(F.broadcast(wide) if wide.count() <= C.BROADCAST else wide, "bucket_id").drop("bucket_id")
        points = C.row_points(labelled, asked[some[0]].bins)
        alone = C.row_points(df, asked[some[0]].bins).withColumn("_k", F.xxhash64(*key))
        most, sizes = max(asked[i].t for i in some), list(dict.fromkeys(asked[i].t for i in some))
        first = [C.init_centroids(alone, m, most, "random", r, "_k") for r in range(RUNS)]
        stored = C.stored_points(points, m, *[f"_grid{i}" for i in some])
        now = C.moved_runs(stored, m, [s[:t] for t in sizes for s in first], rounds)
        runs = {t: range(j * RUNS, (j + 1) * RUNS) for j, t in enumerate(sizes)}
        pairs = [(r, f"_grid{i}") for i in some for r in runs[asked[i].t]] + [(a, b) for t in sizes for a in runs[t] for b in runs[t] if a < b]
        tables = dict(zip(pairs, C.overlaps(stored, m, now, pairs)))
        C.discard(stored)
        for i in some:
            mine = runs[asked[i].t]
            to_grid = [M.table_closeness(tables[r, f"_grid{i}"]) for r in mine]
            to_runs = [M.table_closeness(tables[a, b] if a < b else tables[b, a].T) for a in mine for b in mine if a != b]
            out[i] = tuple(sum(x) / len(x) if None not in x else None for x in (to_grid, to_runs))
    return out


def sweep(name: str, kind: str, settings: list[dict], **common):
    """A query that runs the settings one after the other and returns the report."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        out, made, shared, places = [], [None, None, None], {}, []

        def finish() -> None:
            """Agreement of the settings over the rows there are; their clusters then go."""
            if found := shared.pop("quality", None):
                for place, both in zip(places, agreements(made[1], made[2], found)):
                    out[place] = (*out[place][:-2], *both)
            C.discard(*[x.assigned for x in shared.values() if isinstance(x, Q.Run)])
            shared.clear()
            places.clear()

        settings_ = [{**common, **s} for s in settings]
        for s in settings_:
            on, rank, copies, extra = s.pop("on"), s.pop("rank"), s.pop("copies", None), s.pop("extra", ())
            where = s.pop("where", None)
            own, some = [*on, *rank], [x for x in settings if {**common, **x}.get("copies") == copies]
            names = list(dict.fromkeys(c for x in some for c in (*{**common, **x}["on"], *{**common, **x}["rank"])))
            df, key = data(spark, d, kind, names, copies, extra)
            wanted = (kind, tuple(df.columns), copies)
            if wanted != made[0]:  # settings that share their data read one copy of it, each the columns that it names
                finish()
                C.discard(made[1])
                made[:] = [wanted, C.kept(df), key]
            columns = [c for c in df.columns if c in own or c in key or c not in names]
            df = made[1] if columns == df.columns else made[1].select(*columns)
            out.append(measure(spark, name, kind, df if where is None else df.where(where), key, on, rank, shared=None if where else shared, stored=where is None, **s))
            if len(shared.get("quality", ())) > len(places):
                places.append(len(out) - 1)
        finish()
        return spark.createDataFrame(out, SCHEMA)

    return run


X = ["x0", "x1", "x2"]
U = ["unif0", "unif1"]
#: Of each experiment: the data set, the settings one after the other, and what all of them share.
SWEEPS: dict[str, tuple[str, list[dict], dict]] = {
    "exp_vary_p": ("mixture", [{"p": p} for p in P], {"on": X, "rank": U, "quality": True}),
    "exp_vary_p_star": ("star", [{"p": p} for p in P], {"on": ON[:3], "rank": RANK[:2]}),
    "exp_vary_c": ("star", [{"on": ON[:c]} for c in C_], {"p": 5, "rank": ["ship_day", "retail"]}),
    "exp_vary_c_mixture": ("mixture", [{"on": [f"x{j}" for j in range(c)]} for c in (2, 4, 8)], {"p": 5, "rank": U, "quality": True}),
    "exp_vary_t": ("star", [{"t": t} for t in T], {"on": ON[:8], "p": 5, "rank": ["c_bal", "s_bal"], "quality": True}),
    "exp_vary_t_total": ("mixture", [{"t": t} for t in T], {"on": X, "p": 10, "rank": U, "quality": True}),
    "exp_vary_s": ("mixture", [{"copies": n} for n in COPIES], {"on": X, "p": 10, "rank": U, "quality": True}),
    "exp_vary_k": ("star", [{"k": k} for k in K], {"on": ON[:3], "rank": RANK[:2]}),
    "exp_vary_r": ("star", [{"rank": RANK[:r]} for r in RR], {"on": ON[:2], "pr": 20}),
    "exp_vary_pr": ("star", [{"pr": pr} for pr in PR], {"on": ON[:3], "rank": RANK[:2]}),
    "exp_rank_distribution": ("mixture", [{"rank": [f"{x}0", f"{x}1"]} for x in ("unif", "gauss", "cosine")], {"on": X, "p": 10}),
    "exp_selectivity": ("star", [{"where": w} for w in ("ship_day between 10286 and 10310 and r_name = 'ASIA'", "ship_day between 9496 and 9861 and r_name = 'ASIA'", "ship_day between 9496 and 9861", "r_name = 'ASIA'", "true")], {"on": ON[:3], "rank": ["total", "ship_day"], "extra": ("r_name",)}),
}
QUERIES = {name: sweep(name.removeprefix("exp_"), kind, settings, **common) for name, (kind, settings, common) in SWEEPS.items()}
SQL: dict[str, str] = {}
