"""k-means over weighted points (grid buckets or rows), in batch or incremental form, and other clusterers."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.binning import Bins

Centroids = list[tuple[float, ...]]


def shared_dir(spark: SparkSession) -> str:
    """The folder that all machines share; set here only where the session has none and runs on one machine."""
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        sc.setCheckpointDir(named or "/tmp/fuzzgroup-checkpoints")
    return sc._jsc.sc().getCheckpointDir().get()


def kept(df: DataFrame, most: int = 0) -> DataFrame:
    """An intermediate table in the shared checkpoint folder: no lineage, true size, safe from lost executors; most: rows of a file."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/grid-{uuid.uuid4().hex}"
    df.write.option("maxRecordsPerFile", most).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._kept = path
    return out


def discard(*tables: DataFrame | None) -> None:
    """Frees the disk of tables that kept() has written and that nothing reads any more; others are left alone."""
    for df in tables:
        if path := getattr(df, "_kept", None):
            spark = df.sparkSession
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


#: Rows of a file of stored points, which a worker gets as a whole.
FILE = 1_000_000


def stored_points(points: DataFrame, m: int, *more: str) -> DataFrame:
    """The coordinates and weights of points, and more of their columns, as a table for from_files()."""
    return kept(points.select(*[f"u{k}" for k in range(m)], "n", *more), FILE)


def from_files(stored: DataFrame, work: Callable, rows: int = 65_536):
    """An RDD of what work makes of the Arrow batches of each task. The files of a stored table go to the workers as they are, of whatever file
    system: handing over their rows one by one takes far longer than reading them there."""

    def run(files):
        import pyarrow as pa
        import pyarrow.parquet as pq

        yield from work(b for _, content in files for b in pq.ParquetFile(pa.BufferReader(content)).iter_batches(rows))

    sc = stored.sparkSession.sparkContext
    return sc.binaryFiles(stored._kept, 4 * sc.defaultParallelism).mapPartitions(run)


def virtual_points(grid: DataFrame, bins: list[Bins], scale: str = "range") -> DataFrame:
    """The grid with u0..: the centre of each bucket.

    range: in half widths of a range, a whole number, so that attributes weigh alike; none: in the attribute's units.
    """
    if scale == "range":
        return grid.withColumns({f"u{k}": (F.col(f"g{k}") * 2 + 1).cast("double") for k in range(len(bins))})
    return grid.withColumns({f"u{k}": F.element_at(F.array(*[F.lit((b.edge(j) + b.edge(j + 1)) / 2) for j in range(b.p)]), F.col(f"g{k}") + 1) for k, b in enumerate(bins)})


def row_points(df: DataFrame, bins: list[Bins], steps: int = 10_000) -> DataFrame:
    """Rows as points of weight 1: u0.. is the place between the least and greatest value in `steps` whole steps."""
    rows = df.where(" AND ".join(f"{b.name} IS NOT NULL" for b in bins))
    return rows.withColumns({f"u{k}": (F.expr(f"(({b.name} - {int(b.lo)}) * {steps}) div {max(1, int(b.hi - b.lo))}")).cast("double") for k, b in enumerate(bins)}).withColumn("n", F.lit(1).cast("long"))


def init_centroids(points: DataFrame, m: int, t: int, how: str = "first", seed: int = 0, key: str = "bucket_id") -> Centroids:
    """t starting points: the heaviest (ties by key), random ones, or each farthest from those before; fewer if there are
    fewer points."""
    u = [f"u{k}" for k in range(m)]
    if how == "first":
        got = points.orderBy(F.col("n").desc(), key).limit(t)
    elif how == "random":
        got = points.orderBy(F.xxhash64(key, F.lit(seed)), key).limit(t)
    elif how == "spread":
        out = init_centroids(points, m, 1, "first", key=key)
        while out and len(out) < t:
            far = points.withColumn("d", nearest(out, m)["d"]).where("d > 0").orderBy(F.col("d").desc(), key).limit(1).select(*u).collect()
            if not far:
                break
            out.append(tuple(far[0]))
        return out
    else:
        raise ValueError(how)
    return [tuple(float(x) for x in r) for r in got.select(*u).collect()]


def nearest(centroids: Centroids, m: int, distance: str = "l2") -> Column:
    """struct(d, id) of the nearest centroid, ties to the lowest id. The centroids are one array literal."""
    lit = F.array(*[F.struct(F.lit(i).alias("id"), F.array(*[F.lit(float(x)) for x in c]).alias("c")) for i, c in enumerate(centroids)])

    def far(c: Column) -> Column:
        parts = [F.col(f"u{k}") - c["c"][k] for k in range(m)]
        parts = [x * x if distance == "l2" else F.abs(x) for x in parts]
        total = parts[0]
        for p in parts[1:]:
            total = total + p
        return F.struct(total.alias("d"), c["id"].alias("id"))

    return F.array_min(F.transform(lit, far))


def nearest_place(centroids: Centroids, m: int, distance: str = "l2") -> Column:
    """The id alone, without a function over an array of centroids, so that it is compiled with the rest of its stage."""
    far = []
    for c in centroids:
        parts = [F.col(f"u{k}") - F.lit(float(c[k])) for k in range(m)]
        parts = [x * x if distance == "l2" else F.abs(x) for x in parts]
        far.append(reduce(lambda a, b: a + b, parts))
    all_ = F.array(*far)
    return F.coalesce(F.array_position(all_, F.array_min(all_)).cast("int") - 1, F.lit(0))


#: Distances made at a time, so that they stay in a core's cache, and centroids from which matrix products pay.
CELLS, MANY = 1 << 16, 2


def closest(x: list[np.ndarray], centroids: np.ndarray, distance: str = "l2") -> np.ndarray:
    """The place of the nearest centroid of each point, given as one array for each coordinate; ties to the lowest, 0 where there is none.

    Centroids are compared by matrix products in single precision first. Their rounding differs from that of sums of squares, so that a point with
    more than one centroid within what rounding can make of it, or with none, is compared by sums of squares again: the places are those of such
    sums alone.
    """
    t = len(centroids)
    if distance != "l2" or t < MANY or not len(x[0]):
        return summed_closest(x, centroids, distance)
    m, n, middle = len(x), len(x[0]), centroids.mean(0)
    with np.errstate(all="ignore"):
        table = np.empty((m + 1, n), np.float32)
        for k, a in enumerate(x):
            np.subtract(a, middle[k], out=table[k], casting="unsafe")
        table[m] = 1
        c = centroids - middle
        ends = np.concatenate([-2 * c, (c * c).sum(1, keepdims=True)], axis=1).astype(np.float32)
        # Each of m + 1 terms is off by 2 ** -24 of its size for each factor and sum, in both distances compared, and their sum with the least.
        slack = np.float32(2e-7 * m * (m + 3) * (float(np.abs(table[:m]).max()) ** 2 + 2 * np.abs(c).max() ** 2) + 1e-30)
        kind = np.uint8 if t < 256 else np.uint16 if t < 65_536 else np.uint32
        place, block = np.arange(t, dtype=kind)[:, None], max(256, CELLS // t)
        own, count = np.empty(n, np.int32), np.empty(n, kind)
        for at in range(0, n, block):
            far = ends @ table[:, at : at + block]
            near = (far <= far.min(axis=0) + slack).astype(kind)
            count[at : at + block] = np.add.reduce(near, axis=0, dtype=kind)
            own[at : at + block] = np.maximum.reduce(near * place, axis=0)
    doubt = np.flatnonzero(count != 1)
    for at in range(0, len(doubt), block):
        some = doubt[at : at + block]
        own[some] = squares_closest([a[some] for a in x], centroids)
    return own


def squares_closest(x: list[np.ndarray], centroids: np.ndarray) -> np.ndarray:
    """summed_closest() of few points."""
    d = (x[0][:, None] - centroids[:, 0]) ** 2
    for k in range(1, len(x)):
        d = d + (x[k][:, None] - centroids[:, k]) ** 2
    return np.argmin(np.where(np.isnan(d), np.inf, d), axis=1).astype(np.int32)


def summed_closest(x: list[np.ndarray], centroids: np.ndarray, distance: str) -> np.ndarray:
    best, own = np.full(len(x[0]), np.inf), np.zeros(len(x[0]), np.int32)
    for i, c in enumerate(centroids):
        far = [a - b for a, b in zip(x, c)]
        far = [a * a for a in far] if distance == "l2" else [np.abs(a) for a in far]
        d = far[0]
        for a in far[1:]:
            d = d + a
        nearer = d < best
        best[nearer], own[nearer] = d[nearer], i
    return own


#: Coordinates of centroids up to which the nearest is looked for by an expression; more are compared by Arrow batches, a centroid at a time.
COORDINATES = 48


def nearest_id(centroids: Centroids, m: int, distance: str = "l2") -> Column:
    """The id of the nearest centroid, ties to the lowest: the same arithmetic either way."""
    if len(centroids) * m <= COORDINATES:
        return nearest_place(centroids, m, distance)

    held = np.array(centroids, dtype=np.float64).reshape(-1, m)

    def label(*u: pd.Series) -> pd.Series:
        return pd.Series(closest([c.to_numpy(np.float64) for c in u], held, distance))

    return F.pandas_udf(label, "int")(*[F.col(f"u{k}") for k in range(m)])


def assigned(points: DataFrame, centroids: Centroids, m: int, distance: str = "l2") -> DataFrame:
    return points.withColumn("cluster_id", nearest_id(centroids, m, distance))


def moved(labelled: DataFrame, centroids: Centroids, m: int, distance: str = "l2") -> Centroids:
    """The centroids of labelled points: weighted means, for l1 weighted medians. An empty cluster keeps its own."""
    if distance == "l2":
        rows = labelled.groupBy("cluster_id").agg(F.sum("n").alias("n"), *[F.sum(F.col(f"u{k}") * F.col("n")).alias(f"s{k}") for k in range(m)]).collect()
        found = {r["cluster_id"]: tuple(r[f"s{k}"] / r["n"] for k in range(m)) for r in rows}
    else:
        found = {}
        for k in range(m):
            w = Window.partitionBy("cluster_id")
            upto = F.sum("n").over(w.orderBy(f"u{k}").rangeBetween(Window.unboundedPreceding, 0))
            part = labelled.groupBy("cluster_id", f"u{k}").agg(F.sum("n").alias("n"))
            for r in part.select("cluster_id", f"u{k}", upto.alias("upto"), F.sum("n").over(w).alias("all")).where("upto * 2 >= all").groupBy("cluster_id").agg(F.min(f"u{k}").alias("v")).collect():
                found.setdefault(r["cluster_id"], []).append(r["v"])
    return [tuple(found.get(i, c)) for i, c in enumerate(centroids)]


def weighted_kmeans(points: DataFrame, m: int, start: Centroids, max_iter: int = 20, tol: float = 0.0, distance: str = "l2", stored: DataFrame | None = None) -> tuple[DataFrame, Centroids, int]:
    """(points with cluster_id, centroids, rounds): assign all, then move all, until nothing moves by more than tol.

    The last assignment is to the centroids returned. Each round is one small aggregation over a fresh plan; only the
    centroids travel to the driver. stored: the points by stored_points(), which rounds then read.
    """
    if not start:
        return points.withColumn("cluster_id", F.lit(None).cast("int")), [], 0
    now = list(start)
    for turn in range(1, max_iter + 1):
        if distance == "l2" and (stored is not None or len(now) * m > COORDINATES):
            new = summed_moves(points if stored is None else stored, m, [now])[0]
        else:
            new = moved(assigned(points, now, m, distance), now, m, distance)
        shift = max(abs(a - b) for x, y in zip(now, new) for a, b in zip(x, y))
        now = new
        if shift <= tol:
            break
    return assigned(points, now, m, distance), now, turn if max_iter else 0


#: Points up to which k-means runs on the driver: a summary grid of this size is a few MB.
LOCAL = 20_000


def small_points(points: DataFrame) -> tuple[DataFrame, bool]:
    """The points as a stored table, or, if there are LOCAL of them at most, as a local one; and whether they are."""
    got = points.limit(LOCAL + 1).toArrow()
    if got.num_rows > LOCAL:
        return kept(points), False
    return points.sparkSession.createDataFrame(got.sort_by([("bucket_id", "ascending")]), points.schema), True


def local_kmeans(points: DataFrame, m: int, start: Centroids, max_iter: int = 20, tol: float = 0.0) -> tuple[DataFrame, Centroids, int]:
    """weighted_kmeans() of a few points: the same rounds, ties and centroids, without a job for each round."""
    if not start:
        return points.withColumn("cluster_id", F.lit(None).cast("int")), [], 0
    table = points.toArrow()
    u, n = [table.column(f"u{k}").to_numpy() for k in range(m)], table.column("n").to_numpy().astype(np.float64)
    now, turn = list(start), 0

    def labels() -> np.ndarray:
        far = []
        for c in now:
            d = (u[0] - c[0]) * (u[0] - c[0])
            for k in range(1, m):
                d = d + (u[k] - c[k]) * (u[k] - c[k])
            far.append(d)
        return np.argmin(np.stack(far), axis=0)

    for turn in range(1, max_iter + 1):
        own = labels()
        weight, sums = np.bincount(own, n, len(now)), [np.bincount(own, x * n, len(now)) for x in u]
        new = [tuple(float(s[i] / weight[i]) for s in sums) if weight[i] else c for i, c in enumerate(now)]
        shift = max(abs(a - b) for x, y in zip(now, new) for a, b in zip(x, y))
        now = new
        if shift <= tol:
            break
    import pyarrow as pa

    out = table.append_column("cluster_id", pa.array(labels().astype(np.int32)))
    schema = points.withColumn("cluster_id", F.lit(0)).schema
    return points.sparkSession.createDataFrame(out, schema), now, turn


def summing(m: int, centroids: list[Centroids], distance: str) -> Callable:
    """From the Arrow batches of a task to the weight and weighted sums of the points nearest to each centroid, one array for each run."""
    held = [np.array(c, dtype=np.float64).reshape(-1, m) for c in centroids]

    def run(batches) -> list[np.ndarray]:
        total = [np.zeros((m + 1, len(c))) for c in held]
        for batch in batches:
            u = [batch.column(f"u{k}").to_numpy(zero_copy_only=False) for k in range(m)]
            n = batch.column("n").to_numpy(zero_copy_only=False).astype(np.float64)
            weighted = [x * n for x in u]
            for c, sums in zip(held, total):
                own = closest(u, c, distance)
                for row, x in enumerate([n, *weighted]):
                    sums[row] += np.bincount(own, x, len(c))
        return total

    return run


def batch_sums(points: DataFrame, m: int, centroids: list[Centroids], distance: str = "l2") -> DataFrame:
    """(run, id, n, s0..) of each task: the weight and weighted sums of the points nearest to each centroid of each run, ties to the lowest id.
    A task reads its points once for all runs and passes on sums alone."""
    import pyarrow as pa

    sums_of = summing(m, centroids, distance)

    def run(batches):
        for r, sums in enumerate(sums_of(batches)):
            some = np.flatnonzero(sums[0])
            if len(some):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), r, np.int32)), pa.array(some.astype(np.int32)), *(pa.array(x[some]) for x in sums)], names=["run", "id", "n", *(f"s{k}" for k in range(m))])

    return points.select(*[f"u{k}" for k in range(m)], "n").mapInArrow(run, ", ".join(["run int", "id int", "n double", *(f"s{k} double" for k in range(m))]))


def summed_moves(points: DataFrame, m: int, centroids: list[Centroids], distance: str = "l2") -> list[Centroids]:
    """The centroids of each run moved to the weighted means of the points nearest to them; one without points keeps its place."""
    new = [list(c) for c in centroids]
    if getattr(points, "_kept", None):
        sums_of = summing(m, centroids, distance)
        parts = from_files(points, lambda batches: [sums_of(batches)]).collect()
        for r, c in enumerate(centroids):
            total = sum((part[r] for part in parts), np.zeros((m + 1, len(c))))
            for i in np.flatnonzero(total[0]):
                new[r][i] = tuple(float(x) for x in total[1:, i] / total[0, i])
        return new
    sums = batch_sums(points, m, centroids, distance).groupBy("run", "id").agg(*[F.sum(c).alias(c) for c in ("n", *(f"s{k}" for k in range(m)))]).collect()
    for r in sums:
        new[r.run][r.id] = tuple(r[f"s{k}"] / r["n"] for k in range(m))
    return new


def moved_runs(points: DataFrame, m: int, starts: list[Centroids], max_iter: int = 20, distance: str = "l2") -> list[Centroids]:
    """The centroids of repeated runs from different starting points, all moved in the same rounds, so that a round of all takes one pass over
    the points."""
    now = [list(s) for s in starts]
    for _ in range(max_iter):
        new = summed_moves(points, m, now, distance)
        if new == now:
            break
        now = new
    return now


def overlaps(stored: DataFrame, m: int, centroids: list[Centroids], pairs: list[tuple[int | str, int | str]]) -> list[np.ndarray]:
    """Of each pair of labelings, how many points their clusters share. A labeling is a run, by its place among the centroids, or a column of labels."""
    held = [np.array(c, dtype=np.float64).reshape(-1, m) for c in centroids]

    def run(batches):
        total: dict = {}
        for batch in batches:
            u = [batch.column(f"u{k}").to_numpy(zero_copy_only=False) for k in range(m)]
            label = {i: closest(u, c).astype(np.int64) for i, c in enumerate(held)}
            label |= {x: batch.column(x).to_numpy(zero_copy_only=False).astype(np.int64) for pair in pairs for x in pair if isinstance(x, str)}
            size = {x: int(v.max()) + 1 for x, v in label.items()} if batch.num_rows else {}
            for i, (a, b) in enumerate(pairs if size else []):
                table = np.bincount(label[a] * size[b] + label[b], minlength=size[a] * size[b]).reshape(size[a], size[b])
                total[i] = added(total[i], table) if i in total else table
        yield from total.items()

    found = dict(from_files(stored, run).reduceByKey(added, 8).collect())
    return [found.get(i, np.zeros((0, 0), np.int64)) for i in range(len(pairs))]


def added(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The sum of two tables of counts, each of as many rows and columns as it has needed."""
    out = np.zeros(np.maximum(a.shape, b.shape), np.int64)
    for x in (a, b):
        out[: x.shape[0], : x.shape[1]] += x
    return out


def many_kmeans(points: DataFrame, m: int, starts: list[Centroids], max_iter: int = 20, distance: str = "l2") -> tuple[DataFrame, list[Centroids]]:
    """(points with run0, run1, ..: the cluster in each run, centroids of each) of moved_runs()."""
    now = moved_runs(points, m, starts, max_iter, distance)
    return points.withColumns({f"run{i}": nearest_id(c, m, distance) for i, c in enumerate(now)}), now


def incremental_kmeans(points: DataFrame, m: int, start: Centroids, passes: int = 1, limit: int = 100_000, key: str = "bucket_id") -> tuple[DataFrame, Centroids]:
    """One weighted point at a time enters its nearest cluster and moves its centroid at once.

    Sequential by nature, so for grids of up to `limit` buckets: one task folds the ordered list of points. Starting
    points that are buckets themselves enter like any other; the centroids start without weight.
    """
    if points.count() > limit:
        raise ValueError("too many points for a sequential pass; use weighted_kmeans")
    u = [f"u{k}" for k in range(m)]
    lists = points.groupBy().agg(F.array_sort(F.collect_list(F.struct(F.col(key), F.array(*u).alias("u"), F.col("n").cast("double").alias("n")))).alias("p"))
    zero = F.array(*[F.struct(F.lit(i).alias("id"), F.array(*[F.lit(float(x)) for x in c]).alias("c"), F.lit(0.0).alias("w")) for i, c in enumerate(start)])
    dist = lambda p, c: F.aggregate(F.zip_with(p["u"], c["c"], lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda a, x: a + x)

    def enter(cs: Column, p: Column) -> Column:
        best = F.array_min(F.transform(cs, lambda c: F.struct(dist(p, c).alias("d"), c["id"].alias("id"))))["id"]
        return F.transform(cs, lambda c: F.when(c["id"] == best, F.struct(c["id"].alias("id"), F.zip_with(c["c"], p["u"], lambda a, x: (a * c["w"] + x * p["n"]) / (c["w"] + p["n"])).alias("c"), (c["w"] + p["n"]).alias("w"))).otherwise(c))

    now = zero
    for _ in range(passes):
        got = lists.select(F.aggregate("p", now, enter).alias("c")).first()
        if got is None or got["c"] is None:
            break
        start = [tuple(x["c"]) for x in got["c"]]
        now = F.array(*[F.struct(F.lit(i).alias("id"), F.array(*[F.lit(float(x)) for x in c]).alias("c"), F.lit(0.0).alias("w")) for i, c in enumerate(start)])
    return assigned(points, start, m), start


def mllib_kmeans(points: DataFrame, m: int, t: int, seed: int = 0) -> DataFrame:
    """The library's weighted k-means on the same points, for reference."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    rows = VectorAssembler(inputCols=[f"u{k}" for k in range(m)], outputCol="features").transform(points.withColumn("w", F.col("n").cast("double")))
    return KMeans(k=t, seed=seed, weightCol="w", predictionCol="cluster_id").fit(rows).transform(rows).drop("features", "w")


CLUSTERERS: dict[str, Callable] = {}


def register_clusterer(name: str, fn: Callable) -> None:
    """fn(points, weights, t) -> labels, numpy arrays in and out; it sees the grid, never the rows."""
    CLUSTERERS[name] = fn


def run_clusterer(name: str, points: DataFrame, m: int, t: int, limit: int = 10_000) -> DataFrame:
    """Points with cluster_id from a registered clusterer, which gets all points in one task (limit buckets at most)."""
    import pyarrow as pa

    if points.count() > limit:
        raise ValueError("too many buckets for a clusterer that sees them all; use fewer ranges")
    fn, schema = CLUSTERERS[name], points.schema
    names = [f.name for f in schema]

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by([("bucket_id", "ascending")])
        x = np.column_stack([table.column(f"u{k}").to_numpy() for k in range(m)])
        return table.select(names).append_column("cluster_id", pa.array(np.asarray(fn(x, table.column("n").to_numpy(), t)).astype(np.int32)))

    out = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema) + ", cluster_id int"
    return points.withColumn("_all", F.lit(0)).groupBy("_all").applyInArrow(run, out)


def k_medoids(x, w, t, rounds: int = 20):
    """Centres are points: the one of least weighted distance to its cluster."""
    t = min(t, len(x))
    own = np.argsort(-w, kind="stable")[:t]
    d = lambda a, b: np.abs(a[:, None, :] - b[None, :, :]).sum(2)
    for _ in range(rounds):
        label = d(x, x[own]).argmin(1)
        new = own.copy()
        for k in range(t):
            mine = np.flatnonzero(label == k)
            if len(mine):
                new[k] = mine[(d(x[mine], x[mine]) * w[mine][None, :]).sum(1).argmin()]
        if (new == own).all():
            break
        own = new
    return d(x, x[own]).argmin(1)


def agglomerative(x, w, t):
    """The two clusters whose weighted centres are closest merge until t are left."""
    c, n, label = x.astype(float).copy(), w.astype(float).copy(), np.arange(len(x))
    live = list(range(len(x)))
    while len(live) > t:
        p = c[live]
        d = ((p[:, None, :] - p[None, :, :]) ** 2).sum(2)
        np.fill_diagonal(d, np.inf)
        i, j = divmod(int(d.argmin()), len(live))
        a, b = sorted((live[i], live[j]))
        c[a] = (c[a] * n[a] + c[b] * n[b]) / (n[a] + n[b])
        n[a] += n[b]
        label[label == b] = a
        live.remove(b)
    return np.searchsorted(np.array(live), label)


register_clusterer("k_medoids", k_medoids)
register_clusterer("agglomerative", agglomerative)


def cluster_vectors(index_words: DataFrame, mapping: DataFrame) -> DataFrame:
    """(cluster_id, word, bits): the union of the vectors (bucket_id, word, bits) of each cluster's buckets."""
    return index_words.join(mapping.select("bucket_id", "cluster_id"), "bucket_id").groupBy("cluster_id", "word").agg(F.bit_or("bits").alias("bits"))


#: Buckets up to which the map from buckets to clusters is broadcast; beyond it, rows are shuffled to it.
BROADCAST = 1_000_000


def assign_rows(coded: DataFrame, mapping: DataFrame, m: int, buckets: int | None = None) -> DataFrame:
    """Rows with codes g0.. and the cluster of their bucket."""
    g = [f"g{k}" for k in range(m)]
    small = mapping.select(*g, "cluster_id")
    few = (mapping.count() if buckets is None else buckets) <= BROADCAST
    return coded.join(F.broadcast(small) if few else small, g)


def inertia(labelled: DataFrame, centroids: Centroids, m: int) -> DataFrame:
    """(inertia): the weighted sum of squared distances to the nearest centroid."""
    return labelled.agg(F.sum(nearest(centroids, m)["d"] * F.col("n")).alias("inertia"))
