"""Streaming forms: windowed grid counts, grids that merge from batch to batch, top k with fixed centroids.

Sources are folders of files. All queries run until what is there has been read, so that a batch over the same rows
says what they must give.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.binning import Bins
from ..operators.cluster import init_centroids, shared_dir, virtual_points, weighted_kmeans

#: How late an event may be, and the size of a value's range in cents.
LATE, STEP = "10 minutes", 5000


def shared(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def typed(df: DataFrame) -> DataFrame:
    """Events with ts as a timestamp (watermarks need one) and the value's range number; hold the session at UTC."""
    return df.select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"), F.expr(f"cast(round(value * 100) as bigint) div {STEP}").cast("int").alias("g0"), F.expr("cast(round(value * 100) as bigint)").alias("cents"))


def source(spark: SparkSession, sf_dir: str, files: int = 4, first: int = 0) -> DataFrame:
    """events as a stream: a copy of the table in a few files, one a trigger, in order of time; those before the `first` come last, and so too late."""
    at = shared(spark, "stream-in")
    table = spark.read.parquet(f"{sf_dir}/events.parquet")
    day = F.unix_timestamp(F.col("ts").cast("timestamp"))
    lo, hi = table.agg(F.min(day), F.max(day)).first()
    for k in [*range(first, files), *range(first)] if lo is not None else ():  # one after the other, as streams take files in order of their age
        part = F.least(F.lit(files - 1), F.floor((day - lo) * files / max(1, hi - lo + 1)))
        table.where(part == k).coalesce(1).write.mode("append").parquet(at)
    if lo is None:
        table.write.parquet(at)
    return typed(spark.readStream.schema(table.schema).option("maxFilesPerTrigger", 1).parquet(at))


def finished(out: DataFrame, mode: str) -> DataFrame:
    """Runs a stream to its end and returns what it has put out; complete mode keeps the last state of each key."""
    spark = out.sparkSession
    at, state = shared(spark, "stream-out"), shared(spark, "stream-state")
    if mode == "append":
        out.writeStream.outputMode("append").option("checkpointLocation", state).trigger(availableNow=True).format("parquet").start(at).awaitTermination()
        return spark.read.schema(out.schema).parquet(at)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/{number:06d}")
        last[0] = number

    last = [-1]
    out.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{at}/{last[0]:06d}") if last[0] >= 0 else spark.createDataFrame([], out.schema)


def windowed(events: DataFrame, by: Column) -> DataFrame:
    """Rows per window, range of value and type: a grid that grows along time."""
    return events.withWatermark("ts", LATE).groupBy(by.alias("w"), "event_type", "g0").agg(F.count(F.lit(1)).alias("n"))


def named(grid: DataFrame) -> DataFrame:
    second = lambda x: F.unix_timestamp(x).cast("long")
    return grid.select(second(F.col("w.start")).alias("start"), second(F.col("w.end")).alias("end"), *[c for c in grid.columns if c != "w"])


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return named(finished(windowed(source(spark, sf_dir), F.window("ts", "1 hour")), "complete"))


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return named(finished(windowed(source(spark, sf_dir), F.window("ts", "1 hour", "15 minutes")), "complete"))


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows per session of a user; a gap of 30 minutes ends it."""
    events = source(spark, sf_dir).withWatermark("ts", LATE)
    return named(finished(events.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")), "complete"))


def closed_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Only windows that the watermark has closed, as append mode gives them; late rows do not count."""
    return named(finished(windowed(source(spark, sf_dir), F.window("ts", "1 hour")), "append"))


def late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first quarter of the time arrives last: the watermark has passed it, and its rows count nowhere."""
    return named(finished(windowed(source(spark, sf_dir, first=1), F.window("ts", "1 hour")), "append"))


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events without repetitions of an id within the watermark."""
    events = source(spark, sf_dir)
    twice = events.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).drop("copy")
    out = twice.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"])
    return finished(out.select("event_id", "g0"), "append")


def grid_top_k(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """The k highest values in each cluster of hours (nearest of four fixed centroids), merged from batch to batch.

    What is kept between batches is k rows a cluster, however long the stream runs.
    """
    state = shared(spark, "stream-topk")
    source(spark, sf_dir).writeStream.option("checkpointLocation", shared(spark, "stream-state")).trigger(availableNow=True).foreachBatch(lambda batch, number: merge_top(batch, number, state, k)).start().awaitTermination()
    return ranked_top(latest(spark, state, TOP), k)


TOP = "event_id long, cents long, cluster_id int"


def latest(spark: SparkSession, state: str, schema: str, before: int | None = None) -> DataFrame:
    """What the last batch (before a number) has left in a folder of states by batch number; no rows if there is none."""
    path = spark._jvm.org.apache.hadoop.fs.Path(state)
    fs = path.getFileSystem(spark._jsc.hadoopConfiguration())
    done = sorted(int(f.getPath().getName()) for f in (fs.listStatus(path) if fs.exists(path) else []) if fs.exists(spark._jvm.org.apache.hadoop.fs.Path(f.getPath(), "_SUCCESS")))
    done = [n for n in done if before is None or n < before]
    return spark.read.schema(schema).parquet(f"{state}/{done[-1]:09d}") if done else spark.createDataFrame([], schema)


def ranked_top(rows: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("cluster_id").orderBy(F.col("cents").desc(), "event_id")
    return rows.withColumn("rank_in_cluster", F.row_number().over(order)).where(F.col("rank_in_cluster") <= k)


def merge_top(batch: DataFrame, number: int, state: str, k: int) -> None:
    """The best of a batch and of what the batches before it have left, stored under the batch's number: a batch that runs again, after
    a restart too, reads the same state and writes the same."""
    hour = F.hour("ts")
    label = F.array_min(F.array(*[F.struct(F.abs(hour - c).alias("d"), F.lit(i).alias("id")) for i, c in enumerate((3, 9, 15, 21))]))["id"]
    rows = batch.select("event_id", "cents", label.alias("cluster_id")).unionByName(latest(batch.sparkSession, state, TOP, number))
    ranked_top(rows, k).drop("rank_in_cluster").write.mode("overwrite").parquet(f"{state}/{number:09d}")


GRID = "g0 int, g1 int, bucket_id long, n long"
HOURS, VALUES = Bins("hour", 0, 23, 8), Bins("cents", 0, 100_000, 10)


def merge_grid(batch: DataFrame, number: int, state: str) -> None:
    """Adds a batch's grid to the stored one, as counts of batches add up, and clusters the sum anew."""
    from ..operators.grid import grid_scan

    spark = batch.sparkSession
    fresh = grid_scan(batch.withColumn("hour", F.hour("ts").cast("long")), [HOURS, VALUES]).select("g0", "g1", "bucket_id", "n")
    both = fresh.unionByName(latest(spark, state, GRID, number)).groupBy("g0", "g1", "bucket_id").agg(F.sum("n").alias("n"))
    both.write.mode("overwrite").parquet(f"{state}/{number:09d}")


def regrouped(spark: SparkSession, sf_dir: str, t: int = 4, rounds: int = 5) -> DataFrame:
    """A grid of hour and value that grows from trigger to trigger, clustered again at each: the last clustering."""
    state, out = shared(spark, "stream-grid"), shared(spark, "stream-clusters")

    def put(batch: DataFrame, number: int) -> None:
        merge_grid(batch, number, state)
        points = virtual_points(latest(spark, state, GRID), [HOURS, VALUES])
        weighted_kmeans(points, 2, init_centroids(points, 2, t), rounds, -1.0)[0].select("bucket_id", "n", "cluster_id").write.mode("overwrite").parquet(f"{out}/{number:09d}")

    source(spark, sf_dir).writeStream.option("checkpointLocation", shared(spark, "stream-state")).trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    return latest(spark, out, "bucket_id long, n long, cluster_id int")


def view_to_click(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of a user's view and a click at most ten minutes after it: a join of two streams bounded in time."""
    one = source(spark, sf_dir).where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("u"), F.col("ts").alias("seen")).withWatermark("seen", LATE)
    two = source(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id"), F.col("ts").alias("clicked")).withWatermark("clicked", LATE)
    on = F.expr("u = user_id AND clicked >= seen AND clicked <= seen + interval 10 minutes")
    return finished(one.join(two, on).select("view_id", "click_id"), "append")


_G = "CAST(CAST(round(value * 100) AS BIGINT) // 5000 AS INTEGER) AS g0"
_E = f"WITH e AS (SELECT event_id, user_id, event_type, CAST(floor(epoch(ts)) AS BIGINT) AS s, {_G}, CAST(round(value * 100) AS BIGINT) AS cents, ts FROM events)"
QUERIES = {
    "stream_tumbling": tumbling, "stream_sliding": sliding, "stream_session": sessions, "stream_closed_windows": closed_windows,
    "stream_dedup": deduplicated, "stream_grid_topk": grid_top_k, "stream_view_to_click": view_to_click, "stream_late": late, "stream_regroup": regrouped,
}
_CLOSED = "(SELECT max(s) FROM e) - 600"
_BY_TIME = "line AS (SELECT CAST(hour(ts) AS BIGINT) AS hour, CAST(round(value * 100) AS BIGINT) AS cents FROM events)"


def _regroup_sql() -> str:
    from ..plans import oracle as O

    codes = f"WITH {_BY_TIME}, d AS (SELECT {HOURS.lo} AS lo_hour, {HOURS.hi} AS hi_hour, {VALUES.lo} AS lo_cents, {VALUES.hi} AS hi_cents), x AS (SELECT {O.code('hour', HOURS.p)} AS g0, {O.code('cents', VALUES.p)} AS g1 FROM line CROSS JOIN d WHERE hour IS NOT NULL AND cents IS NOT NULL), z AS (SELECT g0, g1, CAST(g0 AS BIGINT) * {VALUES.p} + g1 AS bucket_id, count(*) AS n FROM x GROUP BY g0, g1)"
    return codes + O.kmeans(2, 4, 5) + " SELECT bucket_id, n, cluster_id FROM a5"


SQL = {
    "stream_regroup": _regroup_sql(),
    "stream_closed_windows": f'{_E} SELECT s // 3600 * 3600 AS "start", s // 3600 * 3600 + 3600 AS "end", event_type, g0, count(*) AS n FROM e WHERE s // 3600 * 3600 + 3600 <= {_CLOSED} GROUP BY ALL',
    "stream_late": f'{_E}, b AS (SELECT min(s) AS lo, max(s) AS hi FROM e) SELECT s // 3600 * 3600 AS "start", s // 3600 * 3600 + 3600 AS "end", event_type, g0, count(*) AS n FROM e CROSS JOIN b WHERE floor((s - lo) * 4 / greatest(1, hi - lo + 1)) >= 1 AND s // 3600 * 3600 + 3600 <= {_CLOSED} GROUP BY ALL',
    "stream_view_to_click": "SELECT v.event_id AS view_id, c.event_id AS click_id FROM events v JOIN events c ON c.user_id = v.user_id AND c.ts >= v.ts AND c.ts <= v.ts + INTERVAL 10 MINUTE WHERE v.event_type = 'view' AND c.event_type = 'click'",
    "stream_tumbling": f'{_E} SELECT s // 3600 * 3600 AS "start", s // 3600 * 3600 + 3600 AS "end", event_type, g0, count(*) AS n FROM e GROUP BY ALL',
    "stream_sliding": f'{_E} SELECT (s // 900 - k) * 900 AS "start", (s // 900 - k) * 900 + 3600 AS "end", event_type, g0, count(*) AS n FROM e CROSS JOIN range(4) r(k) GROUP BY ALL',
    "stream_session": f'{_E}, g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS first FROM e WINDOW w AS (PARTITION BY user_id ORDER BY ts)), h AS (SELECT *, sum(first) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT CAST(floor(epoch(min(ts))) AS BIGINT) AS "start", CAST(floor(epoch(max(ts))) AS BIGINT) + 1800 AS "end", user_id, count(*) AS n FROM h GROUP BY user_id, k',
    "stream_dedup": f"{_E} SELECT event_id, g0 FROM e",
    "stream_grid_topk": f"{_E}, l AS (SELECT event_id, cents, CAST((SELECT arg_min(id, (abs(hour(ts) - c), id)) FROM (VALUES (0, 3), (1, 9), (2, 15), (3, 21)) v(id, c)) AS INTEGER) AS cluster_id FROM e) SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY cluster_id ORDER BY cents DESC, event_id) AS INTEGER) AS rank_in_cluster FROM l) WHERE rank_in_cluster <= 5",
}
