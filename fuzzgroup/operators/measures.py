"""Measures of agreement between clusterings, of pruning, and of time."""

from __future__ import annotations

import time
from contextlib import contextmanager

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def contingency(a: DataFrame, b: DataFrame, key: list[str]) -> DataFrame:
    """(c, c2, n): how many rows two labelings (key.., cluster_id) share."""
    return a.select(*key, F.col("cluster_id").alias("c")).join(b.select(*key, F.col("cluster_id").alias("c2")), key).groupBy("c", "c2").agg(F.count(F.lit(1)).alias("n"))


def pair_similarity(table: DataFrame) -> DataFrame:
    """(c, c2, n, sim): twice the overlap over the sizes added, for every two clusters that meet."""
    a, b = table.groupBy("c").agg(F.sum("n").alias("na")), table.groupBy("c2").agg(F.sum("n").alias("nb"))
    return table.join(a, "c").join(b, "c2").select("c", "c2", "n", "na", (2 * F.col("n") / (F.col("na") + F.col("nb"))).alias("sim"))


def closeness(table: DataFrame) -> DataFrame:
    """(closeness): over the clusters of the first labeling, weighted by size, the mean of the best similarity."""
    best = pair_similarity(table).groupBy("c", "na").agg(F.max("sim").alias("best"))
    return best.agg((F.sum(F.col("best") * F.col("na")) / F.sum("na")).alias("closeness"))


def pairwise_closeness(labels: DataFrame, pairs: list[tuple[str, str]]) -> dict[tuple[str, str], float]:
    """The closeness of every pair of labelings, given as columns of one table: one pass counts all their overlaps."""
    both = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.col(a).cast("int").alias("c"), F.col(b).cast("int").alias("c2")) for i, (a, b) in enumerate(pairs)])).alias("x")
    alike = labels.groupBy(*dict.fromkeys(x for pair in pairs for x in pair)).agg(F.count(F.lit(1)).alias("_n"))  # rows that no labeling tells apart
    table = alike.select("_n", both).select("_n", "x.*").groupBy("i", "c", "c2").agg(F.sum("_n").alias("n"))
    sizes = table.withColumns({"na": F.sum("n").over(Window.partitionBy("i", "c")), "nb": F.sum("n").over(Window.partitionBy("i", "c2"))})
    best = sizes.groupBy("i", "c", "na").agg(F.max(2 * F.col("n") / (F.col("na") + F.col("nb"))).alias("best"))
    found = best.groupBy("i").agg((F.sum(F.col("best") * F.col("na")) / F.sum("na")).alias("v")).collect()
    return {pairs[r.i]: r.v for r in found}


def table_closeness(table: np.ndarray) -> float | None:
    """closeness() of counts with a row for each cluster of the first labeling and a column for each of the second."""
    na, nb = table.sum(1), table.sum(0)
    best = (2 * table / np.maximum(1, na[:, None] + nb)).max(1, initial=0)
    return float((best * na).sum() / na.sum()) if na.sum() else None


def self_closeness(runs: list[DataFrame], key: list[str]) -> float:
    """The mean closeness of every run to every other."""
    values = [closeness(contingency(a, b, key)).first()[0] for i, a in enumerate(runs) for j, b in enumerate(runs) if i != j]
    return sum(values) / len(values)


def pruning_stats(bounded: DataFrame, candidates: DataFrame) -> DataFrame:
    """(cluster_id, buckets, rows, kept_buckets, kept_rows) of each cluster."""
    all_ = bounded.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("buckets"), F.sum("n").alias("rows"))
    some = candidates.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("kept_buckets"), F.sum("n").alias("kept_rows"))
    return all_.join(some, "cluster_id", "left").fillna(0, ["kept_buckets", "kept_rows"])


class Timer:
    """Seconds of named stages; a stage ends with an action."""

    def __init__(self, seconds: dict[str, float] | None = None) -> None:
        self.seconds: dict[str, float] = dict(seconds or {})

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0) + time.perf_counter() - began


def run_all(df: DataFrame) -> None:
    """Makes every row and keeps none."""
    df.write.format("noop").mode("overwrite").save()
