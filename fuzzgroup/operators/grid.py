"""Summary grids: how many rows lie in each bucket, by scan, by bitmap intersection, pruned or adaptive."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.binning import Bins, bucket_id, with_codes


def codes(m: int, prefix: str = "g") -> list[str]:
    return [f"{prefix}{k}" for k in range(m)]


def grid_scan(df: DataFrame, bins: list[Bins], by: tuple[str, ...] = (), prefix: str = "g") -> DataFrame:
    """(by.., g0.., bucket_id, n): one pass, counted before anything is shuffled."""
    g = codes(len(bins), prefix)
    return with_codes(df, bins, prefix).groupBy(*by, *g).agg(F.count(F.lit(1)).alias("n")).withColumn("bucket_id", bucket_id([F.col(c) for c in g], [b.p for b in bins]))


def grid_bitmap(index: DataFrame, bins: list[Bins], order: str = "prefix", vec: str | None = None, filter_at: str = "range") -> DataFrame:
    """The same grid out of a word index with slices v0, v1, ... (arrays of one word per range).

    full: the product of all ranges; prefix: empty intersections go as soon as they appear. vec: a column of words
    that every range (filter_at range) or every bucket (filter_at bucket) is intersected with.
    """
    keep = (lambda x: F.filter(x, lambda s: s["w"] != 0)) if order == "prefix" else (lambda x: x)

    def slices(k: int) -> Column:
        base = F.transform(F.col(f"v{k}"), lambda w, j: F.struct(j.cast("long").alias("b"), (w.bitwiseAND(F.col(vec)) if vec and filter_at == "range" else w).alias("w")))
        return keep(base)

    def crossed(done: Column, k: int) -> Column:
        size = F.lit(bins[k].p).cast("long")
        both = F.transform(done, lambda a: F.transform(slices(k), lambda s: F.struct((a["b"] * size + s["b"]).alias("b"), a["w"].bitwiseAND(s["w"]).alias("w"))))
        return keep(F.flatten(both))

    out = slices(0)
    for k in range(1, len(bins)):
        out = crossed(out, k)
    hit = F.col("s.w").bitwiseAND(F.col(vec)) if vec and filter_at == "bucket" else F.col("s.w")
    return index.select(*([vec] if vec else []), F.explode(out).alias("s")).groupBy(F.col("s.b").alias("bucket_id")).agg(F.sum(F.bit_count(hit)).alias("n")).where("n > 0")


def prefix_counts(df: DataFrame, bins: list[Bins]) -> DataFrame:
    """(depth, buckets): nonempty prefixes of the grid after each attribute, in one pass over its buckets."""
    g = codes(len(bins))
    grid = grid_scan(df, bins)
    rolled = grid.rollup(*g).agg(F.grouping_id().alias("gid"), F.sum("n").alias("n"))
    depth = F.lit(len(g)) - F.bit_count("gid")
    return rolled.where(depth > 0).groupBy(depth.cast("int").alias("depth")).agg(F.count(F.lit(1)).alias("buckets"))


def op_counts(buckets: list[int], sizes: list[int], clusters: int | None = None) -> dict[str, int]:
    """Operations on whole vectors that building a grid takes, given the nonempty prefixes after each attribute."""
    product = reduce(lambda a, b: a * b, sizes, 1)
    z = buckets[-1] if buckets else 0
    return {
        "full_and": (len(sizes) - 1) * product, "full_count": product,
        "prefix_and": sum(a * p for a, p in zip(buckets, sizes[1:])), "prefix_count": z,
        "filter_at_range": sum(sizes), "filter_at_bucket": z,
        "cluster_or": max(0, z - min(clusters or z, z)),
    }


def grid_pruned(df: DataFrame, bins: list[Bins], theta: int, prune_last: bool = True) -> DataFrame:
    """The grid without buckets any prefix of which holds under theta rows; prune_last: the whole bucket counts too.

    Counts fall along a prefix, so that with prune_last the answer is that of a threshold on whole buckets.
    """
    g = codes(len(bins))
    grid = grid_scan(df, bins)
    for k in range(1, len(g) + int(prune_last)):
        thin = grid.groupBy(*g[:k]).agg(F.sum("n").alias("_n")).where(F.col("_n") >= theta).drop("_n")
        grid = grid.join(thin, g[:k], "left_semi")
    return grid


def leftovers(df: DataFrame, bins: list[Bins], kept: DataFrame) -> DataFrame:
    """Rows in the grid whose bucket was pruned."""
    g = codes(len(bins))
    return with_codes(df, bins).join(kept.select(*g), g, "left_anti")


def grid_adaptive(df: DataFrame, bins: list[Bins], bits: int, min_rows: int, max_buckets: int) -> DataFrame:
    """(level, g0.., n): buckets halved in every attribute, level by level, from two ranges each.

    A bucket of under min_rows rows stays as it is; everything stops once a level leaves over max_buckets buckets.
    One pass counts the finest cells (bins of 2 ** bits ranges); the levels are sums of those.
    """
    from .cluster import kept as saved

    g = codes(len(bins))
    cells = saved(grid_scan(df, [Bins(b.name, b.lo, b.hi, 1 << bits) for b in bins]).select(*g, "n"))
    done, active = None, cells
    for level in range(1, bits + 1):
        at = [F.shiftright(F.col(c), bits - level).alias(f"c{k}") for k, c in enumerate(g)]
        names = [f"c{k}" for k in range(len(g))]
        now = active.groupBy(*at).agg(F.sum("n").alias("n"))
        small, large = now.where(F.col("n") < min_rows), now.where(F.col("n") >= min_rows)
        total = (0 if done is None else done.count()) + now.count()
        last = level == bits or total > max_buckets or large.isEmpty()
        piece = (now if last else small).select(F.lit(level).alias("level"), *[F.col(c).alias(d) for c, d in zip(names, g)], "n")
        done = saved(piece if done is None else done.unionByName(piece))
        if last:
            break
        active = saved(active.withColumns({c: F.shiftright(F.col(d), bits - level) for c, d in zip(names, g)}).join(large.select(*names), names, "left_semi").drop(*names))
    return done
