"""Ranking inside clusters: bounds of a bucket's scores, pruning by bounds, lock-step grids, exact top k."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.binning import Bins, with_codes


@dataclass(frozen=True)
class WeightedSum:
    """A score that is a weighted sum of whole-number attributes; a negative weight makes small values good."""

    weights: tuple[tuple[str, int], ...]

    @property
    def names(self) -> list[str]:
        return [n for n, _ in self.weights]

    #: Whether no two different values of an attribute score alike: then bounds may be compared strictly.
    @property
    def strict(self) -> bool:
        return all(w for _, w in self.weights)

    def score(self) -> Column:
        return F.expr(" + ".join(f"{w} * {n}" for n, w in self.weights))

    @property
    def directions(self) -> tuple[tuple[str, int], ...]:
        return tuple((n, 1 if w > 0 else -1) for n, w in self.weights)

    def bounded(self, grid: DataFrame, bins: list[Bins], codes: list[str]) -> DataFrame:
        """The grid with lo and hi: p times the score at the bad and good ends of a box; all attributes have as many ranges."""
        ends = {}
        for end, best in (("lo", False), ("hi", True)):
            total = F.lit(0).cast("long")
            for (_, w), b, c in zip(self.weights, bins, codes):
                total = total + F.lit(w) * b.edge_times_p(F.col(c), right=(w > 0) == best)
            ends[end] = total
        return grid.withColumns(ends)

    def caps(self, spark: SparkSession, bins: list[Bins]) -> list[int]:
        """What p times a score stays under once s = 1, 2, .. ranges of every attribute are taken, with some attribute beyond them."""
        p = bins[0].p
        best = [max(w * int(b.lo * p), w * int(b.hi * p)) for (_, w), b in zip(self.weights, bins)]
        out = []
        for s in range(1, p):
            ends = [(w * (int(b.lo * p) + (p - s) * int(b.hi - b.lo))) if w > 0 else w * (int(b.lo * p) + s * int(b.hi - b.lo)) for (_, w), b in zip(self.weights, bins)]
            out.append(max(sum(best) - best[i] + ends[i] for i in range(len(bins))))
        return [*out, -(2**62)]


@dataclass(frozen=True)
class MonotoneScore:
    """Any expression, with the direction (1 rising, -1 falling) in which each attribute makes it better.

    text: a Spark expression over the attribute names that also holds for their values at the ends of ranges. It may
    be flat over ranges, so that bounds are compared in the tie-safe way.
    """

    text: str
    directions: tuple[tuple[str, int], ...]
    strict: bool = False

    @property
    def names(self) -> list[str]:
        return [n for n, _ in self.directions]

    def score(self) -> Column:
        return F.expr(self.text)

    def bounded(self, grid: DataFrame, bins: list[Bins], codes: list[str]) -> DataFrame:
        """The grid with lo and hi: the score where every attribute is at the bad or good edge of its range."""
        for end, best in (("lo", False), ("hi", True)):
            edges = {n: F.element_at(F.array(*[F.lit(float(b.edge(j))) for j in range(b.p + 1)]), F.col(c) + 1 + int((w > 0) == best)) for (n, w), b, c in zip(self.directions, bins, codes)}
            grid = grid.withColumns(edges).withColumn(end, F.expr(self.text)).drop(*self.names)
        return grid

    def caps(self, spark: SparkSession, bins: list[Bins]) -> list:
        """What a score stays under once s = 1, 2, .. ranges of every attribute are taken, with some attribute beyond them."""
        p, rows = bins[0].p, []
        best = [float(b.edge(p if w > 0 else 0)) for (_, w), b in zip(self.directions, bins)]
        for s in range(1, p):
            for i, ((_, w), b) in enumerate(zip(self.directions, bins)):
                rows.append((s, *best[:i], float(b.edge(p - s if w > 0 else s)), *best[i + 1 :]))
        if not rows:
            return [None]
        found = spark.createDataFrame(rows, ", ".join(["s int", *(f"`{n}` double" for n in self.names)])).groupBy("s").agg(F.max(F.expr(self.text)).alias("cap")).orderBy("s").collect()
        return [*(r.cap for r in found), type(found[0].cap)(-(2**62))]


def rank_grid(df: DataFrame, bins: list[Bins]) -> DataFrame:
    """(cluster_id, h0.., n) of rows that have a cluster."""
    h = [f"h{k}" for k in range(len(bins))]
    return with_codes(df, bins, "h").groupBy("cluster_id", *h).agg(F.count(F.lit(1)).alias("n"))


def score_bounds(grid: DataFrame, scorer, bins: list[Bins]) -> DataFrame:
    """The grid with lo and hi: p times what the scores in a bucket lie between (for a weighted sum)."""
    return scorer.bounded(grid, bins, [f"h{k}" for k in range(len(bins))])


def cut_values(bounded: DataFrame, k: int) -> DataFrame:
    """(cluster_id, cut): the greatest lower bound at or above which buckets hold k rows; none in smaller clusters."""
    down = Window.partitionBy("cluster_id").orderBy(F.col("lo").desc()).rangeBetween(Window.unboundedPreceding, 0)
    same = bounded.groupBy("cluster_id", "lo").agg(F.sum("n").alias("n"))
    return same.withColumn("upto", F.sum("n").over(down)).where(F.col("upto") >= k).groupBy("cluster_id").agg(F.max("lo").alias("cut"))


def candidate_buckets(bounded: DataFrame, k: int, strict: bool = True) -> DataFrame:
    """Buckets that fewer than k rows are sure to beat. strict: a score stays below its bucket's upper bound, or a tie
    with it can do no harm; otherwise buckets that reach the cut stay too."""
    out = bounded.join(F.broadcast(cut_values(bounded, k)), "cluster_id", "left")
    keep = F.col("hi") > F.col("cut") if strict else F.col("hi") >= F.col("cut")
    return out.where(F.col("cut").isNull() | keep).drop("cut")


def candidate_buckets_pairwise(bounded: DataFrame, k: int) -> DataFrame:
    """The same by comparing every two buckets of a cluster: for small grids, as a check."""
    other = bounded.select(F.col("cluster_id").alias("c"), F.col("lo").alias("l"), F.col("n").alias("m"))
    h = [c for c in bounded.columns if c not in ("n", "lo", "hi")]
    beaten = bounded.join(other, (F.col("cluster_id") == F.col("c")) & (F.col("l") >= F.col("hi")), "left")
    return beaten.groupBy(*h, "n", "lo", "hi").agg(F.coalesce(F.sum("m"), F.lit(0)).alias("beat")).where(F.col("beat") < k).drop("beat")


def step_of(scorer, p: int) -> Column:
    """The step at which all ranges of a bucket have been taken."""
    return F.greatest(*[F.lit(0), *[(F.lit(p) - F.col(f"h{i}")) if w > 0 else F.col(f"h{i}") + 1 for i, (_, w) in enumerate(scorer.directions)]])


def lockstep(bounded: DataFrame, scorer, bins: list[Bins], k: int, strict: bool = True) -> DataFrame:
    """(cluster_id, depth): after how many ranges per attribute, taken from the good end, the top k is sure.

    At step s a bucket is complete if all of its ranges have been taken. Anything else lies, in some attribute, beyond
    the last range taken, so that its score stays under the best one with that attribute capped there. A cluster stops
    at the first step at which complete buckets with lower bounds at or over that hold k rows, or when all is taken.
    """
    p = bins[0].p
    caps = scorer.caps(bounded.sparkSession, bins)
    steps = bounded.withColumn("need", step_of(scorer, p)).select("*", F.posexplode(F.lit(caps)).alias("s", "cap")).withColumn("s", F.col("s") + 1)
    sure = (F.col("need") <= F.col("s")) & ((F.col("lo") >= F.col("cap")) if strict else (F.col("lo") > F.col("cap")))
    held = steps.groupBy("cluster_id", "s").agg(F.sum(F.when(sure, F.col("n")).otherwise(0)).alias("m"))
    return held.where((F.col("m") >= k) | (F.col("s") == p)).groupBy("cluster_id").agg(F.min("s").alias("depth"))


def lockstep_candidates(bounded: DataFrame, depths: DataFrame, scorer, p: int, k: int, refine: bool = True, strict: bool = True) -> DataFrame:
    """The complete buckets at a cluster's depth, and of those, with refine, what bounds leave."""
    done = bounded.join(F.broadcast(depths), "cluster_id").where(step_of(scorer, p) <= F.col("depth")).drop("depth")
    return candidate_buckets(done, k, strict) if refine else done


#: Rows of a cluster up to which Spark itself cuts a ranking window before it shuffles.
EARLY = 1000


def top_rows(rows: DataFrame, k: int, key: tuple[str, ...], ties: str = "row_number") -> DataFrame:
    """The k best rows of every cluster, ties by key; with ties='rank' all rows that tie with the k-th.

    Up to EARLY rows a cluster the planner cuts each task's rows before they are shuffled. Beyond it, a cluster's rows are dealt into
    parts by key and cut there first, so that no task takes a whole cluster either way.
    """
    order = [F.col("score").desc(), *([] if ties == "rank" else [F.col(c) for c in key])]
    number = F.rank() if ties == "rank" else F.row_number()
    if k > EARLY:
        parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        local = Window.partitionBy("cluster_id", "_part").orderBy(*order)
        rows = rows.withColumn("_part", F.pmod(F.xxhash64(*key), F.lit(parts))).withColumn("_r", number.over(local)).where(F.col("_r") <= k).drop("_r", "_part")
    return rows.withColumn("rank_in_cluster", number.over(Window.partitionBy("cluster_id").orderBy(*order))).where(F.col("rank_in_cluster") <= k)


def fetch_and_rank(rows: DataFrame, candidates: DataFrame, bins: list[Bins], scorer, k: int, key: tuple[str, ...], ties: str = "row_number", most: int = 1_000_000, of: int | None = None) -> DataFrame:
    """The top k of the rows in candidate buckets. A list of candidates over `most` is not broadcast; of: how many buckets they are
    among, if that is known."""
    h = [f"h{i}" for i in range(len(bins))]
    found = candidates.select("cluster_id", *h)
    found = F.broadcast(found) if (candidates.count() if of is None else of) <= most else found
    return top_rows(with_codes(rows, bins, "h").join(found, ["cluster_id", *h], "left_semi").withColumn("score", scorer.score()), k, key, ties)


#: Rows of a part of a full sort, parts of a cluster at most, and rows that are sorted at a time.
PART, PARTS, SORTED = 1_000_000, 48, 1 << 26


def sorted_rows(labelled: DataFrame, scorer, k: int, key: tuple[str, ...], ties: str = "row_number") -> DataFrame:
    """The k best rows of every cluster by a full sort, which cuts nothing before all rows are in order: stored, and done when this returns.

    A cluster is sorted in parts between quantiles of the scores, so that no task takes a whole one; a row's rank is its place in its part
    behind all rows of better parts. Clusters of more than SORTED rows together are sorted in turn, and what a sort has shuffled goes with it.
    """
    from .cluster import kept

    spark, scored = labelled.sparkSession, labelled.withColumn("score", scorer.score())
    n, found = scored.agg(F.count(F.lit(1)), F.percentile_approx("score", [j / PARTS for j in range(1, PARTS)], 1000)).first()
    parts, part = min(PARTS, -(-n // PART)), F.lit(0)
    for c in sorted({found[j * PARTS // parts - 1] for j in range(1, parts)} if found else ()):
        part = part + F.coalesce((F.col("score") >= F.lit(c)).cast("int"), F.lit(0))
    scored = scored.withColumn("_part", part)
    better = Window.partitionBy("cluster_id").orderBy(F.col("_part").desc()).rowsBetween(Window.unboundedPreceding, -1)
    counts = scored.groupBy("cluster_id", "_part").agg(F.count(F.lit(1)).alias("_n"))
    counts = kept(counts.withColumn("_before", F.coalesce(F.sum("_n").over(better), F.lit(0))))
    sizes = {r.cluster_id: r.n for r in counts.groupBy("cluster_id").agg(F.sum("_n").alias("n")).collect()}
    before = counts.drop("_n")
    order = Window.partitionBy("cluster_id", "_part").orderBy(F.col("score").desc(), *([] if ties == "rank" else key))
    turns: list[list] = []
    for c in sorted(sizes):
        if not turns or sum(sizes[x] for x in turns[-1]) + sizes[c] > SORTED:
            turns.append([])
        turns[-1].append(c)
    out, setting = None, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    was = spark.conf.get(setting, None)
    spark.conf.set(setting, "true")
    try:
        for turn in turns or [[]]:
            rows = scored if len(turns) < 2 else scored.where(F.col("cluster_id").isin(turn))
            # The rank is a sum, so that the planner does not cut before the sort.
            ranked = rows.withColumn("_place", (F.rank() if ties == "rank" else F.row_number()).over(order)).join(F.broadcast(before), ["cluster_id", "_part"])
            ranked = ranked.withColumn("rank_in_cluster", (F.col("_place") + F.col("_before")).cast("int")).where(F.col("rank_in_cluster") <= k)
            best = kept(ranked.select(*labelled.columns, "score", "rank_in_cluster"))
            out = best if out is None else out.unionByName(best)
    finally:
        spark.conf.unset(setting) if was is None else spark.conf.set(setting, was)
    return out
