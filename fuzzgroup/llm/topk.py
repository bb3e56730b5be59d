"""Exact top-k search by distributed histogram selection.

Every vector is scored against every query in dense blocks. Histograms of the scores, summed over the
cluster, are refined until the bin of each query's kth value is narrow; one last pass keeps the scores at or
above that bin, and ties go to smaller ids. A task drops the bins below the one that holds its own kth value, as
the kth of all rows is no lower. Only the counts left and the few rows that survive are shuffled.
"""

from __future__ import annotations

import math
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpoint, load

#: Queries scored in one pass over the candidates: the bound of what a pass broadcasts.
QUERY_BLOCK = 16_384
#: Scores that a task computes at once, and counts or rows that it lets wait before it drops those that cannot be among the best.
SCORES = 1 << 20
#: Bins of a refining round, and rows over k that may be left when refining stops.
BINS, SLACK = 512, 32
TOP = np.iinfo(np.int64)


def scaled(flat: np.ndarray, scale: float) -> np.ndarray:
    return np.floor(scale * flat.astype(np.float64))


def scores(queries: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Exact integer inner products; beyond 2**53 by arbitrary-precision integers, held to the range of a long."""
    big = max(1.0, np.abs(queries).max(initial=0)) * max(1.0, np.abs(rows).max(initial=0)) * max(1, rows.shape[1])
    if big < 2**53:
        return (queries @ rows.T).astype(np.int64)
    exact = np.vectorize(int, otypes=[object])
    out = exact(queries) @ exact(rows).T
    return np.clip(out, int(TOP.min), int(TOP.max)).astype(np.int64)


def coarse(score: np.ndarray) -> np.ndarray:
    """A monotone map of any long to a bin of the first round: sign, exponent and six bits of a double's mantissa."""
    big = (score >= 2**53) | (score <= -(2**53))
    bits = np.where(big, score & ~np.int64(2047), score).astype(np.float64).view(np.int64)
    return np.where(bits < 0, -(bits & TOP.max), bits) >> 46


def least(b: int) -> int:
    """The least whole number in or above a coarse bin."""
    key = b << 46
    bits = key if key >= 0 else -key - 2**63
    return math.ceil(struct.unpack("<d", struct.pack("<q", bits))[0])


def blocks(batches: Iterator[pa.RecordBatch], dim: int, scale: float, queries: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids and scaled vectors of the rows that have `dim` components, as many at a time as make SCORES scores."""
    most = max(1, SCORES // max(queries, dim))
    for batch in batches:
        vec = batch.column("vec").cast(pa.large_list(pa.float64()))
        ids = batch.column("id").to_numpy(zero_copy_only=False)
        offs = np.asarray(vec.offsets)
        flat = np.asarray(vec.values)
        ok = np.flatnonzero(np.diff(offs) == dim)
        for at in range(0, len(ok), most):
            own = ok[at : at + most]
            yield ids[own], scaled(flat[(offs[own][:, None] + np.arange(dim)).reshape(-1)], scale).reshape(len(own), dim)


def merged(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    key, where = np.unique(np.concatenate(keys), return_inverse=True)
    return key, np.bincount(where, np.concatenate(counts), len(key)).astype(np.int64)


def tails(key: np.ndarray, n: np.ndarray, want: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Which counts (sorted by query, then bin) may still be of the `want` best of their query, and which of them are in the bin that completes
    those: what lies below it here lies below the kth of all rows."""
    who = key >> 20
    above = np.append(np.cumsum(n[::-1])[::-1], 0)
    upto = above[:-1] - above[np.searchsorted(who, who, "right")]
    keep = upto - n < want[who]
    return keep, keep & (upto >= want[who]), who


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))
    bad = F.exists("vec", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    return rows.where(F.col("id").isNotNull() & F.col("vec").isNotNull() & (F.size("vec") > 0)).where(~bad)


def select_block(rows: DataFrame, ids: np.ndarray, mat: np.ndarray, k: int, scale: float) -> DataFrame:
    """The k best rows of each query of one block: (query_id, rank, vec_id, score)."""
    spark = rows.sparkSession
    dim, nq = mat.shape[1], len(ids)
    held = spark.sparkContext.broadcast((ids, mat))

    def counted(low, width, high):
        goal = want.copy()

        def run(batches):
            qids, q = held.value
            floor = np.full(nq, TOP.min) if low is None else low.copy()
            keys, counts, waiting = [], [], 0

            def settle():
                key, n = merged(keys, counts)
                keep, last, who = tails(key, n, goal)
                b = (key[last] & ((1 << 20) - 1)) - (1 << 19)
                if low is None:
                    some, where = np.unique(b, return_inverse=True)
                    floor[who[last]] = np.array([max(int(TOP.min), least(int(x))) for x in some], dtype=np.int64)[where]
                else:
                    floor[who[last]] = low[who[last]] + b * width[who[last]]
                return [key[keep]], [n[keep]]

            for own, m in blocks(batches, dim, scale, nq):
                s = scores(q, m)
                hit = (s >= floor[:, None]) & (own[None, :] != qids[:, None])
                if high is not None:
                    hit &= s <= high[:, None]
                who, col = np.nonzero(hit)
                s = s[who, col]
                b = coarse(s) if low is None else ((s - low[who]).astype(np.uint64) // width[who].astype(np.uint64)).astype(np.int64)
                key, n = np.unique((who << 20) | (b + (1 << 19)), return_counts=True)
                keys.append(key)
                counts.append(n)
                waiting += len(key)
                if waiting >= SCORES // 2:
                    keys, counts = settle()
                    waiting = 0
            if keys:
                (key,), (n,) = settle()
                yield pa.RecordBatch.from_arrays([pa.array((key >> 20).astype(np.int32)), pa.array(((key & ((1 << 20) - 1)) - (1 << 19)).astype(np.int32)), pa.array(n)], names=["q", "bin", "n"])

        hist = rows.mapInArrow(run, "q int, bin int, n long").groupBy("q", "bin").agg(F.sum("n").alias("n"))
        down = Window.partitionBy("q").orderBy(F.col("bin").desc())
        need = F.element_at(F.lit([int(x) for x in want]), F.col("q") + 1)
        found = hist.withColumn("upto", F.sum("n").over(down)).where((F.col("upto") >= need) & (F.col("upto") - F.col("n") < need))
        return {r[0]: (r[1], r[2], r[3]) for r in found.select("q", "bin", "n", "upto").collect()}  # one row a query of the block

    want = np.full(nq, k, dtype=np.int64)
    low = np.full(nq, TOP.min, dtype=np.int64)
    high = np.full(nq, TOP.max, dtype=np.int64)
    first = counted(None, None, None)
    inside = np.zeros(nq, dtype=np.int64)
    for i, (b, n, upto) in first.items():
        low[i], high[i], inside[i] = max(TOP.min, least(b)), min(TOP.max, least(b + 1) - 1), n
        want[i] -= upto - n
    # Queries with fewer than k rivals keep the whole range. The others narrow the bin of their kth value.
    while True:
        wide = (inside > want + SLACK) & (high > low)
        if not wide.any():
            break
        width = np.array([max(1, -(-(int(h) - int(x) + 1) // BINS)) for x, h in zip(low, high)], dtype=np.int64)
        low_now, high_now = np.where(wide, low, 1), np.where(wide, high, 0)
        for i, (b, n, upto) in counted(low_now, width, high_now).items():
            low[i] = int(low[i]) + b * int(width[i])
            high[i] = min(int(high[i]), int(low[i]) + int(width[i]) - 1)
            inside[i] = n
            want[i] -= upto - n
    floor = low

    def kept(batches):
        qids, q = held.value
        best, waiting = [[np.zeros(0, np.int64)] * 3], 0

        def settle():  # of equal scores a partition needs the k smallest ids at most
            row, own, s = (np.concatenate(x) for x in zip(*best))
            order = np.lexsort((own, -s, row))
            r = row[order]
            rank = np.arange(len(r)) - np.searchsorted(r, r)
            return [[x[order][rank < k] for x in (row, own, s)]]

        for own, m in blocks(batches, dim, scale, nq):
            s = scores(q, m)
            row, col = np.nonzero((s >= floor[:, None]) & (own[None, :] != qids[:, None]))
            best.append([row, own[col], s[row, col]])
            waiting += len(row)
            if waiting >= SCORES // 2:
                best, waiting = settle(), 0
        best = settle()[0]
        if len(best[0]):
            yield pa.RecordBatch.from_arrays([pa.array(qids[best[0]]), pa.array(best[1]), pa.array(best[2])], names=["query_id", "vec_id", "score"])

    by = Window.partitionBy("query_id").orderBy(F.col("score").desc(), F.col("vec_id"))
    best = rows.mapInArrow(kept, "query_id long, vec_id long, score long").withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k)
    out = checkpoint(best.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score"))
    held.destroy()
    return out


def exact_top_k(vectors: DataFrame, queries: DataFrame | None = None, k: int = 10, id_col: str = "vec_id", vec_col: str = "embedding", scale: float = 1024.0) -> DataFrame:
    """Each query's k highest integer inner products over all rows but its own, ties to smaller ids.

    A component x counts as floor(scale * x); a score beyond the range of a long counts as its nearest end. A null id, and a vector that is null, empty or holds a null or
    non-finite component, takes no part. Vectors of different length have no score. An id names one vector: a
    row never answers a query of its own id, and of query rows that share an id the least vector asks. Queries
    go in blocks of QUERY_BLOCK, each with its own passes. No rows or no queries: an empty result.
    """
    rows = usable(vectors, id_col, vec_col)
    asked = usable(queries if queries is not None else vectors.where(F.col(id_col) % 100 == 0), id_col, vec_col).groupBy("id").agg(F.min("vec").alias("vec"))
    out, last = None, None
    while True:
        part = (asked if last is None else asked.where(F.col("id") > last)).orderBy("id").limit(QUERY_BLOCK).toArrow()
        if not part.num_rows:
            break
        ids = part.column("id").to_numpy()
        last = int(ids[-1])
        vecs = [np.asarray(v, dtype=np.float64) for v in part.column("vec").to_pylist()]
        for dim in sorted({len(v) for v in vecs}):
            own = [i for i, v in enumerate(vecs) if len(v) == dim]
            one = select_block(rows, ids[own], scaled(np.stack([vecs[i] for i in own]), scale), k, scale)
            out = one if out is None else out.unionByName(one)
        if part.num_rows < QUERY_BLOCK:
            break
    if out is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    return out


def op1_top_k(spark, sf_dir):
    return exact_top_k(load(spark, sf_dir, "embeddings"))


SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS e
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id,
         CAST(list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 100 = 0 AND c.vec_id <> q.vec_id
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
  FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""
