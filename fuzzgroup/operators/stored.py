"""A bitmap index that is written once and then answers queries without the table.

A row of the stored table is a block: up to BLOCK table rows whose numbers follow each other. A column is one bit vector
(attribute, encoding, slice) of the block, so that a query reads the vectors that it names and no others. All work on vectors is local
to a block; only counts, or the rows found, leave it. Rows of one block may be stored as several blocks, as counts add up.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.binning import Bins, bucket_codes
from .cluster import kept

#: Table rows of a block, and bytes of vectors that one step of an intersection may make.
BLOCK, ROOM = 1 << 14, 16 << 20
#: Buckets that a pass may be told to go on with, or to send to a cluster: what the driver holds and sends to each task.
MOST = 1_000_000
#: known: one vector of the rows that have a value at all.
LETTERS = {"equality": "e", "range": "r", "sliced": "s", "known": "n"}


def vector(name: str, encoding: str, j: int) -> str:
    return f"{name}__{LETTERS[encoding]}{j}"


@dataclass(frozen=True)
class Between:
    """Ranges lo to hi of an attribute, as an index can answer them."""

    name: str
    lo: int
    hi: int


class BitmapIndex:
    """A stored index: where it is, the ranges of its attributes, and which encodings it has."""

    def __init__(self, spark: SparkSession, path: str, bins: dict[str, Bins], bits: int, encodings: tuple[str, ...]) -> None:
        self.spark, self.path, self.bins, self.bits, self.encodings = spark, path, bins, bits, encodings

    @classmethod
    def write(cls, df: DataFrame, bins: list[Bins], path: str, encodings: tuple[str, ...] = ("equality",), bits: int = 4, ordered: bool = True) -> BitmapIndex:
        """Builds the index of rows with rid in one pass. Nulls have no bit in any range.

        ordered: tasks hold rows of neighbouring numbers, as scans do; nothing is shuffled then. Rows of joins are dealt by number first.
        """
        spec = [(b.name, b.p) for b in bins]
        size = {"sliced": bits, "known": 1}
        parts = ("known", *encodings)
        names = [vector(n, e, j) for n, p in spec for e in parts for j in range(size.get(e, p))]

        def packed(block: int, at: np.ndarray, codes: list[np.ndarray]) -> list:
            out = [block, len(at)]
            live = np.zeros((1, BLOCK), bool)
            live[0, at] = True
            out.append(np.packbits(live, axis=1, bitorder="little")[0].tobytes())
            for (_, p), c in zip(spec, codes):
                some = c >= 0
                for e in parts:
                    on = np.zeros((size.get(e, p), BLOCK), bool)
                    if e == "known":
                        on[0, at[some]] = True
                    elif e == "equality":
                        on[c[some], at[some]] = True
                    elif e == "range":
                        on[:, at[some]] = c[some][None, :] <= np.arange(p)[:, None]
                    else:
                        on[:, at[some]] = (c[some][None, :] >> np.arange(bits)[:, None]) & 1
                    out += [x.tobytes() for x in np.packbits(on, axis=1, bitorder="little")]
            return out

        def build(batches):
            done, now, held = [], None, []

            def close():
                if held:
                    at = np.concatenate([h[0] for h in held])
                    done.append(packed(now, at, [np.concatenate([h[1][k] for h in held]) for k in range(len(spec))]))
                    held.clear()

            def emit():
                out = pa.RecordBatch.from_arrays([pa.array([r[0] for r in done], pa.int64()), pa.array([r[1] for r in done], pa.int32()), *(pa.array([r[k] for r in done], pa.binary()) for k in range(2, 3 + len(names)))], names=["seg", "rows", "live", *names])
                done.clear()
                return out

            for batch in batches:
                rid = batch.column("rid").to_numpy()
                codes = [batch.column(f"c{k}").to_numpy(zero_copy_only=False) for k in range(len(spec))]
                block = rid // BLOCK
                begin = np.flatnonzero(np.concatenate([[True], block[1:] != block[:-1]])) if len(rid) else []
                for a, b in zip(begin, [*begin[1:], len(rid)]):
                    if block[a] != now:
                        close()
                        now = int(block[a])
                    held.append((rid[a:b] % BLOCK, [c[a:b] for c in codes]))
                if len(done) >= 32:
                    yield emit()
            close()
            if done:
                yield emit()

        rows = df.select("rid", *[F.coalesce(b.code(), F.lit(-1)).cast("int").alias(f"c{k}") for k, b in enumerate(bins)])
        if not ordered:
            rows = rows.repartitionByRange("rid").sortWithinPartitions("rid")
        rows.mapInArrow(build, "seg long, rows int, live binary, " + ", ".join(f"`{n}` binary" for n in names)).write.option("compression", "zstd").mode("overwrite").parquet(f"{path}/vectors")
        meta = [(k, b.name, float(b.lo), float(b.hi), b.p, list(map(float, b.edges)) if b.edges else None, bits, list(encodings)) for k, b in enumerate(bins)]
        df.sparkSession.createDataFrame(meta, "k int, name string, lo double, hi double, p int, edges array<double>, bits int, encodings array<string>").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")
        return cls(df.sparkSession, path, {b.name: b for b in bins}, bits, encodings)

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> BitmapIndex | None:
        """The index stored at a place, or None."""
        try:
            meta = spark.read.parquet(f"{path}/meta").orderBy("k").collect()
        except AnalysisException:
            return None
        whole = lambda x: int(x) if x == int(x) else x
        bins = {r["name"]: Bins(r["name"], whole(r.lo), whole(r.hi), r.p, tuple(r.edges) if r.edges else None) for r in meta}
        return cls(spark, path, bins, meta[0].bits, tuple(meta[0].encodings))

    def read(self, columns: list[str]) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/vectors").select("seg", "rows", "live", *dict.fromkeys(columns))

    def slices(self, name: str, encoding: str = "equality") -> list[str]:
        return [vector(name, encoding, j) for j in range(self.bits if encoding == "sliced" else self.bins[name].p)]

    def sizes(self, names: list[str]) -> list[int]:
        return [self.bins[n].p for n in names]


# -- vectors of a block ------------------------------------------------------------------------------------


def words(batch: pa.RecordBatch, name: str) -> np.ndarray:
    """A column of vectors as a matrix of 64-bit words, one row per block."""
    col = batch.column(name)
    offs = np.frombuffer(col.buffers()[1], np.int32)[col.offset : col.offset + len(col) + 1]
    return np.frombuffer(col.buffers()[2], np.uint8)[offs[0] : offs[-1]].reshape(len(col), -1).view("<u8")


def count(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x).sum(axis=-1, dtype=np.int64)


def crossed(ids: np.ndarray, vecs: np.ndarray, slices: np.ndarray, among: np.ndarray | None, drop: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """(ids, vectors, counts, ANDs) of each vector with each slice; empty ones go (drop), and so do ids not in `among`."""
    p, out, ands = len(slices), [], 0
    step = max(1, ROOM // max(1, slices.nbytes))
    for at in range(0, len(ids), step):
        new = ids[at : at + step, None] * p + np.arange(p)
        asked = np.ones(new.shape, bool) if among is None else np.isin(new, among)
        ands += int(asked.sum())
        if among is None:
            x = vecs[at : at + step, None, :] & slices[None]
            x, new = x.reshape(-1, x.shape[-1]), new.reshape(-1)
        else:
            i, j = np.nonzero(asked)
            x, new = vecs[at + i] & slices[j], new[asked]
        n = count(x)
        keep = n > 0 if drop else np.ones(len(n), bool)
        out.append((new[keep], x[keep], n[keep]))
    if not out:
        return ids[:0], vecs[:0], np.zeros(0, np.int64), 0
    return *(np.concatenate(y) for y in zip(*out)), ands


def le(slices: list[np.ndarray], live: np.ndarray, c: int) -> tuple[np.ndarray, int]:
    """Rows of digits up to c from bit slices, and the operations it takes."""
    below, same, ops = np.zeros_like(live), live, 0
    for j in range(len(slices) - 1, -1, -1):
        if c >> j & 1:
            below, same, ops = below | (same & ~slices[j]), same & slices[j], ops + 3
        else:
            same, ops = same & ~slices[j], ops + 1
    return below | same, ops + 1


def wanted(index: BitmapIndex, where: list[Between], encoding: str) -> list[str]:
    """The vectors that a conjunction is answered from."""
    out = []
    for b in where:
        p = index.bins[b.name].p
        if encoding == "equality":
            own = range(b.lo, b.hi + 1)
            own = own if 2 * len(own) <= p + 1 else [j for j in range(p) if j not in own]
        elif encoding == "range":
            own = [b.hi, *([b.lo - 1] if b.lo else [])]
        else:
            own = range(index.bits)
        out.append(vector(b.name, "known", 0))
        out += [vector(b.name, encoding, j) for j in own]
    return out


def answered(batch: pa.RecordBatch, sizes: dict[str, int], bits: int, where: list[Between], encoding: str) -> tuple[np.ndarray, int]:
    """The vectors of a conjunction, a row per block, and the operations on whole vectors that it takes."""
    live = words(batch, "live")
    out, ops = None, 0
    for b in where:
        p, get = sizes[b.name], lambda j, b=b: words(batch, vector(b.name, encoding, j))
        if encoding == "equality":
            own = range(b.lo, b.hi + 1)
            few = own if 2 * len(own) <= p + 1 else [j for j in range(p) if j not in own]
            x = np.zeros_like(live)
            for j in few:
                x = x | get(j)
            ops += max(0, len(few) - 1)
            if few is not own:
                x, ops = words(batch, vector(b.name, "known", 0)) & ~x, ops + 1
        elif encoding == "range":
            x = get(b.hi)
            if b.lo:
                x, ops = x ^ get(b.lo - 1), ops + 1
        else:
            s, some = [get(j) for j in range(bits)], words(batch, vector(b.name, "known", 0))
            x, n = le(s, some, b.hi)
            ops += n
            if b.lo:
                y, n = le(s, some, b.lo - 1)
                x, ops = x & ~y, ops + n + 1
        if out is None:
            out = x
        else:
            out, ops = out & x, ops + 1
    return (live, 0) if out is None else (out, ops)


# -- answers from the index alone ----------------------------------------------------------------------------


def predicate_vector(index: BitmapIndex, where: list[Between], encoding: str = "equality") -> DataFrame:
    """(seg, bits, n, ops): the vector of a conjunction over any attributes, block by block; ops is the same in each."""
    sizes, bits = {n: b.p for n, b in index.bins.items()}, index.bits

    def run(batches):
        for batch in batches:
            x, ops = answered(batch, sizes, bits, where, encoding)
            yield pa.RecordBatch.from_arrays([batch.column("seg"), pa.array([r.tobytes() for r in x], pa.binary()), pa.array(count(x)), pa.array([ops] * len(x), pa.int64())], names=["seg", "bits", "n", "ops"])

    return index.read(wanted(index, where, encoding)).mapInArrow(run, "seg long, bits binary, n long, ops long")


def rows_of(vectors: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(keep.., rid) of the rows whose bit is set in vectors (seg, bits)."""

    def run(batches):
        for batch in batches:
            x, seg = words(batch, "bits").view(np.uint8), batch.column("seg").to_numpy()
            for i in range(len(x)):
                at = np.flatnonzero(np.unpackbits(x[i], bitorder="little"))
                if len(at):
                    yield pa.RecordBatch.from_arrays([*(pa.array([batch.column(k)[i].as_py()] * len(at), batch.column(k).type) for k in keep), pa.array(seg[i] * BLOCK + at)], names=[*keep, "rid"])

    types = {f.name: f.dataType.simpleString() for f in vectors.schema}
    return vectors.select("seg", "bits", *keep).mapInArrow(run, ", ".join([*(f"{k} {types[k]}" for k in keep), "rid long"]))


def trace(index: BitmapIndex, names: list[str], order: str = "prefix", where: list[Between] | None = None, filter_at: str = "range", among: list[np.ndarray | None] | None = None, depth: int | None = None) -> DataFrame:
    """(what, depth, id, n): nonempty prefixes of the grid with their rows (what = 'bucket'), and the operations on vectors of
    blocks that were carried out ('and', 'count').

    order: prefix (empty intersections go at once) or full (the product of all ranges); where: rows that qualify, intersected with every
    range (filter_at range) or every bucket (bucket); among: of each depth the ids to go on with; depth: attributes to stop at.
    """
    where = where or []
    sizes, all_p, bits = index.sizes(names), {n: b.p for n, b in index.bins.items()}, index.bits
    upto, among = depth or len(names), among or [None] * len(names)
    cols = [c for n in names[:upto] for c in index.slices(n)]

    def run(batches):
        for batch in batches:
            keep, _ = answered(batch, all_p, bits, where, "equality")
            held = [[words(batch, vector(n, "equality", j)) for j in range(p)] for n, p in zip(names[:upto], sizes)]
            out: dict[tuple, int] = {}

            def add(what, d, ids, n):
                for i, x in zip(ids, n):
                    out[what, d, int(i)] = out.get((what, d, int(i)), 0) + int(x)

            for i in range(batch.num_rows):
                ids, vecs = np.zeros(1, np.int64), batch_live(batch, i)
                for d in range(upto):
                    s = np.stack([v[i] for v in held[d]])
                    if where and filter_at == "range":
                        s = s & keep[i]
                        add("and", d + 1, [0], [len(s)])
                    ids, vecs, n, ands = crossed(ids, vecs, s, among[d], order == "prefix")
                    if d:
                        add("and", d + 1, [0], [ands])
                    if where and filter_at == "bucket" and d == upto - 1:
                        vecs = vecs & keep[i]
                        n = count(vecs)
                        add("and", d + 1, [0], [len(vecs)])
                    add("count", d + 1, [0], [len(n)])
                    some = n > 0
                    add("bucket", d + 1, ids[some], n[some])
            z = list(out.items())
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k, _ in z], pa.string()), pa.array([k[1] for k, _ in z], pa.int32()), pa.array([k[2] for k, _ in z], pa.int64()), pa.array([n for _, n in z], pa.int64())], names=["what", "depth", "id", "n"])

    read = index.read([*cols, *wanted(index, where, "equality")])
    return read.mapInArrow(run, "what string, depth int, id long, n long").groupBy("what", "depth", "id").agg(F.sum("n").alias("n"))


def batch_live(batch: pa.RecordBatch, i: int) -> np.ndarray:
    return words(batch, "live")[i : i + 1]


def grid(index: BitmapIndex, names: list[str], **how) -> DataFrame:
    """(g0.., bucket_id, n): the grid, from vectors alone."""
    return with_bucket_codes(trace(index, names, **how).where((F.col("what") == "bucket") & (F.col("depth") == len(names))).select(F.col("id").alias("bucket_id"), "n"), index.sizes(names))


def with_bucket_codes(buckets: DataFrame, sizes: list[int]) -> DataFrame:
    return buckets.select(*[c.alias(f"g{k}") for k, c in enumerate(bucket_codes(F.col("bucket_id"), sizes))], "bucket_id", "n")


def operations(traced: DataFrame, sizes: list[int]) -> DataFrame:
    """(depth, prefixes, vector_and): nonempty prefixes that were met at each depth, and the intersections of whole vectors that making them
    took: each prefix met before with each range, whatever the number of blocks."""
    found = traced.where("what = 'bucket'").groupBy("depth").agg(F.count(F.lit(1)).alias("prefixes"))
    before = found.select((F.col("depth") + 1).alias("depth"), F.col("prefixes").alias("earlier"))
    p = F.element_at(F.array(*[F.lit(x) for x in sizes]), F.col("depth"))
    return found.join(before, "depth", "left").select("depth", "prefixes", F.coalesce(F.col("earlier") * p, F.lit(0)).cast("long").alias("vector_and"))


@dataclass
class Built:
    """Buckets with their rows, and what it took: rounds over the index, buckets counted, and buckets of the whole grid."""

    buckets: DataFrame
    rounds: int
    counted: int
    whole: int


def bounded(ids: list, what: str) -> np.ndarray:
    if len(ids) > MOST:
        raise ValueError(f"over {MOST} {what}: use fewer ranges or a higher threshold")
    return np.array(ids, np.int64)


def pruned_grid(index: BitmapIndex, names: list[str], theta: int, prune_last: bool = True) -> Built:
    """The grid without buckets any prefix of which holds under theta rows, made attribute by attribute: a thin prefix is never extended.

    One round over the index for each attribute, which reads the vectors of the attributes so far; MOST prefixes at most go on.
    """
    sizes, among, made = index.sizes(names), [None] * len(names), 0
    whole = int(np.prod([float(p) for p in sizes]))
    for d in range(1, len(names) + 1):
        found = kept(trace(index, names, among=among, depth=d).where((F.col("what") == "bucket") & (F.col("depth") == d)).select("id", "n"))
        made += (1 if d == 1 else len(prefixes)) * sizes[d - 1]
        if d == len(names):
            break
        prefixes = bounded([r.id for r in found.where(F.col("n") >= theta).limit(MOST + 1).collect()], "prefixes")
        among[d - 1] = prefixes
        if not len(prefixes):
            found = found.where("false")
            break
    last = found.where(F.col("n") >= theta) if prune_last else found
    return Built(with_bucket_codes(last.select(F.col("id").alias("bucket_id"), "n"), sizes), d, made, whole)


def prefixes_of(buckets: np.ndarray, sizes: list[int]) -> list[np.ndarray]:
    """Of each depth, the prefixes of these buckets."""
    out = [np.unique(buckets)]
    for p in sizes[:0:-1]:
        out.append(np.unique(out[-1] // p))
    return out[::-1]


def split_grid(index: BitmapIndex, names: list[str], min_rows: int, max_buckets: int) -> Built:
    """(level, g0.., n): buckets halved in every attribute, level by level, by one more bit slice of each attribute.

    The index must have the sliced encoding of 2 ** bits ranges. Rounds read only slices of the levels so far; a bucket of under
    min_rows rows stays as it is, and all stop once a level leaves over max_buckets buckets.
    """
    m, bits = len(names), index.bits
    active, done, made, total = [tuple([0] * m)], None, 0, 0
    for level in range(1, bits + 1):
        cols = [*(vector(n, "known", 0) for n in names), *(vector(n, "sliced", bits - j) for n in names for j in range(1, level + 1))]
        parents = sorted(active)

        def run(batches, level=level, parents=parents):
            for batch in batches:
                live = np.bitwise_and.reduce([words(batch, vector(n, "known", 0)) for n in names])
                digit = [[words(batch, vector(n, "sliced", bits - j)) for j in range(1, level + 1)] for n in names]
                out: dict[tuple, int] = {}
                for i in range(batch.num_rows):
                    cache: dict[tuple, np.ndarray] = {}

                    def part(codes, upto, i=i, cache=cache):  # the vector of a bucket of level `upto`, by that of its parent
                        if not upto:
                            return live[i]
                        if (codes, upto) not in cache:
                            x = part(tuple(c >> 1 for c in codes), upto - 1)
                            for k, c in enumerate(codes):
                                s = digit[k][upto - 1][i]
                                x = x & (s if c & 1 else ~s)
                            cache[codes, upto] = x
                        return cache[codes, upto]

                    for parent in parents:
                        if part(parent, level - 1).any():
                            for low in itertools.product((0, 1), repeat=m):
                                codes = tuple(2 * c + b for c, b in zip(parent, low))
                                n = int(count(part(codes, level)))
                                if n:
                                    out[codes] = out.get(codes, 0) + n
                z = list(out.items())
                yield pa.RecordBatch.from_arrays([*(pa.array([c[k] for c, _ in z], pa.int32()) for k in range(m)), pa.array([n for _, n in z], pa.int64())], names=[*(f"g{k}" for k in range(m)), "n"])

        g = [f"g{k}" for k in range(m)]
        now = kept(index.read(cols).mapInArrow(run, ", ".join(f"{c} int" for c in g) + ", n long").groupBy(*g).agg(F.sum("n").alias("n")))
        made += len(active) << m
        large = now.where(F.col("n") >= min_rows)
        size = now.count()
        last = level == bits or total + size > max_buckets or large.isEmpty()
        piece = (now if last else now.where(F.col("n") < min_rows)).select(F.lit(level).alias("level"), *g, "n")
        done = piece if done is None else done.unionByName(piece)
        if last:
            break
        active = [tuple(r) for r in large.select(*g).limit(MOST + 1).collect()]
        bounded(active, "buckets")
        total += size - len(active)
    return Built(kept(done), level, made, 1 << bits * m)


# -- clusters ------------------------------------------------------------------------------------------------


def grid_map(mapping: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Buckets in order and the cluster of each."""
    found = mapping.where("cluster_id is not null").select("bucket_id", "cluster_id").limit(MOST + 1).toPandas().sort_values("bucket_id")
    return bounded(found["bucket_id"].tolist(), "buckets"), found["cluster_id"].to_numpy(np.int64)


def grid_clusters(index: BitmapIndex, names: list[str], mapping: DataFrame, where: list[Between] | None = None):
    """The vectors that are read, and a function from a batch to the clusters' vectors of each of its blocks: (ids, vectors) of unions
    of the vectors of each cluster's buckets."""
    sizes, all_p, bits, where = index.sizes(names), {n: b.p for n, b in index.bins.items()}, index.bits, where or []
    buckets, cluster = grid_map(mapping)
    among = prefixes_of(buckets, sizes)
    cols = [*(c for n in names for c in index.slices(n)), *wanted(index, where, "equality")]

    def clusters(batch: pa.RecordBatch):
        keep, _ = answered(batch, all_p, bits, where, "equality")
        for i in range(batch.num_rows):
            ids, vecs = np.zeros(1, np.int64), keep[i : i + 1]
            for d, (n, p) in enumerate(zip(names, sizes)):
                ids, vecs, _, _ = crossed(ids, vecs, np.stack([words(batch, vector(n, "equality", j))[i] for j in range(p)]), among[d])
            own = cluster[np.searchsorted(buckets, ids)] if len(ids) else ids
            found = np.unique(own)
            yield found, np.stack([np.bitwise_or.reduce(vecs[own == c]) for c in found]) if len(found) else vecs[:0]

    return cols, clusters


def split_clusters(index: BitmapIndex, names: list[str], mapping: DataFrame, where: list[Between] | None = None):
    """grid_clusters() for buckets of several levels (level, g0.., cluster_id), from bit slices."""
    m, bits, all_p, where = len(names), index.bits, {n: b.p for n, b in index.bins.items()}, where or []
    rows = [tuple(r) for r in mapping.where("cluster_id is not null").select("cluster_id", "level", *[f"g{k}" for k in range(m)]).limit(MOST + 1).collect()]
    bounded(rows, "buckets")
    cols = [*(c for n in names for c in [vector(n, "known", 0), *index.slices(n, "sliced")]), *wanted(index, where, "equality")]

    def clusters(batch: pa.RecordBatch):
        keep = answered(batch, all_p, bits, where, "equality")[0] & np.bitwise_and.reduce([words(batch, vector(n, "known", 0)) for n in names])
        digit = [[words(batch, vector(n, "sliced", bits - j)) for j in range(1, bits + 1)] for n in names]
        for i in range(batch.num_rows):
            cache: dict[tuple, np.ndarray] = {}

            def part(codes, upto, i=i, cache=cache):
                if not upto:
                    return keep[i]
                if (codes, upto) not in cache:
                    x = part(tuple(c >> 1 for c in codes), upto - 1)
                    for k, c in enumerate(codes):
                        s = digit[k][upto - 1][i]
                        x = x & (s if c & 1 else ~s)
                    cache[codes, upto] = x
                return cache[codes, upto]

            out: dict[int, np.ndarray] = {}
            for c, level, *codes in rows:
                x = part(tuple(codes), level)
                if x.any():
                    out[c] = out[c] | x if c in out else x
            found = np.array(sorted(out), np.int64)
            yield found, np.stack([out[c] for c in found.tolist()]) if len(found) else keep[:0]

    return cols, clusters


def cluster_vectors(index: BitmapIndex, made) -> DataFrame:
    """(cluster_id, seg, bits): the vectors that grid_clusters() or split_clusters() make."""
    cols, clusters = made

    def run(batches):
        for batch in batches:
            seg, out = batch.column("seg").to_pylist(), []
            for i, (ids, vecs) in enumerate(clusters(batch)):
                out += [(int(c), seg[i], v.tobytes()) for c, v in zip(ids, vecs)]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int32()), pa.array([x[1] for x in out], pa.int64()), pa.array([x[2] for x in out], pa.binary())], names=["cluster_id", "seg", "bits"])

    return index.read(cols).mapInArrow(run, "cluster_id int, seg long, bits binary")


def left_over(index: BitmapIndex, made) -> DataFrame:
    """(seg, bits): live rows in no cluster: the complement of the union of all cluster vectors."""
    cols, clusters = made

    def run(batches):
        for batch in batches:
            live, out = words(batch, "live"), []
            for i, (_, vecs) in enumerate(clusters(batch)):
                out.append((live[i] & ~np.bitwise_or.reduce(vecs) if len(vecs) else live[i]).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("seg"), pa.array(out, pa.binary())], names=["seg", "bits"])

    return index.read(cols).mapInArrow(run, "seg long, bits binary")


# -- ranking -------------------------------------------------------------------------------------------------


def rank_grid(index: BitmapIndex, made, rank: list[str], seen: list[list[int]] | None = None, at_least: int = 0, only: np.ndarray | None = None) -> DataFrame:
    """(cluster_id, h0.., n): each cluster's vector intersected with the vectors of the ranking attributes.

    seen: of each attribute the ranges taken so far, the good end first; only vectors of these are read, and only buckets are counted one of whose ranges
    is among those after the first `at_least`; only: the clusters asked for.
    """
    cols, clusters = made
    seen = seen or [list(range(p)) for p in index.sizes(rank)]
    r = len(rank)

    def run(batches):
        for batch in batches:
            out: dict[tuple, int] = {}
            held = [[words(batch, vector(n, "equality", j)) for j in own] for n, own in zip(rank, seen)]
            for i, (ids, vecs) in enumerate(clusters(batch)):
                for c, v in zip(ids.tolist(), vecs):
                    if only is not None and c not in only:
                        continue
                    now, x = np.zeros(1, np.int64), v[None]
                    for d in range(r):
                        now, x, n, _ = crossed(now, x, np.stack([s[i] for s in held[d]]), None)
                    for b, k in zip(now.tolist(), n.tolist()):
                        at = []
                        for own in seen[::-1]:
                            b, j = divmod(b, len(own))
                            at.append(j)
                        if max(at) >= at_least:
                            key = (c, *(own[j] for own, j in zip(seen, at[::-1])))
                            out[key] = out.get(key, 0) + k
            z = list(out.items())
            yield pa.RecordBatch.from_arrays([*(pa.array([x[k] for x, _ in z], pa.int32()) for k in range(r + 1)), pa.array([n for _, n in z], pa.int64())], names=["cluster_id", *(f"h{k}" for k in range(r)), "n"])

    h = [f"h{k}" for k in range(r)]
    read = index.read([*cols, *(vector(n, "equality", j) for n, own in zip(rank, seen) for j in own)])
    return read.mapInArrow(run, "cluster_id int, " + ", ".join(f"{c} int" for c in h) + ", n long").groupBy("cluster_id", *h).agg(F.sum("n").alias("n"))


def candidate_rows(index: BitmapIndex, made, rank: list[str], candidates: DataFrame) -> DataFrame:
    """(cluster_id, rid): rows of the candidate buckets (cluster_id, h0..), by the union of their vectors."""
    cols, clusters = made
    r = len(rank)
    rows = candidates.select("cluster_id", *[f"h{k}" for k in range(r)]).limit(MOST + 1).toPandas().to_numpy(np.int64)
    bounded(rows, "candidate buckets")
    by_cluster = {int(c): rows[rows[:, 0] == c][:, 1:] for c in np.unique(rows[:, 0])} if len(rows) else {}
    used = [sorted({int(x) for x in rows[:, k + 1]}) if len(rows) else [] for k in range(r)]

    def run(batches):
        for batch in batches:
            seg, out = batch.column("seg").to_pylist(), []
            for i, (ids, vecs) in enumerate(clusters(batch)):
                for c, v in zip(ids.tolist(), vecs):
                    found = np.zeros_like(v)
                    for h in by_cluster.get(c, ()):
                        x = v
                        for n, j in zip(rank, h):
                            x = x & words(batch, vector(n, "equality", int(j)))[i]
                        found |= x
                    if found.any():
                        out.append((c, seg[i], found.tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int32()), pa.array([x[1] for x in out], pa.int64()), pa.array([x[2] for x in out], pa.binary())], names=["cluster_id", "seg", "bits"])

    read = index.read([*cols, *(vector(n, "equality", j) for n, own in zip(rank, used) for j in own)])
    return rows_of(read.mapInArrow(run, "cluster_id int, seg long, bits binary"), ("cluster_id",))


@dataclass
class Steps:
    """What a lock step found: complete buckets with their bounds, the depth of each cluster, buckets counted, and rounds."""

    bounded: DataFrame
    depths: DataFrame
    counted: int
    rounds: int
    whole: int


def lockstep_grid(index: BitmapIndex, made, rank: list[str], scorer, k: int, strict: bool = True) -> Steps:
    """Ranking grids that take one more range of every attribute at each step, from the good end, until each cluster's k best are sure.

    Buckets beyond the ranges taken are never counted, their vectors never read. A round over the index takes as many steps as all rounds
    before it (1, 1, 2, 4, ..); a cluster stops at the first step at which complete buckets that nothing unseen can beat hold k rows.
    """
    from .rank import score_bounds

    bins = [index.bins[n] for n in rank]
    p, r = bins[0].p, len(rank)
    weights = [w for _, w in scorer.weights]
    order = [list(range(p - 1, -1, -1)) if w > 0 else list(range(p)) for w in weights]
    best = [max(w * int(b.lo * p), w * int(b.hi * p)) for w, b in zip(weights, bins)]

    def cap(s: int) -> int:
        """What p times a score stays under with an attribute beyond its s-th range taken."""
        if s >= p:
            return -(2**62)
        ends = [(w * (int(b.lo * p) + (p - s) * int(b.hi - b.lo))) if w > 0 else w * (int(b.lo * p) + s * int(b.hi - b.lo)) for w, b in zip(weights, bins)]
        return max(sum(best) - best[i] + ends[i] for i in range(r))

    need = F.greatest(*[F.lit(0), *[(F.lit(p) - F.col(f"h{i}")) if w > 0 else F.col(f"h{i}") + 1 for i, w in enumerate(weights)]])
    found, done, only, s, upto, rounds = None, {}, None, 0, 0, 0
    while True:
        before, upto = upto, min(p, max(1, 2 * upto))
        part = score_bounds(rank_grid(index, made, rank, [o[:upto] for o in order], before, only), scorer, bins).withColumn("need", need)
        found = kept(part if found is None else found.unionByName(part))
        rounds += 1
        clusters = {r.cluster_id for r in found.select("cluster_id").distinct().collect()} - set(done)
        for s in range(before + 1, upto + 1):
            sure = (F.col("need") <= s) & ((F.col("lo") >= cap(s)) if strict else (F.col("lo") > cap(s)))
            full = {x.cluster_id for x in found.where(sure).groupBy("cluster_id").agg(F.sum("n").alias("m")).where(F.col("m") >= k).collect()}
            for c in (full & clusters) - set(done):
                done[c] = s
        if upto == p:
            done |= {c: p for c in clusters - set(done)}
            break
        if only is None:
            every = {x for x in all_clusters(index, made)}
        if every <= set(done):
            break
        only = np.array(sorted(every - set(done)), np.int64)
    spark = index.spark
    depths = spark.createDataFrame(sorted(done.items()) or [(None, None)], "cluster_id int, depth int").where("cluster_id is not null")
    return Steps(found, depths, found.count(), rounds, p**r)


def all_clusters(index: BitmapIndex, made) -> list[int]:
    """The clusters that have rows."""
    return [r.cluster_id for r in cluster_vectors(index, made).select("cluster_id").distinct().collect()]
