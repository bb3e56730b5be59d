"""Shared pieces of the training-data operators."""

from __future__ import annotations

import ctypes
import hashlib
import random
import sys
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Freed buffers go back to the system at once, as workers share their memory with the executor: no pool of Arrow's own,
# and for the C library a fixed size (option -3) from which blocks are mapped one by one.
pa.set_memory_pool(pa.system_memory_pool())
LIBC = ctypes.CDLL(None) if sys.platform == "linux" else None
if hasattr(LIBC, "mallopt"):
    LIBC.mallopt(-3, 1 << 19)

#: ASCII white space of every word definition here: space and 0x09 to 0x0D.
SPACE = np.zeros(256, dtype=bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
#: Maps A-Z to a-z and leaves every other byte alone.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
UPPER_AZ, LOWER_AZ = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: An odd multiplier, its inverse modulo 2**64, and the constants of the finaliser (fixed values).
MULT = np.uint64(0x9E3779B97F4A7C15)
INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
MIX1, MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def small_batches(spark: SparkSession) -> None:
    """Arrow batches of a few MB, as a row may be long and workers share their memory with the executor."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20))


def texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) alone, whatever else the table holds; a null text is empty."""
    small_batches(docs.sparkSession)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors see; set here only where the session has none and runs on one machine."""
    sc = spark.sparkContext
    found = sc._jsc.sc().getCheckpointDir()
    if not found.isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        sc.setCheckpointDir(named or "/tmp/fuzzgroup-checkpoints")
        found = sc._jsc.sc().getCheckpointDir()
    return found.get()


def checkpoint(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a table in the shared folder, which outlives executors.

    Other than after DataFrame.checkpoint(), the planner knows its true size, so that estimates do not multiply from
    round to round of an iteration.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Bits of a row's number that hold its place in its file; the number of the file stands above them.
IN_FILE = 36


def free_name(docs: DataFrame, name: str) -> str:
    while name in docs.columns:
        name += "_"
    return name


def scans_files(docs: DataFrame) -> bool:
    """Whether rows of `docs` are rows of files, each once: nothing but selections and filters over one scan."""
    plan = docs._jdf.queryExecution().analyzed()
    while plan.getClass().getSimpleName() in ("Project", "Filter", "SubqueryAlias"):
        plan = plan.children().head()
    return plan.getClass().getSimpleName() == "LogicalRelation"


class Numbered:
    """`docs` with a number of each row that every scan agrees on, however files are dealt into tasks: that of its file among
    all of them and its place in it. What is no scan of files is written into the shared folder first."""

    def __init__(self, docs: DataFrame) -> None:
        if not scans_files(docs):
            docs = checkpoint(docs)
        self.docs, self.path = docs, free_name(docs, "_file")
        try:
            self.files = self.listed()
        except AnalysisException:  # files of a format without such places
            self.docs = checkpoint(docs)
            self.files = self.listed()

    def placed(self) -> DataFrame:
        meta, at = self.docs.metadataColumn("_metadata"), free_name(self.docs, "_at")
        return self.docs.select("*", meta["file_path"].alias(self.path), meta["row_index"].alias(at))

    def listed(self) -> DataFrame:
        """(file path, number): as many rows as there are files."""
        names = sorted(r[0] for r in self.placed().select(self.path).distinct().collect())
        return self.docs.sparkSession.createDataFrame(list(zip(names, range(len(names)))) or [("", 0)], "_name string, _number long")

    def rows(self, name: str = "row") -> DataFrame:
        """All columns and the number, which is never null: so all joins by it see the same rows, and Spark deals them out once."""
        placed = self.placed()
        at, number = placed.columns[-1], F.col("_number")
        return placed.join(F.broadcast(self.files), placed[self.path] == self.files["_name"]).select(*[placed[f"`{c}`"] for c in self.docs.columns], F.coalesce(F.shiftleft(number, IN_FILE) + placed[at], F.lit(-1).cast("long")).alias(name))

    def texts(self, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """(row, doc_id, text); a null text is empty."""
        row = free_name(self.docs, "row")
        rows = self.rows(row)
        small_batches(rows.sparkSession)
        return rows.select(F.col(row).alias("row"), F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))

    def without(self, gone: DataFrame) -> DataFrame:
        """The rows, all columns, but those whose number is in `gone` (row)."""
        place, other = free_name(self.docs, "place"), free_name(self.docs, "gone")
        rows = self.rows(place)
        gone = gone.select(F.col("row").alias(other))
        return rows.join(gone, rows[place] == gone[other], "left_anti").drop(place)


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    h = h ^ (h >> np.uint64(30))
    h *= MIX1
    h ^= h >> np.uint64(27)
    h *= MIX2
    h ^= h >> np.uint64(31)
    return h


class PowerTable:
    """Powers of MULT and of its inverse, grown on demand."""

    def __init__(self) -> None:
        self.up = np.ones(1, dtype=np.uint64)
        self.down = np.ones(1, dtype=np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n + (n >> 3), 1 << 16)
            base = np.full(size, MULT, dtype=np.uint64)
            base[0] = 1
            self.up = np.cumprod(base, dtype=np.uint64)
            base[1:] = INVERSE
            self.down = np.cumprod(base, dtype=np.uint64)
        return self.up, self.down


POWERS = PowerTable()


def text_buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a text column end to end and the n+1 offsets of its rows, without a copy."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_string(column.type) and not pa.types.is_large_binary(column.type):
        column = column.cast(pa.large_binary() if pa.types.is_binary(column.type) else pa.large_string())
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    if data is None or len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, dtype=np.uint8)[offs[0] : offs[-1]], offs - offs[0]


def word_spans(buf: np.ndarray, offs: np.ndarray, apart: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte starts and ends of the words of all rows, and the number of words before each row (n+1 values).

    apart: of each byte value, whether it lies between words."""
    if not len(buf):
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offs), np.int64)
    inside = ~apart[buf]
    first = np.zeros(len(buf), dtype=bool)
    first[offs[:-1][offs[:-1] < len(buf)]] = True  # a row begins: no word crosses rows
    begin = inside.copy()
    begin[1:] &= ~inside[:-1] | first[1:]
    stop = inside.copy()
    stop[:-1] &= ~inside[1:] | first[1:]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(stop) + 1
    return starts, ends, np.searchsorted(starts, offs)


PRIME = np.uint64((1 << 61) - 1)
#: Bytes that make one number of a word, and bytes from which a word is named by its digest.
LANE, DIGESTED = 7, 448


def folded(x: np.ndarray) -> np.ndarray:
    return (x & PRIME) + (x >> np.uint64(61))


def times(a: np.ndarray, b: int) -> np.ndarray:
    """a * b modulo 2**61 - 1, for values below 2**61 + 8; the result is below 2**61 + 8 too."""
    half, low = np.uint64(32), np.uint64(0xFFFFFFFF)
    a1, a0, b1, b0 = a >> half, a & low, np.uint64(b >> 32), np.uint64(b & 0xFFFFFFFF)
    mid = a1 * b0 + a0 * b1
    return folded(((a1 * b1) << np.uint64(3)) + (mid >> np.uint64(29)) + ((mid & np.uint64((1 << 29) - 1)) << half) + folded(a0 * b0))


def lanes(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one number; zeros follow the end."""
    return np.ndarray((len(buf) + 1,), "<u8", np.concatenate([buf, np.zeros(8, np.uint8)]).tobytes(), 0, (1,))


class Naming:
    """64-bit names of words.

    A word is a polynomial over its bytes, seven at a time, and its length, modulo 2**61 - 1, at a point that is drawn anew for each
    job: whatever the words are, two of n bytes share a name with odds of n / 2**63, and two of up to seven bytes never. twice() gives
    a second name from another point: both agree with odds of n**2 / 2**125. Words over DIGESTED bytes count as their BLAKE2b digests.
    seed: fixed points, for names that must be the same in every job.
    """

    def __init__(self, seed: int | None = None) -> None:
        r = random.SystemRandom() if seed is None else random.Random(seed)
        self.points = [r.randrange(1 << 60, int(PRIME)) for _ in range(2)]
        self.keys = [np.uint64(r.getrandbits(64)) for _ in range(2)]

    def words(self, buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = False) -> np.ndarray:
        return self.named(buf, starts, ends, lower, 1)[0]

    def twice(self, buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = False) -> list[np.ndarray]:
        return self.named(buf, starts, ends, lower, 2)

    def named(self, buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool, points: int) -> list[np.ndarray]:
        if not len(starts):
            return [np.zeros(0, np.uint64)] * points
        low = LOWER[buf] if lower else buf
        size = ends - starts
        length = size.astype(np.uint64)
        long = np.flatnonzero(size > DIGESTED)
        if len(long):
            held = memoryview(low.tobytes())
            own = b"".join(hashlib.blake2b(held[a:b], digest_size=16).digest() for a, b in zip(starts[long].tolist(), ends[long].tolist()))
            starts, size = starts.copy(), size.copy()
            starts[long], size[long] = len(low) + 16 * np.arange(len(long)), 16
            low = np.concatenate([low, np.frombuffer(own, np.uint8)])
        at, keep = lanes(low), np.array([(1 << 8 * k) - 1 for k in range(LANE + 1)], np.uint64)
        first = np.minimum(size, LANE)
        head = (at[starts] & keep[first]) | (first.astype(np.uint64) << np.uint64(56))
        more, out = np.flatnonzero(size > LANE), []
        for point, key in zip(self.points[:points], self.keys):
            h = head.copy()
            left, place, rest, x = size[more] - LANE, starts[more] + LANE, more, head[more]
            while len(rest):
                x = folded(times(x, point) + (at[place] & keep[np.minimum(left, LANE)]))
                over = left <= LANE
                h[rest[over]] = folded(times(x[over], point) + length[rest[over]])
                go = ~over
                x, left, place, rest = x[go], left[go] - LANE, place[go] + LANE, rest[go]
            h[more] = np.where(h[more] >= PRIME, h[more] - PRIME, h[more])
            out.append(mix(h ^ key))
        return out


def same_bytes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, other: np.ndarray) -> bool:
    """Whether each word is byte for byte the word whose place is in `other`."""
    size = ends - starts
    if (size != size[other]).any():
        return False
    at, keep = lanes(buf), np.array([(1 << 8 * k) - 1 for k in range(8)] + [(1 << 64) - 1], np.uint64)
    a, b = starts, starts[other]
    while len(a):
        if ((at[a] ^ at[b]) & keep[np.minimum(size, 8)]).any():
            return False
        go = np.flatnonzero(size > 8)
        a, b, size = a[go] + 8, b[go] + 8, size[go] - 8
        if len(a) < 64 and len(a):  # a few long ones are left
            raw = buf.tobytes()
            return all(raw[x : x + n] == raw[y : y + n] for x, y, n in zip(a.tolist(), b.tolist(), size.tolist()))
    return True


def joined_names(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Names of neighbours as one name; scrambled at every step, so that nothing of it adds up."""
    return mix(a * MULT + b)


def window_hashes(h: np.ndarray, width: int) -> np.ndarray:
    """A 64-bit fingerprint of every run of `width` consecutive values, made by doubling; rows are not told apart."""
    if len(h) < width:
        return np.zeros(0, np.uint64)
    out, done, power, size = None, 0, h, 1
    while True:
        if width & size:
            if out is None:
                out = power
            else:
                n = len(power) - done
                out = joined_names(out[:n], power[done:])
            done += size
        size *= 2
        if size > width:
            return out[: len(h) - width + 1]
        power = joined_names(power[: -size // 2], power[size // 2 :])


def pieces(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts batches so that no piece but a single row holds over `most` bytes of text."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        _, offs = text_buffer(batch.column(text))
        at = 0
        while at < n:
            upto = max(at + 1, int(np.searchsorted(offs, offs[at] + most, "right")) - 1)
            yield batch.slice(at, upto - at)
            at = upto
    if hasattr(LIBC, "malloc_trim"):
        LIBC.malloc_trim(0)
