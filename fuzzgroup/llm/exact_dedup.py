"""Exact duplicate removal by content-defined chunk recipes.

Each text is cut where its own bytes say so; a chunk is known by its SHA-256. A table of all distinct chunks
gives each a short identifier and verifies that no two share one. A text's recipe is its ordered list of
identifiers: equal texts have equal recipes, and only recipes move, never the texts.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import LOWER, LOWER_AZ, UPPER_AZ, Numbered, checkpoint, load, pieces, text_buffer, texts

#: Bytes of the shortest and longest chunk, and one in how many positions is a cut.
LEAST, MOST, ONE_IN = 1 << 10, 1 << 14, 1 << 11


def cut_points(buf: np.ndarray) -> np.ndarray:
    """Positions after which the last four bytes hash to a cut, in order."""
    found = []
    for k in range(4):
        n = (len(buf) - k) // 4
        if n > 0:
            v = np.frombuffer(buf[k : k + 4 * n].tobytes(), dtype="<u4") * np.uint32(0x9E3779B1)
            found.append(np.flatnonzero(v < np.uint32((1 << 32) // ONE_IN)) * 4 + k + 4)
    return np.sort(np.concatenate(found)) if found else np.zeros(0, np.int64)


def chunks(length: int, cuts: np.ndarray) -> list[tuple[int, int]]:
    """Chunk bounds of a text of `length` bytes, given the cut points inside it."""
    out, at = [], 0
    while length - at > MOST or (length - at > LEAST and len(cuts)):
        i = np.searchsorted(cuts, at + LEAST)
        to = int(cuts[i]) if i < len(cuts) and cuts[i] <= at + MOST else at + MOST
        if to >= length:
            break
        out.append((at, to))
        at = to
    return [*out, (at, length)] if length > at or not out else out


def described(docs: DataFrame) -> DataFrame:
    """row, doc_id, the SHA-256 of the normalised text, and the ordered chunk digests of each row."""

    def run(batches):
        for batch in pieces(batches):
            buf, offs = text_buffer(batch.column("text"))
            low = LOWER[buf]
            raw, cuts = low.tobytes(), cut_points(low)
            held = memoryview(raw)
            whole, lists = [], []
            for a, b in zip(offs[:-1].tolist(), offs[1:].tolist()):
                whole.append(hashlib.sha256(held[a:b]).hexdigest())
                own = cuts[np.searchsorted(cuts, a + LEAST) : np.searchsorted(cuts, b)] - a if b - a > LEAST else cuts[:0]
                lists.append([hashlib.sha256(held[a + x : a + y]).digest() for x, y in chunks(b - a, own)])
            yield pa.RecordBatch.from_arrays([batch.column("row"), batch.column("doc_id"), pa.array(whole, pa.string()), pa.array(lists, pa.list_(pa.binary()))], names=["row", "doc_id", "text_sha256", "parts"])

    return docs.mapInArrow(run, "row long, doc_id long, text_sha256 string, parts array<binary>")


def group_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of `docs`: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when identical after lower-casing A-Z; null counts as empty. Of equal texts the row with the
    largest doc_id stays; null ids count as smallest, and of rows that also share their id exactly one stays.
    No rows: an empty result. Other columns are ignored.
    """
    return grouped(texts(docs, id_col, text_col).withColumn("row", F.monotonically_increasing_id())).drop("row")


def grouped(docs: DataFrame) -> DataFrame:
    """group_copies of rows (row, doc_id, text), with their numbers."""
    rows = checkpoint(described(docs))
    # The chunk table: a chunk's identifier is eight bytes of its digest; chunks that would share one are told apart.
    known = rows.select(F.explode("parts").alias("part")).distinct().withColumn("short", F.substring("part", 1, 8))
    clash = known.groupBy("short").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    doubtful = known.join(clash, "short", "left_semi").withColumn("n", F.row_number().over(Window.partitionBy("short").orderBy("part")))
    recipe = F.array_join(F.transform("parts", lambda p: F.hex(F.substring(p, 1, 8))), "")
    if not doubtful.isEmpty():
        told = rows.select("row", F.posexplode("parts").alias("at", "part")).join(doubtful.select("part", "n"), "part", "left")
        ids = told.groupBy("row").agg(F.array_sort(F.collect_list(F.struct("at", F.concat(F.hex(F.substring("part", 1, 8)), F.lit("/"), F.coalesce("n", F.lit(0)).cast("string")).alias("id")))).alias("l"))
        rows = rows.join(ids, "row").withColumn("recipe", F.array_join(F.transform("l", lambda x: x["id"]), ","))
    else:
        rows = rows.withColumn("recipe", F.unhex(recipe))
    groups = rows.groupBy("recipe").agg(F.max(F.struct("doc_id", "row")).alias("keep"), F.count(F.lit(1)).alias("group_size"))
    # A stored table: its join to the rows shuffles both sides anew, so that Spark can split a recipe that many rows share.
    many = checkpoint(groups.where("group_size > 1"))
    done = rows.drop("parts").join(many, "recipe", "left")
    return done.select("doc_id", F.coalesce("keep.doc_id", "doc_id").alias("keep_id"), F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"), F.coalesce(F.col("row") == F.col("keep.row"), F.lit(True)).alias("kept"), "text_sha256", "row")


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs`, all columns, that stay: one of each set of equal texts. Rows are known by their places in files;
    what is no scan of files is written once."""
    numbered = Numbered(docs)
    return numbered.without(grouped(numbered.texts(id_col, text_col)).where(~F.col("kept")))


def op5_exact_dedup(spark, sf_dir):
    return group_copies(load(spark, sf_dir, "documents"))


SQL = f"""
WITH n AS (SELECT doc_id, translate(coalesce(text, ''), '{UPPER_AZ}', '{LOWER_AZ}') AS t FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256
FROM n
"""
