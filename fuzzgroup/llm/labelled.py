"""Bounded samples of labelled texts, to fit classifiers on."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import texts

#: Rows and bytes of text of a sample: all that a driver ever gets.
ROWS, BYTES = 6000, 32 << 20


def sample(docs: DataFrame, labels: DataFrame, label: str, keep=None, rows: int = ROWS, most: int = BYTES, id_col: str = "doc_id", even: bool = False) -> tuple[list[str], list[int]]:
    """Texts and labels of at most `rows` labelled documents, the same for the same tables.

    Ids are taken by hash, and the bytes are filled in the same order; a text that does
    not fit the rest of them is passed over. Null labels and ids are left out; keep: a condition on doc_id; even: half
    of the rows, and of the bytes, from each of the labels 0 and 1.
    """
    known = labels.select(F.col(id_col).cast("long").alias("doc_id"), F.col(label).cast("int").alias("label")).where(F.col("doc_id").isNotNull() & F.col("label").isNotNull())
    if keep is not None:
        known = known.where(keep)
    known = known.groupBy("doc_id").agg(F.max("label").alias("label"))
    first = lambda df, n: df.orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    asked = first(known.where("label = 1"), rows // 2).unionByName(first(known.where("label = 0"), rows // 2)) if even else first(known, rows)
    found = texts(docs, id_col).join(F.broadcast(asked), "doc_id")
    sizes = found.groupBy("doc_id", "label").agg(F.max(F.octet_length("text")).alias("size")).select("*", F.xxhash64("doc_id").alias("at")).collect()
    room, ids = {k: most // 2 for k in (0, 1)} if even else {None: most}, []
    for r in sorted(sizes, key=lambda r: (r.at, r.doc_id)):
        k = r.label if even else None
        if r.size <= room[k]:
            room[k] -= r.size
            ids.append(r.doc_id)
    if len(ids) < len(sizes):
        cut = docs.sparkSession.createDataFrame([(i,) for i in ids] or [(None,)], "doc_id long")
        found = found.join(F.broadcast(cut), "doc_id", "left_semi")
    got = sorted(found.dropDuplicates(["doc_id"]).collect(), key=lambda r: r.doc_id)
    return [r.text for r in got], [int(r.label) for r in got]
