"""Cost-balanced packing of token sequences.

A piece of n tokens is taken to cost LINEAR * n + QUADRATIC * n * n, as attention stays inside a piece. Pieces
are assigned in descending order to the sequence of the lowest cost that still has room. Each task packs what it
has read, pool by pool, so that nothing is shuffled and no pool grows with the input; a pool's capacity equals
its tokens (full sequences, and powers of two for what is left over), so that no sequence needs padding.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .bpe import WORD_BPE, coder
from .common import load, pieces, texts

LENGTH, END = 2048, 1
#: Tokens of a pool, and the cost of a token and of a pair of tokens that attend to each other.
POOL, LINEAR, QUADRATIC = 1 << 20, 1.0, 1 / 1024
#: Whole chunks and pieces of chunks a worker remembers, and bytes of text taken at a time: a worker keeps what it remembers through all later stages of its executor.
REMEMBERED, PARTS, BATCH = 100_000, 200_000, 2 << 20
OUT = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary"


def capacities(tokens: int, length: int) -> np.ndarray:
    """Full sequences, and the powers of two that add up to the rest."""
    full, rest = divmod(tokens, length)
    return np.array([length] * full + [1 << b for b in range(rest.bit_length())[::-1] if rest >> b & 1], dtype=np.int64)


def assign(sizes: np.ndarray, room: np.ndarray) -> list[tuple[int, int, int, int, int]]:
    """(item, start in item, length, sequence, offset) of each piece; the rooms add up to the sizes.

    Items go in descending order, ties to the earlier, each to the cheapest sequence with room for it, ties to the
    earlier. An item that fits nowhere fills the roomiest sequence and goes on with what is left of it.
    """
    left, cost, at, out = room.copy(), np.zeros(len(room)), np.zeros(len(room), dtype=np.int64), []
    for item in np.argsort(-sizes, kind="stable").tolist():
        start, n = 0, int(sizes[item])
        while n:
            fits = left >= n
            if fits.any():
                to, put = int(np.argmin(np.where(fits, cost, np.inf))), n
            else:
                to = int(np.argmax(left))
                put = int(left[to])
            out.append((item, start, put, to, int(at[to])))
            left[to] -= put
            at[to] += put
            cost[to] += LINEAR * put + QUADRATIC * put * put
            start += put
            n -= put
    return out


def pack(docs: DataFrame, path: str = WORD_BPE, length: int = LENGTH, end: int = END, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, ids (null unless asked for).

    A document is its ids and then `end`; each id lies in exactly one piece. A null text is empty and packs its
    `end` alone; a null id stays null; repeated rows are packed each; no rows give no pieces; other columns are
    ignored. A sequence's number holds the task that packed it, so that the numbers are unique and stable.
    """
    stop = np.array([end], dtype="<u4")

    def run(batches):
        c, made = coder(path, False, REMEMBERED, PARTS), TaskContext.get().partitionId() << 32
        held: list[tuple] = []
        tokens = 0

        def flush():
            nonlocal held, tokens, made
            out = []
            tails = []
            for key, ids in held:
                whole = len(ids) // length * length
                for s in range(0, whole, length):
                    out.append((key, ids, s, length, made, 0))
                    made += 1
                if whole < len(ids):
                    tails.append((key, ids, whole))
            sizes = np.array([len(ids) - s for _, ids, s in tails], dtype=np.int64)
            room = capacities(int(sizes.sum()), length)
            for item, start, n, to, offset in assign(sizes, room):
                key, ids, s = tails[item]
                out.append((key, ids, s + start, n, made + to, offset))
            made += len(room)
            held, tokens = [], 0
            body = [ids[s : s + n].tobytes() for _, ids, s, n, _, _ in out]
            column = lambda values: pa.array(values, pa.int64())
            return pa.RecordBatch.from_arrays(
                [column([x[0] for x in out]), column([x[2] for x in out]), column([x[3] for x in out]), column([zlib.crc32(b) for b in body]), column([len(x[1]) for x in out]), column([x[4] for x in out]), column([x[5] for x in out]), pa.array(body if with_ids else [None] * len(out), pa.binary())],
                names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids"],
            )

        for batch in pieces(batches, most=BATCH):
            ids, to, _, _ = c.coded(batch.column("text"), False)
            for i, key in enumerate(batch.column("doc_id").to_pylist()):
                own = np.concatenate([ids[to[i] : to[i + 1]], stop])
                held.append((key, own))
                tokens += len(own)
                if tokens >= POOL:
                    yield flush()
        if held:
            yield flush()

    return texts(docs, id_col, text_col).mapInArrow(run, OUT)


def op9_packing(spark, sf_dir):
    return pack(load(spark, sf_dir, "documents"), with_ids=False).drop("ids")
