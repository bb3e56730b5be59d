"""Bit vectors over rows, 64 to a word: columns of type bigint, one row per word.

A vector is never longer than a word in one value; whole vectors are sets of rows (word, bits), and all operations
but the final count are local to a row.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def vec_and(a: Column, b: Column) -> Column:
    return a.bitwiseAND(b)


def vec_or(a: Column, b: Column) -> Column:
    return a.bitwiseOR(b)


def vec_xor(a: Column, b: Column) -> Column:
    return a.bitwiseXOR(b)


def vec_not(a: Column, live: Column) -> Column:
    """Complement within the bits that stand for rows: the last word may be short."""
    return F.bitwise_not(a).bitwiseAND(live)


def vec_count(words: DataFrame, bits: str | Column) -> DataFrame:
    """How many rows a vector holds, as one row (n)."""
    return words.agg(F.coalesce(F.sum(F.bit_count(bits)), F.lit(0)).alias("n"))


def vec_rows(words: DataFrame, bits: str, out: str = "rid") -> DataFrame:
    """The row ids whose bit is set."""
    places = F.filter(F.sequence(F.lit(0), F.lit(63)), lambda k: F.getbit(F.col(bits), k) == 1)
    return words.where(F.col(bits) != 0).select("word", F.explode(places).alias("at")).select((F.col("word") * 64 + F.col("at")).alias(out))


def bit_of(rid: Column, width: int = 64) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(rid, F.lit(width)).cast("int"))


def word_of(rid: Column, width: int = 64) -> Column:
    return F.shiftright(rid, 6) if width == 64 else F.floor(rid / F.lit(width)).cast("long")


#: Rows of a group of the run-length code; a word with its top bit set is a fill: the next bit is its value, the rest how many groups.
GROUP = 31


def run_length(bits: np.ndarray) -> np.ndarray:
    """A bit array as run-length words: runs of equal groups of all zeros or all ones become one fill word, other groups are literals.
    The last group is filled up with zeros."""
    groups = np.pad(bits.astype(np.uint32), (0, -len(bits) % GROUP)).reshape(-1, GROUP) @ (np.uint32(1) << np.arange(GROUP, dtype=np.uint32))
    groups = groups.astype(np.uint32)
    if not len(groups):
        return groups
    full = np.uint32((1 << GROUP) - 1)
    fill = (groups == 0) | (groups == full)
    head = np.ones(len(groups), bool)
    head[1:] = ~fill[1:] | (groups[1:] != groups[:-1])
    begin = np.flatnonzero(head)
    count = np.diff(np.append(begin, len(groups))).astype(np.uint32)
    g = groups[begin]
    return np.where(fill[begin], np.uint32(1 << 31) | ((g == full).astype(np.uint32) << np.uint32(30)) | count, g)


def spread_out(words: np.ndarray, size: int) -> np.ndarray:
    """The first `size` bits that run-length words stand for."""
    fill = (words >> np.uint32(31)).astype(bool)
    count = np.where(fill, words & np.uint32((1 << 30) - 1), 1)
    value = np.where(fill, np.where(words >> np.uint32(30) & 1, np.uint32((1 << GROUP) - 1), np.uint32(0)), words)
    groups = np.repeat(value, count)
    return ((groups[:, None] >> np.arange(GROUP, dtype=np.uint32)) & 1).astype(bool).reshape(-1)[:size]


def run_length_udf():
    """A column function: a vector as bytes, the first row in the lowest bit, to run-length words as bytes."""

    @F.pandas_udf("binary")
    def coded(vectors: pd.Series) -> pd.Series:
        return vectors.map(lambda v: run_length(np.unpackbits(np.frombuffer(v, np.uint8), bitorder="little")).astype("<u4").tobytes())

    return coded


def spread_out_udf(size: int):
    """Its inverse, for vectors of `size` rows."""

    @F.pandas_udf("binary")
    def plain(words: pd.Series) -> pd.Series:
        return words.map(lambda w: np.packbits(spread_out(np.frombuffer(w, "<u4"), size), bitorder="little").tobytes())

    return plain


class SetBits:
    """A table function: the row numbers of the bits that are set in a word."""

    def eval(self, word: int, bits: int):
        for k in range(64):
            if bits >> k & 1:
                yield (word * 64 + k,)


def register_set_bits(spark, name: str = "set_bits") -> None:
    """SELECT .. FROM words, LATERAL set_bits(word, bits)."""
    spark.udtf.register(name, F.udtf(SetBits, returnType="rid: bigint"))
