"""Bitmap indexes over rows in words of 64, four encodings, predicates answered from them, and their size."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.binning import Bins
from ..functions.bits import bit_of, word_of


def build_index(df: DataFrame, bins: list[Bins], encoding: str = "equality", bits: int = 4, filters: dict[str, Column] | None = None, width: int = 64) -> DataFrame:
    """(word, v0.., live): of each attribute an array of words, of rows with rid.

    equality: one word per range; range: word j holds rows of ranges up to j; sliced: word j holds bit j of the range
    number. live: the bits that stand for rows at all; filters: further words by name. Rows of one word lie next to
    each other, so that nearly all of the work is done before the shuffle. Nulls have no bit in any range. width: rows of a word, 64 or fewer.
    """
    one = bit_of(F.col("rid"), width)
    put = lambda cond: F.coalesce(F.bit_or(F.when(cond, one)), F.lit(0).cast("long"))
    out = {}
    for k, b in enumerate(bins):
        c = b.code()
        if encoding == "equality":
            tests = [c == j for j in range(b.p)]
        elif encoding == "range":
            tests = [c <= j for j in range(b.p)]
        elif encoding == "sliced":
            tests = [F.getbit(c, F.lit(j)) == 1 for j in range(bits)]
        else:
            raise ValueError(encoding)
        out[f"v{k}"] = F.array(*[put(t) for t in tests])
    cols = [v.alias(n) for n, v in out.items()] + [put(t).alias(n) for n, t in (filters or {}).items()]
    return df.groupBy(word_of(F.col("rid"), width).alias("word")).agg(F.bit_or(one).alias("live"), *cols)


def coarser(index: DataFrame, attributes: int, shift: int) -> DataFrame:
    """A multi-resolution level: every 2 ** shift neighbouring ranges of an equality index as one."""
    step = 1 << shift

    def merged(v: str) -> Column:
        n = F.size(v)
        groups = F.sequence(F.lit(0), F.ceil(n / step).cast("int") - 1)
        return F.transform(groups, lambda g: F.aggregate(F.slice(F.col(v), g * step + 1, F.lit(step)), F.lit(0).cast("long"), lambda a, x: a.bitwiseOR(x)))

    return index.withColumns({f"v{k}": merged(f"v{k}") for k in range(attributes)})


def slice_counts(index: DataFrame, attributes: int) -> DataFrame:
    """(attr, slice, n): rows in each vector of an index."""
    parts = [index.select(F.lit(k).alias("attr"), F.posexplode(f"v{k}").alias("slice", "w")) for k in range(attributes)]
    return reduce(DataFrame.unionByName, parts).groupBy("attr", "slice").agg(F.sum(F.bit_count("w")).alias("n"))


def range_word(v: str, lo: int, hi: int, encoding: str = "equality", bits: int = 4) -> tuple[Column, int]:
    """The word of ranges lo..hi of an attribute, and the operations on whole vectors that it takes."""
    col = F.col(v)
    if encoding == "equality":
        words = [F.element_at(col, j + 1) for j in range(lo, hi + 1)]
        return reduce(lambda a, b: a.bitwiseOR(b), words), hi - lo
    if encoding == "range":
        top = F.element_at(col, hi + 1)
        return (top, 0) if lo == 0 else (top.bitwiseXOR(F.element_at(col, lo)), 1)
    if encoding == "sliced":
        # rows of code c: the AND of each digit's word or its complement; ranges are their union
        def one(c: int) -> Column:
            return reduce(lambda a, b: a.bitwiseAND(b), [F.element_at(col, j + 1) if c >> j & 1 else F.bitwise_not(F.element_at(col, j + 1)).bitwiseAND(F.col("live")) for j in range(bits)])

        return reduce(lambda a, b: a.bitwiseOR(b), [one(c) for c in range(lo, hi + 1)]), (hi - lo + 1) * (bits - 1) + (hi - lo)
    raise ValueError(encoding)


def predicate_rows(df: DataFrame, index: DataFrame, bins: list[Bins], k: int, lo: int | None, hi: int | None, lo_closed: bool = True, hi_closed: bool = True) -> DataFrame:
    """(rid) of the rows with the k-th attribute between lo and hi, from an equality index.

    Ranges wholly inside are answered by their vectors; rows in the ranges at the ends are checked by value.
    """
    from ..functions.bits import vec_rows

    b, x = bins[k], F.col(bins[k].name)
    low, high = b.lo if lo is None else lo, b.hi if hi is None else hi
    tests = ([x >= low if lo_closed or lo is None else x > low]) + ([x <= high if hi_closed or hi is None else x < high])
    number = lambda v: max(0, min(b.p - 1, int((v - b.lo) * b.p // (b.hi - b.lo)) if b.hi > b.lo else 0))
    first, last = number(low), number(high)
    checked = df.where(b.code().isin([first, last]) & tests[0] & tests[1]).select("rid")
    if last - first < 2:
        return checked
    word, _ = range_word(f"v{k}", first + 1, last - 1)
    return vec_rows(index.select("word", word.alias("bits")), "bits").unionByName(checked)


def vector_from_rows(rows: DataFrame) -> DataFrame:
    """(word, bits) of any set of row ids, as an ordinary filter leaves them."""
    return rows.groupBy(word_of(F.col("rid")).alias("word")).agg(F.bit_or(bit_of(F.col("rid"))).alias("bits"))


def join_index(fact: DataFrame, dimension: DataFrame, on: Column, bins: list[Bins], encoding: str = "equality") -> DataFrame:
    """An index over fact rows (with rid) for attributes of a dimension: joined once, when it is built."""
    return build_index(fact.join(dimension, on), bins, encoding)


def runlength_words(index: DataFrame, attributes: int) -> DataFrame:
    """(attr, slice, literal, fill): words of each vector under run-length coding of words (of 31 rows in an index of that width).

    A run of neighbouring words that are all empty or all full takes one fill word; any other word is a literal.
    """
    parts = [index.select("word", "live", F.lit(k).alias("attr"), F.posexplode(f"v{k}").alias("slice", "w")) for k in range(attributes)]
    words = reduce(DataFrame.unionByName, parts).withColumn("kind", F.when(F.col("w") == 0, 0).when(F.col("w") == F.col("live"), 1).otherwise(2))
    before = Window.partitionBy("attr", "slice").orderBy("word")
    starts = (F.col("kind") != F.lag("kind", 1, -1).over(before)) | (F.col("word") != F.lag("word", 1, -9).over(before) + 1)
    return words.withColumn("start", starts).groupBy("attr", "slice").agg(F.sum((F.col("kind") == 2).cast("long")).alias("literal"), F.sum(((F.col("kind") != 2) & F.col("start")).cast("long")).alias("fill"))
