"""Views over the given tables with whole-number attributes, and row numbers for bit positions."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Clustering and ranking attributes of the star view in their fixed order, with the expression of each.
STAR = {
    "quantity": "cast(l_quantity as bigint)",
    "price": "cast(round(l_extendedprice * 100) as bigint)",
    "discount": "cast(round(l_discount * 100) as bigint)",
    "tax": "cast(round(l_tax * 100) as bigint)",
    "size": "cast(p_size as bigint)",
    "retail": "cast(round(p_retailprice * 100) as bigint)",
    "total": "cast(round(o_totalprice * 100) as bigint)",
    "order_day": "cast(datediff(cast(o_orderdate as date), date'1970-01-01') as bigint)",
    "s_bal": "cast(round(s_acctbal * 100) as bigint)",
    "c_bal": "cast(round(c_acctbal * 100) as bigint)",
    "ship_day": "cast(datediff(cast(l_shipdate as date), date'1970-01-01') as bigint)",
}
LINEITEM = ("quantity", "price", "discount", "tax", "ship_day")
#: A unique key of lineitem.
KEY = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "ship_day", "price")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Of attributes that files can be pruned by: the stored column, and a condition on it that every row between two values meets.
STORED = {
    "quantity": "l_quantity >= {lo} and l_quantity < {hi} + 1D", "size": "p_size >= {lo} and p_size <= {hi}",
    "price": "l_extendedprice >= {lo} / 100D - 0.01D and l_extendedprice <= {hi} / 100D + 0.01D",
    "discount": "l_discount >= {lo} / 100D - 0.01D and l_discount <= {hi} / 100D + 0.01D", "tax": "l_tax >= {lo} / 100D - 0.01D and l_tax <= {hi} / 100D + 0.01D",
    "retail": "p_retailprice >= {lo} / 100D - 0.01D and p_retailprice <= {hi} / 100D + 0.01D", "total": "o_totalprice >= {lo} / 100D - 0.01D and o_totalprice <= {hi} / 100D + 0.01D",
    "ship_day": "l_shipdate >= cast(date_add(date'1970-01-01', {lo}) as timestamp_ntz) and l_shipdate < cast(date_add(date'1970-01-01', {hi} + 1) as timestamp_ntz)",
    "order_day": "o_orderdate >= cast(date_add(date'1970-01-01', {lo}) as timestamp_ntz) and o_orderdate < cast(date_add(date'1970-01-01', {hi} + 1) as timestamp_ntz)",
}


def narrowed(df: DataFrame, within: dict[str, tuple[int | None, int | None]]) -> DataFrame:
    """A stored table without rows that cannot have these attributes between these values: conditions on stored columns reach
    the scan, those on computed attributes do not. The query's own condition still decides."""
    for name, (lo, hi) in within.items():
        for end, part in zip((lo, hi), STORED[name].split(" and ")):
            if end is not None and part.split()[0] in df.columns:
                df = df.where(part.format(lo=lo, hi=hi))
    return df


def lineitem(spark: SparkSession, sf_dir: str, within: dict | None = None) -> DataFrame:
    """lineitem with its attributes as whole numbers; within: see narrowed()."""
    return narrowed(table(spark, sf_dir, "lineitem"), within or {}).selectExpr("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", *[f"{STAR[c]} as {c}" for c in LINEITEM])


#: Of each dimension: its join to what is already there, and the attributes that need it.
DIMENSIONS = {
    "part": ("l_partkey = p_partkey", ("size", "retail")),
    "orders": ("l_orderkey = o_orderkey", ("total", "order_day")),
    "supplier": ("l_suppkey = s_suppkey", ("s_bal",)),
    "customer": ("o_custkey = c_custkey", ("c_bal",)),
}


def star(spark: SparkSession, sf_dir: str, attributes: list[str] | None = None, extra: tuple[str, ...] = (), within: dict | None = None) -> DataFrame:
    """lineitem with attributes of its dimensions; only the dimensions that are needed are joined.

    extra: columns of the snowflake to carry along (of nation and region too, for r_name). Spark broadcasts a
    dimension that it knows to be small and sorts and merges the others.
    """
    attributes = attributes or list(STAR)
    out = narrowed(table(spark, sf_dir, "lineitem"), within or {})
    region = "r_name" in extra
    for name, (on, gives) in DIMENSIONS.items():
        wanted = set(attributes) & set(gives) or any(x.startswith({"part": "p_", "orders": "o_", "supplier": "s_", "customer": "c_"}[name]) for x in extra)
        later = name == "orders" and ("c_bal" in attributes or region)
        if wanted or later or (name == "customer" and region):
            out = out.join(narrowed(table(spark, sf_dir, name), within or {}), F.expr(on))
    if region:
        out = out.join(F.broadcast(table(spark, sf_dir, "nation")), F.expr("c_nationkey = n_nationkey")).join(F.broadcast(table(spark, sf_dir, "region")), F.expr("n_regionkey = r_regionkey"))
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    held = [c for c in {*attributes, "ship_day", "price"}]
    return out.selectExpr(*keys, *[f"{STAR[c]} as {c}" for c in sorted(held)], *extra)


def mixture(spark: SparkSession, sf_dir: str, components: int = 10, attributes: int = 3, sd: int = 120, base: str = "orders", copies: int = 1, names: list[str] | None = None) -> DataFrame:
    """Rows around `components` means, made of whole-number arithmetic on keys alone, and ranking columns.

    x0.. are near Gaussian about the component's mean, unif0..4 uniform, gauss0..4 near Gaussian, cosine0..4 raised cosine; names: these alone.
    """
    key = {"orders": "o_orderkey", "lineitem": "l_orderkey * 8 + l_linenumber"}[base]
    sums: dict[int, str] = {}  # the sums that columns are made of

    def gauss(salt) -> str:
        return sums.setdefault(int(salt), f"_sum{salt}_")

    columns = [c for c in mixture_columns(attributes, sd, gauss=gauss) if names is None or c.split()[-1] in names]
    sums = {salt: name for salt, name in sums.items() if any(name in c for c in columns)}
    rows = table(spark, sf_dir, base).selectExpr(f"cast({key} as bigint) as base_key")
    if copies > 1:  # few files of keys become many rows
        rows = rows.repartition(4 * spark.sparkContext.defaultParallelism)
    rows = rows.mapInArrow(drawn(copies, list(sums)), ", ".join(["row_key long", *(f"{name} long" for name in sums.values())]))
    return rows.withColumn("component", F.expr(f"pmod(row_key, {components})")).selectExpr("row_key", "component", *columns)


#: Rows that drawn() makes at a time.
DRAWN = 32_768


def drawn(copies: int, salts: list[int]):
    """From Arrow batches of keys to the rows of each, its copies, and for each salt the sum of the row's twelve draws less its mean. Keys alone go to
    the workers, once for all copies; as expressions, the sums of more columns take far more than their share of time, probably as they are more
    code than the virtual machine compiles."""
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            keys, step = batch.column(0).to_numpy(zero_copy_only=False), max(1, DRAWN // copies)
            for at in range(0, len(keys), step):
                key = (keys[at : at + step, None] * copies + np.arange(copies, dtype=np.int64)).ravel()
                yield pa.RecordBatch.from_arrays([pa.array(key), *(pa.array(draws(key, salt)) for salt in salts)], names=["row_key", *(f"_sum{salt}_" for salt in salts)])

    return run


#: The modulus of draws, 2 ** 31 - 1, a prime.
PRIME = 2147483647


def draws(key: np.ndarray, salt: int) -> np.ndarray:
    """The sum of the twelve draws of a salt less its mean, as draw() has them. Remainders of keys from 0 on are made of shifts and the lesser of two."""
    first = key * 7919
    if len(key) and first.min() < 0:
        out = np.full(len(key), -5994, np.int64)
        for k in range(12):
            x = np.fmod(np.fmod(first + (salt * 16 + k) * 104729, PRIME) * 48271, PRIME)
            out += np.fmod((x - np.fmod(x, 1000)) // 1000, 1000)
        return out
    p, base, out = np.uint64(PRIME), (first - first // PRIME * PRIME).astype(np.uint64), np.zeros(len(key), np.uint32)
    for k in range(12):
        x = base + np.uint64((salt * 16 + k) * 104729 % PRIME)
        x = np.minimum(x, x - p) * np.uint64(48271)  # what is under the prime goes below 0, which is a great number
        x = (x & p) + (x >> np.uint64(31))
        x = np.minimum(x, x - p).astype(np.uint32) // np.uint32(1000)
        out += x - x // np.uint32(1000) * np.uint32(1000)
    return out.astype(np.int64) - 5994


def summed(salt: int):
    """draws() of a column of keys."""
    return F.pandas_udf(lambda key: pd.Series(draws(key.to_numpy(np.int64), salt)), "long")


def draw(salt: str) -> str:
    """A number from 0 to 999 that follows from row_key and a salt: two rounds of a linear congruence."""
    return f"mod(div(mod((mod(row_key * 7919 + ({salt}) * 104729, 2147483647) * 48271), 2147483647), 1000), 1000)"


def mixture_columns(attributes: int, sd: int, spark_only: bool = True, gauss: Callable[[int], str] | None = None) -> list[str]:
    """The columns as SQL; gauss: names what already holds the sum of a salt's draws."""
    gauss = gauss or (lambda salt: "(" + " + ".join(draw(f"{salt} * 16 + {k}") for k in range(12)) + " - 5994)")
    out = [f"mod(component * (37 + {17 * j}) + {j}, 10) * 1000 + div({gauss(100 + j)} * {sd}, 1000) as x{j}" for j in range(attributes)]
    out += [f"{draw(str(5000 + 16 * j))} as unif{j}" for j in range(5)] + [f"{gauss(900 + j)} as gauss{j}" for j in range(5)]
    if spark_only:
        out += [f"(0.5 + {draw(str(7000 + j))} / 2000.0 + sin(pi() * ({draw(str(7000 + j))} / 500.0 - 1)) / (2 * pi())) as cosine{j}" for j in range(5)]
    return [spark_div(x) for x in out] if spark_only else out


def spark_div(text: str) -> str:
    """div(a, b) as Spark writes whole-number division."""
    out, at = "", 0
    while (i := text.find("div(", at)) >= 0:
        depth, j, comma = 1, i + 4, -1
        while depth:
            depth += {"(": 1, ")": -1}.get(text[j], 0)
            if text[j] == "," and depth == 1:
                comma = j
            j += 1
        out += text[at:i] + f"(({spark_div(text[i + 4 : comma])}) div ({text[comma + 1 : j - 1]}))"
        at = j
    return out + text[at:]


#: Bits of a row's number that hold its place in its file.
IN_FILE = 36


def with_row_id(df: DataFrame, mode: str = "mono", key: list[str] | None = None) -> DataFrame:
    """df with rid. mono: unique, in order within a task, without a shuffle; metadata: the number of the row's file and its place there, which stays
    the same as long as the files do; dense: 0, 1, 2, ... by `key` (nulls last), counted per range of keys, so that no task takes all; the rows are stored once."""
    if mode == "mono":
        return df.withColumn("rid", F.monotonically_increasing_id())
    if mode == "metadata":
        meta = df.metadataColumn("_metadata")
        placed = df.select("*", meta["file_path"].alias("_path"), meta["row_index"].alias("_at"))
        return numbered(placed, sorted(r[0] for r in placed.select("_path").distinct().collect()))
    from pyspark.sql import Window

    from ..operators.cluster import kept

    # Range bounds are drawn anew each time that a plan runs, so that both sides of the join must read one stored outcome.
    order = [F.col(k).asc_nulls_last() for k in key]
    parts = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)))
    parts = kept(parts)
    sizes = parts.groupBy("_part").agg(F.count(F.lit(1)).alias("_n")).withColumn("_before", F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)))
    return parts.join(F.broadcast(sizes.select("_part", "_before")), "_part").withColumn("rid", F.col("_at") + F.coalesce("_before", F.lit(0))).drop("_part", "_at", "_before")


def numbered(placed: DataFrame, paths: list[str]) -> DataFrame:
    """Rows with _path and _at with rid instead, given all paths: as many as there are files."""
    files = placed.sparkSession.createDataFrame([(x, k) for k, x in enumerate(paths)] or [("", 0)], "_path string, _file long")
    return placed.join(F.broadcast(files), "_path").withColumn("rid", F.shiftleft("_file", IN_FILE) + F.col("_at")).drop("_path", "_at", "_file")
