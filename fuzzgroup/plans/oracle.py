"""SQL of the reference queries, built from the same parameters, for another engine to check them by."""

from __future__ import annotations

LINE = """line AS (SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(l_quantity AS BIGINT) AS quantity,
 CAST(round(l_extendedprice * 100) AS BIGINT) AS price, CAST(round(l_discount * 100) AS BIGINT) AS discount,
 CAST(round(l_tax * 100) AS BIGINT) AS tax, CAST(date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS ship_day FROM lineitem)"""
STAR = """line AS (SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(l_quantity AS BIGINT) AS quantity,
 CAST(round(l_extendedprice * 100) AS BIGINT) AS price, CAST(round(l_discount * 100) AS BIGINT) AS discount,
 CAST(round(l_tax * 100) AS BIGINT) AS tax, CAST(p_size AS BIGINT) AS size, CAST(round(p_retailprice * 100) AS BIGINT) AS retail,
 CAST(round(o_totalprice * 100) AS BIGINT) AS total, CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS order_day,
 CAST(round(s_acctbal * 100) AS BIGINT) AS s_bal, CAST(round(c_acctbal * 100) AS BIGINT) AS c_bal,
 CAST(date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS ship_day, r_name
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
 JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey)"""
KEY = "l_orderkey, l_linenumber, l_partkey, l_suppkey, ship_day, price"


def code(x: str, p: int) -> str:
    """The range number of x among p ranges between lo_x and hi_x, which the query has as columns of d."""
    return f"CASE WHEN hi_{x} <= lo_{x} THEN 0 ELSE CAST(greatest(0, least((({x} - lo_{x}) * {p}) // (hi_{x} - lo_{x}), {p - 1})) AS INTEGER) END"


def coded(on: list[str], p: int, where: str = "TRUE", base: str = LINE, rank: list[str] = (), pr: int = 20) -> str:
    """CTEs: rows that qualify (r), domains (d), rows with codes g0.. and, for ranking attributes, h0.. (x)."""
    both = list(dict.fromkeys([*on, *rank]))
    dom = ", ".join(f"min({c}) AS lo_{c}, max({c}) AS hi_{c}" for c in both)
    cols = [f"{code(c, p)} AS g{k}" for k, c in enumerate(on)] + [f"{code(c, pr)} AS h{k}" for k, c in enumerate(rank)]
    null = " AND ".join(f"{c} IS NOT NULL" for c in both)
    return f"WITH {base}, r AS (SELECT * FROM line WHERE {where}), d AS (SELECT {dom} FROM r), x AS (SELECT *, {', '.join(cols)} FROM r CROSS JOIN d WHERE {null})"


def bucket(m: int, p: int) -> str:
    out = "CAST(g0 AS BIGINT)"
    for k in range(1, m):
        out = f"({out} * {p} + g{k})"
    return out


def grid(m: int, p: int) -> str:
    g = ", ".join(f"g{k}" for k in range(m))
    return f", z AS (SELECT {g}, {bucket(m, p)} AS bucket_id, count(*) AS n FROM x GROUP BY {g})"


def kmeans(m: int, t: int, rounds: int, points: str = "z", u=None, order: str = "n DESC, bucket_id", key: str = "bucket_id", start: str | None = None) -> str:
    """CTEs a0.. (points with cluster_id) and c0.. (centroids): `rounds` moves, then a last assignment in a{rounds}."""
    u = u or [f"CAST(2 * g{k} + 1 AS DOUBLE)" for k in range(m)]
    us = ", ".join(f"u{k}" for k in range(m))
    out = f", pts AS (SELECT *, {', '.join(f'{e} AS u{k}' for k, e in enumerate(u))} FROM {points})"
    out += start or f", c0 AS (SELECT CAST(row_number() OVER (ORDER BY {order}) - 1 AS INTEGER) AS id, {', '.join(f'u{k} AS m{k}' for k in range(m))} FROM (SELECT {us}, n, {key} FROM pts ORDER BY {order} LIMIT {t}))"
    dist = " + ".join(f"(u{k} - m{k}) * (u{k} - m{k})" for k in range(m))
    for i in range(rounds + 1):
        out += f", a{i} AS (SELECT p.*, b.id AS cluster_id FROM pts p JOIN (SELECT k, arg_min(id, (d, id)) AS id FROM (SELECT p.{key} AS k, c.id, {dist} AS d FROM pts p CROSS JOIN c{i} c) GROUP BY k) b ON b.k = p.{key})"
        if i < rounds:
            sums = ", ".join(f"sum(u{k} * n) / sum(n) AS m{k}" for k in range(m))
            keep = ", ".join(f"coalesce(s.m{k}, c.m{k}) AS m{k}" for k in range(m))
            out += f", c{i + 1} AS (SELECT c.id, {keep} FROM c{i} c LEFT JOIN (SELECT cluster_id, {sums} FROM a{i} GROUP BY cluster_id) s ON s.cluster_id = c.id)"
    return out


def labelled(m: int, rounds: int) -> str:
    """CTE l: rows with the cluster of their bucket."""
    on = " AND ".join(f"x.g{k} = a.g{k}" for k in range(m))
    return f", l AS (SELECT x.*, a.cluster_id FROM x JOIN a{rounds} a ON {on})"


def score(weights) -> str:
    return " + ".join(f"{w} * {n}" for n, w in weights)


def top(weights, k: int, source: str = "l", ties: str = "row_number") -> str:
    by = f"{score(weights)} DESC" + (f", {KEY}" if ties == "row_number" else "")
    return f"SELECT * FROM (SELECT {KEY}, cluster_id, {score(weights)} AS score, CAST({ties}() OVER (PARTITION BY cluster_id ORDER BY {by}) AS INTEGER) AS rank_in_cluster FROM {source}) WHERE rank_in_cluster <= {k}"


def bounds(weights, pr: int) -> str:
    """CTE b: ranking buckets of each cluster with p' times their lower and upper bounds."""
    h = ", ".join(f"h{k}" for k in range(len(weights)))
    end = lambda best: " + ".join(f"{w} * (lo_{n} * {pr} + (h{k} + {int((w > 0) == best)}) * (hi_{n} - lo_{n}))" for k, (n, w) in enumerate(weights))
    return f", b AS (SELECT q.*, {end(False)} AS lo, {end(True)} AS hi FROM (SELECT cluster_id, {h}, count(*) AS n FROM l GROUP BY cluster_id, {h}) q CROSS JOIN d)"


def candidates(k: int, nh: int, sign: str = ">=") -> str:
    h = ", ".join(f"b.h{j}" for j in range(nh))
    return f"SELECT b.cluster_id, {h}, b.n, b.lo, b.hi FROM b LEFT JOIN b o ON o.cluster_id = b.cluster_id AND o.lo {sign} b.hi GROUP BY b.cluster_id, {h}, b.n, b.lo, b.hi HAVING coalesce(sum(o.n), 0) < {k}"
