"""All reference queries by name, each with the SQL that another engine can check it by, where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import bits
from ..functions.binning import bucket_box, bucket_codes, bucket_id, edges_exact, edges_explicit, equal_width, with_codes
from ..operators import cluster as C
from ..operators import grid as G
from ..operators import index as I
from ..operators import measures as M
from ..operators import query as Q
from ..operators import rank as R
from ..sources import tables as S
from . import oracle as O
from .dialect import fuzzy_sql
from .spec import And, FuzzyGroupQuery, In, Missing, Not, Or, Prefix, Range

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

CORE = ["quantity", "price", "discount"]
WIDE = ["quantity", "price", "discount", "tax", "size", "retail", "total", "order_day"]
WEIGHTS = (("price", 1), ("quantity", 500))
CHEAP = (("price", -1), ("quantity", 500))
P, T, K, ROUNDS, PR = 10, 4, 5, 5, 20
YEAR = "ship_day BETWEEN 9496 AND 9861"
OUT = [*S.KEY, "cluster_id", "score", "rank_in_cluster"]


def register(name: str, sql: str | None = None):
    def put(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return put


def query(**changes) -> FuzzyGroupQuery:
    base = FuzzyGroupQuery(tuple(CORE), T, R.WeightedSum(WEIGHTS), K, S.KEY, ranges=P, rank_ranges=PR, max_iter=ROUNDS, tol=-1.0)
    return base.with_(**changes)


def bins_of(df: DataFrame, names=CORE, p: int = P):
    return equal_width(df, list(names), p)


def points_of(spark, d, names=CORE, p=P):
    df = S.lineitem(spark, d)
    bins = bins_of(df, names, p)
    return df, bins, C.kept(C.virtual_points(G.grid_scan(df, bins), bins))


def clustered(spark, d, **changes):
    df = S.lineitem(spark, d)
    return Q.cluster_grid(df, query(**changes), bins_of(df))


# -- ranges, ids, grids ------------------------------------------------------------------------------------

register("domain_lineitem", f"WITH {O.LINE} SELECT " + ", ".join(f"min({c}) AS lo_{c}, max({c}) AS hi_{c}" for c in S.LINEITEM) + " FROM line")(
    lambda s, d: S.lineitem(s, d).agg(*[f(c).alias(f"{k}_{c}") for c in S.LINEITEM for k, f in (("lo", F.min), ("hi", F.max))]))


@register("bin_codes_lineitem", O.coded(CORE, P) + f" SELECT {O.KEY}, g0, g1, g2 FROM x")
def bin_codes(s, d):
    df = S.lineitem(s, d)
    return with_codes(df, bins_of(df)).select(*S.KEY, "g0", "g1", "g2")


@register("bucket_id_roundtrip", O.coded(CORE, P) + f" SELECT DISTINCT {O.bucket(3, P)} AS bucket_id, g0, g1, g2 FROM x")
def roundtrip(s, d):
    df = S.lineitem(s, d)
    ids = with_codes(df, bins_of(df)).select(bucket_id([F.col(f"g{k}") for k in range(3)], [P] * 3).alias("bucket_id")).distinct()
    return ids.select("bucket_id", *[c.alias(f"g{k}") for k, c in enumerate(bucket_codes(F.col("bucket_id"), [P] * 3))])


def grid_query(names, p, base=O.LINE, where="TRUE"):
    def run(s, d):
        df = S.lineitem(s, d) if base == O.LINE else S.star(s, d, list(names), ("r_name",) if "r_name" in where else ())
        df = df.where(where)
        return G.grid_scan(df, bins_of(df, names, p))

    m = len(names)
    return run, O.coded(list(names), p, where, base) + O.grid(m, p) + f" SELECT {', '.join(f'g{k}' for k in range(m))}, bucket_id, n FROM z"


for _name, _args in {
    "grid_scan_c2": (CORE[:2], P), "grid_scan_c3": (CORE, P), "grid_scan_c8": (WIDE, 3, O.STAR), "grid_filtered": (CORE, P, O.LINE, YEAR),
    "grid_star": (["quantity", "size", "c_bal"], 5, O.STAR, "r_name = 'ASIA' AND size <= 10"),
}.items():
    _fn, _sql = grid_query(*_args)
    register(_name, _sql)(_fn)


def bitmap_grid(order, where=None, filter_at="range"):
    def run(s, d):
        df = S.lineitem(s, d)
        bins = bins_of(df)
        filters = {"keep": F.expr(where)} if where else None
        index = I.build_index(df.withColumn("rid", F.monotonically_increasing_id()), bins, filters=filters)
        return G.grid_bitmap(index, bins, order, "keep" if where else None, filter_at)

    return run


_SMALL = O.coded(CORE, P) + O.grid(3, P) + " SELECT bucket_id, n FROM z"
register("grid_bitmap_c3", _SMALL)(bitmap_grid("full"))
register("grid_prefix_c3", _SMALL)(bitmap_grid("prefix"))
_FILTERED = O.coded(CORE, P) + f", z AS (SELECT {O.bucket(3, P)} AS bucket_id, count(*) AS n FROM x WHERE {YEAR} GROUP BY 1) SELECT bucket_id, n FROM z"
register("grid_filter_at_range", _FILTERED)(bitmap_grid("prefix", YEAR, "range"))
register("grid_filter_at_bucket", _FILTERED)(bitmap_grid("prefix", YEAR, "bucket"))


def quantile_sql():
    """Cuts are the values at ranks ceil(k n / P) of all values in order; equal ones merge; a range holds its left edge."""
    def cuts(c):
        at = ", ".join(f"v[greatest(1, CAST(ceil({k} * len(v) / {P}.0) AS BIGINT))]" for k in range(P + 1))
        return f"(SELECT list_sort(list_distinct([{at}])) FROM (SELECT list_sort(list({c})) AS v FROM line))"

    edges = ", ".join(f"{cuts(c)} AS e{k}" for k, c in enumerate(CORE))
    code = ", ".join(f"CAST(len(list_filter(e{k}[2:len(e{k}) - 1], lambda e: {c} >= e)) AS INTEGER) AS g{k}" for k, c in enumerate(CORE))
    return f"WITH {O.LINE}, d AS (SELECT {edges}), x AS (SELECT {code} FROM line CROSS JOIN d) SELECT g0, g1, g2, count(*) AS n FROM x GROUP BY ALL"


@register("grid_quantile", quantile_sql())
def grid_quantile(s, d):
    df = S.lineitem(s, d)
    return G.grid_scan(df, [edges_exact(df, c, P) for c in CORE]).drop("bucket_id")


@register("grid_explicit", f"WITH {O.LINE} SELECT CAST((quantity >= 10) AS INTEGER) + CAST((quantity >= 25) AS INTEGER) AS g0, CAST((discount >= 2) AS INTEGER) + CAST((discount >= 3) AS INTEGER) + CAST((discount >= 9) AS INTEGER) AS g1, count(*) AS n FROM line GROUP BY ALL")
def grid_explicit(s, d):
    """Ranges by explicit points; values outside of them belong to the end ranges."""
    return G.grid_scan(S.lineitem(s, d), [edges_explicit("quantity", [1, 10, 25, 51]), edges_explicit("discount", [0, 2, 3, 9, 11])]).drop("bucket_id")


_BOX = ", ".join(f"CAST(lo_{c} + (hi_{c} - lo_{c}) * g{k} / {P}.0 AS DOUBLE) AS low{k}, CAST(lo_{c} + (hi_{c} - lo_{c}) * (g{k} + 1) / {P}.0 AS DOUBLE) AS high{k}" for k, c in enumerate(CORE[:2]))


@register("bucket_box", O.coded(CORE[:2], P) + O.grid(2, P) + f" SELECT bucket_id, n, round(low0, 6) AS low0, round(high0, 6) AS high0, round((low0 + high0) / 2, 6) AS mid0, round(low1, 6) AS low1, round(high1, 6) AS high1, round((low1 + high1) / 2, 6) AS mid1 FROM (SELECT z.*, {_BOX} FROM z CROSS JOIN d)")
def boxes(s, d):
    """Each bucket's box and centre in the attributes' own units."""
    df = S.lineitem(s, d)
    bins = bins_of(df, CORE[:2])
    found = bucket_box(bins, [F.col("g0"), F.col("g1")])
    return G.grid_scan(df, bins).select("bucket_id", "n", *[F.round(x, 6).alias(f"{name}{k}") for k, box in enumerate(found) for name, x in zip(("low", "high", "mid"), box)])


# -- indexes and predicates --------------------------------------------------------------------------------


def slices(encoding, names=CORE, p=P, nbits=4):
    test = {"equality": "g{k} = j", "range": "g{k} <= j", "sliced": "(g{k} >> j) & 1 = 1"}[encoding]
    width = nbits if encoding == "sliced" else p

    def run(s, d):
        df = S.lineitem(s, d)
        index = I.build_index(df.withColumn("rid", F.monotonically_increasing_id()), bins_of(df, names, p), encoding, nbits)
        return I.slice_counts(index, len(names))

    parts = [f"SELECT {k} AS attr, CAST(j AS INTEGER) AS slice, CAST(count(*) FILTER ({test.format(k=k)}) AS BIGINT) AS n FROM x CROSS JOIN range({width}) r(j) GROUP BY j" for k in range(len(names))]
    return run, O.coded(list(names), p) + " " + " UNION ALL ".join(parts)


for _e in ("equality", "range", "sliced"):
    _fn, _sql = slices(_e)
    register(f"index_{_e}", _sql)(_fn)


@register("index_multires", O.coded(CORE, 16) + " " + " UNION ALL ".join(f"SELECT {k} AS attr, CAST(j AS INTEGER) AS slice, CAST(count(*) FILTER (g{k} // 4 = j) AS BIGINT) AS n FROM x CROSS JOIN range(4) r(j) GROUP BY j" for k in range(3)))
def index_multires(s, d):
    df = S.lineitem(s, d)
    index = I.build_index(df.withColumn("rid", F.monotonically_increasing_id()), bins_of(df, CORE, 16))
    return I.slice_counts(I.coarser(index, 3, 2), 3)


@register("index_join", O.coded(["size"], P, base=O.STAR) + f" SELECT 0 AS attr, CAST(j AS INTEGER) AS slice, CAST(count(*) FILTER (g0 = j) AS BIGINT) AS n FROM x CROSS JOIN range({P}) r(j) GROUP BY j")
def index_join(s, d):
    fact = S.table(s, d, "lineitem").select("l_partkey").withColumn("rid", F.monotonically_increasing_id())
    part = S.table(s, d, "part").selectExpr("p_partkey", "cast(p_size as bigint) as size")
    used = part.join(fact, F.expr("l_partkey = p_partkey"), "left_semi")
    return I.slice_counts(I.join_index(fact, part, F.expr("l_partkey = p_partkey"), bins_of(used, ["size"])), 1)


@register("index_size", f"WITH {O.LINE}, n AS (SELECT count(*) AS n FROM line) SELECT a.attr, CAST({P} AS BIGINT) AS vectors, CAST(((n + 63) // 64) * {P} AS BIGINT) AS words FROM n CROSS JOIN (SELECT unnest([0, 1, 2]) AS attr) a")
def index_size(s, d):
    df = S.lineitem(s, d)
    index = I.build_index(S.with_row_id(df, "dense", list(S.KEY)), bins_of(df))
    parts = [index.agg(F.lit(k).alias("attr"), F.max(F.size(f"v{k}")).cast("long").alias("vectors"), F.sum(F.size(f"v{k}")).alias("words")) for k in range(3)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


_DENSE = "x2 AS (SELECT *, row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, ship_day, price) - 1 AS rid FROM x)"


@register("runlength_size", O.coded(CORE, P) + f", {_DENSE}, e AS (" + " UNION ALL ".join(f"SELECT rid // 31 AS word, {k} AS attr, CAST(j AS INTEGER) AS slice, count(*) FILTER (g{k} = j) AS ones, count(*) AS alls FROM x2 CROSS JOIN range({P}) r(j) GROUP BY 1, j" for k in range(3)) + "), f AS (SELECT *, CASE WHEN ones = 0 THEN 0 WHEN ones = alls THEN 1 ELSE 2 END AS kind FROM e), h AS (SELECT *, coalesce(lag(kind) OVER (PARTITION BY attr, slice ORDER BY word), -1) AS prior FROM f) SELECT attr, slice, CAST(sum(CASE WHEN kind = 2 THEN 1 ELSE 0 END) AS BIGINT) AS literal, CAST(sum(CASE WHEN kind <> 2 AND kind <> prior THEN 1 ELSE 0 END) AS BIGINT) AS fill FROM h GROUP BY attr, slice")
def runlength(s, d):
    """Rows with a null attribute have no place in the grid and no number."""
    df = S.lineitem(s, d)
    return I.runlength_words(I.build_index(S.with_row_id(df.dropna(subset=CORE), "dense", list(S.KEY)), bins_of(df), width=31), 3)


def predicate(name, k, lo, hi, lo_closed=True, hi_closed=True):
    c = CORE[k]
    tests = [f"{c} {'>=' if lo_closed else '>'} {lo}"] * (lo is not None) + [f"{c} {'<=' if hi_closed else '<'} {hi}"] * (hi is not None)

    @register(name, f"WITH {O.LINE} SELECT {O.KEY} FROM line WHERE {' AND '.join(tests)}")
    def run(s, d):
        df = S.with_row_id(S.lineitem(s, d), "mono")
        df = C.kept(df)
        bins = bins_of(df)
        found = I.predicate_rows(df, I.build_index(df, bins), bins, k, lo, hi, lo_closed, hi_closed)
        return df.join(found, "rid", "left_semi").select(*S.KEY)


predicate("pred_two_sided", 0, 7, 33)
predicate("pred_one_sided", 1, 2_000_000, None)
predicate("pred_equality", 2, 5, 5)
predicate("pred_open_closed", 0, 10, 40, False, True)

_EITHER = Or((And((Range("quantity", 5, 9), Range("discount", 3, None, False))), Not(Range("price", None, 9_000_000))))


@register("pred_or_not", f"WITH {O.LINE} SELECT {O.KEY} FROM line WHERE (quantity BETWEEN 5 AND 9 AND discount > 3) OR NOT price <= 9000000")
def pred_or_not(s, d):
    return S.lineitem(s, d).where(_EITHER.column()).select(*S.KEY)


@register("pred_in_null_prefix", "SELECT p_partkey FROM part WHERE (p_size IN (3, 7, 11) AND p_name IS NOT NULL) OR p_brand LIKE 'Brand#1%'")
def pred_in_null_prefix(s, d):
    cond = Or((And((In("p_size", (3, 7, 11)), Missing("p_name", False))), Prefix("p_brand", "Brand#1")))
    return S.table(s, d, "part").where(cond.column()).select("p_partkey")


@register("pred_vector_from_rows", f"WITH {O.LINE} SELECT count(*) AS n FROM line WHERE (quantity BETWEEN 5 AND 9 AND discount > 3) OR NOT price <= 9000000")
def pred_vector(s, d):
    rows = S.with_row_id(S.lineitem(s, d), "mono").where(_EITHER.column())
    return bits.vec_count(I.vector_from_rows(rows), "bits")


def vector_op(name, make, cond):
    @register(name, O.coded(CORE, P) + f" SELECT {O.KEY} FROM x WHERE {cond}")
    def run(s, d):
        df = C.kept(S.with_row_id(S.lineitem(s, d), "mono"))
        bins = bins_of(df)
        index = I.build_index(df, bins).select("word", "live", F.element_at("v0", 3).alias("a"), F.element_at("v1", 2).alias("b"))
        rows = bits.vec_rows(index.select("word", make(F.col("a"), F.col("b")).alias("bits")), "bits")
        return df.join(rows, "rid", "left_semi").select(*S.KEY)


vector_op("vec_and", bits.vec_and, "g0 = 2 AND g1 = 1")
vector_op("vec_or", bits.vec_or, "g0 = 2 OR g1 = 1")
vector_op("vec_xor", bits.vec_xor, "(g0 = 2) <> (g1 = 1)")
vector_op("vec_not", lambda a, b: bits.vec_not(a, F.col("live")), "g0 <> 2")
vector_op("vec_rows", lambda a, b: a, "g0 = 2")


@register("udtf_set_bits", SQL["vec_rows"])
def udtf_set_bits(s, d):
    """The rows of a vector by a table function, as SQL would call it."""
    df = C.kept(S.with_row_id(S.lineitem(s, d), "mono"))
    I.build_index(df, bins_of(df)).select("word", F.element_at("v0", 3).alias("bits")).where("bits <> 0").createOrReplaceTempView("fuzz_words")
    bits.register_set_bits(s)
    found = s.sql("SELECT r.rid FROM fuzz_words w, LATERAL set_bits(w.word, w.bits) r")
    return df.join(found, "rid", "left_semi").select(*S.KEY)

# -- operation counts --------------------------------------------------------------------------------------

_PREFIX = ", pc AS (" + " UNION ALL ".join(f"SELECT {k + 1} AS depth, count(*) AS buckets FROM (SELECT DISTINCT {', '.join(f'g{j}' for j in range(k + 1))} FROM x)" for k in range(3)) + ")"
register("nonempty_prefixes", O.coded(CORE, P) + _PREFIX + " SELECT depth, buckets FROM pc")(lambda s, d: G.prefix_counts(S.lineitem(s, d), bins_of(S.lineitem(s, d))))


def counts_table(s, d, names, ps):
    out = []
    for m, p in ps:
        df = S.lineitem(s, d) if set(names[:m]) <= set(S.LINEITEM) else S.star(s, d, names[:m])
        z = [r.buckets for r in G.prefix_counts(df, bins_of(df, names[:m], p)).orderBy("depth").collect()]
        c = G.op_counts(z, [p] * m, T)
        out.append((m, p, z[-1], *(c[k] for k in ("full_and", "prefix_and", "filter_at_range", "filter_at_bucket", "cluster_or"))))
    return s.createDataFrame(out, "c int, p int, nonempty long, full_and long, prefix_and long, filter_at_range long, filter_at_bucket long, cluster_or long")


def counts_sql(names, ps, base):
    parts = []
    for m, p in ps:
        z = [f"(SELECT count(*) FROM (SELECT DISTINCT {', '.join(O.code(c, p) for c in names[: k + 1])} FROM r CROSS JOIN d))" for k in range(m)]
        prefix = " + ".join(f"{p} * {z[k]}" for k in range(m - 1)) or "0"
        parts.append(f"SELECT {m} AS c, {p} AS p, {z[-1]} AS nonempty, CAST({(m - 1) * p**m} AS BIGINT) AS full_and, {prefix} AS prefix_and, CAST({m * p} AS BIGINT) AS filter_at_range, {z[-1]} AS filter_at_bucket, greatest(0, {z[-1]} - least({T}, {z[-1]})) AS cluster_or")
    dom = ", ".join(f"min({c}) AS lo_{c}, max({c}) AS hi_{c}" for c in names)
    return f"WITH {base}, r AS (SELECT * FROM line), d AS (SELECT {dom} FROM r) " + " UNION ALL ".join(parts)


_BY_P, _BY_C = [(3, p) for p in (5, 10, 20, 30, 40)], [(m, 5) for m in (2, 3, 4, 6)]
register("nonempty_by_p", counts_sql(CORE, _BY_P, O.LINE))(lambda s, d: counts_table(s, d, CORE, _BY_P))
register("nonempty_by_c", counts_sql(WIDE[:6], _BY_C, O.STAR))(lambda s, d: counts_table(s, d, WIDE[:6], _BY_C))

# -- heuristics on the grid --------------------------------------------------------------------------------

THETA = 60


@register("prune_underpopulated", O.coded(CORE, P) + O.grid(3, P) + f" SELECT g0, g1, g2, bucket_id, n FROM z WHERE n >= {THETA}")
def prune(s, d):
    df = S.lineitem(s, d)
    return G.grid_pruned(df, bins_of(df), THETA)


@register("leftover_rows", O.coded(CORE, P) + O.grid(3, P) + f" SELECT {O.KEY} FROM x ANTI JOIN (SELECT * FROM z WHERE n >= {THETA}) k ON x.g0 = k.g0 AND x.g1 = k.g1 AND x.g2 = k.g2")
def leftover_rows(s, d):
    df = S.lineitem(s, d)
    bins = bins_of(df)
    return G.leftovers(df, bins, G.grid_pruned(df, bins, THETA)).select(*S.KEY)


_SPAN = [f"(CAST({c} - lo_{c} AS DOUBLE)) * ({2.0 * P} / greatest(1, hi_{c} - lo_{c}))" for c in CORE]
_LEFT = O.coded(CORE, P) + f", z AS (SELECT * FROM (SELECT g0, g1, g2, {O.bucket(3, P)} AS bucket_id, count(*) AS n FROM x GROUP BY g0, g1, g2) WHERE n >= {THETA})" + O.kmeans(3, T, ROUNDS) + O.labelled(3, ROUNDS) + f", y AS (SELECT x.*, {', '.join(f'{e} AS u{k}' for k, e in enumerate(_SPAN))} FROM x ANTI JOIN z ON x.g0 = z.g0 AND x.g1 = z.g1 AND x.g2 = z.g2), w AS (SELECT {O.KEY}, arg_min(id, (dd, id)) AS cluster_id FROM (SELECT {', '.join('y.' + c for c in S.KEY)}, c.id, (u0 - m0) * (u0 - m0) + (u1 - m1) * (u1 - m1) + (u2 - m2) * (u2 - m2) AS dd FROM y CROSS JOIN c{ROUNDS} c) GROUP BY {O.KEY}), lw AS (SELECT {O.KEY}, cluster_id FROM l UNION ALL SELECT {O.KEY}, cluster_id FROM w)"


@register("leftover_assign", _LEFT + f" SELECT {O.KEY}, cluster_id FROM lw")
def leftover_assign(s, d):
    df = S.lineitem(s, d)
    return Q.cluster_grid(df, query(), bins_of(df), theta=THETA)[0].select(*S.KEY, "cluster_id")


@register("split_slices", O.coded(CORE, 16) + " SELECT CAST(lv AS INTEGER) AS level, count(*) AS buckets FROM (SELECT DISTINCT lv, g0 >> (4 - lv) AS a, g1 >> (4 - lv) AS b, g2 >> (4 - lv) AS c FROM x CROSS JOIN range(1, 5) r(lv)) GROUP BY lv")
def split_slices(s, d):
    df = S.lineitem(s, d)
    grid = G.grid_scan(df, bins_of(df, CORE, 16))
    levels = grid.select(F.explode(F.sequence(F.lit(1), F.lit(4))).alias("level"), "g0", "g1", "g2")
    return levels.selectExpr("level", *[f"shiftright(g{k}, 4 - level) as c{k}" for k in range(3)]).distinct().groupBy("level").agg(F.count(F.lit(1)).alias("buckets"))


_SPLIT = O.coded(CORE, 16) + ", l1 AS (SELECT *, count(*) OVER (PARTITION BY g0 >> 3, g1 >> 3, g2 >> 3) AS n1, count(*) OVER (PARTITION BY g0 >> 2, g1 >> 2, g2 >> 2) AS n2, count(*) OVER (PARTITION BY g0 >> 1, g1 >> 1, g2 >> 1) AS n3 FROM x), q AS (SELECT *, CASE WHEN n1 < {a} THEN 1 WHEN n2 < {a} THEN 2 WHEN n3 < {a} THEN 3 ELSE 4 END AS level FROM l1) SELECT CAST(level AS INTEGER) AS level, g0 >> (4 - level) AS g0, g1 >> (4 - level) AS g1, g2 >> (4 - level) AS g2, count(*) AS n FROM q GROUP BY 1, 2, 3, 4".format(a=100)


@register("split_final", _SPLIT)
def split_final(s, d):
    df = S.lineitem(s, d)
    return G.grid_adaptive(df, bins_of(df), 4, 100, 10**9)


@register("split_levels", f"SELECT level, count(*) AS buckets, CAST(sum(n) AS BIGINT) AS n FROM ({_SPLIT}) GROUP BY level")
def split_levels(s, d):
    return split_final(s, d).groupBy("level").agg(F.count(F.lit(1)).alias("buckets"), F.sum("n").alias("n"))


# -- clustering --------------------------------------------------------------------------------------------

_CENTRES = lambda i: f" SELECT id, {', '.join(f'round(m{k}, 6) AS m{k}' for k in range(3))} FROM c{i}"


def centroids_frame(s, centroids, m=3):
    return s.createDataFrame([(i, *map(float, c)) for i, c in enumerate(centroids)], "id int, " + ", ".join(f"m{k} double" for k in range(m))).select("id", *[F.round(f"m{k}", 6).alias(f"m{k}") for k in range(m)])


def km(rounds):
    def run(s, d):
        _, bins, pts = points_of(s, d)
        _, cs, _ = C.weighted_kmeans(pts, 3, C.init_centroids(pts, 3, T), rounds, -1.0)
        return centroids_frame(s, cs)

    return run


_KM = O.coded(CORE, P) + O.grid(3, P)
register("wkmeans_iter1", _KM + O.kmeans(3, T, 1) + _CENTRES(1))(km(1))
register("wkmeans_fixed5", _KM + O.kmeans(3, T, 5) + _CENTRES(5))(km(5))


@register("wkmeans_mapping", _KM + O.kmeans(3, T, ROUNDS) + f" SELECT bucket_id, n, cluster_id FROM a{ROUNDS}")
def wkmeans_mapping(s, d):
    return clustered(s, d)[1].select("bucket_id", "n", "cluster_id")


_L1 = O.coded(CORE, P) + O.grid(3, P) + O.kmeans(3, T, 0).replace("(u0 - m0) * (u0 - m0) + (u1 - m1) * (u1 - m1) + (u2 - m2) * (u2 - m2)", "abs(u0 - m0) + abs(u1 - m1) + abs(u2 - m2)")


@register("wkmeans_l1", _L1 + "".join(f", v{k} AS (SELECT cluster_id, min(u) AS m FROM (SELECT cluster_id, u{k} AS u, sum(n) OVER (PARTITION BY cluster_id ORDER BY u{k}) AS s, sum(n) OVER (PARTITION BY cluster_id) AS t FROM a0) WHERE 2 * s >= t GROUP BY cluster_id)" for k in range(3)) + " SELECT c0.id, coalesce(v0.m, c0.m0) AS m0, coalesce(v1.m, c0.m1) AS m1, coalesce(v2.m, c0.m2) AS m2 FROM c0 LEFT JOIN v0 ON v0.cluster_id = id LEFT JOIN v1 ON v1.cluster_id = id LEFT JOIN v2 ON v2.cluster_id = id")
def wkmeans_l1(s, d):
    _, bins, pts = points_of(s, d)
    return centroids_frame(s, C.weighted_kmeans(pts, 3, C.init_centroids(pts, 3, T), 1, -1.0, "l1")[1])


_INC = O.coded(CORE[:2], 5) + O.grid(2, 5) + ", o AS (SELECT row_number() OVER (ORDER BY bucket_id) AS i, CAST(2 * g0 + 1 AS DOUBLE) AS u0, CAST(2 * g1 + 1 AS DOUBLE) AS u1, CAST(n AS DOUBLE) AS n, bucket_id FROM z), s0 AS (SELECT list(u0 ORDER BY n DESC, bucket_id)[1:2] AS a, list(u1 ORDER BY n DESC, bucket_id)[1:2] AS b FROM o), f(i, a0, b0, w0, a1, b1, w1) AS (SELECT CAST(0 AS BIGINT), a[1], b[1], CAST(0 AS DOUBLE), a[2], b[2], CAST(0 AS DOUBLE) FROM s0 UNION ALL SELECT o.i, CASE WHEN first THEN (a0 * w0 + u0 * n) / (w0 + n) ELSE a0 END, CASE WHEN first THEN (b0 * w0 + u1 * n) / (w0 + n) ELSE b0 END, CASE WHEN first THEN w0 + n ELSE w0 END, CASE WHEN first THEN a1 ELSE (a1 * w1 + u0 * n) / (w1 + n) END, CASE WHEN first THEN b1 ELSE (b1 * w1 + u1 * n) / (w1 + n) END, CASE WHEN first THEN w1 ELSE w1 + n END FROM (SELECT f.*, o.i AS oi, o.u0, o.u1, o.n, (u0 - a0) * (u0 - a0) + (u1 - b0) * (u1 - b0) <= (u0 - a1) * (u0 - a1) + (u1 - b1) * (u1 - b1) AS first FROM f JOIN o ON o.i = f.i + 1) q JOIN (SELECT i FROM o) o ON o.i = q.oi) SELECT 0 AS id, round(a0, 6) AS m0, round(b0, 6) AS m1 FROM f WHERE i = (SELECT max(i) FROM o) UNION ALL SELECT 1, round(a1, 6), round(b1, 6) FROM f WHERE i = (SELECT max(i) FROM o)"


@register("wkmeans_incremental", _INC.replace("WITH ", "WITH RECURSIVE ", 1))
def wkmeans_incremental(s, d):
    _, bins, pts = points_of(s, d, CORE[:2], 5)
    return centroids_frame(s, C.incremental_kmeans(pts, 2, C.init_centroids(pts, 2, 2))[1], 2)


_ROWS_U = [f"CAST((({c} - lo_{c}) * 10000) // greatest(1, hi_{c} - lo_{c}) AS DOUBLE)" for c in CORE]
_START = ", c0 AS (SELECT CAST(row_number() OVER (ORDER BY n DESC, bucket_id) - 1 AS INTEGER) AS id, " + ", ".join(f"CAST(2 * g{k} + 1 AS DOUBLE) * 10000 / {2 * P} AS m{k}" for k in range(3)) + f" FROM (SELECT * FROM z ORDER BY n DESC, bucket_id LIMIT {T}))"
_TUPLES = O.coded(CORE, P) + O.grid(3, P) + ", xr AS (SELECT *, row_number() OVER () AS k, 1 AS n FROM x)"
_TUPLES5 = _TUPLES + O.kmeans(3, T, ROUNDS, "xr", _ROWS_U, key="k", start=_START)


def tuples(s, d, rounds=ROUNDS, df=None):
    df, bins, pts = points_of(s, d)
    start = Q.scaled_start(C.init_centroids(pts, 3, T), bins)
    return (*Q.tuple_kmeans(df, query(max_iter=rounds), bins, start), bins, pts)


@register("kmeans_tuples_fixed5", _TUPLES5 + _CENTRES(ROUNDS))
def kmeans_tuples(s, d):
    return centroids_frame(s, tuples(s, d)[1])


@register("kmeans_mllib")
def kmeans_mllib(s, d):
    return C.mllib_kmeans(points_of(s, d)[2], 3, T).select("bucket_id", "n", "cluster_id")


@register("clusterer_k_medoids")
def clusterer_k_medoids(s, d):
    return C.run_clusterer("k_medoids", points_of(s, d, CORE[:2], 5)[2], 2, T).select("bucket_id", "n", "cluster_id")


@register("clusterer_agglomerative")
def clusterer_agglomerative(s, d):
    return C.run_clusterer("agglomerative", points_of(s, d, CORE[:2], 5)[2], 2, T).select("bucket_id", "n", "cluster_id")


_MAIN = O.coded(CORE, P, rank=["price", "quantity"], pr=PR) + O.grid(3, P) + O.kmeans(3, T, ROUNDS) + O.labelled(3, ROUNDS)


@register("cluster_vectors", _MAIN + " SELECT cluster_id, count(*) AS n FROM l GROUP BY cluster_id")
def cluster_vectors(s, d):
    rows, mapping, *_ = clustered(s, d)
    vecs = rows.withColumn("rid", F.monotonically_increasing_id()).withColumn("bucket_id", bucket_id([F.col(f"g{k}") for k in range(3)], [P] * 3))
    words = vecs.groupBy("bucket_id", bits.word_of(F.col("rid")).alias("word")).agg(F.bit_or(bits.bit_of(F.col("rid"))).alias("bits"))
    return C.cluster_vectors(words, mapping).groupBy("cluster_id").agg(F.sum(F.bit_count("bits")).alias("n"))


register("assign_rows", _MAIN + f" SELECT {O.KEY}, cluster_id FROM l")(lambda s, d: clustered(s, d)[0].select(*S.KEY, "cluster_id"))
register("cluster_into_only", SQL["assign_rows"])(lambda s, d: Q.cluster_into(S.lineitem(s, d), query()).select(*S.KEY, "cluster_id"))
register("inertia_grid", _KM + O.kmeans(3, T, ROUNDS) + f" SELECT round(sum(d * n), 3) AS inertia FROM (SELECT a.n, min((u0 - m0) * (u0 - m0) + (u1 - m1) * (u1 - m1) + (u2 - m2) * (u2 - m2)) AS d FROM a{ROUNDS} a CROSS JOIN c{ROUNDS} GROUP BY a.bucket_id, a.n)")(
    lambda s, d: (lambda r: C.inertia(r[1], r[2], 3).select(F.round("inertia", 3).alias("inertia")))(clustered(s, d)))

# -- ranking -----------------------------------------------------------------------------------------------

H = ["h0", "h1"]


def bounded_of(s, d, weights=WEIGHTS):
    rows = C.kept(clustered(s, d)[0])
    scorer = R.WeightedSum(weights)
    bins = equal_width(rows, scorer.names, PR)
    return rows, scorer, bins, C.kept(R.score_bounds(R.rank_grid(rows, bins), scorer, bins))


_B = _MAIN + O.bounds(WEIGHTS, PR)
_COLS = ["cluster_id", *H, "n", "lo", "hi"]
register("score_bounds", _B + " SELECT cluster_id, h0, h1, n, lo, hi FROM b")(lambda s, d: bounded_of(s, d)[3].select(*_COLS))
register("candidates", _B + " " + O.candidates(K, 2))(lambda s, d: R.candidate_buckets(bounded_of(s, d)[3], K).select(*_COLS))
register("candidates_pairwise", SQL["candidates"])(lambda s, d: R.candidate_buckets_pairwise(bounded_of(s, d)[3], K).select(*_COLS))
register("candidates_tie_safe", _B + " " + O.candidates(K, 2, ">"))(lambda s, d: R.candidate_buckets(bounded_of(s, d)[3], K, False).select(*_COLS))
register("candidates_cheap", _MAIN + O.bounds(CHEAP, PR) + " " + O.candidates(K, 2))(lambda s, d: R.candidate_buckets(bounded_of(s, d, CHEAP)[3], K).select(*_COLS))


@register("pruning_stats", _B + f", k AS ({O.candidates(K, 2)}), k2 AS (SELECT cluster_id, count(*) AS kept_buckets, sum(n) AS kept_rows FROM k GROUP BY cluster_id) SELECT b.cluster_id, count(*) AS buckets, CAST(sum(b.n) AS BIGINT) AS rows, any_value(kept_buckets) AS kept_buckets, CAST(any_value(kept_rows) AS BIGINT) AS kept_rows FROM b JOIN k2 ON k2.cluster_id = b.cluster_id GROUP BY b.cluster_id")
def pruning_stats(s, d):
    b = bounded_of(s, d)[3]
    return M.pruning_stats(b, R.candidate_buckets(b, K))


def summary(**how):
    changes, within = how.pop("query", {}), how.pop("within", None)

    def run(s, d):
        return Q.summary_query(S.lineitem(s, d, within), query(**changes), **how).rows.select(*OUT)

    return run


_TOP = _MAIN + " " + O.top(WEIGHTS, K)
register("topk_all_rows", _TOP)(summary(ranking="full"))
register("topk_pruned", _TOP)(summary())
register("topk_lockstep", _TOP)(summary(ranking="lockstep"))
register("topk_rank_ties", _MAIN + " " + O.top((("quantity", 1), ("discount", 2)), K, ties="rank"))(summary(query={"rank_by": R.WeightedSum((("quantity", 1), ("discount", 2))), "ties": "rank"}))
register("topk_negative_weight", _MAIN + " " + O.top(CHEAP, K))(summary(query={"rank_by": R.WeightedSum(CHEAP)}))
register("topk_lockstep_negative", _MAIN + " " + O.top(CHEAP, K))(summary(ranking="lockstep", query={"rank_by": R.WeightedSum(CHEAP)}))

def depth_sql():
    best = [f"(greatest({w} * lo_{n}, {w} * hi_{n}) * {PR})" for n, w in WEIGHTS]
    ends = [f"({w} * (lo_{n} * {PR} + ({PR} - s) * (hi_{n} - lo_{n})))" for n, w in WEIGHTS]
    cap = "greatest(" + ", ".join(f"{' + '.join(best)} - {best[i]} + {ends[i]}" for i in range(2)) + ")"
    return _B + f", st AS (SELECT b.*, s, CASE WHEN s = {PR} THEN -4611686018427387904 ELSE {cap} END AS cap FROM b CROSS JOIN d CROSS JOIN range(1, {PR + 1}) r(s)), g AS (SELECT cluster_id, s, sum(CASE WHEN greatest({PR} - h0, {PR} - h1) <= s AND lo >= cap THEN n ELSE 0 END) AS m FROM st GROUP BY cluster_id, s) SELECT cluster_id, CAST(min(s) AS INTEGER) AS depth FROM g WHERE m >= {K} OR s = {PR} GROUP BY cluster_id"


@register("lockstep_depth", depth_sql())
def lockstep_depth(s, d):
    _, scorer, bins, b = bounded_of(s, d)
    return R.lockstep(b, scorer, bins, K)


_FLOOR = "cast(floor((price + 500 * quantity) / 100000.0) as bigint)"


@register("topk_monotone_floor", _MAIN + f" SELECT * FROM (SELECT {O.KEY}, cluster_id, CAST(floor((price + 500 * quantity) / 100000.0) AS BIGINT) AS score, CAST(row_number() OVER (PARTITION BY cluster_id ORDER BY floor((price + 500 * quantity) / 100000.0) DESC, {O.KEY}) AS INTEGER) AS rank_in_cluster FROM l) WHERE rank_in_cluster <= {K}")
def topk_monotone(s, d):
    return summary(query={"rank_by": R.MonotoneScore(_FLOOR, (("price", 1), ("quantity", 1)))})(s, d)


@register("topk_monotone_lockstep", SQL["topk_monotone_floor"])
def topk_monotone_lockstep(s, d):
    return summary(ranking="lockstep", query={"rank_by": R.MonotoneScore(_FLOOR, (("price", 1), ("quantity", 1)))})(s, d)


@register("topk_sql_scorer", SQL["topk_monotone_floor"])
def topk_sql_scorer(s, d):
    """A score that the user has defined as an SQL function; its bounds are the function's values at the edges of ranges."""
    s.sql("CREATE OR REPLACE TEMPORARY FUNCTION fuzz_floor(price DOUBLE, quantity DOUBLE) RETURNS BIGINT RETURN CAST(floor((price + 500 * quantity) / 100000.0) AS BIGINT)")
    return summary(query={"rank_by": R.MonotoneScore("fuzz_floor(price, quantity)", (("price", 1), ("quantity", 1)))})(s, d)


# -- whole queries, semantics, baselines -------------------------------------------------------------------

_YEAR = O.coded(CORE, P, YEAR, rank=["price", "quantity"], pr=PR) + O.grid(3, P) + O.kmeans(3, T, ROUNDS) + O.labelled(3, ROUNDS)
_IN_YEAR = {"where": Range("ship_day", 9496, 9861)}
_DAYS = {"ship_day": (9496, 9861)}
register("fgq_main", _YEAR + " " + O.top(WEIGHTS, K))(summary(query=_IN_YEAR, within=_DAYS))
register("fgq_words", _YEAR + " " + O.top(WEIGHTS, K))(summary(layout="word", query=_IN_YEAR, within=_DAYS))
register("fgq_h3", _YEAR + " " + O.top(WEIGHTS, K))(summary(ranking="lockstep", query=_IN_YEAR, within=_DAYS))
register("fgq_h1", _LEFT + f", l2 AS (SELECT lw.*, x.quantity FROM lw JOIN x USING ({O.KEY})) " + O.top(WEIGHTS, K, "l2"))(summary(theta=THETA))
_FEW = "ship_day BETWEEN 10286 AND 10287 AND quantity <= 12"
register("fgq_few_rows", O.coded(CORE, P, _FEW) + O.grid(3, P) + O.kmeans(3, T, ROUNDS) + O.labelled(3, ROUNDS) + " " + O.top(WEIGHTS, 100))(summary(query={"where": And((Range("ship_day", 10286, 10287), Range("quantity", None, 12))), "limit": 100}))

_STAR_ON = ["quantity", "size", "retail"]
_STAR_W = (("price", 1), ("total", 2))


@register("fgq_star", O.coded(_STAR_ON, P, f"{YEAR} AND r_name = 'ASIA'", O.STAR) + O.grid(3, P) + O.kmeans(3, T, ROUNDS) + O.labelled(3, ROUNDS) + " " + O.top(_STAR_W, K))
def fgq_star(s, d):
    df = S.star(s, d, [*_STAR_ON, "price", "total"], ("r_name",), _DAYS)
    q = query(cluster_on=tuple(_STAR_ON), rank_by=R.WeightedSum(_STAR_W), where=And((Range("ship_day", 9496, 9861), Range("r_name", "ASIA", "ASIA"))))
    return Q.summary_query(df, q).rows.select(*OUT)


@register("sem_rank_then_cluster", f"WITH {O.LINE}, best AS (SELECT *, {O.score(WEIGHTS)} AS score FROM line ORDER BY score DESC, {O.KEY} LIMIT 50), " + O.coded(CORE, P).replace("WITH " + O.LINE + ", ", "").replace("FROM line", "FROM best") + O.grid(3, P) + O.kmeans(3, T, ROUNDS) + O.labelled(3, ROUNDS) + f" SELECT {O.KEY}, score, cluster_id FROM l")
def sem_rank_then_cluster(s, d):
    return Q.run_query(S.lineitem(s, d), query(semantics="rank_then_cluster", limit=50)).select(*S.KEY, "score", "cluster_id")


@register("sem_cluster_global_rank", _MAIN + f" SELECT {O.KEY}, {O.score(WEIGHTS)} AS score, cluster_id FROM l ORDER BY score DESC, {O.KEY} LIMIT 50")
def sem_cluster_global_rank(s, d):
    return Q.run_query(S.lineitem(s, d), query(semantics="cluster_and_global_rank", limit=50)).select(*S.KEY, "score", "cluster_id")


@register("sem_rank_clusters", _MAIN + " SELECT cluster_id, CAST(avg(price) AS DOUBLE) AS mean_price, count(*) AS n, max(quantity) AS most FROM l GROUP BY cluster_id")
def sem_rank_clusters(s, d):
    return Q.rank_clusters(clustered(s, d)[0], {"mean_price": "avg(price)", "n": "count(*)", "most": "max(quantity)"})


_BASE = _TUPLES5 + f", l AS (SELECT * FROM a{ROUNDS})"


def baseline(full, ties="row_number", weights=WEIGHTS):
    def run(s, d):
        df, bins, pts = points_of(s, d)
        start = Q.scaled_start(C.init_centroids(pts, 3, T), bins)
        return Q.baseline_query(df, query(ties=ties, rank_by=R.WeightedSum(weights)), start, full).rows.select(*OUT)

    return run


register("baseline_full", _BASE + " " + O.top(WEIGHTS, K))(baseline(True))
register("baseline_window_cut", _BASE + " " + O.top(WEIGHTS, K))(baseline(False))
_TIED = (("quantity", 1), ("discount", 2))
def with_start(fn, **changes):
    def run(s, d):
        df, bins, pts = points_of(s, d)
        return fn(df, query(**changes), Q.scaled_start(C.init_centroids(pts, 3, T), bins)).select(*OUT)

    return run


register("baseline_blackbox", _BASE + " " + O.top(_TIED, K, ties="rank"))(with_start(Q.blackbox_query, ties="rank", rank_by=R.WeightedSum(_TIED)))
register("baseline_glued", _BASE + " " + O.top(WEIGHTS, K))(with_start(Q.glued_query))
register("crisp_group", f"WITH {O.LINE} SELECT discount, tax, count(*) AS n, CAST(avg(price) AS DOUBLE) AS mean_price FROM line GROUP BY discount, tax ORDER BY mean_price DESC, discount, tax LIMIT 20")(lambda s, d: Q.crisp_group(S.lineitem(s, d), ["discount", "tax"], {"n": "count(*)", "mean_price": "avg(price)"}, "mean_price", 20))
register("plain_topk", f"WITH {O.LINE} SELECT {O.KEY}, {O.score(WEIGHTS)} AS score FROM line ORDER BY score DESC, {O.KEY} LIMIT 100")(lambda s, d: Q.top_k(S.lineitem(s, d), R.WeightedSum(WEIGHTS), 100, S.KEY).select(*S.KEY, "score"))


@register("baseline_sort", f"WITH {O.LINE} SELECT discount AS cluster_id, {O.KEY}, {O.score(WEIGHTS)} AS score FROM line")
def baseline_sort(s, d):
    """The external sort of the baseline: rows dealt by cluster and sorted within, spilling where memory ends."""
    rows = S.lineitem(s, d).withColumn("score", R.WeightedSum(WEIGHTS).score()).withColumn("cluster_id", F.col("discount"))
    return rows.repartition("cluster_id").sortWithinPartitions("cluster_id", F.col("score").desc(), *S.KEY).select("cluster_id", *S.KEY, "score")


# -- agreement ---------------------------------------------------------------------------------------------

_SIM = ", t AS (SELECT c, c2, count(*) AS n FROM labels2 GROUP BY c, c2), na AS (SELECT c, sum(n) AS na FROM t GROUP BY c), nb AS (SELECT c2, sum(n) AS nb FROM t GROUP BY c2), sim AS (SELECT t.c, t.c2, t.n, na, round(2 * t.n / (na + nb), 9) AS sim, 2 * t.n / (na + nb) AS exact FROM t JOIN na USING (c) JOIN nb USING (c2))"
_GRID = O.coded(CORE, P) + O.grid(3, P) + O.kmeans(3, T, ROUNDS)
_ROWS = O.kmeans(3, T, ROUNDS, "xr", _ROWS_U, key="k", start=_START.replace("c0 AS", "rc0 AS", 1))
_ROWS = _ROWS.replace(" pts ", " rpts ").replace(", pts AS", ", rpts AS").replace("FROM pts", "FROM rpts")
for _i in range(ROUNDS, -1, -1):
    for _x in "ac":
        _ROWS = _ROWS.replace(f", {_x}{_i} AS", f", r{_x}{_i} AS").replace(f"FROM {_x}{_i} ", f"FROM r{_x}{_i} ").replace(f"JOIN {_x}{_i} ", f"JOIN r{_x}{_i} ")
_BOTH = _GRID + ", xr AS (SELECT *, row_number() OVER () AS k, 1 AS n FROM x)" + _ROWS + ", labels2 AS (SELECT r.cluster_id AS {one}, g.cluster_id AS {two} FROM ra5 r JOIN a5 g ON r.g0 = g.g0 AND r.g1 = g.g1 AND r.g2 = g.g2)"


def two_labelings(s, d):
    df, bins, pts = points_of(s, d)
    rows, cs, _ = Q.tuple_kmeans(df, query(), bins, Q.scaled_start(C.init_centroids(pts, 3, T), bins))
    return rows, clustered(s, d)[0]


@register("sim_pairs", _BOTH.format(one="c", two="c2") + _SIM + " SELECT c, c2, n, CAST(na AS BIGINT) AS na, sim FROM sim")
def sim_pairs(s, d):
    truth, other = two_labelings(s, d)
    return M.pair_similarity(M.contingency(truth, other, list(S.KEY))).withColumn("sim", F.round("sim", 9))


def closeness_sql(one, two):
    return _BOTH.format(one=one, two=two) + _SIM + " SELECT round(sum(best * na) / sum(na), 9) AS closeness FROM (SELECT c, na, max(exact) AS best FROM sim GROUP BY c, na)"


@register("closeness_grid_vs_rows", closeness_sql("c", "c2"))
def closeness_grid(s, d):
    truth, other = two_labelings(s, d)
    return M.closeness(M.contingency(truth, other, list(S.KEY))).select(F.round("closeness", 9).alias("closeness"))


@register("closeness_reverse", closeness_sql("c2", "c"))
def closeness_reverse(s, d):
    truth, other = two_labelings(s, d)
    return M.closeness(M.contingency(other, truth, list(S.KEY))).select(F.round("closeness", 9).alias("closeness"))


#: Starting points of three runs, in steps of 10,000 along each attribute.
STARTS = [[(2000.0 + 1500 * r, 2500.0 * (k + 1) - 600 * r, 2000.0 * (k + 1)) for k in range(T)] for r in range(3)]


def self_closeness_sql():
    """Three runs of k-means over rows from fixed points, each against each."""
    out = O.coded(CORE, P) + ", xr AS (SELECT *, row_number() OVER () AS k, 1 AS n FROM x)"
    for r, points in enumerate(STARTS):
        start = ", c0 AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, CAST({a} AS DOUBLE), CAST({b} AS DOUBLE), CAST({c} AS DOUBLE))" for i, (a, b, c) in enumerate(points)) + ") v(id, m0, m1, m2))"
        part = O.kmeans(3, T, ROUNDS, "xr", _ROWS_U, key="k", start=start)
        part = part.replace(" pts ", f" p{r} ").replace(", pts AS", f", p{r} AS")
        for i in range(ROUNDS, -1, -1):
            for x in "ac":
                part = part.replace(f", {x}{i} AS", f", {x}{i}_{r} AS").replace(f"FROM {x}{i} ", f"FROM {x}{i}_{r} ").replace(f"JOIN {x}{i} ", f"JOIN {x}{i}_{r} ")
        out += part
    pairs = [(a, b) for a in range(3) for b in range(3) if a != b]
    out += ", t AS (" + " UNION ALL ".join(f"SELECT {i} AS i, one.cluster_id AS c, two.cluster_id AS c2, count(*) AS n FROM a{ROUNDS}_{a} one JOIN a{ROUNDS}_{b} two ON one.k = two.k GROUP BY 2, 3" for i, (a, b) in enumerate(pairs)) + ")"
    out += ", w AS (SELECT *, sum(n) OVER (PARTITION BY i, c) AS na, sum(n) OVER (PARTITION BY i, c2) AS nb FROM t), best AS (SELECT i, c, na, max(2 * n / (na + nb)) AS best FROM w GROUP BY i, c, na), v AS (SELECT i, sum(best * na) / sum(na) AS v FROM best GROUP BY i)"
    return out + " SELECT round(avg(v), 9) AS self_closeness FROM v"


@register("self_closeness", self_closeness_sql())
def self_closeness(s, d):
    """How well runs over the rows themselves agree that differ in their starting points alone."""
    df, bins, _ = points_of(s, d)
    labelled, _ = C.many_kmeans(C.row_points(df, bins), 3, STARTS, ROUNDS)
    found = M.pairwise_closeness(labelled, [(f"run{a}", f"run{b}") for a in range(3) for b in range(3) if a != b])
    return s.createDataFrame([(round(sum(found.values()) / len(found), 9),)], "self_closeness double")


# -- other tables ------------------------------------------------------------------------------------------


@register("house_search", O.coded(["size", "retail"], P, "retail <= 95000", O.STAR) + O.grid(2, P) + O.kmeans(2, T, ROUNDS) + O.labelled(2, ROUNDS) + " " + O.top((("quantity", 1), ("discount", 3)), K))
def house_search(s, d):
    q = query(cluster_on=("size", "retail"), rank_by=R.WeightedSum((("quantity", 1), ("discount", 3))), where=Range("retail", None, 95000))
    return Q.summary_query(S.star(s, d, ["size", "retail", "quantity", "discount", "price"]), q).rows.select(*OUT)


_EVENTS = "line AS (SELECT event_id, CAST(hour(ts) AS BIGINT) AS hour, CAST(round(value * 100) AS BIGINT) AS cents FROM events)"


@register("events_grid", O.coded(["hour", "cents"], P, base=_EVENTS) + O.grid(2, P) + " SELECT g0, g1, bucket_id, n FROM z")
def events_grid(s, d):
    df = S.table(s, d, "events").selectExpr("event_id", "cast(hour(ts) as bigint) as hour", "cast(round(value * 100) as bigint) as cents")
    return G.grid_scan(df, bins_of(df, ["hour", "cents"]))


_VECS = "line AS (SELECT vec_id, " + ", ".join(f"CAST(floor(CAST(embedding[{k + 1}] AS DOUBLE) * 1000000) AS BIGINT) AS e{k}" for k in range(8)) + " FROM embeddings)"
_E = [f"e{k}" for k in range(8)]


@register("embeddings_c8", O.coded(_E, 3, base=_VECS) + O.grid(8, 3) + O.kmeans(8, T, 3) + " SELECT bucket_id, n, cluster_id FROM a3")
def embeddings_c8(s, d):
    df = S.table(s, d, "embeddings").selectExpr("vec_id", *[f"cast(floor(cast(embedding[{k}] as double) * 1000000) as bigint) as e{k}" for k in range(8)])
    q = query(cluster_on=tuple(_E), ranges=3, max_iter=3, key=("vec_id",))
    return Q.cluster_grid(df, q, bins_of(df, _E, 3))[1].select("bucket_id", "n", "cluster_id")


def mixture_sql(m=3, sd=120, t=10):
    cols = ", ".join(S.mixture_columns(m, sd, False)).replace("div(", "idiv(").replace("mod(", "imod(")
    return f"line AS (SELECT row_key, component, {cols} FROM (SELECT o_orderkey AS row_key, o_orderkey % {t} AS component FROM orders))"


def plain_division(text: str) -> str:
    """idiv(a, b) and imod(a, b) as operators."""
    out, at = "", 0
    while True:
        found = [(text.find(f, at), o) for f, o in (("idiv(", "//"), ("imod(", "%")) if text.find(f, at) >= 0]
        if not found:
            return out + text[at:]
        i, op = min(found)
        depth, j, comma = 1, i + 5, -1
        while depth:
            depth += {"(": 1, ")": -1}.get(text[j], 0)
            comma = j if text[j] == "," and depth == 1 else comma
            j += 1
        inner = plain_division(text[i + 5 : comma])
        # whole-number division rounds toward zero on either side
        out += text[at:i] + (f"CAST(trunc(({inner}) / CAST({text[comma + 1 : j - 1]} AS DOUBLE)) AS BIGINT)" if op == "//" else f"(({inner}) % ({text[comma + 1 : j - 1]}))")
        at = j


_MIX = plain_division(mixture_sql())
_X = ["x0", "x1", "x2"]


@register("mixture_rows", f"WITH {_MIX} SELECT row_key, component, x0, x1, x2, unif0, unif1, gauss0 FROM line")
def mixture_rows(s, d):
    return S.mixture(s, d).selectExpr("row_key", "component", "x0", "x1", "x2", "unif0", "unif1", "gauss0")


@register("mixture_closeness", f"WITH {_MIX}, " + O.coded(_X, P, base="_").replace("WITH _, ", "") + O.grid(3, P) + O.kmeans(3, 10, ROUNDS) + O.labelled(3, ROUNDS) + ", labels2 AS (SELECT component AS c, cluster_id AS c2 FROM l)" + _SIM + " SELECT round(sum(best * na) / sum(na), 9) AS closeness FROM (SELECT c, na, max(exact) AS best FROM sim GROUP BY c, na)")
def mixture_closeness(s, d):
    df = S.mixture(s, d).select("row_key", "component", *_X)
    labelled = Q.cluster_grid(df, query(cluster_on=tuple(_X), into=10, key=("row_key",)), bins_of(df, _X))[0]
    truth = df.select("row_key", F.col("component").alias("cluster_id"))
    return M.closeness(M.contingency(truth, labelled, ["row_key"])).select(F.round("closeness", 9).alias("closeness"))


@register("documents_len", "SELECT lang, CAST(least((n_chars - lo) * 10 // (hi - lo), 9) AS INTEGER) AS g0, count(*) AS n FROM documents CROSS JOIN (SELECT min(n_chars) AS lo, max(n_chars) AS hi FROM documents) GROUP BY 1, 2")
def documents_len(s, d):
    df = S.table(s, d, "documents").select("lang", "n_chars")
    return G.grid_scan(df, bins_of(df, ["n_chars"]), ("lang",)).select("lang", "g0", "n")


# -- general operators -------------------------------------------------------------------------------------

for _how in ("inner", "left", "right", "full", "left_semi", "left_anti"):
    _cols = "coalesce(c_custkey, -1) as c_custkey; coalesce(o_orderkey, -1) as o_orderkey" if "_" not in _how else "c_custkey"
    _j = {"left_semi": "SEMI", "left_anti": "ANTI"}.get(_how, _how.upper())
    register(f"join_{_how}", f"SELECT {_cols.replace(';', ',')} FROM (SELECT c_custkey FROM customer WHERE c_acctbal > 0) c {_j} JOIN (SELECT o_orderkey, o_custkey FROM orders WHERE o_totalprice > 200000) o ON c_custkey = o_custkey")(
        lambda s, d, how=_how, cols=_cols: S.table(s, d, "customer").where("c_acctbal > 0").select("c_custkey").join(S.table(s, d, "orders").where("o_totalprice > 200000").select("o_orderkey", "o_custkey"), F.expr("c_custkey = o_custkey"), how).selectExpr(*cols.split("; ")))


@register("join_range", f"WITH {O.LINE}, e AS (SELECT CAST(i AS INTEGER) AS code, 1 + i * 10 AS lo, 11 + i * 10 AS hi FROM range(5) r(i)) SELECT code, count(*) AS n FROM line JOIN e ON quantity >= lo AND quantity < hi GROUP BY code")
def join_range(s, d):
    edges = s.range(5).selectExpr("cast(id as int) as code", "1 + id * 10 as lo", "11 + id * 10 as hi")
    return S.lineitem(s, d).join(F.broadcast(edges), F.expr("quantity >= lo and quantity < hi")).groupBy("code").agg(F.count(F.lit(1)).alias("n"))


@register("join_asof", "SELECT e.event_id, max(o.ts) AS before FROM (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase') e LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type = 'view') o ON o.user_id = e.user_id AND o.ts <= e.ts GROUP BY e.event_id")
def join_asof(s, d):
    """The last view at or before each purchase of a user: one window over both, no pairs."""
    e = S.table(s, d, "events").where("event_type in ('purchase', 'view')")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    e = e.withColumn("before", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w))
    return e.where("event_type = 'purchase'").select("event_id", "before")


register("agg_rollup", f"WITH {O.LINE} SELECT coalesce(discount, -1) AS discount, coalesce(tax, -1) AS tax, count(*) AS n, CAST(sum(price) AS BIGINT) AS total FROM line GROUP BY ROLLUP (line.discount, line.tax)")(lambda s, d: S.lineitem(s, d).rollup("discount", "tax").agg(F.count(F.lit(1)).alias("n"), F.sum("price").alias("total")).fillna(-1))
register("agg_cube", f"WITH {O.LINE} SELECT coalesce(discount, -1) AS discount, coalesce(tax, -1) AS tax, count(*) AS n, CAST(sum(price) AS BIGINT) AS total FROM line GROUP BY CUBE (line.discount, line.tax)")(lambda s, d: S.lineitem(s, d).cube("discount", "tax").agg(F.count(F.lit(1)).alias("n"), F.sum("price").alias("total")).fillna(-1))
register("agg_distinct", f"WITH {O.LINE} SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT ship_day) AS days FROM line")(lambda s, d: S.lineitem(s, d).agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("ship_day").alias("days")))
register("agg_approx")(lambda s, d: S.lineitem(s, d).agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("price", [0.25, 0.5, 0.75]).alias("q")))
_A, _B2 = "quantity <= 10", "discount >= 8"
for _op, _m in (("union", "unionByName"), ("intersect", "intersect"), ("except", "exceptAll")):
    _word = {"union": "UNION ALL", "intersect": "INTERSECT", "except": "EXCEPT ALL"}[_op]
    register(f"set_{_op}", f"WITH {O.LINE} (SELECT l_partkey, l_suppkey FROM line WHERE {_A}) {_word} (SELECT l_partkey, l_suppkey FROM line WHERE {_B2})")(
        lambda s, d, m=_m: getattr(S.lineitem(s, d).where(_A).select("l_partkey", "l_suppkey"), m)(S.lineitem(s, d).where(_B2).select("l_partkey", "l_suppkey")))


@register("win_functions", f"SELECT o_orderkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER v AS INTEGER) AS rk, CAST(dense_rank() OVER v AS INTEGER) AS dr, coalesce(lag(o_orderkey) OVER w, -1) AS prev, CAST(ntile(4) OVER w AS INTEGER) AS quart FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def win_functions(s, d):
    w = Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey")
    v = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return S.table(s, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.coalesce(F.lag("o_orderkey").over(w), F.lit(-1).cast("long")).alias("prev"), F.ntile(4).over(w).alias("quart"))


register("json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(lambda s, d: S.table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
register("scalar_functions", "SELECT p_partkey, upper(p_brand) AS brand, length(p_name) AS len, p_size % 7 AS m, CASE WHEN p_size > 25 THEN 'big' ELSE 'small' END AS kind, bit_count(p_size) AS ones, coalesce(nullif(p_size, 1), 0) AS s FROM part")(
    lambda s, d: S.table(s, d, "part").selectExpr("p_partkey", "upper(p_brand) as brand", "cast(length(p_name) as bigint) as len", "p_size % 7 as m", "case when p_size > 25 then 'big' else 'small' end as kind", "cast(bit_count(p_size) as tinyint) as ones", "coalesce(nullif(p_size, 1), 0) as s"))


@register("dialect_query", _YEAR + " " + O.top(WEIGHTS, K))
def dialect_query(s, d):
    S.lineitem(s, d).createOrReplaceTempView("fuzz_line")
    text = f"SELECT * FROM fuzz_line WHERE {YEAR} FUZZY GROUP BY quantity, price, discount INTO {T} RANK BY price + 500 * quantity LIMIT {K}"
    return fuzzy_sql(s, text, S.KEY, ranges=P, max_iter=ROUNDS, tol=-1.0).select(*OUT)


@register("dialect_clauses", SQL["topk_rank_ties"])
def dialect_clauses(s, d):
    S.lineitem(s, d).createOrReplaceTempView("fuzz_line")
    text = f"SELECT * FROM fuzz_line FUZZY GROUP BY quantity, price, discount INTO {T} RANK BY quantity + 2 * discount LIMIT {K} TIES RANK SEMANTICS cluster_then_rank METHOD AUTO"
    return fuzzy_sql(s, text, S.KEY, ranges=P, max_iter=ROUNDS, tol=-1.0).select(*OUT)
