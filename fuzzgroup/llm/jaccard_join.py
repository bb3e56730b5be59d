"""Near-duplicate documents: a Jaccard join of word shingles by token-combination prefixes.

Texts with equal shingle sets are one. A text whose shingles are mostly found nowhere else cannot have a
partner: a count of where (truncated) shingle hashes occur, kept as sorted blocks, drops such texts first. The
others get signatures from the rarest end of their sets: single shingles of the rare class, pairs of shingles of
the frequent class, over a prefix extended until any partner must share one. Texts that share a signature are
verified on whole sets, first against one hub per signature, then wherever two components still meet.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import LOWER_AZ, UPPER_AZ, Naming, Numbered, checkpoint, load, mix, pieces, text_buffer, window_hashes, word_spans

WIDTH, PERCENT = 5, 80
#: The share of all shingles, chosen by hash, whose places are counted; hashes of a shard of that count.
SAMPLED, SHARD = 0.35, 1 << 20
#: A shingle in more texts than RARE is in the frequent class, dealt into GROUPS within which pairs are formed.
RARE, GROUPS = 32, 64
#: Texts of fewer shingles than SMALL use single shingles only. GROUPS + 1 <= SMALL * PERCENT / 100 must hold.
SMALL = 100
#: Rows up to which the list of texts in question is broadcast; beyond it, it is shuffled.
BROADCAST = 1 << 20
#: Hub rounds before components that still meet may be compared pair by pair (further rounds follow while each of them leaves
#: at most half of such pairs), hubs that a text is held against in a round, and how many pairs per signature row make it worth while.
HUB_ROUNDS, HUBS, WORTH = 3, 8, 8
#: Longs of a parity sketch: bit b tells whether an odd number of shingles hash to b, so that two sketches differ in no
#: more bits than the sets do in shingles.
SKETCH = 8
#: Rows that follow each other are counted in stretches of 2 ** STRETCH.
STRETCH = 12
SHARED = np.uint16(0xFFFF)


def shingle_sets(column: pa.Array, naming: Naming, width: int = WIDTH) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each row."""
    buf, offs = text_buffer(column)
    starts, ends, before = word_spans(buf, offs)
    h = naming.words(buf, starts, ends, lower=True)
    w = window_hashes(h, width)
    for a, b in zip(before[:-1].tolist(), before[1:].tolist()):
        yield np.unique(shingles(h, w, a, b, width))


def shingles(h: np.ndarray, w: np.ndarray, a: int, b: int, width: int) -> np.ndarray:
    """Hashes of the shingles of words a to b; fewer than `width` words are one shingle."""
    if b - a >= width:
        return w[a : b - width + 1]
    return mix(window_hashes(h[a:b], b - a) ^ np.uint64(b - a)) if b > a else h[:0]


def sized_names(column: pa.Array, naming: Naming, width: int = WIDTH) -> Iterator[tuple[int, int, int]]:
    """The number of shingles of each row and two 64-bit fingerprints of their set, from independent names of words."""
    buf, offs = text_buffer(column)
    starts, ends, before = word_spans(buf, offs)
    h, g = naming.twice(buf, starts, ends, lower=True)
    w, v = window_hashes(h, width), window_hashes(g, width)
    for a, b in zip(before[:-1].tolist(), before[1:].tolist()):
        x, at = np.unique(shingles(h, w, a, b, width), return_index=True)
        yield len(x), name(x), name(shingles(g, v, a, b, width)[at])


def name(x: np.ndarray) -> int:
    """A 64-bit fingerprint of a set."""
    return int(np.add.reduce(mix(x + np.uint64(0x632BE59BD9B4E019))) ^ np.uint64(len(x))) - (1 << 63) if len(x) else 0


def allowed(n):
    """How many of n shingles a partner may lack."""
    return n - (n * PERCENT + 99) // 100


def tabled(rows: DataFrame, naming: Naming) -> DataFrame:
    """(row, doc_id, n, d1, d2): sets are known by d1, d2 and n from here on."""

    def run(batches):
        for batch in pieces(batches, most=2 << 20):
            named = list(sized_names(batch.column("text"), naming))
            yield pa.RecordBatch.from_arrays([batch.column("row"), batch.column("doc_id"), *(pa.array([x[k] for x in named], pa.int64()) for k in range(3))], names=["row", "doc_id", "n", "d1", "d2"])

    return rows.mapInArrow(run, "row long, doc_id long, n long, d1 long, d2 long")


def unique_counts(rows: DataFrame, tokens: int, naming: Naming) -> DataFrame:
    """(row, n): in how many sampled shingles each set differs from every other set, at least.

    A hash is cut to a few bits more than tell the corpus' hashes apart; a chance meeting only makes a shingle look
    shared. Sets equal to an earlier one of the same block are left out; equal sets in other blocks count as one.
    """
    width = min(8, max(4, -(-(int(tokens).bit_length() + 8) // 8)))
    shards = max(1, int(tokens * SAMPLED) // SHARD)
    step = -(-(1 << 8 * width) // shards)
    below = np.uint64(int(SAMPLED * 2**24))

    def run(batches):
        for batch in pieces(batches, most=2 << 20):
            at = batch.column("row").to_numpy()
            for first in range(0, batch.num_rows, 65_000):
                part = batch.slice(first, 65_000)
                keys, own, digests, seen = [], [], np.zeros(part.num_rows, np.int64), set()
                for i, x in enumerate(shingle_sets(part.column("text"), naming)):
                    own_name = name(x)
                    if not len(x) or own_name in seen:
                        continue
                    seen.add(own_name)
                    digests[i] = own_name
                    x = x[(x & np.uint64(0xFFFFFF)) < below]
                    keys.append(x >> np.uint64(64 - 8 * width))
                    own.append(np.full(len(x), i, np.uint16))
                if not keys:
                    continue
                key, who = np.concatenate(keys), np.concatenate(own)
                by = np.argsort(key, kind="stable")
                key, who = key[by], who[by]
                head = np.concatenate([[True], key[1:] != key[:-1]]) if len(key) else np.zeros(0, bool)
                begin = np.flatnonzero(head)
                many = np.diff(np.append(begin, len(key))) > 1
                key, who = key[begin], np.where(many, SHARED, who[begin])
                edge = np.searchsorted(key, np.arange(shards + 1, dtype=np.uint64) * np.uint64(step)) if shards > 1 else [0, len(key)]
                out = []
                for s in range(shards):
                    a, b = int(edge[s]), int(edge[s + 1]) if s + 1 < shards else len(key)
                    if b > a:
                        w = who[a:b]
                        docs = np.unique(w[w != SHARED])
                        local = np.where(w == SHARED, SHARED, np.searchsorted(docs, w).astype(np.uint16))
                        out.append((s, np.ascontiguousarray(key[a:b].astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]).tobytes(), local.astype("<u2").tobytes(), at[first + docs.astype(np.int64)].astype("<i8").tobytes(), digests[docs].astype("<i8").tobytes()))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int32()), *(pa.array([x[k] for x in out], pa.binary()) for k in (1, 2, 3, 4))], names=["shard", "keys", "own", "docs", "names"])

    def count(table: pa.Table) -> pa.Table:
        keys, docs, digests, base = [], [], [], 0
        refs = []
        for k, o, d, g in zip(*(table.column(c).to_pylist() for c in ("keys", "own", "docs", "names"))):
            raw = np.zeros((len(k) // width, 8), np.uint8)
            raw[:, :width] = np.frombuffer(k, np.uint8).reshape(-1, width)
            keys.append(raw.view("<u8").reshape(-1))
            o = np.frombuffer(o, "<u2").astype(np.int64)
            refs.append(np.where(o == int(SHARED), -1, o + base))
            docs.append(np.frombuffer(d, "<i8"))
            digests.append(np.frombuffer(g, "<i8"))
            base += len(docs[-1])
        key, ref, doc, digest = (np.concatenate(x) for x in (keys, refs, docs, digests))
        by = np.argsort(key, kind="stable")
        key, ref = key[by], ref[by]
        begin = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        whose = np.where(ref >= 0, digest[np.maximum(ref, 0)], 0) if len(digest) else np.zeros(len(ref), np.int64)
        alone = (np.minimum.reduceat(whose, begin) == np.maximum.reduceat(whose, begin)) & (np.minimum.reduceat(ref, begin) >= 0)
        size = np.diff(np.append(begin, len(key)))
        own = ref[np.repeat(alone, size)]
        n = np.bincount(own, minlength=base)
        got = np.flatnonzero(n)
        got = got[np.argsort(doc[got], kind="stable")]
        row, n = doc[got], n[got].astype("<u4")
        stretch = row >> STRETCH
        begin = np.flatnonzero(np.concatenate([[True], stretch[1:] != stretch[:-1]])) if len(row) else np.zeros(0, np.int64)
        ends = np.append(begin[1:], len(row)).astype(np.int64)
        return pa.table({"stretch": stretch[begin], "rows": pa.array([row[a:b].tobytes() for a, b in zip(begin, ends)], pa.binary()), "n": pa.array([n[a:b].tobytes() for a, b in zip(begin, ends)], pa.binary())})

    def add(table: pa.Table) -> pa.Table:
        row = np.concatenate([np.frombuffer(x, "<i8") for x in table.column("rows").to_pylist()])
        n = np.concatenate([np.frombuffer(x, "<u4") for x in table.column("n").to_pylist()])
        row, which = np.unique(row, return_inverse=True)
        return pa.table({"row": row, "n": np.bincount(which, n, len(row)).astype(np.int64)})

    blocks = rows.mapInArrow(run, "shard int, keys binary, own binary, docs binary, names binary")
    counted = blocks.groupBy("shard").applyInArrow(count, "stretch long, rows binary, n binary")
    return counted.groupBy("stretch").applyInArrow(add, "row long, n long")


def signatures(sets: DataFrame) -> DataFrame:
    """(sig, row, n): texts at or over the similarity share a signature, if they share no whole set."""
    tokens = sets.select("row", "n", F.explode("tokens").alias("token"))
    freq = tokens.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    shared = tokens.join(freq, "token")
    own = shared.groupBy("row", "n").agg(F.sort_array(F.collect_list(F.struct("df", "token"))).alias("own"))

    def run(batches):
        for batch in batches:
            rows, sizes = batch.column("row").to_pylist(), batch.column("n").to_pylist()
            lists = batch.column("own")
            offs = np.asarray(lists.offsets)
            df_all, token_all = (np.asarray(lists.values.field(k)) for k in (0, 1))
            sig, to, size = [], [], []
            for i, (row, n) in enumerate(zip(rows, sizes)):
                df, token = df_all[offs[i] : offs[i + 1]], token_all[offs[i] : offs[i + 1]].view(np.uint64)
                need = allowed(n) + 1 - (n - len(token))  # shingles of this text alone come first and match nothing
                if need <= 0:
                    continue
                made = []
                if n < SMALL * 100 // PERCENT + 1:
                    made.append(mix(token[:need] ^ np.uint64(1)))
                if n >= SMALL:
                    rare = int(np.searchsorted(df, RARE, "right"))
                    made.append(mix(token[: min(rare, need)] ^ np.uint64(2)))
                    if rare < need:
                        often = token[rare:]
                        group = (mix(often) % np.uint64(GROUPS)).astype(np.int64)
                        by = np.argsort(group, kind="stable")
                        first = np.zeros(len(often), bool)
                        first[np.unique(group, return_index=True)[1]] = True
                        upto = int(np.searchsorted(np.cumsum(~first), need - rare)) + 1
                        by = by[by < upto]
                        g = group[by]
                        begin = np.searchsorted(g, g)
                        earlier = np.arange(len(g)) - begin
                        second = np.repeat(np.arange(len(g)), earlier)
                        one = begin[second] + np.arange(len(second)) - np.repeat(np.cumsum(earlier) - earlier, earlier)
                        a, b = often[by[one]], often[by[second]]
                        made.append(mix(mix(np.minimum(a, b)) + np.maximum(a, b)))
                made = np.unique(np.concatenate(made))
                sig.append(made.view(np.int64))
                to.append(np.full(len(made), row, np.int64))
                size.append(np.full(len(made), n, np.int64))
            if sig:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in (sig, to, size)], names=["sig", "row", "n"])

    return own.mapInArrow(run, "sig long, row long, n long")


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Of pairs (a, b) of rows, those at or over the similarity."""

    def run(batches):
        for batch in batches:
            x, y = batch.column("x"), batch.column("y")
            ox, oy, vx, vy = np.asarray(x.offsets), np.asarray(y.offsets), np.asarray(x.values), np.asarray(y.values)
            good = []
            for i in range(batch.num_rows):
                s, t = vx[ox[i] : ox[i + 1]], vy[oy[i] : oy[i + 1]]
                both = np.concatenate([s, t])
                both.sort()
                common = int((both[1:] == both[:-1]).sum())
                good.append(100 * common >= PERCENT * (len(s) + len(t) - common))
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(pa.array(good, pa.bool_())), batch.column("b").filter(pa.array(good, pa.bool_()))], names=["a", "b"])

    x = sets.select(F.col("row").alias("a"), F.col("tokens").alias("x"))
    y = sets.select(F.col("row").alias("b"), F.col("tokens").alias("y"))
    return pairs.join(x, "a").join(y, "b").select("a", "b", "x", "y").mapInArrow(run, "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """(row, comp): the smallest row reachable over links, for every row that has one.

    Each round every node takes the least label around it and then the label of that label. What is looked up is
    broadcast up to BROADCAST rows and a stored table beyond, so that Spark can split a node or label that many others have.
    """
    edges = checkpoint(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    label = checkpoint(edges.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("comp")).select(F.col("a").alias("row"), "comp"))
    few = label.count() <= BROADCAST
    small = F.broadcast if few else lambda df: df
    while True:
        near = edges.join(small(label), edges["b"] == label["row"]).groupBy(F.col("a").alias("row")).agg(F.min("comp").alias("least"))
        step = label.join(near, "row").select("row", F.least("comp", "least").alias("next"), "comp")
        step = step if few else checkpoint(step)
        up = small(step.select(F.col("row").alias("next"), F.col("next").alias("top")))
        new = checkpoint(step.join(up, "next", "left").select("row", F.least(F.coalesce("top", "next"), "next").alias("comp"), F.col("comp").alias("old")))
        label = new.select("row", "comp")
        if new.where("comp <> old").isEmpty():
            return label


def sketch(x: np.ndarray) -> np.ndarray:
    odd = np.bincount((mix(x ^ np.uint64(0xA0761D6478BD642F)) % np.uint64(64 * SKETCH)).astype(np.int64), minlength=64 * SKETCH) & 1
    return np.packbits(odd.astype(np.uint8)).view(">i8").astype(np.int64)


def near(n: str, m: str, x: str, y: str):
    """Whether sets of sizes n and m with sketches x0.. and y0.. can be similar: they must not differ in too much."""
    a, b = F.col(n), F.col(m)
    apart = sum((F.bit_count(F.col(f"{x}{k}").bitwiseXOR(F.col(f"{y}{k}"))) for k in range(SKETCH)), F.lit(0))
    return (F.least(a, b) * 100 >= F.greatest(a, b) * PERCENT) & (apart * (100 + PERCENT) <= (a + b) * (100 - PERCENT))


def linked(sets: DataFrame) -> DataFrame | None:
    """(row, comp) of all rows of `sets` that have a partner; None if none has."""
    sig = signatures(sets)
    twice = sig.groupBy("sig").agg(F.count(F.lit(1)).alias("k")).where("k > 1").drop("k")
    sig = checkpoint(sig.join(twice, "sig"))
    total = sig.count()
    flat = [F.col("sketch")[k].alias(f"s{k}") for k in range(SKETCH)]
    mine = sets.select("row", *flat)
    theirs = mine.select(F.col("row").alias("hub"), *(F.col(f"s{k}").alias(f"t{k}") for k in range(SKETCH)))
    links, comp, turn, before = None, None, 0, None
    while True:
        now = named(sig, comp)
        order = F.struct(F.xxhash64("row", F.lit(turn), *([F.col("sig")] if turn else [])).alias("o"), F.col("row").alias("hub"), F.col("n").alias("m"), F.col("comp").alias("c"))
        hubs = now.groupBy("sig").agg(F.min(order).alias("h")).select("sig", "h.*")
        met = now.join(hubs, "sig").where(F.col("comp") != F.col("c")).groupBy("row", "n", "hub", "m").agg(F.count(F.lit(1)).alias("k"))
        met = met.join(mine, "row").join(theirs, "hub").where(near("n", "m", "s", "t"))
        best = Window.partitionBy("row").orderBy(F.col("k").desc(), "hub")
        pairs = met.withColumn("r", F.row_number().over(best)).where(F.col("r") <= (HUBS if turn else 2)).select(F.col("hub").alias("a"), F.col("row").alias("b"))
        found = checkpoint(verified(pairs, sets))
        if not found.isEmpty():
            links = found if links is None else links.unionByName(found)
            comp = components(links)
        counts = named(sig, comp).groupBy("sig", "comp").agg(F.count(F.lit(1)).alias("k")).groupBy("sig").agg((F.sum("k") * F.sum("k") - F.sum(F.col("k") * F.col("k"))).alias("k"))
        open_ = counts.agg(F.sum("k")).first()[0] or 0
        turn += 1
        if open_ <= WORTH * total or turn >= HUB_ROUNDS and open_ > before / 2:
            break
        before = open_
    # What the hubs have not joined: texts of different components that still share a signature.
    now = named(sig, comp)
    mixed = now.groupBy("sig").agg(F.min("comp").alias("x"), F.max("comp").alias("y")).where("x <> y").select("sig")
    now = now.join(mixed, "sig").join(mine, "row")
    other = now.select("sig", F.col("row").alias("b"), F.col("n").alias("m"), F.col("comp").alias("c"), *(F.col(f"s{k}").alias(f"t{k}") for k in range(SKETCH)))
    pairs = now.join(other, "sig").where((F.col("row") < F.col("b")) & (F.col("comp") != F.col("c")) & near("n", "m", "s", "t")).select(F.col("row").alias("a"), "b").distinct()
    more = checkpoint(verified(pairs, sets))
    if more.isEmpty():
        return comp
    return components(more if links is None else links.unionByName(more))


def named(sig: DataFrame, comp: DataFrame | None) -> DataFrame:
    """The component of each signature row; a text without links is its own."""
    return sig.withColumn("comp", F.col("row")) if comp is None else sig.join(comp, "row", "left").withColumn("comp", F.coalesce("comp", "row"))


def joined(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> tuple[Numbered, DataFrame]:
    """`docs` with numbers, and near_duplicates with the number of each row and whether it is the one of its component that stays."""
    numbered, naming = Numbered(docs), Naming()
    rows = numbered.texts(id_col, text_col)
    table = checkpoint(tabled(rows, naming))
    total = table.agg(F.sum("n")).first()[0] or 0
    groups = checkpoint(table.where("n > 0").groupBy("d1", "d2", "n").agg(F.min("row").alias("row"), F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")).alias("first"), F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("k")))
    group_comp = None
    if total:
        counted = unique_counts(rows, total, naming).withColumnRenamed("n", "own")
        asked = checkpoint(groups.select("row", "n").join(counted, "row", "left").where(F.coalesce("own", F.lit(0)) <= F.col("n") - F.floor((F.col("n") * PERCENT + 99) / 100)).select("row", "n"))
        many = asked.count()
        few = F.broadcast(asked.select("row")) if many <= BROADCAST else asked.select("row")

        def run(batches):
            for batch in pieces(batches, most=2 << 20):
                sets = list(shingle_sets(batch.column("text"), naming))
                offs = np.concatenate([[0], np.cumsum([len(x) for x in sets])]).astype(np.int32)
                flat = np.concatenate(sets).view(np.int64) if sets else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays([batch.column("row"), pa.array(np.diff(offs).astype(np.int64)), pa.ListArray.from_arrays(pa.array(offs), pa.array(flat)), pa.array([sketch(x) for x in sets], pa.list_(pa.int64()))], names=["row", "n", "tokens", "sketch"])

        if many > 1:
            sets = checkpoint(rows.join(few, "row", "left_semi").select("row", "text").mapInArrow(run, "row long, n long, tokens array<long>, sketch array<long>"))
            group_comp = linked(sets)
    # Sets that other rows or sets go with; a row of any other set is its own component.
    key = ["d1", "d2", F.col("n").alias("_n")]
    if group_comp is None:
        named = groups.where("k > 1").select(*key, F.col("least").alias("comp_id"), F.col("first.row").alias("stays"))
    else:
        joint = checkpoint(groups.join(group_comp, "row"))
        tops = checkpoint(joint.groupBy("comp").agg(F.min("least").alias("comp_id"), F.min("first").alias("top")))
        tops = F.broadcast(tops) if tops.count() <= BROADCAST else tops
        named = joint.join(tops, "comp").select(*key, "comp_id", F.col("top.row").alias("stays"))
        named = named.unionByName(groups.where("k > 1").join(group_comp, "row", "left_anti").select(*key, F.col("least").alias("comp_id"), F.col("first.row").alias("stays")))
    named = checkpoint(named)
    full = table.where("n > 0")
    out = full.join(named, (full["d1"] == named["d1"]) & (full["d2"] == named["d2"]) & (full["n"] == named["_n"]), "left").select("doc_id", "n", "comp_id", "row", "stays")
    out = out.unionByName(table.where("n = 0").select("doc_id", "n", F.lit(None).cast("long").alias("comp_id"), "row", F.lit(None).cast("long").alias("stays")))
    return numbered, out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("comp_id", "doc_id").alias("component_id"), "row", F.coalesce(F.col("row") == F.col("stays"), F.lit(True)).alias("kept"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of `docs`: doc_id, n_shingles, component_id (the least doc_id reachable by links).

    Sets hold distinct shingles of five words, A-Z lower-cased; a text of one to four words has its whole sequence
    as its one shingle; a null text or one without words has none and is linked with nothing. Two rows link when
    100 * common >= 80 * all. Null ids name no component unless it has no other; repeated rows are linked rows.
    """
    return joined(docs, id_col, text_col)[1].select("doc_id", "n_shingles", "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs`, all columns, without all but the first (by id, nulls last, then place) of each component."""
    numbered, rows = joined(docs, id_col, text_col)
    return numbered.without(rows.where(~F.col("kept")))


def op10_jaccard_join(spark, sf_dir):
    return near_duplicates(load(spark, sf_dir, "documents"))


SQL = f"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER_AZ}', '{LOWER_AZ}'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(w[i:i+4], ' ') END AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0)
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
r(doc_id, to_id) AS (SELECT a, b FROM e UNION SELECT r.doc_id, e.b FROM r JOIN e ON r.to_id = e.a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, least(d.doc_id, coalesce(min(r.to_id), d.doc_id)) AS component_id
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN r ON r.doc_id = d.doc_id
GROUP BY d.doc_id, n.n
"""
